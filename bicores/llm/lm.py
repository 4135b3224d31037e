"""Language-model scoring: a causal self-attention network trained in numpy on subword ids, batched over overlapping windows that score each token once.

Texts are lower-cased in A-Z and read as words between ASCII white space, then one end. Words are counted over all learning documents. A word's subword ids are those of a public vocabulary, coded by whether they
begin the word; the commonest codes are types of their own, the others of each kind share a type and a smoothed share within it, so that every text has a probability. Counts of types, of their successors inside words and
of word ends after them come from the whole count table and are the network's prior; the network is trained on all learning documents, in passages. They are dealt into ROUNDS parts; in a round, trainers go on from the
average of all networks, each over the documents of the part that stand in its share of the input, as they come. Small corpora are gone over several times.

A word's probability by the network is that of its first subword among all that begin words, times those of its other subwords, times that of the word's end, which is the chance that what follows begins a word. So
the probabilities of all words at a place sum to one at most. It is mixed with the word's own smoothed share of the corpus (the base, whose known words and one unknown sum to one) by the weight of GRID that makes all
learning documents likeliest, each word held out of its count: documents are scored by every weight at once, so the network reads them once. ``attention_score`` is the network's part alone.

Null text counts as empty: its one token is the end. Null ids are of the fold of the empty id. Repeated rows are scored row by row and, if learned from, counted as often as they come. Very long texts are read whole, in windows.
Without any learning document every share is that of an unseen word, the network adds nothing to it, and a warning says so. An empty table gives an empty result; other columns aren't read.

Documents are dealt by a hash of their id and text into splits of bounded size; each split brings its own vocabulary, which is joined once with the counts and comes back with them, so no task needs all
words, and a word meets its count once a split however common it is.
"""

from __future__ import annotations

import logging
import pickle
from collections import Counter
from itertools import chain

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bicores.llm import attention
from bicores.llm.packing import encoder
from bicores.llm.quality import crc_mod
from bicores.llm.store import bounded_batches, persisted, released

SPLIT_CHARS = 14_000_000
OWN_TYPES, N_TYPES = 1023, 1025  # types of one code; then one for all others that begin words, and one for all others inside
ALL_IDS = 49_409  # ids of the vocabulary and the end; an id inside a word has the code ALL_IDS higher
TEXT_START = N_TYPES  # the row of the tables for what begins a text
END = b""
#: Texts are learned from in passages of up to LONGEST characters. A trainer has TRAINER_CHARS of the learning characters at least, if there are as many; CHUNK types are shuffled at a time; a corpus is gone over until about LEAST_CHARS
#: were learned from, MOST_EPOCHS times at most.
LONGEST, TRAINER_CHARS, ROUNDS, CHUNK, LEAST_CHARS, MOST_EPOCHS = 20_000, 16_000_000, 5, 500_000, 20_000_000, 10
RATE, LAST_RATE = 0.01, 0.05  # of the first round, and the last round's share of it
SUMS = 16
GRID = np.linspace(0.05, 0.95, 19)
#: Words whose probabilities are multiplied before the logarithm is taken.
TOGETHER = 16


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode().lower().split()


def subwords(words, path: str | None) -> list[np.ndarray]:
    """Ids of each word; the end has the id after the vocabulary's last."""
    ids = encoder(path)
    return [np.frombuffer(ids[w], "<u4") if w else np.array([ALL_IDS - 1], "<u4") for w in words]


def vocabulary(group: pd.DataFrame) -> pd.DataFrame:
    learned, seen = Counter(), set()
    for text, held in zip(group["text"], group["held_out"], strict=True):
        words = words_of(text)
        if held:
            seen.update(words)
        else:
            learned.update(words)
            learned[END] += 1
    seen -= learned.keys()
    words = [*learned, *seen]
    if END not in learned:
        words.append(END)
    n = np.zeros(len(words), np.int64)
    n[: len(learned)] = list(learned.values())
    out = pd.DataFrame({"split": group["split"].iloc[0], "word": words, "n": n})
    del learned, seen, words
    released()
    return out


def with_ids(batches, path):
    """Each word comes once, so nothing is kept of it."""
    ids, end = encoder(path), (ALL_IDS - 1).to_bytes(4, "little")
    for batch in batches:
        batch["ids"] = [ids.fresh(w) if w else end for w in batch["word"]]
        yield batch
    released()


def unpacked(column) -> tuple[np.ndarray, np.ndarray]:
    """Ids of words in a row, and how many each has."""
    return np.frombuffer(b"".join(column), "<u4"), np.fromiter(map(len, column), np.int64, len(column)) // 4


def coded(ids: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Codes of words' ids in a row, and where words begin."""
    inside = np.ones(len(ids), np.uint32)
    inside[np.cumsum(lengths) - lengths] = 0
    return ids + inside * np.uint32(ALL_IDS), inside == 0


def code_counts(batches):
    total = np.zeros(2 * ALL_IDS, np.int64)
    for batch in batches:
        ids, lengths = unpacked(batch["ids"])
        np.add.at(total, coded(ids, lengths)[0], np.repeat(batch["c"].to_numpy(), lengths))
    at = np.flatnonzero(total)
    yield pd.DataFrame({"code": at, "n": total[at]})


def successor_counts(batches, type_of):
    """Cells of the table row = type, column = the type after it inside the word, or N_TYPES where the word ends."""
    total = np.zeros(N_TYPES * (N_TYPES + 1))
    for batch in batches:
        ids, lengths = unpacked(batch["ids"])
        code, first = coded(ids, lengths)
        flat = type_of[code].astype(np.int64)
        after = np.append(np.where(first[1:], N_TYPES, flat[1:]), N_TYPES)[: len(flat)]
        total += np.bincount(flat * (N_TYPES + 1) + after, np.repeat(batch["c"].to_numpy(), lengths).astype(float), len(total))
    at = np.flatnonzero(total)
    yield pd.DataFrame({"cell": at, "n": total[at].astype(np.int64)})


def before(flat: np.ndarray, text_starts: np.ndarray) -> np.ndarray:
    """Type before each, or the start of the text."""
    out = np.empty(len(flat), np.int64)
    out[1:] = flat[:-1]
    out[text_starts] = TEXT_START
    return out


def make_tables(code_rows, cell_rows_of) -> dict:
    """Types, classes and expert tables. ``cell_rows_of(type_of)`` counts successors once types are known."""
    count = np.zeros(2 * ALL_IDS)
    for i, n in code_rows:
        count[i] = n
    top = np.argsort(-count, kind="stable")[:OWN_TYPES]
    inside = np.arange(2 * ALL_IDS) >= ALL_IDS
    type_of = np.where(inside, OWN_TYPES + 1, OWN_TYPES).astype(np.int32)
    type_of[top] = np.arange(OWN_TYPES)
    kind = np.append(inside[top], [False, True]).astype(int)  # of types: 0 begins a word, 1 stands inside
    share_in = np.ones(2 * ALL_IDS)  # of a code in its type
    for k in (0, 1):
        rest = np.where(type_of == OWN_TYPES + k, count, 0)
        share_in[type_of == OWN_TYPES + k] = ((rest + 1) / (rest.sum() + ALL_IDS))[type_of == OWN_TYPES + k]
    share = np.bincount(type_of, count, N_TYPES) + 1
    begins, goes_on = (np.where(kind == k, share, 0) / share[kind == k].sum() for k in (0, 1))
    cells = np.zeros(N_TYPES * (N_TYPES + 1))
    for c, n in cell_rows_of(type_of):
        cells[c] = n
    cells = cells.reshape(N_TYPES, N_TYPES + 1)
    ended, total = cells[:, N_TYPES], cells.sum(axis=1)
    end_share = (ended.sum() + 1) / (total.sum() + 2)
    follow = np.zeros((N_TYPES + 1, N_TYPES))
    follow[:N_TYPES] = (cells[:, :N_TYPES] + 5 * (1 - end_share) * goes_on) / (total + 5)[:, None]
    follow[:N_TYPES] += ((ended + 5 * end_share) / (total + 5))[:, None] * begins
    follow[TEXT_START] = begins
    # the commonest types are classes of their own, the others of each kind a few classes of neighbours in rank
    cls, own = np.arange(N_TYPES), attention.OWN
    groups = (2 * (attention.CLASSES - own) // 3, attention.CLASSES - own - 2 * (attention.CLASSES - own) // 3)
    class_kind = np.concatenate((kind[:own], np.zeros(groups[0], int), np.ones(groups[1], int)))
    for k, first in ((0, own), (1, own + groups[0])):
        at = own + np.flatnonzero(kind[own:] == k)
        cls[at] = first + np.arange(len(at)) * groups[k] // len(at)
    by_class = np.stack([np.bincount(cls, row, attention.CLASSES) for row in follow])
    return {"type_of": type_of, "inside": np.log(share_in), "follow": follow.astype(np.float32), "cls": cls, "class_kind": class_kind, "class_shares": by_class.astype(np.float32)}


def network_words(model: dict, ids: np.ndarray, lengths: np.ndarray, words: np.ndarray) -> np.ndarray:
    """Natural log probability by the network of every word of texts in a row. ids: subwords; lengths: how many a word has; words: how many words a text has.

    The end of a text's last word is certain: nothing follows."""
    t = model["tables"]
    code, first = coded(ids, lengths)
    flat, starts = t["type_of"][code], np.cumsum(lengths) - lengths
    firsts = np.cumsum(words) - words
    rows = before(flat, starts[firsts])
    among, kind = attention.log_probabilities(model["net"], N_TYPES, np.split(flat, starts[firsts[1:]]), rows, t["cls"], t["class_kind"], t["class_shares"], t["follow"][rows, flat])
    found = np.add.reduceat(among + t["inside"][code] + np.where(first, 0.0, kind), starts)
    ended = np.append(kind[starts[1:]], 0.0)
    ended[firsts[1:] - 1] = 0.0
    return found + ended


def word_log_probabilities(docs: list[list[np.ndarray]], model: dict) -> np.ndarray:
    """network_words of documents that are each a list of its words' ids."""
    lengths = np.fromiter((len(i) for d in docs for i in d), np.int64)
    return network_words(model, np.concatenate([i for d in docs for i in d]), lengths, np.array([len(d) for d in docs]))


def passages(text: str | None) -> list[tuple[str, bool]]:
    """The text in parts of up to LONGEST characters, cut before white space (a longer word stays whole), and whether the part is the last."""
    text, out, at = text or "", [], 0
    while len(text) - at > LONGEST:
        end = max(text.rfind(c, at + 1, at + LONGEST + 1) for c in " \t\n\r\v\f")
        if end < 0:
            end = min((k for c in " \t\n\r\v\f" if (k := text.find(c, at + LONGEST)) >= 0), default=len(text))
        if end == len(text):
            break
        out.append((text[at:end], False))
        at = end
    return [*out, (text[at:], True)]


def passages_of(batches):
    for batch in batches:
        rows = [(k, part, last) for k, text in enumerate(batch["text"]) for part, last in passages(text) if last or words_of(part)]
        yield pd.DataFrame(rows, columns=["place", "text", "last"]).astype({"place": "int64", "last": bool})


def encoded(batches, type_of: np.ndarray, path: str | None):
    """Passages as rows of types (little-endian 32-bit)."""
    ids, end = encoder(path), (ALL_IDS - 1).to_bytes(4, "little")
    for batch in batches:
        rows = []
        for text, last in zip(batch["text"], batch["last"], strict=True):
            found = [ids[w] for w in words_of(text)]
            if last:
                found.append(end)
            rows.append(type_of[coded(*unpacked(found))[0]].astype("<i4").tobytes())
        yield pd.DataFrame({"place": batch["place"], "types": rows})
    released()


def rate_of(part: tuple[int, int]) -> float:
    """Of the k-th of so many rounds."""
    return RATE * LAST_RATE ** (part[0] / max(1, part[1] - 1))


def chunks(batches, most: int):
    """Streams of types, so many types at a time."""
    held, size = [], 0
    for batch in batches:
        for types in batch["types"]:
            held.append(np.frombuffer(types, "<i4"))
            size += len(held[-1])
            if size >= most:
                yield held
                held, size = [], 0
    if held:
        yield held


def fitted(batches, tables: dict, net=None, part: tuple[int, int] = (0, 1), epochs: int = 1) -> attention.Training:
    """batches: types of passages, all of which are learned from."""
    training = attention.Training(N_TYPES, tables["cls"], tables["class_shares"], net, rate_of(part), seed=9 + part[0])
    for streams in chunks(batches, CHUNK):
        starts = np.cumsum([0, *map(len, streams[:-1])])
        training.learn(streams, before(np.concatenate(streams), starts), epochs)
    return training


def fit_network(group: pd.DataFrame, tables: dict, net=None, part: tuple[int, int] = (0, 1)) -> dict:
    """group: place, types."""
    return fitted([group.sort_values(["place", "types"])], tables, net, part).net


def summed(group: pd.DataFrame) -> pd.DataFrame:
    total: dict[str, np.ndarray] = {}
    for raw in group["net"]:
        total = {k: w.astype(np.float64) + total.get(k, 0) for k, w in pickle.loads(raw).items()}
    return pd.DataFrame({"n": [group["n"].sum()], "net": [pickle.dumps(total)]})


def trained(learning: DataFrame, tables: dict, trainers: int, epochs: int, path: str | None) -> dict:
    """learning: text, and the part it is dealt to. Every document is in one part, so after all rounds each was learned from. Networks count by the types they learned from and are added up in tasks, so that the driver gets SUMS of them at
    most."""
    context, net = learning.sparkSession.sparkContext, None
    sent, type_of = context.broadcast({k: tables[k] for k in ("cls", "class_shares")}), context.broadcast(tables["type_of"])
    for k in range(ROUNDS):
        start = context.broadcast(net)

        def train(batches, k=k, start=start):
            done = fitted(encoded(passages_of(batches), type_of.value, path), sent.value, start.value, (k, ROUNDS), epochs)
            if done.targets:
                yield pd.DataFrame({"n": [done.targets], "net": [pickle.dumps({name: w.astype(np.float64) * done.targets for name, w in done.net.items()})]})

        nets = learning.where(F.col("part") == k).select("text").coalesce(trainers).mapInPandas(train, "n long, net binary")
        found = nets.select((F.spark_partition_id() % SUMS).alias("place"), "n", "net").groupBy("place").applyInPandas(summed, "n long, net binary").collect()
        if found:
            parts, n = [pickle.loads(r["net"]) for r in found], sum(r["n"] for r in found)
            net = {name: (sum(p[name] for p in parts) / n).astype(np.float32) for name in parts[0]}
    return net


def fitted_weight(scored: DataFrame) -> float:
    """The share of the network that makes all learning documents likeliest."""
    rows = scored.where("likelihoods is not null").select(F.posexplode("likelihoods").alias("at", "x")).groupBy("at").agg(F.sum("x").alias("s")).collect()
    return float(GRID[max(rows, key=lambda r: (r["s"], -r["at"]))["at"]])


def log_sums(p: np.ndarray, firsts: np.ndarray) -> np.ndarray:
    """Sums of log p over rows that start at ``firsts``, by logarithms of the products of a few words."""
    cut = np.zeros(len(p), bool)
    cut[::TOGETHER], cut[firsts] = True, True
    at = np.flatnonzero(cut)
    return np.add.reduceat(np.log(np.multiply.reduceat(p, at)), np.searchsorted(at, firsts))


def mixtures(network: np.ndarray, base: np.ndarray, firsts: np.ndarray) -> np.ndarray:
    """(rows, GRID) natural log probabilities of rows of words by each weight."""
    e = np.exp(network)
    return np.stack([log_sums(w * e + (1 - w) * base, firsts) for w in GRID], axis=1)


def score_split(docs: pd.DataFrame, words: pd.DataFrame, model: dict) -> pd.DataFrame:
    index, split = {w: i for i, w in enumerate(words["word"])}, docs["split"].iloc[0] if len(docs) else 0
    c = words["c"].to_numpy()
    base = np.log((c + 1) / (model["total"] + model["distinct"] + 1))
    pool, lengths = unpacked(words["ids"])
    offsets = np.cumsum(lengths) - lengths
    end, rows, below = index.get(END), [], model["total"] + model["distinct"] + 1
    batch: list[tuple] = []

    def flush():
        all_words = np.concatenate([x for *_, x in batch])
        n, words = lengths[all_words], np.array([len(x) for *_, x in batch])
        where = np.repeat(offsets[all_words] - (np.cumsum(n) - n), n) + np.arange(n.sum())
        network, ends = network_words(model, pool[where], n, words), np.cumsum(words)
        firsts = np.append(0, ends[:-1])
        known = c[all_words]
        sums = [np.add.reduceat(x, firsts) for x in (base[all_words] / np.log(10), network / np.log(10), (known > 0).astype(np.int64))]
        both = mixtures(network, (known + 1) / below, firsts) / np.log(10)
        learned = np.repeat(np.array([not held for _, held, _ in batch]), words)
        likely = None
        if learned.any():
            # each word's own occurrence taken off its count
            likely = mixtures(network[learned], np.maximum(known[learned], 1) / below, np.zeros(1, np.int64))[0]
        for (doc, held, x), b, a, k, s in zip(batch, *sums, both, strict=True):
            rows.append((split, doc, held, len(x), int(k), model["total"], b, a, s, likely))
            likely = None
        batch.clear()

    size = 0
    for doc, held, text in zip(docs["doc_id"], docs["held_out"], docs["text"], strict=True):
        x = np.fromiter(chain(map(index.__getitem__, words_of(text)), (end,)), np.int64)
        batch.append((doc, held, x))
        size += len(x)
        if size > 60_000:
            flush()
            size = 0
    if batch:
        flush()
    del index, pool
    released()
    return pd.DataFrame(rows, columns=[x.split()[0] for x in SCORED.split(", ")]).astype({"doc_id": "Int64"})


#: Scores by each weight of GRID; likelihoods: the same sums over learning documents, words held out, in one row for several.
SCORED = "trainer int, doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, attention_score double, scores array<double>, likelihoods array<double>"


def scores(docs: DataFrame, id_col="doc_id", text_col="text", fold: int = 7, held: int = 2, path: str | None = None) -> DataFrame:
    bounded_batches(docs.sparkSession)
    context = docs.sparkSession.sparkContext
    plain = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).withColumn("held_out", crc_mod(F.col("doc_id"), fold) == held)
    size = plain.agg(F.sum(F.length("text").cast("long")).alias("chars"), F.count(F.when(~F.col("held_out"), 1)).alias("learned"), F.sum(F.when(~F.col("held_out"), F.coalesce(F.length("text"), F.lit(0)).cast("long"))).alias("learned_chars")).first()
    # a split learns no more than a trainer
    splits = 1 + max((size["chars"] or 0) // SPLIT_CHARS, (size["learned_chars"] or 0) // TRAINER_CHARS)
    dealt = plain.withColumn("split", F.pmod(F.xxhash64("doc_id", "text"), F.lit(splits)).cast("int"))
    seen = persisted(dealt.groupBy("split").applyInPandas(vocabulary, "split int, word binary, n long"))
    counts = persisted(seen.groupBy("word").agg(F.sum("n").alias("c")).mapInPandas(lambda b: with_ids(b, path), "word binary, c long, ids binary"))
    total = counts.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n"), F.count(F.when(F.col("c") > 0, 1)).alias("v")).first()
    known = counts.where("c > 0").select("c", "ids")
    code_rows = known.mapInPandas(code_counts, "code int, n long").groupBy("code").agg(F.sum("n")).collect()

    def cells(type_of):
        sent = context.broadcast(type_of)
        return known.mapInPandas(lambda b: successor_counts(b, sent.value), "cell int, n long").groupBy("cell").agg(F.sum("n")).collect()

    tables = make_tables(code_rows, cells)
    model = {"tables": tables, "total": int(total["n"]), "distinct": int(total["v"])}
    if size["learned"]:
        trainers = 1 + (size["learned_chars"] or 0) // TRAINER_CHARS
        epochs = int(np.clip(LEAST_CHARS // max(1, size["learned_chars"] or 0), 1, MOST_EPOCHS))
        learning = plain.where(~F.col("held_out")).select("text", F.pmod(F.xxhash64("text", "doc_id", F.lit(7)), F.lit(ROUNDS)).alias("part"))
        model["net"] = trained(learning, tables, trainers, epochs, path)
    else:
        logging.getLogger(__name__).warning("no learning document: the network is not trained and adds nothing to the counts")
        model["net"] = attention.init(N_TYPES)
        model["net"]["Wc"][:] = 0
    sent = context.broadcast(model)
    # both sides are spread evenly over words, so a partition's counts fit a hash table and nothing is sorted
    own = seen.select("split", "word").join(counts.hint("shuffle_hash"), "word")
    scored = persisted(dealt.groupBy("split").cogroup(own.groupBy("split")).applyInPandas(lambda d, w: score_split(d, w, sent.value), SCORED))
    weight = fitted_weight(scored) if size["learned"] else 0.5
    at = int(np.abs(GRID - weight).argmin())
    return scored.select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", F.get("scores", F.lit(at)).alias("score"), "attention_score")


def op7_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scores(spark.read.parquet(f"{sf_dir}/documents.parquet"))
