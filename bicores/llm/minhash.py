"""Near-duplicate documents: improved consistent weighted sampling over TF-IDF shingles, banded, verified by weighted Jaccard similarity.

Tokens are lower-cased runs of word characters (of a text without any: what stands between white space); shingles are five tokens, or all of a shorter text. A shingle weighs its frequency times its inverse
document frequency. Frequencies are counted over all documents in hashed buckets, so that the table stays small and the share of chance hits in it is the same at every size of the corpus.
Each of 30 samples picks a shingle by gamma draws that depend on the shingle and the sample alone; documents that agree on the three samples of any of ten bands, and on AGREE of all samples, are candidates. At similarity
0.8 one pair in 1,300 shares no band, and one in 4,300 agrees on fewer samples; more similar pairs are missed more rarely still.

Texts with equal tokens form one class before anything else. In every bucket of a band, dealt out in blocks, the candidates' spanning forest of most agreeing samples is verified, and what links becomes one component. A second round
does the same with one class of each component of a bucket. Where a bucket then still holds several components, the classes outside its largest component meet all its classes, block by block, and every candidate pair of
different components is verified: as a list of pairs, or, where a pair of blocks has more than CROWD pairs a class, inside the pair of blocks. So every candidate pair is compared or already joined. Links of similarity 0.8 or more make
components; the smallest id of each stays.

A text that is null or empty or blank links with nothing. Rows that repeat an id stand or fall together. A null id links with nothing and stays. Ties don't occur: ids are compared. An empty table gives an
empty result. Very long texts are processed whole. Extra columns pass through, but for ADDED, which are set.
"""

from __future__ import annotations

import functools
import re

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bicores.llm.components import components
from bicores.llm.store import Kept, bounded_batches, persisted, released, whole_groups

SHINGLE, BANDS, ROWS, SIMILAR = 5, 10, 3, 0.8
DF_BITS = 16
#: Candidates agree on so many of all samples. Blocks hold about BLOCK classes or BLOCK_CHARS characters at most, or one longer text; a task verifies pairs in chunks of about CHUNK.
AGREE, BLOCK, BLOCK_CHARS, CROWD, CHUNK = 16, 1024, 4_000_000, 8, 64
ADDED = ("class_id", "kept")
#: Up to so many ids with candidates, or ids that aren't alone in their class (16 bytes each), are broadcast so that texts needn't be shuffled; beyond it, they are.
MOST_ENDS = 2_000_000
TOKEN = re.compile(r"\w+")
_M1, _M2, _M3 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


class WordHashes(Kept):
    def __missing__(self, word: str) -> int:
        return self.keep(word, xxhash.xxh3_64_intdigest(word.encode()))


_WORDS = WordHashes(150_000)


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _M2
    x = (x ^ (x >> np.uint64(27))) * _M3
    return x ^ (x >> np.uint64(31))


def tokens(text: str | None) -> list[str]:
    text = (text or "").lower()
    return TOKEN.findall(text) or text.split()


def shingles(words: list[str], size: int = SHINGLE) -> np.ndarray:
    """64-bit hashes of all shingles, repeats included."""
    if not words:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(_WORDS.__getitem__, words), dtype=np.uint64, count=len(words))
    n = max(1, len(h) - size + 1)
    out = np.zeros(n, np.uint64)
    for j in range(min(size, len(h))):
        out = out * _M1 + h[j : j + n]
    return mixed(out)


def bucket_counts(batches):
    seen = np.zeros(2**DF_BITS, np.int64)
    for batch in batches:
        for text in batch["text"]:
            seen[np.unique(shingles(tokens(text)) >> np.uint64(64 - DF_BITS)).astype(np.int64)] += 1
    at = np.flatnonzero(seen)
    yield pd.DataFrame({"bucket": at, "n": seen[at]})
    released()


def weights(text: str | None, idf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingles in order and their TF-IDF weights."""
    s, tf = np.unique(shingles(tokens(text)), return_counts=True)
    return s, tf * idf[(s >> np.uint64(64 - DF_BITS)).astype(np.int64)]


@functools.cache
def gamma_quantiles() -> tuple[np.ndarray, np.ndarray]:
    """Gamma(2, 1) at 2**16 evenly spread probabilities, and its logarithm: the inverse of 1 - (1 + x) exp(-x), by Newton's steps."""
    p = (np.arange(2**16) + 0.5) / 2**16
    x = np.maximum(np.sqrt(2 * p), 1e-3) + 2 * p**8
    for _ in range(60):
        x = np.maximum(x - (1 - (1 + x) * np.exp(-x) - p) / np.maximum(x * np.exp(-x), 1e-12), x / 4)
    return x.astype(np.float32), np.log(x).astype(np.float32)


SEEDS = mixed(np.arange(1, BANDS * ROWS + 1, dtype=np.uint64) * _M1)


def samples(s: np.ndarray, w: np.ndarray) -> np.ndarray:
    """One 64-bit sample per seed: which shingle is drawn, at which level of its weight. Samples of two weighted sets agree with the probability of their weighted Jaccard similarity."""
    r_of, log_c_of = gamma_quantiles()
    log_w, out = np.log(w).astype(np.float32), np.empty(len(SEEDS), np.uint64)
    step = max(1, 16_384 // len(s))  # seeds at a time, so that the working arrays stay in the cache
    for i in range(0, len(SEEDS), step):
        h = (s ^ SEEDS[i : i + step, None]) * _M2
        h ^= h >> np.uint64(32)
        h *= _M3
        h ^= h >> np.uint64(29)
        r = r_of[(h & np.uint64(0xFFFF)).astype(np.intp)]
        beta = (h >> np.uint64(16)).astype(np.uint32).astype(np.float32) * np.float32(2**-32)
        level = np.floor(log_w / r + beta)
        at = np.argmin(log_c_of[(h >> np.uint64(48)).astype(np.intp)] - r * (level - beta + 1), axis=1)
        out[i : i + step] = s[at] ^ level[np.arange(len(at)), at].astype(np.int64).view(np.uint64) * _M1
    return out


def signature_rows(batches, idf):
    for batch in batches:
        rows = []
        for doc, text in zip(batch["doc"], batch["text"], strict=True):
            words = tokens(text)
            if not words:
                continue
            s, w = weights(text, idf)
            drawn = mixed(samples(s, w))
            bands = mixed((drawn.reshape(BANDS, ROWS) * np.array([1, 3, 5], np.uint64)).sum(axis=1, dtype=np.uint64))
            rows.append((doc, xxhash.xxh3_128_digest(" ".join(words).encode()), bands.view(np.int64).tolist(), drawn.astype("<u4").tobytes(), len(text)))
        yield pd.DataFrame(rows, columns=["doc", "same", "bands", "sig", "chars"])
    released()


def similarity(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    _, i, j = np.intersect1d(a[0], b[0], assume_unique=True, return_indices=True)
    least = np.minimum(a[1][i], b[1][j]).sum()
    return float(least / (a[1].sum() + b[1].sum() - least)) if least else 0.0


def inverse_frequencies(texts: DataFrame) -> np.ndarray:
    """Per bucket, from all documents; the table has 2**DF_BITS rows at most."""
    n = texts.count()
    idf = np.full(2**DF_BITS, 1 + np.log(n + 1))
    for bucket, seen in texts.select("text").mapInPandas(bucket_counts, "bucket int, n long").groupBy("bucket").agg(F.sum("n").alias("n")).collect():
        idf[bucket] -= np.log(seen + 1)
    return idf


def signatures(column) -> np.ndarray:
    return np.frombuffer(b"".join(column), "<u4").reshape(-1, BANDS * ROWS)


def spanning(sig: np.ndarray, least: int) -> list[tuple[int, int]]:
    """Edges of the spanning forest of most agreeing samples, among pairs that agree on ``least`` at least."""
    n, edges, now = len(sig), [], 0
    best, source, open_ = np.zeros(n, np.int64), np.zeros(n, np.int64), np.ones(n, bool)
    for _ in range(n - 1):
        open_[now] = False
        agree = (sig == sig[now]).sum(axis=1)
        nearer = open_ & (agree > best)
        best[nearer], source[nearer] = agree[nearer], now
        now = int(np.where(open_, best, -1).argmax())
        if best[now] >= least:
            edges.append((int(source[now]), now))
    return edges


def forest_rows(batches, least: int):
    """Pairs (a, b) to verify of each block of a bucket: a spanning forest of its candidates."""
    for batch in whole_groups(batches, ["band", "key", "block"]):
        keys, docs, sig = batch[["band", "key", "block"]].to_numpy(), batch["doc"].to_numpy(), signatures(batch["sig"])
        starts = np.flatnonzero(np.append(True, (keys[1:] != keys[:-1]).any(axis=1)))
        sizes = np.diff(np.append(starts, len(batch)))
        two = starts[sizes == 2]
        two = two[(sig[two] == sig[two + 1]).sum(axis=1) >= least]
        left, right = [two], [two + 1]
        for at, n in zip(starts[sizes > 2], sizes[sizes > 2], strict=True):
            if edges := spanning(sig[at : at + n], least):
                e = np.array(edges) + at
                left.append(e[:, 0])
                right.append(e[:, 1])
        x, y = docs[np.concatenate(left)], docs[np.concatenate(right)]
        yield pd.DataFrame({"a": np.minimum(x, y), "b": np.maximum(x, y)}).drop_duplicates()


def labelled(bands: DataFrame, parts: DataFrame | None) -> DataFrame:
    """bands with the component of each class."""
    if parts is None:
        return bands.withColumn("part", F.col("doc"))
    return bands.join(parts.select(F.col("id").alias("doc"), "component"), "doc", "left").withColumn("part", F.coalesce("component", "doc")).drop("component")


def forest_pairs(bands: DataFrame, signed: DataFrame, round_: int) -> DataFrame:
    """(a, b), a < b, of one round. bands: doc, part, band, key; one class of each component of a bucket takes part, in blocks, both by a hash that differs from round to round."""
    order = F.xxhash64("doc", F.lit(round_))
    one = bands.groupBy("band", "key", "part").agg(F.min_by("doc", order).alias("doc"))
    sizes = one.groupBy("band", "key").agg(F.count("*").alias("n")).where("n > 1")
    dealt = one.join(sizes, ["band", "key"]).withColumn("block", F.pmod(F.xxhash64("doc", "band", F.lit(-1 - round_)), F.ceil(F.col("n") / BLOCK)).cast("int"))
    rows = dealt.select("band", "key", "block", "doc").join(signed.select("doc", "sig"), "doc").repartition("band", "key", "block").sortWithinPartitions("band", "key", "block")
    return rows.mapInPandas(lambda b: forest_rows(b, AGREE), "a long, b long").where("a <> b").distinct()


def verified(pairs: DataFrame, texts: DataFrame, idf, similar: float) -> DataFrame:
    """The pairs whose texts have a weighted Jaccard similarity of ``similar`` at least. Pairs are dealt into chunks by their first end, the pairs of a common one into several; a text goes to each chunk once."""
    total = pairs.count()
    common = pairs.groupBy("a").agg(F.ceil(F.count("*") / CHUNK).alias("parts"))
    place = F.xxhash64("a", F.pmod(F.xxhash64("b"), F.col("parts")))
    dealt = persisted(pairs.join(common, "a").select("a", "b", F.pmod(place, F.lit(1 + total // CHUNK)).alias("chunk")))
    ends = [dealt.select(F.col("chunk").alias("to"), F.col(end).alias("doc")) for end in "ab"]
    wanted = ends[0].unionByName(ends[1]).distinct().join(texts, "doc").select("to", "doc", "text")

    def check(pairs: pd.DataFrame, held: pd.DataFrame) -> pd.DataFrame:
        of: dict[int, list] = {}
        for doc, text in zip(held["doc"], held["text"], strict=True):
            of.setdefault(doc, []).append(weights(text, idf.value))
        near = [max((similarity(x, y) for x in of.get(a, ()) for y in of.get(b, ())), default=0.0) >= similar for a, b in zip(pairs["a"], pairs["b"], strict=True)]
        return pairs.loc[near, ["a", "b"]]

    return dealt.groupBy("chunk").cogroup(wanted.groupBy("to")).applyInPandas(check, "a long, b long")


def open_pairs(x: pd.DataFrame, y: pd.DataFrame, band: int, least: int) -> tuple[np.ndarray, np.ndarray]:
    """Candidate pairs of classes x outside the bucket's largest component and y, of different components; not those that share an earlier band, which meet there."""
    sx, sy = signatures(x["sig"]), signatures(y["sig"])
    agree, earlier = np.zeros((len(sx), len(sy)), np.uint8), np.zeros((len(sx), len(sy)), bool)
    for t in range(BANDS):
        whole = np.ones((len(sx), len(sy)), bool)
        for r in range(t * ROWS, (t + 1) * ROWS):
            same = sx[:, r, None] == sy[None, :, r]
            agree += same
            whole &= same
        if t < band:
            earlier |= whole
    # two classes outside the largest component meet once
    once = ~y["outside"].to_numpy().astype(bool)[None, :] | (x["doc"].to_numpy()[:, None] < y["doc"].to_numpy()[None, :])
    return np.nonzero((agree >= least) & ~earlier & once & (x["part"].to_numpy()[:, None] != y["part"].to_numpy()[None, :]))


PLACE = ["band", "key", "low", "high"]


def open_rows(batches, least: int):
    """Pairs (a, b) left to verify; or, with nulls there, the place of a pair of blocks that has too many to list."""
    for batch in whole_groups(batches, PLACE):
        keys = batch[PLACE].to_numpy()
        starts = np.flatnonzero(np.append(True, (keys[1:] != keys[:-1]).any(axis=1)))
        out = []
        for at, end in zip(starts, np.append(starts[1:], len(batch)), strict=True):
            group = batch.iloc[at:end]
            first = group["first"].to_numpy().astype(bool)
            x, y = group[first], group[~first]
            if not len(x) or not len(y):
                continue
            i, j = open_pairs(x, y, int(keys[at, 0]), least)
            if len(i) > CROWD * len(group):
                out.append(pd.DataFrame({"a": [pd.NA], "b": [pd.NA]} | {k: [v] for k, v in zip(PLACE, keys[at], strict=True)}))
            elif len(i):
                a, b = x["doc"].to_numpy()[i], y["doc"].to_numpy()[j]
                out.append(pd.DataFrame({"a": np.minimum(a, b), "b": np.maximum(a, b)} | dict.fromkeys(PLACE, 0)))
        if out:
            yield pd.concat(out, ignore_index=True).astype({"a": "Int64", "b": "Int64"} | dict.fromkeys(PLACE, "int64"))


def crowd_links(group: pd.DataFrame, idf: np.ndarray, similar: float, least: int) -> pd.DataFrame:
    """Links (a, b) of one pair of blocks that join its components; pairs that links found here have joined aren't compared."""
    first = group["first"].to_numpy().astype(bool)
    x, y = group[first].reset_index(drop=True), group[~first].reset_index(drop=True)
    left, right = open_pairs(x, y, int(group["band"].iloc[0]), least)
    names = np.concatenate((x["part"].to_numpy(), y["part"].to_numpy()))
    label = np.unique(names, return_inverse=True)[1]
    mine, theirs = [weights(t, idf) for t in x["text"]], [weights(t, idf) for t in y["text"]]
    n = np.array([len(s) for s, _ in theirs])
    starts, w = np.cumsum(n) - n, np.concatenate([v for _, v in theirs])
    codes_of, codes = np.unique(np.concatenate([s for s, _ in theirs]), return_inverse=True)
    sums, own, found = np.array([v.sum() for _, v in theirs]), np.zeros(len(codes_of)), []
    cuts = np.searchsorted(left, np.arange(len(x) + 1))
    for i, (s, v) in enumerate(mine):
        others = right[cuts[i] : cuts[i + 1]]
        others = others[label[len(x) + others] != label[i]]
        total = v.sum()
        others = others[np.minimum(total, sums[others]) >= (similar - 1e-9) * np.maximum(total, sums[others])]
        if not len(others):
            continue
        at = np.searchsorted(codes_of, s).clip(max=len(codes_of) - 1)
        hit = codes_of[at] == s
        own[at[hit]] = v[hit]
        for k in range(0, len(others), 128):
            some = others[k : k + 128]
            begin = np.cumsum(n[some]) - n[some]
            where = np.repeat(starts[some] - begin, n[some]) + np.arange(n[some].sum())
            least_w = np.add.reduceat(np.minimum(own[codes[where]], w[where]), begin)
            for j in some[least_w >= (similar - 1e-9) * (total + sums[some] - least_w)]:
                if label[len(x) + j] != label[i] and similarity(mine[i], theirs[j]) >= similar:
                    a, b = int(x["doc"][i]), int(y["doc"][j])
                    found.append((min(a, b), max(a, b)))
                    label[label == label[len(x) + j]] = label[i]
        own[at[hit]] = 0
    released()
    return pd.DataFrame(found, columns=["a", "b"]).astype("int64")


def left_open(bands: DataFrame, signed: DataFrame) -> DataFrame:
    """Rows of buckets that hold several components, dealt for open_rows: by pairs of blocks of the classes outside the largest component (first) and of all classes."""
    per = bands.groupBy("band", "key", "part").agg(F.count("*").alias("n"))
    many = per.groupBy("band", "key").agg(F.count("*").alias("parts"), F.max_by("part", F.struct("n", "part")).alias("largest")).where("parts > 1").drop("parts")
    rows = persisted(bands.join(many, ["band", "key"]).withColumn("outside", F.col("part") != F.col("largest")).drop("largest").join(signed.select("doc", "sig", "chars"), "doc"))
    blocks = lambda which: F.ceil(F.greatest(F.count_if(which) / BLOCK, F.sum(F.when(which, F.col("chars")).otherwise(0)) / BLOCK_CHARS)).cast("int")
    dealt = rows.join(rows.groupBy("band", "key").agg(blocks(F.col("outside")).alias("lows"), blocks(F.lit(True)).alias("highs")), ["band", "key"]).drop("chars")
    block = lambda n, seed: F.pmod(F.xxhash64("doc", "band", F.lit(seed)), n).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), n - 1))
    x = dealt.where("outside").withColumn("low", block(F.col("lows"), 1)).withColumn("high", every(F.col("highs"))).withColumn("first", F.lit(True))
    y = dealt.withColumn("high", block(F.col("highs"), 2)).withColumn("low", every(F.col("lows"))).withColumn("first", F.lit(False))
    return x.unionByName(y).drop("lows", "highs")


def classes(docs: DataFrame, similar: float = SIMILAR, id_col="doc_id", text_col="text", rounds: int = 2) -> DataFrame:
    """(doc, class_id) of the ids that are not alone, the smallest id of their class included."""
    spark = docs.sparkSession
    bounded_batches(spark)
    texts = docs.select(F.col(id_col).cast("long").alias("doc"), F.col(text_col).alias("text")).where("doc is not null and text is not null")
    idf = spark.sparkContext.broadcast(inverse_frequencies(texts))
    signed = persisted(texts.mapInPandas(lambda b: signature_rows(b, idf.value), "doc long, same binary, bands array<long>, sig binary, chars long"))
    heads = persisted(signed.groupBy("same").agg(F.min("doc").alias("head"), F.max("doc").alias("last")))
    equal = signed.select("doc", "same").join(heads.where("last > head"), "same").where("doc <> head").select(F.col("doc").alias("a"), F.col("head").alias("b"))
    heads_only = signed.join(heads.select("same", "head"), "same").where("doc = head").select("doc", F.posexplode("bands").alias("band", "key")).distinct()
    shared = heads_only.groupBy("band", "key").agg(F.count("*").alias("n")).where("n > 1").select("band", "key")
    bands = persisted(heads_only.join(shared, ["band", "key"]))
    if bands.isEmpty():
        return _named(components(equal))
    inside = persisted(bands.select("doc").distinct())
    few = inside.limit(MOST_ENDS + 1).count() <= MOST_ENDS
    held = lambda df: df.join(F.broadcast(inside) if few else inside, "doc", "left_semi")
    # of an id with several texts, the signatures of each
    signed = persisted(held(signed.select("doc", "same", "sig", "chars")).dropDuplicates(["doc", "same"]).select("doc", "sig", "chars"))
    texts = persisted(held(texts))
    if texts.count() > inside.count():  # rows that repeat an id
        texts = persisted(texts.distinct())
    links, compared, parts = equal, None, None
    for k in range(rounds):
        pairs = forest_pairs(labelled(bands, parts), signed, k)
        pairs = persisted(pairs if compared is None else pairs.join(compared, ["a", "b"], "left_anti"))
        if pairs.isEmpty():
            break
        compared = pairs if compared is None else compared.unionByName(pairs)
        found = persisted(verified(pairs, texts, idf, similar))
        if k and found.isEmpty():
            break
        links = links.unionByName(found)
        parts = persisted(components(links))
    parts = persisted(components(links)) if parts is None else parts
    rows = persisted(left_open(labelled(bands, parts), signed))
    if rows.isEmpty():
        return _named(parts)
    left = persisted(rows.repartition(*PLACE).sortWithinPartitions(*PLACE).mapInPandas(lambda b: open_rows(b, AGREE), "a long, b long, " + ", ".join(f"{k} long" for k in PLACE)))
    pairs = left.where("a is not null").select("a", "b").distinct()
    pairs = persisted(pairs if compared is None else pairs.join(compared, ["a", "b"], "left_anti"))
    last = persisted(verified(pairs, texts, idf, similar))
    crowds = left.where("a is null").select(*PLACE)
    if not crowds.isEmpty():
        inner = rows.join(crowds, PLACE, "left_semi").join(texts, "doc")
        last = last.unionByName(persisted(inner.groupBy(*PLACE).applyInPandas(lambda g: crowd_links(g, idf.value, similar, AGREE), "a long, b long")))
    return _named(parts if last.isEmpty() else components(links.unionByName(last)))


def _named(parts: DataFrame) -> DataFrame:
    return parts.select(F.col("id").alias("doc"), F.col("component").alias("class_id"))


def dedup(docs: DataFrame, similar: float = SIMILAR, id_col="doc_id", text_col="text") -> DataFrame:
    """docs with the class of each (its own id if alone) and whether it is the one that stays."""
    found = persisted(classes(docs, similar, id_col, text_col).select(F.col("doc").alias("_class_doc"), F.col("class_id").alias("_class_id")))
    if found.limit(MOST_ENDS + 1).count() <= MOST_ENDS:
        found = F.broadcast(found)
    plain = docs.select(*[c for c in docs.columns if c not in ADDED])
    joined = plain.join(found, plain[id_col] == F.col("_class_doc"), "left").withColumn("class_id", F.coalesce(F.col("_class_id"), F.col(id_col).cast("long")))
    return joined.withColumn("kept", F.col("class_id").eqNullSafe(F.col(id_col).cast("long"))).drop("_class_doc", "_class_id")


def op5_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return dedup(docs).select("doc_id", "class_id", "kept")
