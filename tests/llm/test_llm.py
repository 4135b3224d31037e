"""Corpus operators against brute force, exact round trips and held-out labels; nulls, empties, repeats and clashing names."""

import collections
import hashlib
import math
import zlib

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from bicores.llm import attention, components, fingerprint, language, lm, minhash, mixing, packing, quality, registry, sitestyle, substring, vectors
from bicores.llm.store import persisted

ODD = [(1, "", "en", "a"), (2, None, None, None), (3, "x" * 200_000, "en", "a"), (4, "  \n ", "fr", "b"), (5, "one two. One two three four five six seven.", "en", "b"), (5, "one two. One two three four five six seven.", "en", "b"), (None, "no id here at all, really none", "de", None)]


@pytest.fixture(scope="module")
def docs(spark, small):
    return spark.read.parquet(f"{small}/documents.parquet").cache()


@pytest.fixture(scope="module")
def texts(small):
    return dict(duckdb.sql(f"SELECT doc_id, text FROM '{small}/documents.parquet'").fetchall())


@pytest.fixture(scope="module")
def odd(spark):
    extra = "size long, copies long, kept boolean, text_key string, score double, class_id long, removed string, split long"
    rows = [(*r, 1, 2, True, "k", 0.5, 7, "r", 3) for r in ODD]
    return spark.createDataFrame(rows, f"doc_id long, text string, lang string, source string, {extra}")


@pytest.fixture(scope="module")
def empty(odd):
    return odd.where("false")


def test_mix_matches_sql(spark, small):
    c = duckdb.connect()
    c.execute(f"CREATE VIEW documents AS SELECT * FROM '{small}/documents.parquet'")
    got = mixing.op2_mix(spark, small).toPandas().sort_values("doc_id").reset_index(drop=True)
    wanted = c.execute(registry.ORACLES["op2_mix"]).df().sort_values("doc_id").reset_index(drop=True)[list(got.columns)]
    assert got.equals(wanted)


def test_mix_of_odd_rows(odd, empty):
    got = mixing.mix(odd).select("doc_id", "size", "source_size", "target", "copies").collect()
    assert len(got) == len(ODD) and all(r["copies"] <= 2 for r in got) and {r["size"] for r in got if r["doc_id"] in (1, 2, 4)} == {0}
    assert abs(sum({r["source_size"]: r["target"] for r in got}.values()) - 1.5 * sum(r["size"] for r in got)) < 1e-6
    assert mixing.mix(empty).count() == 0 and mixing.emit(mixing.mix(odd), odd.columns).columns == odd.columns


def test_targets_level_out(spark):
    sizes = spark.createDataFrame([("a", 10), ("b", 1000), ("c", 1000), (None, 5)], "source string, source_size long")
    t = {r["source"]: r["target"] for r in mixing.targets(sizes).collect()}
    assert t["a"] == 20 and t[None] == 10 and abs(sum(t.values()) - 1.5 * 2015) < 1e-9 and abs(t["c"] / t["b"] - 2) < 1e-9


def test_packing_round_trip(docs, texts, odd, empty):
    ids = packing.encoder(None)
    whole = {i: np.array([*ids.tokenizer.encode(t, add_special_tokens=False).ids, 1], "<u4") for i, t in texts.items()}
    pieces = packing.pack(docs).toPandas()
    for doc, group in pieces.sort_values("start").groupby("doc_id"):
        at = 0
        for p in group.itertuples():
            assert p.start == at and p.doc_tokens == len(whole[doc])
            assert zlib.crc32(whole[doc][at : at + p.length].tobytes()) == p.ids_crc32
            at += p.length
        assert at == len(whole[doc])
    for _, group in pieces.sort_values("offset").groupby("sequence_id"):
        assert (group["offset"].to_numpy() == np.cumsum(group["length"]) - group["length"]).all() and group["length"].sum() in {2**k for k in range(12)}
    assert packing.pack(odd).toPandas().groupby("doc_id", dropna=False)["length"].sum()[2] == 1
    assert packing.pack(empty).count() == 0


def test_best_fill_is_optimal():
    rng = np.random.default_rng(0)
    for _ in range(100):
        lengths, capacity = rng.integers(1, 40, 8).tolist(), int(rng.integers(20, 120))
        sums = {0}
        for x in lengths:
            sums |= {s + x for s in sums}
        got = packing.best_fill(collections.Counter(lengths), capacity)
        assert sum(got) == max(s for s in sums if s <= capacity) and not collections.Counter(got) - collections.Counter(lengths)


def test_substring_matches_brute_force(docs, texts, odd, empty):
    seen, wanted = set(), {}
    for i in sorted(texts):
        kept, at = [], 0
        for s, e, n in substring.unit_spans(texts[i]):
            if n in seen:
                kept.append(texts[i][at:s])
                at = e
            seen.add(n)
        wanted[i] = "".join(kept) + texts[i][at:]
    got = substring.dedup(docs)
    assert got.columns == [*docs.columns, "removed"] and {r["doc_id"]: r["text"] for r in got.collect()} == wanted
    rows = substring.dedup(odd).collect()
    assert len(rows) == len(ODD) and {r["text"] for r in rows if r["doc_id"] == 5} == {ODD[4][1]} and [r["text"] for r in rows if r["doc_id"] == 2] == [None]
    assert substring.dedup(empty).count() == 0


def test_substring_units_cover_texts():
    for unit in substring.UNITS:
        for text in ("a b c d e f g. h\n\ni j", "", "...", "one\ntwo three four five six seven\n\n\n"):
            assert "".join(m.group() for m in substring.UNITS[unit].finditer(text)) == text


def test_short_lines_go_by_signs_and_unspaced_text_counts(spark):
    line = "\u8fd9\u662f\u4e00\u4e2a\u6ca1\u6709\u7a7a\u683c\u7684\u957f\u53e5\u5b50" * 4 + "\u3002"
    rows = [(1, f"First words of one.\n{line}\nshort line"), (2, f"Other words of two.\n{line}\nshort line"), (3, line + line)]
    got = {r["doc_id"]: (r["text"], [tuple(x) for x in r["removed"] or ()]) for r in substring.dedup(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[1] == (rows[0][1], []) and got[2][0] == "Other words of two.\nshort line" and got[3][0] == ""
    assert "".join(rows[1][1][s:e] for s, e in got[2][1]) == line + "\n" and got[3][1] == [(0, len(line)), (len(line), 2 * len(line))]


def test_many_cuts_take_linear_time(spark):
    """A text of 60,000 pieces: half of its units stand in an earlier document."""
    import time

    units = [f"\u00e9 unit {i} of one two three four five." for i in range(60_000)]
    df = spark.createDataFrame([(1, "\n".join(units[::2])), (2, "\n".join(units) + "\n")], "doc_id long, text string")
    began = time.perf_counter()
    got = {r["doc_id"]: r["text"] for r in substring.dedup(df).collect()}
    assert got[2] == "".join(u + "\n" for u in units[1::2]) and time.perf_counter() - began < 60


def test_lines_and_paragraphs(spark):
    rows = [(1, "a b c d e f. g\n\nnew one here with six words. tail"), (2, "A  b c d e f. g\nnew one here with six words. else"), (3, "a b c d e f. g\n\nnew one here with six words. tail")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    by = {u: [r["text"] for r in substring.dedup(df, u).orderBy("doc_id").collect()] for u in ("line", "paragraph", "sentence")}
    assert by["line"][:2] == [rows[0][1], "new one here with six words. else"] and by["line"][2] == ""
    assert by["paragraph"] == [rows[0][1], rows[1][1], ""]
    assert by["sentence"][0] == rows[0][1] and by["sentence"][1].endswith("else") and "new one" not in by["sentence"][1]


def test_shared_passage_is_cut_once(spark):
    passage = " ".join(f"The word{i} of passage number {i} stands in every single one of them." for i in range(8))
    rows = [(i, f"Own start {i} of document {i} goes on {passage} and ends with its own close {i} here.") for i in range(4)]
    got = {r["doc_id"]: r["text"] for r in substring.dedup(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[0] == rows[0][1] and all("word3 of" not in got[i] and f"close {i}" in got[i] for i in (1, 2, 3))


def test_quality(spark, small, odd, empty):
    got = quality.op4_quality(spark, small).toPandas()
    labels = duckdb.sql(f"SELECT doc_id, quality FROM '{small}/labels.parquet'").df()
    held = got.merge(labels).query("held_out")
    assert got["score"].between(0, 1).all() and (held["predicted"] == held["quality"]).mean() > 0.95
    assert all(bool(r.held_out) == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in got.itertuples())
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(9)] + [(3, None, None), (None, 1, 0)], "doc_id long, quality int, toxic int")
    assert quality.scored(odd, quality.fit(odd, labels)).where("score between 0 and 1").count() == len(ODD)
    assert quality.scored(empty, quality.fit(empty, labels.where("false"))).count() == 0


def test_language(spark, small, docs, odd, empty):
    got = language.op10_language(spark, small).toPandas().merge(docs.select("doc_id", "lang").toPandas())
    assert (got["lang_pred"] == got["lang"])[got["held_out"]].mean() > 0.97
    found = language.identified(odd, language.fit(odd)).collect()
    assert len(found) == len(ODD) and {r["lang_pred"] for r in found if r["doc_id"] in (1, 2, 4)} == {"und"}
    assert language.identified(empty, language.fit(empty)).count() == 0
    assert language.identified(odd, language.fit(empty)).where("lang_pred <> 'und'").count() == 0


def test_scores_match_brute_force(spark, docs, texts, small):
    """Sparse dot products feature by feature, from a table of the model's weights."""
    model = quality.fit(docs, spark.read.parquet(f"{small}/labels.parquet"))
    got = {r["doc_id"]: r["score"] for r in quality.scored(docs, model).collect()}
    for i in list(texts)[:150]:
        total = model[1]
        for index, value in zip(*quality.features(texts[i]), strict=True):
            total += float(model[0][index]) * value
        assert math.isclose(got[i], 1 / (1 + math.exp(-total)), rel_tol=1e-4)
    fitted = language.fit(docs)
    found = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language.identified(docs, fitted).collect()}
    for i in list(texts)[:150]:
        seen = collections.Counter()
        letters = "".join(c if c.isalpha() else " " for c in texts[i].lower())
        if not letters.strip():
            assert found[i] == ("und", 0.0)
            continue
        index, n = language.counts(texts[i])
        value = [(1 + math.log(k)) * float(fitted["idf"][j]) for j, k in zip(index, n, strict=True)]
        norm = math.sqrt(sum(v * v for v in value))
        for k in range(len(fitted["langs"])):
            seen[k] = (sum(float(fitted["weights"][k][j]) * v / norm for j, v in zip(index, value, strict=True)) + float(fitted["weights"][k][-1])) / fitted["temperature"]
        best = max(seen, key=lambda k: (seen[k], -k))
        assert found[i][0] == fitted["langs"][best] and math.isclose(found[i][1], 1 / sum(math.exp(x - seen[best]) for x in seen.values()), rel_tol=1e-3)


def test_language_overwrites_clashing_columns(odd):
    found = language.identified(odd.withColumn("lang_pred", F.lit("zz")), language.fit(odd))
    assert found.columns.count("score") == found.columns.count("lang_pred") == 1
    assert found.select("lang_pred", "score").where("lang_pred = 'zz'").count() == 0 and found.columns[:4] == odd.columns[:4]


def test_minhash_matches_brute_force(docs, texts, odd, empty):
    df = np.zeros(2**minhash.DF_BITS)
    for t in texts.values():
        df[np.unique(minhash.shingles(minhash.tokens(t)) >> np.uint64(64 - minhash.DF_BITS)).astype(int)] += 1
    idf = 1 + np.log(len(texts) + 1) - np.log(df + 1)
    w = {i: minhash.weights(t, idf) for i, t in texts.items()}
    of = collections.defaultdict(list)
    for i, (s, _) in w.items():
        for x in s.tolist():
            of[x].append(i)
    root = {i: i for i in texts}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in {(v[j], v[i]) for v in of.values() for i in range(len(v)) for j in range(i)}:
        if minhash.similarity(w[a], w[b]) >= 0.8:
            x, y = sorted((find(a), find(b)))
            root[y] = x
    got = {r["doc_id"]: r["class_id"] for r in minhash.dedup(docs).collect()}
    assert sum(got[i] != find(i) for i in texts) <= 1
    rows = minhash.dedup(odd).collect()
    assert len(rows) == len(ODD) and all(r["kept"] for r in rows) and minhash.dedup(empty).count() == 0


def test_minhash_in_a_templated_crowd(spark, monkeypatch):
    rng = np.random.default_rng(4)
    words = lambda n: [f"w{x}" for x in rng.integers(0, 10**9, n)]
    template, rows = words(600), {}
    for k in range(150):
        own = words(20)
        rows[k] = " ".join(template + own)
        rows[1000 + k] = " ".join(template + own[:14] + words(6))
    df = np.zeros(2**minhash.DF_BITS)
    for t in rows.values():
        df[np.unique(minhash.shingles(minhash.tokens(t)) >> np.uint64(64 - minhash.DF_BITS)).astype(int)] += 1
    w = {i: minhash.weights(t, 1 + np.log(len(rows) + 1) - np.log(df + 1)) for i, t in rows.items()}
    pairs = {(a, b) for a in rows for b in rows if a < b and minhash.similarity(w[a], w[b]) >= 0.8}
    assert pairs == {(k, 1000 + k) for k in range(150)}
    monkeypatch.setattr(minhash, "BLOCK", 64)  # several blocks a bucket
    for crowd in (8, 0):  # pairs as a list, and inside their blocks
        monkeypatch.setattr(minhash, "CROWD", crowd)
        got = {r["doc_id"]: r["class_id"] for r in minhash.dedup(spark.createDataFrame(list(rows.items()), "doc_id long, text string")).collect()}
        assert sum(got[b] == a for a, b in pairs) >= 149 and all(got[k] == k for k in range(150))


def families(n_families: int, size: int, seed: int):
    """Texts around a common text of their family, weighted Jaccard similarities around 0.8 inside it; ids mixed."""
    rng, rows = np.random.default_rng(seed), []
    for f in range(n_families):
        text = [f"f{f}w{x}" for x in rng.integers(0, 10**6, 300)]
        for _ in range(size):
            at = rng.choice(300, int(rng.integers(2, 5)), replace=False)
            rows.append(" ".join(f"n{rng.integers(0, 10**9)}" if i in at else w for i, w in enumerate(text)))
    order = rng.permutation(len(rows))
    return {int(k): rows[i] for k, i in enumerate(order)}


def true_classes(texts: dict) -> tuple[dict, int]:
    """Components of all pairs at 0.8 or more, by comparing all with all of a family."""
    df = np.zeros(2**minhash.DF_BITS)
    for t in texts.values():
        df[np.unique(minhash.shingles(minhash.tokens(t)) >> np.uint64(64 - minhash.DF_BITS)).astype(int)] += 1
    idf = 1 + np.log(len(texts) + 1) - np.log(df + 1)
    w, root, by, links = {i: minhash.weights(t, idf) for i, t in texts.items()}, {i: i for i in texts}, collections.defaultdict(list), 0

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, t in texts.items():
        by[next(x for x in t.split() if x[0] == "f").split("w")[0]].append(i)
    for group in by.values():
        for a in group:
            for b in group:
                if a < b and minhash.similarity(w[a], w[b]) >= 0.8:
                    links += 1
                    x, y = sorted((find(a), find(b)))
                    root[y] = x
    return {i: find(i) for i in texts}, links


def test_minhash_loses_no_link_of_families(spark):
    texts = families(60, 12, 8)
    wanted, links = true_classes(texts)
    assert links > 1_000 and len(set(wanted.values())) > 60
    got = {r["doc_id"]: r["class_id"] for r in minhash.dedup(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    assert sum(got[i] != wanted[i] for i in texts) <= 3 and len(set(got.values())) - len(set(wanted.values())) <= 2


def test_spanning_forest_takes_the_nearest():
    rng = np.random.default_rng(5)
    for _ in range(30):
        n = int(rng.integers(2, 30))
        sig = rng.integers(0, 3, (n, minhash.BANDS * minhash.ROWS)).astype("<u4")
        agree = (sig[:, None] == sig[None]).sum(axis=2)
        edges = minhash.spanning(sig, 12)
        i, j = np.nonzero(np.triu(agree >= 12, 1))
        assert len(edges) == n - len(set(vectors.forest(i, j, n).tolist())) and all(agree[a, b] >= 12 for a, b in edges)
        e = np.array(edges).reshape(-1, 2)
        assert (vectors.forest(e[:, 0], e[:, 1], n) == vectors.forest(i, j, n)).all()


def test_samples_estimate_weighted_jaccard():
    rng, errors = np.random.default_rng(1), []
    for _ in range(300):
        a = rng.integers(0, 2**63, 300).astype(np.uint64) * np.uint64(2)
        b = np.concatenate([a[:200], rng.integers(0, 2**63, 100).astype(np.uint64)])
        wa, wb = rng.integers(1, 5, 300) * 1.7, rng.integers(1, 5, 300) * 1.7
        i, j = np.argsort(a), np.argsort(b)
        x, y = (a[i], wa[i]), (b[j], wb[j])
        errors.append((minhash.samples(*x) == minhash.samples(*y)).mean() - minhash.similarity(x, y))
    assert abs(np.mean(errors)) < 0.02 and np.std(errors) < 0.12


def test_gamma_quantiles():
    x, log_x = minhash.gamma_quantiles()
    p = 1 - (1 + x.astype(float)) * np.exp(-x.astype(float))
    assert np.abs(p - (np.arange(2**16) + 0.5) / 2**16).max() < 1e-4 and np.allclose(np.exp(log_x), x, rtol=1e-4)


def test_components(spark):
    rng = np.random.default_rng(2)
    pairs = [(int(a), int(b)) for a, b in rng.integers(0, 60, (45, 2))] + [(100 + i, 101 + i) for i in range(30)] + [(None, 3), (5, 5)]
    root = {}
    find = lambda x: x if root.setdefault(x, x) == x else find(root[x])
    for a, b in pairs:
        if a is not None and a != b:
            x, y = sorted((find(a), find(b)))
            root[y] = x
    got = {r["id"]: r["component"] for r in components.components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    assert got == {x: find(x) for x in root}


def test_fingerprints(spark, small, texts, odd, empty):
    got = {r["doc_id"]: r for r in fingerprint.op6_fingerprint(spark, small).collect()}
    order, errors = sorted(texts), []
    for k, i in enumerate(order):
        t, n = texts[i], texts[order[(k + 1) % len(order)]]
        q = len(t) // 4
        e = t[: len(t) - q] + n[:q]
        assert got[i]["edited_sha256"] == hashlib.sha256(e.encode()).hexdigest() and got[i]["n_chars"] == len(t)
        x, y = collections.Counter(t.split()), collections.Counter(e.split())
        errors.append(got[i]["near_edited"] - sum((x & y).values()) / max(1, sum((x | y).values())))
    assert abs(np.mean(errors)) < 0.03 and np.std(errors) < 0.12
    by_text = collections.defaultdict(set)
    for i, t in texts.items():
        by_text[t].add(got[i]["fingerprint"])
    assert all(len(v) == 1 for v in by_text.values())
    rows = fingerprint.fingerprints(odd).collect()
    assert len(rows) == len(ODD) and {r["fingerprint"] for r in rows if r["doc_id"] in (1, 2)} == {"f" * 6 * fingerprint.SAMPLES}
    assert fingerprint.fingerprints(empty).count() == 0


def test_language_model(spark, small, texts, odd, empty):
    got = lm.op7_lm(spark, small).toPandas()
    counts = collections.Counter()
    for i, t in texts.items():
        if zlib.crc32(str(i).encode()) % 7 != 2:
            counts.update([*lm.words_of(t), lm.END])
    total, distinct = sum(counts.values()), len(counts)
    for r in got.itertuples():
        words = [*lm.words_of(texts[r.doc_id]), lm.END]
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(words), sum(counts[w] > 0 for w in words), total)
        assert math.isclose(r.base_score, sum(math.log10((counts[w] + 1) / (total + distinct + 1)) for w in words), rel_tol=1e-9)
    held = got.query("held_out")
    assert held["score"].sum() > held["base_score"].sum() and (held["score"] > held["base_score"]).mean() > 0.9
    rows = lm.scores(odd).collect()
    assert len(rows) == len(ODD) and all(math.isfinite(r["score"]) and r["score"] < 0 for r in rows)
    assert lm.scores(empty).count() == 0


def test_language_model_learns_from_long_texts(spark, monkeypatch):
    rows = [(i, " ".join(["red green blue tea"] * 1_500)) for i in range(12)]
    assert all(len(t) > lm.LONGEST for _, t in rows) and all(len(p) <= lm.LONGEST for p, _ in lm.passages(rows[0][1]))
    assert "".join(p for p, _ in lm.passages(rows[0][1])) == rows[0][1]
    monkeypatch.setattr(lm, "TRAINER_CHARS", 150_000)  # several trainers
    seen = []
    fit = lm.fitted_weight
    monkeypatch.setattr(lm, "fitted_weight", lambda drawn, *a: seen.append((drawn.select("trainer").distinct().count(), fit(drawn, *a))) or seen[-1][1])
    got = lm.scores(spark.createDataFrame(rows, "doc_id long, text string")).toPandas()
    assert seen[0][0] > 1 and seen[0][1] > 0.5
    assert (got["score"] / got["n_tokens"] > -0.3).all() and (got["score"] > got["base_score"]).all()


def test_language_model_learns_from_every_row(spark, monkeypatch):
    """Each learning text is learned from as often as any other, and every one counts for the weight."""
    rows = [(i, f"number {i} " + "red green blue tea " * (i % 7)) for i in range(300)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    learned = [t for i, t in rows if zlib.crc32(str(i).encode()) % 7 != 2]
    context = spark.sparkContext
    types, texts_seen, scored = context.accumulator(0), context.accumulator(0), []
    fitted, passages_of, fit = lm.fitted, lm.passages_of, lm.fitted_weight

    def counted(batches, *a):
        done = fitted(batches, *a)
        types.add(done.targets)
        return done

    def watched(batches):
        for batch in batches:
            texts_seen.add(len(batch))
            yield from passages_of([batch])

    monkeypatch.setattr(lm, "fitted", counted)
    monkeypatch.setattr(lm, "passages_of", watched)
    monkeypatch.setattr(lm, "fitted_weight", lambda table: scored.append(table) or fit(table))
    got = lm.scores(df).toPandas()
    assert len(got) == 300 and texts_seen.value == len(learned)
    assert types.value == sum(len(i) for t in learned for i in lm.subwords([*lm.words_of(t), lm.END], None))
    # the weight's likelihoods are those of all learning rows
    counts = collections.Counter(w for t in learned for w in [*lm.words_of(t), lm.END])
    below, low = sum(counts.values()) + len(counts) + 1, np.zeros(len(lm.GRID))
    for r in scored[0].where("likelihoods is not null").collect():
        low += r["likelihoods"]
    network = got[~got["held_out"]]["attention_score"].sum() * math.log(10)
    base = sum(math.log(max(counts[w], 1) / below) for t in learned for w in [*lm.words_of(t), lm.END])
    assert (low >= lm.GRID * network + (1 - lm.GRID) * base - 1e-6).all()  # a mixture's logarithm is above the mixed logarithms
    n_tokens = sum(len(lm.words_of(t)) + 1 for t in learned)
    assert (low <= n_tokens * 1e-9).all() and low.argmax() == int(abs(lm.GRID - fit(scored[0])).argmin())


def test_sums_of_logarithms():
    rng = np.random.default_rng(3)
    p, firsts = rng.random(500) * 1e-11, np.array([0, 1, 2, 40, 41, 300])
    assert np.allclose(lm.log_sums(p, firsts), np.add.reduceat(np.log(p), firsts))


@pytest.fixture(scope="module")
def model(texts):
    """A model of 60 documents, made without Spark; and its word counts."""
    docs = [[*lm.words_of(texts[i]), lm.END] for i in sorted(texts)[:60]]
    counts = collections.Counter(w for d in docs for w in d)
    words = list(counts)
    batch = pd.DataFrame({"c": [counts[w] for w in words], "ids": [x.tobytes() for x in lm.subwords(words, None)]})
    pairs = lambda frame: zip(frame.iloc[:, 0], frame.iloc[:, 1], strict=True)
    tables = lm.make_tables(pairs(next(lm.code_counts([batch]))), lambda of: pairs(next(lm.successor_counts([batch], of))))
    group = pd.DataFrame({"trainer": 0, "place": range(60), "text": [texts[i] for i in sorted(texts)[:60]], "last": True})
    return {"tables": tables, "net": lm.fit_network(next(lm.encoded([group], tables["type_of"], None)), tables, part=(0, 5)), "total": sum(counts.values()), "distinct": len(counts), "weight": 0.6}, counts


def test_probabilities_of_all_words_sum_to_one_at_most(model, texts):
    model, counts = model
    words = [w for w in counts if w]
    # words that begin alike, other marks after them, and words never seen
    words = list({*words, *(w.strip(b".,") for w in words), *(w + b"," for w in words), *(w + b"." for w in words), *(w + b"ing" for w in words), b"qzx", b"7", b"77", "\u4e2d".encode()} - {b""}) + [lm.END]
    for context in (lm.words_of(texts[3])[:1], lm.words_of(texts[3])[:40], [b"unseen9"], [b"the,"] * 20):
        network = [lm.word_log_probabilities([lm.subwords([*context, *([w, lm.END] if w else [w])], None) for w in words[i : i + 2_000]], model) for i in range(0, len(words), 2_000)]
        at = lambda n, some: np.cumsum([len(context) + (2 if w else 1) for w in some]) - [2 if w else 1 for w in some]
        found = np.concatenate([x[at(x, words[k * 2_000 : (k + 1) * 2_000])] for k, x in enumerate(network)])
        base = np.array([(counts[w] + 1) / (model["total"] + model["distinct"] + 1) if counts[w] else 0.0 for w in words])
        mass = np.exp(found).sum()
        assert 0.1 < mass <= 1 + 1e-6 and (0.6 * np.exp(found) + 0.4 * base).sum() <= 1 + 1e-6


def test_network_scores_match_brute_force(model, texts):
    """Each place on its own, by plain loops in double precision."""
    model, _ = model
    net, t = {k: w.astype(float) for k, w in model["net"].items()}, model["tables"]
    docs = [[*lm.words_of(texts[i])[:n], lm.END] for i, n in ((5, 0), (7, 3), (9, 70))]
    got = iter(lm.word_log_probabilities([lm.subwords(d, None) for d in docs], model))
    for doc in docs:
        ids = [(int(x) + (lm.ALL_IDS if k else 0), j) for j, w in enumerate(lm.subwords(doc, None)) for k, x in enumerate(w)]
        types = [int(t["type_of"][c]) for c, _ in ids]
        seen, wanted = [lm.N_TYPES, *types], np.zeros(len(doc))
        for p, (code, word) in enumerate(ids):
            first = p // attention.TARGETS * attention.TARGETS - attention.CONTEXT
            x = [seen[i] if i >= 0 else lm.N_TYPES + 1 for i in range(first, p + 1)]
            e = net["E"][x] + net["P"][: len(x)]
            a = np.exp((e[-1] @ net["Wq"]) @ (e @ net["Wk"]).T / attention.DIM**0.5)
            h = e[-1] + (a / a.sum()) @ (e @ net["Wv"]) @ net["Wo"]
            h = h + np.maximum(h @ net["W1"] + net["b1"], 0) @ net["W2"]
            row = t["follow"][types[p - 1] if p else lm.TEXT_START].astype(float) * np.exp(h @ net["Wc"] + net["bc"])[t["cls"]]
            begins = t["class_kind"][t["cls"]] == 0
            if code < lm.ALL_IDS:
                if word:
                    wanted[word - 1] += math.log(row[begins].sum() / row.sum())
                wanted[word] += math.log(row[types[p]] / row[begins].sum()) + t["inside"][code]
            else:
                wanted[word] += math.log(row[types[p]] / row.sum()) + t["inside"][code]
        assert np.allclose([next(got) for _ in doc], wanted, atol=2e-3)


def test_attention_is_causal_and_scores_each_token_once():
    net, rng = attention.init(20), np.random.default_rng(0)
    streams = [rng.integers(0, 20, n) for n in (1, 5, 16, 17, 32, 33, 90)]
    x, keep = attention.windows(20, streams)
    assert keep.sum() == sum(map(len, streams))
    y = x.copy()
    y[:, -1] = (y[:, -1] + 1) % 20
    assert np.allclose(attention.block(net, x)[0][:, :-1], attention.block(net, y)[0][:, :-1])
    assert np.allclose(attention.block(net, x)[0], attention.block(net, x, attention.projected(net))[0], atol=1e-5)
    inputs = np.concatenate([[20, *s[:-1]] for s in streams])
    assert (x[:, attention.CONTEXT :][keep] == inputs).all()


def test_every_target_sees_half_a_window():
    x, keep = attention.windows(20, [np.arange(100) % 20])
    place = attention.CONTEXT + np.tile(np.arange(attention.TARGETS), (len(x), 1))[keep]
    assert (place >= np.minimum(np.arange(100), attention.WINDOW // 2)).all()
    net = attention.init(20)
    assert net["E"].shape[1] >= 24 and net["W1"].shape[1] >= 48


def test_attention_gradients():
    rng = np.random.default_rng(0)
    net = {k: v.astype(float) for k, v in attention.init(12).items()}
    streams = [rng.integers(0, 12, 70)]
    x, keep = attention.windows(12, streams)
    cls, prior = rng.integers(0, attention.CLASSES, 12)[streams[0]], rng.random((70, attention.CLASSES))
    _, grad = attention.gradients(net, x, keep, cls, prior)
    for k in net:
        at = (int(streams[0][3]), 1) if k == "E" else tuple(0 for _ in net[k].shape)
        old, e = net[k][at], 1e-5
        net[k][at] = old + e
        up = attention.gradients(net, x, keep, cls, prior)[0]
        net[k][at] = old - e
        down = attention.gradients(net, x, keep, cls, prior)[0]
        net[k][at] = old
        assert abs((up - down) / 2 / e - grad[k][at]) < 1e-6


def test_vectors_match_brute_force(spark):
    rng = np.random.default_rng(4)
    base = rng.standard_normal((700, 16))
    near = base[:60] + rng.standard_normal((60, 16)) * 0.08
    x = np.concatenate((base, near, base[:5], [base[0]] * 40)).astype(np.float32)
    rows = [(i, v.tolist(), 0) for i, v in enumerate(x)] + [(9001, None, 0), (9002, [0.0] * 16, 0), (9003, [1.0] * 15 + [float("nan")], 1), (9004, [1.0] * 15 + [None], 1), (None, x[0].tolist(), 1), (9005, [1.0, 2.0], 1), (9006, [], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    got = {r["vec_id"]: r for r in vectors.links(df).collect()}
    y = x.astype(float)
    y /= np.linalg.norm(y, axis=1)[:, None]
    linked = y @ y.T >= 0.9
    np.fill_diagonal(linked, False)
    i, j = np.nonzero(linked)
    root = vectors.forest(i, j, len(y))
    assert len(got) == len(rows) and all(got[k]["n_links"] <= linked[k].sum() for k in range(len(y)))
    assert sum(got[k]["n_links"] for k in range(len(y))) >= 0.99 * linked.sum()
    assert sum(got[k]["component_id"] != root[k] for k in range(len(y))) <= 2
    assert all(got[k]["n_links"] == 0 for k in (9001, 9002, 9003, 9004, 9005, 9006, None))
    assert vectors.links(df.where("false")).count() == 0


def test_vectors_with_repeated_ids_and_clashing_names(spark):
    rows = [(1, [1.0, 0.0], 9, "x"), (1, [1.0, 0.0], 8, "y"), (2, [1.0, 0.1], 7, "z"), (3, [0.0, 1.0], 6, None), (3, [0.1, 1.0], 5, None), (4, [2.0, 0.0], 4, "x")]
    got = sorted(map(tuple, vectors.links(spark.createDataFrame(rows, "vec_id long, embedding array<double>, n_links long, component_id string")).collect()))
    assert got == [(1, 2, 1, True), (1, 2, 1, True), (2, 2, 1, False), (3, 0, 3, True), (3, 0, 3, True), (4, 2, 1, False)]


def test_vectors_in_blocks_of_a_bucket(spark, monkeypatch):
    rng = np.random.default_rng(6)
    x = (rng.standard_normal(12) + rng.standard_normal((400, 12)) * 0.25).astype(np.float32)
    monkeypatch.setattr(vectors, "BLOCK", 30)
    got = {r["vec_id"]: r["n_links"] for r in vectors.links(spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")).collect()}
    y = x.astype(float) / np.linalg.norm(x.astype(float), axis=1)[:, None]
    n = (y @ y.T >= 0.9).sum(axis=1) - 1
    assert n.sum() > 10_000 and all(got[i] <= n[i] for i in got) and sum(got.values()) >= 0.998 * n.sum()


def test_groups_are_whole_across_batches():
    rng = np.random.default_rng(3)
    rows = np.sort(rng.integers(0, 9, 200))
    whole = pd.DataFrame({"k": rows, "x": np.arange(200)})
    for size in (1, 7, 50, 500):
        parts = list(vectors.whole_groups((whole.iloc[i : i + size] for i in range(0, 200, size)), ["k"]))
        assert pd.concat(parts, ignore_index=True).equals(whole) and sum(p["k"].nunique() for p in parts) == 9


def test_main_text(spark, small):
    page = "<html><body><nav><a>Menu</a></nav><header>Site</header><article><h1>T &amp; U</h1><p>One  <b>two<br>three<p>four<script>x</script></article><aside>side</aside><footer>f</footer>"
    rows = [(1, "http://a.b/1", page), (2, "http://a.b/2", None), (3, None, ""), (4, "odd", "plain <i>text</i>"), (5, "http://a.b/1", page), (6, "http://c.d/", "<div class='comments'><article>no</article></div><div><p>yes")]
    got = {r["page_id"]: r["text"] for r in sitestyle.main_texts(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got == {1: "T & U\n\nOne two three\n\nfour", 2: "", 3: "", 4: "plain text", 5: "T & U\n\nOne two three\n\nfour", 6: "yes"}
    pages = spark.read.parquet(f"{small}/pages.parquet")
    one, two = (sitestyle.main_texts(pages, most_low=n).select("page_id", "text").collect() for n in (10**6, -1))
    assert sorted(one) == sorted(two) and len(one) == pages.count() and all("<" not in r["text"] or "&" in r["text"] for r in one)


def test_main_text_of_empty_and_clashing_tables(spark):
    rows = [(1, "http://a.b/1", "<p>x</p>", "old", 3, 4), (None, None, None, None, None, None)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, text string, host long, path long")
    out = sitestyle.main_texts(df)
    assert sorted(out.columns) == sorted(df.columns) and {r["page_id"]: r["text"] for r in out.collect()} == {1: "x", None: ""}
    assert out.where("host = 3").count() == 1 and sitestyle.main_texts(df.where("false")).count() == 0


def test_pages_without_end_tags_and_with_odd_classes():
    texts = lambda html: [t for t, _ in sitestyle.Page(html).blocks]
    assert texts("<html><head><title>t</title><body><p>hello</p>") == ["hello"] and texts("<title>t</title><p>a") == ["a"]
    assert texts("a < b <1> <p title='x>y'>c") == ["a < b <1>", "c"] and texts("<svg>open") == ["open"] and texts("x<script>never ends") == ["x"]
    page = sitestyle.Page("<article><header><h1>Head</h1></header><div class='comment-free legal-story'>kept</div><div id=related-work>kept too</div><div class='share-bar'>gone</div><p class=ad>gone</p></article>")
    assert [t for t, e in page.blocks if page.prior(e) >= sitestyle.THRESHOLD] == ["Head", "kept", "kept too"]


def test_pages_are_parsed_in_linear_time():
    import time

    for part in ("<a ", "<div>", "<center>", "<svg>", '<a title="', "<li>", "</p>", "<", "<a 'x>\"", "<!--", "<p><b>x</div>"):
        began = time.perf_counter()
        assert sitestyle.Page("<p>hello " + part * 20_000).blocks[0][0].startswith("hello")
        assert time.perf_counter() - began < 2, part


def site():
    """Pages of a host with shared and own blocks in and around an article, and of a host of two pages."""
    rows = []
    for i in range(14):
        inside = f"<h1>Title {i}</h1><p>Own words {i * 13} of page {i}</p><p>Copied flow</p><div class='box'>Same box everywhere</div><div class='box'>Box of page {i}</div><div class='note-share'>Please share {'' if i % 2 else i}</div>"
        shell = f"<div class='strip'>All rights of everyone here</div><nav>Menu {i}</nav>"
        rows.append((i, f"http://h.x/{i}", f"<body>{shell}<article>{inside}</article><div>Beside {i}</div></body>" if i % 7 else f"<body>{shell}<div class='story'><p>Story {i}</p><p>Line {i * i}</p></div></body>"))
    return rows + [(100 + i, f"http://two.x/{i}", "<body><div class='strip'>All rights</div><p>Same on both</p></body>") for i in range(2)]


def test_style_tree_matches_brute_force(spark):
    """Importances from the definition, page by page in plain loops."""
    rows, low = site(), collections.defaultdict(set)
    hosts = collections.defaultdict(list)
    for _, url, html in rows:
        hosts[sitestyle.host_of(url)].append(sitestyle.Page(html).features())
    for host, pages in hosts.items():
        for path in {f[0] for p in pages for f in p}:
            here = [[f for f in p if f[0] == path] for p in pages]
            here = [p for p in here if p]
            m, prior, trust = sum(any(f[1] == 0 for f in p) for p in here), min(f[3] for p in here for f in p if f[1] == 0), all(f[4] for p in here for f in p if f[1] == 0)
            styles, blocks = (collections.Counter(f[2] for p in here for f in p if f[1] == kind) for kind in (0, 1))
            value = lambda x: prior * (1 if trust else x)  # noqa: B023, E731
            content = {b: 1 - math.log(min(k, m)) / math.log(m) if m >= 3 else 1.0 for b, k in blocks.items()}
            if m >= 3 and blocks:
                presentation = sum(-min(k / m, 1) * math.log(min(k / m, 1)) / math.log(m) for k in styles.values())
                mean, damp = sum(content[b] * k for b, k in blocks.items()) / sum(blocks.values()), 0.9 ** len(styles)
                measured = (1 - damp) * presentation + damp * mean
            else:
                measured = 1.0
            if value(measured) < 0.2:
                low[host].add((path, 0))
            low[host] |= {(path, b) for b, x in content.items() if value(x) < 0.2}
    wanted = {i: sitestyle.Page(html).main_text(low[sitestyle.host_of(url)]) for i, url, html in rows}
    got = {r["page_id"]: r["text"] for r in sitestyle.main_texts(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got == wanted
    # the tree decides: without it everything stays; its measures alone take the shared box, and the shared strip
    assert all(sitestyle.Page(html).main_text(()) != got[i] for i, _, html in rows if i < 100)
    assert got[1] == "Title 1\n\nOwn words 13 of page 1\n\nCopied flow\n\nBox of page 1" and got[2].endswith("Box of page 2\n\nPlease share 2")
    # a template of two pages isn't measured
    assert got[0] == "All rights of everyone here\n\nStory 0\n\nLine 0" and got[100] == "All rights\n\nSame on both"


def test_style_tree_drops_shared_blocks(spark):
    """Without an article, what a host's pages share goes, and what is their own stays."""
    rows = [(i, f"http://h.x/{i}", f"<body><div><div class='strip'>All rights of everyone here</div><div class='story'><p>Story {i} about {i * 7} things</p><p>Another {i * i} line</p></div></div></body>") for i in range(12)]
    got = {r["page_id"]: r["text"] for r in sitestyle.main_texts(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert all(got[i] == f"Story {i} about {i * 7} things\n\nAnother {i * i} line" for i in range(12))


def near_classes(texts: dict) -> dict:
    """Smallest id of each document's class, by comparing all pairs that share a shingle."""
    df = np.zeros(2**minhash.DF_BITS)
    for t in texts.values():
        df[np.unique(minhash.shingles(minhash.tokens(t)) >> np.uint64(64 - minhash.DF_BITS)).astype(int)] += 1
    idf = 1 + np.log(len(texts) + 1) - np.log(df + 1)
    w, of, root = {i: minhash.weights(t, idf) for i, t in texts.items()}, collections.defaultdict(list), {i: i for i in texts}
    for i, (x, _) in w.items():
        for h in x.tolist():
            of[h].append(i)

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in {(v[j], v[i]) for v in of.values() for i in range(len(v)) for j in range(i)}:
        if minhash.similarity(w[a], w[b]) >= 0.8:
            x, y = sorted((find(a), find(b)))
            root[y] = x
    return {i: find(i) for i in texts}


def without_repeats(texts: dict) -> dict:
    """What is left of each text once units that stand earlier are gone, document by document in id order."""
    seen, left = set(), {}
    for i in sorted(texts):
        kept, at = [], 0
        for start, end, norm in substring.unit_spans(texts[i]):
            if norm in seen:
                kept.append(texts[i][at:start])
                at = end
            seen.add(norm)
        left[i] = "".join(kept) + texts[i][at:]
    return left


def test_pipeline_matches_brute_force(spark, tiny):
    """Every stage on its own input, by other means."""
    import corpus_pipeline

    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    columns, inputs = docs.columns, [docs]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        inputs.append(persisted(stage(spark, inputs[-1], tiny)))
        assert inputs[-1].columns == columns, name
    got = [{r["doc_id"]: r["text"] for r in d.collect()} for d in inputs]
    model = quality.fit(docs, spark.read.parquet(f"{tiny}/labels.parquet"))
    assert got[1] == {i: t for i, t in got[0].items() if quality.score(t, model) >= 0.3} and 0 < len(got[1]) < len(got[0])
    assert got[2] == {i: got[1][i] for i, c in near_classes(got[1]).items() if c == i} and len(got[2]) < len(got[1])
    assert got[3] == {i: t for i, t in without_repeats(got[2]).items() if t == got[2][i] or t.strip()} and got[3] != got[2]
    assert all(r["n_chars"] == len(r["text"]) for r in inputs[3].collect() if r["text"] != got[2][r["doc_id"]])
    c, documents = duckdb.connect(), inputs[3].toPandas()  # noqa: F841 (documents is read by the SQL)
    taken = {i: n // max(s, 1) for i, s, n in c.execute(f"SELECT doc_id, size, taken FROM ({registry.ORACLES['op2_mix']})").fetchall()}
    copies = collections.Counter(r["doc_id"] for r in inputs[4].collect())
    assert all(copies[i] == n for i, n in taken.items() if got[3][i].split()) and set(got[4]) <= set(got[3])
    ids = packing.encoder(None)
    pieces = corpus_pipeline.pack_windows(spark, inputs[4], tiny).toPandas()
    assert pieces["length"].sum() == sum(len(ids.encode(r["text"])) for r in inputs[4].collect()) and pieces.groupby("sequence_id")["length"].sum().max() <= 2048
    assert corpus_pipeline.run(spark, tiny).toPandas()["length"].sum() == pieces["length"].sum()


def test_pipeline_of_odd_and_empty_tables(spark, odd, tiny):
    import corpus_pipeline

    odd = odd.withColumn("n_chars", F.length("text").cast("long"))
    for rows in (odd, odd.where("false")):
        docs = rows
        for _, stage in corpus_pipeline.STAGES[:-1]:
            docs = persisted(stage(spark, docs, tiny))
            assert docs.columns == rows.columns and docs.count() <= 2 * rows.count()
        assert corpus_pipeline.pack_windows(spark, docs, tiny).where("length <= 0").count() == 0


def test_hot_null_ids_and_texts_are_spread(spark):
    """A third of all rows without id: the language model deals rows by text too."""
    rows = [(None, f"words of row {i} here") for i in range(60)] + [(i, f"some other words {i}") for i in range(60)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    splits = df.select(F.pmod(F.xxhash64("doc_id", "text"), F.lit(8)).alias("s")).groupBy("s").count().collect()
    assert len(splits) == 8 and max(r["count"] for r in splits) < 40
    got = lm.scores(df).collect()
    assert len(got) == 120 and all(r["score"] < 0 for r in got)


def test_passages_are_encoded_as_their_words():
    """The types of a passage are those of its words in a row, the end behind the last passage."""
    type_of = (np.arange(2 * lm.ALL_IDS) % lm.N_TYPES).astype(np.int32)
    texts = pd.DataFrame({"place": [0, 1, 2, 3], "text": ["The cat, the CAT\tsat", "", "naïve Ünder 12ab!?", " "], "last": [True, True, False, False]})
    found = next(lm.encoded([texts], type_of, None))
    for text, last, types in zip(texts["text"], texts["last"], found["types"], strict=True):
        ids = lm.subwords([*lm.words_of(text), lm.END] if last else lm.words_of(text), None)
        wanted = [type_of[i + (k > 0) * lm.ALL_IDS] for w in ids for k, i in enumerate(w.tolist())]
        assert np.frombuffer(types, "<i4").tolist() == wanted
