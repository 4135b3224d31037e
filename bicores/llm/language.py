"""Language identification: sparse multinomial logistic regression on TF-IDF character n-grams, follow-the-regularised-leader with elastic net, then a temperature.

Letters are lower-cased, every run of other signs counts as one space, and n-grams of one to three characters are hashed. Document frequencies count every learning document;
the classifier is fitted on a bounded sample of them, spread over the languages, and its temperature on a part kept apart from the fit.

A text that is null or has no letter is ``und`` with score 0. Rows without a language teach nothing. Repeated rows are predicted row by row; of equal scores the language first in order wins.
Very long texts are read whole, at 16 bytes a sign. Without any learning document every prediction is ``und``; an empty table gives an empty result; other columns aren't read.
"""

from __future__ import annotations

import functools

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bicores.llm.quality import crc_mod, uniform
from bicores.llm.store import bounded_batches

BITS = 15
#: About so many documents teach the classifier, at least LEAST of each language that has them.
TRAIN_ROWS, LEAST = 4_000, 40
UNKNOWN = "und"


@functools.cache
def letters() -> np.ndarray:
    return np.fromiter((chr(i).isalpha() for i in range(0x110000)), dtype=bool, count=0x110000)


def counts(text: str | None) -> tuple[np.ndarray, np.ndarray] | None:
    """Hashed n-grams and their numbers; None if there is no letter."""
    points = np.frombuffer((text or "").lower().encode("utf-32-le"), dtype="<u4")
    is_letter = letters()[points]
    if not is_letter.any():
        return None
    keep = is_letter.copy()
    keep[1:] |= is_letter[:-1]
    points = np.where(is_letter, points, 32)[keep]
    points = np.concatenate(([32], points, [32])).astype(np.uint32)
    a, b, c = points[:-2], points[1:-1], points[2:]
    two = b * np.uint32(2654435761) ^ c * np.uint32(2246822519)
    three = (two ^ a * np.uint32(3266489917)) * np.uint32(668265263)
    one, two = b * np.uint32(374761393), (two + np.uint32(1)) * np.uint32(3266489917)
    found = np.bincount(np.concatenate((one, two, three)) >> np.uint32(32 - BITS), minlength=2**BITS)
    index = np.flatnonzero(found)
    return index, found[index]


def vector(text: str | None, idf: np.ndarray) -> tuple[np.ndarray, np.ndarray] | None:
    if (found := counts(text)) is None:
        return None
    index, n = found
    value = (1 + np.log(n)) * idf[index]
    return index, value / np.sqrt(value @ value)


def frequencies(batches):
    seen = np.zeros(2**BITS, np.int64)
    for batch in batches:
        for text in batch["text"]:
            if (found := counts(text)) is not None:
                seen[found[0]] += 1
    at = np.flatnonzero(seen)
    yield pd.DataFrame({"bucket": at, "n": seen[at]})


def count_rows(batches):
    for batch in batches:
        found = [counts(t) or (np.empty(0, np.int64),) * 2 for t in batch["text"]]
        yield pd.DataFrame({"doc_id": batch["doc_id"], "lang": batch["lang"], "index": [i.astype("<i4").tobytes() for i, _ in found], "n": [n.astype("<i4").tobytes() for _, n in found]})


def train(rows: list[tuple[np.ndarray, np.ndarray, int]], n_classes: int, alpha=0.5, beta=1.0, l1=0.05, l2=0.01, epochs=4) -> np.ndarray:
    """(classes, 2**BITS + 1) weights; the last column is the bias."""
    z, n = np.zeros((2, n_classes, 2**BITS + 1))

    def weights(at):
        s = z[:, at]
        shrink = np.where(at == 2**BITS, 0.0, l1)
        return np.where(np.abs(s) <= shrink, 0.0, -(s - np.sign(s) * shrink) / ((beta + np.sqrt(n[:, at])) / alpha + l2))

    order = np.random.default_rng(11)
    for _ in range(epochs):
        for i in order.permutation(len(rows)):
            index, values, y = rows[i]
            at, x = np.append(index, 2**BITS), np.append(values, 1.0)
            w = weights(at)
            s = w @ x
            p = np.exp(s - s.max())
            p /= p.sum()
            p[y] -= 1
            g = p[:, None] * x
            sigma = (np.sqrt(n[:, at] + g * g) - np.sqrt(n[:, at])) / alpha
            z[:, at] += g - sigma * w
            n[:, at] += g * g
    return weights(np.arange(2**BITS + 1))


def logits(weights: np.ndarray, index, values) -> np.ndarray:
    return weights[:, index] @ values + weights[:, -1]


def temperature(scores: np.ndarray, y: np.ndarray) -> float:
    """The divisor of the logits that makes the kept-apart labels likeliest, from a fine grid."""
    if not len(y):
        return 1.0

    def loss(t):
        s = scores / t
        s = s - s.max(axis=1, keepdims=True)
        return float(np.mean(np.log(np.exp(s).sum(axis=1)) - s[np.arange(len(y)), y]))

    return min(np.geomspace(0.05, 20, 121), key=loss)


def fit(docs: DataFrame, train_rows: int = TRAIN_ROWS, fold: int = 4, held: int = 2, id_col="doc_id", text_col="text", lang_col="lang") -> dict:
    """Languages, inverse document frequencies, weights and temperature."""
    bounded_batches(docs.sparkSession)
    learn = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang")).where((crc_mod(F.col("doc_id"), fold) != held) & F.col("text").isNotNull() & F.col("lang").isNotNull())
    per = {r["lang"]: r["count"] for r in learn.groupBy("lang").count().collect()}
    langs = sorted(per)
    if not langs:
        return {"langs": []}
    found = learn.select("text").mapInPandas(frequencies, "bucket int, n long").groupBy("bucket").agg(F.sum("n").alias("n")).collect()
    idf = np.full(2**BITS, np.log(sum(per.values()) + 1) + 1)
    for bucket, n in found:
        idf[bucket] -= np.log(n + 1)
    cap = max(LEAST, train_rows // len(langs))
    rates = docs.sparkSession.createDataFrame([(k, min(1.0, cap / n)) for k, n in per.items()], "lang string, rate double")
    sample = learn.join(F.broadcast(rates), "lang").where(uniform(F.col("doc_id"), 10) < F.col("rate")).select("doc_id", "text", "lang")
    rows = sample.mapInPandas(count_rows, "doc_id long, lang string, index binary, n binary").collect()
    rows.sort(key=lambda r: (r[0] is None, r[0] or 0, r[1], r[2]))
    data = []
    for _, lang, index, n in rows:
        if index:
            index, n = np.frombuffer(index, "<i4").astype(np.int64), np.frombuffer(n, "<i4")
            value = (1 + np.log(n)) * idf[index]
            data.append((index, value / np.sqrt(value @ value), langs.index(lang)))
    apart = data[::5] if len(data) >= 50 else []
    weights = train([x for i, x in enumerate(data) if i % 5] if apart else data, len(langs))
    t = temperature(np.array([logits(weights, i, v) for i, v, _ in apart]), np.array([y for *_, y in apart], dtype=int))
    return {"langs": langs, "idf": idf.astype(np.float32), "weights": weights.astype(np.float32), "temperature": t}


def predict(text: str | None, model: dict) -> tuple[str, float]:
    if not model["langs"] or (x := vector(text, model["idf"])) is None:
        return UNKNOWN, 0.0
    s = logits(model["weights"], *x).astype(float) / model["temperature"]
    p = np.exp(s - s.max())
    best = int(p.argmax())
    return model["langs"][best], float(p[best] / p.sum())


def identified(docs: DataFrame, model: dict, text_col="text") -> DataFrame:
    """docs with lang_pred and score; columns of these names are set anew."""
    bounded_batches(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("lang_pred string, score double")
    def of(texts: pd.Series) -> pd.DataFrame:
        return pd.DataFrame([predict(t, sent.value) for t in texts], columns=["lang_pred", "score"])

    kept = [c for c in docs.columns if c not in ("lang_pred", "score")]
    return docs.withColumn("_found", of(F.col(text_col))).select(*kept, "_found.lang_pred", "_found.score")


def op10_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    model = fit(docs)
    return identified(docs.select("doc_id", "text"), model).select("doc_id", (crc_mod(F.col("doc_id"), 4) == 2).alias("held_out"), "lang_pred", "score")
