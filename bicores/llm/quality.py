"""Quality classifier: hashed word n-grams, logistic regression trained by follow-the-regularised-leader updates, scored as sparse dot products.

A text is the row of its tokens: runs of word characters, or runs of one other sign. Its features are hashed unigrams and bigrams of the tokens, where a token is also seen by its
shape (case, or the sign itself) and a token equal to the one before it counts as a repeat; values are square roots of relative frequencies. Texts that are null, empty or blank
have no feature and get the score of the bias. A label that is neither 0 nor 1, or missing, teaches nothing; rows whose id repeats are scored row by row, and of several labels of one id the
largest teaches. Very long texts are read whole, in one pass. Empty tables give an empty result; without both labels, every score is the smoothed share of label 1. Columns of docs that clash in name with labels don't
matter: only the named ones are read.
"""

from __future__ import annotations

import re
import zlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bicores.llm.store import Kept, bounded_batches

BITS = 18
#: At most about so many labelled rows teach the model (a hash of the id picks them); more change little.
TRAIN_ROWS = 4_000
TOKEN = re.compile(r"\w+|([^\w\s])\1*")
REPEAT = np.uint32(0x9E3779B1)
_A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


class TokenHashes(Kept):
    """Hash and shape of each token."""

    def __missing__(self, token: str) -> int:
        if token[0].isalnum() or token[0] == "_":
            shape = b"\0d" if token.isdigit() else b"\0U" if token.isupper() and len(token) > 1 else b"\0C" if token[0].isupper() else b"\0l" if token.isalpha() else b"\0x"
        else:
            shape = token[:3].encode()
        return self.keep(token, zlib.crc32(token.encode()) << 32 | zlib.crc32(shape))


_HASHES = TokenHashes(100_000)


def features(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """Indices below 2**BITS and their values."""
    tokens = [m.group() for m in TOKEN.finditer(text or "")]
    if not tokens:
        return np.empty(0, np.int64), np.empty(0)
    both = np.fromiter(map(_HASHES.__getitem__, tokens), dtype=np.uint64, count=len(tokens))
    words, shapes = both >> np.uint64(32), both & np.uint64(0xFFFFFFFF)
    pairs = shapes[:-1] * _A + shapes[1:] * _B + np.uint64(1)
    pairs = np.where(words[1:] == words[:-1], np.uint64(REPEAT), pairs)
    near = np.where(words[2:] == words[:-2], np.uint64(REPEAT) + np.uint64(7), np.uint64(0))
    bigrams = words[:-1] * _B + words[1:] * _A
    parts = [(words * _A, 1), (shapes * _B + np.uint64(3), 1), (pairs * _A, 1), (bigrams, 1), (near[near > 0] * _A, 1)]
    index = np.concatenate([p for p, _ in parts]) >> np.uint64(64 - BITS)
    unique, counts = np.unique(index, return_counts=True)
    return unique.astype(np.int64), np.sqrt(counts / len(tokens))


def train(rows: list[tuple[np.ndarray, np.ndarray, int]], alpha=0.3, beta=1.0, l1=0.02, l2=0.001, updates=24_000, bits=BITS) -> tuple[np.ndarray, float]:
    """Weights and bias by per-coordinate follow-the-regularised-leader: passes over the rows in a fixed shuffled order until there were so many updates."""
    n = np.zeros(2**bits + 1)
    z = np.zeros(2**bits + 1)
    ones = sum(y for *_, y in rows)
    z[-1] = -np.log((ones + 1) / (len(rows) - ones + 1)) * beta / alpha

    def weights(at):
        s = z[at]
        shrink = np.where(at == 2**bits, 0.0, l1)
        return np.where(np.abs(s) <= shrink, 0.0, -(s - np.sign(s) * shrink) / ((beta + np.sqrt(n[at])) / alpha + l2))

    order = np.random.default_rng(7)
    for _ in range(-(-updates // len(rows)) if 0 < ones < len(rows) else 0):
        for i in order.permutation(len(rows)):
            index, values, y = rows[i]
            at, x = np.append(index, 2**bits), np.append(values, 1.0)
            w = weights(at)
            g = (1 / (1 + np.exp(-np.clip(w @ x, -35, 35))) - y) * x
            sigma = (np.sqrt(n[at] + g * g) - np.sqrt(n[at])) / alpha
            z[at] += g - sigma * w
            n[at] += g * g
    everything = weights(np.arange(2**bits + 1))
    return everything[:-1].astype(np.float32), float(everything[-1])


def score(text: str | None, model: tuple[np.ndarray, float]) -> float:
    index, values = features(text)
    return float(1 / (1 + np.exp(-np.clip(model[0][index] @ values + model[1], -35, 35))))


def crc_mod(doc_id, by: int):
    """crc32 of the id as text, modulo ``by``: the fold of a document."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % F.lit(by)


def uniform(doc_id, seed: int):
    """Uniform in [0, 1) from the id, to pick bounded samples."""
    return F.pmod(F.xxhash64(doc_id, F.lit(seed)), F.lit(2**40)) / F.lit(float(2**40))


def feature_rows(batches):
    for batch in batches:
        found = [features(t) for t in batch["text"]]
        yield pd.DataFrame({"doc_id": batch["doc_id"], "quality": batch["quality"], "index": [i.astype("<i4").tobytes() for i, _ in found], "value": [v.astype("<f4").tobytes() for _, v in found]})


def fit(docs: DataFrame, labels: DataFrame, train_rows: int = TRAIN_ROWS, fold: int = 5, id_col="doc_id", text_col="text", label_col="quality") -> tuple[np.ndarray, float]:
    """The model, from labelled rows outside the held-out fold; the sample's labels are few, so they are broadcast."""
    bounded_batches(docs.sparkSession)
    usable = labels.where(F.col(label_col).isin(0, 1) & F.col(id_col).isNotNull() & (crc_mod(F.col(id_col), fold) != 0)).groupBy(F.col(id_col).alias("doc_id")).agg(F.max(label_col).cast("int").alias("quality"))
    n = usable.count()
    sample = usable.where(uniform(F.col("doc_id"), 4) < F.lit(train_rows / max(n, 1)))
    texts = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).join(F.broadcast(sample), "doc_id")
    rows = texts.mapInPandas(feature_rows, "doc_id long, quality int, index binary, value binary").collect()
    rows.sort(key=lambda r: (r[0], r[2]))
    return train([(np.frombuffer(r[2], "<i4").astype(np.int64), np.frombuffer(r[3], "<f4").astype(float), r[1]) for r in rows])


def scored(docs: DataFrame, model: tuple[np.ndarray, float], text_col="text", out_col="score") -> DataFrame:
    """docs with a score of 0 to 1, computed in Arrow batches."""
    bounded_batches(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def of(texts: pd.Series) -> pd.Series:
        return pd.Series([score(t, sent.value) for t in texts], dtype="float64")

    return docs.withColumn(out_col, of(F.col(text_col)))


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    model = fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    held = (crc_mod(F.col("doc_id"), 5) == 0).alias("held_out")
    return scored(docs, model).select("doc_id", held, "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))
