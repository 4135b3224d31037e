"""Embedding near-dedup: Euclidean p-stable hashing of normalised vectors in several tables, then exact cosines in double precision.

A table's key is the row of floor((a.x + b) / w) over its random projections a. How many projections and tables there are follows from the number of vectors alone: a pair at the least cosine is missed with
probability MISS at most, and of all such plans the one of the least work is taken. Equal vectors are one class with a multiplicity. A bucket
is dealt out in blocks of at most about BLOCK vectors, and each pair of blocks is one matrix product; a linked pair counts only in the first table whose bucket it shares, and a task returns sums per vector and
a spanning forest, never its pairs. Components come from the forests.

Vectors that are null, empty or zero, or hold null or non-finite components, link with nothing; so do rows without id. Vectors of different length don't link. Rows that repeat an id are one vector, of several ones that
with the least digest, and give one row each. An empty table gives an empty result. Other columns, labels too, aren't read.
"""

from __future__ import annotations

import functools
import math

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bicores.llm.components import components
from bicores.llm.store import persisted, whole_groups

COSINE, WIDTH, MISS, BLOCK, ROW_COST = 0.9, 2.5, 0.001, 2048, 1000
BUCKET = ["part", "key", "low", "high"]


def chance(distance: float, width: float = WIDTH) -> float:
    """Probability that one quantised projection agrees at this Euclidean distance."""
    r = width / distance
    return math.erf(r / math.sqrt(2)) - 2 / (math.sqrt(2 * math.pi) * r) * (1 - math.exp(-r * r / 2))


def plan(n: int, cosine: float = COSINE) -> tuple[int, int]:
    """(projections a table, tables) for n vectors: those of the least work, at ROW_COST products of vectors for each row of a table and one for each two vectors that chance brings together."""
    near, far = chance(math.sqrt(2 - 2 * cosine)), chance(math.sqrt(2))

    def tables(k: int) -> int:
        return math.ceil(math.log(MISS) / math.log1p(-(near**k)))

    k = min(range(1, 64), key=lambda k: tables(k) * (ROW_COST + n * far**k / 2))
    return k, tables(k)


@functools.cache
def projections(dim: int, k: int, tables: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng((dim, k, tables))
    return rng.standard_normal((dim, k * tables)), rng.uniform(0, WIDTH, k * tables)


def unit(raw: list[bytes], kind: str) -> np.ndarray:
    x = np.frombuffer(b"".join(raw), kind).reshape(len(raw), -1).astype(np.float64)
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt(np.einsum("ij,ij->i", x, x))[:, None]


def keys(x: np.ndarray, k: int, tables: int) -> np.ndarray:
    """(vectors, tables) hashes of their cells."""
    a, b = projections(x.shape[1], k, tables)
    cells = np.floor((x @ a + b) / WIDTH).astype(np.int64).view(np.uint64).reshape(len(x), tables, k)
    h = np.full((len(x), tables), x.shape[1], np.uint64)
    for j in range(k):
        h = (h ^ (cells[:, :, j] + np.uint64(0x9E3779B97F4A7C15))) * np.uint64(0xBF58476D1CE4E5B9)
        h ^= h >> np.uint64(31)
    return h.view(np.int64)


def usable_rows(batches, kind: str):
    for batch in batches:
        rows = []
        for i, v in zip(batch["vec_id"], batch["vec"], strict=True):
            if v is not None and not pd.isna(i):
                x = np.array([np.nan if c is None else c for c in v] if v.dtype == object else v, dtype=kind)
                if len(x) and np.isfinite(x).all() and x.any():
                    x = x + np.zeros(1, kind)  # one zero only
                    rows.append((int(i), xxhash.xxh3_128_digest(x.tobytes()), x.tobytes()))
        yield pd.DataFrame(rows, columns=["vec_id", "same", "vec"])


def key_rows(batches, kind: str, k: int, tables: int):
    for batch in batches:
        for _, part in batch.groupby(batch["vec"].map(len)):
            h = keys(unit(part["vec"].tolist(), kind), k, tables)
            yield pd.DataFrame({"id": np.repeat(part["id"].to_numpy(), tables), "part": np.tile(np.arange(tables, dtype=np.int32), len(part)), "key": h.ravel()})


def forest(i: np.ndarray, j: np.ndarray, n: int) -> np.ndarray:
    """Of each of n nodes, the smallest node that the links (i, j) reach."""
    label, i, j = np.arange(n), np.asarray(i, np.int64), np.asarray(j, np.int64)  # an empty array may be of floats
    while True:
        low = np.minimum(label[i], label[j])
        new = label.copy()
        np.minimum.at(new, label[i], low)
        np.minimum.at(new, label[j], low)
        new = new[new]
        if (new == label).all():
            return label
        label = new


def linked_rows(batches, kind: str, k: int, tables: int, cosine: float):
    """Of many pairs of blocks: (id, add, other) — how many vectors each links newly, and the forest."""
    for batch in whole_groups(batches, BUCKET):
        for _, rows in batch.groupby(batch["vec"].map(len), sort=False):
            yield block_links(rows, kind, k, tables, cosine)


def block_links(rows: pd.DataFrame, kind: str, k: int, tables: int, cosine: float) -> pd.DataFrame:
    """rows: sorted by BUCKET and block, of vectors of one length."""
    bucket, block = rows[BUCKET].to_numpy(), rows["block"].to_numpy()
    starts = np.flatnonzero(np.append(True, (bucket[1:] != bucket[:-1]).any(axis=1)))
    x, lefts, rights = unit(rows["vec"].tolist(), kind), [], []
    for a, b in zip(starts, np.append(starts[1:], len(rows)), strict=True):
        low, high = bucket[a, 2:]
        if low == high:
            i, j = np.nonzero(np.triu(x[a:b] @ x[a:b].T >= cosine, 1))
            j += a
        else:
            m = a + int(np.searchsorted(block[a:b], high))
            i, j = np.nonzero(x[a:m] @ x[m:b].T >= cosine)
            j += m
        lefts.append(i + a)
        rights.append(j)
    i, j = np.concatenate(lefts), np.concatenate(rights)
    part = bucket[:, 0]
    if len(i) and part.any():
        # a pair that shares an earlier table's bucket has been counted there
        seen = np.unique(np.concatenate((i, j)))
        hashed = keys(x[seen], k, tables)
        left, right = np.searchsorted(seen, i), np.searchsorted(seen, j)
        for t in range(int(part.max())):
            new = (part[i] <= t) | (hashed[left, t] != hashed[right, t])
            i, j, left, right = i[new], j[new], left[new], right[new]
    if not len(i):
        return pd.DataFrame({"id": [], "add": [], "other": []}).astype("int64")
    # the rows of a vertex in several buckets are one node
    ids, node = np.unique(rows["id"].to_numpy(), return_inverse=True)
    times, i, j = rows["times"].to_numpy(), node[i], node[j]
    of = np.zeros(len(ids), np.int64)
    of[node] = times
    add = np.bincount(i, of[j], len(ids)) + np.bincount(j, of[i], len(ids))
    root, seen = forest(i, j, len(ids)), np.flatnonzero(add)
    return pd.DataFrame({"id": ids[seen], "add": add[seen].astype(np.int64), "other": ids[root[seen]]})


def links(vectors: DataFrame, id_col="vec_id", vec_col="embedding", cosine: float = COSINE) -> DataFrame:
    """One row per row of vectors: vec_id, n_links, component_id, kept."""
    spark = vectors.sparkSession
    kind = "<f4" if "float" in vectors.schema[vec_col].dataType.simpleString() else "<f8"
    plain = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).alias("vec"))
    usable = persisted(plain.mapInPandas(lambda b: usable_rows(b, kind), "vec_id long, same binary, vec binary").groupBy("vec_id").agg(F.min(F.struct("same", "vec")).alias("v")).select("vec_id", "v.same", "v.vec"))
    classes = usable.groupBy("same").agg(F.min("vec_id").alias("id"), F.count("*").alias("times"))
    member = persisted(usable.select("vec_id", "same").join(classes, "same"))
    heads = persisted(usable.join(classes.withColumnRenamed("same", "_same"), (F.col("same") == F.col("_same")) & (F.col("vec_id") == F.col("id"))).select("same", "id", "times", "vec"))
    k, tables = plan(heads.count(), cosine)
    cells = persisted(heads.select("id", "vec").mapInPandas(lambda b: key_rows(b, kind, k, tables), "id long, part int, key long"))
    sizes = cells.groupBy("part", "key").agg(F.count("*").alias("n")).where("n > 1").select("part", "key", F.ceil(F.col("n") / BLOCK).cast("int").alias("blocks"))
    dealt = cells.join(sizes, ["part", "key"]).withColumn("block", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    met = dealt.withColumn("mate", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).select("id", "part", "key", "block", F.least("block", "mate").alias("low"), F.greatest("block", "mate").alias("high"))
    # many buckets are small, so a task reads them in turn from sorted rows instead of one group at a time
    sorted_rows = met.join(heads.select("id", "times", "vec"), "id").repartition(*BUCKET).sortWithinPartitions(*BUCKET, "block")
    found = persisted(sorted_rows.mapInPandas(lambda b: linked_rows(b, kind, k, tables, cosine), "id long, add long, other long"))
    counts = found.groupBy("id").agg(F.sum("add").alias("far"))
    reach = components(found.select(F.col("id").alias("a"), F.col("other").alias("b")).unionByName(member.select(F.col("vec_id").alias("a"), F.col("id").alias("b"))))
    per = member.join(counts, "id", "left").select("vec_id", (F.coalesce("far", F.lit(0)) + F.col("times") - 1).alias("n"))
    out = plain.select("vec_id").join(per.withColumnRenamed("vec_id", "_v"), F.col("vec_id") == F.col("_v"), "left").join(reach.withColumnRenamed("id", "_c"), F.col("vec_id") == F.col("_c"), "left")
    return out.select("vec_id", F.coalesce("n", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component", "vec_id").alias("component_id"), F.coalesce(F.col("component"), F.col("vec_id")).eqNullSafe(F.col("vec_id")).alias("kept"))


def op8_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return links(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
