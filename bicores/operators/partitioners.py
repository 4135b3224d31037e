"""Vertex partitions: (side, id, block), both sides in one id space."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bicores.operators.graph import Bipartite, degrees, dense_ids, joined_sides
from bicores.state import cut


def joint_ids(g: Bipartite) -> DataFrame:
    """(side, id, n): 0-based joint numbers, U first, each side in id order. Ids as strings where the sides' types differ."""
    u, v = cut(dense_ids(g, "u")), dense_ids(g, "v")
    return joined_sides(u, v.withColumn("n", F.col("n") + u.count()))


def segment(g: Bipartite, n: int) -> DataFrame:
    """Blocks of consecutive joint numbers, of the smallest equal capacity."""
    ids = cut(joint_ids(g))
    capacity = -(-ids.count() // n) or 1
    return ids.select("side", "id", F.expr(f"cast(n div {capacity} as int)").alias("block"))


def modulo(g: Bipartite, n: int) -> DataFrame:
    """Joint number modulo the number of blocks: the default."""
    return joint_ids(g).select("side", "id", F.pmod("n", F.lit(n)).cast("int").alias("block"))


def _ends(g: Bipartite, ids: DataFrame) -> DataFrame:
    """Edges as (own, other) joint numbers, both directions."""
    kind = dict(ids.dtypes)["id"]
    u = ids.where("side = 'U'").select(F.col("id").alias("u"), F.col("n").alias("nu"))
    v = ids.where("side = 'V'").select(F.col("id").alias("v"), F.col("n").alias("nv"))
    e = g.edges.select(F.col("u").cast(kind), F.col("v").cast(kind)).join(u, "u").join(v, "v").select("nu", "nv")
    return e.select(F.col("nu").alias("own"), F.col("nv").alias("other")).unionByName(e.select(F.col("nv").alias("own"), F.col("nu").alias("other")))


def greedy(g: Bipartite, n: int, chunks: int = 12, slack: float = 1.1) -> DataFrame:
    """Streaming greedy in chunks of vertices by descending degree: a vertex goes to the block with most neighbours already there, damped by the block's load; the order inside a chunk spreads ties.

    Only block sizes (n numbers) come to the driver, once a chunk."""
    ids = cut(joint_ids(g))
    total = ids.count()
    capacity = slack * total / n
    d = degrees(g).withColumn("id", F.col("id").cast(dict(ids.dtypes)["id"]))
    order = cut(ids.join(d, ["side", "id"]).select("side", "id", "n", "d"))
    edges = cut(_ends(g, ids))
    cuts = order.approxQuantile("d", [k / chunks for k in range(1, chunks)], 0.01) if total else []
    bands = [float("inf"), *sorted(set(cuts), reverse=True), 0.0]
    placed, sizes = None, [0] * n
    for high, low in zip(bands, bands[1:], strict=False):
        chunk = order.where((F.col("d") <= high) & (F.col("d") > low)) if high != float("inf") else order.where(F.col("d") > low)
        load = F.array(*[F.lit(s / capacity) for s in sizes])
        free = F.array(*[F.lit(i) for i in sorted(range(n), key=lambda i: sizes[i])])
        near = edges.join(placed.select(F.col("n").alias("other"), "block"), "other").groupBy(F.col("own").alias("n"), "block").agg(F.count("*").alias("k")) if placed is not None else None
        if near is None:
            scored = chunk.withColumn("block", F.element_at(free, F.pmod(F.xxhash64("n"), F.lit(n)).cast("int") + 1))
        else:
            score = F.col("k") * (1 - F.element_at(load, F.col("block") + 1))
            best = near.withColumn("score", score).where("score > 0").groupBy("n").agg(F.max_by("block", F.struct("score", -F.col("block"))).alias("block"))
            scored = chunk.join(best, "n", "left").withColumn("block", F.coalesce("block", F.element_at(free, F.pmod(F.xxhash64("n"), F.lit(max(1, n // 2))).cast("int") + 1)))
        now = scored.select("side", "id", "n", F.col("block").cast("int").alias("block"))
        placed = cut(now if placed is None else placed.unionByName(now))
        sizes = [0] * n
        for r in placed.groupBy("block").count().collect():
            sizes[r["block"]] = r["count"]
    return _balanced(placed, n, capacity).select("side", "id", "block")


def _balanced(placed: DataFrame, n: int, capacity: float) -> DataFrame:
    """Moves a hashed share of overfull blocks' vertices to blocks with room."""
    sizes = [0] * n
    for r in placed.groupBy("block").count().collect():
        sizes[r["block"]] = r["count"]
    keep = F.array(*[F.lit(min(1.0, capacity / s) if s else 1.0) for s in sizes])
    room = [max(0.0, capacity - s) for s in sizes]
    whole = sum(room) or 1.0
    edge, ends = 0.0, []
    for r in room:
        edge += r / whole
        ends.append(F.lit(edge))
    u = F.pmod(F.xxhash64("n", F.lit(1)), F.lit(2**32)) / F.lit(float(2**32))
    w = F.pmod(F.xxhash64("n", F.lit(2)), F.lit(2**32)) / F.lit(float(2**32))
    target = F.least(F.size(F.filter(F.array(*ends), lambda x: x <= w)), F.lit(n - 1))
    return placed.withColumn("block", F.when(u <= F.element_at(keep, F.col("block") + 1), F.col("block")).otherwise(target).cast("int"))


def min_cut(g: Bipartite, n: int, levels: int = 4, refinements: int = 4, slack: float = 1.1) -> DataFrame:
    """Few crossing edges: vertices cluster along their neighbourhoods in a few coarsening levels with bounded cluster size, clusters are dealt to blocks, then vertices move to the block of most neighbours, half of those willing at a time."""
    ids = cut(joint_ids(g))
    total = ids.count()
    capacity = slack * total / n
    edges = cut(_ends(g, ids))
    now = cut(ids.withColumn("c", F.col("n")))
    for level in range(levels):
        weight = now.groupBy("c").agg(F.count("*").alias("size"))
        votes = edges.join(now.select(F.col("n").alias("other"), "c"), "other").groupBy("own", "c").agg(F.count("*").alias("k")).join(weight.where(F.col("size") < capacity / 4), "c")
        best = votes.groupBy(F.col("own").alias("n")).agg(F.max_by("c", F.struct("k", -F.col("c"))).alias("best"))
        coin = F.pmod(F.xxhash64("n", F.lit(level)), F.lit(2)) == 0
        now = cut(now.join(best, "n", "left").withColumn("c", F.when(coin, F.coalesce("best", "c")).otherwise(F.col("c"))).drop("best"))
    placed = cut(_balanced(now.withColumn("block", F.pmod(F.xxhash64("c"), F.lit(n)).cast("int")), n, capacity))
    for k in range(refinements):
        near = edges.join(placed.select(F.col("n").alias("other"), "block"), "other").groupBy(F.col("own").alias("n"), "block").agg(F.count("*").alias("k"))
        best = near.groupBy("n").agg(F.max_by("block", F.struct("k", -F.col("block"))).alias("best"))
        coin = F.pmod(F.xxhash64("n", F.lit(100 + k)), F.lit(2)) == 0
        moved = placed.join(best, "n", "left").withColumn("block", F.when(coin, F.coalesce("best", "block")).otherwise(F.col("block"))).drop("best")
        placed = cut(_balanced(moved, n, capacity))
    return placed.select("side", "id", "block")


STRATEGIES = {"segment": segment, "modulo": modulo, "greedy": greedy, "min_cut": min_cut}
