"""Bounds of profile slots, round by round, as tables.

The folded form keeps rows (alpha, id, b) for both sides; the mixed form keeps profile arrays: beta profiles for U, alpha profiles for V."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from bicores.functions import native
from bicores.operators import kernels
from bicores.operators.graph import Bipartite, side_stats
from bicores.state import stored

#: Corners of neighbours' profiles that a task of the enumerating step is sent, as a rule.
PART_CORNERS = 1_000_000


def slot_edges(g: Bipartite, low: int = 1, high: int | None = None) -> DataFrame:
    """(alpha, u, v): every edge once for each slot of its U end, within [low, high]. Lower degrees than a slot drop out before the rows multiply."""
    du = g.edges.groupBy("u").agg(F.count("*").cast("int").alias("du")).where(F.col("du") >= low)
    top = F.col("du") if high is None else F.least(F.col("du"), F.lit(high))
    return g.edges.join(du, "u").select("u", "v", F.explode(F.sequence(F.lit(low), top)).alias("alpha"))


def init_folded(g: Bipartite, low: int = 1, high: int | None = None) -> tuple[DataFrame, DataFrame]:
    """Order 0: a U slot starts at the largest neighbour degree, a V slot at V's own degree; V has as many slots as its largest neighbour degree."""
    cap = lambda c: F.col(c) if high is None else F.least(F.col(c), F.lit(high))
    slots = lambda c: F.explode(F.sequence(F.lit(low), cap(c))).alias("alpha")
    su = side_stats(g, "u").where(F.col("d") >= low).select(slots("d"), "id", F.col("max_nbr_d").alias("b"))
    sv = side_stats(g, "v").where(F.col("max_nbr_d") >= low).select(slots("max_nbr_d"), "id", F.col("d").alias("b"))
    return su, sv


def _joined(edges: DataFrame, state: DataFrame, end: str) -> DataFrame:
    return edges.join(state.select("alpha", F.col("id").alias(end), "b"), ["alpha", end])


def top_step(edges: DataFrame, sv: DataFrame, layout: str = "hist") -> DataFrame:
    """New U bounds: per slot alpha, the alpha-th largest of the neighbours' V bounds. 'long' ranks the rows of a vertex; 'hist' counts equal values first, with partial aggregation, so that a hub is as many rows as it has values."""
    rows = _joined(edges, sv, "v")
    if layout == "long":
        w = Window.partitionBy("alpha", "u").orderBy(F.desc("b"))
        return rows.withColumn("k", F.row_number().over(w)).where("k = alpha").select("alpha", F.col("u").alias("id"), "b")
    w = Window.partitionBy("alpha", "u").orderBy(F.desc("b"))
    counted = rows.groupBy("alpha", "u", "b").agg(F.count("*").alias("n")).withColumn("cum", F.sum("n").over(w))
    return counted.where("cum >= alpha").groupBy("alpha", F.col("u").alias("id")).agg(F.max("b").alias("b"))


def h_step(edges: DataFrame, su: DataFrame, layout: str = "hist") -> DataFrame:
    """New V bounds: per slot, the H-index of the neighbours' U bounds; neighbours without the slot have no row."""
    rows = _joined(edges, su, "u")
    w = Window.partitionBy("alpha", "v").orderBy(F.desc("b"))
    if layout == "long":
        ranked = rows.withColumn("cum", F.row_number().over(w))
    else:
        ranked = rows.groupBy("alpha", "v", "b").agg(F.count("*").alias("n")).withColumn("cum", F.sum("n").over(w))
    return ranked.groupBy("alpha", F.col("v").alias("id")).agg(F.max(F.least("b", "cum")).cast("int").alias("b"))


def step_folded(edges: DataFrame, su: DataFrame, sv: DataFrame, layout: str = "hist", schedule: str = "sync") -> tuple[DataFrame, DataFrame]:
    new_u = top_step(edges, sv, layout)
    return new_u, h_step(edges, new_u if schedule == "alternate" else su, layout)


def init_mixed(g: Bipartite) -> tuple[DataFrame, DataFrame]:
    """Order 0 of the mixed form as (id, prof): every slot holds the largest neighbour degree."""
    prof = lambda side: side_stats(g, side).select("id", F.expr("array_repeat(max_nbr_d, d)").alias("prof"))
    return prof("u"), prof("v")


def _gathered(g: Bipartite, profiles: DataFrame, own: str, other: str) -> DataFrame:
    """(id, n, profs): the neighbours' profiles of every vertex; a vertex's neighbours meet in one row, so hubs ask for memory of degree times slots."""
    return g.edges.join(profiles.select(F.col("id").alias(other), "prof"), other).groupBy(F.col(own).alias("id")).agg(F.collect_list("prof").alias("profs"))


def step_mixed(g: Bipartite, pu: DataFrame, pv: DataFrame, schedule: str = "sync") -> tuple[DataFrame, DataFrame]:
    """New profiles, directly: slot i is the i-th largest of how many slots of a neighbour's profile hold i at least."""
    def one(profiles, own, other):
        slots = F.transform(F.sequence(F.lit(1), F.size("profs")), lambda i: native.beta_op(i, F.col("profs")).cast("int"))
        return _gathered(g, profiles, own, other).select("id", slots.alias("prof"))

    new_u = one(pv, "u", "v")
    return new_u, one(new_u if schedule == "alternate" else pu, "v", "u")


def step_mixed_pruned(g: Bipartite, pu: DataFrame, pv: DataFrame, schedule: str = "sync") -> tuple[DataFrame, DataFrame]:
    """step_mixed with slots from high to low: a slot whose old value equals its successor's new one is copied, not computed."""
    def one(profiles, old, own, other):
        rows = _gathered(g, profiles, own, other).join(old.withColumnRenamed("prof", "old"), "id")
        start = F.struct(F.lit(0).alias("low"), F.array().cast("array<int>").alias("done"))

        def slot(acc, i):
            before = F.element_at("old", i)
            now = F.when(acc["low"] == before, before).otherwise(native.beta_op(i, F.col("profs"))).cast("int")
            return F.struct(now.alias("low"), F.concat(F.array(now), acc["done"]).alias("done"))

        return rows.select("id", F.aggregate(F.sequence(F.size("profs"), F.lit(1), F.lit(-1)), start, slot, lambda acc: acc["done"]).alias("prof"))

    new_u = one(pv, pu, "u", "v")
    return new_u, one(new_u if schedule == "alternate" else pu, pv, "v", "u")


def _tried(rows: pa.Table) -> pa.Table:
    """kernels.tried over a part: rows (id, slots, bounds), an edge each with the corners of its other end."""
    ids = rows["id"].combine_chunks().dictionary_encode()
    slots, held = rows["slots"].combine_chunks(), rows["bounds"].combine_chunks()
    flat, d = kernels.tried(np.asarray(ids.indices), np.asarray(slots.value_lengths()), np.asarray(slots.flatten()), np.asarray(held.flatten()), len(ids.dictionary))
    return pa.table({"id": ids.dictionary, "prof": pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(d)), pa.int32()), pa.array(flat, pa.int32()))})


def step_mixed_enumerate(g: Bipartite, pu: DataFrame, pv: DataFrame, prune: bool = False) -> tuple[DataFrame, DataFrame]:
    """The same profiles by trying pairs: for each slot every value up to the largest neighbour degree, counted against all neighbours. Kept as the measured naive form: its work grows with the square of degrees.
    Neighbours send corners of their profiles, and vertices are dealt to tasks by how many corners they are sent; values between two corners of all neighbours are covered by the same ones, so they are tried together (`kernels.tried`).

    prune: a slot tries values between its successor's new value and its own old one, so slots go from the last to the first, in as many passes as there are slots from the end; where both meet, nothing is tried. Its profiles travel whole,
    and a vertex is one row with those of its neighbours."""
    g = stored(g)

    def every(profiles, own, other):
        sent = profiles.select(F.col("id").alias(other), F.size("prof").alias("d"), native.corners("prof").alias("c"))
        rows = sent.agg(F.sum(F.col("d").cast("long") * F.size("c"))).first()[0] or 0
        parts = max(2 * g.spark.sparkContext.defaultParallelism, -(-rows // PART_CORNERS))
        near = g.edges.join(sent.select(other, F.col("c.alpha").alias("slots"), F.col("c.beta").alias("bounds")), other)
        dealt = near.select(F.pmod(F.xxhash64(own), F.lit(parts)).alias("part"), F.col(own).alias("id"), "slots", "bounds")
        return dealt.groupBy("part").applyInArrow(_tried, f"id {dict(g.edges.dtypes)[own]}, prof array<int>")

    def one(profiles, old, own, other):
        if not prune:
            return every(profiles, own, other)
        near = g.edges.join(profiles.select(F.col("id").alias(other), "prof"), other).select(F.col(own).alias("id"), "prof")
        gathered = near.groupBy("id").agg(F.collect_list("prof").alias("profs")).join(old.withColumnRenamed("prof", "old"), "id")
        start = F.struct(F.lit(0).alias("low"), F.array().cast("array<int>").alias("done"))

        def slot(acc, i):
            before = F.element_at("old", i)
            covered = lambda j: F.size(F.filter("profs", lambda p: native.profile_covers(p, j, i))) >= i
            # the range from the old value down, without its lower end: that one holds already
            tried = F.filter(F.sequence(before, F.least(before, acc["low"] + 1), F.lit(-1)), covered)
            now = F.when(acc["low"] == before, before).otherwise(F.coalesce(F.get(tried, 0), acc["low"])).cast("int")
            return F.struct(now.alias("low"), F.concat(F.array(now), acc["done"]).alias("done"))

        return gathered.select("id", F.aggregate(F.sequence(F.size("old"), F.lit(1), F.lit(-1)), start, slot, lambda acc: acc["done"]).alias("prof"))

    return one(pv, pu, "u", "v"), one(pu, pv, "v", "u")
