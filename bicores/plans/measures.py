"""Cost measures: from degrees alone, from traces of rounds, and from partitions."""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from bicores.operators import kernels
from bicores.operators.decompose import Result, points, transposed
from bicores.operators.graph import Bipartite, degree_stats, joined_sides
from bicores.state import cut


def dataset_stats(g: Bipartite) -> DataFrame:
    """(n_u, n_v, m, dmax)."""
    s = degree_stats(g)
    return s.agg(F.count_if(F.col("side") == "U").alias("n_u"), F.count_if(F.col("side") == "V").alias("n_v"), F.coalesce(F.sum(F.when(F.col("side") == "U", F.col("d"))), F.lit(0)).alias("m"), F.coalesce(F.max("d"), F.lit(0)).cast("long").alias("dmax"))


def payload_slots(g: Bipartite) -> DataFrame:
    """(mixed, folded): slots of all profiles; the folded form's V profiles follow their largest neighbour degree."""
    s = degree_stats(g)
    return s.agg(F.sum("d").alias("mixed"), F.sum(F.when(F.col("side") == "U", F.col("d")).otherwise(F.col("max_nbr_d"))).alias("folded"))


def fold_overhead(g: Bipartite) -> DataFrame:
    """(overhead): folded over mixed payload, minus 1; negative where V is the small side of high degree."""
    return payload_slots(g).select((F.col("folded") / F.col("mixed") - 1).alias("overhead"))


def candidates(g: Bipartite) -> DataFrame:
    """(pairs): value candidates the enumerating form tries in one round."""
    return degree_stats(g).agg(F.sum(F.col("d").cast("long") * F.col("max_nbr_d")).alias("pairs"))


def predicted(g: Bipartite) -> DataFrame:
    """(mixed_work, folded_work, messages) of one round by the cost formulas on the actual degrees."""
    s = degree_stats(g)
    d, x = F.col("d").cast("long"), F.col("max_nbr_d").cast("long")
    return s.agg(F.sum(d * d * x).alias("mixed_work"), F.sum(F.when(F.col("side") == "U", d * d).otherwise(d * x)).alias("folded_work"), F.sum("d").alias("messages"))


def candidates_tried(trace: DataFrame, g: Bipartite, prune: bool) -> DataFrame:
    """(round, vertices, tried) of tried_both."""
    return tried_both(trace, g).select("round", "vertices", F.col("pruned" if prune else "base").alias("tried"))


def tried_both(trace: DataFrame, g: Bipartite) -> DataFrame:
    """(round, vertices, base, pruned): values that the enumerating form tries in each synchronous round, by vertices that a neighbour's change reached. Without pruning a slot tries from the largest neighbour degree down to its new
    value; with it from its old value down to its successor's new one, which needs no trial, and nothing where both meet."""
    key = dict(trace.dtypes)["id"]
    text = lambda c: F.col(c).cast(key)
    stats = degree_stats(g).select("side", F.col("id").cast(key).alias("id"), "max_nbr_d")
    steps = Window.partitionBy("side", "id", "slot").orderBy("round")
    slots = Window.partitionBy("round", "side", "id").orderBy("slot")
    t = trace.withColumn("old", F.lag("bound").over(steps)).withColumn("low", F.coalesce(F.lead("bound").over(slots), F.lit(0))).where("round > 0")
    moved = trace.where("changed and round > 0").select((F.col("round") + 1).alias("round"), "side", "id").distinct()
    near = lambda own, other, side: moved.where(F.col("side") == side).join(g.edges.select(text(own).alias("to"), text(other).alias("id")), "id").select("round", F.lit("U" if side == "V" else "V").alias("side"), F.col("to").alias("id"))
    reached = near("u", "v", "V").unionByName(near("v", "u", "U")).distinct()
    active = t.where("round = 1").unionByName(t.where("round > 1").join(reached, ["round", "side", "id"], "left_semi"))
    least = F.when(F.col("old") > F.col("low"), F.col("old") - F.col("bound") + (F.col("bound") > F.col("low")).cast("int")).otherwise(0)
    # by vertex first: a round has a few rows then, and no hub's slots are told apart once more
    per = active.join(stats, ["side", "id"]).groupBy("round", "side", "id").agg(F.sum(F.col("max_nbr_d") - F.col("bound") + 1).alias("base"), F.sum(least).alias("pruned"))
    return per.groupBy("round").agg(F.count("*").alias("vertices"), F.sum("base").cast("long").alias("base"), F.sum("pruned").cast("long").alias("pruned"))


def layers(g: Bipartite) -> DataFrame:
    """(side, id, layer): all vertices of the least current degree go at once, layer by layer."""
    edges, number, out = cut(g.edges.select("u", "v")), 0, None
    kind = "string" if len(set(dict(g.edges.dtypes).values())) > 1 else dict(g.edges.dtypes)["u"]
    alive = cut(g.edges.select(F.lit("U").alias("side"), F.col("u").cast(kind).alias("id")).distinct().unionByName(g.edges.select(F.lit("V").alias("side"), F.col("v").cast(kind).alias("id")).distinct()))
    while not alive.isEmpty():
        number += 1
        d = edges.select(F.explode(F.array(F.struct(F.lit("U").alias("side"), F.col("u").cast(kind).alias("id")), F.struct(F.lit("V").alias("side"), F.col("v").cast(kind).alias("id")))).alias("x")).groupBy("x.side", "x.id").agg(F.count("*").alias("d"))
        now = cut(alive.join(d, ["side", "id"], "left").select("side", "id", F.coalesce("d", F.lit(0)).alias("d")))
        least = now.agg(F.min("d")).first()[0]
        gone = now.where(F.col("d") == least).select("side", "id")
        layer = gone.withColumn("layer", F.lit(number))
        out = layer if out is None else out.unionByName(layer)
        alive = cut(now.where(F.col("d") > least).select("side", "id"))
        side = lambda s, end: gone.where(F.col("side") == s).select(F.col("id").alias(f"_{end}"))  # noqa: B023, E731
        edges = cut(edges.join(side("U", "u"), edges["u"].cast(kind) == F.col("_u"), "left_anti").join(side("V", "v"), edges["v"].cast(kind) == F.col("_v"), "left_anti"))
    return out if out is not None else alive.withColumn("layer", F.lit(0))


def rounds_of(trace: DataFrame) -> DataFrame:
    """(rounds_changed, rounds_total): the last round only confirms."""
    return trace.agg(F.coalesce(F.max(F.when(F.col("changed") & (F.col("round") > 0), F.col("round"))), F.lit(0)).alias("rounds_changed"), F.max("round").alias("rounds_total"))


def changed_per_round(trace: DataFrame) -> DataFrame:
    return trace.where("round > 0").groupBy("round").agg(F.count_if("changed").alias("changed_slots"))


def convergence(trace: DataFrame) -> DataFrame:
    """(round, vertices, converged, rate): vertices whose whole profile is final after the round."""
    last = trace.groupBy("side", "id", "slot").agg(F.min("bound").alias("final"))
    per = trace.join(last, ["side", "id", "slot"]).groupBy("round", "side", "id").agg(F.bool_and(F.col("bound") == F.col("final")).alias("done"))
    return per.groupBy("round").agg(F.count("*").alias("vertices"), F.count_if("done").alias("converged"), (F.count_if("done") / F.count("*")).alias("rate"))


def convergence_of_moves(moves: DataFrame, vertices: int, rounds: int) -> DataFrame:
    """convergence of block rounds: a vertex is final after the last round in which its profile changed."""
    last = moves.groupBy("side", "id").agg(F.max("round").alias("last"))
    numbers = moves.sparkSession.range(rounds).select(F.col("id").cast("int").alias("round"))
    late = numbers.join(last.groupBy("last").agg(F.count("*").alias("n")), F.col("last") > F.col("round"), "left").groupBy("round").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("open"))
    done = F.lit(vertices) - F.col("open")
    return late.select("round", F.lit(vertices).cast("long").alias("vertices"), done.alias("converged"), (done / F.lit(vertices)).alias("rate"))


def communication(trace: DataFrame, g: Bipartite, form: str = "folded") -> DataFrame:
    """(round, messages, pairs, pairs_once, bytes): a changed vertex sends its whole profile to every neighbour; pairs_once counts a profile once per sender; 8 bytes a pair."""
    s = degree_stats(g).withColumn("id", F.col("id").cast("string"))
    slots = F.when((F.col("side") == "U") | F.lit(form == "mixed"), F.col("d")).otherwise(F.col("max_nbr_d")).cast("long")
    moved = trace.where("round > 0 and changed").select("round", "side", "id").distinct().join(s, ["side", "id"])
    per = moved.groupBy("round").agg(F.sum("d").alias("messages"), F.sum(F.col("d") * slots).alias("pairs"), F.sum(slots).alias("pairs_once"))
    return per.withColumn("bytes", F.col("pairs") * 8)


def partition_quality(g: Bipartite, blocks: DataFrame) -> DataFrame:
    """(block, vertices, edges, crossing): edges count in the block of each end, crossing ones have another block at the other end."""
    kind = dict(g.edges.dtypes)
    of = lambda side, end: blocks.where(F.col("side") == side).select(F.col("id").cast(kind[end]).alias(end), F.col("block").alias(f"b{end}"))
    placed = g.edges.join(of("U", "u"), "u").join(of("V", "v"), "v").select("bu", "bv")
    e = placed.withColumn("block", F.explode(F.array_distinct(F.array("bu", "bv")))).groupBy("block").agg(F.count("*").alias("edges"), F.count_if(F.col("bu") != F.col("bv")).alias("crossing"))
    v = blocks.groupBy("block").agg(F.count("*").alias("vertices"))
    return v.join(e, "block", "left").select("block", "vertices", F.coalesce("edges", F.lit(0)).alias("edges"), F.coalesce("crossing", F.lit(0)).alias("crossing"))


def straggler(trace: DataFrame) -> DataFrame:
    """(round, most, median): local rounds of the slowest and the median block."""
    return trace.groupBy("round").agg(F.max("local_rounds").alias("most"), F.median("local_rounds").alias("median"))


def timed(fn):
    began = time.perf_counter()
    out = fn()
    return out, time.perf_counter() - began


def local_graph(g: Bipartite, most: int = 5_000_000):
    """(u, v, n_u, n_v) as numbers on the driver, U in id order, then V; refuses large graphs."""
    if g.edges.limit(most + 1).count() > most:
        raise ValueError(f"over {most} edges are too many for one machine")
    p = g.edges.toPandas()
    us, u = np.unique(p["u"].to_numpy(), return_inverse=True)
    vs, v = np.unique(p["v"].to_numpy(), return_inverse=True)
    return u, v, len(us), len(vs)


def _sub(u, v, du, a):
    keep = du[u] >= a
    uu, ui = np.unique(u[keep], return_inverse=True)
    vv, vi = np.unique(v[keep], return_inverse=True)
    return uu, ui, vv, vi


def simulated(u, v, n_u: int, n_v: int, framework: str = "vertex", block: np.ndarray | None = None) -> dict:
    """Rounds and traffic of the folded form on one machine. block: of U vertices, then of V. Messages count edges from changed vertices (for blocks: edges to other blocks); the order-0 exchange is not counted."""
    du, dv = np.bincount(u, minlength=n_u), np.bincount(v, minlength=n_v)
    most_v = np.zeros(n_v, int)
    np.maximum.at(most_v, v, du[u])
    if framework == "vertex":
        sent_u, sent_v = du * 1, dv * 1
    else:
        away = block[u] != block[n_u + v]
        sent_u, sent_v = np.bincount(u[away], minlength=n_u), np.bincount(v[away], minlength=n_v)
    changed: list[tuple[np.ndarray, np.ndarray]] = []

    def note(r, x, y):
        while len(changed) <= r:
            changed.append((np.zeros(n_u, bool), np.zeros(n_v, bool)))
        changed[r][0][x], changed[r][1][y] = True, True

    slots = range(1, int(du.max()) + 1)
    if framework == "vertex":
        for a in slots:
            uu, ui, vv, vi = _sub(u, v, du, a)
            trace: list = []
            top_u = np.zeros(len(uu), np.int64)
            np.maximum.at(top_u, ui, dv[vv][vi])
            kernels.slot_fixpoint(ui, vi, a, top_u, dv[vv], alternate=False, trace=trace)
            for r, (x, y) in enumerate(trace):
                note(r, uu[x], vv[y])
    else:
        for a in slots:
            uu, ui, vv, vi = _sub(u, v, du, a)
            bu = np.zeros(len(uu), np.int64)
            np.maximum.at(bu, ui, dv[vv][vi])
            bv = dv[vv].astype(np.int64)
            blocks_u, blocks_v = block[uu], block[n_u + vv]
            r = 0
            while True:
                nu, nv = bu.copy(), bv.copy()
                for k in np.unique(np.concatenate((blocks_u, blocks_v))):
                    own_u, own_v = blocks_u == k, blocks_v == k
                    xu, xv, _ = kernels.slot_block(ui, vi, a, bu, bv, own_u, own_v)
                    nu[own_u], nv[own_v] = xu[own_u], xv[own_v]
                x, y = np.flatnonzero(nu < bu), np.flatnonzero(nv < bv)
                if not len(x) and not len(y):
                    break
                note(r, uu[x], vv[y])
                bu, bv, r = nu, nv, r + 1
    messages = sum(int(sent_u[x].sum() + sent_v[y].sum()) for x, y in changed)
    pairs = sum(int((sent_u * du)[x].sum() + (sent_v * most_v)[y].sum()) for x, y in changed)
    # the mixed form changes the same vertices in the same rounds, but its V profiles have as many slots as V has neighbours
    mixed = sum(int((sent_u * du)[x].sum() + (sent_v * dv)[y].sum()) for x, y in changed)
    active = [(x, y) for x, y in changed if x.any() or y.any()]
    return {"rounds": len(active) + 1, "messages": messages, "pairs": pairs, "pairs_mixed": mixed, "bytes": 8 * pairs}


def exact_match(a: Result, b: Result) -> DataFrame:
    """Rows of either result that the other lacks."""
    x, y = cut(a.profiles()), cut(b.profiles())
    return x.exceptAll(y).unionByName(y.exceptAll(x))


def dual_rows(own: tuple[DataFrame, DataFrame], swapped: tuple[DataFrame, DataFrame]) -> DataFrame:
    """exact_match of a graph and its swap from their runs of slots: points of all profiles are compared, and slots written out of those alone that differ."""
    a, b = [points(r) for r in own], [points(r, True) for r in reversed(swapped)]

    def differing(x: DataFrame, y: DataFrame) -> DataFrame:
        both = x.withColumn("n", F.lit(1)).unionByName(y.withColumn("n", F.lit(-1)))
        return cut(both.groupBy("id", "alpha", "beta").agg(F.sum("n").alias("n")).where("n <> 0").select("id").distinct())

    out = []
    for (x, y), slots in zip(zip(a, b, strict=True), (("beta", "alpha"), ("alpha", "beta")), strict=True):
        ids = differing(x, y)
        x, y = (cut(transposed(p.join(ids, "id", "left_semi"), *slots)) if not ids.isEmpty() else transposed(ids.select("id", F.lit(0).alias("alpha"), F.lit(0).alias("beta")), *slots) for p in (x, y))
        out.append(x.exceptAll(y).unionByName(y.exceptAll(x)))
    return joined_sides(*out)


def peak_bytes(fn) -> tuple[object, int]:
    """Result and peak of Python-traced memory of a centralized run."""
    import tracemalloc

    tracemalloc.start()
    out = fn()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    return out, peak


def frame(spark, rows: list[dict]) -> DataFrame:
    return spark.createDataFrame(pd.DataFrame(rows))


