"""Block rounds: every block settles its own vertices while the bounds of others stay, then changed profiles cross to the blocks that see them.

A block is one task: its edges and the profiles it sees, each once. Blocks without a new profile from elsewhere rest. Choose as many blocks as a task's memory asks for; rounds grow slowly with their number."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bicores.operators import kernels
from bicores.operators.decompose import MAX_ROUNDS, Result, transposed
from bicores.operators.graph import Bipartite, side_stats
from bicores.state import cut, stored

VARIANTS = ("base", "prune", "fold", "full")
FOUND = "block int, n long, prof array<int>, local_rounds int, work long, tried long"


def settled(edges: pd.DataFrame, held: pd.DataFrame, mixed: bool, prune: bool) -> pd.DataFrame:
    """Changed profiles of the block's own vertices, and a row of counts without vertex."""
    sides = []
    for side, end in (("U", "u"), ("V", "v")):
        h = held[held["side"] == side].sort_values("n")
        n = h["n"].to_numpy()
        lengths = h["prof"].map(len).to_numpy().astype(np.int64)
        flat = np.concatenate(h["prof"].to_numpy()).astype(np.int64) if len(h) else np.empty(0, np.int64)
        if mixed:
            flat, lengths = kernels.unpacked(flat, lengths)
        sides.append((n, flat, lengths, h["own"].to_numpy().astype(bool), h["fresh"].to_numpy().astype(bool), np.searchsorted(n, edges[end].to_numpy())))
    (ids_u, fu, lu, own_u, fresh_u, u), (ids_v, fv, lv, own_v, fresh_v, v) = sides
    b = kernels.Block(u, v, fu, lu, fv, lv, own_u, own_v)
    # what has news begins: own vertices at first, then the neighbours of profiles that came in
    active_u = np.union1d(np.flatnonzero(fresh_u & own_u), kernels.touched(b.av, np.flatnonzero(fresh_v & ~own_v), len(lu)))
    active_v = np.union1d(np.flatnonzero(fresh_v & own_v), kernels.touched(b.au, np.flatnonzero(fresh_u & ~own_u), len(lv)))
    (b.mixed if mixed else b.folded)(active_u[own_u[active_u]], active_v[own_v[active_v]], prune)
    out = [(None, None)]
    for ids, new, old, lengths, starts in ((ids_u, b.fu, fu, lu, b.su), (ids_v, b.fv, fv, lv, b.sv)):
        fell = np.flatnonzero(np.add.reduceat(new != old, starts) > 0) if len(new) else np.empty(0, np.int64)
        if mixed and len(fell):
            n = lengths[fell]
            new, lengths = kernels.packed(new[np.repeat(starts[fell] - kernels.ragged(n), n) + np.arange(n.sum())], n)
            out += [(int(ids[i]), p) for i, p in zip(fell, np.split(new, np.cumsum(lengths)[:-1]), strict=True)]
        else:
            out += [(int(ids[i]), new[starts[i] : starts[i] + lengths[i]]) for i in fell]
    frame = pd.DataFrame(out, columns=["n", "prof"]).astype({"n": "Int64"})
    return frame.assign(block=int(held["block"].iloc[0]), local_rounds=b.rounds, work=b.work, tried=b.tried)[[x.split()[0] for x in FOUND.split(", ")]]


def block_rounds(g: Bipartite, blocks: DataFrame | None = None, variant: str = "full", n_blocks: int = 4, max_rounds: int = MAX_ROUNDS) -> Result:
    """blocks: (side, id, block), modulo by default. variant: base and prune run the mixed form, fold and full the folded one; prune and full with range pruning.

    trace: a row for every round and block that ran: local rounds, vertices whose profile changed, slots computed, values tried, edges to other blocks that carried a profile (messages), slots over these edges (pairs),
    slots sent once to each block (pairs_once). rounds counts the confirming round too, in which no block has anything to do."""
    from bicores.operators.partitioners import joint_ids, modulo

    if variant not in VARIANTS:
        raise ValueError(f"variant is one of {VARIANTS}")
    mixed, prune = variant in ("base", "prune"), variant in ("prune", "full")
    g = stored(g)
    ids = cut(joint_ids(g))
    blocks = modulo(g, n_blocks) if blocks is None else blocks
    kinds, key = dict(g.edges.dtypes), dict(ids.dtypes)["id"]
    placed = cut(ids.join(blocks.select("side", F.col("id").cast(key).alias("id"), "block"), ["side", "id"]).select("n", "side", "id", "block"))
    numbered = lambda side, end: placed.where(F.col("side") == side).select(F.col("id").alias(end), F.col("n").alias(f"n{end}"), F.col("block").alias(f"b{end}"))
    ends = g.edges.select(F.col("u").cast(key), F.col("v").cast(key)).join(numbered("U", "u"), "u").join(numbered("V", "v"), "v")
    edges = cut(ends.select(F.col("nu").alias("u"), F.col("nv").alias("v"), F.explode(F.array_distinct(F.array("bu", "bv"))).alias("block"), "bu", "bv"))
    # who sees a vertex of another block, over how many edges
    away = edges.where("bu <> bv")
    sees = cut(away.where("block = bu").select(F.col("u").alias("n"), F.col("bv").alias("block")).unionByName(away.where("block = bv").select(F.col("v").alias("n"), F.col("bu").alias("block"))).groupBy("n", "block").agg(F.count("*").alias("edges")))
    # a mixed profile travels as value and length of each run in turn: a hub has a slot for each neighbour, but only as many values as its neighbours have slots
    begin = lambda slots, value: [f"{slots} AS slots", f"array({value}, {slots}) AS prof" if mixed else f"array_repeat({value}, {slots}) AS prof"]
    start = lambda side, end, *both: side_stats(g, end).selectExpr(f"'{side}' AS side", f"CAST(id AS {key}) AS id", *begin(*both))
    first = start("U", "u", "d", "max_nbr_d").unionByName(start("V", "v", "d", "max_nbr_d") if mixed else start("V", "v", "max_nbr_d", "d"))
    profiles = cut(placed.join(first, ["side", "id"]).select("n", "side", "block", "prof", "slots"))
    sees = cut(sees.join(profiles.select("n", "slots"), "n"))
    profiles = profiles.drop("slots")
    seen = profiles.select("block", "n", "side", F.lit(True).alias("own"), F.lit(True).alias("fresh"), "prof")
    held = cut(seen.unionByName(profiles.drop("block").join(sees, "n").select("block", "n", "side", F.lit(False).alias("own"), F.lit(False).alias("fresh"), "prof")))
    local = edges.select("block", "u", "v")
    run = lambda e, h: settled(e, h, mixed, prune)
    trace, moves, changing, active = [], [], 0, None
    for number in range(1, max_rounds + 1):
        only = lambda df: df if active is None else df.join(F.broadcast(active), "block", "left_semi")  # noqa: B023, E731
        found = cut(only(local).groupBy("block").cogroup(only(held).groupBy("block")).applyInPandas(run, FOUND))
        fell = found.where("n is not null").select("block", "n", "prof")
        sent = cut(fell.select("n", "prof", F.col("block").alias("from")).join(sees, "n"))
        traffic = sent.groupBy(F.col("from").alias("block")).agg(F.sum("edges").alias("messages"), F.sum(F.col("edges") * F.col("slots")).alias("pairs"), F.sum("slots").alias("pairs_once"))
        per = found.groupBy("block").agg(F.max("local_rounds").alias("local_rounds"), F.count("n").alias("changed"), F.max("work").alias("work"), F.max("tried").alias("tried"))
        zero = [F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in ("messages", "pairs", "pairs_once")]
        trace.append(per.join(traffic, "block", "left").select("block", "local_rounds", "changed", "work", "tried", *zero, F.lit(number).alias("round")))
        changing += not fell.isEmpty()
        moves.append(fell.select(F.lit(number).alias("round"), "n"))
        news = fell.select("block", "n", "prof", F.lit(False).alias("fresh")).unionByName(sent.select("block", "n", "prof", F.lit(True).alias("fresh")))
        # a union instead of a join: estimated sizes of joins multiply from round to round, until planning takes longer than the work
        both = held.select("block", "n", "side", "own", "prof", F.lit(False).alias("fresh"), F.lit(0).alias("at")).unionByName(news.withColumn("at", F.lit(1)), allowMissingColumns=True)
        held = cut(both.groupBy("block", "n").agg(F.max("side").alias("side"), F.max("own").alias("own"), F.max_by("fresh", "at").alias("fresh"), F.max_by("prof", "at").alias("prof")))
        active = sent.select("block").distinct()
        if sent.isEmpty():
            break
    else:
        raise RuntimeError(f"block rounds did not settle in {max_rounds} rounds")
    out, moved = trace[0], moves[0]
    for t, m in zip(trace[1:], moves[1:], strict=True):
        out, moved = out.unionByName(t), moved.unionByName(m)
    final = held.where("own").select("n", "side", "prof").join(placed.select("n", "id"), "n")
    if mixed:
        runs = F.filter(F.transform("prof", lambda x, i: F.when(i % 2 == 0, F.array_repeat(x, F.get("prof", i + 1)))), lambda r: r.isNotNull())
        final = final.withColumn("prof", F.flatten(runs))
    rows = lambda side, kind, slot, value: final.where(F.col("side") == side).select(F.col("id").cast(kind).alias("id"), F.posexplode("prof").alias("i", value)).select("id", (F.col("i") + 1).cast("int").alias(slot), value)
    u_beta = rows("U", kinds["u"], "alpha", "beta").select("id", "alpha", "beta")
    v_beta = transposed(rows("V", kinds["v"], "beta", "alpha"), "beta", "alpha") if mixed else rows("V", kinds["v"], "alpha", "beta").select("id", "alpha", "beta")
    return Result(u_beta, v_beta, changing + 1, out, moved.join(placed.select("n", "side", "id"), "n").select("round", "side", "id"))
