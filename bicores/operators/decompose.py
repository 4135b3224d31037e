"""Full core decomposition: drivers of rounds over tables, and the slot-local finish.

All variants give the same profiles. ``folded`` is the default: slots are independent, so slots whose live edges fit a task are settled there in one go, without further rounds: a task takes a run of neighbouring slots, reads its
edges once and goes from the highest slot down, each pruned by the bounds of the one above. Larger slots run as rounds over tables, in batches of bounded size."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bicores.functions import native
from bicores.operators import bounds, kernels, sheets
from bicores.operators.graph import Bipartite, joined_sides, side_stats, swap, with_degrees
from bicores.state import cut, stored, unused_freed

#: Live edges of a slot up to which one task settles it (two ints an edge, several times over).
TASK_EDGES = 4_000_000
#: Slot edges that a task's run of slots goes through at least, if there are as many, and at most; slot edges of a batch of large slots.
RUN_LEAST, RUN_MOST, BATCH_MOST = 50_000, 50_000_000, 2_000_000_000
MAX_ROUNDS = 10_000


@dataclass(frozen=True)
class Result:
    """u_beta: (id, alpha, beta) for every slot of U; v_beta: the same for V's folded profile; rounds: table rounds run, the last one without change included (0: slot-local); trace: see the driver;
    moves: (round, side, id) of profiles that changed, for block rounds."""

    u_beta: DataFrame
    v_beta: DataFrame
    rounds: int = 0
    trace: DataFrame | None = None
    moves: DataFrame | None = None

    @property
    def runs(self) -> tuple[DataFrame, DataFrame]:
        """folded_runs of these profiles."""
        return tuple(rows.groupBy("id", "beta").agg(F.min("alpha").alias("first"), F.max("alpha").alias("last")).select("id", "first", "last", "beta") for rows in (self.u_beta, self.v_beta))

    @property
    def v_alpha(self) -> DataFrame:
        """(id, alpha, beta): one row per beta slot of V, alpha its value."""
        return transposed(self.v_beta, "alpha", "beta")

    @property
    def u_alpha(self) -> DataFrame:
        """One row per beta slot of U, alpha its value."""
        return transposed(self.u_beta, "alpha", "beta")

    def profiles(self) -> DataFrame:
        """(side, id, alpha, beta): beta profiles of U, alpha profiles of V; ids as strings where the sides' types differ."""
        return joined_sides(self.u_beta, self.v_alpha)

    def arrays(self) -> DataFrame:
        """(side, id, profile) of U's beta and V's folded beta profile."""
        return joined_sides(self.u_beta, self.v_beta).groupBy("side", "id").agg(F.transform(F.array_sort(F.collect_list(F.struct("alpha", "beta"))), lambda p: p["beta"]).alias("profile"))


def transposed(rows: DataFrame, slot: str, value: str) -> DataFrame:
    """Rows of the other profile from rows of one: for every value up to the largest, the largest slot that holds it. Only corners of the profile are multiplied."""
    last = rows.groupBy("id", value).agg(F.max(slot).alias(slot))
    spread = last.groupBy("id").agg(F.array_sort(F.collect_list(F.struct(F.col(value), F.col(slot)))).alias("c"))
    gaps = F.transform("c", lambda x, i: F.struct(F.when(i == 0, 1).otherwise(F.get(F.col("c"), i - 1)[value] + 1).alias("lo"), x[value].alias("hi"), x[slot].alias(slot)))
    runs = spread.select("id", F.explode(gaps).alias("g"))
    return runs.select("id", F.col(f"g.{slot}").cast("int").alias(slot), F.explode(F.sequence(F.col("g.lo").cast("int"), F.col("g.hi").cast("int"))).alias(value)).select("id", "alpha", "beta")


def _slot_rows(alpha: int, us, vs, bu, bv) -> pd.DataFrame:
    def column(ids, before: int, after: int) -> pd.Series:
        kind = object if ids.dtype == object else "Int64"
        return pd.Series([None] * before + list(ids) + [None] * after, dtype=kind)

    return pd.DataFrame({"alpha": alpha, "u": column(us, 0, len(vs)), "v": column(vs, len(us), 0), "b": np.concatenate((bu, bv)).astype(np.int32)})


def slot_runs(by_degree: list[tuple[int, int]], low: int, parallel: int, cap: int = RUN_MOST) -> list[tuple[int, int]]:
    """Runs (first, last) of slots from ``low`` up, ascending, of about equal slot edges. by_degree: (degree, edges of U vertices of that degree), descending."""
    top, edges = by_degree[0][0] if by_degree else 0, dict(by_degree)
    live, total = {}, 0
    for a in range(top, 0, -1):
        total += edges.get(a, 0)
        live[a] = total
    most = min(cap, max(RUN_LEAST, sum(live[a] for a in range(low, top + 1)) // (2 * parallel)))
    runs, last, held = [], top, 0
    for a in range(top, low - 1, -1):
        held += live[a]
        if held >= most or a == low:
            runs.append((a, last))
            last, held = a - 1, 0
    return runs[::-1]


def _dealt(g: Bipartite, low: int, by_degree: list[tuple[int, int]], cap: int = RUN_MOST) -> tuple[DataFrame, list[tuple[int, int]]]:
    """(u, v, run) of edges for the runs of slots from ``low`` up that their U end reaches, and the runs."""
    spark = g.spark
    runs = slot_runs(by_degree, low, spark.sparkContext.defaultParallelism, cap)
    reached = [(d, sum(first <= d for first, _ in runs)) for d, _ in by_degree if d >= low]
    du = g.edges.groupBy("u").agg(F.count("*").cast("int").alias("du")).join(F.broadcast(spark.createDataFrame(reached, "du int, runs int")), "du")
    return g.edges.join(du, "u").select("u", "v", F.explode(F.sequence(F.lit(0), F.col("runs") - 1)).alias("run")), runs


def _settled(g: Bipartite, low: int, method: str, by_degree: list[tuple[int, int]], prune: bool = True) -> DataFrame:
    """(alpha, u, v, b) of the slots from ``low`` up: rows of U have no v, rows of V no u. An edge goes once to each run that has a slot its U end reaches."""
    types = dict(g.edges.dtypes)
    dealt, runs = _dealt(g, low, by_degree)

    def settle(group: pd.DataFrame) -> pd.DataFrame:
        first, last = runs[int(group["run"].iloc[0])]
        u, us = pd.factorize(group["u"])
        v, vs = pd.factorize(group["v"])
        if method == "bounds":
            return pd.concat([_slot_rows(a, us[at], vs[av], bu, bv) for a, at, bu, av, bv, _ in kernels.slot_run(u, v, first, last, prune)], ignore_index=True)
        out, du = [], np.bincount(u)
        for a in range(first, min(last, int(du.max())) + 1):
            some = du[u] >= a
            at, ui = np.unique(u[some], return_inverse=True)
            av, vi = np.unique(v[some], return_inverse=True)
            out.append(_slot_rows(a, us[at], vs[av], *kernels.slot_peel(ui, vi, a)))
        return pd.concat(out, ignore_index=True)

    return dealt.groupBy("run").applyInPandas(settle, f"alpha int, u {types['u']}, v {types['v']}, b int")


def _settled_runs(g: Bipartite, low: int, by_degree: list[tuple[int, int]]) -> DataFrame:
    """(first, last, u, v, b): _settled with slots of equal bounds in one row; tasks climb from a run's first slot."""
    types = dict(g.edges.dtypes)
    # slots cost only where bounds change, so their number doesn't limit a run
    dealt, runs = _dealt(g, low, by_degree, sum(d * m for d, m in by_degree) + 1)

    def settle(group: pd.DataFrame) -> pd.DataFrame:
        u, us = pd.factorize(group["u"])
        v, vs = pd.factorize(group["v"])
        out, empty = [], (us[:0], vs[:0])
        for side, at, first, last, b in kernels.slot_climb(u, v, *runs[int(group["run"].iloc[0])]):
            rows = _slot_rows(0, *((us[at], empty[1]) if side == 0 else (empty[0], vs[at])), b, b[:0])
            out.append(rows.drop(columns="alpha").assign(first=first.astype(np.int32), last=last.astype(np.int32)))
        return pd.concat(out, ignore_index=True)

    return dealt.groupBy("run").applyInPandas(settle, f"first int, last int, u {types['u']}, v {types['v']}, b int")


def folded_runs(g: Bipartite, budget: int = TASK_EDGES, max_rounds: int = MAX_ROUNDS) -> tuple[DataFrame, DataFrame]:
    """The folded form with equal bounds of slots in a row kept as one row: (id, first, last, beta) of U and of V. A vertex beside a hub has as many slots as the hub has neighbours, but no more values than it has itself; runs of slots that
    were settled apart stay apart."""
    g = stored(g)
    by_degree = live_edges(g)
    low, _ = first_local_slot(g, budget, by_degree)
    rows = cut(_settled_runs(g, low, by_degree))
    unused_freed(g.spark)
    u, v = (rows.where(f"{end} is not null").select(F.col(end).alias("id"), "first", "last", F.col("b").alias("beta")) for end in "uv")
    if low == 1:
        return u, v
    head = _large_slots(g, by_degree, low - 1, budget, "alternate", max_rounds, runs=True)
    return u.unionByName(head[0]), v.unionByName(head[1])


def points(runs: DataFrame, swapped: bool = False) -> DataFrame:
    """(id, alpha, beta): for every value of a profile its last slot. A profile and its transposed one have the same points."""
    p = runs.groupBy("id", F.col("beta").cast("int").alias("b")).agg(F.max("last").cast("int").alias("a"))
    return p.select("id", F.col("b" if swapped else "a").alias("alpha"), F.col("a" if swapped else "b").alias("beta"))


def live_edges(g: Bipartite) -> list[tuple[int, int]]:
    """(degree, edges of U vertices of that degree), descending: as many rows as there are distinct degrees."""
    d = g.edges.groupBy("u").agg(F.count("*").alias("d"))
    return [(r["d"], r["m"]) for r in d.groupBy("d").agg(F.sum("d").alias("m")).orderBy(F.desc("d")).collect()]


def first_local_slot(g: Bipartite, budget: int, by_degree: list[tuple[int, int]] | None = None) -> tuple[int, int]:
    """The smallest slot that one task can settle, and the largest slot there is."""
    total, low, by_degree = 0, 1, live_edges(g) if by_degree is None else by_degree
    for d, m in by_degree:
        total += m
        if total > budget:
            low = d + 1
            break
    return low, by_degree[0][0] if by_degree else 0


def _split(rows: DataFrame) -> tuple[DataFrame, DataFrame]:
    u = rows.where("u is not null").select(F.col("u").alias("id"), "alpha", F.col("b").alias("beta"))
    return u, rows.where("v is not null").select(F.col("v").alias("id"), "alpha", F.col("b").alias("beta"))


def batches_of(by_degree: list[tuple[int, int]], low: int, high: int, most: int = BATCH_MOST) -> list[tuple[int, int]]:
    """Batches (first, last) of slots within [low, high], ascending, of at most so many slot edges, or of one slot."""
    edges = sorted(by_degree)
    live, at = sum(m for _, m in edges), 0
    out, first, held = [], low, 0
    for a in range(1, high + 1):
        while at < len(edges) and edges[at][0] < a:
            live -= edges[at][1]
            at += 1
        if a < low:
            continue
        if held and held + live > most:
            out.append((first, a - 1))
            first, held = a, 0
        held += live
    return [*out, (first, high)] if high >= low else out


def folded(g: Bipartite, layout: str = "local", schedule: str = "alternate", prune: bool = True, slot_batches: int = 1, init: tuple[DataFrame, DataFrame] | None = None, budget: int = TASK_EDGES, keep_trace: bool = False, max_rounds: int = MAX_ROUNDS) -> Result:
    """Decomposition in the folded form. layout: 'local', or rounds over tables as 'long', 'hist' or 'array'; init: upper bounds (alpha, id, b) of both sides to start from ('long' and 'hist').

    prune: range pruning. Slots go from high to low, and a slot whose bound its successor already reaches isn't computed: in local runs and in array rounds. Rounds over rows ('long', 'hist', and the large slots
    beside local runs) compute all slots of a round at once, so there is nothing to prune by; they skip vertices without news instead."""
    g = stored(g)
    if layout == "array":
        if init is not None:
            raise ValueError("array rounds start from order 0")
        return _array_rounds(g, schedule, prune, max_rounds, keep_trace)
    if layout == "local" and init is None and not keep_trace:
        by_degree = live_edges(g)
        low, _ = first_local_slot(g, budget, by_degree)
        u, v = _split(cut(_settled(g, low, "bounds", by_degree, prune)))
        if low == 1:
            return Result(u, v)
        head = _large_slots(g, by_degree, low - 1, budget, schedule, max_rounds)
        return Result(u.unionByName(head.u_beta), v.unionByName(head.v_beta), head.rounds)
    layout = "hist" if layout == "local" else layout
    if slot_batches == 1:
        return _rounds(g, 1, None, layout, schedule, init, keep_trace, max_rounds)
    if init is not None or keep_trace:
        raise ValueError("batches of slots start from each other and keep no trace")
    _, top = first_local_slot(g, 0)
    step = max(1, -(-top // slot_batches))
    return _batched(g, [(low, min(top, low + step - 1)) for low in range(1, top + 1, step)], layout, schedule, max_rounds)


def _large_slots(g: Bipartite, by_degree: list[tuple[int, int]], high: int, budget: int, schedule: str, max_rounds: int, runs: bool = False):
    """Slots 1 to high, as a result or as runs: over sheets, or over tables where a vertex alone has more edges than a task takes."""
    degree = max(by_degree[0][0], _largest(g, "v"))
    if degree > budget:
        found = _batched(g, batches_of(by_degree, 1, high), "hist", schedule, max_rounds)
        return found.runs if runs else found
    parts = _sheet_parts(g, by_degree, budget)
    found = sheets.settled(g, batches_of(by_degree, 1, high, sheets.SLOTS_MOST), degree, parts, max_rounds, runs)
    return found[:2] if runs else Result(*found)


def _largest(g: Bipartite, end: str) -> int:
    return g.edges.groupBy(end).agg(F.count("*").alias("d")).agg(F.max("d")).first()[0]


def _sheet_parts(g: Bipartite, by_degree: list[tuple[int, int]], budget: int) -> int:
    edges, most = sum(m for _, m in by_degree), min(budget, sheets.PART_EDGES)
    return max(-(-edges // most), min(g.spark.sparkContext.defaultParallelism, -(-edges // RUN_LEAST)))


def _batched(g: Bipartite, batches: list[tuple[int, int]], layout: str, schedule: str, max_rounds: int) -> Result:
    """Batches of slots one after the other. A later slot is nowhere above an earlier one, so the last slot of a batch bounds the next batch."""
    parts, before, rounds = [], None, 0
    for (low, high), after in zip(batches, [*batches[1:], None], strict=True):
        found = _rounds(g, low, high, layout, schedule, before, False, max_rounds)
        if after:
            slots = F.explode(F.sequence(F.lit(after[0]), F.lit(after[1]))).alias("alpha")
            before = tuple(rows.where(F.col("alpha") == high).select(slots, "id", F.col("beta").alias("b")) for rows in (found.u_beta, found.v_beta))
        parts.append(found)
        rounds = max(rounds, found.rounds)
    u, v = parts[0].u_beta, parts[0].v_beta
    for p in parts[1:]:
        u, v = u.unionByName(p.u_beta), v.unionByName(p.v_beta)
    return Result(u, v, rounds)


def _unsettled(max_rounds: int) -> RuntimeError:
    return RuntimeError(f"bounds did not settle in {max_rounds} rounds")


def _rounds(g, low, high, layout, schedule, init, keep_trace, max_rounds) -> Result:
    """Rounds over (alpha, id, b) tables. After the first round only slots of vertices with a changed neighbour are computed again; a round is one stored table and one count of changes."""
    edges = cut(bounds.slot_edges(g, low, high))
    su, sv = bounds.init_folded(g, low, high)
    if init is not None:
        known = lambda s, i: s.join(i.select("alpha", "id", F.col("b").alias("cap")), ["alpha", "id"], "left").select("alpha", "id", F.least("b", F.coalesce("cap", "b")).alias("b"))
        su, sv = known(su, init[0]), known(sv, init[1])
    flagged = lambda s: cut(s.select("alpha", "id", "b", F.lit(True).alias("changed")))
    su, sv = flagged(su), flagged(sv)
    trace = [(0, su, sv)] if keep_trace else []
    number = 0

    def hit(state, own, other):
        """Slot edges whose ``own`` end has a changed neighbour."""
        moved = state.where("changed").select("alpha", F.col("id").alias(other))
        return edges.join(edges.join(moved, ["alpha", other], "left_semi").select("alpha", own).distinct(), ["alpha", own], "left_semi")

    def merged(old, new):
        both = old.select("alpha", "id", "b").join(new.select("alpha", "id", F.col("b").alias("now")), ["alpha", "id"], "left")
        now = F.least("b", F.coalesce("now", "b"))
        return cut(both.select("alpha", "id", now.alias("b"), (now < F.col("b")).alias("changed")))

    moved = 1
    while moved:
        if number == max_rounds:
            raise _unsettled(max_rounds)
        number += 1
        first = number == 1
        new_u = merged(su, bounds.top_step(edges if first else hit(sv, "u", "v"), sv, layout))
        source = new_u if schedule == "alternate" else su
        new_v = merged(sv, bounds.h_step(edges if first else hit(source, "v", "u"), source, layout))
        su, sv = new_u, new_v
        moved = su.where("changed").count() + sv.where("changed").count()
        if keep_trace:
            trace.append((number, su, sv))
    out = lambda s: s.select("id", F.col("alpha").cast("int").alias("alpha"), F.col("b").cast("int").alias("beta"))
    return Result(out(su), out(sv), number, _trace(trace) if keep_trace else None)


def _trace(rounds) -> DataFrame:
    out = None
    for n, su, sv in rounds:
        for side, s in (("U", su), ("V", sv)):
            rows = s.select(F.lit(n).alias("round"), F.lit(side).alias("side"), F.col("id").cast("string").alias("id"), F.col("alpha").cast("int").alias("slot"), F.col("b").cast("int").alias("bound"), "changed")
            out = rows if out is None else out.unionByName(rows)
    return out


def _profile_rounds(edges: DataFrame, pu: DataFrame, pv: DataFrame, send_u, send_v, new_u, new_v, schedule: str, max_rounds: int, keep_trace: bool):
    """Rounds over profile arrays (id, prof, d): a vertex that a neighbour's change reached gathers its neighbours' profiles and computes its own anew. d: null, or how many slots a profile has that is kept transposed.

    send_u, send_v: what U (or V) reads of a neighbour's prof, from that column and those of edges (u, v, more). new_u, new_v: builders of the new profile from the columns profs, old and d."""
    begun = lambda p: cut(p.select("id", "prof", F.col("prof").alias("old"), "d", F.lit(True).alias("changed")))
    pu, pv = begun(pu), begun(pv)
    trace, kind = [(0, pu, pv)] if keep_trace else [], dict(pu.dtypes)["prof"]

    def one(theirs, mine, own, other, build, first):
        near = edges
        if not first:
            moved = theirs.where("changed").select(F.col("id").alias(other))
            near = edges.join(edges.join(moved, other, "left_semi").select(own).distinct(), own, "left_semi")
        sent = near.join(theirs.select(F.col("id").alias(other), "prof"), other).withColumn("prof", send_u if own == "u" else send_v)
        # a union with what a vertex had: joins would multiply Spark's size estimates from round to round, until planning takes longer than the work
        had = mine.select("id", F.lit(None).cast(kind).alias("msg"), F.col("prof").alias("old"), "d")
        got = sent.select(F.col(own).alias("id"), F.col("prof").alias("msg"), F.lit(None).cast(kind).alias("old"), F.lit(None).cast("int").alias("d"))
        both = had.unionByName(got).groupBy("id").agg(F.collect_list("msg").alias("profs"), F.first("old", ignorenulls=True).alias("old"), F.first("d", ignorenulls=True).alias("d"))
        now = both.select("id", "old", "d", F.when(F.size("profs") == 0, F.col("old")).otherwise(build("profs", "old")).alias("prof"))
        return cut(now.select("id", "prof", "old", "d", (F.col("prof") != F.col("old")).alias("changed")))

    number, moved = 0, 1
    while moved:
        if number == max_rounds:
            raise _unsettled(max_rounds)
        number += 1
        nu = one(pv, pu, "u", "v", new_u, number == 1)
        nv = one(nu if schedule == "alternate" else pu, pv, "v", "u", new_v, number == 1)
        moved = nu.where("changed").count() + nv.where("changed").count()
        pu, pv = nu, nv
        if keep_trace:
            trace.append((number, pu, pv))
    return _whole(pu), _whole(pv), number, _trace([(n, *(_slots(p) for p in both)) for n, *both in trace]) if keep_trace else None


def _whole(p: DataFrame) -> DataFrame:
    """(id, prof) with profiles that are kept transposed turned back."""
    return p.select("id", _turned_back("prof").alias("prof"))


def _turned_back(prof: str):
    return F.when(F.col("d").isNull(), F.col(prof)).otherwise(native.transpose(prof, F.coalesce("d", F.lit(1))))


def _slots(p: DataFrame) -> DataFrame:
    p = p.select("id", _turned_back("prof").alias("prof"), _turned_back("old").alias("old"), "changed")
    pairs = p.select("id", F.posexplode(F.arrays_zip("prof", "old")).alias("i", "x"), "changed")
    return pairs.select("id", (F.col("i") + 1).alias("alpha"), F.col("x.prof").alias("b"), ((F.col("x.prof") != F.col("x.old")) | (F.col("changed") & (F.col("x.old").isNull()))).alias("changed"))


def _from_high(op, prune: bool):
    """Builder of a profile from its last slot to its first; a slot whose old value its successor's new one reaches is copied if ``prune``. op: (profs, i) -> value of slot i."""

    def build(profs, old):
        start = F.struct(F.lit(0).alias("low"), F.array().cast("array<int>").alias("done"))

        def slot(acc, i):
            before = F.element_at(old, i)
            now = F.least(op(F.col(profs), i), before)
            now = (F.when(acc["low"] == before, before).otherwise(now) if prune else now).cast("int")
            return F.struct(now.alias("low"), F.concat(F.array(now), acc["done"]).alias("done"))

        return F.aggregate(F.sequence(F.size(old), F.lit(1), F.lit(-1)), start, slot, lambda acc: acc["done"])

    return build


def _at(profs, i):
    """Slots i of the profiles that have one."""
    return F.transform(F.filter(profs, lambda p: F.size(p) >= i), lambda p: F.get(p, i - 1))


def _mixed_rounds(g: Bipartite, schedule: str, prune: bool, max_rounds: int, keep_trace: bool):
    """The mixed form over profile arrays, each kept the shorter way: a hub has a slot for each neighbour, but no more values than its neighbours have slots, so it keeps its profile transposed, in as many numbers.

    A vertex reads of each neighbour the slots, transposed, that its own degree reaches, and takes the i-th largest of slots i; one that keeps its profile transposed reads slots as they are and takes their H-indices. Two such
    vertices are never neighbours: each would have more neighbours than the other."""
    def begun(end):
        s = side_stats(g, end)
        hub = F.col("d") > F.col("max_nbr_d")
        return s.select("id", F.when(hub, F.expr("array_repeat(d, max_nbr_d)")).otherwise(F.expr("array_repeat(max_nbr_d, d)")).alias("prof"), F.when(hub, F.col("d")).alias("d"))

    hubs = lambda end: side_stats(g, end).select(F.col("id").alias(end), (F.col("d") > F.col("max_nbr_d")).alias(f"hub_{end}"))
    edges = cut(with_degrees(g).join(hubs("u"), "u").join(hubs("v"), "v").select("u", "v", "du", "dv", "hub_u", "hub_v"))

    def sent(mine, theirs):
        d = F.col(f"d{mine}")
        turned = F.transform(F.sequence(F.lit(1), F.least(d, F.get("prof", F.lit(0)))), lambda b: native.reach("prof", b))
        return F.when(F.col(f"hub_{mine}"), F.col("prof")).when(F.col(f"hub_{theirs}"), F.slice("prof", F.lit(1), d)).otherwise(turned)

    build = _from_high(lambda profs, i: F.when(F.col("d").isNull(), native.kth_largest(_at(profs, i), i)).otherwise(native.h_index(_at(profs, i))), prune)
    return _profile_rounds(edges, begun("u"), begun("v"), sent("u", "v"), sent("v", "u"), build, build, schedule, max_rounds, keep_trace)


def _array_rounds(g: Bipartite, schedule: str, prune: bool, max_rounds: int, keep_trace: bool) -> Result:
    """The folded form over profile arrays: V's message is cut to the slots that U has."""
    su, sv = bounds.init_folded(g)
    pack = lambda s: s.groupBy("id").agg(F.transform(F.array_sort(F.collect_list(F.struct("alpha", "b"))), lambda p: p["b"]).alias("prof")).withColumn("d", F.lit(None).cast("int"))
    edges = cut(g.edges.join(g.edges.groupBy("u").agg(F.count("*").cast("int").alias("most")), "u").select("u", "v", "most"))
    top = _from_high(lambda profs, i: native.kth_largest(_at(profs, i), i), prune)
    h = _from_high(lambda profs, i: native.h_index(_at(profs, i)), prune)
    pu, pv, number, trace = _profile_rounds(edges, pack(su), pack(sv), F.slice("prof", F.lit(1), F.col("most")), F.col("prof"), top, h, schedule, max_rounds, keep_trace)
    rows = lambda p: p.select("id", F.posexplode("prof").alias("i", "beta")).select("id", (F.col("i") + 1).alias("alpha"), "beta")
    return Result(rows(pu), rows(pv), number, trace)


def mixed(g: Bipartite, schedule: str = "alternate", prune: bool = False, enumerate_: bool = False, max_rounds: int = MAX_ROUNDS, keep_trace: bool = False) -> Result:
    """Decomposition in the mixed form: beta profiles for U, alpha profiles for V; V's folded profile follows by transposition. enumerate_: by trying values, between both bounds if ``prune``."""
    g = stored(g)
    if enumerate_:
        pu, pv, number = _enumerated(g, prune, max_rounds)
        trace = None
    else:
        pu, pv, number, trace = _mixed_rounds(g, schedule, prune, max_rounds, keep_trace)
    rows = lambda p, slot, value: p.select("id", F.posexplode("prof").alias("i", value)).select("id", (F.col("i") + 1).cast("int").alias(slot), F.col(value).cast("int").alias(value))
    v_alpha = rows(pv, "beta", "alpha")
    return Result(rows(pu, "alpha", "beta"), transposed(v_alpha, "beta", "alpha"), number, trace)


def _enumerated(g: Bipartite, prune: bool, max_rounds: int):
    pu, pv = (cut(p) for p in bounds.init_mixed(g))
    number, moved = 0, 1
    while moved:
        if number == max_rounds:
            raise _unsettled(max_rounds)
        number += 1
        nu, nv = (cut(p) for p in bounds.step_mixed_enumerate(g, pu, pv, prune))
        differ = lambda new, old: new.join(old.withColumnRenamed("prof", "old"), "id").where("prof <> old").count()
        moved = differ(nu, pu) + differ(nv, pv)
        pu, pv = nu, nv
    return pu, pv, number


def swapped_back(r: Result) -> Result:
    """Result of a graph from the result of its swap."""
    turn = lambda rows: rows.select("id", F.col("beta").alias("alpha"), F.col("alpha").alias("beta"))
    # the swap's U profile is V's alpha profile, its folded V profile is U's alpha profile
    return Result(transposed(turn(r.v_beta), "beta", "alpha"), transposed(turn(r.u_beta), "beta", "alpha"), r.rounds)


def full(g: Bipartite, orient: bool = True, **options) -> Result:
    """Folded and range-pruned, slot-local where slots fit; turned to the side with the smaller sum of squared degrees."""
    from bicores.plans.optimizer import cheaper_side

    g = stored(g)
    if orient and cheaper_side(g) == "V":
        return swapped_back(folded(swap(g), **options))
    return folded(g, **options)


def run(g: Bipartite, framework: str = "vertex", variant: str = "full", schedule: str = "sync", blocks: DataFrame | None = None, n_blocks: int = 4, keep_trace: bool = False) -> Result:
    """The eight named variants: rounds of vertices or of blocks; base, prune, fold or full. All four of a framework run in one layout (profile arrays), so that their times compare."""
    from bicores.operators.blocks import VARIANTS, block_rounds

    if variant not in VARIANTS:
        raise ValueError(f"variant is one of {VARIANTS}")
    if framework == "block":
        return block_rounds(g, blocks, variant, n_blocks)
    if variant in ("base", "prune"):
        return mixed(g, schedule, prune=variant == "prune", keep_trace=keep_trace)
    return folded(g, "array", schedule, prune=variant == "full", keep_trace=keep_trace)


def local(g: Bipartite, method: str = "bound", most: int = 5_000_000) -> dict[int, tuple]:
    """Centralized run on the driver: for every slot its U vertices, their bounds, its V vertices and their bounds, as arrays of dense numbers. method: 'bound' or 'peel'. Refuses graphs of over ``most`` edges."""
    from bicores.plans.measures import local_graph

    u, v, *_ = local_graph(g, most)
    if not len(u):
        return {}
    if method == "bound":
        return {a: (x, bu, y, bv) for a, x, bu, y, bv, _ in kernels.slot_run(u, v, 1, len(v))}
    out, du = {}, np.bincount(u)
    for a in range(1, int(du.max()) + 1):
        some = du[u] >= a
        at, ui = np.unique(u[some], return_inverse=True)
        av, vi = np.unique(v[some], return_inverse=True)
        bu, bv = kernels.slot_peel(ui, vi, a)
        out[a] = (at, bu, av, bv)
    return out


def peel(g: Bipartite, budget: int = TASK_EDGES) -> Result:
    """Baseline by deletion: runs of slots in tasks; slots of more edges than a task's budget are peeled by deletion waves over sheets, or over tables where a vertex alone has more edges than a task takes."""
    g = stored(g)
    by_degree = live_edges(g)
    low, _ = first_local_slot(g, budget, by_degree)
    u, v = _split(cut(_settled(g, low, "peel", by_degree)))
    if low == 1:
        return Result(u, v)
    degree, parts = _largest(g, "v"), _sheet_parts(g, by_degree, budget)
    if max(degree, by_degree[0][0]) <= budget:
        head = [sheets.peeled(g, batches_of(by_degree, 1, low - 1, sheets.SLOTS_MOST), degree, parts)]
    else:
        head = [_peeled_slot(g, a) for a in range(1, low)]
    for more_u, more_v in head:
        u, v = u.unionByName(more_u), v.unionByName(more_v)
    return Result(u, v)


def _peeled_slot(g: Bipartite, a: int) -> tuple[DataFrame, DataFrame]:
    """One slot's (id, alpha, beta) of both sides by deletion waves over edge tables: beta rises to the least degree of V that is left, and a vertex keeps the last one it survived."""
    edges, b, seen = g.edges, 1, {"u": [], "v": []}
    while True:
        before, left = -1, 0
        while left != before:
            before = left
            for end, least in (("u", a), ("v", b)):
                kept = edges.groupBy(end).agg(F.count("*").alias("n")).where(F.col("n") >= least).select(end)
                edges = edges.join(kept, end, "left_semi").select("u", "v")
            edges = cut(edges)
            left = edges.count()
        if not left:
            break
        b = edges.groupBy("v").agg(F.count("*").alias("n")).agg(F.min("n")).first()[0]
        for end in "uv":
            seen[end].append(edges.select(F.col(end).alias("id"), F.lit(a).alias("alpha"), F.lit(int(b)).alias("beta")).distinct())
        b += 1

    def last(tables: list[DataFrame], end: str) -> DataFrame:
        out = g.edges.select(F.col(end).alias("id"), F.lit(a).alias("alpha"), F.lit(0).alias("beta")).where("false")
        for t in tables:
            out = out.unionByName(t)
        return out.groupBy("id", "alpha").agg(F.max("beta").alias("beta")).select("id", "alpha", "beta")

    return cut(last(seen["u"], "u")), cut(last(seen["v"], "v"))
