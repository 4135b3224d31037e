"""Rounds of slots that are too large for one task, over sheets: a part of a side's vertices with all their edges in numpy.

Both sides are dealt into parts by a hash of their ids. A sheet holds its own vertices' bounds and a copy of every bound it reads, one row of numbers a slot. Sides take turns: a part enters the bounds that fell elsewhere, tests its
vertices that see one by a count of neighbours, ranks neighbours only where that count no longer holds, and sends what fell to the parts that hold a copy. So edges move once, and then only bounds that fell do.

A vertex is in one task with all its edges: graphs with a hub of more edges than a task takes go by rounds over tables instead."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bicores.operators import kernels
from bicores.operators.graph import Bipartite
from bicores.state import cut, shuffles_freed, unused_freed

#: Edges of a part, as a rule; slot edges of a batch of slots, which are rows of numbers in all sheets together.
PART_EDGES, SLOTS_MOST = 1_500_000, 600_000_000


def sheet(group: pd.DataFrame, parts: int) -> dict:
    """group: own, other, q (the other end's part). Copies stand in order of their part and id, as their owner sends them: ``seen`` are the own vertices that each part sees."""
    mine, ids = pd.factorize(group["own"], sort=True)
    code, others = pd.factorize(group["other"], sort=True)
    q, at = group["q"].to_numpy(), np.empty(len(others), np.int64)
    at[code] = q
    order = np.argsort(at, kind="stable")
    place = np.empty(len(others), np.int64)
    place[order] = np.arange(len(others))
    rows = kernels.Adjacency(mine, place[code].astype(np.int32), len(ids))
    pairs = np.unique(q.astype(np.int64) * len(ids) + mine)
    cuts = np.searchsorted(pairs, np.arange(1, parts) * len(ids))
    return {"ids": np.asarray(ids), "nbr": rows.nbr, "deg": rows.deg, "copies": np.searchsorted(at[order], np.arange(parts + 1)), "seen": [p.astype(np.int32) for p in np.split(pairs % len(ids), cuts)]}


def fallen(x: dict, ptr: np.ndarray, a: int, b: np.ndarray, copies: np.ndarray, at: np.ndarray, ranked: bool) -> np.ndarray:
    """New bounds of the vertices ``at``: the a-th largest of their neighbours' if ``ranked``, else the H-index of them."""
    def read(some):
        if len(some) == len(x["deg"]):
            return copies[x["nbr"]], x["deg"], ptr[:-1]
        n = x["deg"][some]
        starts = np.cumsum(n) - n
        return copies[x["nbr"][np.repeat(ptr[some] - starts, n) + np.arange(n.sum())]], n, starts

    out = b[at].copy()
    values, n, starts = read(at)
    held = np.add.reduceat((values >= np.repeat(out, n)).view(np.uint8), starts, dtype=np.min_scalar_type(int(n.max())))
    low = np.flatnonzero(held < (a if ranked else out))
    if len(low):
        values, n, starts = read(at[low])
        values = kernels.descending(values, np.repeat(np.arange(len(low)), n))
        if ranked:
            out[low] = values[starts + a - 1]
        else:
            out[low] = np.maximum.reduceat(np.minimum(values, np.arange(len(values)) - np.repeat(starts, n) + 1), starts)
    return out


def turn(x: dict, state: dict | None, news: list, slots: tuple[int, int], side: str, first: bool, kind) -> tuple[dict, list]:
    """A part's turn: its new state, and (part, news) for others. news: (part, rows of bounds, or slots with where and what fell in each; where: None for a row as a whole).

    ``first``: V begins by its degree in each slot, from the degrees that U sent, and U by what V sent. ``cap`` of a state bounds all its slots: the last slot of the batch before."""
    low, high = slots
    n, ptr, count = len(x["ids"]), np.append(0, np.cumsum(x["deg"])), high - low + 1
    cap = None if state is None else state.get("cap")
    own = None if first else state["own"]
    copies = np.zeros((count, x["copies"][-1]), kind) if first else state["copies"]
    marks = None if first else np.zeros(copies.shape, bool)
    for sender, (fell, where, what) in news:
        base, end = x["copies"][sender], x["copies"][sender + 1]
        if fell is None:
            if first and side == "V":
                copies[:, base:end] = what[None, :] >= np.arange(low, high + 1)[:, None]
            else:
                copies[:, base:end] = what
                if marks is not None:
                    marks[:, base:end] = True
            continue
        for s, at, b in zip(fell, where, what, strict=True):
            if at is None:
                marks[s, base:end] |= copies[s, base:end] != b
                copies[s, base:end] = b
            else:
                copies[s, base + at] = b
                marks[s, base + at] = True
    moved, changed = np.zeros((count, n), bool), []
    if first:
        own = np.zeros((count, n), kind)
        alive = None if side == "V" else x["deg"][None, :] >= np.arange(low, high + 1)[:, None]
        for s in range(count):
            if side == "V":
                own[s] = np.add.reduceat(copies[s][x["nbr"]], ptr[:-1], dtype=np.int64)
                if cap is not None:
                    own[s] = np.minimum(own[s], cap)
            else:
                most = np.maximum.reduceat(copies[s][x["nbr"]], ptr[:-1])
                own[s] = np.where(alive[s], most if cap is None else np.minimum(most, cap), 0)
    if not (first and side == "V"):
        for s in range(count):
            if first:
                at = np.flatnonzero(own[s])
            else:
                if not marks[s].any():
                    continue
                at = np.flatnonzero(np.logical_or.reduceat(marks[s][x["nbr"]], ptr[:-1]) & (own[s] > 0))
            if not len(at):
                continue
            new = fallen(x, ptr, low + s, own[s], copies[s], at, side == "U")
            if not first:
                moved[s, at] = new < own[s, at]
                if moved[s].any():
                    changed.append(s)
            own[s, at] = new
    out = []
    for part, seen in enumerate(x["seen"]):
        if not len(seen):
            continue
        if first:
            out.append((part, (None, None, own[:, seen])))
            continue
        fell, where, what = [], [], []
        for s in changed:
            at = np.flatnonzero(moved[s, seen])
            if len(at):
                # a place takes as much room as four bounds, so where many fell the whole row goes
                whole = len(at) * 5 > len(seen)
                fell.append(s)
                where.append(None if whole else at.astype(np.int32))
                what.append(own[s, seen] if whole else own[s, seen[at]])
        if fell:
            out.append((part, (fell, where, what)))
    return {"own": own, "copies": copies}, out


def _parts(g: Bipartite, parts: int):
    """RDDs (part, ("sheet", part, sheet)) of U and of V, each part in its partition."""
    hashed = lambda c: F.pmod(F.xxhash64(c), F.lit(parts)).cast("int")
    dealt = g.edges.select("u", "v", hashed("u").alias("pu"), hashed("v").alias("pv"))
    out = []
    for own, other in ("uv", "vu"):
        rows = dealt.select(F.col(f"p{own}").alias("part"), F.col(f"p{other}").alias("q"), F.col(own).alias("own"), F.col(other).alias("other"))
        made = rows.groupBy("part").applyInPandas(lambda d: pd.DataFrame({"part": [d["part"].iloc[0]], "sheet": [kernels.frozen(sheet(d, parts))]}), "part int, sheet binary")
        out.append(made.rdd.map(lambda r: (r["part"], ("sheet", r["part"], kernels.thawed(r["sheet"])))).partitionBy(parts, int).persist(StorageLevel.DISK_ONLY))
    return out


def deleted(x: dict, state: dict | None, news: list, slots: tuple[int, int], side: str, begin: bool, half: int, kind) -> tuple[dict, list]:
    """A part's wave of deletions, for `peeled`: its new state, and (part, (slots, places in each of what was deleted)) for others. ``half``: what a vertex that is left stands above what it has survived; its bit tells that it is left.

    state: ``own`` and ``copies``, a row of numbers a slot: what a vertex has survived, with ``half`` while it is left, or -1 outside the slot. A neighbour counts where its number isn't smaller."""
    low, high = slots
    n, ptr, count = len(x["ids"]), np.append(0, np.cumsum(x["deg"])), high - low + 1
    if state is None:
        copies, own = np.zeros((count, x["copies"][-1]), kind), np.zeros((count, n), kind)
        each = np.arange(low, high + 1)[:, None]
        if side == "U":
            own[x["deg"][None, :] < each] = -1
        else:
            for sender, (_, _, degrees) in news:
                copies[:, x["copies"][sender] : x["copies"][sender + 1]] = np.where(degrees[None, :] >= each, 0, -1)
            for s in range(count):
                own[s, np.maximum.reduceat(copies[s][x["nbr"]], ptr[:-1]) < 0] = -1
            news = []
    else:
        copies, own = state["copies"], state["own"]
    if begin:
        for rows in (own, copies):
            rows[rows >= 0] += half
    marks = [None] * count
    for sender, (fell, where) in news:
        for s, at in zip(fell, where, strict=True):
            copies[s, x["copies"][sender] + at] -= half
            if marks[s] is None:
                marks[s] = np.zeros(copies.shape[1], bool)
            marks[s][x["copies"][sender] + at] = True
    gone = []
    for s in range(count):
        left = (own[s] >= 0) & (own[s] & half > 0)
        if not begin:
            if marks[s] is None:
                continue
            left &= np.logical_or.reduceat(marks[s][x["nbr"]], ptr[:-1])
        at = np.flatnonzero(left)
        if not len(at):
            continue
        k = x["deg"][at]
        starts = np.cumsum(k) - k
        near = copies[s][x["nbr"][np.repeat(ptr[at] - starts, k) + np.arange(k.sum())]]
        held = np.add.reduceat((near >= np.repeat(own[s, at], k)).view(np.uint8), starts, dtype=np.min_scalar_type(int(k.max())))
        at = at[held < (low + s if side == "U" else own[s, at])]
        if len(at):
            own[s, at] -= half
            here = np.zeros(n, bool)
            here[at] = True
            gone.append((s, here))
    out = []
    for part, seen in enumerate(x["seen"]):
        places = [(s, np.flatnonzero(here[seen]).astype(np.int32)) for s, here in gone]
        places = [(s, at) for s, at in places if len(at)]
        if places:
            out.append((part, tuple(zip(*places, strict=True))))
    return {"own": own, "copies": copies}, out


def _turned(sheets, state, news, slots, side, first, kind, told=None, half=None):
    """A turn of all parts, persisted: (part, ("state", part, state)) and (part, ("sent", part, news)). ``state`` is the side's turn before, whose news have gone. told: an accumulator of how many news there are, so that they needn't be read to
    be counted. half: a wave of deletions instead, of which ``first`` ones begin a level."""
    def run(rows):
        x = held = None
        part, came = None, []
        for key, (what, sender, value) in rows:
            if what == "sheet":
                part, x = key, value
            elif what == "state":
                held = value
            elif what == "news":
                came.append((sender, value))
        if x is None:
            return
        if not came and not first:
            yield part, ("state", part, held)
            return
        new, out = turn(x, held, came, slots, side, first, kind) if half is None else deleted(x, held, came, slots, side, first, half, kind)
        del x, held, came
        if told is not None:
            told.add(len(out))
        yield part, ("state", part, new)
        for to, value in out:
            yield to, ("sent", part, value)

    union = sheets.union(news) if state is None else sheets.union(state).union(news)
    return union.mapPartitions(run, preservesPartitioning=True).persist(StorageLevel.DISK_ONLY)


def _only(rows, wanted: str):
    return (r for r in rows if r[1][0] == wanted)


def _posted(rows):
    return ((to, ("news", *more)) for to, (what, *more) in rows if what == "sent")


def settled(g: Bipartite, batches: list[tuple[int, int]], degree: int, parts: int, max_rounds: int, runs: bool = False) -> tuple[DataFrame, DataFrame, int]:
    """(id, alpha, beta) of both sides, or (id, first, last, beta) if ``runs``, for batches (first, last) of slots, one after the other, and the most rounds of a batch. degree: the largest of both sides."""
    spark, kind = g.spark, np.min_scalar_type(degree + 1)
    sheets = dict(zip("UV", _parts(g, parts), strict=True))
    held, found, most = {"U": None, "V": None}, {"U": [], "V": []}, 0
    degrees = sheets["U"].mapPartitions(_degrees)
    for slots in batches:
        news, turns = degrees.partitionBy(parts, int), 0
        while True:
            side = "VU"[turns % 2]
            # a part's state stays in its partition: only news are dealt anew
            told = spark.sparkContext.accumulator(0)
            out = _turned(sheets[side], held[side], news, slots, side, turns < 2, kind, told)
            out._jrdd.count()  # rows as pickled, which Python needn't read
            left = told.value
            # lineages reach back to the first turn, so the news of all turns would stay on disk
            for done in (out, *sheets.values()) if not turns else (out,):
                shuffles_freed(done)
            if held[side] is not None:
                held[side].unpersist()
            held[side], news = out, out.mapPartitions(_posted).partitionBy(parts, int)
            turns += 1
            if not left:
                break
            if turns > 2 * max_rounds:
                raise RuntimeError(f"bounds did not settle in {max_rounds} rounds")
        most = max(most, -(-turns // 2))
        for side in "UV":
            found[side].append(cut(spark.createDataFrame(sheets[side].union(held[side]).mapPartitions(_pages), "page binary")))
            last = held[side].mapPartitions(lambda rows: [(k, ("state", p, {"cap": x["own"][-1]})) for k, (_, p, x) in _only(rows, "state")], preservesPartitioning=True).persist(StorageLevel.DISK_ONLY)
            last.count()
            held[side].unpersist()
            held[side] = last
        unused_freed(spark)
    for x in (*sheets.values(), *held.values()):
        x.unpersist()
    types, lows = dict(g.edges.dtypes), [low for low, _ in batches]
    read, slots = (_runs, "first int, last int") if runs else (_rows, "alpha int")
    rows = lambda side: reduce(DataFrame.unionByName, [p.mapInPandas(lambda b, low=low: read(b, low), f"id {types[side.lower()]}, {slots}, beta int") for p, low in zip(found[side], lows, strict=True)])
    return rows("U"), rows("V"), most


def peeled(g: Bipartite, batches: list[tuple[int, int]], degree: int, parts: int) -> tuple[DataFrame, DataFrame]:
    """(id, alpha, beta) of both sides by deletion, for batches (first, last) of slots. degree: the largest of V.

    Cores of all slots are peeled at once, and beta is found bit by bit from the highest: in a level every vertex stands for the core half a range above what it has survived, and goes from it in waves as soon as too few of its neighbours
    are left there or beyond. Ranges don't meet: whatever survived more counts as left, whatever was deleted before doesn't. So there are as many levels as bits, where raising beta by one takes a run of waves for every value."""
    spark, kind = g.spark, np.min_scalar_type(-2 * degree - 1)
    sheets, found, swept = dict(zip("UV", _parts(g, parts), strict=True)), {"U": [], "V": []}, False
    degrees = sheets["U"].mapPartitions(_degrees)
    for slots in batches:
        held, news, half = {"U": None, "V": None}, degrees.partitionBy(parts, int), 1 << degree.bit_length() - 1
        while half:
            turns, left = 0, 1
            while turns < 2 or left:
                side, told = "VU"[turns % 2], spark.sparkContext.accumulator(0)
                out = _turned(sheets[side], held[side], news, slots, side, turns < 2, kind, told, half)
                out._jrdd.count()
                left = told.value
                for done in (out,) if swept else (out, *sheets.values()):
                    shuffles_freed(done)
                swept = True
                if held[side] is not None:
                    held[side].unpersist()
                held[side], news = out, out.mapPartitions(_posted).partitionBy(parts, int)
                turns += 1
            half >>= 1
        for side in "UV":
            found[side].append(cut(spark.createDataFrame(sheets[side].union(held[side]).mapPartitions(_pages), "page binary")))
            held[side].unpersist()
        unused_freed(spark)
    for x in sheets.values():
        x.unpersist()
    types, lows = dict(g.edges.dtypes), [low for low, _ in batches]
    rows = lambda side: reduce(DataFrame.unionByName, [p.mapInPandas(lambda b, low=low: _rows(b, low), f"id {types[side.lower()]}, alpha int, beta int") for p, low in zip(found[side], lows, strict=True)])
    return rows("U"), rows("V")


def _degrees(rows):
    """U's degrees as news for V."""
    return ((to, ("news", part, (None, None, x["deg"][seen]))) for part, (_, _, x) in rows for to, seen in enumerate(x["seen"]) if len(seen))


def _pages(rows):
    found = {what: value for _, (what, _, value) in rows}
    if "sheet" in found:
        yield (bytearray(kernels.frozen((found["sheet"]["ids"], np.maximum(found["state"]["own"], 0)))),)


def _rows(batches, low: int):
    for batch in batches:
        for page in batch["page"]:
            ids, own = kernels.thawed(page)
            for s, b in enumerate(own):
                at = np.flatnonzero(b)
                for i in range(0, len(at), 500_000):
                    some = at[i : i + 500_000]
                    yield pd.DataFrame({"id": ids[some], "alpha": np.int32(low + s), "beta": b[some].astype(np.int32)})


def _runs(batches, low: int):
    for batch in batches:
        for page in batch["page"]:
            ids, own = kernels.thawed(page)
            since = np.full(len(ids), low, np.int32)
            for s, b in enumerate(own):
                after = own[s + 1] if s + 1 < len(own) else np.zeros_like(b)
                at = np.flatnonzero((b > 0) & (b != after))
                for i in range(0, len(at), 500_000):
                    some = at[i : i + 500_000]
                    yield pd.DataFrame({"id": ids[some], "first": since[some], "last": np.int32(low + s), "beta": b[some].astype(np.int32)})
                since[at] = low + s + 1
