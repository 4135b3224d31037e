"""In-task fixpoints in numpy: compressed adjacency, recomputation of vertices whose neighbours changed only, and the peeling order."""

from __future__ import annotations

import pickle

import numpy as np


def frozen(x) -> bytes:
    return pickle.dumps(x, 5)


def thawed(raw):
    return pickle.loads(bytes(raw))


class Adjacency:
    """Neighbours of n vertices in rows: ptr (n + 1), nbr."""

    def __init__(self, own: np.ndarray, other: np.ndarray, n: int):
        order = np.argsort(own, kind="stable")
        self.nbr = other[order]
        self.deg = np.bincount(own, minlength=n)
        self.ptr = np.concatenate(([0], np.cumsum(self.deg)))

    def limited(self, deg: np.ndarray) -> "Adjacency":
        """The same rows, of which only the first ``deg`` neighbours count."""
        out = object.__new__(Adjacency)
        out.nbr, out.ptr, out.deg = self.nbr, self.ptr, deg
        return out

    def of(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Neighbours of the vertices ``at``, their owner's position in ``at``, and where each owner starts."""
        n = self.deg[at]
        starts = np.cumsum(n) - n
        where = np.repeat(self.ptr[at] - starts, n) + np.arange(n.sum())
        return self.nbr[where], np.repeat(np.arange(len(at)), n), starts


def descending(values: np.ndarray, owner: np.ndarray) -> np.ndarray:
    """values with every owner's share in descending order."""
    if not len(values):
        return values.astype(np.int64)
    bits = int(values.max()).bit_length()
    # short keys sort several times as fast
    kind = np.uint32 if (int(owner.max()) + 1) << bits < 1 << 32 else np.int64
    mask = kind((1 << bits) - 1)
    key = owner.astype(kind)
    key <<= kind(bits)
    key |= mask - values.astype(kind)
    key.sort()
    return (mask - (key & mask)).astype(np.int64)


def kth_of_neighbors(adj: Adjacency, at: np.ndarray, values: np.ndarray, k: np.ndarray) -> np.ndarray:
    """k-th largest neighbour value of each vertex; 0 where it has fewer neighbours."""
    nbr, owner, starts = adj.of(at)
    ranked = descending(values[nbr], owner)
    have = adj.deg[at] >= k
    out = np.zeros(len(at), values.dtype)
    out[have] = ranked[starts[have] + k[have] - 1]
    return out


def h_of_neighbors(adj: Adjacency, at: np.ndarray, values: np.ndarray) -> np.ndarray:
    """H-index of neighbour values of each vertex."""
    nbr, owner, starts = adj.of(at)
    if not len(nbr):
        return np.zeros(len(at), values.dtype)
    ranked = descending(values[nbr], owner)
    rank = np.arange(len(ranked)) - np.repeat(starts, adj.deg[at]) + 1
    best = np.maximum.reduceat(np.minimum(ranked, rank), np.minimum(starts, len(ranked) - 1))
    return np.where(adj.deg[at] > 0, best, 0).astype(values.dtype)


def touched(adj: Adjacency, at: np.ndarray, n: int) -> np.ndarray:
    """Vertices of the other side with a neighbour in ``at``."""
    mark = np.zeros(n, bool)
    mark[adj.of(at)[0]] = True
    return np.flatnonzero(mark)


def slot_fixpoint(u: np.ndarray, v: np.ndarray, a: int, upper_u=None, upper_v=None, alternate: bool = True, trace: list | None = None):
    """Bounds of one slot of the folded form, settled. u, v: edge ends as numbers from 0, only edges whose U end has a neighbours or more count.

    Starts from the degrees (or given upper bounds) and recomputes vertices that a change reached. trace gets, per round, the changed vertices of both sides."""
    nu, nv = int(u.max()) + 1, int(v.max()) + 1
    au, av = Adjacency(u, v, nu), Adjacency(v, u, nv)
    full = np.full(nu, a)
    bv = av.deg.astype(np.int64) if upper_v is None else upper_v.astype(np.int64).copy()
    nbr, owner, starts = au.of(np.arange(nu))
    bu = np.maximum.reduceat(bv[nbr], starts).astype(np.int64) if upper_u is None else upper_u.astype(np.int64).copy()
    active_u, active_v = np.arange(nu), np.arange(nv)
    rounds = 0
    while len(active_u) or len(active_v):
        rounds += 1
        new_u = np.minimum(kth_of_neighbors(au, active_u, bv, full[active_u]), bu[active_u])
        down_u, vals_u = active_u[new_u < bu[active_u]], new_u[new_u < bu[active_u]]
        if alternate:
            bu[down_u] = vals_u
            active_v = np.union1d(active_v, touched(au, down_u, nv))
        new_v = np.minimum(h_of_neighbors(av, active_v, bu), bv[active_v])
        down_v = active_v[new_v < bv[active_v]]
        bv[down_v] = new_v[new_v < bv[active_v]]
        bu[down_u] = vals_u
        active_u = touched(av, down_v, nu)
        active_v = np.empty(0, np.int64) if alternate else touched(au, down_u, nv)
        if trace is not None:
            trace.append((down_u, down_v))
    return bu, bv, rounds


def settle_slot(au: Adjacency, av: Adjacency, a: int, bu: np.ndarray, bv: np.ndarray, low_u: np.ndarray, low_v: np.ndarray, active_u: np.ndarray, active_v: np.ndarray) -> tuple[int, int]:
    """Settles bounds of one slot in place, from the active vertices on; vertices at their lower bound aren't computed. Rounds it took and vertices computed."""
    rounds = work = 0
    while len(active_u) or len(active_v):
        rounds += 1
        active_u = active_u[bu[active_u] > low_u[active_u]]
        new_u = np.minimum(kth_of_neighbors(au, active_u, bv, np.full(len(active_u), a)), bu[active_u])
        down_u = active_u[new_u < bu[active_u]]
        bu[active_u] = new_u
        active_v = np.union1d(active_v, touched(au, down_u, len(bv)))
        active_v = active_v[bv[active_v] > low_v[active_v]]
        new_v = np.minimum(h_of_neighbors(av, active_v, bu), bv[active_v])
        down_v = active_v[new_v < bv[active_v]]
        bv[active_v] = new_v
        work += len(active_u) + len(active_v)
        active_u, active_v = touched(av, down_v, len(bu)), np.empty(0, np.int64)
    return rounds, work


def by_degree(u: np.ndarray, v: np.ndarray, du: np.ndarray, nv: int) -> tuple[Adjacency, np.ndarray]:
    """Neighbours of V with those of large degree first, so that a slot's are the first of each row; and the V ends of edges in the same order."""
    order = np.argsort(-du[u], kind="stable")
    return Adjacency(v[order], u[order], nv), v[order]


def slot_run(u: np.ndarray, v: np.ndarray, low: int, high: int, prune: bool = True):
    """Slots high to low of the folded form, settled one after the other: yields (slot, its U vertices, their bounds, its V vertices, their bounds, vertices computed).

    u, v: all edges whose U end has ``low`` neighbours or more. With ``prune``, a slot's lower bounds are the settled bounds of the slot above, and a vertex that starts at its lower bound isn't computed."""
    nu, nv = int(u.max()) + 1, int(v.max()) + 1
    au = Adjacency(u, v, nu)
    av, ends = by_degree(u, v, au.deg, nv)
    edges_of = np.cumsum(np.bincount(au.deg, au.deg)[::-1])[::-1].astype(np.int64)  # edges of U vertices of a degree or more
    low_u, low_v = np.zeros(nu, np.int64), np.zeros(nv, np.int64)
    high = min(high, int(au.deg.max()))
    for a in range(high, low - 1, -1):
        bv = np.bincount(ends[: edges_of[a]], minlength=nv)
        alive_u, alive_v = np.flatnonzero(au.deg >= a), np.flatnonzero(bv)
        bu = np.zeros(nu, np.int64)
        nbr, _, starts = au.of(alive_u)
        bu[alive_u] = np.maximum.reduceat(bv[nbr], starts)
        _, work = settle_slot(au, av.limited(bv.copy()), a, bu, bv, low_u, low_v, alive_u, alive_v)
        if prune:
            low_u, low_v = bu, bv
        yield a, alive_u, bu[alive_u], alive_v, bv[alive_v], work


def slot_climb(u: np.ndarray, v: np.ndarray, low: int, high: int):
    """The same bounds from slot ``low`` up, slots without a change in one step: yields (side 0 or 1, vertices, first slot, last slot, their bounds) of runs of equal bounds.

    Settled bounds of a slot hold up to the least number of neighbours that support a U vertex's bound: no core of the slot loses a vertex before. A slot above starts from them, as it is nowhere higher."""
    nu, nv = int(u.max()) + 1, int(v.max()) + 1
    au, av = Adjacency(u, v, nu), Adjacency(v, u, nv)
    high, a, none = min(high, int(au.deg.max())), low, np.empty(0, np.int64)
    bv = av.deg.astype(np.int64)
    nbr, _, starts = au.of(np.arange(nu))
    bu = np.maximum.reduceat(bv[nbr], starts)
    settle_slot(au, av, a, bu, bv, np.zeros(nu, np.int64), np.zeros(nv, np.int64), np.arange(nu), np.arange(nv))
    since, held, fresh = [np.full(nu, a), np.full(nv, a)], np.zeros(nu, np.int64), np.arange(nu)
    while True:
        if len(fresh):
            nbr, owner, starts = au.of(fresh)
            held[fresh] = np.add.reduceat(bv[nbr] >= bu[fresh][owner], starts, dtype=np.int64)
        live = np.flatnonzero(bu)
        last = min(high, int(held[live].min())) if len(live) else high
        if last >= high:
            break
        a, old = last + 1, (bu.copy(), bv.copy())
        settle_slot(au, av, a, bu, bv, np.zeros(nu, np.int64), np.zeros(nv, np.int64), live[held[live] < a], none)
        fell = [np.flatnonzero(new < before) for new, before in zip((bu, bv), old, strict=True)]
        for side, at in enumerate(fell):
            yield side, at, since[side][at], np.full(len(at), a - 1), old[side][at]
            since[side][at] = a
        fresh = np.union1d(fell[0], touched(av, fell[1], nu))
    for side, b in enumerate((bu, bv)):
        at = np.flatnonzero(b)
        yield side, at, since[side][at], np.full(len(at), high), b[at]


def ragged(lengths: np.ndarray) -> np.ndarray:
    """Where rows of these lengths start in one flat array."""
    return np.cumsum(lengths) - lengths


def conjugate(flat: np.ndarray, lengths: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """Transposed profiles: entry i of each holds how many of its slots are i at least; entries up to ``most`` only, which is as far as a vertex of so many slots reads. From corners, so a hub is as many rows as it has values."""
    value, last, row = corners(flat, lengths)
    final = np.append(row[1:] != row[:-1], True)
    after = np.where(final, 0, np.append(value[1:], 0))
    n = np.minimum(value, most) - np.minimum(after, most)
    tops = np.zeros(len(lengths), np.int64)
    np.add.at(tops, row, n)
    # rows from the last to the first, values rising inside each; then every row to its place
    out = np.repeat(last[::-1], n[::-1])
    at = ragged(tops[::-1])[::-1]
    where = np.repeat(at - ragged(tops), tops) + np.arange(len(out))
    return out[where], tops


def corners(flat: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(value, last slot that holds it, row) of every run of equal values of non-increasing profiles."""
    starts = ragged(lengths)
    ends = np.ones(len(flat), bool)
    ends[:-1] = flat[1:] != flat[:-1]
    ends[starts[1:] - 1] = True
    at = np.flatnonzero(ends)
    row = np.searchsorted(starts, at, side="right") - 1
    return flat[at], at - starts[row] + 1, row


def packed(flat: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Profiles as value and length of each run in turn, flat, and how many numbers each has."""
    value, last, row = corners(flat, lengths)
    first = np.append(True, row[1:] != row[:-1])[: len(row)]
    runs = last - np.where(first, 0, np.append(0, last[:-1])[: len(row)])
    return np.stack((value, runs), axis=1).ravel(), 2 * np.bincount(row, minlength=len(lengths))


def unpacked(coded: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """packed, undone."""
    n = np.bincount(np.repeat(np.arange(len(lengths)), lengths // 2), coded[1::2], len(lengths)).astype(np.int64)
    return np.repeat(coded[::2], coded[1::2]), n


def tried(owner: np.ndarray, lengths: np.ndarray, last: np.ndarray, value: np.ndarray, n: int, most: int = 4_000_000) -> tuple[np.ndarray, np.ndarray]:
    """Profiles of n vertices by trying values, flat, and how many slots each has: slot i takes the largest value j that i neighbours or more cover, which hold i at least in their slot j.

    A row is an edge: its owner and the corners of its other end's profile, as many as ``lengths``, by rising slot. Every slot tries every value; those up to the next last slot of any neighbour are covered by the same
    neighbours, so the largest stands for them. At most ``most`` pairs of slot and value are held at once, or those of one value of one vertex."""
    order = np.argsort(owner, kind="stable")
    where = np.repeat(ragged(lengths)[order] - ragged(lengths[order]), lengths[order]) + np.arange(len(last))
    owner, lengths, last, value = owner[order], lengths[order], last[where], value[where]
    d = np.bincount(owner, minlength=n)
    first, ends = ragged(d), np.cumsum(lengths)
    span = int(last.max(initial=0)) + 1
    edge = np.repeat(np.arange(len(owner)), lengths)
    known = edge * span + last
    who, j = np.divmod(np.unique(owner[edge].astype(np.int64) * span + last), span)
    out, upto, at = np.zeros(len(owner), np.int64), np.cumsum(d[who]), 0
    while at < len(who):
        end = max(at + 1, int(np.searchsorted(upto, upto[at] - d[who[at]] + most, side="right")))
        v, x = who[at:end], j[at:end]
        k = d[v]
        row, i = np.repeat(np.arange(len(v)), k), np.arange(k.sum()) - np.repeat(ragged(k), k)
        near = first[v][row] + i  # a vertex has as many slots as edges, so this is where slot i + 1 stands too
        found = np.searchsorted(known, near * span + x[row])
        held = np.where(found < ends[near], value[np.minimum(found, len(value) - 1)], 0)
        bins = ragged(k + 1)
        counts = np.bincount(bins[row] + np.minimum(held, k[row]), minlength=int(k.sum()) + len(k))
        above = np.append(np.cumsum(counts[::-1])[::-1], 0)
        covered = above[bins[row] + i + 1] - above[(bins + k + 1)[row]] >= i + 1
        np.maximum.at(out, near[covered], x[row][covered])
        at = end
    return out, d


class Block:
    """A block's part of the graph and the profiles it sees, with the local fixpoint of its own vertices while all others stay.

    u, v: edge ends as numbers; fu, lu, fv, lv: profiles of U and V one after the other, and their lengths; own_u, own_v: whose bounds may fall. ``work`` counts slots computed, ``tried`` the values that an enumeration of
    their ranges tries, from the largest neighbour degree, or from the old value down to the successor's new one with range pruning."""

    def __init__(self, u, v, fu, lu, fv, lv, own_u, own_v):
        self.u, self.v, self.own_u, self.own_v = u, v, own_u, own_v
        self.fu, self.lu, self.fv, self.lv = fu.astype(np.int64), lu, fv.astype(np.int64), lv
        self.su, self.sv = ragged(lu), ragged(lv)
        self.au, self.av = Adjacency(u, v, len(lu)), Adjacency(v, u, len(lv))
        self.rounds = self.work = self.tried = 0

    def folded(self, active_u, active_v, prune: bool) -> None:
        nu, nv = len(self.lu), len(self.lv)
        low_u, low_v = np.zeros(nu, np.int64), np.zeros(nv, np.int64)
        for a in range(int(max(self.lu.max(initial=0), self.lv.max(initial=0))), 0, -1):
            alive_u, alive_v = self.lu >= a, self.lv >= a
            bu, bv = np.zeros(nu, np.int64), np.zeros(nv, np.int64)
            bu[alive_u], bv[alive_v] = self.fu[self.su[alive_u] + a - 1], self.fv[self.sv[alive_v] + a - 1]
            # what isn't the block's own starts at its lower bound, so that it stays
            floor_u, floor_v = (np.where(own, low if prune else 0, b) for own, low, b in ((self.own_u, low_u, bu), (self.own_v, low_v, bv)))
            old_u, old_v = bu.copy(), bv.copy()
            at_u, at_v = active_u[alive_u[active_u]], active_v[alive_v[active_v]]
            rounds, work = settle_slot(self.au, self.av, a, bu, bv, floor_u, floor_v, at_u, at_v)
            self.rounds, self.work = max(self.rounds, rounds), self.work + work
            self._count(at_u, old_u, bu, low_u, prune)
            self._count(at_v, old_v, bv, low_v, prune)
            self.fu[self.su[alive_u] + a - 1], self.fv[self.sv[alive_v] + a - 1] = bu[alive_u], bv[alive_v]
            low_u, low_v = bu, bv

    def _count(self, at, old, new, low, prune: bool, top=None) -> None:
        if prune:
            self.tried += int((old[at] - new[at] + ((new[at] > low[at]) & (old[at] > low[at]))).sum())
        else:
            self.tried += int(((old if top is None else top)[at] - new[at] + 1).sum())

    def mixed(self, active_u, active_v, prune: bool) -> None:
        while len(active_u) or len(active_v):
            self.rounds += 1
            down_u = self._pass(self.au, active_u, self.fu, self.su, self.lu, self.fv, self.sv, self.lv, prune)
            active_v = np.union1d(active_v, touched(self.au, down_u, len(self.lv)))
            active_v = active_v[self.own_v[active_v]]
            down_v = self._pass(self.av, active_v, self.fv, self.sv, self.lv, self.fu, self.su, self.lu, prune)
            active_u, active_v = touched(self.av, down_v, len(self.lu)), np.empty(0, np.int64)
            active_u = active_u[self.own_u[active_u]]

    def _pass(self, adj: Adjacency, active, flat, starts, lengths, theirs, at, reaches, prune: bool) -> np.ndarray:
        """New profiles of the active vertices: slot i is the i-th largest of neighbours' transposed slots i. The vertices whose profile fell.

        A vertex of d slots reads d neighbours for each; where its neighbours' profiles are shorter than that together, as a hub's are, it takes the H-index of their slots j for each j instead: these are its own profile transposed."""
        if not len(active):
            return active
        n = lengths[active]
        nbr, owner, first = adj.of(active)
        reach = np.add.reduceat(reaches[nbr], first)
        turned = reach < n.astype(np.int64) ** 2
        old, mine = flat[np.repeat(starts[active] - ragged(n), n) + np.arange(n.sum())], ragged(n)
        new = np.zeros(len(old), np.int64)
        self._by_slot(adj, active[~turned], mine[~turned], n[~turned], new, theirs, reaches)
        self._by_reach(adj, active[turned], mine[turned], n[turned], new, theirs, at, reaches)
        new = np.minimum(new, old)
        low = np.append(new[1:], 0)
        low[mine + n - 1] = 0
        top = np.repeat(np.maximum.reduceat(reaches[nbr], first), n)
        some = np.flatnonzero(old > low) if prune else np.arange(len(old))
        self.work += len(some)
        self._count(some, old, new, low, prune, top)
        flat[np.repeat(starts[active] - mine, n) + np.arange(len(new))] = new
        return active[np.add.reduceat(new < old, mine, dtype=np.int64) > 0]

    def _by_slot(self, adj: Adjacency, at, mine, n, new, theirs, reaches) -> None:
        if not len(at):
            return
        turned, tops = conjugate(theirs, reaches, int(n.max()))
        starts = ragged(tops)
        for i in range(1, int(n.max()) + 1):
            here, values, has = n >= i, np.zeros(len(reaches), np.int64), tops >= i
            values[has] = turned[starts[has] + i - 1]
            new[mine[here] + i - 1] = kth_of_neighbors(adj, at[here], values, np.full(here.sum(), i))

    def _by_reach(self, adj: Adjacency, at, mine, n, new, theirs, starts, reaches) -> None:
        if not len(at):
            return
        nbr, owner, _ = adj.of(at)
        # neighbours of long profiles first, so that those with a slot j are the first of each row
        order = np.lexsort((-reaches[nbr], owner))
        rows = Adjacency(owner[order], nbr[order], len(at))
        have, reach = rows.deg.copy(), reaches[nbr]
        leaving, ended = owner[np.argsort(reach, kind="stable")], np.cumsum(np.bincount(reach))
        for j in range(1, len(ended)):
            np.subtract.at(have, leaving[ended[j - 2] if j > 1 else 0 : ended[j - 1]], 1)
            here = np.flatnonzero(have)
            values, has = np.zeros(len(reaches), np.int64), reaches >= j
            values[has] = theirs[starts[has] + j - 1]
            h = h_of_neighbors(rows.limited(have), here, values)
            here, h = here[h > 0], h[h > 0]
            new[mine[here] + h - 1] += 1
        own = ragged(n)
        where = np.repeat(mine - own, n) + np.arange(n.sum())
        above = np.append(np.cumsum(new[where][::-1])[::-1], 0)
        new[where] = above[:-1] - np.repeat(above[own + n], n)


def slot_peel(u: np.ndarray, v: np.ndarray, a: int):
    """The same values by deletion: b rises, vertices below their threshold go in waves, and each keeps the last b it survived."""
    nu, nv = int(u.max()) + 1, int(v.max()) + 1
    au, av = Adjacency(u, v, nu), Adjacency(v, u, nv)
    du, dv = au.deg.copy(), av.deg.copy()
    bu, bv = np.zeros(nu, np.int64), np.zeros(nv, np.int64)
    live_u, live_v = np.ones(nu, bool), np.ones(nv, bool)
    b = 0
    while live_v.any():
        gone_u, gone_v = np.flatnonzero(live_u & (du < a)), np.flatnonzero(live_v & (dv < max(b, 1)))
        if not len(gone_u) and not len(gone_v):
            bu[live_u], bv[live_v] = b, b
            b = max(b + 1, int(dv[live_v].min()) + 1)
            if b > 1:
                bu[live_u], bv[live_v] = b - 1, b - 1
            continue
        live_u[gone_u], live_v[gone_v] = False, False
        np.subtract.at(dv, au.of(gone_u)[0], 1)
        np.subtract.at(du, av.of(gone_v)[0], 1)
    return bu, bv


def slot_block(u, v, a: int, bu, bv, own_u, own_v):
    """Fixpoint of the vertices a block owns while the others' bounds stay: new bounds and how many rounds it took. Every edge of an owned vertex is present."""
    au, av = Adjacency(u, v, len(bu)), Adjacency(v, u, len(bv))
    bu, bv, rounds = bu.astype(np.int64).copy(), bv.astype(np.int64).copy(), 0
    active_u, active_v = np.flatnonzero(own_u), np.flatnonzero(own_v)
    while len(active_u) or len(active_v):
        rounds += 1
        new_u = np.minimum(kth_of_neighbors(au, active_u, bv, np.full(len(active_u), a)), bu[active_u])
        down_u = active_u[new_u < bu[active_u]]
        bu[active_u] = new_u
        active_v = np.union1d(active_v, touched(au, down_u, len(bv)))
        active_v = active_v[own_v[active_v]]
        new_v = np.minimum(h_of_neighbors(av, active_v, bu), bv[active_v])
        down_v = active_v[new_v < bv[active_v]]
        bv[active_v] = new_v
        active_u = touched(av, down_v, len(bu))
        active_u = active_u[own_u[active_u]]
        active_v = np.empty(0, np.int64)
    return bu, bv, rounds
