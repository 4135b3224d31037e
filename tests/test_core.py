"""Worked example, hand graphs, random graphs against brute force, and regressions of rounds and traffic."""

import time
from pathlib import Path

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from bicores.functions import native
from bicores.operators import blocks, bounds, core_query, decompose, kernels, partitioners, peel, sheets
from bicores.operators.graph import Bipartite, build_bipartite, neighbors, sample_induced, swap
from bicores.plans import catalogue, measures, workloads
from bicores.plans.graphs import GRAPHS
from bicores.plans.optimizer import cheaper_side, choose_layout
from bicores.plans.workloads import EXAMPLE, measured
from bicores.state import cut, stored


def graph(spark, edges):
    return Bipartite(spark.createDataFrame(edges, "u long, v long"))


@pytest.fixture(scope="module")
def example(spark):
    return graph(spark, [(i, int(y)) for i, x in enumerate(EXAMPLE.split(";"), 1) for y in x.split()])


def rows(r):
    return sorted(map(tuple, r.profiles().collect()))


BETA = {1: "432", 2: "422", 3: "43", 4: "4321", 5: "421", 6: "421", 7: "421"}
ALPHA = {1: "33", 2: "4321", 3: "432", 4: "431", 5: "4211", 6: "32", 7: "32", 8: "3"}
FOLDED = {1: "222", 2: "4321", 3: "3321", 4: "3221", 5: "4211", 6: "221", 7: "221", 8: "111"}
WANTED = sorted([("U", i, a, int(b)) for i, p in BETA.items() for a, b in enumerate(p, 1)] + [("V", i, int(a), b) for i, p in ALPHA.items() for b, a in enumerate(p, 1)])

FORMS = {
    "full": lambda g: decompose.full(g),
    "local": lambda g: decompose.folded(g),
    "sync": lambda g: decompose.folded(g, "hist", "sync"),
    "long": lambda g: decompose.folded(g, "long"),
    "array": lambda g: decompose.folded(g, "array", prune=True),
    "unpruned": lambda g: decompose.folded(g, prune=False),
    "batches": lambda g: decompose.folded(g, "hist", slot_batches=2),
    "budget": lambda g: decompose.folded(g, budget=12),
    "mixed": lambda g: decompose.mixed(g),
    "mixed_prune": lambda g: decompose.mixed(g, "sync", prune=True),
    "enumerate": lambda g: decompose.mixed(g, enumerate_=True),
    "enumerate_prune": lambda g: decompose.mixed(g, prune=True, enumerate_=True),
    "peel": lambda g: decompose.peel(g),
    "peel_budget": lambda g: decompose.peel(g, budget=12),
    "vertex_fold": lambda g: decompose.run(g, "vertex", "fold"),
    **{f"block_{v}": lambda g, v=v: blocks.block_rounds(g, n_blocks=3, variant=v) for v in blocks.VARIANTS},
    "swapped": lambda g: decompose.swapped_back(decompose.folded(swap(g))),
}


@pytest.mark.parametrize("form", FORMS)
def test_example(example, form):
    assert rows(FORMS[form](example)) == WANTED


def test_example_folded_and_rounds(example):
    r = decompose.folded(example, "hist", "sync")
    got = {}
    for i, a, b in sorted(map(tuple, r.v_beta.collect())):
        got[i] = got.get(i, "") + str(b)
    assert got == FOLDED and r.rounds == 7
    assert decompose.folded(example, "hist", "alternate").rounds == 4
    assert decompose.mixed(example, "sync").rounds == 7


@pytest.mark.parametrize(
    ("edges", "u", "v"),
    [
        ([(0, 0)], {0: "1"}, {0: "1"}),
        ([(0, i) for i in range(1, 6)], {0: "11111"}, {i: "5" for i in range(1, 6)}),
        ([(i, j) for i in range(3) for j in range(4)], {i: "3333" for i in range(3)}, {j: "444" for j in range(4)}),
    ],
)
def test_hand_graphs(spark, edges, u, v):
    got = rows(decompose.full(graph(spark, edges)))
    assert got == sorted([("U", i, a, int(b)) for i, p in u.items() for a, b in enumerate(p, 1)] + [("V", i, int(a), b) for i, p in v.items() for b, a in enumerate(p, 1)])


def test_repeats_nulls_and_empty(spark):
    df = spark.createDataFrame([(0, 0), (0, 0), (None, 1), (2, None)], "a long, b long")
    assert rows(decompose.full(build_bipartite(df, "a", "b"))) == [("U", 0, 1, 1), ("V", 0, 1, 1)]
    empty = build_bipartite(df.where("false"), "a", "b")
    for form in ("full", "sync", "mixed", "peel", "array"):
        assert FORMS[form](empty).profiles().columns == ["side", "id", "alpha", "beta"]
        assert rows(FORMS[form](empty)) == []
    assert peel.core(empty, 1, 1).count() == 0


def test_random_kernels_agree():
    rng = np.random.default_rng(3)
    for _ in range(200):
        n, m = rng.integers(1, 10, 2)
        u, v = np.nonzero(rng.random((n, m)) < rng.uniform(0.2, 0.7))
        if not len(u):
            continue
        deg = np.bincount(u, minlength=n)
        for a in range(1, deg.max() + 1):
            keep = deg[u] >= a
            ui, vi = np.unique(u[keep], return_inverse=True)[1], np.unique(v[keep], return_inverse=True)[1]
            wanted = kernels.slot_peel(ui, vi, a)
            for alternate in (True, False):
                got = kernels.slot_fixpoint(ui, vi, a, alternate=alternate)
                assert all(np.array_equal(x, y) for x, y in zip(got[:2], wanted, strict=True))
                assert (got[0] * a <= len(ui)).all()


def ragged_profiles(u, v, wanted, folded):
    """Order-0 profiles of both sides, flat, with their lengths."""
    du, dv = np.bincount(u), np.bincount(v)
    mu, mv = np.zeros(len(du), int), np.zeros(len(dv), int)
    np.maximum.at(mu, u, dv[v])
    np.maximum.at(mv, v, du[u])
    return np.repeat(mu, du), du, np.repeat(dv, mv) if folded else np.repeat(mv, dv), mv if folded else dv


def test_pruned_kernels_agree_and_do_less():
    rng, work, tried = np.random.default_rng(3), np.zeros(2, int), np.zeros(2, int)
    for _ in range(100):
        u, v = np.nonzero(rng.random(rng.integers(1, 12, 2)) < rng.uniform(0.2, 0.7))
        if not len(u):
            continue
        u, v = (np.unique(x, return_inverse=True)[1] for x in (u, v))
        du, wanted = np.bincount(u), {}
        for a in range(1, du.max() + 1):
            keep = du[u] >= a
            (au, ui), (av, vi) = (np.unique(x[keep], return_inverse=True) for x in (u, v))
            wanted[a] = [dict(zip(at.tolist(), b.tolist(), strict=True)) for at, b in zip((au, av), kernels.slot_peel(ui, vi, a), strict=True)]
        for prune in (False, True):
            runs = list(kernels.slot_run(u, v, 1, 99, prune))
            work[int(prune)] += sum(w for *_, w in runs)
            assert {a: [dict(zip(x.tolist(), bu.tolist(), strict=True)), dict(zip(y.tolist(), bv.tolist(), strict=True))] for a, x, bu, y, bv, _ in runs} == wanted
            for form in ("folded", "mixed"):
                fu, lu, fv, lv = ragged_profiles(u, v, wanted, form == "folded")
                b = kernels.Block(u, v, fu, lu, fv, lv, np.ones(len(lu), bool), np.ones(len(lv), bool))
                getattr(b, form)(np.arange(len(lu)), np.arange(len(lv)), prune)
                assert [b.fu[s : s + n].tolist() for s, n in zip(b.su, lu, strict=True)] == [[wanted[a][0][i] for a in range(1, n + 1)] for i, n in enumerate(lu)]
                if form == "folded":
                    assert [b.fv[s : s + n].tolist() for s, n in zip(b.sv, lv, strict=True)] == [[wanted[a][1][i] for a in range(1, n + 1)] for i, n in enumerate(lv)]
                else:
                    tried[int(prune)] += b.tried
    assert work[1] < work[0] and tried[1] < 0.6 * tried[0]


def hub_block(n, links):
    """A block of n pages that all hold the same links and one of their own, in the mixed form at order 0."""
    u = np.repeat(np.arange(n), links + 1)
    v = np.where(np.tile(np.arange(links + 1), n) < links, np.tile(np.arange(links + 1), n), links + u)
    du, dv = np.bincount(u), np.bincount(v)
    mu, mv = np.zeros(len(du), int), np.zeros(len(dv), int)
    np.maximum.at(mu, u, dv[v])
    np.maximum.at(mv, v, du[u])
    return kernels.Block(u, v, np.repeat(mu, du), du, np.repeat(mv, dv), dv, np.ones(len(du), bool), np.ones(len(dv), bool))


@pytest.mark.parametrize("prune", [False, True])
def test_mixed_block_of_hubs_takes_memory_by_edges(prune):
    """Transposed profiles of hubs' neighbours are never written out: n pages at a hub of n would be n * n numbers."""
    import tracemalloc

    n, links = 2_000, 3
    b = hub_block(n, links)
    tracemalloc.start()
    b.mixed(np.arange(len(b.lu)), np.arange(len(b.lv)), prune)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 400 * len(b.u)
    assert b.fu.tolist() == [n, n, n, 1] * n and b.fv[: links * n].tolist() == ([4] + [3] * (n - 1)) * links


def test_packed_and_cut_profiles():
    rng = np.random.default_rng(1)
    for _ in range(50):
        lengths = rng.integers(1, 9, rng.integers(1, 8))
        profs = [np.sort(rng.integers(1, 7, n))[::-1] for n in lengths]
        flat, back = kernels.unpacked(*kernels.packed(np.concatenate(profs), lengths))
        assert flat.tolist() == np.concatenate(profs).tolist() and back.tolist() == lengths.tolist()
        for most in (1, 3, 9):
            got, tops = kernels.conjugate(flat, lengths, most)
            assert [x.tolist() for x in np.split(got, np.cumsum(tops)[:-1])] == [[int((p >= i).sum()) for i in range(1, min(p[0], most) + 1)] for p in profs]


def test_eight_variants(spark, tiny):
    """Rounds are equal inside a framework and fewer in blocks; folding sends other profiles over the same edges; pruning tries fewer values."""
    g = stored(GRAPHS["page_link"](spark, tiny))
    m = {}
    for framework in ("vertex", "block"):
        for variant in blocks.VARIANTS:
            m[framework, variant] = measured(g, framework, variant)
        assert len({m[framework, v]["rounds"] for v in blocks.VARIANTS}) == 1 == len({m[framework, v]["messages"] for v in blocks.VARIANTS})
        for a, b in (("base", "prune"), ("fold", "full")):
            assert m[framework, a]["pairs"] == m[framework, b]["pairs"] and m[framework, b]["candidates"] < m[framework, a]["candidates"]
    assert m["block", "full"]["rounds"] <= m["vertex", "full"]["rounds"] and m["block", "full"]["messages"] <= m["vertex", "full"]["messages"]
    u, v, nu, nv = measures.local_graph(g)
    for n in (1, 2):
        t = measures.simulated(u, v, nu, nv, "block", np.arange(nu + nv) % n)
        got = measured(g, "block", "full", n)
        assert (got["rounds"], got["messages"], got["pairs"]) == (t["rounds"], t["messages"], t["pairs"])
    t = measures.simulated(u, v, nu, nv)
    assert (m["vertex", "fold"]["rounds"], m["vertex", "fold"]["messages"], m["vertex", "fold"]["pairs"], m["vertex", "base"]["pairs"]) == (t["rounds"], t["messages"], t["pairs"], t["pairs_mixed"])


def test_traces_of_layouts_agree(example):
    key = lambda r: sorted(map(tuple, r.trace.where("round > 0 and changed").select("round", "side", "id", "slot", "bound").collect()))
    wanted = key(decompose.folded(example, "hist", "sync", keep_trace=True))
    assert wanted and all(key(decompose.folded(example, "array", "sync", prune=p, keep_trace=True)) == wanted for p in (False, True))


def test_block_convergence(example):
    r = blocks.block_rounds(example, n_blocks=3)
    rates = [x["rate"] for x in measures.convergence_of_moves(r.moves, 15, r.rounds).orderBy("round").collect()]
    assert rates == sorted(rates) and rates[-1] == 1.0 and len(rates) == r.rounds


def test_round_limits_raise(example):
    for run in (lambda: decompose.folded(example, "hist", max_rounds=1), lambda: decompose.folded(example, "array", max_rounds=1), lambda: decompose.mixed(example, max_rounds=1), lambda: blocks.block_rounds(example, max_rounds=1)):
        with pytest.raises(RuntimeError, match="settle"):
            run()
    with pytest.raises(ValueError, match="variant"):
        blocks.block_rounds(example, variant="other")


def test_slot_runs_and_batches():
    by_degree = [(9, 90), (4, 400), (1, 1000)]
    live = {a: sum(m for d, m in by_degree if d >= a) for a in range(1, 10)}
    for cover in (decompose.slot_runs(by_degree, 1, 4), decompose.batches_of(by_degree, 1, 9, 1000)):
        assert [a for x, y in cover for a in range(x, y + 1)] == list(range(1, 10))
    assert all(sum(live[a] for a in range(x, y + 1)) <= 1000 or x == y for x, y in decompose.batches_of(by_degree, 1, 9, 1000))


def test_centralized_runs_agree(spark, tiny):
    g = GRAPHS["vec_dim"](spark, tiny)
    one, two = (decompose.local(g, m) for m in ("bound", "peel"))
    assert one.keys() == two.keys() and all(np.array_equal(x, y) for a in one for x, y in zip(one[a], two[a], strict=True))
    with pytest.raises(ValueError, match="too many"):
        decompose.local(g, most=3)


def test_neighbors_set_covers_and_operations(spark, example):
    assert sorted(r["id"] for r in neighbors(example, "V", 4).collect()) == [2, 4, 5] and sorted(r["id"] for r in neighbors(example, "u", 7).collect()) == [5, 7, 8]
    row = spark.sql("SELECT array(named_struct('alpha', 3, 'beta', 1), named_struct('alpha', 1, 'beta', 4)) AS pairs, array(array(3, 3), array(4, 3, 2, 1), array(4, 3, 2)) AS alphas, array(array(4, 3, 2), array(4, 2, 2), array(4, 3)) AS betas")
    got = row.select(native.set_covers("pairs", 2, 1).alias("a"), native.set_covers("pairs", 2, 2).alias("b"), native.beta_op(F.lit(2), F.col("alphas")).alias("c"), native.alpha_op(F.lit(2), F.col("betas")).alias("d"), native.gamma_op(F.lit(2), F.col("betas")).alias("e")).first()
    # alpha profiles hold 2 at least in 2, 3 and 3 slots; beta profiles in 3, 3 and 2; their second slots are 3, 2 and 3
    assert tuple(got) == (True, False, 3, 3, 2)


def test_random_against_brute_force(spark):
    rng = np.random.default_rng(5)
    for _ in range(3):
        u, v = np.nonzero(rng.random((7, 8)) < 0.4)
        g = graph(spark, list(zip(u.tolist(), v.tolist(), strict=True)))
        assert rows(decompose.full(g)) == sorted(map(tuple, peel.brute_force(g).collect()))


def test_slow_corner_breaks_the_layer_bound(spark):
    """Two layers of least degree, yet four rounds: the number of layers doesn't bound the rounds."""
    edges = [(0, 1), (0, 2)] + [(i, 1) for i in range(11, 15)] + [(i, 2) for i in range(21, 25)] + [(10 * k + i, 100 + i) for k in (1, 2) for i in range(1, 5)]
    g = graph(spark, edges)
    r = decompose.folded(g, "hist", "sync", keep_trace=True)
    assert r.rounds == 4 and measures.layers(g).select("layer").distinct().count() == 2


def test_core_queries(example):
    r = decompose.folded(example)
    for a, b in ((1, 1), (2, 2), (3, 2), (5, 5)):
        one = sorted(map(tuple, peel.core(example, a, b).collect()))
        assert one == sorted(map(tuple, core_query.from_profiles(example, r, a, b).collect()))
    assert core_query.diagonal(r).first()["k"] == 2


@pytest.mark.parametrize(
    ("name", "rounds", "sent", "two"),
    [("cust_part_hi", 18, 6312, (11, 2304, 19411)), ("user_key", 9, 9045, (5, 2602, 141561)), ("page_link", 5, 268, (4, 108, 630)), ("vec_dim", 15, 24035, (8, 7335, 42584)), ("part_supp", 6, 15010, (4, 4260, 41626))],
)
def test_rounds_and_traffic(spark, tiny, name, rounds, sent, two):
    u, v, nu, nv = measures.local_graph(GRAPHS[name](spark, tiny))
    vertex = measures.simulated(u, v, nu, nv)
    assert (vertex["rounds"], vertex["messages"]) == (rounds, sent)
    found = {n: measures.simulated(u, v, nu, nv, "block", np.arange(nu + nv) % n) for n in (1, 2, 4)}
    assert (found[1]["rounds"], found[1]["messages"]) == (2, 0)
    assert tuple(found[2][k] for k in ("rounds", "messages", "pairs")) == two
    assert found[2]["messages"] <= found[4]["messages"] <= vertex["messages"] and found[4]["rounds"] <= rounds


def test_partitions(spark, tiny):
    g = GRAPHS["page_link"](spark, tiny)
    n = sum(measures.dataset_stats(g).first()[k] for k in ("n_u", "n_v"))
    crossing = {}
    for name, strategy in partitioners.STRATEGIES.items():
        placed = strategy(g, 4)
        sizes = [r["count"] for r in placed.groupBy("block").count().collect()]
        assert sum(sizes) == n == placed.select("side", "id").distinct().count() and max(sizes) <= 1.6 * n / 4
        crossing[name] = sum(r["crossing"] for r in measures.partition_quality(g, placed).collect())
    assert crossing["min_cut"] <= crossing["modulo"] and crossing["greedy"] <= crossing["modulo"]


def test_samples_are_nested(spark, tiny):
    g = GRAPHS["cust_part_hi"](spark, tiny)
    counts = [sample_induced(g, p).edges.count() for p in (20, 60, 100)]
    assert counts[0] < counts[1] < counts[2] == g.edges.count()


def test_choices(spark, tiny):
    g = GRAPHS["order_supp"](spark, tiny)
    assert cheaper_side(g) == "U" and cheaper_side(swap(g)) == "V"
    assert rows(decompose.full(swap(g))) == rows(decompose.folded(swap(g)))
    assert choose_layout(10, 5, 9) == "long" and choose_layout(10, 9, 5) == "local"
    assert decompose.first_local_slot(g, 10**9)[0] == 1


@pytest.mark.parametrize("prune", [False, True])
def test_mixed_rounds_send_hubs_profiles_short(spark, monkeypatch, prune):
    """No message or profile is longer than the slots that the smaller end of an edge has; hubs on both sides, and profiles and traces as in the folded form."""
    edges = [(i, j) for i in range(30) for j in (100, 101, 200 + i)] + [(500, 300 + j) for j in range(25)] + [(0, 300)]
    g = graph(spark, edges)
    longest, plain = [], decompose.cut
    monkeypatch.setattr(decompose, "cut", lambda df: (df := plain(df), longest.append(df.agg(F.max(F.size("prof"))).first()[0]) if "prof" in df.columns else None)[0])
    r = decompose.mixed(g, "sync", prune=prune, keep_trace=True)
    assert max(longest) <= 4
    monkeypatch.undo()
    assert rows(r) == rows(decompose.folded(g))
    moved = lambda t: sorted(map(tuple, t.where("round > 0 and changed").select("round", "side", "id").distinct().collect()))
    assert moved(r.trace) == moved(decompose.folded(g, "hist", "sync", keep_trace=True).trace)


def test_enumerating_step_refuses_no_graph(spark):
    """A hub of 2,300 neighbours: over five million candidates, which were refused."""
    g = graph(spark, [(i, 0) for i in range(2300)] + [(0, 1)])
    pu, pv = bounds.init_mixed(g)
    nu, nv = bounds.step_mixed_enumerate(g, pu, pv)
    got = {r["id"]: r["prof"] for r in nv.collect()}
    assert got == {0: [2] + [1] * 2299, 1: [2]} and {r["id"]: r["prof"] for r in nu.where("id < 2").collect()} == {0: [2300, 1], 1: [2300]}


def test_enumerating_step_sends_corners(spark):
    """Hubs with 20,000 common neighbours: profiles travel by corners, and values that the same neighbours cover are tried together; whole profiles and single values took minutes a step."""
    n = 20_000
    g = graph(spark, [(i, j) for i in range(n) for j in range(3 if i % 2 else 4)])
    begun = time.monotonic()
    got = decompose.mixed(g, schedule="sync", enumerate_=True)
    found = sorted(map(tuple, got.u_beta.where("id < 2").collect()))
    assert time.monotonic() - begun < 90
    assert found == [(0, a, n if a < 4 else n // 2) for a in range(1, 5)] + [(1, a, n) for a in range(1, 4)]
    assert rows(got) == rows(decompose.folded(g))


def test_tried_values_against_all_pairs():
    """Random profiles: every slot and value counted against every neighbour, in chunks of a few pairs too."""
    rng = np.random.default_rng(5)
    for most in (1, 40, 4_000_000):
        owner = rng.permutation(np.concatenate((np.arange(7), rng.integers(0, 7, 30))))
        profiles = [np.sort(rng.integers(1, 9, rng.integers(1, 9)))[::-1] for _ in owner]
        ends = [np.flatnonzero(np.append(p[1:] != p[:-1], True)) for p in profiles]
        flat, d = kernels.tried(owner, np.array([len(x) for x in ends]), np.concatenate(ends) + 1, np.concatenate([p[x] for p, x in zip(profiles, ends, strict=True)]), 7, most)
        near = [[p for p, o in zip(profiles, owner, strict=True) if o == x] for x in range(7)]
        wanted = [max((j for j in range(1, 9) if sum(len(p) >= j and p[j - 1] >= i for p in near[x]) >= i), default=0) for x in range(7) for i in range(1, len(near[x]) + 1)]
        assert flat.tolist() == wanted and d.tolist() == [len(x) for x in near]


def test_news_of_a_turn_take_no_more_room_than_rows():
    """Turns over sheets by hand: a part whose bounds fell in many places sends rows of bounds, not a place for each, and slots settle as in one task."""
    rng = np.random.default_rng(3)
    pairs = np.unique(rng.integers(0, 60, (900, 2)) // [1, 2], axis=0)
    u, v, parts, low, high = pairs[:, 0], pairs[:, 1], 3, 4, 9
    part = lambda own, other: [sheets.sheet(pd.DataFrame({"q": other[own % parts == p] % parts, "own": own[own % parts == p], "other": other[own % parts == p]}), parts) for p in range(parts)]
    parted, held, largest, turns = {"U": part(u, v), "V": part(v, u)}, {"U": [None] * parts, "V": [None] * parts}, 0.0, 0
    news = [[(p, (None, None, x["deg"][x["seen"][to]])) for p, x in enumerate(parted["U"])] for to in range(parts)]
    while any(news):
        side, sent = "VU"[turns % 2], [[] for _ in range(parts)]
        for p, x in enumerate(parted[side]):
            held[side][p], out = sheets.turn(x, held[side][p], news[p], (low, high), side, turns < 2, np.uint8)
            for to, (fell, where, what) in out:
                sent[to].append((p, (fell, where, what)))
                if fell is not None:
                    room = sum(np.asarray(n).nbytes for n in [*where, *what] if n is not None)
                    largest = max(largest, room / ((high - low + 1) * len(x["seen"][to])))
        news, turns = sent, turns + 1
    assert 0 < largest <= 1
    du = np.bincount(u)
    for a in range(low, high + 1):
        some = du[u] >= a
        (us, ui), (vs, vi) = (np.unique(e[some], return_inverse=True) for e in (u, v))
        for side, ids, b in zip("UV", (us, vs), kernels.slot_peel(ui, vi, a), strict=True):
            got = {i: n for x, h in zip(parted[side], held[side], strict=True) for i, n in zip(x["ids"].tolist(), h["own"][a - low].tolist(), strict=True) if n}
            assert got == {i: n for i, n in zip(ids.tolist(), b.tolist(), strict=True) if n}


def test_large_slots_are_peeled_over_sheets(spark, tiny, monkeypatch):
    """All large slots at once and beta bit by bit, not slot by slot over tables for every value of beta; by deletion, so without the bounds' turns."""
    def never(*_):
        raise AssertionError

    monkeypatch.setattr(decompose, "_peeled_slot", never)
    monkeypatch.setattr(sheets, "turn", never)
    monkeypatch.setattr(sheets, "SLOTS_MOST", 12_000)
    g = stored(GRAPHS["order_part"](spark, tiny))
    by_degree = decompose.live_edges(g)
    low, _ = decompose.first_local_slot(g, 3_000, by_degree)
    assert low > 3 and len(decompose.batches_of(by_degree, 1, low - 1, 12_000)) > 1
    assert rows(decompose.peel(g, 3_000)) == rows(decompose.folded(g))


def test_descending_shares():
    rng = np.random.default_rng(1)
    for top in (1, 2, 300, 2**31):
        owner, values = np.sort(rng.integers(0, 9, 200)), rng.integers(0, top, 200)
        wanted = np.concatenate([np.sort(values[owner == o])[::-1] for o in range(9)])
        assert kernels.descending(values, owner).tolist() == wanted.tolist()


@pytest.mark.parametrize("name, budget", [("order_part", 3_000), ("user_key", 500)])
def test_large_slots_by_sheets(spark, tiny, monkeypatch, name, budget):
    """Slots over a task's budget go over sheets in batches, not over tables, and come out the same."""
    from bicores.operators import sheets

    def refused(*_):
        raise AssertionError("slots went over tables")

    g = stored(GRAPHS[name](spark, tiny))
    wanted = decompose.folded(g)
    monkeypatch.setattr(sheets, "SLOTS_MOST", 20_000)
    monkeypatch.setattr(decompose, "_rounds", refused)
    found = decompose.folded(g, budget=budget)
    for x, y in ((wanted.u_beta, found.u_beta), (wanted.v_beta, found.v_beta)):
        assert sorted(map(tuple, x.collect())) == sorted(map(tuple, y.collect()))
    assert found.rounds > 0


def test_transposed_twice_in_linear_time(spark):
    """Plans merge both steps into one expression: the inner one must not run again for every slot of the outer one."""
    import time

    rng = np.random.default_rng(3)
    tall = [sorted(map(int, rng.integers(1, 45_000, 4_000)), reverse=True) for _ in range(10)]
    a = spark.createDataFrame([(p,) for p in [*tall, [4, 4, 1], [2]]], "profile array<int>")
    began = time.perf_counter()
    there = a.withColumn("alpha", native.transpose("profile", F.element_at("profile", 1)))
    rows = there.select("profile", "alpha", native.transpose("alpha", F.size("profile")).alias("back"), native.transpose("profile", F.lit(6)).alias("padded")).collect()
    assert time.perf_counter() - began < 15
    for r in rows:
        assert r["back"] == r["profile"]
        p = np.array(r["profile"])
        assert r["alpha"] == [int(n) for n in len(p) - np.searchsorted(p[::-1], np.arange(1, p[0] + 1))]
        assert r["padded"] == [sum(x >= b for x in r["profile"]) for b in range(1, 7)]


def _climbed(runs, of):
    return sorted((of[i], a, b) for i, first, last, b in runs for a in range(first, last + 1))


def test_climbing_slots_agrees_and_steps_over_equal_ones():
    rng = np.random.default_rng(11)
    for n in range(40):
        m = np.unique(rng.integers(0, [6 + n, 9], (40 + 4 * n, 2)), axis=0)
        u, v = (np.unique(x, return_inverse=True)[1] for x in m.T)
        for low in (1, 2):
            keep = np.bincount(u)[u] >= low
            x, y = (np.unique(e[keep], return_inverse=True)[1] for e in (u, v))
            if not len(x):
                continue
            wanted = [[], []]
            for a, at, bu, av, bv, _ in kernels.slot_run(x, y, low, 99):
                wanted[0] += zip(at.tolist(), [a] * len(at), bu.tolist(), strict=True)
                wanted[1] += zip(av.tolist(), [a] * len(av), bv.tolist(), strict=True)
            found = [[], []]
            for side, at, first, last, b in kernels.slot_climb(x, y, low, 99):
                found[side] += zip(at.tolist(), first.tolist(), last.tolist(), b.tolist(), strict=True)
            for side in (0, 1):
                assert _climbed(found[side], range(10**4)) == sorted(wanted[side])
    # a hub of 3,000 leaves is settled in one step
    hub = np.zeros(3000, int), np.arange(3000)
    assert sum(len(at) for _, at, *_ in kernels.slot_climb(*hub, 1, 3000)) == 3001


@pytest.mark.parametrize("budget", [10**9, 900, 60])
def test_duality_stays_in_runs(spark, tiny, monkeypatch, budget):
    """A hub of 3,000 pages that share all its slots: nine million rows of slots, a few thousand of runs."""
    g = build_bipartite(spark.createDataFrame([(i, "hub") for i in range(3000)] + [(i, f"p{i % 40}") for i in range(300)], "u long, v string"), "u", "v") if budget == 10**9 else GRAPHS["page_link"](spark, tiny)
    own, turned = decompose.folded_runs(g, budget), decompose.folded_runs(swap(g), budget)
    assert sum(x.count() for x in (*own, *turned)) < 60_000
    assert measures.dual_rows(own, turned).count() == 0
    if budget < 10**9:
        rows = lambda runs: sorted((r["id"], a, r["beta"]) for r in runs.collect() for a in range(r["first"], r["last"] + 1))
        r = decompose.folded(g)
        assert rows(own[0]) == sorted(map(tuple, r.u_beta.collect())) and rows(own[1]) == sorted(map(tuple, r.v_beta.collect()))
        lower = own[0].select("id", "first", "last", F.when(F.col("beta") > 1, F.col("beta") - 1).otherwise(1).alias("beta"))
        wanted = measures.exact_match(decompose.Result(lower.select("id", F.explode(F.sequence("first", "last")).alias("alpha"), F.col("beta").cast("int").alias("beta")), r.v_beta), r)
        assert sorted(map(tuple, measures.dual_rows((lower, own[1]), turned).collect())) == sorted(map(tuple, wanted.collect())) != []


def test_duality_leaves_no_news_on_disk(spark, tiny, monkeypatch):
    """Both decompositions start from one stored edge table, and the shuffle files of a turn over sheets go with the next one."""
    reads = spark.sparkContext.accumulator(0)

    def rows(batches):
        for b in batches:
            reads.add(len(b))
            yield b

    edges = cut(GRAPHS["page_link"](spark, tiny).edges)
    g = Bipartite(edges.mapInPandas(rows, ", ".join(" ".join(c) for c in edges.dtypes)))
    monkeypatch.setattr(decompose.folded_runs, "__defaults__", (900, decompose.MAX_ROUNDS))
    folders = list(spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirsString())
    written = lambda: {f.name.split("_")[1] for d in folders for f in Path(d).rglob("shuffle_*.data")}
    assert catalogue.duality(g).count() == 0 and reads.value == edges.count()
    g, turns, turned = stored(g), [], sheets._turned
    before = written()
    monkeypatch.setattr(sheets, "_turned", lambda *a: time.sleep(1) or turns.append(len(written() - before)) or turned(*a))
    sheets.settled(g, [(1, 2)], 1000, 3, 100)
    assert len(turns) > 5 and max(turns[2:]) <= 1


def test_many_vertex_rounds_plan_in_time(spark):
    """On a path a change goes one vertex a round; sizes that Spark estimates must not multiply from round to round."""
    g = Bipartite(spark.createDataFrame([(i, j) for i in range(10) for j in (i, i + 1) if (i, j) != (0, 0)], "u long, v long"))
    pu, _, rounds, _ = decompose._mixed_rounds(g, "sync", True, 100, False)
    digits = int(str(pu._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())).bit_length()
    assert rounds > 8 and digits < 200 * rounds


def test_candidates_scan_the_graph_once(spark, monkeypatch):
    """The trace and both counts start from one stored edge table."""
    reads = spark.sparkContext.accumulator(0)

    def rows(batches):
        for b in batches:
            reads.add(len(b))
            yield b

    edges = spark.createDataFrame([(i, j) for i in range(6) for j in range(i, 7)], "u long, v long")
    found = catalogue.tried(Bipartite(edges.mapInPandas(rows, "u long, v long"))).collect()
    assert reads.value == edges.count() and found and all(r["pruned"] <= r["base"] for r in found)


def test_workers_are_tasks_of_the_session(spark, tiny):
    """exp4 starts no process of its own, and bounds the tasks of the stages that it measures."""
    context, conf, tasks = spark.sparkContext, dict(spark.conf.getAll), {}
    timed = measures.timed

    def traced(fn):
        group = f"exp4-{len(tasks)}"
        context.setJobGroup(group, group)
        out, status = timed(fn), context.statusTracker()
        context.setJobGroup("", "")
        stages = [status.getStageInfo(s) for j in status.getJobIdsForGroup(group) for s in status.getJobInfo(j).stageIds]
        tasks[group] = int(spark.conf.get("spark.sql.shuffle.partitions")), max(s.numTasks for s in stages if s)
        return out

    with pytest.MonkeyPatch.context() as m:
        m.setattr(measures, "timed", traced)
        found = workloads.exp4_workers(spark, tiny, workers=(1, 2), n_blocks=(2,)).collect()
    assert [(r["framework"], r["workers"], r["blocks"]) for r in found] == [("vertex", 1, 0), ("block", 1, 2), ("vertex", 2, 0), ("block", 2, 2)]
    assert len({(r["framework"], r["rounds"], r["messages"], r["bytes"]) for r in found}) == 2 and all(r["seconds"] > 0 for r in found)
    assert [w for w, _ in tasks.values()] == [4, 1, 1, 2, 2] and all(n <= 6 * w for w, n in tasks.values()), tasks
    assert spark.conf.get("spark.sql.shuffle.partitions") == conf["spark.sql.shuffle.partitions"]
