"""Queries of the methods, variants, measures and workloads, each with its oracle where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bicores.functions import native
from bicores.operators import blocks, bounds, core_query, decompose, partitioners, peel
from bicores.operators.graph import Bipartite, degree_stats, degrees, sample_induced, swap
from bicores.plans import measures, oracles
from bicores.plans.graphs import GRAPHS, SQL
from bicores.state import cut, stored

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

#: Graphs of the correctness runs; the round-by-round forms over tables run on the small ones.
CORRECT = ("cust_part_hi", "order_part", "user_key", "page_link", "vec_dim", "order_supp")
SMALL = ("page_link", "vec_dim")
#: Graphs of the mixed forms, which compute every slot of a profile from all neighbours' profiles: minutes where vertices have hundreds of neighbours.
MIXED = SMALL


def add(name: str, on: str, fn: Callable[[Bipartite], DataFrame], sql: str | None = None) -> None:
    QUERIES[f"{name}_{on}"] = lambda spark, d: fn(GRAPHS[on](spark, d))
    if sql:
        ORACLES[f"{name}_{on}"] = sql


def plain(df: DataFrame) -> DataFrame:
    """Ids as strings, whole numbers as BIGINT: the same in both dialects."""
    text = {"id", "u", "v"}
    return df.select(*[F.col(c).cast("string" if c in text else "bigint" if t in ("int", "smallint") else t).alias(c) for c, t in df.dtypes])


def profiles(r: decompose.Result) -> DataFrame:
    return plain(r.profiles())


def slots(su: DataFrame, sv: DataFrame) -> DataFrame:
    rows = lambda s, side: s.select(F.lit(side).alias("side"), F.col("id").cast("string").alias("id"), F.col("alpha").cast("bigint").alias("alpha"), F.col("b").cast("bigint").alias("beta"))
    return rows(su, "U").unionByName(rows(sv, "V"))


def order_n(g: Bipartite, n: int) -> DataFrame:
    edges, (su, sv) = bounds.slot_edges(g), bounds.init_folded(g)
    for _ in range(n):
        su, sv = (cut(s) for s in bounds.step_folded(edges, su, sv))
    return slots(su, sv)


def mixed_rows(pu: DataFrame, pv: DataFrame) -> DataFrame:
    rows = lambda p, side: p.select(F.lit(side).alias("side"), F.col("id").cast("string").alias("id"), F.posexplode("prof").alias("i", "b")).select("side", "id", (F.col("i") + 1).cast("bigint").alias("slot"), F.col("b").cast("bigint").alias("bound"))
    return rows(pu, "U").unionByName(rows(pv, "V"))


def warm(g: Bipartite) -> decompose.Result:
    """From a known upper bound: the orders of one synchronous round, one unit looser."""
    edges, (su, sv) = bounds.slot_edges(g), bounds.init_folded(g)
    su, sv = bounds.step_folded(edges, su, sv)
    loose = lambda s: cut(s.select("alpha", "id", (F.col("b") + 1).alias("b")))
    return decompose.folded(g, "hist", init=(loose(su), loose(sv)))


def support(g: Bipartite) -> DataFrame:
    """Slots of U without alpha neighbours whose profile covers (alpha, beta): none, if profiles are right."""
    r = decompose.folded(g)
    v = r.v_beta.select(F.col("id").alias("v"), "alpha", F.col("beta").alias("bv"))
    held = r.u_beta.join(g.edges.withColumnRenamed("u", "id"), "id").join(v, ["v", "alpha"]).groupBy("id", "alpha", "beta").agg(F.count_if(F.col("bv") >= F.col("beta")).alias("n"))
    return plain(held.where(F.col("n") < F.col("alpha")))


def rising(g: Bipartite) -> DataFrame:
    """Trace rows whose bound rises from one round to the next."""
    from pyspark.sql import Window

    t = decompose.folded(g, "hist", "sync", keep_trace=True).trace
    w = Window.partitionBy("side", "id", "slot").orderBy("round")
    return plain(t.withColumn("before", F.lag("bound").over(w)).where("bound > before").select("round", "side", "id", "slot", "bound", "before"))


def unsorted_profiles(g: Bipartite) -> DataFrame:
    return plain(decompose.folded(g).arrays().where(~native.monotone("profile")).select("side", "id"))


def not_inverse(g: Bipartite) -> DataFrame:
    """V profiles that two transpositions change."""
    a = decompose.folded(g).arrays().where("side = 'V'")
    there = a.withColumn("alpha", native.transpose("profile", F.element_at("profile", 1)))
    return plain(there.where(native.transpose("alpha", F.size("profile")) != F.col("profile")).select("side", "id"))


def duality(g: Bipartite) -> DataFrame:
    """Rows of the profiles that the graph and its swap don't share. Both stay in runs of slots: the swap's folded form has a slot for each neighbour of a hub at all of them."""
    g = stored(g)
    return plain(measures.dual_rows(decompose.folded_runs(g), decompose.folded_runs(swap(g))))


def exact(g: Bipartite) -> DataFrame:
    return plain(measures.exact_match(decompose.folded(g), decompose.peel(g)))


def corner_rows(r: decompose.Result) -> DataFrame:
    c = r.arrays().select("side", "id", F.explode(native.corners("profile")).alias("c"))
    return plain(c.select("side", "id", "c.alpha", "c.beta"))


_TRACES: dict[tuple, DataFrame] = {}


def add_traced(name: str, on: str, fn: Callable[[DataFrame, Bipartite], DataFrame], sql: str | None = None, variant: str | None = None) -> None:
    """A query over the trace of a graph's synchronous rounds: of table rounds, or of a vertex variant. The trace is stored once a session and folder."""

    def query(spark: SparkSession, d: str) -> DataFrame:
        key = (spark.sparkContext.applicationId, d, on, variant)
        g = GRAPHS[on](spark, d)
        if key not in _TRACES:
            r = decompose.run(g, "vertex", variant, keep_trace=True) if variant else decompose.folded(g, "hist", "sync", keep_trace=True)
            _TRACES[key] = cut(r.trace)
        return fn(_TRACES[key], g)

    QUERIES[f"{name}_{on}"] = query
    if sql:
        ORACLES[f"{name}_{on}"] = sql


def to_alpha(g: Bipartite) -> DataFrame:
    """Alpha profiles of V by transposing the arrays of its folded profiles."""
    a = decompose.folded(g).arrays().where("side = 'V'")
    slots = a.select("id", F.posexplode(native.beta_to_alpha("profile", F.element_at("profile", 1))).alias("i", "alpha"))
    return plain(slots.select("id", "alpha", (F.col("i") + 1).alias("beta")))


def to_beta(g: Bipartite) -> DataFrame:
    """Folded profiles of V by transposing the arrays of its alpha profiles."""
    a = decompose.folded(g).v_alpha.groupBy("id").agg(F.transform(F.array_sort(F.collect_list(F.struct("beta", "alpha"))), lambda p: p["alpha"]).alias("profile"))
    slots = a.select("id", F.posexplode(native.alpha_to_beta("profile", F.element_at("profile", 1))).alias("i", "beta"))
    return plain(slots.select("id", (F.col("i") + 1).alias("alpha"), "beta"))


def tried(g: Bipartite) -> DataFrame:
    """Values that the enumerating form tries a round, with and without range pruning."""
    g = stored(g)
    return plain(measures.tried_both(cut(decompose.mixed(g, "sync", keep_trace=True).trace), g))


def block_traffic(g: Bipartite, n: int, variant: str = "full") -> DataFrame:
    t = blocks.block_rounds(g, variant=variant, n_blocks=n).trace
    return plain(t.groupBy("round").agg(F.sum("messages").alias("messages"), F.sum("pairs").alias("pairs"), F.sum("pairs_once").alias("pairs_once"), (8 * F.sum("pairs")).alias("bytes")))


def member_probe(g: Bipartite) -> DataFrame:
    """Which of a few given pairs each U profile covers, by one slot lookup a pair."""
    probes = g.spark.createDataFrame([(1, 1), (2, 2), (3, 2), (5, 5)], "pa int, pb int")
    a = decompose.folded(g).arrays().where("side = 'U'")
    met = a.join(F.broadcast(probes), native.profile_covers("profile", F.col("pa"), F.col("pb")))
    return plain(met.groupBy("pa", "pb").agg(F.count("*").alias("vertices")))


def _register() -> None:
    for g in CORRECT:
        e, fix, sync = SQL[g], oracles.fixpoint(SQL[g]), oracles.fixpoint(SQL[g], "sync")
        clean = f"WITH e AS (SELECT u, v FROM ({e}) WHERE u IS NOT NULL AND v IS NOT NULL), du AS (SELECT u, count(*) AS d FROM e GROUP BY u), dv AS (SELECT v, count(*) AS d FROM e GROUP BY v), s AS (SELECT 'U' AS side, u::VARCHAR AS id, any_value(du.d) AS d, max(dv.d) AS x FROM e JOIN du USING (u) JOIN dv USING (v) GROUP BY u UNION ALL SELECT 'V', v::VARCHAR, any_value(dv.d), max(du.d) FROM e JOIN du USING (u) JOIN dv USING (v) GROUP BY v) "
        add("degrees", g, lambda x: plain(degrees(x)), clean + "SELECT side, id, d::BIGINT AS d FROM s")
        add("degree_stats", g, lambda x: plain(degree_stats(x)), clean + "SELECT side, id, d::BIGINT AS d, x::BIGINT AS max_nbr_d FROM s")
        add("payload", g, measures.payload_slots, clean + "SELECT sum(d)::BIGINT AS mixed, sum(CASE WHEN side = 'U' THEN d ELSE x END)::BIGINT AS folded FROM s")
        add("fold_overhead", g, lambda x: measures.fold_overhead(x).select(F.round("overhead", 9).alias("overhead")), clean + "SELECT round(sum(CASE WHEN side = 'U' THEN d ELSE x END) / sum(d) - 1, 9)::DOUBLE AS overhead FROM s")
        add("candidates", g, measures.candidates, clean + "SELECT sum(d * x)::BIGINT AS pairs FROM s")
        add("predicted_cost", g, measures.predicted, clean + "SELECT sum(d * d * x)::BIGINT AS mixed_work, sum(CASE WHEN side = 'U' THEN d * d ELSE d * x END)::BIGINT AS folded_work, sum(d)::BIGINT AS messages FROM s")
        add("order0_folded", g, lambda x: slots(*bounds.init_folded(x)), clean + "SELECT side, id, unnest(range(1, (CASE WHEN side = 'U' THEN d ELSE x END) + 1))::BIGINT AS alpha, (CASE WHEN side = 'U' THEN x ELSE d END)::BIGINT AS beta FROM s")
        add("order0_mixed", g, lambda x: mixed_rows(*bounds.init_mixed(x)), clean + "SELECT side, id, unnest(range(1, d + 1))::BIGINT AS slot, x::BIGINT AS bound FROM s")
        add("decomp_full", g, lambda x: profiles(decompose.full(x)), fix + oracles.PROFILES)
        add("decomp_fold", g, lambda x: profiles(decompose.folded(x, prune=False)), fix + oracles.PROFILES)
        for v in blocks.VARIANTS if g in MIXED else ("fold", "full") if g == "cust_part_hi" else ():
            add(f"decomp_block_{v}", g, lambda x, v=v: profiles(blocks.block_rounds(x, variant=v)), fix + oracles.PROFILES)
            if g in MIXED:
                add(f"decomp_vertex_{v}", g, lambda x, v=v: profiles(decompose.run(x, "vertex", v, schedule="alternate")), fix + oracles.PROFILES)
        if g in MIXED:
            for n in (2, 8, 16):
                add(f"decomp_block_full_{n}", g, lambda x, n=n: profiles(blocks.block_rounds(x, n_blocks=n)), fix + oracles.PROFILES)
                add(f"comm_block_full_{n}", g, lambda x, n=n: block_traffic(x, n))
            add("decomp_hist", g, lambda x: profiles(decompose.folded(x, "hist")), fix + oracles.PROFILES)
            add("decomp_batches", g, lambda x: profiles(decompose.folded(x, "hist", slot_batches=3)), fix + oracles.PROFILES)
            add("decomp_warm", g, lambda x: profiles(warm(x)), fix + oracles.PROFILES)
        add("beta_to_alpha", g, to_alpha, fix + "SELECT id::VARCHAR AS id, alpha::BIGINT AS alpha, beta::BIGINT AS beta FROM va")
        add("alpha_to_beta", g, to_beta, fix + "SELECT id::VARCHAR AS id, alpha::BIGINT AS alpha, beta::BIGINT AS beta FROM vb")
        first = sync + "SELECT 'U' AS side, u::VARCHAR AS id, a::BIGINT AS slot, bu::BIGINT AS bound FROM (SELECT DISTINCT u, a, bu FROM it WHERE r = 1) UNION ALL SELECT 'V', id::VARCHAR, b::BIGINT, max(a)::BIGINT FROM (SELECT v AS id, a, unnest(range(1, bv + 1)) AS b FROM (SELECT DISTINCT v, a, bv FROM it WHERE r = 1)) GROUP BY id, b"
        if g != "order_supp":
            add("order1_mixed", g, lambda x: mixed_rows(*bounds.step_mixed(x, *(cut(p) for p in bounds.init_mixed(x)))), first)
        if g in MIXED:
            for how, prune in (("enumerate", False), ("enumerate_prune", True)):
                add(f"order1_{how}", g, lambda x, prune=prune: mixed_rows(*bounds.step_mixed_enumerate(x, *(cut(p) for p in bounds.init_mixed(x)), prune)), first)
        if g in SMALL:
            add_traced("rounds", g, lambda t, x: plain(measures.rounds_of(t)), sync + "SELECT max(r) FILTER (WHERE changed AND r > 0)::BIGINT AS rounds_changed, max(r)::BIGINT AS rounds_total FROM it")
            add_traced("trace", g, lambda t, x: plain(measures.changed_per_round(t)), sync + "SELECT r::BIGINT AS round, (count(DISTINCT (a, u)) FILTER (WHERE cu) + count(DISTINCT (a, v)) FILTER (WHERE cv))::BIGINT AS changed_slots FROM it WHERE r > 0 GROUP BY r")
            conv = ", w AS (SELECT r, 'U' AS side, u::VARCHAR AS id, a, bu AS b FROM it UNION SELECT r, 'V', v::VARCHAR, a, bv FROM it), f AS (SELECT * FROM w WHERE r = (SELECT max(r) FROM it)), k AS (SELECT w.r, w.side, w.id, bool_and(w.b = f.b) AS done FROM w JOIN f USING (side, id, a) GROUP BY w.r, w.side, w.id) SELECT r::BIGINT AS round, count(*)::BIGINT AS vertices, count(*) FILTER (WHERE done)::BIGINT AS converged, round(count(*) FILTER (WHERE done) / count(*), 9)::DOUBLE AS rate FROM k GROUP BY r"
            add_traced("conv_rate", g, lambda t, x: plain(measures.convergence(t).withColumn("rate", F.round("rate", 9))), sync + conv)
            comm = ", d AS (SELECT 'U' AS side, u::VARCHAR AS id, any_value(du) AS d, any_value(du) AS s FROM ed GROUP BY u UNION ALL SELECT 'V', v::VARCHAR, any_value(dv), {0} FROM ed GROUP BY v), c AS (SELECT DISTINCT r, 'U' AS side, u::VARCHAR AS id FROM it WHERE cu AND r > 0 UNION SELECT DISTINCT r, 'V', v::VARCHAR FROM it WHERE cv AND r > 0) SELECT r::BIGINT AS round, sum(d)::BIGINT AS messages, sum(d * s)::BIGINT AS pairs, sum(s)::BIGINT AS pairs_once, 8 * sum(d * s)::BIGINT AS bytes FROM c JOIN d USING (side, id) GROUP BY r"
            add_traced("comm_vertex_fold", g, lambda t, x: plain(measures.communication(t, x)), sync + comm.format("max(du)"))
            # of a run in the mixed form where that is quick; the folded trace changes the same vertices in the same rounds
            add_traced("comm_vertex_base", g, lambda t, x: plain(measures.communication(t, x, "mixed")), sync + comm.format("any_value(dv)"), "base" if g == "page_link" else None)
        add("peel_decomp", g, lambda x: profiles(decompose.peel(x)), (oracles.peel(e) if g in ("cust_part_hi", "page_link") else fix) + oracles.PROFILES)
        add("beta_v", g, lambda x: plain(decompose.folded(x).v_beta), fix + "SELECT id::VARCHAR AS id, alpha::BIGINT AS alpha, beta::BIGINT AS beta FROM vb")
        add("alpha_u", g, lambda x: plain(decompose.folded(x).u_alpha), None if g == "order_supp" else fix + "SELECT id::VARCHAR AS id, alpha::BIGINT AS alpha, beta::BIGINT AS beta FROM ua")  # millions of rows there
        add("core_sizes", g, lambda x: plain(core_query.core_sizes(decompose.folded(x))), fix + ", sides AS (SELECT 'U' AS side, alpha, beta FROM ub UNION ALL SELECT 'V', alpha, beta FROM vb) SELECT side, alpha::BIGINT AS alpha, b::BIGINT AS beta, count(*)::BIGINT AS vertices FROM (SELECT side, alpha, unnest(range(1, beta + 1)) AS b FROM sides) GROUP BY ALL")
        add("max_diag", g, lambda x: plain(core_query.diagonal(decompose.folded(x))), fix + "SELECT coalesce(max(alpha), 0)::BIGINT AS k FROM ub WHERE beta >= alpha")
        add("corners", g, lambda x: corner_rows(decompose.folded(x)), fix + ", sides AS (SELECT 'U' AS side, * FROM ub UNION ALL SELECT 'V' AS side, * FROM vb) SELECT side, id::VARCHAR AS id, alpha::BIGINT AS alpha, beta::BIGINT AS beta FROM (SELECT *, lead(beta, 1, 0) OVER (PARTITION BY side, id ORDER BY alpha) AS after FROM sides) WHERE after < beta") if g != "user_key" and g != "page_link" else add("corners", g, lambda x: corner_rows(decompose.folded(x)), fix + ", sides AS (SELECT 'U' AS side, id::VARCHAR AS id, alpha, beta FROM ub UNION ALL SELECT 'V' AS side, id::VARCHAR, alpha, beta FROM vb) SELECT side, id, alpha::BIGINT AS alpha, beta::BIGINT AS beta FROM (SELECT *, lead(beta, 1, 0) OVER (PARTITION BY side, id ORDER BY alpha) AS after FROM sides) WHERE after < beta")
        add("cover_pairs", g, member_probe, fix + "SELECT pa::BIGINT AS pa, pb::BIGINT AS pb, count(*)::BIGINT AS vertices FROM ub JOIN (VALUES (1, 1), (2, 2), (3, 2), (5, 5)) p(pa, pb) ON alpha = pa AND beta >= pb GROUP BY ALL")
        none = "SELECT {0} WHERE false"
        add("theorem1", g, support, none.format("''::VARCHAR AS id, 0::BIGINT AS alpha, 0::BIGINT AS beta, 0::BIGINT AS n"))
        add("theorem6", g, unsorted_profiles, none.format("'' AS side, '' AS id"))
        add("theorem7", g, not_inverse, none.format("'' AS side, '' AS id"))
        add("exact_check", g, exact, none.format("'' AS side, '' AS id, 0::BIGINT AS alpha, 0::BIGINT AS beta"))
        add("duality", g, duality, none.format("'' AS side, '' AS id, 0::BIGINT AS alpha, 0::BIGINT AS beta"))
        add("order1_folded", g, lambda x: order_n(x, 1), sync + oracles.SLOTS.format(1)) if g in (*SMALL, "cust_part_hi") else None
        for a, b in ((2, 2), (3, 2), (5, 5)):
            found = oracles.core(e, a, b) + "SELECT u::VARCHAR AS u, v::VARCHAR AS v FROM core"
            add(f"core_{a}_{b}", g, lambda x, a=a, b=b: plain(peel.core(x, a, b)), found)
            add(f"core_from_profiles_{a}_{b}", g, lambda x, a=a, b=b: plain(core_query.from_profiles(x, decompose.folded(x), a, b)), found)
        for how, fn in (("segment", partitioners.segment), ("modulo", partitioners.modulo)):
            block = "n // least_cap" if how == "segment" else "n % 4"
            sql = clean + f", n AS (SELECT side, id, row_number() OVER (ORDER BY side, k) - 1 AS n FROM (SELECT 'U' AS side, u::VARCHAR AS id, dense_rank() OVER (ORDER BY u) AS k FROM e GROUP BY u UNION ALL SELECT 'V', v::VARCHAR, dense_rank() OVER (ORDER BY v) FROM e GROUP BY v)), c AS (SELECT ceil(count(*) / 4)::BIGINT AS least_cap FROM n) SELECT side, id, ({block})::BIGINT AS block FROM n, c"
            add(f"part_{how}", g, lambda x, fn=fn: plain(fn(x, 4)), sql)
        for pct in (20, 40, 60, 80, 100):
            if g in ("cust_part_hi", "order_part"):
                sampled = f"SELECT u, v FROM ({e}) WHERE ((u + 1) * 2654435761 % 4294967296) * 100 // 4294967296 < {pct} AND ((v + 1) * 2654435761 % 4294967296) * 100 // 4294967296 < {pct}"
                add(f"sample_{pct}", g, lambda x, p=pct: plain(sample_induced(x, p).edges), f"SELECT u::VARCHAR AS u, v::VARCHAR AS v FROM ({sampled})")
                add(f"decomp_sample_{pct}", g, lambda x, p=pct: profiles(decompose.full(sample_induced(x, p))), oracles.fixpoint(sampled) + oracles.PROFILES) if g == "cust_part_hi" else None
    for g in SMALL:
        e, fix, sync = SQL[g], oracles.fixpoint(SQL[g]), oracles.fixpoint(SQL[g], "sync")
        add("order2_folded", g, lambda x: order_n(x, 2), sync + oracles.SLOTS.format(2))
        forms = {
            "mixed": lambda x: decompose.mixed(x), "mixed_prune": lambda x: decompose.mixed(x, prune=True), "alternate": lambda x: decompose.folded(x, "hist", "alternate"), "sync": lambda x: decompose.folded(x, "hist", "sync"),
            "long": lambda x: decompose.folded(x, "long"), "array": lambda x: decompose.folded(x, "array", prune=False), "array_prune": lambda x: decompose.folded(x, "array"),
            "budget": lambda x: decompose.folded(x, budget=900), "peel_budget": lambda x: decompose.peel(x, budget=900),
        }
        for how, fn in partitioners.STRATEGIES.items():
            forms[f"block_{how}"] = lambda x, fn=fn: blocks.block_rounds(x, fn(x, 4))
        for name, fn in forms.items():
            add(f"decomp_{name}", g, lambda x, fn=fn: profiles(fn(x)), fix + oracles.PROFILES)
        add("theorem2", g, rising, "SELECT 0::BIGINT AS round, '' AS side, '' AS id, 0::BIGINT AS slot, 0::BIGINT AS bound, 0::BIGINT AS before WHERE false")
        add("candidates_tried", g, tried)
        for how in ("greedy", "min_cut"):
            add(f"part_{how}", g, lambda x, fn=partitioners.STRATEGIES[how]: plain(fn(x, 4)))
        numbered = f"WITH e AS (SELECT u, v FROM ({e}) WHERE u IS NOT NULL AND v IS NOT NULL), nu AS (SELECT u, row_number() OVER (ORDER BY u) - 1 AS n FROM e GROUP BY u), nv AS (SELECT v, (SELECT count(*) FROM nu) + row_number() OVER (ORDER BY v) - 1 AS n FROM e GROUP BY v), p AS (SELECT nu.n % 4 AS bu, nv.n % 4 AS bv FROM e JOIN nu USING (u) JOIN nv USING (v)), w AS (SELECT n % 4 AS block, count(*) AS vertices FROM (SELECT n FROM nu UNION ALL SELECT n FROM nv) GROUP BY 1), s AS (SELECT bu AS block, bu <> bv AS away FROM p UNION ALL SELECT bv, true FROM p WHERE bu <> bv) SELECT block::BIGINT AS block, any_value(vertices)::BIGINT AS vertices, count(away)::BIGINT AS edges, count(*) FILTER (WHERE away)::BIGINT AS crossing FROM w LEFT JOIN s USING (block) GROUP BY block"
        add("partition_quality", g, lambda x: plain(measures.partition_quality(x, partitioners.modulo(x, 4))), numbered)
        add("straggler", g, lambda x: measures.straggler(blocks.block_rounds(x).trace))
    add("decomp_mixed_enumerate", "page_link", lambda x: profiles(decompose.mixed(x, enumerate_=True, schedule="sync")), oracles.fixpoint(SQL["page_link"]) + oracles.PROFILES)
    add("layers", "vec_dim", lambda x: measures.layers(x).groupBy("layer").agg(F.count("*").alias("vertices")).select(F.col("layer").cast("bigint").alias("layer"), "vertices"))
    add("core_components", "vec_dim", lambda x: plain(peel.components(peel.core(x, 2, 2))), oracles.core(SQL["vec_dim"], 2, 2) + oracles.COMPONENTS)
    for g in GRAPHS:
        add("stats", g, lambda x: plain(measures.dataset_stats(x)), f"WITH e AS ({SQL[g]}) SELECT (SELECT count(DISTINCT u) FROM e)::BIGINT AS n_u, (SELECT count(DISTINCT v) FROM e)::BIGINT AS n_v, (SELECT count(*) FROM e)::BIGINT AS m, (SELECT max(n) FROM (SELECT count(*) AS n FROM e GROUP BY u UNION ALL SELECT count(*) FROM e GROUP BY v))::BIGINT AS dmax")
    for g in ("uniform", "powerlaw"):
        add("gen", g, lambda x: plain(x.edges), f"SELECT u::VARCHAR AS u, v::VARCHAR AS v FROM ({SQL[g]})")
        add("decomp_gen", g, lambda x: profiles(decompose.full(x)), oracles.fixpoint(SQL[g]) + oracles.PROFILES)
    add("profiles_closed_form", "user_type", lambda x: profiles(decompose.full(x)), "WITH us AS (SELECT DISTINCT user_id FROM events), ts AS (SELECT DISTINCT event_type FROM events), n AS (SELECT (SELECT count(*) FROM us) AS nu, (SELECT count(*) FROM ts) AS nt) SELECT 'U' AS side, user_id::VARCHAR AS id, unnest(range(1, nt + 1))::BIGINT AS alpha, nu::BIGINT AS beta FROM us, n UNION ALL SELECT 'V', event_type, nt::BIGINT, unnest(range(1, nu + 1))::BIGINT FROM ts, n")


_register()
