"""Relational, scalar and function queries around the methods, each beside its SQL."""

from __future__ import annotations

import tempfile
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from bicores.functions import native
from bicores.operators import core_query, decompose, peel
from bicores.operators.graph import sample_induced, side_degrees
from bicores.plans import oracles
from bicores.plans.catalogue import plain, profiles
from bicores.plans.graphs import GRAPHS, SQL
from bicores.sources import synth, tables
from bicores.sources.tables import TABLES, table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
G = "cust_part_hi"
E = SQL[G]
FIX = oracles.fixpoint(E)
SAMPLED = f"SELECT u, v FROM ({E}) WHERE ((u + 1) * 2654435761 % 4294967296) * 100 // 4294967296 < 60 AND ((v + 1) * 2654435761 % 4294967296) * 100 // 4294967296 < 60"
C22, C33 = oracles.core(E, 2, 2), oracles.core(E, 3, 3)


def query(sql: str | None = None, name: str | None = None):
    def keep(fn):
        QUERIES[name or fn.__name__] = fn
        if sql:
            ORACLES[name or fn.__name__] = sql
        return fn

    return keep


def graph(spark, d):
    return GRAPHS[G](spark, d)


def result(spark, d):
    return decompose.folded(graph(spark, d))


def big(*names: str):
    return [F.col(n).cast("bigint").alias(n) for n in names]


# scans -------------------------------------------------------------------------------------------------

_SCAN = {
    "region": "r_regionkey, r_name", "nation": "n_nationkey, n_regionkey", "customer": "c_custkey, c_mktsegment", "supplier": "s_suppkey, s_nationkey", "part": "p_partkey, p_brand", "orders": "o_orderkey, o_custkey",
    "lineitem": "l_orderkey, l_partkey", "events": "event_id, user_id", "documents": "doc_id, lang", "pages": "page_id, url", "benchmark": "item_id, text", "labels": "doc_id, quality", "conversations": "conv_id, turn", "embeddings": "vec_id, label",
}
for _t in TABLES:
    QUERIES[f"scan_{_t}"] = lambda spark, d, t=_t: table(spark, d, t, *_SCAN[t].split(", "))
    ORACLES[f"scan_{_t}"] = f"SELECT {_SCAN[_t]} FROM {_t}"


# projections and filters -------------------------------------------------------------------------------


@query("SELECT l_orderkey::VARCHAR AS u, l_partkey::BIGINT AS v FROM lineitem")
def edge_project(spark, d):
    return table(spark, d, "lineitem", "l_orderkey", "l_partkey").select(F.col("l_orderkey").cast("string").alias("u"), F.col("l_partkey").cast("bigint").alias("v"))


@query("SELECT l_orderkey, l_partkey FROM lineitem WHERE l_quantity >= 45")
def edge_filter_qty(spark, d):
    return table(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_quantity").where("l_quantity >= 45").select("l_orderkey", "l_partkey")


@query("SELECT l_orderkey, l_partkey FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1996-01-01'")
def edge_filter_date(spark, d):
    s = F.col("l_shipdate")
    return table(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_shipdate").where((s >= F.expr("TIMESTAMP_NTZ '1995-01-01'")) & (s < F.expr("TIMESTAMP_NTZ '1996-01-01'"))).select("l_orderkey", "l_partkey")


@query("SELECT c_custkey FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY')")
def edge_in_list(spark, d):
    return table(spark, d, "customer", "c_custkey", "c_mktsegment").where(F.col("c_mktsegment").isin("BUILDING", "MACHINERY")).select("c_custkey")


@query("SELECT p_partkey FROM part WHERE p_type LIKE '%E%'")
def edge_like(spark, d):
    return table(spark, d, "part", "p_partkey", "p_type").where(F.col("p_type").like("%E%")).select("p_partkey")


@query("SELECT o_orderkey FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey AND l_quantity >= 45 WHERE l_partkey IS NOT DISTINCT FROM NULL")
def edge_null_safe(spark, d):
    lines = table(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_quantity").where("l_quantity >= 45")
    return table(spark, d, "orders", "o_orderkey").join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left").where(F.col("l_partkey").eqNullSafe(F.lit(None))).select("o_orderkey")


@query("SELECT l_orderkey, l_partkey, CASE WHEN l_quantity >= 45 THEN 3 WHEN l_quantity >= 20 THEN 2 ELSE 1 END::BIGINT AS rating FROM lineitem")
def edge_case_rating(spark, d):
    rating = F.when(F.col("l_quantity") >= 45, 3).when(F.col("l_quantity") >= 20, 2).otherwise(1)
    return table(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_quantity").select("l_orderkey", "l_partkey", rating.cast("bigint").alias("rating"))


# joins -------------------------------------------------------------------------------------------------

_LO = "SELECT o_custkey, count(*)::BIGINT AS lines FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_custkey"


def _lines_orders(spark, d, hint=None):
    orders = table(spark, d, "orders", "o_orderkey", "o_custkey")
    orders = orders.hint(hint) if hint else orders
    return table(spark, d, "lineitem", "l_orderkey").join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_custkey").agg(F.count("*").alias("lines"))


@query(_LO)
def join_order_line(spark, d):
    return _lines_orders(spark, d, "merge")


@query(_LO)
def join_shuffle_hash(spark, d):
    return _lines_orders(spark, d, "shuffle_hash")


@query("SELECT p_brand, count(DISTINCT l_orderkey)::BIGINT AS orders FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand")
def join_part_broadcast(spark, d):
    part = table(spark, d, "part", "p_partkey", "p_brand")
    few = part.limit(1_000_001).count() <= 1_000_000
    return table(spark, d, "lineitem", "l_partkey", "l_orderkey").join(F.broadcast(part) if few else part, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count_distinct("l_orderkey").alias("orders"))


@query(FIX + ", k AS (SELECT id, max(alpha) AS k FROM ub WHERE beta >= alpha GROUP BY id) SELECT r_name, n_name, c_mktsegment, count(*)::BIGINT AS customers, max(k)::BIGINT AS k FROM k JOIN customer ON id = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")
def join_profiles_attr(spark, d):
    k = core_query.vertex_diagonal(result(spark, d))
    c, n, r = table(spark, d, "customer", "c_custkey", "c_nationkey", "c_mktsegment"), table(spark, d, "nation", "n_nationkey", "n_name", "n_regionkey"), table(spark, d, "region", "r_regionkey", "r_name")
    placed = k.join(c, F.col("id") == F.col("c_custkey")).join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
    return placed.groupBy("r_name", "n_name", "c_mktsegment").agg(F.count("*").alias("customers"), F.max("k").cast("bigint").alias("k"))


@query(f"SELECT c_custkey, d::BIGINT AS d FROM customer LEFT JOIN (SELECT u, count(*) AS d FROM ({E}) GROUP BY u) ON c_custkey = u")
def join_left_isolated(spark, d):
    return table(spark, d, "customer", "c_custkey").join(side_degrees(graph(spark, d), "u"), F.col("c_custkey") == F.col("id"), "left").select("c_custkey", F.col("d").cast("bigint").alias("d"))


@query(f"SELECT CASE WHEN y IS NULL THEN 'missing' WHEN x IS NULL THEN 'new' WHEN x = y THEN 'same' ELSE 'other' END AS status, count(*)::BIGINT AS slots, sum(x)::BIGINT AS x, sum(y)::BIGINT AS y FROM ({FIX} SELECT id, alpha, beta AS x FROM ub) FULL JOIN ({oracles.fixpoint(SAMPLED)} SELECT id, alpha, beta AS y FROM ub) USING (id, alpha) GROUP BY 1")
def join_full_compare(spark, d):
    """Slots of the graph's profiles beside those of its 60 percent sample."""
    sample = decompose.full(sample_induced(graph(spark, d), 60))
    both = result(spark, d).u_beta.withColumnRenamed("beta", "x").join(sample.u_beta.withColumnRenamed("beta", "y"), ["id", "alpha"], "full")
    status = F.when(F.col("y").isNull(), "missing").when(F.col("x").isNull(), "new").when(F.col("x") == F.col("y"), "same").otherwise("other")
    return both.groupBy(status.alias("status")).agg(F.count("*").alias("slots"), F.sum("x").cast("bigint").alias("x"), F.sum("y").cast("bigint").alias("y"))


@query(C22 + "SELECT DISTINCT u::VARCHAR AS u FROM core")
def core_semi(spark, d):
    return plain(graph(spark, d).edges.select("u").distinct().join(peel.core(graph(spark, d), 2, 2).select("u"), "u", "left_semi"))


@query(C22 + "SELECT DISTINCT u::VARCHAR AS u FROM e WHERE u NOT IN (SELECT u FROM core)")
def core_anti(spark, d):
    return plain(graph(spark, d).edges.select("u").distinct().join(peel.core(graph(spark, d), 2, 2).select("u"), "u", "left_anti"))


@query(f"SELECT u::VARCHAR AS u, v::VARCHAR AS v FROM ({E}) WHERE u IN (SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING') AND v IN (SELECT p_partkey FROM part WHERE p_size > 25)")
def induced_semi(spark, d):
    from bicores.operators.graph import induced

    us = table(spark, d, "customer", "c_custkey", "c_mktsegment").where("c_mktsegment = 'BUILDING'").select(F.col("c_custkey").alias("id"))
    vs = table(spark, d, "part", "p_partkey", "p_size").where("p_size > 25").select(F.col("p_partkey").alias("id"))
    return plain(induced(graph(spark, d), us, vs).edges)


@query("SELECT a.r_regionkey::BIGINT AS a, b.n_nationkey::BIGINT AS b FROM region a JOIN nation b ON a.r_regionkey >= b.n_regionkey AND a.r_regionkey * 5 >= b.n_nationkey AND (a.r_regionkey > b.n_regionkey OR a.r_regionkey * 5 > b.n_nationkey)")
def pair_cover_theta(spark, d):
    a, b = table(spark, d, "region", "r_regionkey"), table(spark, d, "nation", "n_nationkey", "n_regionkey")
    return a.join(F.broadcast(b), native.dominates("r_regionkey", F.col("r_regionkey") * 5, "n_regionkey", "n_nationkey")).select(F.col("r_regionkey").cast("bigint").alias("a"), F.col("n_nationkey").cast("bigint").alias("b"))


@query(f"SELECT u::VARCHAR AS u, a::BIGINT AS a FROM (SELECT u, count(*) AS d FROM ({E}) GROUP BY u) JOIN range(1, 6) t(a) ON a BETWEEN 1 AND d")
def slot_range_join(spark, d):
    d_ = side_degrees(graph(spark, d), "u")
    return plain(d_.join(F.broadcast(spark.range(1, 6).toDF("a")), F.col("a").between(F.lit(1), F.col("d"))).select(F.col("id").alias("u"), "a"))


@query("SELECT p_size::BIGINT AS p_size, p_retailprice FROM (SELECT DISTINCT p_size, p_retailprice FROM part) x WHERE NOT EXISTS (SELECT 1 FROM part y WHERE y.p_size >= x.p_size AND y.p_retailprice >= x.p_retailprice AND (y.p_size > x.p_size OR y.p_retailprice > x.p_retailprice))")
def skyline_anti(spark, d):
    """Pairs that no pair dominates: only the best price of each size can be one, so at most as many rows meet as there are sizes."""
    best = table(spark, d, "part", "p_size", "p_retailprice").groupBy("p_size").agg(F.max("p_retailprice").alias("p_retailprice"))
    other = best.select(F.col("p_size").alias("s"), F.col("p_retailprice").alias("p"))
    return best.join(F.broadcast(other), native.dominates("s", "p", "p_size", "p_retailprice"), "left_anti").select(*big("p_size"), "p_retailprice")


@query("SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events")
def events_asof_prev(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return table(spark, d, "events", "event_id", "user_id", "ts").select("event_id", F.last("event_id").over(w).alias("before"))


@query("WITH k AS (SELECT event_id, user_id, ts, json_extract_string(props, '$.k') AS k FROM events) SELECT a.k, count(*)::BIGINT AS pairs FROM k a JOIN k b ON a.k = b.k AND a.user_id < b.user_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 600000000 GROUP BY a.k")
def events_interval_pairs(spark, d):
    """Interval join by buckets of the interval's length: a row meets its own bucket and both neighbours, never all rows of its key."""
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    e = table(spark, d, "events", "user_id", "ts", "props").select("user_id", us.alias("t"), F.get_json_object("props", "$.k").alias("k")).withColumn("b", F.floor(F.col("t") / 600_000_000))
    near = e.select(F.col("user_id").alias("other"), F.col("t").alias("t2"), "k", F.explode(F.array(F.col("b") - 1, F.col("b"), F.col("b") + 1)).alias("b"))
    return e.join(near, ["k", "b"]).where((F.col("user_id") < F.col("other")) & (F.abs(F.col("t") - F.col("t2")) <= 600_000_000)).groupBy("k").agg(F.count("*").alias("pairs"))


@query(f"WITH e AS ({E}) SELECT a.u::VARCHAR AS u, count(*)::BIGINT AS pairs FROM e a JOIN e b ON a.v = b.v AND a.u <> b.u GROUP BY a.u")
def co_neighbors(spark, d):
    """Paths of length two from each U vertex: degrees of its neighbours, minus itself, without making the pairs."""
    g = graph(spark, d)
    dv = side_degrees(g, "v").withColumnRenamed("id", "v")
    return plain(g.edges.join(dv, "v").groupBy("u").agg(F.sum(F.col("d") - 1).alias("pairs")).where("pairs > 0"))


@query(f"WITH e AS ({E}) SELECT a.u::VARCHAR AS u, count(DISTINCT b.u)::BIGINT AS reached FROM e a JOIN e b ON a.v = b.v WHERE a.u < 50 GROUP BY a.u")
def two_hop(spark, d):
    e = graph(spark, d).edges
    return plain(e.where("u < 50").join(e.withColumnRenamed("u", "w"), "v").groupBy("u").agg(F.count_distinct("w").alias("reached")))


@query("SELECT r_name, s AS segment FROM region CROSS JOIN (SELECT DISTINCT c_mktsegment AS s FROM customer)")
def tiny_cross(spark, d):
    return table(spark, d, "region", "r_name").crossJoin(F.broadcast(table(spark, d, "customer", "c_mktsegment").distinct().withColumnRenamed("c_mktsegment", "segment")))


# aggregations ------------------------------------------------------------------------------------------


@query(f"SELECT d::BIGINT AS d, count(*)::BIGINT AS n FROM (SELECT count(*) AS d FROM ({E}) GROUP BY u) GROUP BY d")
def deg_hist(spark, d):
    return plain(side_degrees(graph(spark, d), "u").groupBy("d").agg(F.count("*").alias("n")))


@query(f"SELECT sum(d * d)::BIGINT AS s FROM (SELECT count(*) AS d FROM ({E}) GROUP BY u)")
def sum_deg_sq(spark, d):
    return side_degrees(graph(spark, d), "u").agg(F.sum(F.col("d").cast("bigint") * F.col("d")).alias("s"))


@query("SELECT count(DISTINCT (l_orderkey, l_partkey))::BIGINT AS n FROM lineitem")
def distinct_pairs(spark, d):
    return table(spark, d, "lineitem", "l_orderkey", "l_partkey").agg(F.count_distinct("l_orderkey", "l_partkey").alias("n"))


@query()
def approx_distinct_pairs(spark, d):
    return table(spark, d, "lineitem", "l_orderkey", "l_partkey").agg(F.approx_count_distinct(F.xxhash64("l_orderkey", "l_partkey"), 0.02).alias("n"))


@query(f"SELECT quantile_cont(d, 0.5)::DOUBLE AS p50, quantile_cont(d, 0.9)::DOUBLE AS p90 FROM (SELECT count(*) AS d FROM ({E}) GROUP BY u)")
def percentile_degree(spark, d):
    return side_degrees(graph(spark, d), "u").agg(F.percentile("d", 0.5).alias("p50"), F.percentile("d", 0.9).alias("p90"))


@query(f"SELECT first(u ORDER BY d DESC, u)::BIGINT AS u, max(d)::BIGINT AS d FROM (SELECT u, count(*) AS d FROM ({E}) GROUP BY u)")
def argmax_degree(spark, d):
    return side_degrees(graph(spark, d), "u").agg(F.max_by("id", F.struct(F.col("d"), -F.col("id"))).alias("u"), F.max("d").cast("bigint").alias("d"))


@query(f"SELECT u::VARCHAR AS u, string_agg(v::VARCHAR, ',' ORDER BY v) AS near FROM ({E}) GROUP BY u")
def neighbors_list(spark, d):
    return plain(graph(spark, d).edges.groupBy("u").agg(F.array_join(F.array_sort(F.collect_set("v")), ",").alias("near")))


@query(FIX + "SELECT alpha::BIGINT AS alpha, string_agg(beta || ':' || n, ' ' ORDER BY beta) AS hist FROM (SELECT alpha, beta, count(*) AS n FROM ub GROUP BY ALL) GROUP BY alpha")
def hist_profile(spark, d):
    h = result(spark, d).u_beta.groupBy("alpha", "beta").agg(F.count("*").alias("n")).groupBy("alpha").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("beta", "n")))).alias("m"))
    return plain(h.select("alpha", F.array_join(F.transform(F.map_entries("m"), lambda e: F.concat_ws(":", e["key"].cast("string"), e["value"].cast("string"))), " ").alias("hist")))


@query(FIX + ", s AS (SELECT min(beta) >= 1 AS positive, bool_and(beta >= 1) AS all_positive FROM ub) SELECT positive, all_positive FROM s")
def bool_and_invariant(spark, d):
    return result(spark, d).u_beta.agg((F.min("beta") >= 1).alias("positive"), F.bool_and(F.col("beta") >= 1).alias("all_positive"))


_LEVELS = FIX + ", k AS (SELECT id, max(alpha) AS k FROM ub WHERE beta >= alpha GROUP BY id), p AS (SELECT c_mktsegment AS segment, r_name AS region, least(k, 4)::BIGINT AS level FROM k JOIN customer ON id = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey) SELECT segment, region, level, count(*)::BIGINT AS n FROM p GROUP BY "


def _levels(spark, d):
    k = core_query.vertex_diagonal(result(spark, d))
    c, n, r = table(spark, d, "customer", "c_custkey", "c_nationkey", "c_mktsegment"), table(spark, d, "nation", "n_nationkey", "n_regionkey"), table(spark, d, "region", "r_regionkey", "r_name")
    return k.join(c, F.col("id") == F.col("c_custkey")).join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("c_mktsegment").alias("segment"), F.col("r_name").alias("region"), F.least("k", F.lit(4)).cast("bigint").alias("level"))


@query(_LEVELS + "ROLLUP (segment, region, level)")
def core_size_rollup(spark, d):
    return _levels(spark, d).rollup("segment", "region", "level").agg(F.count("*").alias("n"))


@query(_LEVELS + "CUBE (segment, region, level)")
def core_size_cube(spark, d):
    return _levels(spark, d).cube("segment", "region", "level").agg(F.count("*").alias("n"))


@query(_LEVELS + "GROUPING SETS ((segment, level), (region), ())")
def core_size_gsets(spark, d):
    p = _levels(spark, d)
    return p.groupingSets([["segment", "level"], ["region"], []], "segment", "region", "level").agg(F.count("*").alias("n"))


@query(FIX + "SELECT id::VARCHAR AS id, max(beta) FILTER (WHERE alpha = 1)::BIGINT AS a1, max(beta) FILTER (WHERE alpha = 2)::BIGINT AS a2, max(beta) FILTER (WHERE alpha = 3)::BIGINT AS a3 FROM ub WHERE alpha <= 3 GROUP BY id")
def profile_pivot(spark, d):
    p = result(spark, d).u_beta.where("alpha <= 3").groupBy("id").pivot("alpha", [1, 2, 3]).max("beta")
    return plain(p.select("id", *[F.col(str(i)).alias(f"a{i}") for i in (1, 2, 3)]))


@query(FIX + "SELECT id::VARCHAR AS id, 'a' || alpha AS slot, beta::BIGINT AS beta FROM ub WHERE alpha <= 3")
def profile_unpivot(spark, d):
    return plain(profile_pivot(spark, d).unpivot("id", ["a1", "a2", "a3"], "slot", "beta").where("beta is not null"))


# windows -----------------------------------------------------------------------------------------------

_RANKED = f"WITH e AS ({E}), dv AS (SELECT v, count(*) AS d FROM e GROUP BY v), x AS (SELECT u, d, row_number() OVER (PARTITION BY u ORDER BY d DESC, v) AS rn FROM e JOIN dv USING (v)) "


def _near_degrees(spark, d):
    g = graph(spark, d)
    return g.edges.join(side_degrees(g, "v").withColumnRenamed("id", "v"), "v")


@query(_RANKED + "SELECT u::VARCHAR AS u, d::BIGINT AS third FROM x WHERE rn = 3")
def kth_largest_window(spark, d):
    w = Window.partitionBy("u").orderBy(F.desc("d"), "v")
    return plain(_near_degrees(spark, d).withColumn("rn", F.row_number().over(w)).where("rn = 3").select("u", F.col("d").alias("third")))


@query(_RANKED + "SELECT u::VARCHAR AS u, max(least(d, rn))::BIGINT AS h FROM x GROUP BY u")
def hindex_window(spark, d):
    w = Window.partitionBy("u").orderBy(F.desc("d"), "v")
    return plain(_near_degrees(spark, d).withColumn("rn", F.row_number().over(w)).groupBy("u").agg(F.max(F.least("d", "rn")).alias("h")))


@query(_RANKED + "SELECT u::VARCHAR AS u, max(least(d, rn))::BIGINT AS h FROM x GROUP BY u")
def fn_hindex(spark, d):
    return plain(_near_degrees(spark, d).groupBy("u").agg(F.collect_list("d").alias("ds")).select("u", native.h_index("ds").alias("h")))


@query(_RANKED + "SELECT u::VARCHAR AS u, d::BIGINT AS third FROM x WHERE rn = 3")
def fn_kth(spark, d):
    return plain(_near_degrees(spark, d).groupBy("u").agg(F.collect_list("d").alias("ds")).select("u", native.kth_largest("ds", 3).alias("third")).where("third is not null"))


@query(f"WITH e AS ({E}), h AS (SELECT d, count(*) AS n FROM (SELECT count(*) AS d FROM e GROUP BY u) GROUP BY d) SELECT d::BIGINT AS d, sum(n) OVER (ORDER BY d DESC)::BIGINT AS cum FROM h")
def cum_hist_desc(spark, d):
    h = side_degrees(graph(spark, d), "u").groupBy("d").agg(F.count("*").alias("n"))
    return plain(h.select("d", F.sum("n").over(Window.orderBy(F.desc("d")).rowsBetween(Window.unboundedPreceding, 0)).alias("cum")))


@query(FIX + "SELECT id::VARCHAR AS id, alpha::BIGINT AS alpha, dense_rank() OVER (PARTITION BY alpha ORDER BY beta DESC)::BIGINT AS rank FROM ub")
def rank_dense_slots(spark, d):
    return plain(result(spark, d).u_beta.select("id", "alpha", F.dense_rank().over(Window.partitionBy("alpha").orderBy(F.desc("beta"))).alias("rank")))


@query("SELECT p_partkey, ntile(4) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey)::BIGINT AS quarter FROM part")
def ntile_degree(spark, d):
    w = Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey")
    return table(spark, d, "part", "p_partkey", "p_brand", "p_retailprice").select("p_partkey", F.ntile(4).over(w).cast("bigint").alias("quarter"))


@query(FIX + "SELECT id::VARCHAR AS id, alpha::BIGINT AS alpha, (lag(beta) OVER (PARTITION BY id ORDER BY alpha) - beta)::BIGINT AS lost FROM ub")
def lag_bound_drop(spark, d):
    return plain(result(spark, d).u_beta.select("id", "alpha", (F.lag("beta").over(Window.partitionBy("id").orderBy("alpha")) - F.col("beta")).alias("lost")))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW)::BIGINT AS last_hour FROM events")
def range_frame_events(spark, d):
    w = Window.partitionBy("user_id").orderBy("t").rangeBetween(-3_600_000_000, 0)
    return table(spark, d, "events", "event_id", "user_id", "ts").withColumn("t", F.unix_micros(F.col("ts").cast("timestamp"))).select("event_id", F.count("*").over(w).alias("last_hour"))


@query(FIX + "SELECT id::VARCHAR AS id, max_by(beta, -alpha)::BIGINT AS first, max_by(beta, alpha)::BIGINT AS last FROM ub GROUP BY id")
def first_last_slot(spark, d):
    w = Window.partitionBy("id").orderBy("alpha").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return plain(result(spark, d).u_beta.select("id", F.first("beta").over(w).alias("first"), F.last("beta").over(w).alias("last")).distinct())


# order, limits, sets, subqueries -----------------------------------------------------------------------


@query(FIX + "SELECT id::BIGINT AS id, max(alpha)::BIGINT AS k FROM ub WHERE beta >= alpha GROUP BY id ORDER BY k DESC, id LIMIT 20")
def top_cohesive_users(spark, d):
    return core_query.vertex_diagonal(result(spark, d)).select(*big("id", "k")).orderBy(F.desc("k"), "id").limit(20)


@query("SELECT p_brand, p_partkey, p_retailprice FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) <= 3")
def topk_per_part(spark, d):
    w = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    return table(spark, d, "part", "p_brand", "p_partkey", "p_retailprice").withColumn("k", F.row_number().over(w)).where("k <= 3").drop("k")


@query(FIX + "SELECT id::VARCHAR AS id, alpha::BIGINT AS alpha, beta::BIGINT AS beta FROM ub ORDER BY id, alpha")
def sort_profile(spark, d):
    return plain(result(spark, d).u_beta).orderBy("id", "alpha")


@query("SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 50 OFFSET 100")
def offset_page(spark, d):
    return table(spark, d, "orders", "o_orderkey").orderBy("o_orderkey").offset(100).limit(50)


@query(f"SELECT 'U' AS side, u::VARCHAR AS id FROM ({E}) GROUP BY u UNION ALL SELECT 'V', v::VARCHAR FROM ({E}) GROUP BY v")
def union_sides(spark, d):
    e = graph(spark, d).edges
    return plain(e.select(F.lit("U").alias("side"), F.col("u").alias("id")).distinct().unionByName(e.select(F.lit("V").alias("side"), F.col("v").alias("id")).distinct()))


_TWO = C22 + ", three AS (SELECT u, v FROM ({}))".format(oracles.core(E, 3, 3, "it3") + "SELECT u, v FROM core")


@query(_TWO + "SELECT u::VARCHAR AS u, v::VARCHAR AS v FROM core INTERSECT SELECT u::VARCHAR, v::VARCHAR FROM three")
def core_intersect(spark, d):
    g = graph(spark, d)
    return plain(peel.core(g, 2, 2).intersect(peel.core(g, 3, 3)))


@query(_TWO + "SELECT u::VARCHAR AS u, v::VARCHAR AS v FROM core EXCEPT SELECT u::VARCHAR, v::VARCHAR FROM three")
def core_except(spark, d):
    g = graph(spark, d)
    return plain(peel.core(g, 2, 2).subtract(peel.core(g, 3, 3)))


@query("SELECT 'd' AS kind, doc_id AS id FROM documents UNION ALL SELECT 'b', item_id FROM benchmark")
def union_all_docs_benchmark(spark, d):
    return table(spark, d, "documents", "doc_id").select(F.lit("d").alias("kind"), F.col("doc_id").alias("id")).unionAll(table(spark, d, "benchmark", "item_id").select(F.lit("b").alias("kind"), F.col("item_id").alias("id")))


@query("SELECT l_suppkey FROM lineitem EXCEPT ALL SELECT s_suppkey FROM supplier")
def except_all_check(spark, d):
    return table(spark, d, "lineitem", "l_suppkey").exceptAll(table(spark, d, "supplier", "s_suppkey"))


@query(f"WITH x AS (SELECT u, count(*) AS d FROM ({E}) GROUP BY u) SELECT u::VARCHAR AS u, d::BIGINT AS d FROM x WHERE d > (SELECT avg(d) FROM x)")
def scalar_avg_degree(spark, d):
    x = side_degrees(graph(spark, d), "u")
    mean = F.broadcast(x.agg(F.avg("d").alias("mean")))
    return plain(x.join(mean, F.col("d") > F.col("mean")).select(F.col("id").alias("u"), "d"))


@query(C22 + "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM core WHERE u = c_custkey)")
def exists_core(spark, d):
    peel.core(graph(spark, d), 2, 2).createOrReplaceTempView("bc_core")
    table(spark, d, "customer", "c_custkey").createOrReplaceTempView("bc_customer")
    return spark.sql("SELECT c_custkey FROM bc_customer WHERE EXISTS (SELECT 1 FROM bc_core WHERE u = c_custkey)")


@query(C22 + "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT u FROM core)")
def in_core(spark, d):
    peel.core(graph(spark, d), 2, 2).createOrReplaceTempView("bc_core_in")
    table(spark, d, "customer", "c_custkey").createOrReplaceTempView("bc_customer_in")
    return spark.sql("SELECT c_custkey FROM bc_customer_in WHERE c_custkey IN (SELECT u FROM bc_core_in)")


@query(f"SELECT u::VARCHAR AS u, unnest(range(1, d + 1))::BIGINT AS slot FROM (SELECT u, count(*) AS d FROM ({E}) GROUP BY u)")
def slot_lateral(spark, d):
    side_degrees(graph(spark, d), "u").createOrReplaceTempView("bc_degrees")
    return plain(spark.sql("SELECT id AS u, slot FROM bc_degrees, LATERAL explode(sequence(1, d)) AS t(slot)"))


# scalar functions --------------------------------------------------------------------------------------


@query("SELECT doc_id, len(regexp_extract_all(lower(text), '\\p{L}+'))::BIGINT AS tokens, substr(lower(text), 1, 5) AS head FROM documents")
def fn_tokens(spark, d):
    return table(spark, d, "documents", "doc_id", "text").select("doc_id", F.size(F.regexp_extract_all(F.lower("text"), F.lit(r"\p{L}+"), F.lit(0))).cast("bigint").alias("tokens"), F.substring(F.lower("text"), 1, 5).alias("head"))


@query("SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '://([^/:?#]+)', 1) AS host, length(url)::BIGINT AS n FROM pages")
def fn_url_parts(spark, d):
    return table(spark, d, "pages", "page_id", "url").select("page_id", F.parse_url("url", F.lit("PROTOCOL")).alias("scheme"), F.parse_url("url", F.lit("HOST")).alias("host"), F.length("url").cast("bigint").alias("n"))


@query("SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H') AS hour, year(ts)::BIGINT AS y, quarter(ts)::BIGINT AS q, count(*)::BIGINT AS n FROM events GROUP BY ALL")
def fn_event_hours(spark, d):
    return table(spark, d, "events", "ts").groupBy(F.date_format(F.date_trunc("hour", "ts"), "yyyy-MM-dd HH").alias("hour"), F.year("ts").cast("bigint").alias("y"), F.quarter("ts").cast("bigint").alias("q")).agg(F.count("*").alias("n"))


@query("SELECT o_orderkey, (o_orderkey % 8)::BIGINT AS modulo, (o_orderkey // 1000)::BIGINT AS segment FROM orders")
def fn_partition_ids(spark, d):
    return table(spark, d, "orders", "o_orderkey").select("o_orderkey", F.pmod("o_orderkey", F.lit(8)).alias("modulo"), F.expr("o_orderkey div 1000").alias("segment"))


@query(f"SELECT u::VARCHAR AS u, round(sqrt(d) + log2(d) + pow(d, 1.5), 6)::DOUBLE AS cost FROM (SELECT u, count(*) AS d FROM ({E}) GROUP BY u)")
def fn_predicted_cost(spark, d):
    x = F.col("d").cast("double")
    return plain(side_degrees(graph(spark, d), "u").select(F.col("id").alias("u"), F.round(F.sqrt(x) + F.log2(x) + F.pow(x, F.lit(1.5)), 6).alias("cost")))


@query(FIX + "SELECT id::VARCHAR AS id, alpha::BIGINT AS alpha, beta::BIGINT AS beta FROM ub")
def fn_profile_corners(spark, d):
    """Corners expanded again: the profile itself."""
    a = result(spark, d).arrays().where("side = 'U'")
    back = a.select("id", F.posexplode(native.expand(native.corners("profile"))).alias("i", "beta"))
    return plain(back.select("id", (F.col("i") + 1).alias("alpha"), "beta"))


@query(FIX + "SELECT count(DISTINCT id)::BIGINT AS n FROM ub")
def fn_profile_monotone(spark, d):
    return result(spark, d).arrays().where("side = 'U'").agg(F.count_if(native.monotone("profile")).alias("n"))


@query(f"SELECT u::VARCHAR AS u, count(DISTINCT v % 10)::BIGINT AS kinds FROM ({E}) GROUP BY u")
def fn_hist_map(spark, d):
    e = graph(spark, d).edges.groupBy("u", (F.col("v") % 10).alias("k")).agg(F.count("*").alias("n")).groupBy("u").agg(F.map_from_arrays(F.collect_list("k"), F.collect_list("n")).alias("m"))
    return plain(e.select("u", F.size(F.map_filter("m", lambda k, n: n > 0)).alias("kinds")))


@query("SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k FROM events")
def fn_event_key(spark, d):
    return table(spark, d, "events", "event_id", "props").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@query(FIX + "SELECT id::VARCHAR AS id, '{\"alpha\":' || alpha || ',\"beta\":' || beta || '}' AS js FROM ub")
def fn_profile_json(spark, d):
    return plain(result(spark, d).u_beta.select("id", F.to_json(F.struct("alpha", "beta")).alias("js")))


@query(FIX + "SELECT id::VARCHAR AS id, max(alpha)::BIGINT AS alpha, max_by(beta, alpha)::BIGINT AS beta FROM ub GROUP BY id")
def fn_pairs(spark, d):
    p = result(spark, d).u_beta.groupBy("id").agg(F.max(F.struct("alpha", "beta")).alias("p"))
    return plain(p.select("id", "p.alpha", "p.beta"))


# functions for users -----------------------------------------------------------------------------------


@query(_RANKED + "SELECT u::VARCHAR AS u, max(least(d, rn))::BIGINT AS h FROM x GROUP BY u")
def udf_h_index(spark, d):
    from bicores.functions.udfs import h_index_udf

    return plain(_near_degrees(spark, d).groupBy("u").agg(F.collect_list("d").alias("ds")).select("u", h_index_udf()("ds").alias("h")))


@query(_RANKED + "SELECT u::VARCHAR AS u, max(least(d, rn))::BIGINT AS h FROM x GROUP BY u")
def udaf_h_index(spark, d):
    from bicores.functions.udfs import h_index_agg

    return plain(_near_degrees(spark, d).groupBy("u").agg(h_index_agg()("d").alias("h")))


@query(FIX + "SELECT id::VARCHAR AS id, alpha::BIGINT AS alpha, beta::BIGINT AS beta FROM ub")
def udtf_profile_pairs(spark, d):
    from bicores.functions.udfs import register_udtf

    register_udtf(spark)
    result(spark, d).arrays().where("side = 'U'").createOrReplaceTempView("bc_profiles")
    return plain(spark.sql("SELECT id, p.alpha, p.beta FROM bc_profiles, LATERAL bc_profile_pairs(profile) p"))


@query(_RANKED + "SELECT u::VARCHAR AS u, max(least(d, rn))::BIGINT AS h FROM x GROUP BY u")
def sqlfn_h_index(spark, d):
    native.register_sql(spark)
    _near_degrees(spark, d).groupBy("u").agg(F.collect_list("d").alias("ds")).createOrReplaceTempView("bc_near")
    return plain(spark.sql("SELECT u, bc_h_index(ds) AS h FROM bc_near"))


@query(_RANKED + "SELECT u::VARCHAR AS u, d::BIGINT AS third FROM x WHERE rn = 3")
def sqlfn_kth(spark, d):
    native.register_sql(spark)
    _near_degrees(spark, d).groupBy("u").agg(F.collect_list("d").alias("ds")).createOrReplaceTempView("bc_near_k")
    return plain(spark.sql("SELECT u, bc_kth_largest(ds, 3) AS third FROM bc_near_k WHERE bc_kth_largest(ds, 3) IS NOT NULL"))


@query(FIX + "SELECT id::VARCHAR AS id FROM ub WHERE alpha = 2 AND beta >= 2")
def sql_profiles(spark, d):
    tables.profile_view(profiles(result(spark, d)), "bc_all_profiles")
    return tables.core_members(spark, 2, 2, "bc_all_profiles")


# sources and sinks: round trips through a folder of the run ---------------------------------------------

_EDGES = f"SELECT u::VARCHAR AS u, v::VARCHAR AS v FROM ({E})"


def folder(spark, name: str) -> str:
    """A new folder in the run's shared place."""
    from bicores.state import checkpoint_folder

    checkpoint_folder(spark)
    return f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/{name}-{next(tempfile._get_candidate_names())}"


def _round_trip(spark, d, format):
    path = folder(spark, format)
    writer = graph(spark, d).edges.write
    writer.option("sep", " ").csv(path) if format == "csv" else writer.format(format).save(path)
    return plain(tables.edge_file(spark, path, format))


for _f in ("csv", "json", "orc"):
    QUERIES[f"src_{_f}"] = lambda spark, d, f=_f: _round_trip(spark, d, f)
    ORACLES[f"src_{_f}"] = _EDGES


@query(f"SELECT u::VARCHAR AS u, v::VARCHAR AS v FROM ({synth.sql('uniform')})")
def src_generator(spark, d):
    synth.register_source(spark)
    return plain(spark.read.format("bipartite_gen").option("kind", "uniform").load().distinct())


@query(FIX + oracles.PROFILES)
def sink_profiles_roundtrip(spark, d):
    path = folder(spark, "profiles")
    tables.write_profiles(profiles(result(spark, d)), path)
    return spark.read.parquet(path).select(F.col("side").cast("string").alias("side"), F.col("id").cast("string").alias("id"), "alpha", "beta")


@query(oracles.fixpoint(SQL["page_link"], "sync") + "SELECT r::BIGINT AS round, (count(DISTINCT (a, u)) + count(DISTINCT (a, v)))::BIGINT AS slots FROM it GROUP BY r")
def sink_trace(spark, d):
    path = folder(spark, "trace")
    tables.append_trace(decompose.folded(GRAPHS["page_link"](spark, d), "hist", "sync", keep_trace=True).trace, path)
    return spark.read.parquet(path).groupBy(F.col("round").cast("bigint").alias("round")).agg(F.count("*").alias("slots"))


@query(oracles.core(SQL["cust_part_hi"], 3, 3) + "SELECT c_mktsegment AS segment, count(DISTINCT u)::BIGINT AS members FROM core JOIN customer ON u = c_custkey GROUP BY 1")
def app_core_segments(spark, d):
    core = peel.core(graph(spark, d), 3, 3).select("u").distinct()
    return core.join(table(spark, d, "customer", "c_custkey", "c_mktsegment"), F.col("u") == F.col("c_custkey")).groupBy(F.col("c_mktsegment").alias("segment")).agg(F.count("*").alias("members"))
