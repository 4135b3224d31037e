"""The graphs of the experiments on the given tables, each with the SQL of its edge set."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from bicores.operators.graph import Bipartite, build_bipartite
from bicores.sources import synth
from bicores.sources.tables import table

RATING_CUT, DF_LOW, DF_HIGH, ACTIVE = 45, 5, 50, 0.2


def _customers(spark, d, *more):
    lines = table(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_quantity")
    return lines.join(table(spark, d, "orders", "o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))


def cust_part(spark: SparkSession, d: str) -> Bipartite:
    return build_bipartite(_customers(spark, d), "o_custkey", "l_partkey")


def cust_part_hi(spark: SparkSession, d: str) -> Bipartite:
    return build_bipartite(_customers(spark, d), "o_custkey", "l_partkey", F.col("l_quantity") >= RATING_CUT)


def order_supp(spark: SparkSession, d: str) -> Bipartite:
    return build_bipartite(table(spark, d, "lineitem", "l_orderkey", "l_suppkey"), "l_orderkey", "l_suppkey")


def part_supp(spark: SparkSession, d: str) -> Bipartite:
    return build_bipartite(table(spark, d, "lineitem", "l_partkey", "l_suppkey"), "l_partkey", "l_suppkey")


def order_part(spark: SparkSession, d: str) -> Bipartite:
    return build_bipartite(table(spark, d, "lineitem", "l_orderkey", "l_partkey"), "l_orderkey", "l_partkey")


def user_key(spark: SparkSession, d: str) -> Bipartite:
    return build_bipartite(table(spark, d, "events", "user_id", "props"), "user_id", F.get_json_object("props", "$.k"))


def user_hour(spark: SparkSession, d: str) -> Bipartite:
    return build_bipartite(table(spark, d, "events", "user_id", "ts"), "user_id", F.date_format(F.date_trunc("hour", "ts"), "yyyy-MM-dd HH"))


def user_type(spark: SparkSession, d: str) -> Bipartite:
    return build_bipartite(table(spark, d, "events", "user_id", "event_type"), "user_id", "event_type")


def _words(spark, d, name, key):
    rows = table(spark, d, name, key, "text").select(F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit(r"\p{L}+"), F.lit(0)))).alias("word"), F.col(key).alias("key"))
    return build_bipartite(rows, "word", "key")


def word_doc(spark: SparkSession, d: str) -> Bipartite:
    g = _words(spark, d, "documents", "doc_id")
    kept = g.edges.groupBy("u").agg(F.count("*").alias("n")).where(F.col("n").between(DF_LOW, DF_HIGH)).select("u")
    return Bipartite(g.edges.join(kept, "u", "left_semi"))


def word_conv(spark: SparkSession, d: str) -> Bipartite:
    return _words(spark, d, "conversations", "conv_id")


def page_link(spark: SparkSession, d: str) -> Bipartite:
    rows = table(spark, d, "pages", "page_id", "html").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))
    return build_bipartite(rows, "page_id", "href")


def vec_dim(spark: SparkSession, d: str) -> Bipartite:
    rows = table(spark, d, "embeddings", "vec_id", "embedding").select("vec_id", F.posexplode("embedding").alias("i", "x")).where(F.col("x") > F.lit(ACTIVE))
    return build_bipartite(rows, "vec_id", (F.col("i") + 1).cast("long"))


def uniform(spark: SparkSession, d: str) -> Bipartite:
    return synth.uniform(spark)


def powerlaw(spark: SparkSession, d: str) -> Bipartite:
    return synth.powerlaw(spark)


GRAPHS = {f.__name__: f for f in (cust_part, cust_part_hi, order_supp, part_supp, order_part, user_key, user_hour, user_type, word_doc, word_conv, page_link, vec_dim, uniform, powerlaw)}

_LINES = "lineitem JOIN orders ON l_orderkey = o_orderkey"
_WORDS = "SELECT DISTINCT unnest(regexp_extract_all(lower(text), '\\p{{L}}+')) AS u, {1} AS v FROM {0}"
SQL = {
    "cust_part": f"SELECT DISTINCT o_custkey AS u, l_partkey AS v FROM {_LINES}",
    "cust_part_hi": f"SELECT DISTINCT o_custkey AS u, l_partkey AS v FROM {_LINES} WHERE l_quantity >= {RATING_CUT}",
    "order_supp": "SELECT DISTINCT l_orderkey AS u, l_suppkey AS v FROM lineitem",
    "part_supp": "SELECT DISTINCT l_partkey AS u, l_suppkey AS v FROM lineitem",
    "order_part": "SELECT DISTINCT l_orderkey AS u, l_partkey AS v FROM lineitem",
    "user_key": "SELECT DISTINCT user_id AS u, json_extract_string(props, '$.k') AS v FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL",
    "user_hour": "SELECT DISTINCT user_id AS u, strftime(date_trunc('hour', ts), '%Y-%m-%d %H') AS v FROM events",
    "user_type": "SELECT DISTINCT user_id AS u, event_type AS v FROM events",
    "word_doc": f"SELECT u, v FROM ({_WORDS.format('documents', 'doc_id')}) QUALIFY count(*) OVER (PARTITION BY u) BETWEEN {DF_LOW} AND {DF_HIGH}",
    "word_conv": _WORDS.format("conversations", "conv_id"),
    "page_link": "SELECT DISTINCT page_id AS u, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS v FROM pages",
    "vec_dim": f"SELECT vec_id AS u, i AS v FROM (SELECT vec_id, unnest(embedding) AS x, generate_subscripts(embedding, 1) AS i FROM embeddings) WHERE x > {ACTIVE}",
    "uniform": synth.sql("uniform"),
    "powerlaw": synth.sql("powerlaw"),
}
