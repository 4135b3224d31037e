"""Cores out of finished profiles: filters and semi joins instead of deletion."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from bicores.operators.decompose import Result
from bicores.operators.graph import Bipartite


def members(r: Result, a: int, b: int) -> DataFrame:
    """(side, id) of the vertices of core(a, b)."""
    of = lambda rows, side: rows.where((F.col("alpha") == a) & (F.col("beta") >= b)).select(F.lit(side).alias("side"), F.col("id").cast("string").alias("id"))
    return of(r.u_beta, "U").unionByName(of(r.v_beta, "V"))


def from_profiles(g: Bipartite, r: Result, a: int, b: int) -> DataFrame:
    """(u, v): edges of core(a, b)."""
    at = (F.col("alpha") == a) & (F.col("beta") >= b)
    us, vs = r.u_beta.where(at).select(F.col("id").alias("u")), r.v_beta.where(at).select(F.col("id").alias("v"))
    return g.edges.join(us, "u", "left_semi").join(vs, "v", "left_semi").select("u", "v")


def core_sizes(r: Result) -> DataFrame:
    """(side, alpha, beta, vertices): members of every non-empty core per side, by a running count from high beta to low."""
    rows = r.u_beta.select(F.lit("U").alias("side"), "alpha", "beta").unionByName(r.v_beta.select(F.lit("V").alias("side"), "alpha", "beta"))
    counted = rows.groupBy("side", "alpha", "beta").agg(F.count("*").alias("n"))
    w = Window.partitionBy("side", "alpha").orderBy(F.desc("beta"))
    ends = counted.withColumn("vertices", F.sum("n").over(w)).withColumn("below", F.coalesce(F.lead("beta").over(w), F.lit(0)))
    return ends.select("side", "alpha", F.explode(F.sequence(F.col("below") + 1, F.col("beta"))).alias("beta"), "vertices")


def diagonal(r: Result) -> DataFrame:
    """One row (k): the largest k with a non-empty core(k, k)."""
    return r.u_beta.where("beta >= alpha").agg(F.coalesce(F.max("alpha"), F.lit(0)).alias("k"))


def vertex_diagonal(r: Result) -> DataFrame:
    """(id, k): the largest k with a U vertex in core(k, k)."""
    return r.u_beta.where("beta >= alpha").groupBy("id").agg(F.max("alpha").alias("k"))
