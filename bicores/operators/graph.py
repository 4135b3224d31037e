"""Bipartite graphs as edge tables, and what follows from an edge table without iteration."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Bipartite:
    """edges: distinct, non-null (u, v). The sides are disjoint although ids may be equal. kept: the edge table is stored already."""

    edges: DataFrame
    kept: bool = False

    @property
    def spark(self) -> SparkSession:
        return self.edges.sparkSession


def build_bipartite(df: DataFrame, u: str | Column, v: str | Column, where: Column | str | None = None) -> Bipartite:
    """Edge set from two columns of a table: nulls go, repeated edges count once."""
    kept = df if where is None else df.where(where)
    column = lambda c: F.col(c) if isinstance(c, str) else c
    return Bipartite(kept.select(column(u).alias("u"), column(v).alias("v")).where("u is not null and v is not null").dropDuplicates(["u", "v"]))


def swap(g: Bipartite) -> Bipartite:
    return Bipartite(g.edges.select(F.col("v").alias("u"), F.col("u").alias("v")), g.kept)


def side_degrees(g: Bipartite, side: str) -> DataFrame:
    """(id, d) of one side, 'u' or 'v'."""
    return g.edges.groupBy(F.col(side).alias("id")).agg(F.count("*").cast("int").alias("d"))


def joined_sides(u: DataFrame, v: DataFrame) -> DataFrame:
    """Rows of both sides under a column side; ids as strings where the sides' types differ."""
    if dict(u.dtypes)["id"] != dict(v.dtypes)["id"]:
        u, v = (x.withColumn("id", F.col("id").cast("string")) for x in (u, v))
    return u.select(F.lit("U").alias("side"), "*").unionByName(v.select(F.lit("V").alias("side"), "*"))


def degrees(g: Bipartite) -> DataFrame:
    """(side, id, d) of both sides."""
    return joined_sides(side_degrees(g, "u"), side_degrees(g, "v"))


def with_degrees(g: Bipartite) -> DataFrame:
    """Edges with the degrees of both ends: (u, v, du, dv)."""
    du, dv = side_degrees(g, "u").withColumnRenamed("d", "du"), side_degrees(g, "v").withColumnRenamed("d", "dv")
    return g.edges.join(du.withColumnRenamed("id", "u"), "u").join(dv.withColumnRenamed("id", "v"), "v").select("u", "v", "du", "dv")


def side_stats(g: Bipartite, side: str) -> DataFrame:
    """(id, d, max_nbr_d) of one side."""
    own, other = ("du", "dv") if side == "u" else ("dv", "du")
    return with_degrees(g).groupBy(F.col(side).alias("id")).agg(F.max(own).alias("d"), F.max(other).alias("max_nbr_d"))


def degree_stats(g: Bipartite) -> DataFrame:
    """(side, id, d, max_nbr_d)."""
    return joined_sides(side_stats(g, "u"), side_stats(g, "v"))


def neighbors(g: Bipartite, side: str, id_) -> DataFrame:
    """Ids adjacent to one vertex; the filter reaches the scan."""
    mine, theirs = ("u", "v") if side.upper() == "U" else ("v", "u")
    return g.edges.where(F.col(mine) == F.lit(id_)).select(F.col(theirs).alias("id"))


def induced(g: Bipartite, us: DataFrame, vs: DataFrame) -> Bipartite:
    """Edges with both ends in the given id tables (column id)."""
    return Bipartite(g.edges.join(us.select(F.col("id").alias("u")).distinct(), "u", "left_semi").join(vs.select(F.col("id").alias("v")).distinct(), "v", "left_semi").select("u", "v"))


def dense_ids(g: Bipartite, side: str) -> DataFrame:
    """(id, n): 0-based number in id order, by counts per range partition and positions inside it; no task sees all ids."""
    from pyspark.sql import Window

    from bicores.state import cut

    ids = g.edges.select(F.col(side).alias("id")).distinct()
    dealt = cut(ids.repartitionByRange("id").select("id", F.spark_partition_id().alias("p")))
    before = dealt.groupBy("p").agg(F.count("*").alias("k"), F.min("id").alias("low"))
    offset = before.select("p", F.coalesce(F.sum("k").over(Window.orderBy("low").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("offset"))
    placed = dealt.withColumn("at", F.row_number().over(Window.partitionBy("p").orderBy("id")) - 1)
    return placed.join(F.broadcast(offset), "p").select("id", (F.col("offset") + F.col("at")).alias("n"))


def sample_hash(n: Column) -> Column:
    """0..99 from a vertex number by a multiplicative hash; a vertex is in the pct sample if it is below pct."""
    return (F.pmod((n + 1) * F.lit(2654435761), F.lit(2**32)) * 100 / F.lit(2**32)).cast("bigint")


def sample_induced(g: Bipartite, pct: int) -> Bipartite:
    """Edges whose ends are both in the deterministic vertex sample of pct percent; string ids are numbered first."""
    out = g.edges
    for side in ("u", "v"):
        if dict(g.edges.dtypes)[side] == "string":
            keep = dense_ids(g, side).where(sample_hash(F.col("n")) < pct).select(F.col("id").alias(side))
            out = out.join(keep, side, "left_semi")
        else:
            out = out.where(sample_hash(F.col(side)) < pct)
    return Bipartite(out.select("u", "v"))
