"""Synthetic bipartite graphs: exact integer arithmetic for graphs that SQL can repeat, hashes for large ones, and a data source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bicores.operators.graph import Bipartite, build_bipartite

#: Fixed values of the generators, stated once for both dialects.
MULTIPLIER, INCREMENT, MODULUS = 1103515245, 12345, 2**31


def _draws(spark: SparkSession, n_edges: int) -> DataFrame:
    step = lambda c: F.pmod(c * F.lit(MULTIPLIER) + F.lit(INCREMENT), F.lit(MODULUS))
    return spark.range(n_edges).withColumn("x1", step(F.col("id"))).withColumn("x2", step(F.col("x1"))).select(F.expr("x1 div 65536").alias("y1"), F.expr("x2 div 65536").alias("y2"))


def uniform(spark: SparkSession, n_u: int = 500, n_v: int = 500, n_edges: int = 5000) -> Bipartite:
    return build_bipartite(_draws(spark, n_edges), F.pmod("y1", F.lit(n_u)), F.pmod("y2", F.lit(n_v)))


def powerlaw(spark: SparkSession, n_u: int = 500, n_v: int = 500, n_edges: int = 5000) -> Bipartite:
    cube = lambda n, y: F.expr(f"({n} * {y} * {y} * {y}) div {2**45}")
    return build_bipartite(_draws(spark, n_edges), cube(n_u, "y1"), cube(n_v, "y2"))


def large(spark: SparkSession, n_u: int, n_v: int, n_edges: int, skew: float = 1.0, seed: int = 1) -> Bipartite:
    """Hash-drawn edges of any number; skew over 1 favours small ids as a power law."""
    end = lambda n, k: F.floor(F.pow(F.pmod(F.xxhash64("id", F.lit(seed + k)), F.lit(2**53)) / F.lit(float(2**53)), F.lit(skew)) * n)
    return build_bipartite(spark.range(n_edges), end(n_u, 0), end(n_v, 1))


def sql(kind: str, n: int = 500, n_edges: int = 5000) -> str:
    """The first two generators in DuckDB SQL."""
    ends = f"y1 % {n} AS u, y2 % {n} AS v" if kind == "uniform" else f"({n} * y1 * y1 * y1) // {2**45} AS u, ({n} * y2 * y2 * y2) // {2**45} AS v"
    return f"SELECT DISTINCT {ends} FROM (SELECT x1 // 65536 AS y1, ((x1 * {MULTIPLIER} + {INCREMENT}) % {MODULUS}) // 65536 AS y2 FROM (SELECT (i * {MULTIPLIER} + {INCREMENT}) % {MODULUS} AS x1 FROM range({n_edges}) t(i)))"


def register_source(spark: SparkSession) -> None:
    """Format ``bipartite_gen``: options n_u, n_v, edges, kind and partitions."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.n_u, self.n_v, self.edges = (int(options.get(k, d)) for k, d in (("n_u", 500), ("n_v", 500), ("edges", 5000)))
            self.kind, self.parts = options.get("kind", "uniform"), int(options.get("partitions", 4))

        def partitions(self):
            return [InputPartition(i) for i in range(self.parts)]

        def read(self, partition):
            for i in range(partition.value, self.edges, self.parts):
                x1 = (i * 1103515245 + 12345) % 2**31
                y1, y2 = x1 >> 16, ((x1 * 1103515245 + 12345) % 2**31) >> 16
                yield (y1 % self.n_u, y2 % self.n_v) if self.kind == "uniform" else (self.n_u * y1**3 >> 45, self.n_v * y2**3 >> 45)

    class Generated(DataSource):
        @classmethod
        def name(cls):
            return "bipartite_gen"

        def schema(self):
            return "u long, v long"

        def reader(self, schema):
            return Reader(self.options)

    spark.dataSource.register(Generated)
