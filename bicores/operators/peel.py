"""Cores by deletion: one core straight from the edges, and brute force over all thresholds."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from bicores.operators.graph import Bipartite
from bicores.state import cut


def core(g: Bipartite, a: int, b: int) -> DataFrame:
    """(u, v): edges of the largest subgraph whose U vertices keep a neighbours and V vertices b. Every wave counts both degrees of what is left; hub counts are partial sums."""
    edges = cut(g.edges.select("u", "v"))
    before = -1
    left = edges.count()
    while left != before:
        before = left
        us = edges.groupBy("u").agg(F.count("*").alias("n")).where(F.col("n") >= a).select("u")
        edges = edges.join(us, "u", "left_semi")
        vs = edges.groupBy("v").agg(F.count("*").alias("n")).where(F.col("n") >= b).select("v")
        edges = cut(edges.join(vs, "v", "left_semi").select("u", "v"))
        left = edges.count()
    return edges


def brute_force(g: Bipartite) -> DataFrame:
    """(side, id, alpha, beta) straight from the definition, for fixtures only."""
    rows = [(r["u"], r["v"]) for r in g.edges.collect()]
    best: dict = {}
    top = max((sum(1 for x in rows if x[0] == u) for u, _ in rows), default=0)
    for a in range(1, top + 1):
        b = 1
        while True:
            live = set(rows)
            while True:
                du, dv = {}, {}
                for u, v in live:
                    du[u], dv[v] = du.get(u, 0) + 1, dv.get(v, 0) + 1
                kept = {(u, v) for u, v in live if du[u] >= a and dv[v] >= b}
                if kept == live:
                    break
                live = kept
            if not live:
                break
            for u, v in live:
                best["U", u, a] = b
                best["V", v, b] = max(best.get(("V", v, b), 0), a)
            b += 1
    out = [(s, w, slot, value) if s == "U" else (s, w, value, slot) for (s, w, slot), value in best.items()]
    return g.spark.createDataFrame(out, f"side string, id {dict(g.edges.dtypes)['u']}, alpha int, beta int")


def components(edges: DataFrame) -> DataFrame:
    """(u, v, component_id) by spreading the smallest U id of each component along edges and pointers until nothing moves."""
    w = Window.partitionBy
    now = cut(edges.select("u", "v", F.col("u").alias("c")))
    while True:
        by_v = now.withColumn("m", F.min("c").over(w("v")))
        spread = cut(by_v.withColumn("m", F.min("m").over(w("u"))))
        moved = spread.where("m < c").count()
        now = spread.select("u", "v", F.col("m").alias("c"))
        if not moved:
            return now.select("u", "v", F.col("c").alias("component_id"))
