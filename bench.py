"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]: one JSON line with seconds per query, and beside them the seconds of the eight variants on one graph."""

import json
import os
import time

from pyspark.sql import SparkSession

from bicores.operators import decompose, peel
from bicores.operators.blocks import VARIANTS
from bicores.operators.graph import sample_induced
from bicores.plans.graphs import GRAPHS
from bicores.state import stored

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def work(spark):
    g = lambda name: GRAPHS[name](spark, SF)
    count = lambda r: r.profiles().count()
    return {
        "full_cust_part_hi": lambda: count(decompose.full(g("cust_part_hi"))),
        "full_order_part": lambda: count(decompose.full(g("order_part"))),
        "full_user_key": lambda: count(decompose.full(g("user_key"))),
        "full_page_link": lambda: count(decompose.full(g("page_link"))),
        "full_vec_dim": lambda: count(decompose.full(g("vec_dim"))),
        "full_cust_part": lambda: count(decompose.full(g("cust_part"))),
        "peel_cust_part_hi": lambda: count(decompose.peel(g("cust_part_hi"))),
        "core_5_5_order_part": lambda: peel.core(g("order_part"), 5, 5).count(),
        "sample_60_cust_part_hi": lambda: count(decompose.full(sample_induced(g("cust_part_hi"), 60))),
    }


def main():
    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    GRAPHS["page_link"](spark, SF).edges.count()
    seconds = {}
    for name, run in work(spark).items():
        began = time.perf_counter()
        run()
        seconds[name] = round(time.perf_counter() - began, 3)
    variants, small = {}, stored(GRAPHS["page_link"](spark, SF))
    for framework in ("vertex", "block"):
        for variant in VARIANTS:
            began = time.perf_counter()
            decompose.run(small, framework, variant).profiles().count()
            variants[f"{framework}_{variant}_page_link"] = round(time.perf_counter() - began, 3)
    print(json.dumps({"metric": "core_decomposition_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "variants": variants, "sf": SF.rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
