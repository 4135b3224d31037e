"""A spread of registered queries against their SQL, and the plans that carry them."""

import duckdb
import pandas as pd
import pytest

import __spark_entry__ as entry
from bicores.operators import bounds
from bicores.plans.graphs import GRAPHS
from bicores.sources.tables import TABLES, table

NAMES = [
    "decomp_full_cust_part_hi", "decomp_full_page_link", "peel_decomp_page_link", "core_2_2_vec_dim", "corners_vec_dim", "core_sizes_page_link", "stats_uniform", "gen_powerlaw", "part_modulo_page_link", "trace_page_link", "comm_vertex_fold_page_link",
    "sample_40_cust_part_hi", "kth_largest_window", "hindex_window", "events_interval_pairs", "skyline_anti", "core_size_rollup", "fn_url_parts", "sqlfn_h_index", "udtf_profile_pairs", "src_generator", "stateful_degree", "theorem7_page_link",
]


@pytest.fixture(scope="module")
def db(tiny):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tiny}/{t}.parquet'")
    return c


def keyed(df):
    cols = sorted(df.columns)
    text = lambda x: "null" if not isinstance(x, (list, dict)) and pd.isna(x) else str(int(x)) if isinstance(x, (bool,)) or hasattr(x, "is_integer") and float(x).is_integer() else str(x)
    return sorted(tuple(map(text, r)) for r in df[cols].itertuples(index=False, name=None))


@pytest.mark.parametrize("name", NAMES)
def test_against_sql(spark, tiny, db, name):
    got, wanted = entry.queries()[name](spark, tiny).toPandas(), db.execute(entry.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(wanted.columns)
    assert keyed(got) == keyed(wanted)


def test_entry(spark):
    df = entry.entry(spark)
    assert df.columns == ["side", "id", "alpha", "beta"] and df.count() > 0


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_scans_are_pruned(spark, tiny):
    p = plan(table(spark, tiny, "lineitem", "l_orderkey", "l_partkey", "l_quantity").where("l_quantity >= 45").select("l_orderkey", "l_partkey"))
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThanOrEqual(l_quantity,45.0)]" in p and "l_shipdate" not in p


def test_histogram_step_aggregates_before_the_shuffle(spark, tiny):
    g = GRAPHS["page_link"](spark, tiny)
    _, sv = bounds.init_folded(g)
    assert "partial_count" in plan(bounds.top_step(bounds.slot_edges(g), sv))
