"""Named queries against DuckDB on the smallest tables."""

import math

import duckdb
import pandas as pd
import pytest

from recurra.plans import recursion, surface

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SLOW = {"contract_turns", "derivation_compare", "tc_network_orders", "volume_channels", "st_closure_batches", "paths_unsafe_parts"}
NAMES = [*recursion.QUERIES, *surface.QUERIES]
# One name of each family; the driver runs them all.
PICKED = [n for n in NAMES if n in ("tc_doubling_handoff", "scc_handoff", "harmonic_handoff", "components_vectors", "pagerank_suppliers", "spmm_trade", "paths_recovered_parts", "bag_join", "doubling_bound", "chain3_shares", "same_generation_geo", "unreachable_pairs", "weighted_min_parts", "pointsto_parts", "dataflow_revenue", "prefix_split_128", "ex81_split", "hub_files", "files_per_round", "idle_orders", "recovery_report_parts", "prefix_split_one", "prefix_costs", "endgame_ways", "endgame_partitions", "migrate_trace", "guarded_binary", "fringe_classes", "round_log_events", "min_tasks_lines", "st_edges", "sink_bucketed", "mr_difference", "st_late", "st_session") or n.startswith(("op_", "udf", "udaf", "udtf", "src_"))]


def rows(df):
    df = df[sorted(df.columns)]
    show = lambda x: "nan" if isinstance(x, float) and math.isnan(x) else repr(round(x, 6)) if isinstance(x, float) else str(x)
    return sorted(tuple(map(show, r)) for r in df.itertuples(index=False))


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", PICKED)
def test_against_sql(spark, sf, duck, name):
    got = (recursion.QUERIES | surface.QUERIES)[name](spark, sf)
    want = duck.sql((recursion.ORACLES | surface.ORACLES)[name])
    a, b = pd.DataFrame([tuple(r) for r in got.collect()], columns=got.columns), pd.DataFrame(want.fetchall(), columns=want.columns)
    assert sorted(a.columns) == sorted(b.columns) and rows(a) == rows(b)


def test_bucketed_join_needs_no_shuffle(spark, sf):
    from recurra.sources import graphs, readers

    for name, source, key in (("recurra_test_orders", "orders", "o_orderkey"), ("recurra_test_lines", "lineitem", "l_orderkey")):
        readers.write_bucketed(graphs.table(spark, sf, source).withColumnRenamed(key, "k"), name, "k", 4)
    plan = spark.table("recurra_test_orders").join(spark.table("recurra_test_lines").hint("merge"), "k")._jdf.queryExecution().executedPlan().toString()
    for name in ("recurra_test_orders", "recurra_test_lines"):
        spark.sql(f"DROP TABLE {name}")
    assert "SortMergeJoin" in plan and "Exchange hashpartitioning" not in plan


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 191
    assert set(entry.oracle_sql()) <= set(entry.queries()) and set(NAMES) <= set(entry.queries())
