import duckdb
import pytest

import __spark_entry__ as entry

D = "/root/testdata/sf0.001"
NAMES = ["tree_r_lineitem", "domain_r_lineitem", "gram_r", "lstsq_price", "tree_r_by_supplier", "task_counts_full", "merge_pairs", "stream_running_r_events", "star_design_r", "stream_window_r_events", "sliding_window_r_events", "session_r_events", "stream_static_r_events", "stream_late_dropped", "text_gram_hashed", "tree_stages_lineitem", "column_tree_givens_r", "block_dist_r", "full_r_lineitem", "qr_r_sql", "vector_functions", "window_aggregate_r", "task_views", "cost_measures", "choose_plan", "task_counts_cube", "dag_levels_tile", "makespan_within_bounds", "published_trends", "uniform_matrix_stats", "traffic_measured", "asof_r_events", "range_r_by_band", "semi_anti_r_documents", "waves_gram_embeddings", "dag_edges"]


def test_names():
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", NAMES)
def test_against_sql(spark, name):
    c = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        c.execute(f"create view {t} as select * from '{D}/{t}.parquet'")
    got = entry.queries()[name](spark, D).toPandas()
    want = c.execute(entry.oracle_sql()[name]).df()[list(got.columns)]
    rows = lambda f: sorted(map(tuple, f.astype(str).values))
    assert rows(got) == rows(want)


@pytest.mark.parametrize("name", ["form_q_gram", "apply_q_roundtrip", "reloaded_roundtrip", "tree_form_q_gram", "solve_square"])
def test_q_of_the_whole_table(spark, name):
    test_against_sql(spark, name)


def test_entry(spark):
    assert entry.entry(spark).count() == 15


@pytest.mark.parametrize("name", ["active_domains", "actual_work", "choose_plan", "choose_plan_reasons", "cost_measures", "dag_edges", "dag_half_vs_whole_tile", "dag_levels_tile", "dag_profile", "dynamic_trace_16x2", "flops_table", "idle_profile_16x2"])
def test_shapes_are_those_of_a_table(spark, monkeypatch, name):
    from treeqr import queries as own

    read, plain = [], own.load
    monkeypatch.setattr(own, "load", lambda s, d, table, *a, **k: read.append(table) or plain(s, d, table, *a, **k))
    got = entry.queries()[name](spark, D)
    assert "lineitem" in read and spark.read.parquet(f"{D}/lineitem.parquet").count() in {r["m"] for r in got.collect()}


def test_middles_are_rounded_up_whatever_the_order_of_a_sum(spark):
    from treeqr import queries as own

    exact = 228 * 7919 / 24
    x = spark.createDataFrame([(exact - 3e-11,), (exact,), (exact + 3e-11,), (-exact + 3e-11,), (exact - 1e-4,)], "x double")
    assert [r["v"] for r in x.select(own.whole(x.x).alias("v")).collect()] == [75231, 75231, 75231, -75231, 75230]


def test_tall_sweep_numbers_rows_once(spark, monkeypatch):
    """A table's factorizations share one numbering of its rows, and each has a row of its own."""
    from treeqr.operators import qr as Q

    made, plain = [], Q.indexed
    monkeypatch.setattr(Q, "indexed", lambda *a, **k: made.append(a) or plain(*a, **k))
    got = entry.queries()["tall_sweep_rates"](spark, "/root/testdata/sf0.001").collect()
    assert len(made) == 2 and [(r.source, r.p) for r in got] == [(s, p) for s in ("lineitem", "orders") for p in (1, 4, 32)]
    assert all(r.m == spark.read.parquet(f"/root/testdata/sf0.001/{r.source}.parquet").count() and r.seconds > 0 for r in got)
