"""Limiting cases on data, errors, factors of the tree, saved results, streams, and the small measures."""

import re
import time
from pathlib import Path

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from treeqr.functions import features as X
from treeqr.functions.kernels import canonical
from treeqr.operators import measures as M
from treeqr.operators.qr import apply_q, form_q, load_result, qr, save_result
from treeqr.operators.solve import ls_residual, lstsq
from treeqr.operators.tree import tree_factors, tree_form_q, tree_r, tree_r_by
from treeqr.operators.waves import execute_waves
from treeqr.plans.dag import dag_profile
from treeqr.plans.plan import Layout
from treeqr.sources import apart, in_spans, indexed, normal_matrix, settled, shared_path, uniform_matrix, with_domain
from treeqr.streaming import RunningR, dropped_late, late_rows, windowed_r

D = "/root/testdata/sf0.001"


def dense(df, order="row_id"):
    return np.array([r["x"] for r in df.orderBy(order).collect()])


def kinds(res):
    return {(r["kind"], r["k"]): r["count"] for r in res.factors.groupBy("kind", "k").count().collect()}


def test_one_domain_is_the_sequential_method(spark):
    df = uniform_matrix(spark, 33, 10, 5, partitions=3)
    a, b = (qr(df, variant=v, domains=1, tile=5, inner=2) for v in ("domain", "tile"))
    assert np.allclose(a.dense(), b.dense()) and kinds(a) == kinds(b)


def test_as_many_domains_as_rows_is_the_full_method(spark):
    df = uniform_matrix(spark, 33, 10, 5, partitions=3)
    a, b = qr(df, variant="domain", domains=7, tile=5, inner=2), qr(df, variant="full", domains=2, tile=5, inner=2)
    assert np.allclose(a.dense(), b.dense()) and kinds(a) == kinds(b)


@pytest.mark.parametrize("variant", ["tile", "domain", "full"])
def test_bad_entries(spark, variant):
    rows = [(i, [float(i), 1.0, 2.0 * i * i]) for i in range(8)]
    for bad in ([float("nan"), 1.0, 2.0], [1.0, 2.0, float("inf")], [1.0, None, 2.0]):
        df = spark.createDataFrame([*rows, (8, bad)], "row_id int, x array<double>")
        with pytest.raises(Exception, match="null, NaN or infinite"):
            qr(df, variant=variant, tile=2, inner=1).r.collect()
    df = spark.createDataFrame([*rows, (8, [1.0, 2.0])], "row_id int, x array<double>")
    with pytest.raises(Exception, match="rows differ in length"):
        qr(df, variant=variant, tile=2, inner=1).r.collect()


def test_limits(spark):
    df = uniform_matrix(spark, 8, 4, 1)
    with pytest.raises(ValueError, match="smaller tiles"):
        qr(df, tile=1 << 25)
    with pytest.raises(ValueError, match="without rows"):
        qr(df.limit(0))
    with pytest.raises(ValueError, match="want='factors'"):
        apply_q(qr(df, tile=4, inner=2, want="r"), df.withColumnRenamed("row_id", "row_idx"))


def test_random_shapes(spark):
    rng = np.random.default_rng(4)
    for _ in range(4):
        m, n, nb = (int(x) for x in (rng.integers(1, 40), rng.integers(1, 12), rng.integers(1, 7)))
        mt = -(-m // nb)
        p, v = int(rng.integers(1, mt + 1)), ["domain", "full", "tree_sync"][int(rng.integers(3))]
        df = uniform_matrix(spark, m, n, 9, partitions=2)
        res = qr(df, variant=v, domains=p, tile=nb, inner=2)
        want = np.zeros((n, n))
        want[: min(m, n)] = canonical(np.linalg.qr(dense(df), mode="r"))
        assert np.allclose(res.dense(), want), (m, n, nb, p, v)
        assert M.orthogonality(dense(form_q(res), "row_idx")) < 1e-13


@pytest.mark.parametrize("m,parts,arity,batch", [(500, 6, 2, 64), (70, 9, 4, 8), (5, 2, 2, 256)])
def test_factors_of_the_tree(spark, m, parts, arity, batch):
    df = uniform_matrix(spark, m, 8, 3, partitions=parts)
    res = tree_factors(df, ["x"], "row_id", arity, batch)
    q, a, r = dense(tree_form_q(res), "key"), dense(df), res.dense()
    assert q.shape == (m, 8) and M.backward_error(a, q, r) < 1e-14
    if m >= 8:
        assert M.orthogonality(q) < 1e-13 and np.allclose(r, canonical(np.linalg.qr(a, mode="r")))


@pytest.mark.parametrize("variant,p", [("tile", 1), ("domain", 3), ("full", 2)])
def test_lookahead(spark, variant, p):
    df = uniform_matrix(spark, 30, 14, 5, partitions=3)
    a, b = (qr(df, variant=variant, domains=p, tile=4, inner=2, fused=False, lookahead=x) for x in (True, False))
    assert np.allclose(a.dense(), b.dense()) and np.allclose(a.dense(), canonical(np.linalg.qr(dense(df), mode="r")))
    assert kinds(a) == kinds(b) and M.orthogonality(dense(form_q(a), "row_idx")) < 1e-13
    with pytest.raises(ValueError):
        qr(df, variant="tree_sync", domains=2, tile=4, lookahead=True)


@pytest.mark.parametrize("variant,p", [("tile", 1), ("domain", 2), ("full", 2), ("tree_sync", 2)])
def test_waves(spark, variant, p):
    """As many jobs as the graph is deep, and the same R."""
    df = uniform_matrix(spark, 18, 8, 5, partitions=3)
    res = execute_waves(df, variant=variant, domains=p, tile=4, inner=2)
    assert np.allclose(res.dense(), canonical(np.linalg.qr(dense(df), mode="r")))
    assert res.meta["waves"] == dag_profile(Layout(5, 2, p, variant))["depth"]


def test_saved_results(spark):
    df = uniform_matrix(spark, 30, 6, 3, partitions=3)
    path = shared_path(spark, "saved")
    made = qr(df, variant="domain", domains=3, tile=3, inner=2)
    save_result(made, f"{path}/tiled")
    res = load_result(spark, f"{path}/tiled")
    assert np.allclose(dense(form_q(res), "row_idx") @ res.dense(), dense(df))
    plan = res.factors.where("k = 1")._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(step" in plan
    save_result(tree_factors(df, ["x"], "row_id"), f"{path}/tree")
    res = load_result(spark, f"{path}/tree")
    assert np.allclose(dense(tree_form_q(res), "key") @ res.dense(), dense(df))


def test_factors_by_key(spark):
    rows = [(None if i % 7 == 0 else f"k {i % 3}", i % 2, float(i), 1.0 + i % 5) for i in range(200)]
    df = spark.createDataFrame(rows, "`a key` string, c0 int, x double, y double").repartition(5)
    for most in (1, 1000):
        got = {(r["a key"], r["c0"]): (r["n"], r["r"]) for r in tree_r_by(df, ["a key", "c0"], ["x", "y"], most).collect()}
        assert len(got) == 8
        for key, (n, r) in got.items():
            a = np.array([x[2:] for x in rows if x[:2] == key])
            assert n == len(a) and np.allclose(r, canonical(np.linalg.qr(a, mode="r"))[np.triu_indices(2)])
    with pytest.raises(ValueError):
        tree_r_by(df.withColumnRenamed("a key", "n"), ["n"], ["x"])


def test_a_stage_is_a_shuffle(spark):
    df = spark.read.parquet(f"{D}/lineitem.parquet")
    x = X.line5(df.where("l_returnflag = 'R'")).repartition(8)
    plan = tree_r(x, arity=2).r._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 3 and "PushedFilters: [IsNotNull(l_returnflag), EqualTo(l_returnflag,R)]" in plan
    assert "ReadSchema: struct<l_quantity:double,l_extendedprice:double,l_discount:double,l_tax:double,l_returnflag:string>" in plan


def events(spark, rows):
    """``ts`` in minutes after a start."""
    start = "timestamp_ntz'2024-01-01 00:00:00'"
    df = spark.createDataFrame(rows, "event_id int, minute int, x double")
    return df.select("event_id", F.expr(f"timestampadd(MINUTE, minute, {start})").alias("ts"), F.lit(1.0).alias("one"), "x")


def stream_of(spark, df, batches):
    path = shared_path(spark, "stream")
    for b in batches:
        df.where(F.col("event_id").isin(b)).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path), path


def test_windows_leave_once_and_late_rows_are_dropped(spark):
    rows = [(i, 10 * i, float(i % 4) + 1) for i in range(24)] + [(24, 600, 1.0), (25, 5, 9.0), (26, 1200, 2.0), (27, 2400, 1.0)]
    df = events(spark, rows)
    stream, path = stream_of(spark, df, [list(range(12)), [*range(12, 24), 24], [26], [25], [27]])
    got = []
    query = windowed_r(stream, ["one", "x"], size="1 hour", late="30 minutes").writeStream.outputMode("append").foreachBatch(lambda b, i: got.extend(b.collect())).option("checkpointLocation", f"{path}-c").trigger(availableNow=True).start()
    query.awaitTermination()
    hours = [(r["start"].day * 24 + r["start"].hour - 24, r["n"]) for r in got]
    assert sorted(hours) == [(0, 6), (1, 6), (2, 6), (3, 6), (10, 1), (20, 1)]  # the row of minute 5 came 20 hours late
    assert dropped_late(query) == 1
    want = {r["start"]: r["r"] for r in windowed_r(df.where("event_id <> 25"), ["one", "x"], size="1 hour").collect()}
    assert all(np.allclose(r["r"], want[r["start"]]) for r in got)


def test_a_stream_goes_on_after_a_failure(spark):
    df = events(spark, [(i, i, float(i % 7)) for i in range(60)])
    stream, path = stream_of(spark, df, [list(range(k, k + 20)) for k in (0, 20, 40)])
    failed = []

    class Fragile(RunningR):
        def absorb(self, batch, batch_id):
            super().absorb(batch, batch_id)
            if batch_id == 1 and not failed:
                failed.append(batch_id)
                raise RuntimeError("lost")

    run = Fragile(spark, f"{path}-state", ["one", "x"])
    with pytest.raises(Exception, match="lost"):
        run.start(stream, f"{path}-c").awaitTermination()
    run.start(stream, f"{path}-c").awaitTermination()
    r = np.zeros((2, 2))
    for i, j, v in run.current().collect():
        r[i, j] = v
    assert np.allclose(r, tree_r(df.select("one", "x")).dense())


def test_late_rows(spark):
    minutes = [0, 100, 30, 200, 139, 141, 50, 400, 10]
    df = events(spark, [(i, m, 1.0) for i, m in enumerate(minutes)])
    want = [i for i, m in enumerate(minutes) if i and m < max(minutes[:i]) - 60]
    for block in (2, 3, 100):
        assert sorted(r["event_id"] for r in late_rows(df, "event_id", block=block).collect()) == want


def test_measures(spark):
    assert M.MachineSpec().peak == pytest.approx(153.6) and M.peak_fraction(18.4, 153.2) == pytest.approx(0.12, abs=1e-3)
    assert M.parallel_efficiency(8.0, 1.0, 16) == 0.5 and M.ratio(9.0, 3.0) == 3
    assert M.p_sensitivity({1: 10.0, 2: 11.0, 4: 13.2, 8: 13.2}) == pytest.approx(0.2) and M.p_sensitivity({1: 1.0}) == 0
    assert M.gflops(1000, 10, 1.0) == pytest.approx(M.standard_flops(1000, 10) / 1e9)
    df = uniform_matrix(spark, 100, 4, 2)
    a, r = dense(df), tree_r(df, ["x"]).dense()
    assert M.gram_residual(df, r) < 1e-14 and M.r_difference(-r, a) < 1e-13 and M.triangular_check(r)
    flat = df.select(*(F.get("x", F.lit(i)).alias(f"c{i}") for i in range(4)))
    coef = {x["term"]: x["coef"] for x in lstsq(flat, ["c0", "c1", "c2"], ["c3"])[0].collect()}
    assert ls_residual(flat, ["c0", "c1", "c2"], "c3", coef) < 1e-12
    assert M.tile_touches(Layout(3, 3, 1)) == 3 + 3 * 2 + 3 * 2 + 5 * 3
    seen = M.spark_traffic(spark, lambda: df.repartition(3).count())
    assert seen["shuffles"] >= 1 and seen["shuffle_write_bytes"] > 0 and seen["jobs"] >= 1


def test_sources_and_terms(spark):
    z = dense(normal_matrix(spark, 4000, 2, 3))
    assert abs(z.mean()) < 0.05 and abs(z.std() - 1) < 0.05
    df = uniform_matrix(spark, 100, 1, 2, partitions=4).select("row_id", F.get("x", F.lit(0)).alias("v"))
    for how in ("split", "hash", "range"):
        p = {r["p"] for r in with_domain(df, 4, how, "row_id").collect()}
        assert p <= set(range(4)) and len(p) > 2
    s = X.standardised(df, ["v"]).agg(F.avg("v"), F.stddev("v")).first()
    assert abs(s[0]) < 1e-12 and abs(s[1] - 1) < 1e-12
    row = spark.createDataFrame([({0: 1.0, 3: 2.0},)], "m map<int,double>").select(X.sparse_row("m", 5).alias("x")).first()["x"]
    assert row == [1.0, 0.0, 0.0, 2.0, 0.0]
    day = spark.sql("select date'1970-01-11' as d, timestamp_ntz'1970-01-01 00:00:10' as t, interval '1 00:00:01' day to second as i, true as b")
    got = day.select(*(X.numeric(c, day.schema[c].dataType).alias(c) for c in day.columns)).first()
    assert tuple(got) == (10.0, 10.0, 86401.0, 1.0)
    words = spark.createDataFrame([("a b  a\nB",), (None,), ("",)], "t string")
    counts = [r["x"] for r in X.hashed_counts(words, "t", 16).collect()]
    assert sorted(map(sum, counts)) == [0, 0, 4] and max(counts[0]) >= 2
    assert len(X.line_terms(spark.read.parquet(f"{D}/lineitem.parquet"), 40).columns) == 40


def test_baselines_beyond_what_the_driver_holds(spark, monkeypatch):
    """Rows pass through the driver in many files, and a panel that is too large is factored where it lies."""
    from treeqr.operators import baselines as B

    df = uniform_matrix(spark, 90, 4, 5, partitions=3).select("row_id", *(F.get("x", F.lit(i)).alias(f"c{i}") for i in range(4)))
    cols = [f"c{i}" for i in range(4)]
    want = canonical(np.linalg.qr(np.array(df.orderBy("row_id").select(*cols).collect()), mode="r"))
    monkeypatch.setattr(B, "DRIVER_NUMBERS", 40)
    assert np.allclose(B.dense_driver(df, cols).dense(), want)
    assert np.allclose(B.block_fork_join(df, cols, ["row_id"], nb=2).dense(), want)


def test_chains_of_a_tall_graph_go_together(spark):
    df = uniform_matrix(spark, 160, 4, 5, partitions=3)
    res = execute_waves(df, variant="domain", domains=2, tile=4, inner=2)
    assert np.allclose(res.dense(), canonical(np.linalg.qr(dense(df), mode="r")))
    assert res.meta["waves"] == 21 and res.meta["jobs"] == 2


def test_tile_rows_fold_several_at_a_time(spark, monkeypatch):
    """Where no factors are kept; heads of all panels stay tile rows of their own."""
    from treeqr.operators import qr as Q

    monkeypatch.setattr(Q, "STRIP_ROWS", 12)
    df = uniform_matrix(spark, 200, 9, 5, partitions=3)
    want = canonical(np.linalg.qr(dense(df), mode="r"))
    shared = Q.numbered(df, "x", ["row_id"])
    for p in (1, 2, 4, 25):
        assert np.allclose(Q.qr(df, domains=p, tile=4, inner=2, want="r", rows=shared).dense(), want)
    lay = Layout(50, 3, 2)
    batch = pa.RecordBatch.from_pydict({"p": pa.array([0] * 100 + [1] * 100, pa.int32()), "row_idx": pa.array(range(200), pa.int64()), "x": pa.array([[1.0] * 9] * 200)})
    strips = [(p, i, len(t[0])) for p, i, t in Q.strips_of_rows([batch], 4, 9, lay)]
    assert strips[:4] == [(0, 0, 4), (0, 1, 4), (0, 2, 4), (0, 3, 12)] and (1, 25, 4) in strips and sum(n for *_, n in strips) == 200
    assert len(strips) < 22 and len(list(Q.strips_of_rows([batch], 4, 9))) == 50


def test_one_tile_column_without_factors(spark):
    """Nothing is left to update, so rows fold as they come and only triangles are written; wider matrices stay as they were."""
    from treeqr.operators import qr as Q

    df = uniform_matrix(spark, 100, 3, 5, partitions=3)
    want, shared = canonical(np.linalg.qr(dense(df), mode="r")), Q.numbered(df, "x", ["row_id"])
    for variant, p, tile in (("tile", 1, 8), ("tree_sync", 4, 8), ("full", 4, 8), ("domain", 4, 2), ("full", 4, 2)):
        res = Q.qr(df, variant=variant, domains=p, tile=tile, inner=2, want="r", rows=shared)
        assert np.allclose(res.dense(), want), variant
        assert tile == 2 or res.meta["barriers"] == 3
    strips = [(0, i, {0: np.random.default_rng(i).normal(size=(8, 3))}) for i in range(3)]
    rows = list(Q.folded(strips, Layout(3, 1, 1, "full"), 0, 2, False))
    assert [(r[9], r[10], len(r[11])) for r in rows] == [(3, 3, 9)] * 3


def test_baselines_check_entries(spark):
    from treeqr.operators import baselines as B

    df = spark.createDataFrame([(i, float(i + 1), float("nan") if i == 3 else 1.0 / (i + 1)) for i in range(6)], "row_id bigint, a double, b double")
    for f in (lambda: B.block_columns(df, ["a", "b"], ["row_id"], 1), lambda: B.rdd_library(df, ["a", "b"])):
        with pytest.raises(Exception, match="null, NaN or infinite"):
            f()


def test_rdd_library_deals_large_partitions(spark, monkeypatch):
    from treeqr.operators import baselines as B

    monkeypatch.setattr(B, "LIBRARY_NUMBERS", 60)
    df = uniform_matrix(spark, 200, 3, 5, partitions=1)
    dealt = B.in_pieces(df.select("x"), 3).groupBy(F.spark_partition_id()).count()
    assert max(r["count"] for r in dealt.collect()) <= 40
    assert np.allclose(B.rdd_library(df, ["x"]).dense(), canonical(np.linalg.qr(dense(df), mode="r")))


def test_gram_of_many_columns(spark):
    """Products go by blocks of rows, not in one sum each."""
    from treeqr.operators import baselines as B

    df = uniform_matrix(spark, 300, 20, 5, partitions=3)
    cols = [f"c{i}" for i in range(20)]
    flat = df.select(*(F.get("x", F.lit(i)).alias(c) for i, c in enumerate(cols)))
    a = np.array(flat.collect())
    assert np.allclose(B.gram_sums(flat, cols), a.T @ a)
    with pytest.raises(Exception, match="null, NaN or infinite"):
        B.gram_sums(flat.withColumn("c3", F.lit(float("nan"))), cols)


def test_released_gives_native_memory_back(spark):
    """Small native blocks that are freed between others that stay: the C library keeps their pages for the JVM until told."""
    from treeqr.queries import released

    jvm = spark.sparkContext._jvm
    java = f"/proc/{jvm.java.lang.ProcessHandle.current().pid()}/status"

    def resident():
        return int(re.search(r"VmRSS:\s+(\d+)", Path(java).read_text())[1]) / 1024

    released(spark)
    blocks = [jvm.java.nio.ByteBuffer.allocateDirect(1 << 16) for _ in range(6400)]
    full = resident()
    blocks = blocks[::16]
    for _ in range(3):  # the JVM frees buffers a while after it has collected them
        released(spark)
        time.sleep(0.5)
    assert len(blocks) == 400 and full - resident() > 250


def kept_rows(spark, order: str, n: int = 3, m: int = 100):
    """``row_id, c0..`` in files of 16 rows."""
    df = uniform_matrix(spark, m, n, 4, partitions=2).select(F.expr(order).cast("bigint").alias("row_id"), *(F.get("x", F.lit(i)).alias(f"c{i}") for i in range(n)))
    return settled(df, "kept", 16)


def folders(spark):
    import os

    path = os.path.dirname(shared_path(spark, "x")).removeprefix("file:")
    return set(os.listdir(path)) if os.path.isdir(path) else set()


def test_rows_in_order_are_numbered_where_they_lie(spark):
    flat = kept_rows(spark, "row_id * 1 + if(row_id < 50, 0, 1000)")
    before = folders(spark)
    rows, m, pieces = indexed(flat, ["row_id"], pieces=True)
    assert folders(spark) == before and m == 100 and len(pieces.files) == 8
    assert [(r["row_idx"], r["row_id"]) for r in rows.orderBy("row_id").collect()] == [(i, i if i < 50 else i + 1000) for i in range(100)]
    with apart(spark):
        spans = in_spans(pieces, [0, 30, 60]).mapInArrow(lambda bs: (b.select(["row_idx"]) for b in bs), "row_idx bigint").rdd.glom().collect()
    assert [[r["row_idx"] for r in span] for span in spans] == [list(range(0, 30)), list(range(30, 60)), list(range(60, 100))]
    back = kept_rows(spark, "-row_id")
    assert [r["row_idx"] for r in indexed(back, ["row_id"])[0].orderBy("row_id").collect()] == list(range(100)) and folders(spark) > before
    assert indexed(flat.where("c0 > 0"), ["row_id"])[1] == flat.where("c0 > 0").count()  # files have more rows than these


@pytest.mark.parametrize("method", ["block_columns", "column_tree"])
def test_columns_of_rows_in_order_write_nothing(spark, method):
    from treeqr.operators import baselines as B

    flat = kept_rows(spark, "row_id", 6)
    cols, before = [f"c{i}" for i in range(6)], folders(spark)
    got = getattr(B, method)(flat, cols, ["row_id"]).dense()
    assert np.allclose(got, canonical(np.linalg.qr(np.array(flat.select(*cols).collect()), mode="r"))) and folders(spark) == before


def test_ratios_leave_one_copy(spark, monkeypatch):
    """What a method has written goes before the next one begins, and rows are kept once for all of them."""
    from treeqr import queries as own

    seen, plain = [], own.methods
    monkeypatch.setattr(own, "methods", lambda *a: {k: f for k, f in plain(*a).items() if k in ("tile", "full", "vendor")})
    monkeypatch.setattr(own, "timed", lambda f: seen.append(len(folders(spark) - before)) or (f(), 1.0)[1])
    before = folders(spark)
    own.ratios(spark, uniform_matrix(spark, 90, 3, 2, partitions=3), 3, (2,), 10)
    assert seen == [1, 1, 1] and len(folders(spark) - before) == 1
