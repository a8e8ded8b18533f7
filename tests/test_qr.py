import numpy as np
import pytest
from pyspark.sql import functions as F

from treeqr.functions.kernels import canonical
from treeqr.operators import baselines as B
from treeqr.operators import measures as M
from treeqr.operators.qr import apply_q, form_q, qr
from treeqr.operators.solve import lstsq, lstsq_by
from treeqr.operators.tree import tree_r
from treeqr.sources import conditioned_matrix, from_tiles, to_tiles, uniform_matrix, with_row_index


def dense(df, order="row_id"):
    return np.array([r["x"] for r in df.orderBy(order).collect()])


@pytest.mark.parametrize("m,n,nb,p,v", [(30, 12, 5, 2, "domain"), (30, 12, 5, 3, "full"), (22, 9, 4, 1, "tile"), (22, 9, 4, 2, "tree_sync"), (9, 14, 4, 2, "domain")])
def test_variants(spark, m, n, nb, p, v):
    df = uniform_matrix(spark, m, n, 5, partitions=3)
    a = dense(df)
    res = qr(df, variant=v, domains=p, tile=nb, inner=2)
    r = np.zeros((min(m, n), n))
    for i, j, x in res.r.collect():
        r[i, j] = x
    q = dense(form_q(res), "row_idx")
    assert np.allclose(r, canonical(np.linalg.qr(a, mode="r")))
    assert M.backward_error(a, q, r) < 1e-13 and M.orthogonality(q) < 1e-13 and M.triangular_check(r[:, : len(r)])


def test_matrix_of_the_pictures(spark):
    """6 x 3 tiles in two domains: R, and the kernels of the first and the last panel."""
    df = spark.read.parquet("/root/testdata/sf0.001/embeddings.parquet").where("vec_id < 48")
    df = df.select(F.col("vec_id").alias("row_id"), F.slice("embedding", 1, 24).cast("array<double>").alias("x"))
    for v in ("domain", "full"):
        res = qr(df, variant=v, domains=2, tile=8, inner=2)
        assert np.allclose(res.dense(), canonical(np.linalg.qr(dense(df), mode="r")))
        found = {(r["k"], r["kind"], r["i1"], r["i2"]) for r in res.factors.select("k", "kind", "i1", "i2").collect()}
        first = {x[1:] for x in found if x[0] == 0}
        if v == "domain":
            assert first == {("F", 0, -1), ("S", 0, 1), ("S", 0, 2), ("F", 3, -1), ("S", 3, 4), ("S", 3, 5), ("M", 0, 3)}
            assert {x[1:] for x in found if x[0] == 2} == {("F", 2, -1), ("F", 3, -1), ("S", 3, 4), ("S", 3, 5), ("M", 2, 3)}
        else:
            assert {x for x in first if x[0] == "M"} == {("M", 0, 1), ("M", 0, 2), ("M", 3, 4), ("M", 3, 5), ("M", 0, 3)}


def test_apply_q(spark):
    df = uniform_matrix(spark, 20, 6, 2, partitions=2)
    res = qr(df, variant="domain", domains=2, tile=4, inner=2)
    b = uniform_matrix(spark, 20, 3, 9).withColumnRenamed("row_id", "row_idx")
    back = apply_q(res, apply_q(res, b), trans=False)
    assert np.allclose(dense(back, "row_idx"), dense(b, "row_idx"))


@pytest.mark.parametrize("kw", [{}, {"domains": 4}, {"domains": 5, "arity": 3}, {"domains": 4, "arity": "flat"}, {"group": 2}])
def test_tree(spark, kw):
    df = uniform_matrix(spark, 200, 5, 3, partitions=6)
    assert np.allclose(tree_r(df, ["x"], **kw).dense(), canonical(np.linalg.qr(dense(df), mode="r")))


def test_edges(spark):
    one = spark.createDataFrame([(1.0, 2.0)], "a double, b double")
    assert np.allclose(tree_r(one).dense(), [[1, 2], [0, 0]])
    assert tree_r(one.limit(0)).r.count() == 0
    with pytest.raises(Exception, match="null, NaN or infinite"):
        tree_r(spark.createDataFrame([(None, 1.0)], "a double, b double")).r.collect()


def test_baselines_agree(spark):
    cols = ["a", "b", "c"]
    df = uniform_matrix(spark, 60, 3, 4, partitions=3).select("row_id", *(F.get("x", F.lit(i)).alias(c) for i, c in enumerate(cols)))
    want = tree_r(df, cols).dense()
    for f in (B.gram_r, B.mgs_r, B.dense_driver, B.rdd_library):
        assert np.allclose(f(df, cols).dense(), want), f.__name__
    for f in (B.column_tree, B.block_fork_join, B.block_columns):
        assert np.allclose(f(df, cols, ["row_id"]).dense(), want), f.__name__


@pytest.mark.parametrize("kind", ["householder", "givens"])
@pytest.mark.parametrize("m,p", [(23, 5), (8, 8), (9, 1), (3, 2)])
def test_column_tree(spark, kind, m, p):
    """Stages per column halve the active domains; domains that the diagonal has left are out."""
    cols = ["a", "b", "c", "d"]
    df = uniform_matrix(spark, m, 4, 6, partitions=3).select("row_id", *(F.get("x", F.lit(i)).alias(c) for i, c in enumerate(cols)))
    res = B.column_tree(df, cols, ["row_id"], p, kind)
    a = np.array([r[1:] for r in df.orderBy("row_id").collect()], float)
    want = np.zeros((4, 4))
    want[: min(m, 4)] = canonical(np.linalg.qr(a, mode="r"))
    assert np.allclose(res.dense(), want)
    loc = -(-m // p)
    assert res.meta["stages"] == [int(np.ceil(np.log2(-(-m // loc) - k // loc))) for k in range(min(m, 4))]
    with pytest.raises(ValueError, match="more domains"):
        B.column_tree(df, cols, ["row_id"], 1, kind, piece_bytes=8)


@pytest.mark.parametrize("nb", [1, 2, 3, 8])
def test_block_columns(spark, nb):
    """A reduction per column and one per panel that has columns after it."""
    cols = list("abcdefg")
    df = uniform_matrix(spark, 40, 7, 6, partitions=3).select("row_id", *(F.get("x", F.lit(i)).alias(c) for i, c in enumerate(cols)))
    res = B.block_columns(df, cols, ["row_id"], nb)
    assert np.allclose(res.dense(), tree_r(df, cols).dense())
    assert res.meta["reductions"] == 7 + -(-7 // nb) - 1


def test_stability(spark):
    df = conditioned_matrix(spark, 128, 6, 1e8)
    a = dense(df)
    res = qr(df, variant="domain", domains=4, tile=6, inner=3)
    assert M.orthogonality(dense(form_q(res), "row_idx")) < 1e-13
    assert M.orthogonality(M.gram_schmidt(a)[0]) > 1e-11


def test_least_squares(spark):
    df = uniform_matrix(spark, 300, 3, 8, partitions=4).select(*(F.get("x", F.lit(i)).alias(f"c{i}") for i in range(3)))
    df = df.withColumn("y", 2 * F.col("c0") - F.col("c1") + 0.5 * F.col("c2")).withColumn("k", F.when(F.col("c0") > 0, 1).otherwise(0))
    coef, facts = lstsq(df, ["c0", "c1", "c2"], ["y"])
    assert np.allclose([r["coef"] for r in coef.orderBy("term").collect()], [2, -1, 0.5]) and facts.first()["residual_norm"] < 1e-10
    for r in lstsq_by(df, ["k"], ["c0", "c1", "c2"], "y").collect():
        assert np.allclose(r["coef"], [2, -1, 0.5])
    with pytest.raises(ValueError):
        lstsq(df.withColumn("c1", F.col("c0")), ["c0", "c1"], ["y"])


def test_dependence_is_judged_by_the_columns_scale(spark):
    df = uniform_matrix(spark, 20000, 3, 8, partitions=8).select(*(F.get("x", F.lit(i)).alias(f"c{i}") for i in range(3)))
    df = df.withColumns({"y": F.col("c0") + F.col("c1"), "k": F.lit(1)})
    tiny = df.withColumn("c1", F.col("c1") * 1e-20)
    coef = {r["term"]: r["coef"] for r in lstsq(tiny, ["c0", "c1"], ["y"])[0].collect()}
    assert np.allclose([coef["c0"], coef["c1"] * 1e-20], 1)
    assert np.allclose(np.array(lstsq_by(tiny, ["k"], ["c0", "c1"], "y").first()["coef"]) * [1, 1e-20], 1)
    for same in ("c0 + c1", "1e6 * c0 + c1"):
        with pytest.raises(ValueError):
            lstsq(df.withColumn("c2", F.expr(same)), ["c0", "c1", "c2"], ["y"])
        assert lstsq_by(df.withColumn("c2", F.expr(same)), ["k"], ["c0", "c1", "c2"], "y").first()["coef"][2] is None


def test_tiles(spark):
    rows = with_row_index(uniform_matrix(spark, 23, 7, 1, partitions=4), ["row_id"])
    back = from_tiles(to_tiles(rows, 4, 7, 23), 4)
    assert np.array_equal(dense(back, "row_idx"), dense(rows, "row_idx"))


def test_nothing_moves_before_the_leaf(spark):
    df = spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet")
    from treeqr.functions.features import line5

    plan = tree_r(line5(df), arity=16).r._jdf.queryExecution().executedPlan().toString()
    leaf = plan[plan.rindex("MapInArrow") :]
    assert "Exchange" not in leaf and "l_comment" not in leaf
