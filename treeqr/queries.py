"""Methods, baselines, measures and workloads as queries over the given tables, beside their SQL where they have one; README
lists what is left out.

Floating results leave as rounded integers, so that the last bits of a sum, which depend on its order, don't show.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracles as O
from .functions import features as X
from .functions import sql as S
from .operators import baselines as B
from .operators import measures as M
from .operators import qr as Q
from .operators import solve as V
from .operators.tree import QRResult, tree_factors, tree_form_q, tree_r, tree_r_by, tree_stages
from .operators.waves import execute_waves
from .plans import dag as G
from .plans import plan as P
from .plans import schedule as C
from .sources import from_tiles, load, passing, released, settled, shared_path, to_tiles, uniform_matrix, with_row_index
from .streaming import RunningR, dropped_late, late_rows, running_r_by_key, session_r, windowed_r

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
F1 = list(O.LINE5)


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


def digits(c: str = "r", by: float = 1e4) -> F.Column:
    return F.round(F.col(c) * by).cast("bigint").alias("v")


def cells(r: QRResult) -> DataFrame:
    return r.r.select("i", "j", digits())


def line5(spark: SparkSession, d: str) -> DataFrame:
    return X.line5(load(spark, d, "lineitem"))


def line5_rows(spark: SparkSession, d: str) -> DataFrame:
    return line5(spark, d).select(F.array(*F1).alias("x"))


def emb(spark: SparkSession, d: str, dims: int = 64) -> DataFrame:
    return X.emb64(load(spark, d, "embeddings"), dims)


LINE_SQL = O.factor(O.LINE5, "lineitem")

# one-panel trees

for _name, _kw, _parts in (
    ("tree_r_lineitem", {"arity": 16}, None),
    ("tree_r_lineitem_p1", {"domains": 1}, None),
    ("tree_r_lineitem_p4", {"domains": 4}, 4),
    ("tree_r_lineitem_p16", {"domains": 16}, 16),
    ("tree_r_lineitem_arity4", {"domains": 16, "arity": 4}, 16),
    ("tree_r_lineitem_flat", {"domains": 6, "arity": "flat"}, 6),
    ("tree_r_lineitem_groups", {"domains": 8, "group": 4}, 8),
):

    @query(_name, LINE_SQL)
    def _tree(spark, d, kw=_kw, parts=_parts):
        """Splits are read in place; for a given number of domains rows are dealt anew first, which is only there to test it."""
        df = line5(spark, d)
        return cells(tree_r(df.repartition(parts) if parts else df, F1, **kw))


# tiled variants: one tile column on lineitem, four on embeddings

for _v, _p in (("tile", 1), ("domain", 4), ("full", 4), ("tree_sync", 4)):

    @query(f"{_v}_r_lineitem", LINE_SQL)
    def _line(spark, d, v=_v, p=_p):
        return cells(Q.qr(line5_rows(spark, d), "x", ["x"], v, p, tile=500, inner=5, want="r"))

    @query(f"gram_identity_embeddings_{_v}", O.gram_of("embedding", "embeddings", 64))
    def _gram(spark, d, v=_v, p=_p):
        return M.gram_of_r(Q.qr(emb(spark, d), variant=v, domains=p, tile=16, inner=4, want="r").r).select("i", "j", digits("g"))


@query("gram_identity_embeddings_lookahead", O.gram_of("embedding", "embeddings", 64))
def _lookahead(spark, d):
    """The next panel is factored while the rest is still being updated."""
    return M.gram_of_r(Q.qr(emb(spark, d), domains=4, tile=16, inner=4, want="r", lookahead=True).r).select("i", "j", digits("g"))


# baselines


@query("column_tree_householder_r", LINE_SQL)
def _householder(spark, d):
    return cells(B.column_tree(line5(spark, d), F1, F1))


@query("column_tree_givens_r", LINE_SQL)
def _givens(spark, d):
    return cells(B.column_tree(line5(spark, d), F1, F1, kind="givens"))


@query("block_r", LINE_SQL)
def _block(spark, d):
    return cells(B.block_fork_join(line5(spark, d), F1, F1, nb=2))


@query("block_dist_r", LINE_SQL)
def _block_dist(spark, d):
    return cells(B.block_columns(line5(spark, d), F1, F1, nb=2))


@query("dense_driver_r", LINE_SQL)
def _dense(spark, d):
    return cells(B.dense_driver(line5(spark, d), F1))


@query("gram_r", LINE_SQL)
def _gram_r(spark, d):
    return cells(B.gram_r(line5(spark, d), F1))


@query("mgs_r", LINE_SQL)
def _mgs(spark, d):
    return cells(B.mgs_r(line5(spark, d), F1))


@query("mllib_r", LINE_SQL)
def _mllib(spark, d):
    return cells(B.rdd_library(line5(spark, d), F1))


@query("tree_r_orders", O.factor(O.ORDERS10, "orders"))
def _orders(spark, d):
    return cells(tree_r(X.orders10(load(spark, d, "orders")), arity=16))


@query("star_design_r", O.factor(O.STAR, O.STAR_FROM))
def _star(spark, d):
    t = [load(spark, d, n) for n in ("lineitem", "orders", "part", "supplier", "nation", "region")]
    return cells(tree_r(X.star(*t), arity=16))


# least squares and Q

PRICE = F1[:4]


@query("lstsq_price", O.least_squares(O.LINE5, "x4", "lineitem"))
def _lstsq(spark, d):
    return V.lstsq(line5(spark, d), PRICE, ["x4"])[0].select("term", "rhs", digits("coef", 1e6))


@query("ridge_price", O.least_squares(O.LINE5, "x4", "lineitem", ridge=100.0))
def _ridge(spark, d):
    return V.lstsq(line5(spark, d), PRICE, ["x4"], ridge=100.0)[0].select("term", "rhs", digits("coef", 1e6))


_THREE = {k: O.LINE5[k] for k in F1[:3]}


@query("lstsq_multi_rhs", f"select * from ({O.least_squares({**_THREE, 'x3': O.LINE5['x3']}, 'x3', 'lineitem')}) union all select * from ({O.least_squares({**_THREE, 'x4': O.LINE5['x4']}, 'x4', 'lineitem')})")
def _multi(spark, d):
    return V.lstsq(line5(spark, d), F1[:3], ["x3", "x4"])[0].select("term", "rhs", digits("coef", 1e6))


@query("lstsq_residual_norm", f"{O.chain(O.LINE5, 'lineitem')} select 'x4' as rhs, {O.scaled('r_4_4')} as v from f")
def _residual(spark, d):
    return V.lstsq(line5(spark, d), PRICE, ["x4"])[1].select("rhs", digits("residual_norm"))


@query("qtb_lineitem", f"{O.chain(O.LINE5, 'lineitem')} " + " union all ".join(f"select {i} as i, {O.scaled(f'r_{i}_4')} as v from f" for i in range(4)))
def _qtb(spark, d):
    return tree_r(line5(spark, d), PRICE, rhs=["x4"]).r.where("j = 4 and i < 4").select("i", digits())


EYE = "select cast(i as integer) as i, cast(j as integer) as j, case when i = j then 10000 else 0 end::bigint as v from range({n}) a(i), range({n}) b(j) where i <= j"


@query("form_q_gram", EYE.format(n=64))
def _form_q(spark, d):
    res = Q.qr(emb(spark, d), variant="domain", domains=2, tile=16, inner=4)
    return M.gram_frame(Q.form_q(res)).select("i", "j", digits("g"))


@query("apply_q_roundtrip", "select vec_id as row_idx, 0::bigint as v from embeddings")
def _roundtrip(spark, d):
    """Q Q'b - b on all rows and columns; zero to four places."""
    x = emb(spark, d)
    res = Q.qr(x, variant="full", domains=2, tile=16, inner=4)
    b = x.select(F.col("row_id").alias("row_idx"), "x")
    back = Q.apply_q(res, Q.apply_q(res, b), trans=False).withColumnRenamed("x", "y")
    return b.join(back, "row_idx").select("row_idx", F.round(F.array_max(F.zip_with("x", "y", lambda s, t: F.abs(s - t))) * 1e4).cast("bigint").alias("v"))


@query("tree_form_q_gram", EYE.format(n=64))
def _tree_q(spark, d):
    """Q of the tall path, from factors that one scan has left."""
    return M.gram_frame(tree_form_q(tree_factors(emb(spark, d), ["x"], "row_id", arity=4, batch=128))).select("i", "j", digits("g"))


@query("tree_q_times_r", f"select vec_id as row_id, {O.scaled('list_sum(embedding::double[])', '1e6')} as v from embeddings")
def _tree_qr(spark, d):
    """Q R gives back the rows: their sums."""
    res = tree_factors(emb(spark, d), ["x"], "row_id", arity=2, batch=100)
    sums = res.dense().sum(1)
    total = F.aggregate(F.zip_with("x", F.array(*map(F.lit, sums.tolist())), lambda a, b: a * b), F.lit(0.0), lambda a, b: a + b)
    return tree_form_q(res).select(F.col("key").alias("row_id"), F.round(total * 1e6).cast("bigint").alias("v"))


@query("reloaded_roundtrip", "select vec_id as row_idx, 0::bigint as v from embeddings")
def _reloaded(spark, d):
    """As ``apply_q_roundtrip``, with factors that were saved and read again."""
    path = shared_path(spark, "saved")
    x = emb(spark, d)
    Q.save_result(Q.qr(x, variant="domain", domains=4, tile=32, inner=8), path)
    res = Q.load_result(spark, path)
    b = x.select(F.col("row_id").alias("row_idx"), F.slice("x", 1, 8).alias("x"))
    back = Q.apply_q(res, Q.apply_q(res, b), trans=False).withColumnRenamed("x", "y")
    return b.join(back, "row_idx").select("row_idx", F.round(F.array_max(F.zip_with("x", "y", lambda s, t: F.abs(s - t))) * 1e4).cast("bigint").alias("v"))


@query("tree_stages_lineitem", "with g as (" + " union all ".join(f"select {i} as i, {j} as j, {O.scaled(f'sum(({list(O.LINE5.values())[i]})::double * ({list(O.LINE5.values())[j]})::double)', '1e2')} as v from lineitem" for i in range(5) for j in range(i, 5)) + ") select stage::integer as stage, cast(4 // (1 << stage) as bigint) as triangles, i, j, v from range(3) t(stage), g")
def _stages_by_picture(spark, d):
    """Four domains and two stages: at every stage the triangles' products add up to those of the matrix."""
    levels = tree_stages(line5(spark, d).repartition(4), F1)
    cells_of = F.posexplode(F.flatten(F.col("products"))).alias("at", "x")
    each = levels.select("stage", "p", cells_of).groupBy("stage", "at").agg(F.count("*").alias("triangles"), F.sum("x").alias("x"))
    wide = each.select("stage", "triangles", F.floor(F.col("at") / 5).cast("int").alias("i"), (F.col("at") % 5).cast("int").alias("j"), F.round(F.col("x") * 1e2).cast("bigint").alias("v"))
    return wide.where("i <= j")


@query("orthonormalise_gram", EYE.format(n=64))
def _ortho(spark, d):
    return M.gram_frame(V.orthonormalise(emb(spark, d))).select("i", "j", digits("g"))


@query("indirect_q_gram", EYE.format(n=64))
def _indirect(spark, d):
    x = emb(spark, d)
    return M.gram_frame(Q.indirect_q(x, tree_r(x, ["x"]).dense())).select("i", "j", digits("g"))


@query("solve_square", "select 'c' || i as term, 'y' as rhs, (1000000 * (i + 1))::bigint as v from range(64) t(i)")
def _solve(spark, d):
    """A square system, the products of the columns of all embeddings, whose solution is 1, 2, ..., 64."""
    g = M.gram_frame(emb(spark, d))
    every = g.unionByName(g.where("i < j").select(F.col("j").alias("i"), F.col("i").alias("j"), "g"))
    rows = every.groupBy("i").agg(F.array_sort(F.collect_list(F.struct("j", "g"))).alias("x"))
    cols = [f"c{j}" for j in range(64)]
    x = rows.select(*(F.get("x", F.lit(j))["g"].alias(c) for j, c in enumerate(cols)))
    y = sum((F.col(c) * (j + 1.0) for j, c in enumerate(cols)), F.lit(0.0))
    return V.solve(settled(x.withColumn("y", y), "square"), cols, ["y"]).select("term", "rhs", digits("coef", 1e6))


# grouped

SCALE = 7919.0  # a prime: group means of numbers with few decimals don't fall on the middle between two integers
USER = {"x0": "1.0::double", "x1": "value / 100", "x2": "(props->>'$.k')::double / 100"}


def user_terms(spark: SparkSession, d: str) -> DataFrame:
    e = load(spark, d, "events")
    return e.select("user_id", "ts", "event_id", F.lit(1.0).alias("x0"), (F.col("value") / 100).alias("x1"), (X.json_number("props", "$.k") / 100).alias("x2"))


def whole(x: F.Column) -> F.Column:
    """The nearest integer. A mean over a square number of rows can lie on the middle between two, but for the last bits of a
    sum: the seventh decimal decides first, so the middle goes up, whatever the order of rows was."""
    return F.round(F.round(x, 7)).cast("bigint")


def by_key(df: DataFrame, n: int, keys: list[str]) -> DataFrame:
    at = F.posexplode("r").alias("at", "x")
    return df.select(*keys, "n", at).select(*keys, "n", "at", whole(F.col("x") * SCALE).alias("v"))


def by_key_sql(terms: dict[str, str], source: str, keys: list[str]) -> str:
    n = len(terms)
    pairs = [(i, j) for i in range(n) for j in range(i, n)]
    k = ", ".join(keys)
    return O.chain(terms, source, keys) + "\n" + "\nunion all ".join(f"select {k}, n, {at} as at, {O.scaled(f'r_{i}_{j}', str(SCALE))} as v from f" for at, (i, j) in enumerate(pairs))


@query("tree_r_by_user", by_key_sql(USER, "events", ["user_id"]))
def _by_user(spark, d):
    return by_key(tree_r_by(user_terms(spark, d), ["user_id"], ["x0", "x1", "x2"]), 3, ["user_id"])


@query("tree_r_by_supplier", by_key_sql(O.LINE5, "lineitem", ["l_suppkey"]))
def _by_supplier(spark, d):
    li = load(spark, d, "lineitem")
    x = li.select("l_suppkey", F.lit(1.0).alias("x0"), (F.col("l_quantity") / 50).alias("x1"), (10 * F.col("l_discount")).alias("x2"), (10 * F.col("l_tax")).alias("x3"), (F.col("l_extendedprice") / 1e5).alias("x4"))
    return by_key(tree_r_by(x, ["l_suppkey"], F1), 5, ["l_suppkey"])


@query("slope_by_user", "select user_id, count(*) as n, cast(round(regr_slope(value / 100, (props->>'$.k')::double / 100) * 1e6) as bigint) as slope, cast(round(regr_intercept(value / 100, (props->>'$.k')::double / 100) * 1e6) as bigint) as intercept from events group by user_id")
def _slope(spark, d):
    fit = V.lstsq_by(user_terms(spark, d), ["user_id"], ["x0", "x2"], "x1")
    return fit.select("user_id", "n", F.round(F.get("coef", F.lit(1)) * 1e6).cast("bigint").alias("slope"), F.round(F.get("coef", F.lit(0)) * 1e6).cast("bigint").alias("intercept"))


# plans, graphs, schedules


def rows_of(spark: SparkSession, d: str, name: str, column: str) -> int:
    """How many rows of a table have a value in a column."""
    return load(spark, d, name).agg(F.count(column)).first()[0]


def line_rows(spark: SparkSession, d: str) -> int:
    return rows_of(spark, d, "lineitem", "l_extendedprice")


def laid(m: int, mt: int, nt: int, p: int, variant: str = "domain") -> P.Layout:
    """``m`` rows in tiles of such an order that there are ``mt`` tile rows."""
    nb = -(-m // mt)
    return P.Layout(-(-m // nb), nt, p, variant)


def beside_rows(sql: str) -> str:
    return f"select t.m, q.* from (select count(l_extendedprice)::bigint as m from lineitem) t, ({sql}) q"


def with_rows(df: DataFrame, m: int) -> DataFrame:
    return df.select(F.lit(m).cast("bigint").alias("m"), "*")


GRID = ((3, 3, 1), (5, 5, 1), (6, 3, 2), (7, 3, 3), (9, 5, 2), (16, 2, 8), (32, 4, 16), (3, 5, 2))

for _v in ("tile", "domain", "full"):

    @query(f"task_counts_{_v}", O.counts_by_formula(32, 4, 1 if _v == "tile" else 16, _v))
    def _counts(spark, d, v=_v):
        return G.task_frame(spark, P.Layout(32, 4, 1 if v == "tile" else 16, v)).groupBy("kind").agg(F.count("*").alias("n"))


CUBE = "with ks as (select range as k from range(4)), d as (select k, 16 - k // 2 as d, 32 - k as r, 3 - k as u from ks), c as (" + " union all ".join(f"select '{kind}' as kind, k, {e} as n, {w} as w from d" for kind, e, w in (("F", "d", 4), ("S", "r - d", 6), ("M", "d - 1", 2), ("FU", "d * u", 6), ("SU", "(r - d) * u", 12), ("MU", "(d - 1) * u", 6))) + ") select coalesce(kind, 'all') as kind, coalesce(k, -1)::integer as k, sum(n)::bigint as n, sum(n * w)::bigint as work from c where n > 0 group by cube (kind, k)"


@query("task_counts_cube", CUBE)
def _cube(spark, d):
    cube = G.task_frame(spark, P.Layout(32, 4, 16)).cube("kind", "k").agg(F.count("*").alias("n"), F.sum("weight").alias("work"))
    return cube.select(F.coalesce("kind", F.lit("all")).alias("kind"), F.coalesce("k", F.lit(-1)).alias("k"), "n", "work")


def panel_steps(spark: SparkSession, lay: P.Layout, k: int) -> DataFrame:
    return spark.createDataFrame([(kind, a, b) for kind, a, b, _ in P.steps(lay, k)], "kind string, i1 int, i2 int")


@query("panel_steps_3x3", "select 'F' as kind, 0 as i1, -1 as i2 union all select 'S', 0, i::integer from range(1, 3) t(i)")
def _steps3(spark, d):
    return panel_steps(spark, P.Layout(3, 3, 1, "tile"), 0)


_DOMAINS = "with d as (select range as p, greatest({k}, range * 3) as head from range({k} // 3, 2)) select 'F' as kind, head::integer as i1, -1 as i2 from d union all select 'S', head::integer, i::integer from d, range(6) t(i) where i > head and i < (p + 1) * 3 union all select 'M', min(head)::integer, max(head)::integer from d having count(*) = 2"


@query("panel_steps_6x3_first", _DOMAINS.format(k=0))
def _steps6(spark, d):
    return panel_steps(spark, P.Layout(6, 3, 2), 0)


@query("panel_steps_6x3_last", _DOMAINS.format(k=2))
def _steps6_last(spark, d):
    return panel_steps(spark, P.Layout(6, 3, 2), 2)


@query("panel_steps_6x3_full", "select 'F' as kind, i::integer as i1, -1 as i2 from range(6) t(i) union all select 'M', (3 * p)::integer, (3 * p + q)::integer from range(2) a(p), range(1, 3) b(q) union all select 'M', 0, 3")
def _steps6_full(spark, d):
    return panel_steps(spark, P.Layout(6, 3, 2, "full"), 0)


@query("merge_pairs", "with s as (select range + 1 as stage from range(4)), t as (select stage, range as top from s, range(11)) select cast(stage as integer) as stage, cast(top as integer) as top, cast(top + (1 << (stage - 1)) as integer) as bottom from t where top % (1 << stage) = 0 and top + (1 << (stage - 1)) < 11")
def _pairs(spark, d):
    S.register(spark)
    return spark.sql("select stage, top, bottom from qr_pairs(11, 2)")


@query("merge_stages", "select cast(d as integer) as d, cast(ceil(round(log2(d), 9)) as integer) as stages from range(1, 65) t(d)")
def _stages(spark, d):
    return spark.createDataFrame([(x, P.merge_stages(x)) for x in range(1, 65)], "d int, stages int")


@query("active_domains", beside_rows("select cast(k as integer) as k, cast(8 - k // 2 as integer) as n, cast(k as integer) as root_row from range(4) t(k)"))
def _active(spark, d):
    m = line_rows(spark, d)
    lay = laid(m, 16, 4, 8)
    return with_rows(spark.createDataFrame([(k, len(lay.active(k)), lay.heads(k)[0]) for k in range(lay.panels)], "k int, n int, root_row int"), m)


@query("dag_profile")
def _dag(spark, d):
    m = line_rows(spark, d)
    rows = [(mt, nt, p, v, *map(int, G.dag_profile(laid(m, mt, nt, p, v)).values())) for mt, nt, p in GRID for v in ("domain", "full")]
    return with_rows(spark.createDataFrame(rows, "mt int, nt int, p int, variant string, tasks int, edges int, depth int, weighted_depth int, level_width int, width int, work int"), m)


TILE_EDGES = """with recursive ks as (select range as k from range(5)),
t as (select 'F' as kind, k, k as i, k as j from ks union all select 'FU', a.k, a.k, b.k from ks a, ks b where b.k > a.k
    union all select 'S', a.k, b.k, a.k from ks a, ks b where b.k > a.k union all select 'SU', a.k, b.k, c.k from ks a, ks b, ks c where b.k > a.k and c.k > a.k),
e as (select a.kind as k1, a.k as p1, a.i as i1, a.j as j1, b.* from t a, t b where
    (a.kind = 'SU' and a.k = b.k - 1 and a.i = b.i and a.j = b.j)
    or (a.kind = 'F' and a.k = b.k and (b.kind = 'FU' or b.kind = 'S' and b.i = b.k + 1))
    or (a.kind = 'S' and a.k = b.k and (b.kind = 'S' and b.i = a.i + 1 or b.kind = 'SU' and b.i = a.i))
    or (a.kind = 'FU' and a.k = b.k and b.kind = 'SU' and b.i = b.k + 1 and b.j = a.j)
    or (a.kind = 'SU' and a.k = b.k and b.kind = 'SU' and b.i = a.i + 1 and b.j = a.j)),
d as (select kind, k, i, j, 1 as depth from t union select e.kind, e.k, e.i, e.j, d.depth + 1 from d join e on e.k1 = d.kind and e.p1 = d.k and e.i1 = d.i and e.j1 = d.j)"""


@query("dag_levels_tile", beside_rows(TILE_EDGES + ", l as (select kind, k, i, j, max(depth) as depth from d group by all) select depth::integer as depth, count(*) as n from l group by depth"))
def _levels(spark, d):
    """How many tasks of the 5 x 5 graph have which depth; the SQL derives the edges from the method, not from accesses."""
    m = line_rows(spark, d)
    todo = P.tasks(laid(m, 5, 5, 1, "tile"))
    return with_rows(spark.createDataFrame([(int(x),) for x in G.depths(len(todo), G.edges_of(todo))], "depth int").groupBy("depth").agg(F.count("*").alias("n")), m)


# tasks of the sequential panel are all (k, i, j) with i, j >= k, issued in this order; edges follow from what they touch
ONE_DOMAIN = ((3, 3), (5, 5), (16, 2), (6, 4), (3, 5))
ACCESS_EDGES = f"""with recursive shapes as (select * from (values {', '.join(map(str, ONE_DOMAIN))}) t(mt, nt)),
t as (select mt, nt, k, i, j, row_number() over (partition by mt, nt order by k, i, j) - 1 as task from shapes, range(16) a(k), range(16) b(i), range(16) c(j) where k < least(mt, nt) and i >= k and i < mt and j >= k and j < nt),
raw as (select mt, nt, task, unnest(case when i = k and j = k then [(k, k, 'U', 'w'), (k, k, 'L', 'w')]
    when j = k then [(k, k, 'U', 'w'), (i, k, 'U', 'w'), (i, k, 'L', 'w')]
    when i = k then [(k, k, 'L', 'r'), (k, j, 'U', 'w'), (k, j, 'L', 'w')]
    else [(i, k, 'U', 'r'), (i, k, 'L', 'r'), (k, j, 'U', 'w'), (k, j, 'L', 'w'), (i, j, 'U', 'w'), (i, j, 'L', 'w')] end) as x from t),
flat as (select mt, nt, task, h, x[1] as r, x[2] as c, case when h then x[3] else '*' end as half, max(x[4]) as mode from raw, (values (true), (false)) u(h) group by all),
seen as (select *, last_value(case when mode = 'w' then task end ignore nulls) over (partition by mt, nt, h, r, c, half order by task rows between unbounded preceding and 1 preceding) as before,
    first_value(case when mode = 'w' then task end ignore nulls) over (partition by mt, nt, h, r, c, half order by task rows between 1 following and unbounded following) as after from flat),
e as (select distinct mt, nt, h, before as src, task as dst from seen where before is not null union select distinct mt, nt, h, task, after from seen where mode = 'r' and after is not null),
d as (select mt, nt, h, task, 1 as depth from t, (values (true), (false)) u(h) union select e.mt, e.nt, e.h, e.dst, d.depth + 1 from d join e on e.mt = d.mt and e.nt = d.nt and e.h = d.h and e.src = d.task),
deep as (select mt, nt, h, max(depth) as depth from d group by all), edges as (select mt, nt, h, count(*) as edges from e group by all), tasks as (select mt, nt, count(*) as tasks from t group by all)
select mt::integer as mt, nt::integer as nt, h as half_tiles, tasks::bigint as tasks, edges::bigint as edges, depth::integer as depth from deep join edges using (mt, nt, h) join tasks using (mt, nt)"""


@query("dag_edges", beside_rows(ACCESS_EDGES))
def _edges(spark, d):
    """Tasks, edges and depth of graphs of one domain, with half and with whole tiles; edges by window functions over accesses."""
    m, out = line_rows(spark, d), None
    for mt, nt in ONE_DOMAIN:
        for half in (True, False):
            lay = laid(m, mt, nt, 1, "tile")
            depth = int(max(G.depths(len(todo := P.tasks(lay)), G.edges_of(todo, half))))
            one = G.edge_frame(G.access_frame(spark, lay, half)).agg(F.count("*").alias("edges"))
            one = one.select(F.lit(mt).alias("mt"), F.lit(nt).alias("nt"), F.lit(half).alias("half_tiles"), F.lit(len(todo)).cast("bigint").alias("tasks"), "edges", F.lit(depth).alias("depth"))
            out = one if out is None else out.unionByName(one)
    return with_rows(out, m)


@query("dag_half_vs_whole_tile")
def _half(spark, d):
    m = line_rows(spark, d)
    rows = [(p, h, *map(int, G.dag_profile(laid(m, 16, 2, p), h).values())) for p in (1, 8, 16) for h in (True, False)]
    return with_rows(spark.createDataFrame(rows, "p int, half_tiles boolean, tasks int, edges int, depth int, weighted_depth int, level_width int, width int, work int"), m)


@query("schedule_faults", "select unnest(['static', 'fifo', 'critical', 'kernel_class', 'outdegree']) as schedule, 0::bigint as n")
def _faults(spark, d):
    rows = [("static", sum(C.faults(lay, C.static_schedule(lay, 8)) for lay in map(lambda g: P.Layout(*g), GRID)))]
    rows += [(pol, sum(C.faults(P.Layout(*g), C.dynamic_schedule(P.Layout(*g), 8, pol)) for g in GRID)) for pol in C.POLICIES]
    return spark.createDataFrame(rows, "schedule string, n bigint")


@query("static_plan_5x5")
def _static(spark, d):
    S.register(spark)
    return spark.sql("select * from static_plan(5, 5, 8)")


SHAPES = ((16, 2, 8), (32, 4, 8), (32, 2, 16), (32, 4, 16), (32, 16, 16), (8, 8, 16), (16, 16, 8))


@query("makespan_by_domains")
def _makespans(spark, d):
    """One simulation per row, in parallel."""
    grid = [(mt, nt, p, w) for mt, nt, w in SHAPES for p in (1, 2, 4, 8, 16, 32) if p <= mt]

    def run(frames):
        import pandas as pd

        for f in frames:
            out = []
            for mt, nt, p, w in f[["mt", "nt", "p", "workers"]].itertuples(index=False):
                lay = P.Layout(int(mt), int(nt), int(p))
                i = C.idle_profile(C.dynamic_schedule(lay, int(w)), int(w))
                out.append((mt, nt, p, w, int(i["makespan"]), int(i["busy"]), int(i["inactive"]), round(i["efficiency"], 3)))
            yield pd.DataFrame(out, columns=["mt", "nt", "p", "workers", "makespan", "work", "inactive", "efficiency"])

    frame = spark.createDataFrame(grid, "mt int, nt int, p int, workers int").repartition(8)
    return frame.mapInPandas(run, "mt int, nt int, p int, workers int, makespan int, work int, inactive int, efficiency double")


def simulated(spark: SparkSession, grid: list[tuple], columns: str, run: Callable) -> DataFrame:
    """``run`` over each row of a grid, one simulation per task."""
    frame = spark.createDataFrame(grid, columns).repartition(len(grid))
    names = [c.split()[0] for c in columns.split(", ")]

    def each(frames):
        import pandas as pd

        for f in frames:
            yield pd.DataFrame([(*map(int, row), *run(*map(int, row))) for row in f[names].itertuples(index=False)])

    return frame, each


@query("square_efficiency", "select o::integer as matrix_order, c::integer as cores, true as plausible from (values (500), (1000), (2000), (4000), (8000)) t(o), (values (2), (4), (8), (16), (32)) u(c)")
def _square(spark, d):
    """Efficiency of the sequential panel on squares by order and cores, in the weighted model, is never above what the critical
    path allows. The figures themselves are in ``square_efficiency_rates``."""
    return efficiencies(spark).select("matrix_order", "cores", (F.col("efficiency") <= F.least(F.lit(1.0), F.col("work") / (F.col("critical") * F.col("cores"))) + 1e-9).alias("plausible"))


def efficiencies(spark: SparkSession) -> DataFrame:
    def run(order, w):
        t = -(-order // 200)
        lay = P.Layout(t, t, 1, "tile")
        i = C.idle_profile(C.dynamic_schedule(lay, w), w)
        critical = max(G.depths(len(todo := P.tasks(lay)), G.edges_of(todo), [x.weight for x in todo]))
        return float(i["efficiency"]), float(i["busy"]), float(critical)

    frame, each = simulated(spark, [(o, w) for o in (500, 1000, 2000, 4000, 8000) for w in (2, 4, 8, 16, 32)], "matrix_order int, cores int", run)

    def named(frames):
        for f in each(frames):
            yield f.set_axis(["matrix_order", "cores", "efficiency", "work", "critical"], axis=1)

    return frame.mapInPandas(named, "matrix_order int, cores int, efficiency double, work double, critical double")


@query("square_efficiency_rates")
def _square_rates(spark, d):
    return efficiencies(spark).select("matrix_order", "cores", F.round("efficiency", 2).alias("efficiency"))


BOUNDS = "with g as (select * from (values " + ", ".join(f"({mt}, {nt}, {w})" for mt, nt, w in SHAPES) + ") t(mt, nt, workers), (values (1), (2), (4), (8), (16), (32)) u(p) where p <= mt) select mt, nt, p, workers, cast(6 * mt * nt * nt - 2 * nt * nt * nt as integer) as work, true as within_bounds from g"


@query("makespan_within_bounds", BOUNDS)
def _bounds(spark, d):
    """Every schedule's length lies between its two lower bounds (critical path, work over workers) and their sum; the work
    is the closed form."""
    grid = [(mt, nt, p, w) for mt, nt, w in SHAPES for p in (1, 2, 4, 8, 16, 32) if p <= mt]

    def run(mt, nt, p, w):
        lay = P.Layout(mt, nt, p)
        todo = P.tasks(lay)
        work, path = sum(t.weight for t in todo), max(G.depths(len(todo), G.edges_of(todo), [t.weight for t in todo]))
        span = C.makespan(C.dynamic_schedule(lay, w))
        return work, bool(max(path, work / w) <= span <= path + work / w)

    frame, each = simulated(spark, grid, "mt int, nt int, p int, workers int", run)

    def named(frames):
        for f in each(frames):
            yield f.set_axis(["mt", "nt", "p", "workers", "work", "within_bounds"], axis=1)

    return frame.mapInPandas(named, "mt int, nt int, p int, workers int, work int, within_bounds boolean")


@query("published_trends", "select * from (values ('tall: best P is 32', true), ('tall: over 3 times P=1', true), ('two tile columns: widths 3 and 16', true), ('square of 32 x 32: P=1 within 1 percent of the best', true), ('traces: idle workers at P=1, fewer at P=8', true)) t(claim, holds)")
def _trends(spark, d):
    """What the simulated runs must show, by claim."""
    tall = {p: C.makespan(C.dynamic_schedule(P.Layout(32, 2, p), 16)) for p in (1, 2, 4, 8, 16, 32)}
    square = {p: C.makespan(C.dynamic_schedule(P.Layout(32, 32, p), 16)) for p in (1, 16)}
    idle = {p: C.idle_profile(C.dynamic_schedule(P.Layout(16, 2, p), 8), 8) for p in (1, 8)}
    rows = [
        ("tall: best P is 32", min(tall, key=tall.get) == 32),
        ("tall: over 3 times P=1", tall[1] / min(tall.values()) > 3),
        ("two tile columns: widths 3 and 16", (G.dag_profile(P.Layout(16, 2, 1))["width"], G.dag_profile(P.Layout(16, 2, 8))["width"]) == (3, 16)),
        ("square of 32 x 32: P=1 within 1 percent of the best", square[1] <= 1.01 * min(square.values())),
        ("traces: idle workers at P=1, fewer at P=8", idle[1]["inactive"] >= 2 and idle[8]["inactive"] < idle[1]["inactive"]),
    ]
    return spark.createDataFrame(rows, "claim string, holds boolean")


@query("idle_profile_16x2")
def _idle(spark, d):
    m = line_rows(spark, d)
    rows = [(p, *map(float, C.idle_profile(C.dynamic_schedule(laid(m, 16, 2, p), 8), 8).values())) for p in (1, 8, 16)]
    return with_rows(spark.createDataFrame(rows, "p int, makespan double, busy double, idle double, inactive double, imbalance double, efficiency double"), m)


@query("dynamic_trace_16x2")
def _trace(spark, d):
    m = line_rows(spark, d)
    rows = [(p, s.worker, s.task_id, float(s.t0), float(s.t1)) for p in (1, 8, 16) for s in C.dynamic_schedule(laid(m, 16, 2, p), 8)]
    return with_rows(spark.createDataFrame(rows, "p int, worker int, task_id int, t0 double, t1 double"), m)


@query("flops_table", "select m::bigint as m, n::bigint as n, cast(round(2.0::double * m * n * n - 2.0::double * n * n * n / 3) as bigint) as flops, cast(round(2.0::double * m * n * n - 2.0::double * n * n / 3) as bigint) as literal_flops from (select count(l_extendedprice) as m, unnest([5, 20, 40, 200]) as n from lineitem union all select count(o_totalprice), 10 from orders) t")
def _flops(spark, d):
    """Of the tables' matrices, as wide as the measured runs take them, and of one tile column."""
    shapes = [(line_rows(spark, d), n) for n in (5, 20, 40, 200)] + [(rows_of(spark, d, "orders", "o_totalprice"), 10)]
    rows = [(m, n, round(M.standard_flops(m, n)), round(M.standard_flops(m, n, True))) for m, n in shapes]
    return spark.createDataFrame(rows, "m bigint, n bigint, flops bigint, literal_flops bigint")


@query("actual_work", beside_rows("select p::integer as p, variant, cast(6 * 32 * 4 * 4 - 2 * 4 * 4 * 4 as bigint) as work from (values (1, 'domain'), (4, 'domain'), (16, 'domain'), (32, 'domain'), (16, 'full')) t(p, variant)"))
def _work(spark, d):
    """Leading flops don't depend on domains or variant."""
    m = line_rows(spark, d)
    rows = [(p, v, sum(P.WEIGHTS[k] * n for k, n in P.task_counts(laid(m, 32, 4, p, v)).items())) for p, v in ((1, "domain"), (4, "domain"), (16, "domain"), (32, "domain"), (16, "full"))]
    return with_rows(spark.createDataFrame(rows, "p int, variant string, work bigint"), m)


@query("merge_traffic", "with g as (select * from (values (1), (2), (4), (8), (16)) t(p)), k as (select range as k from range(4)) select p::integer as p, cast(sum((p - k // (32 // p) - 1) * (200 * 201 // 2 + (3 - k) * 40000) * 8) as bigint) as bytes from g, k group by p")
def _traffic(spark, d):
    return spark.createDataFrame([(p, M.merge_traffic(P.Layout(32, 4, p), 200)) for p in (1, 2, 4, 8, 16)], "p int, bytes bigint")


def _costs_sql(p: int, v: str, barriers: int) -> str:
    c = "(" + O.counts_by_formula(32, 4, p, "full" if v == "full" else "domain") + ")"
    w = "case kind " + " ".join(f"when '{k}' then {x}" for k, x in P.WEIGHTS.items()) + " end"
    touched = "case kind when 'F' then 1 when 'SU' then 3 when 'MU' then 3 else 2 end"
    one = "length(kind) = 1"
    return f"select {p} as p, '{v}' as variant, {p} as panel_parallelism, {barriers} as barriers, sum(n * {touched})::integer as tile_touches, round(sum(n * {w}) filter ({one}) * 10000.0 / sum(n * {w}))::bigint as panel_share, (sum(n) filter ({one}) * 200 * 40)::bigint as t_doubles, round(sum(n * {w}) * 8000000.0 / 3 + sum(n) filter ({one}) * 1600000)::bigint as flops from {c}"


@query("cost_measures", beside_rows(" union all ".join(f"select * from ({_costs_sql(*x)})" for x in ((1, "domain", 0), (16, "domain", 0), (32, "full", 0), (16, "tree_sync", 8)))))
def _costs(spark, d):
    m, rows = line_rows(spark, d), []
    for p, v in ((1, "domain"), (16, "domain"), (32, "full"), (16, "tree_sync")):
        lay = laid(m, 32, 4, p, v)
        rows.append((p, v, M.panel_parallelism(lay, 0), M.barriers(lay), M.tile_touches(lay), round(M.panel_share(lay) * 1e4), M.factor_storage(lay, 200, 40), round(sum(M.actual_flops(lay, 200, 40).values()))))
    return with_rows(spark.createDataFrame(rows, "p int, variant string, panel_parallelism int, barriers int, tile_touches int, panel_share bigint, t_doubles bigint, flops bigint"), m)


CHOICES = """with c as (select m::bigint as m, n::bigint as n, cores::integer as cores, greatest(8, least(200, n)) as nb from (select count(l_extendedprice) as m, unnest([5, 200, 400]) as n, 16 as cores from lineitem union all select count(o_totalprice), 3200, 16 from orders union all select count(c_acctbal), 6400, 16 from customer) t),
t as (select *, (m + nb - 1) // nb as mt, (n + nb - 1) // nb as nt, m * n * 8 // 268435456 as splits from c)
select m, n, cores, case when nt = 1 or m * n * 8 > 64 * 268435456::bigint then 'tree_panel' else 'domain' end as variant,
    cast(case when nt = 1 or m * n * 8 > 64 * 268435456::bigint then greatest(1, splits) when mt <= nt and mt > 16 then 1 else pow(2, floor(log2(least(mt, 2 * cores)))) end as bigint) as p from t"""


@query("choose_plan", CHOICES)
def _choices(spark, d):
    return _choose(spark, d).select("m", "n", "cores", "variant", "p")


@query("choose_plan_reasons")
def _choose(spark, d):
    """For the tables' rows and ever more columns, up to more than a small table has rows."""
    rows, line = [], line_rows(spark, d)
    for m, n, cores in ((line, 5, 16), (line, 200, 16), (line, 400, 16), (rows_of(spark, d, "orders", "o_totalprice"), 3200, 16), (rows_of(spark, d, "customer", "c_acctbal"), 6400, 16)):
        c = M.choose(m, n, cores)
        rows.append((m, n, cores, c["variant"], c["P"], c["arity"], c["nb"], c["reason"]))
    return spark.createDataFrame(rows, "m bigint, n bigint, cores int, variant string, p bigint, arity int, nb int, reason string")


@query("stability_sweep")
def _sweep(spark, d):
    return M.stability_sweep(spark)


@query("tune_embeddings")
def _tune(spark, d):
    return M.tune(emb(spark, d), [(16, 4, 1), (16, 4, 4), (32, 8, 4)])


# sources


@query("tiles_roundtrip", "select vec_id as row_idx, cast(round(list_sum(embedding::double[]) * 1e6) as bigint) as v from embeddings")
def _tiles(spark, d):
    rows = with_row_index(emb(spark, d).repartition(5), ["row_id"])
    back = from_tiles(to_tiles(rows, 24, 64, 0), 24)
    return back.select("row_idx", F.round(F.aggregate("x", F.lit(0.0), lambda a, b: a + b) * 1e6).cast("bigint").alias("v"))


@query("uniform_matrix_stats", "select j::integer as j, 10000::bigint as n, true as like_uniform, true as same_in_any_partitioning from range(8) t(j)")
def _uniform(spark, d):
    """Mean, variance and bounds of a generated matrix; entries are the same in one partition and in seven."""

    def stats(parts: int) -> DataFrame:
        x = uniform_matrix(spark, 10_000, 8, seed=3, partitions=parts).select("row_id", F.posexplode("x").alias("j", "v"))
        return x.groupBy("j").agg(F.count("*").alias("n"), F.avg("v").alias("mean"), F.var_samp("v").alias("var"), F.min("v").alias("low"), F.max("v").alias("high"), F.bit_xor(F.xxhash64("row_id", "v")).alias("all"))

    like = (F.abs("mean") < 0.03) & (F.abs(F.col("var") - 1 / 3) < 0.02) & (F.col("low") >= -1) & (F.col("high") < 1)
    other = stats(7).select("j", F.col("all").alias("again"))
    return stats(1).join(other, "j").select("j", "n", like.alias("like_uniform"), (F.col("all") == F.col("again")).alias("same_in_any_partitioning"))


# functions for SQL


@query("qr_r_sql", by_key_sql(O.LINE5, "lineitem", ["l_suppkey"]))
def _qr_r(spark, d):
    """The aggregate, called from SQL text; its first entry is the root of the number of rows."""
    S.register(spark)
    load(spark, d, "lineitem").createOrReplaceTempView("treeqr_lineitem")
    terms = "1D, cast(l_quantity as double) / 50, 10 * cast(l_discount as double), 10 * cast(l_tax as double), cast(l_extendedprice as double) / 1e5"
    out = spark.sql(f"select l_suppkey, qr_r(array({terms})) as r from treeqr_lineitem group by l_suppkey")
    return by_key(out.withColumn("n", F.round(F.col("r")[0] * F.col("r")[0]).cast("bigint")), 5, ["l_suppkey"])


@query("vector_functions", "select vec_id, cast(round(list_dot_product(e, e) * 1e6) as bigint) as dotted, cast(round(sqrt(list_dot_product(e, e)) * 1e6) as bigint) as length, cast(round((e[1] + 2 * e[2]) * 1e6) as bigint) as moved, cast(round((0.6 * e[1] + 0.8 * e[2]) * 1e6) as bigint) as turned, cast(round(e[1] * e[2] * 1e6) as bigint) as crossed, cast(round((e[1] - e[2] / 4) / 2 * 1e6) as bigint) as solved from (select vec_id, embedding::double[] as e from embeddings)")
def _vectors(spark, d):
    S.register(spark)
    x = load(spark, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("e"))
    x.createOrReplaceTempView("treeqr_vectors")
    six = lambda c: f"cast(round(({c}) * 1e6) as bigint)"
    return spark.sql(f"""select vec_id, {six('vec_dot(e, e)')} as dotted, {six('vec_norm(e)')} as length,
        {six('vec_axpy(2D, slice(e, 2, 1), slice(e, 1, 1))[0]')} as moved, {six('vec_rotate(slice(e, 1, 1), slice(e, 2, 1), 0.6D, 0.8D).top[0]')} as turned,
        {six('vec_outer(e, e)[0][1]')} as crossed, {six('vec_back_substitute(array(array(2D, 1D), array(0D, 4D)), slice(e, 1, 2))[0]')} as solved from treeqr_vectors""")


@query("window_aggregate_r", "select event_id, count(*) over w as n, cast(round(sqrt(count(*) over w) * 1e4) as bigint) as v from events window w as (partition by user_id order by event_id rows between 3 preceding and current row)")
def _window_aggregate(spark, d):
    """The aggregate over a bounded frame: R of the last four events of a user."""
    from pyspark.sql import Window

    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(-3, 0)
    x = user_terms(spark, d).withColumn("x", F.array("x0", "x1"))
    return x.select("event_id", F.count("*").over(w).alias("n"), F.round(F.get(S.qr_r("x").over(w), F.lit(0)) * 1e4).cast("bigint").alias("v"))


@query("task_views", "select 'tasks' as name, 55::bigint as n union all select 'edges', 110 union all select 'trace', 55")
def _views(spark, d):
    """The views that SQL can join: tasks, edges and a trace of the 5 x 5 graph."""
    S.views(spark, P.Layout(5, 5, 1, "tile"), 8)
    return spark.sql("select 'tasks' as name, count(*) as n from treeqr_tasks union all select 'edges', count(*) from treeqr_edges union all select 'trace', count(*) from treeqr_trace")


# text

DOC = {"x0": "1.0::double", "x1": "n_chars / 1000.0", "x2": "length(text) - length(replace(text, ' ', ''))", "x3": "length(text) - length(replace(text, chr(10), ''))"}


def doc_terms(spark: SparkSession, d: str) -> DataFrame:
    t = load(spark, d, "documents")
    gone = lambda c: F.length("text") - F.length(F.replace("text", F.lit(c)))
    return t.select("doc_id", F.lit(1.0).alias("x0"), (F.col("n_chars") / 1000.0).alias("x1"), gone(" ").cast("double").alias("x2"), gone("\n").cast("double").alias("x3"))


PREVIOUS = {"x0": "1.0::double", "x1": "value / 100", "x2": "p / 100", "x3": "(epoch_us(ts) - epoch_us(t)) / 1e6 / 86400"}


@query("asof_r_events", O.factor(PREVIOUS, "(select * from (select *, lag(value) over w as p, lag(ts) over w as t from events window w as (partition by user_id order by ts, event_id)) where t is not null)"))
def _asof(spark, d):
    """Every event beside the last earlier one of its user: value, earlier value and days between."""
    e = load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    j = X.with_previous(e, ["user_id"], ["ts", "event_id"], ["value", "ts"])
    days = (F.unix_micros("ts") - F.unix_micros("previous_ts")) / 1e6 / 86400
    return cells(tree_r(X.design(j, {"x0": F.lit(1.0), "x1": F.col("value") / 100, "x2": F.col("previous_value") / 100, "x3": days}), arity=16))


BANDS = ((0, 0, 10_000), (1, 10_000, 25_000), (2, 25_000, 60_000), (3, 60_000, 1_000_000))


@query("range_r_by_band", by_key_sql(O.LINE5, f"lineitem join (values {', '.join(map(str, BANDS))}) t(band, low, high) on l_extendedprice >= low and l_extendedprice < high", ["band"]))
def _bands(spark, d):
    """A factor per band of prices, bands being a table."""
    bands = spark.createDataFrame([(b, float(x), float(y)) for b, x, y in BANDS], "band int, low double, high double")
    j = X.banded(load(spark, d, "lineitem"), "l_extendedprice", bands, 5000.0)
    x = j.select("band", F.lit(1.0).alias("x0"), (F.col("l_quantity") / 50).alias("x1"), (10 * F.col("l_discount")).alias("x2"), (10 * F.col("l_tax")).alias("x3"), (F.col("l_extendedprice") / 1e5).alias("x4"))
    return by_key(tree_r_by(x, ["band"], F1), 5, ["band"])


@query("semi_anti_r_documents", " union all ".join(f"select '{k}' as rows, * from ({O.factor(DOC, f'(select * from documents where doc_id {op} (select doc_id from labels))')})" for k, op in (("labelled", "in"), ("others", "not in"))))
def _semi_anti(spark, d):
    """Factors of documents with labels and of those without."""
    t, labels = doc_terms(spark, d), load(spark, d, "labels").select("doc_id")
    parts = [cells(tree_r(t.join(labels, "doc_id", how).select("x0", "x1", "x2", "x3"), arity=16)).select(F.lit(k).alias("rows"), "*") for k, how in (("labelled", "left_semi"), ("others", "left_anti"))]
    return parts[0].unionByName(parts[1])


@query("waves_gram_embeddings", O.gram_of("embedding", "embeddings", 64))
def _waves(spark, d):
    """The task graph run level by level on all rows."""
    return M.gram_of_r(execute_waves(emb(spark, d), variant="domain", domains=2, tile=64, inner=16).r).select("i", "j", digits("g"))


@query("text_factor_documents", O.factor(DOC, "documents"))
def _docs(spark, d):
    return cells(tree_r(doc_terms(spark, d), ["x0", "x1", "x2", "x3"], arity=16))


@query("label_lstsq", O.least_squares({**DOC, "y": "quality"}, "y", "documents join labels using (doc_id)"))
def _labels(spark, d):
    x = doc_terms(spark, d).join(load(spark, d, "labels").select("doc_id", F.col("quality").cast("double").alias("y")), "doc_id")
    return V.lstsq(x, ["x0", "x1", "x2", "x3"], ["y"])[0].select("term", "rhs", digits("coef", 1e6))


TEXTS = (("documents", "text"), ("pages", "html"), ("benchmark", "text"), ("conversations", "text"))
HASHED = "with t as (" + " union all ".join(f"select '{n}' as tbl, row_number() over () as row, regexp_replace({c}, '<[^>]*>', ' ', 'g') as t from {n}" for n, c in TEXTS) + """),
words as (select tbl, row, unnest(string_split_regex(lower(t), '[\\x09-\\x0D\\x20]+')) as w from t),
counts as (select tbl, row, ('0x' || substr(md5(w), 1, 8))::bigint % 200 as slot, count(*) as n from words where w <> '' group by all),
g as (select a.slot as i, b.slot as j, sum(a.n * b.n) as g from counts a join counts b on a.tbl = b.tbl and a.row = b.row and a.slot <= b.slot group by all)
select i::integer as i, j::integer as j, g::bigint as v from g"""


@query("text_gram_hashed", HASHED)
def _hashed(spark, d):
    """Hashed word counts of four text tables, one tall matrix of 200 columns: R'R, whole numbers."""
    parts = [load(spark, d, n).select(F.regexp_replace(c, "<[^>]*>", " ").alias("t")) for n, c in TEXTS]
    rows = X.hashed_counts(parts[0].unionByName(parts[1]).unionByName(parts[2]).unionByName(parts[3]), "t", 200)
    return M.gram_of_r(tree_r(rows, ["x"], arity=16).r).select("i", "j", F.round("g").cast("bigint").alias("v")).where("v <> 0")


# streams


def replayed(spark: SparkSession, d: str, slices: int = 3) -> tuple[DataFrame, str]:
    """``events`` as a stream: written in slices of event order and read file by file."""
    path = shared_path(spark, "stream")
    e = user_terms(spark, d)
    e.repartitionByRange(slices, "event_id").write.parquet(path)
    return spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(path), path


@query("stream_running_r_events", O.factor(USER, "events"))
def _running(spark, d):
    stream, path = replayed(spark, d)
    run = RunningR(spark, f"{path}-state", ["x0", "x1", "x2"])
    run.start(stream, f"{path}-checkpoint").awaitTermination()
    return run.current().select("i", "j", digits())


def latest(stream: DataFrame, path: str, keys: list[str], mode: str) -> DataFrame:
    """What a stream of growing factors has said last about each key, after all that there is to read."""
    out = f"{path}-out"

    def keep(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={batch_id}")

    stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{path}-checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark_of(stream).read.parquet(out).groupBy(*keys).agg(F.max_by(F.struct("n", "r"), "n").alias("z")).select(*keys, "z.n", "z.r")


def spark_of(df: DataFrame) -> SparkSession:
    return df.sparkSession


def by_start(df: DataFrame) -> DataFrame:
    return df.select(F.to_date("start").alias("day"), "n", F.posexplode("r").alias("at", "x")).select("day", "n", "at", F.round(F.col("x") * SCALE).cast("bigint").alias("v"))


@query("stream_window_r_events", by_key_sql(USER, "(select *, ts::date as day from events)", ["day"]))
def _windows(spark, d):
    """A factor per day, kept as state while three slices come in."""
    stream, path = replayed(spark, d)
    return by_start(latest(windowed_r(stream, ["x0", "x1", "x2"], late="40 days", running=True), path, ["start"], "update"))


@query("window_r_events", by_key_sql(USER, "(select *, ts::date as day from events)", ["day"]))
def _windows_of_table(spark, d):
    return by_start(windowed_r(user_terms(spark, d), ["x0", "x1", "x2"]))


TWO_DAYS = "(select *, unnest([ts::date - 1, ts::date])::date as day from events)"


@query("sliding_window_r_events", by_key_sql(USER, TWO_DAYS, ["day"]))
def _sliding(spark, d):
    """Two days every day, merged from factors of days."""
    return by_start(windowed_r(user_terms(spark, d), ["x0", "x1", "x2"], size="2 days", slide="1 day"))


@query("stream_sliding_r_events", by_key_sql(USER, TWO_DAYS, ["day"]))
def _stream_sliding(spark, d):
    stream, path = replayed(spark, d)
    return by_start(latest(windowed_r(stream, ["x0", "x1", "x2"], size="2 days", slide="1 day", late="40 days", running=True), path, ["start"], "update"))


SESSIONS = "(select *, sum(case when gap is null or gap >= interval 6 hour then 1 else 0 end) over (partition by user_id order by ts, event_id) as nr from (select *, ts - lag(ts) over (partition by user_id order by ts, event_id) as gap from events))"


@query("session_r_events", f"with s as (select user_id, nr, min(ts) as start, count(*) as n, sqrt(count(*)) as a, sum(value / 100) as b, sum(value / 100 * value / 100) as c from {SESSIONS} group by user_id, nr) select user_id, start, n, cast(round(a * 1e4) as bigint) as v0, cast(round(b / a * 1e4) as bigint) as v1, case when n > 1 then cast(round(sqrt(greatest(c - b * b / n, 0)) * 1e4) as bigint) else 0 end as v2 from s")
def _sessions(spark, d):
    """A factor of [1, value] per session of a user; a session of one row has no second column of its own."""
    out = session_r(user_terms(spark, d), "user_id", ["x0", "x1"], gap="6 hours")
    v = [F.round(F.get("r", F.lit(i)) * 1e4).cast("bigint") for i in range(3)]
    return out.select("user_id", "start", "n", v[0].alias("v0"), v[1].alias("v1"), F.when(F.col("n") > 1, v[2]).otherwise(F.lit(0).cast("bigint")).alias("v2"))


JOINED = {"x0": "1.0::double", "x1": "value / 100", "x2": "c_acctbal / 1e4"}


@query("stream_static_r_events", O.factor(JOINED, "events join customer on user_id = c_custkey"))
def _stream_static(spark, d):
    """A stream of events beside the customers that stand still."""
    stream, path = replayed(spark, d)
    customers = load(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), (F.col("c_acctbal") / 1e4).alias("x3"))
    run = RunningR(spark, f"{path}-state", ["x0", "x1", "x3"])
    run.start(stream.join(customers, "user_id"), f"{path}-checkpoint").awaitTermination()
    return run.current().select("i", "j", digits())


@query("stream_r_by_user", by_key_sql(USER, "events", ["user_id"]))
def _stream_user(spark, d):
    stream, path = replayed(spark, d)
    return by_key(latest(running_r_by_key(stream, "user_id", ["x0", "x1", "x2"]), path, ["user_id"], "update"), 3, ["user_id"])


@query("late_rows_events", "with e as (select *, max(ts) over (order by event_id rows between unbounded preceding and 1 preceding) as newest from events) select count(*) as n from e where ts < newest - interval 1 hour")
def _late(spark, d):
    """Behind a watermark that moves with every row."""
    return late_rows(load(spark, d, "events"), "event_id").agg(F.count("*").alias("n"))


@query("stream_late_dropped", "with e as (select ts, event_id * 8 // (select max(event_id) + 1 from events) as slice from events), tops as (select slice, max(ts) as top from e group by slice), marks as (select a.slice, max(b.top) - interval 1 hour as mark from tops a join tops b on b.slice < a.slice - 1 group by a.slice) select cast(count(*) as bigint) as n from e join marks using (slice) where ts <= date_trunc('milliseconds', mark)")
def _late_dropped(spark, d):
    """Rows that the watermark kept from the windows' state, as the stream itself counts them, over eight slices that come
    in turn. A batch's late rows are told by the watermark that the batch before it ran with."""
    path = shared_path(spark, "stream")
    e = user_terms(spark, d)
    top = e.agg(F.max("event_id") + 1).first()[0]
    for i in range(8):
        e.where(F.floor(F.col("event_id") * 8 / top) == i).coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(path)
    query = windowed_r(stream, ["x0", "x1", "x2"], late="1 hour").writeStream.outputMode("append").foreachBatch(lambda batch, _: batch.count()).option("checkpointLocation", f"{path}-checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.createDataFrame([(dropped_late(query),)], "n bigint")


# measured runs


def timed(f: Callable) -> float:
    import time

    t = time.time()
    f()
    return time.time() - t


def rates(spark: SparkSession, m: int, n: int, seconds: dict[str, float]) -> DataFrame:
    """Seconds, rate by the common count of flops, and ratio to the sequential tiled method."""
    base = seconds["tile"]
    rows = [(name, m, n, t, M.gflops(m, n, t), base / t) for name, t in seconds.items()]
    return spark.createDataFrame(rows, "method string, m bigint, n int, seconds double, gflops double, ratio double")


def methods(x: DataFrame, flat: DataFrame, cols: list[str], domains: tuple[int, ...], tile: int) -> dict[str, Callable]:
    """Every method on the same rows, in array form and in columns; methods with a pass or more per column only up to 10."""
    nb = max(2, len(cols) // 5)
    out = {"tile": lambda: Q.qr(x, variant="tile", tile=tile, inner=5, want="r").r.count()}
    out |= {f"domain_p{p}": lambda p=p: Q.qr(x, variant="domain", domains=p, tile=tile, inner=5, want="r").r.count() for p in domains}
    out |= {
        "full": lambda: Q.qr(x, variant="full", domains=max(domains), tile=tile, inner=5, want="r").r.count(),
        "tree_sync": lambda: Q.qr(x, variant="tree_sync", domains=max(domains), tile=tile, inner=5, want="r").r.count(),
        "tree": lambda: tree_r(flat, cols, arity=16).r.count(),
        "block": lambda: B.block_fork_join(flat, cols, ["row_id"], nb=nb),
        "block_dist": lambda: B.block_columns(flat, cols, ["row_id"], nb=nb),
        "vendor": lambda: B.dense_driver(flat, cols),
        "mllib": lambda: B.rdd_library(flat, cols),
        "gram": lambda: B.gram_r(flat, cols, most_cond=1e12),
    }
    if len(cols) <= 10:
        out |= {"column_tree": lambda: B.column_tree(flat, cols, ["row_id"]), "mgs": lambda: B.mgs_r(flat, cols)}
    return out


def ratios(spark: SparkSession, x: DataFrame, n: int, domains: tuple[int, ...], tile: int) -> DataFrame:
    cols = [f"c{i}" for i in range(n)]
    flat = settled(x.select("row_id", *(F.get("x", F.lit(i)).alias(c) for i, c in enumerate(cols))), "flat", 4 * B.LIBRARY_NUMBERS // n)
    x = flat.select("row_id", F.array(*cols).alias("x"))  # the same columns, not a second copy
    seconds = {}
    for name, f in methods(x, flat, cols, domains, tile).items():
        with passing(spark):
            seconds[name] = timed(f)
        released(spark)
    return rates(spark, x.count(), n, seconds)


for _n in (5, 10, 20, 40):

    @query(f"ratio_n{_n}")
    def _ratios(spark, d, n=_n):
        """All methods on lineitem with so many derived columns."""
        rows = X.line_terms(load(spark, d, "lineitem"), n).withColumn("row_id", F.monotonically_increasing_id())
        return ratios(spark, rows.select("row_id", F.array(*[c for c in rows.columns if c != "row_id"]).alias("x")), n, (4,), 500)


@query("ratio_emb64")
def _ratios64(spark, d):
    """All methods on all 64 columns of embeddings, by number of domains."""
    return ratios(spark, emb(spark, d), 64, (1, 2, 4, 8, 16), 16)


SWEEP = (1, 2, 4, 8, 16, 32)


@query("tall_sweep_r", f"select p::integer as p, i, j, v from (values {', '.join(f'({p})' for p in SWEEP)}) t(p), ({O.factor(O.ORDERS10, 'orders')}) r")
def _tall(spark, d):
    """Two tile columns on all rows of orders: the same R for every number of domains."""
    x = X.orders10(load(spark, d, "orders")).select(F.array(*O.ORDERS10).alias("x"))
    rows = Q.numbered(x, "x", ["x"])
    out = None
    for p in SWEEP:
        one = cells(Q.qr(x, "x", ["x"], "domain", p, tile=5, inner=5, want="r", rows=rows)).select(F.lit(p).alias("p"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@query("tall_sweep_rates")
def _tall_rates(spark, d):
    """Seconds and rates by number of domains: two tile columns of 10 on lineitem, of 5 on orders; and the largest step. Rows
    are numbered once for all of a table's factorizations, outside the seconds."""
    li = X.line20(load(spark, d, "lineitem"))
    made = {"lineitem": (settled(li.select(F.array(*li.columns).alias("x")), "rows"), 20), "orders": (settled(X.orders10(load(spark, d, "orders")).select(F.array(*O.ORDERS10).alias("x")), "rows"), 10)}
    rows = []
    for name, (x, n) in made.items():
        numbered = Q.numbered(x, "x", ["x"])
        m = numbered[1]
        seconds = {p: timed(lambda p=p: Q.qr(x, "x", ["x"], "domain", p, tile=n // 2, inner=5, want="r", rows=numbered).r.count()) for p in (1, 4, 32)}  # noqa: B023
        step = M.p_sensitivity({p: M.gflops(m, n, t) for p, t in seconds.items()})
        rows += [(name, m, n, p, t, M.gflops(m, n, t), step) for p, t in seconds.items()]
    return spark.createDataFrame(rows, "source string, m bigint, n int, p int, seconds double, gflops double, largest_step double")


@query("width_sweep_rates")
def _width_rates(spark, d):
    """All rows of embeddings and ever more columns, by number of domains."""
    rows = []
    for n in (8, 16, 32, 64):
        x = settled(emb(spark, d, n), "rows")
        m = x.count()
        for p in (1, 16):
            t = timed(lambda: Q.qr(x, variant="domain", domains=p, tile=8, inner=2, want="r").r.count())  # noqa: B023
            rows.append((m, n, p, t, M.gflops(m, n, t)))
    return spark.createDataFrame(rows, "m bigint, n int, p int, seconds double, gflops double")


@query("traffic_measured", "select 'tree' as method, true as shuffles, true as below_a_tenth union all select 'dealt anew', true, false")
def _traffic_measured(spark, d):
    """Bytes that stages really shuffle, beside those of the matrix: triangles for the tree, all of it where rows are dealt."""
    x = settled(line5(spark, d).repartition(8), "rows")
    size = x.count() * 8 * len(F1)
    seen = {
        "tree": M.spark_traffic(spark, lambda: tree_r(x, F1, arity=4).r.collect()),
        "dealt anew": M.spark_traffic(spark, lambda: x.repartition(7).write.format("noop").mode("overwrite").save()),
    }
    return spark.createDataFrame([(name, t["shuffles"] > 0, t["shuffle_write_bytes"] < 0.1 * size) for name, t in seen.items()], "method string, shuffles boolean, below_a_tenth boolean")
