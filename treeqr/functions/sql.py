"""Functions that SQL text can call: a factor aggregate, task and pair table functions, and vector expressions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from ..plans import plan as P
from ..plans.dag import access_frame, edge_frame, task_frame
from ..plans.schedule import dynamic_schedule, static_schedule
from .kernels import canonical, cond_estimate, pack, solve_upper, unpack, upper

# types as objects: the module is imported before there is a session that could parse them
VECTOR = T.ArrayType(T.DoubleType())


def struct(**fields: type[T.DataType]) -> T.StructType:
    return T.StructType([T.StructField(n, t()) for n, t in fields.items()])


INT, TEXT, REAL = T.IntegerType, T.StringType, T.DoubleType


@pandas_udf(VECTOR)
def qr_r(x: pd.Series) -> np.ndarray:
    """Packed canonical R of a group's rows. A group aggregate in Python has no partial form, so a whole group meets in one
    task: for large groups use ``tree_r_by``."""
    return pack(canonical(upper(np.vstack(x.to_list()))))



def order_of(packed: int) -> int:
    return int((np.sqrt(8 * packed + 1) - 1) / 2)


@pandas_udf(VECTOR)
def solve_upper_udf(r: pd.Series, c: pd.Series) -> pd.Series:
    return pd.Series([solve_upper(unpack(np.array(a), order_of(len(a))), np.array(b)) for a, b in zip(r, c)])


@pandas_udf(T.DoubleType())
def cond_udf(r: pd.Series) -> pd.Series:
    return pd.Series([cond_estimate(unpack(np.array(a), order_of(len(a)))) for a in r])


@udtf(returnType=struct(task_id=INT, kind=TEXT, k=INT, j=INT, i1=INT, i2=INT, stage=INT, weight=INT))
class QrTasks:
    def eval(self, mt: int, nt: int, p: int, variant: str):
        for t in P.tasks(P.Layout(mt, nt, p, variant)):
            yield t.task_id, t.kind, t.k, t.j, t.i1, t.i2, t.stage, t.weight


@udtf(returnType=struct(stage=INT, top=INT, bottom=INT))
class QrPairs:
    def eval(self, d: int, arity: int):
        for s, pairs in enumerate(P.tree_pairs(list(range(d)), arity), 1):
            for a, b in pairs:
                yield s, a, b


@udtf(returnType=struct(worker=INT, task_id=INT, t0=REAL, t1=REAL))
class StaticPlan:
    def eval(self, mt: int, nt: int, workers: int):
        for s in static_schedule(P.Layout(mt, nt, 1, "tile"), workers):
            yield s.worker, s.task_id, float(s.t0), float(s.t1)


#: Vector functions as SQL text: name, arguments, type and body.
VECTOR_SQL = (
    ("vec_dot", "a array<double>, b array<double>", "double", "aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, v) -> s + v)"),
    ("vec_norm", "a array<double>", "double", "sqrt(aggregate(a, 0D, (s, v) -> s + v * v))"),
    ("vec_axpy", "s double, a array<double>, b array<double>", "array<double>", "zip_with(a, b, (x, y) -> s * x + y)"),
    ("vec_outer", "a array<double>, b array<double>", "array<array<double>>", "transform(a, x -> transform(b, y -> x * y))"),
    ("vec_mat", "m array<array<double>>, x array<double>", "array<double>", "transform(m, r -> aggregate(zip_with(r, x, (p, q) -> p * q), 0D, (s, v) -> s + v))"),
    ("vec_rotate", "a array<double>, b array<double>, c double, s double", "struct<top: array<double>, low: array<double>>", "named_struct('top', zip_with(a, b, (x, y) -> c * x + s * y), 'low', zip_with(a, b, (x, y) -> c * y - s * x))"),
    ("vec_back_substitute", "m array<array<double>>, c array<double>", "array<double>", "aggregate(reverse(sequence(0, size(c) - 1)), transform(c, v -> 0D), (x, i) -> transform(x, (v, j) -> if(j = i, (c[i] - aggregate(zip_with(m[i], x, (p, q) -> p * q), 0D, (s, w) -> s + w)) / m[i][i], v)))"),
)


def views(spark: SparkSession, layout: P.Layout, workers: int) -> None:
    """Temporary views of one factorization's tasks, their edges, and a trace: ``treeqr_tasks``, ``treeqr_edges``,
    ``treeqr_trace``."""
    task_frame(spark, layout).createOrReplaceTempView("treeqr_tasks")
    edge_frame(access_frame(spark, layout)).createOrReplaceTempView("treeqr_edges")
    rows = [(s.worker, s.task_id, float(s.t0), float(s.t1)) for s in dynamic_schedule(layout, workers)]
    spark.createDataFrame(rows, "worker int, task_id int, t0 double, t1 double").createOrReplaceTempView("treeqr_trace")


def register(spark: SparkSession) -> None:
    for name, arguments, kind, body in VECTOR_SQL:
        spark.sql(f"create or replace temporary function {name}({arguments}) returns {kind} return {body}")
    spark.udf.register("qr_r", qr_r)
    spark.udf.register("solve_upper", solve_upper_udf)
    spark.udf.register("qr_cond", cond_udf)
    for name, f in (("qr_tasks", QrTasks), ("qr_pairs", QrPairs), ("static_plan", StaticPlan)):
        spark.udtf.register(name, f)
