"""Least squares, linear systems and orthonormal blocks on top of the tree."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernels import solve_upper
from .tree import tree_r, tree_r_by


def dependent_below(n: int) -> float:
    """Share of a column's length under which what the columns before it leave of it counts as rounding. That rounding
    grows with the number of folds and merges a row goes through (measured: 1 to 9 times ``n`` eps at 300 to 400,000 rows),
    hence the margin of a thousand."""
    return 1000 * n * float(np.finfo(float).eps)


def lstsq(df: DataFrame, cols: list[str], rhs: list[str], ridge: float = 0.0, domains: int | str = "splits", arity: int = 16) -> tuple[DataFrame, DataFrame]:
    """``(term, rhs, coef)`` and ``(rhs, residual_norm, r_cond)`` in one scan: right-hand sides are the last columns of the
    factored block, so the top of their part of R is Q'b and what lies below is the residual. ``ridge`` adds rows
    ``sqrt(ridge) I`` on the driver, to the triangle."""
    n, q = len(cols), len(rhs)
    full = tree_r(df, cols, domains, arity, rhs).dense()
    if ridge:
        extra = np.hstack([np.sqrt(ridge) * np.eye(n), np.zeros((n, q))])
        full = np.linalg.qr(np.vstack([full, extra]), mode="r")
    r, c = full[:n, :n], full[:n, n:]
    if (np.abs(np.diag(r)) <= dependent_below(n) * np.linalg.norm(r, axis=0)).any():
        raise ValueError("the columns are linearly dependent; drop some or give a ridge")
    x = solve_upper(r, c)
    spark = df.sparkSession
    coef = [(t, y, float(x[i, j])) for i, t in enumerate(cols) for j, y in enumerate(rhs)]
    facts = [(y, float(np.linalg.norm(full[n:, n + j])), float(np.linalg.cond(r))) for j, y in enumerate(rhs)]
    return spark.createDataFrame(coef, "term string, rhs string, coef double"), spark.createDataFrame(facts, "rhs string, residual_norm double, r_cond double")


def solve(df: DataFrame, cols: list[str], rhs: list[str]) -> DataFrame:
    """A square system, a row per equation."""
    if df.count() != len(cols):
        raise ValueError("a square system needs as many rows as columns")
    return lstsq(df, cols, rhs)[0]


def orthonormalise(df: DataFrame, x: str = "x", passes: int = 2) -> DataFrame:
    """The same rows, columns made orthonormal, by R and its inverse; two passes reach working precision unless the block
    is near singular, where ``form_q`` is the way."""
    from .qr import indirect_q

    return indirect_q(df, tree_r(df, [x], arity=16).dense(), x, passes)


def lstsq_by(df: DataFrame, keys: list[str], cols: list[str], rhs: str) -> DataFrame:
    """Coefficients per key from one factor each: ``keys, n, coef`` (null where the key has too few or dependent rows)."""
    n = len(cols)
    r = tree_r_by(df, keys, [*cols, rhs])

    def at(i: int, j: int):
        return F.get("r", F.lit(i * (n + 1) - i * (i - 1) // 2 + j - i))

    x: dict[int, F.Column] = {}
    for i in range(n - 1, -1, -1):
        top = at(i, n)
        for j in range(i + 1, n):
            top = top - at(i, j) * x[j]
        length = F.sqrt(sum((at(k, i) * at(k, i) for k in range(i + 1)), F.lit(0.0)))
        x[i] = top / F.when(F.abs(at(i, i)) > dependent_below(n) * length, at(i, i))
    return r.select(*keys, "n", F.array(*(x[i] for i in range(n))).alias("coef"))


def ls_residual(df: DataFrame, cols: list[str], rhs: str, coef: dict[str, float]) -> float:
    """Largest entry of ``|A'(b - Ax)|``, by one aggregation."""
    left = F.col(rhs)
    for c in cols:
        left = left - F.col(c) * coef[c]
    s = df.agg(*(F.abs(F.sum(F.col(c) * left)).alias(c) for c in cols)).first()
    return max(s)


__all__ = ["lstsq", "solve", "orthonormalise", "lstsq_by", "ls_residual"]
