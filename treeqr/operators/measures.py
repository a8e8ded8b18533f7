"""Cost and accuracy of a factorization."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernels import canonical
from ..plans.plan import WEIGHTS, Layout, task_counts


@dataclass(frozen=True)
class MachineSpec:
    cores: int = 16
    gflops_per_core: float = 9.6

    @property
    def peak(self) -> float:
        return self.cores * self.gflops_per_core


def standard_flops(m: int, n: int, literal: bool = False) -> float:
    """The one count that every method is rated by; ``literal`` has the square in the last term."""
    return 2.0 * m * n * n - 2.0 * (n * n if literal else n**3) / 3.0


def gflops(m: int, n: int, seconds: float) -> float:
    return standard_flops(m, n) / seconds / 1e9


def actual_flops(layout: Layout, nb: int, ib: int | None = None) -> dict[str, float]:
    """By kernel; with ``ib`` the accumulators of the reflectors come on top."""
    unit = nb**3 / 3
    extra = 0 if ib is None else nb * nb * ib
    return {k: n * (WEIGHTS[k] * unit + (extra if len(k) == 1 else 0)) for k, n in task_counts(layout).items()}


def panel_parallelism(layout: Layout, k: int) -> int:
    return len(layout.active(k))


def parallel_efficiency(serial: float, parallel: float, cores: int) -> float:
    return serial / (parallel * cores)


def ratio(a: float, b: float) -> float:
    return a / b


def peak_fraction(rate: float, peak: float) -> float:
    return rate / peak


def merge_traffic(layout: Layout, nb: int) -> int:
    """Bytes that cross domains: per merge a triangle, and a tile for every later column."""
    out = 0
    for k in range(layout.panels):
        out += (len(layout.active(k)) - 1) * (nb * (nb + 1) // 2 + (layout.nt - 1 - k) * nb * nb) * 8
    return out


def barriers(layout: Layout) -> int:
    """Global synchronisation points: two per panel where updates wait for merges, none in the other variants."""
    return 2 * layout.panels if layout.variant == "tree_sync" else 0


def tile_touches(layout: Layout) -> int:
    """Tiles read or written over all tasks."""
    size = {"F": 1, "S": 2, "M": 2, "FU": 2, "SU": 3, "MU": 3}
    return sum(size[k] * n for k, n in task_counts(layout).items())


def panel_share(layout: Layout) -> float:
    work = {k: WEIGHTS[k] * n for k, n in task_counts(layout).items()}
    return sum(work[k] for k in "FSM") / sum(work.values())


def factor_storage(layout: Layout, nb: int, ib: int) -> int:
    """Doubles for the accumulators."""
    return sum(n for k, n in task_counts(layout).items() if len(k) == 1) * ib * nb


def p_sensitivity(rates: dict[int, float]) -> float:
    """Largest gain of one step in P."""
    ps = sorted(rates)
    return max((rates[b] / rates[a] - 1 for a, b in zip(ps, ps[1:])), default=0.0)


def spark_traffic(spark, run) -> dict[str, int]:
    """What the jobs of ``run()`` have done, from Spark's own status: jobs, stages, stages that wrote a shuffle, and bytes
    read from files, written to shuffles and read from them."""
    import uuid

    sc, group = spark.sparkContext, uuid.uuid4().hex
    sc.setJobGroup(group, "measured")
    try:
        run()
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    tracker, store = sc.statusTracker(), sc._jsc.sc().statusStore()
    jobs = list(tracker.getJobIdsForGroup(group))
    out = dict.fromkeys(("shuffles", "input_bytes", "shuffle_write_bytes", "shuffle_read_bytes"), 0)
    stages = {s for j in jobs if (info := tracker.getJobInfo(j)) for s in info.stageIds}
    for s in stages:
        data = store.lastStageAttempt(s)
        out["input_bytes"] += data.inputBytes()
        out["shuffle_write_bytes"] += data.shuffleWriteBytes()
        out["shuffle_read_bytes"] += data.shuffleReadBytes()
        out["shuffles"] += data.shuffleWriteBytes() > 0
    return {"jobs": len(jobs), "stages": len(stages), **out}


# accuracy, on dense copies (tests and sweeps) or by aggregation over the table


def backward_error(a: np.ndarray, q: np.ndarray, r: np.ndarray) -> float:
    return float(np.linalg.norm(a - q @ r) / np.linalg.norm(a))


def orthogonality(q: np.ndarray) -> float:
    return float(np.linalg.norm(q.T @ q - np.eye(q.shape[1])))


def gram_frame(df: DataFrame, x: str = "x") -> DataFrame:
    """``i, j, g``: sums of products of an array column's entries, aggregated before anything is shuffled."""
    pairs = F.posexplode(x).alias("i", "xi")
    one = df.select(F.col(x).alias("x"), pairs).select("i", "xi", F.posexplode("x").alias("j", "xj")).where("i <= j")
    return one.groupBy("i", "j").agg(F.sum(F.col("xi") * F.col("xj")).alias("g"))


def gram_of_r(r: DataFrame) -> DataFrame:
    """``R'R`` as ``i, j, g``, from ``i, j, r``."""
    a, b = r.select("i", F.col("j").alias("p"), F.col("r").alias("ra")), r.select("i", F.col("j").alias("q"), F.col("r").alias("rb"))
    return a.join(b, "i").where("p <= q").groupBy("p", "q").agg(F.sum(F.col("ra") * F.col("rb")).alias("g")).select(F.col("p").alias("i"), F.col("q").alias("j"), "g")


def gram_residual(df: DataFrame, r: np.ndarray, x: str = "x") -> float:
    g = np.zeros_like(r)
    for i, j, v in gram_frame(df, x).collect():
        g[i, j] = g[j, i] = v
    return float(np.linalg.norm(r.T @ r - g) / np.linalg.norm(g))


def r_difference(r: np.ndarray, a: np.ndarray) -> float:
    want = canonical(np.linalg.qr(a, mode="r"))
    return float(np.abs(canonical(r) - want).max() / max(1e-300, np.abs(want).max()))


def triangular_check(r: np.ndarray) -> bool:
    return bool((np.tril(r, -1) == 0).all() and (np.diag(r) >= 0).all())


def stability_sweep(spark, conds=(1.0, 1e4, 1e8, 1e12), m: int = 512, n: int = 8, tile: int = 8, domains: int = 8) -> DataFrame:
    """Loss of orthogonality and backward error of the tree, of R-only Q, of normal equations and of Gram-Schmidt, as the
    condition number grows."""
    from ..sources import conditioned_matrix, settled
    from .baselines import gram_sums
    from .qr import form_q, indirect_q, qr

    rows = []
    for cond in conds:
        df = settled(conditioned_matrix(spark, m, n, cond), "cond")
        a = dense_rows(df, "row_id")
        res = qr(df, variant="domain", domains=domains, tile=tile, inner=4)
        q, r = dense_rows(form_q(res), "row_idx"), res.dense()
        rows.append((cond, "tree", orthogonality(q), backward_error(a, q, r)))
        qi = dense_rows(indirect_q(df, r), "row_id")
        rows.append((cond, "indirect", orthogonality(qi), backward_error(a, qi, r)))
        cols = [f"c{i}" for i in range(n)]
        flat = df.select(*(F.get("x", F.lit(i)).alias(c) for i, c in enumerate(cols)))
        try:
            rg = np.linalg.cholesky(gram_sums(flat, cols)).T
            qg = a @ np.linalg.inv(rg)
            rows.append((cond, "gram", orthogonality(qg), backward_error(a, qg, rg)))
        except np.linalg.LinAlgError:
            rows.append((cond, "gram", float("inf"), float("inf")))
        qm, rm = gram_schmidt(a)
        rows.append((cond, "mgs", orthogonality(qm), backward_error(a, qm, rm)))
    return spark.createDataFrame(rows, "cond double, method string, orthogonality double, backward double")


def gram_schmidt(a: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    q, n = np.array(a, float), a.shape[1]
    r = np.zeros((n, n))
    for k in range(n):
        r[k, k] = np.linalg.norm(q[:, k])
        q[:, k] /= r[k, k]
        r[k, k + 1 :] = q[:, k] @ q[:, k + 1 :]
        q[:, k + 1 :] -= np.outer(q[:, k], r[k, k + 1 :])
    return q, r


def dense_rows(df: DataFrame, order: str) -> np.ndarray:
    """A small matrix on the driver, for measures that need all of it."""
    return np.array([r["x"] for r in df.orderBy(order).select("x").collect()])


def choose(m: int, n: int, cores: int, bytes_per_split: int = 256 << 20, nb: int | None = None) -> dict:
    """Variant, P, arity and tile order from shape and cores: where there are fewer tile columns than cores a panel must be
    parallel, so P grows until every core has a domain; on large squares the updates alone keep cores busy and P is 1."""
    nb = nb or max(8, min(200, n))
    mt, nt = -(-m // nb), -(-n // nb)
    if nt == 1 or m * 8 * n > 64 * bytes_per_split:
        splits = max(1, m * n * 8 // bytes_per_split)
        return {"variant": "tree_panel", "P": splits, "arity": 2 if splits <= 64 else 32, "nb": n, "reason": "one panel: fold each split, merge triangles"}
    if mt <= nt and mt > 16:
        return {"variant": "domain", "P": 1, "arity": 2, "nb": nb, "reason": "large square: updates alone keep the cores busy"}
    p = 1
    while p * 2 <= min(mt, 2 * cores):
        p *= 2
    return {"variant": "domain", "P": p, "arity": 2, "nb": nb, "reason": "tall: the panel itself must be parallel"}


def tune(df: DataFrame, grid: list[tuple[int, int, int]], x: str = "x", order: list[str] | None = None, budget: float = 120.0) -> DataFrame:
    """Seconds and rate of each ``(nb, ib, P)`` on the given rows, best first; stops trying when the budget is spent."""
    import time

    from .qr import qr

    m, n = df.agg(F.count("*"), F.first(F.size(x))).first()
    rows, begun = [], time.time()
    for nb, ib, p in grid:
        if rows and time.time() - begun > budget or p > -(-m // nb):
            continue
        t = time.time()
        qr(df, x, order, "domain", p, nb, ib).r.count()
        rows.append((nb, ib, p, time.time() - t))
    best = sorted(rows, key=lambda r: r[3])
    return df.sparkSession.createDataFrame([(*r, gflops(m, n, r[3]), i) for i, r in enumerate(best, 1)], "nb int, ib int, p int, seconds double, gflops double, rank int")


