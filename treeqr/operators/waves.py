"""A task graph run for real, level by level: a Spark job runs one level of the graph, in which each task is a group of its
own that gets the tiles it touches and, for an update, the reflectors it applies. Levels that are chains go together: as long
as a run of levels falls into no fewer independent parts than its widest level has tasks, and no part holds more than
``PART_BYTES``, one job runs them all, a group for each part. No parallelism of the graph is lost by that, and a tall matrix
takes as many jobs as its bytes ask for, not as many as it has tile rows."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import kernels as K
from ..plans.dag import depths, edges_of
from ..plans.plan import Layout, Task, tasks
from ..sources import indexed, to_tiles
from .qr import CELL, Folder, as_state, factor_row, factors_of, rows_out, sound, tile_row, tiles_of
from .tree import QRResult

PART_BYTES = 1 << 26


def run_task(kind: str, k: int, j: int, i1: int, i2: int, tiles: dict, factor: tuple | None, layout: Layout, ib: int) -> list[tuple]:
    """The tiles that a task changes, and the reflectors that a panel kernel makes."""
    if factor is None:
        if kind == "F":
            r, v, t = K.tile_factor(tiles[i1, k], ib)
            out = [tile_row(k, layout.domain_of(i1), i1, k, r)]
        else:
            r, v, t = K.stack_factor(tiles[i1, k], tiles[i2, k], ib, kind == "M")
            out = [tile_row(k, layout.domain_of(i1), i1, k, r), tile_row(k, layout.domain_of(i2), i2, k, np.zeros_like(tiles[i2, k]))]
        return [*out, factor_row(k, 0, 0, kind, layout.domain_of(i1), i1, i2, v, t)]
    _, _, _, v, t = factor
    if i2 < 0:
        return [tile_row(k, layout.domain_of(i1), i1, j, K.tile_apply(v, t, tiles[i1, j]))]
    top, low = K.stack_apply(v, t, tiles[i1, j], tiles[i2, j])
    return [tile_row(k, layout.domain_of(i), i, j, x) for i, x in ((i1, top), (i2, low))]


def execute_waves(df: DataFrame, x: str = "x", order: list[str] | None = None, variant: str = "domain", domains: int = 1, tile: int = 8, inner: int = 4) -> QRResult:
    """R by running the levels of the task graph one after the other; ``meta['waves']`` counts them, ``meta['jobs']`` the runs of levels
    that went together."""
    order, spark = order or ["row_id"], df.sparkSession
    rows, m = indexed(df.select(F.col(x).cast("array<double>").alias("x"), *(F.col(c).alias(f"order{i}") for i, c in enumerate(order))), [f"order{i}" for i in range(len(order))])
    n = rows.select(F.size("x").alias("n")).first()["n"]
    layout = Layout(-(-m // tile), -(-n // tile), domains, variant)
    files = Folder(spark, "waves")
    state = files.settled(as_state(to_tiles(rows.select("row_idx", sound(n)), tile, n, m), layout), "tiles")
    todo = tasks(layout)
    level = depths(len(todo), edges_of(todo, True, variant == "tree_sync"))
    made = spark.createDataFrame([], CELL)
    runs = runs_of_levels(todo, level, 8 * tile * tile)
    for w, parts in enumerate(runs):
        state, made = wave(parts, state, made, layout, inner, files, w)
    raw = state.select("i1", "bj", "nc", F.posexplode("a").alias("at", "raw")).select((F.col("i1") * tile + F.floor(F.col("at") / F.col("nc"))).cast("int").alias("i"), (F.col("bj") * tile + F.col("at") % F.col("nc")).cast("int").alias("j"), "raw").where(f"i <= j and i < {n}")
    signs = raw.where("i = j").select("i", F.when(F.col("raw") < 0, -1.0).otherwise(1.0).alias("sign"))  # n numbers
    r = raw.join(F.broadcast(signs), "i").select("i", "j", (F.col("raw") * F.col("sign") + 0.0).alias("r"))
    return QRResult(r, n, made, meta={"layout": layout, "waves": int(max(level)), "jobs": len(runs), "tasks": len(todo)})


def touched_by(t: Task) -> list[tuple]:
    """The tiles of a task, and the reflectors that it makes or applies."""
    return [*((i, t.j) for i in (t.i1, t.i2) if i >= 0), (t.kind.removesuffix("U"), t.k, t.i1, t.i2)]


def runs_of_levels(todo: list[Task], level, tile_bytes: int) -> list[list[list[Task]]]:
    """Per job its independent parts, each the tasks of one or more levels in their order."""
    levels = [[] for _ in range(int(max(level)))]
    for t, at in zip(todo, level):
        levels[int(at) - 1].append(t)
    runs: list[list[list[Task]]] = []
    now: list[tuple[list[Task], set]] = []
    widest = 0
    for tasks_of_level in levels:
        more = joined(now, tasks_of_level)
        wide = max(widest, len(tasks_of_level))
        if now and (len(more) < wide or max(len(held) for _, held in more) * tile_bytes > PART_BYTES):
            runs.append([part for part, _ in now])
            more, wide = joined([], tasks_of_level), len(tasks_of_level)
        now, widest = more, wide
    return [*runs, [part for part, _ in now]]


def joined(parts: list[tuple[list[Task], set]], now: list[Task]) -> list[tuple[list[Task], set]]:
    """The parts with more tasks; a task joins the parts that touch what it touches."""
    out: list[tuple[list[Task], set] | None] = [(list(a), set(b)) for a, b in parts]
    for t in now:
        own = set(touched_by(t))
        met = [i for i, p in enumerate(out) if p is not None and not own.isdisjoint(p[1])]
        if not met:
            out.append(([t], own))
            continue
        first = out[met[0]]
        for i in met[1:]:
            first[0].extend(out[i][0])
            first[1].update(out[i][1])
            out[i] = None
        first[0].append(t)
        first[1].update(own)
    return [p for p in out if p is not None]


def wave(parts: list[list[Task]], state: DataFrame, made: DataFrame, layout: Layout, ib: int, files: Folder, w: int) -> tuple[DataFrame, DataFrame]:
    spark = state.sparkSession
    plan = [[(t.kind, t.k, t.j, t.i1, t.i2) for t in sorted(part, key=lambda t: t.task_id)] for part in parts]
    touched = sorted({(at, i, j) for at, part in enumerate(plan) for _, _, j, *rows in part for i in rows if i >= 0})
    own = {(at, *x[:2], *x[3:]) for at, part in enumerate(plan) for x in part if x[0][-1] != "U"}
    needs = sorted({(at, kind[:-1], k, i1, i2) for at, part in enumerate(plan) for kind, k, _, i1, i2 in part if kind[-1] == "U"} - own)
    tiles = state.join(F.broadcast(spark.createDataFrame(touched, "task int, i1 int, bj int")), ["i1", "bj"])  # a row per tile of this run
    applied = made.join(F.broadcast(spark.createDataFrame(needs, "task int, kind string, k int, i1 int, i2 int")), ["kind", "k", "i1", "i2"])

    def run(key, table):
        held = tiles_of(table.filter(pa.compute.equal(table.column("tag"), "A")))
        new, changed = [], {}
        found = table.filter(pa.compute.equal(table.column("tag"), "Q"))
        factors = {(f[0], found.column("k")[i].as_py(), f[1], f[2]): f for i in range(len(found)) for f in factors_of(found.slice(i, 1))}
        for kind, k, j, i1, i2 in plan[key[0].as_py()]:
            factor = factors[kind[:-1], k, i1, i2] if kind[-1] == "U" else None
            for row in run_task(kind, k, j, i1, i2, held, factor, layout, ib):
                if row[0] == "A":
                    changed[row[6], row[8]] = row
                    held[row[6], row[8]] = np.reshape(row[11], row[9:11])
                else:
                    new.append(row)
                    factors[kind, k, i1, i2] = (kind, i1, i2, np.reshape(row[11], row[9:11]), np.reshape(row[12], (row[13], row[10])))
        return rows_out([*changed.values(), *new])

    done = files.settled(tiles.unionByName(applied).groupBy("task").applyInArrow(run, CELL), f"wave{w}")
    changed = spark.createDataFrame([x[1:] for x in touched], "i1 int, bj int").distinct()
    state = state.join(F.broadcast(changed), ["i1", "bj"], "left_anti").unionByName(done.where("tag = 'A'"))
    return files.settled(state, f"state{w}"), made.unionByName(done.where("tag = 'Q'"))
