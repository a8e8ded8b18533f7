"""Task graphs, their edges derived from what tasks read and write, and their profile."""

from __future__ import annotations

from collections import defaultdict

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .plan import Layout, Task, accesses, tasks


def edges_of(todo: list[Task], half_tiles: bool = True, barriers: bool = False) -> set[tuple[int, int]]:
    """``(before, after)``. A read waits for the last write of the region, a write for that and for the reads since."""
    wrote: dict = {}
    read = defaultdict(list)
    out = set()
    for t in todo:
        touched = {}
        for tile, half, mode in accesses(t):
            region = (tile, half if half_tiles else "*")
            touched[region] = "w" if "w" in (mode, touched.get(region)) else "r"
        for region, mode in touched.items():
            if region in wrote:
                out.add((wrote[region], t.task_id))
            if mode == "w":
                out.update((x, t.task_id) for x in read.pop(region, []))
                wrote[region] = t.task_id
            else:
                read[region].append(t.task_id)
    if barriers:
        for k in {t.k for t in todo}:
            panel, update = ([t.task_id for t in todo if t.k == k and (t.kind[-1] == "U") == u] for u in (False, True))
            following = [t.task_id for t in todo if t.k == k + 1 and t.kind[-1] != "U"]
            out.update((a, b) for x, y in ((panel, update), (update or panel, following)) for a in x for b in y)
    return {(a, b) for a, b in out if a != b}


def depths(n: int, edges: set[tuple[int, int]], weight=None) -> list[float]:
    """Longest path that ends with each task; tasks are numbered in an order that respects the edges."""
    before = defaultdict(list)
    for a, b in edges:
        before[b].append(a)
    out: list[float] = []
    for t in range(n):
        out.append(max((out[a] for a in before[t]), default=0) + (weight[t] if weight else 1))
    return out


def widest_antichain(n: int, edges: set[tuple[int, int]]) -> int:
    """Most tasks of which none depends on another: by matching in the transitive closure, sets of tasks as bits."""
    after = [0] * n
    for a, b in sorted(edges, reverse=True):
        after[a] |= 1 << b | after[b]
    mate: dict[int, int] = {}  # of a later task, the earlier one
    held: dict[int, int] = {}  # and back
    free = (1 << n) - 1
    for a in range(n):
        came, unseen, queue, end = {}, (1 << n) - 1, [a], -1
        for x in queue:
            if open_ends := after[x] & free:
                end = (open_ends & -open_ends).bit_length() - 1
                came[end] = x
                break
            reach = after[x] & unseen
            unseen &= ~reach
            while reach:
                b = (reach & -reach).bit_length() - 1
                reach &= reach - 1
                came[b] = x
                queue.append(mate[b])
        if end >= 0:
            free &= ~(1 << end)
        while end >= 0:  # along the path every task changes its mate
            x = came[end]
            mate[end], held[x], end = x, end, held.get(x, -1)
    return n - len(mate)


def dag_profile(layout: Layout, half_tiles: bool = True) -> dict[str, float]:
    """Tasks, edges, depth (unit and weighted), widest level, widest antichain and total work."""
    todo = tasks(layout)
    edges = edges_of(todo, half_tiles, layout.variant == "tree_sync")
    level = depths(len(todo), edges)
    weight = [t.weight for t in todo]
    width = max(level.count(x) for x in set(level))
    return {"tasks": len(todo), "edges": len(edges), "depth": int(max(level)), "weighted_depth": int(max(depths(len(todo), edges, weight))), "level_width": width, "width": widest_antichain(len(todo), edges), "work": sum(weight)}


def task_frame(spark: SparkSession, layout: Layout) -> DataFrame:
    rows = [(t.task_id, t.kind, t.k, t.j, t.i1, t.i2, layout.domain_of(t.i1), layout.domain_of(t.i2) if t.i2 >= 0 else -1, t.stage, t.weight) for t in tasks(layout)]
    return spark.createDataFrame(rows, "task_id int, kind string, k int, j int, i1 int, i2 int, p1 int, p2 int, stage int, weight int")


def access_frame(spark: SparkSession, layout: Layout, half_tiles: bool = True) -> DataFrame:
    rows = [(t.task_id, tile[0], tile[1], half if half_tiles else "*", mode) for t in tasks(layout) for tile, half, mode in accesses(t)]
    frame = spark.createDataFrame(rows, "task_id int, bi int, bj int, half string, mode string")
    return frame.groupBy("task_id", "bi", "bj", "half").agg(F.max("mode").alias("mode"))


def edge_frame(access: DataFrame) -> DataFrame:
    """The same edges by window functions, a region at a time: each write opens a span of reads."""
    w = Window.partitionBy("bi", "bj", "half").orderBy("task_id")
    past = w.rowsBetween(Window.unboundedPreceding, -1)
    x = access.withColumn("last_write", F.last(F.when(F.col("mode") == "w", F.col("task_id")), ignorenulls=True).over(past))
    to_write = x.where("last_write is not null").select(F.col("last_write").alias("src"), F.col("task_id").alias("dst"))
    writes = x.where("mode = 'w'").select("bi", "bj", "half", F.col("task_id").alias("dst"), F.coalesce("last_write", F.lit(-1)).alias("span"))
    reads = x.where("mode = 'r'").select("bi", "bj", "half", F.col("task_id").alias("src"), F.coalesce("last_write", F.lit(-1)).alias("span"))
    return to_write.union(reads.join(writes, ["bi", "bj", "half", "span"]).select("src", "dst")).where("src <> dst").distinct()
