"""Tiled QR of row-ordered matrices: the sequential panel, the domain, the full and the synchronous variants, and Q.

A domain is a partition whose tile rows stream by in order: its head row is kept, every other row is folded into it and
leaves at once, so a task holds two tile rows whatever the domain's length. In the full variant every tile row is a row
of its own until a tree of pairs merges them, inside domains first. Merges between domains touch head rows only; rows
that are not in a pair of a stage pass through it on keys of their own.

The first panel is fused with reading: rows become tiles as they are factored. Between panels what is left of the matrix is
written to the shared folder once, heads separately; those writes are the only barriers, and ``meta['barriers']`` counts
them. The split form, used by ``tile`` and ``tree_sync``, factors the panel alone, and then updates every (domain, tile
column) as a stream of its own, so that updates of one domain run in parallel.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import kernels as K
from ..plans.plan import Layout, merge_stages, tree_pairs
from ..sources import Pieces, apart, dropped, in_spans, indexed, settled, shared_path, to_tiles
from .tree import QRResult

CELL = "tag string, k int, level int, seq int, kind string, p int, i1 int, i2 int, bj int, nr int, nc int, a array<double>, t array<double>, ib int"
NUMBERS = pa.list_(pa.float64())
#: Most bytes that two tile rows may have, as a task holds them.
STRIP_BYTES = 1 << 30
#: About so many rows fold into a domain's head at a time where no factors are kept.
STRIP_ROWS = 1 << 11


def rows_out(rows: list[tuple]) -> pa.Table:
    kinds = [pa.string(), *[pa.int32()] * 3, pa.string(), *[pa.int32()] * 6, NUMBERS, NUMBERS, pa.int32()]
    names = [x.split()[0] for x in CELL.split(", ")]
    columns = list(zip(*rows)) if rows else [[] for _ in names]
    return pa.table({n: pa.array(c, k) for n, c, k in zip(names, columns, kinds)})


def tile_row(k: int, p: int, i: int, j: int, a: np.ndarray, tag: str = "A") -> tuple:
    return tag, k, 0, 0, "", p, i, -1, j, *a.shape, a.ravel(), None, 0


def factor_row(k: int, level: int, seq: int, kind: str, p: int, i1: int, i2: int, v: np.ndarray, t: np.ndarray) -> tuple:
    return "Q", k, level, seq, kind, p, i1, i2, k, *v.shape, v.ravel(), t.ravel(), t.shape[0]


def arrays(column) -> list[np.ndarray]:
    flat, at = column.values.to_numpy(zero_copy_only=False), column.offsets.to_numpy()
    return [flat[a:b] for a, b in zip(at, at[1:])]


def tiles_of(table: pa.Table) -> dict[tuple[int, int], np.ndarray]:
    cols = [table.column(c).to_pylist() for c in ("i1", "bj", "nr", "nc")]
    a = arrays(table.column("a").combine_chunks()) if len(table) else []
    return {(i, j): np.array(x).reshape(nr, nc) for i, j, nr, nc, x in zip(*cols, a)}


def factors_of(table: pa.Table) -> list[tuple]:
    """``(kind, i1, i2, v, t)`` in the order in which they were made."""
    out = []
    for r in sorted(table.to_pylist(), key=lambda r: (r["level"], r["seq"])):
        v = np.array(r["a"]).reshape(r["nr"], r["nc"])
        out.append((r["kind"], r["i1"], r["i2"], v, np.array(r["t"]).reshape(r["ib"], r["nc"])))
    return out


def update(tiles: dict, factors: list[tuple], columns: list[int], trans: bool = True) -> None:
    for kind, i1, i2, v, t in factors if trans else factors[::-1]:
        for j in columns:
            if kind == "F":
                tiles[i1, j] = K.tile_apply(v, t, tiles[i1, j], trans)
            else:
                tiles[i1, j], tiles[i2, j] = K.stack_apply(v, t, tiles[i1, j], tiles[i2, j], trans)


def packed(rows: Iterator[tuple], many: int = 64) -> Iterator[pa.RecordBatch]:
    """Rows of ``CELL`` as batches."""
    held = []
    for r in rows:
        held.append(r)
        if len(held) >= many:
            yield from rows_out(held).to_batches()
            held = []
    if held:
        yield from rows_out(held).to_batches()


def strips_of_rows(batches, nb: int, n: int, layout: Layout | None = None) -> Iterator[tuple[int, int, dict[int, np.ndarray]]]:
    """``p, i, tiles`` of each tile row, from rows ``p, row_idx, x`` in order. With ``layout`` tile rows that are no panel's head
    come several at a time, under the number of the first, as one taller tile each column."""
    now, held, many, last = None, [], max(1, STRIP_ROWS // nb), -1

    def cut():
        block = np.vstack(held)
        return *now, {j: block[:, j * nb : (j + 1) * nb] for j in range(-(-n // nb))}

    for b in batches:
        if not len(b):
            continue
        x = b.column("x")
        a = x.flatten().to_numpy(zero_copy_only=False)
        if x.null_count or (np.diff(x.offsets.to_numpy()) != n).any():
            raise ValueError("rows differ in length")
        if not np.isfinite(a).all():
            raise ValueError("a matrix entry is null, NaN or infinite")
        row = b.column("row_idx").to_numpy()
        if row[0] <= last or (np.diff(row) != 1).any():
            raise RuntimeError("rows are not in order")
        a, p, i, last = a.reshape(len(b), n), b.column("p").to_numpy(), row // nb, row[-1]
        if layout:
            free = np.maximum(p * layout.loc + 1, layout.panels)
            i = np.where(i < free, i, free + (i - free) // many * many)
        cuts = [0, *(np.flatnonzero(np.diff(i)) + 1).tolist(), len(b)]
        for lo, hi in zip(cuts, cuts[1:]):
            if now != (own := (int(p[lo]), int(i[lo]))):
                if held:
                    yield cut()
                now, held = own, []
            held.append(a[lo:hi])
    if held:
        yield cut()


def strips_of_tiles(batches) -> Iterator[tuple[int, int, dict[int, np.ndarray]]]:
    """The same from tiles sorted by ``p, i1``."""
    now, held = None, {}
    for b in batches:
        cols = [b.column(c).to_pylist() for c in ("p", "i1", "bj", "nr", "nc")]
        for p, i, j, nr, nc, a in zip(*cols, arrays(b.column("a"))):
            if now != (p, i):
                if held:
                    yield *now, held
                now, held = (p, i), {}
            held[j] = np.array(a).reshape(nr, nc)
    if held:
        yield *now, held


def folded(strips, layout: Layout, k: int, ib: int, keep: bool) -> Iterator[tuple]:
    """A panel inside its domains. Each domain's first tile row is factored and stays; in ``full`` every row is. The others
    fold into it and leave, without their part of the panel, which is zero now. ``keep`` adds the factors."""
    alone = layout.variant == "full"
    at, top, i1, seq = None, {}, -1, 0

    def out(p: int, i: int) -> Iterator[tuple]:
        # without factors the rows below the last panel's triangles, all zero, are of no more use
        short = not keep and k == layout.nt - 1
        yield from (tile_row(k, p, i, j, x[: x.shape[1]] if short else x) for j, x in top.items())

    for p, i, tiles in strips:
        later = [j for j in tiles if j > k]
        if alone or p != at:
            yield from out(at, i1)
            at, top, i1, seq = p, tiles, i, 0
            top[k], v, t = K.tile_factor(top[k], ib)
            for j in later:
                top[j] = K.tile_apply(v, t, top[j])
            made = "F", i, -1
        else:
            top[k], v, t = K.stack_factor(top[k], tiles[k], ib)
            for j in later:
                top[j], tiles[j] = K.stack_apply(v, t, top[j], tiles[j])
            yield from (tile_row(k, p, i, j, tiles[j]) for j in later)
            made = "S", i1, i
        if keep:
            yield factor_row(k, 0, seq, made[0], p, made[1], made[2], v, t)
            seq += 1
    yield from out(at, i1)


def local_pass(state: DataFrame, layout: Layout, k: int, ib: int, keep: bool, rows: tuple[int, int, Pieces] | None = None) -> DataFrame:
    """One panel inside domains, each a partition in order of its rows; tile rows are dealt at will in ``full``. ``rows``
    (tile order, width, and the files of the rows) says that the state still has rows, not tiles: these are read in order from
    where they lie."""
    spread, shape = 4 * state.sparkSession.sparkContext.defaultParallelism, rows[:2] if rows else None
    if rows:
        nb, _, pieces = rows
        whole = -(-layout.mt // min(spread, 2 * len(pieces.files))) if layout.variant == "full" else layout.loc
        cuts = [i * nb for i in range(0, layout.mt, whole)]
        dealt = in_spans(pieces, cuts).select(F.floor(F.col("row_idx") / (nb * layout.loc)).cast("int").alias("p"), "row_idx", "x")
    elif layout.variant == "full":
        dealt = state.repartitionById(min(spread, layout.mt), F.col("i1")).sortWithinPartitions("p", "i1")
    else:
        dealt = state.repartitionById(layout.p, F.col("p")).sortWithinPartitions("p", "i1")

    def run(batches):
        together = None if keep or layout.variant == "full" else layout
        yield from packed(folded(strips_of_rows(batches, *shape, together) if shape else strips_of_tiles(batches), layout, k, ib, keep))

    return dealt.mapInArrow(run, CELL)


def pair_of(place, level: int, row="i1"):
    """The pair of a stage that the member number ``place`` is in; below zero, a key of its own, for who is in none."""
    return F.when(place % 2 ** (level - 1) == 0, F.floor(place / 2**level)).otherwise(-1 - F.col(row)).cast("int")


def head_place(layout: Layout, k: int):
    return F.col("p") - layout.active(k)[0]


def local_place(layout: Layout, k: int):
    """The number of a tile row among those of its domain that the panel still has."""
    return F.col("i1") - F.greatest(F.lit(k), F.col("p") * layout.loc)


def merged(rows: DataFrame, layout: Layout, k: int, level: int, group: list[str], place, stage: int, ib: int, keep: bool) -> DataFrame:
    """One stage of pairs over tiles of ``rows``; what else is in ``rows`` passes through."""

    def run(key, table):
        old = table.filter(pa.compute.equal(table.column("tag"), "Q")).select(table.column_names[:-1])
        tiles = tiles_of(table.filter(pa.compute.equal(table.column("tag"), "A")))
        members, out = sorted({i for i, _ in tiles}), []
        if key[-1].as_py() >= 0 and len(members) == 2:
            a, b = members
            tiles[a, k], v, t = K.stack_factor(tiles[a, k], tiles.pop((b, k)), ib, True)
            update(tiles, [("M", a, b, v, t)], [j for i, j in tiles if i == a and j > k])
            out = [factor_row(k, level, a, "M", layout.domain_of(a), a, b, v, t)] if keep else []
        out += [tile_row(k, layout.domain_of(i), i, j, x) for (i, j), x in tiles.items()]
        return pa.concat_tables([rows_out(out), old.cast(rows_out([]).schema)])

    own = F.when(F.col("tag") == "A", pair_of(place, stage)).otherwise(-1 - F.col("i1"))
    return rows.withColumn("g", own).groupBy(*group, "g").applyInArrow(run, CELL)


class Folder:
    """The files of one factorization: a write per step, and one scan for all that hold rows of R (``r``) or factors (``q``)."""

    def __init__(self, spark, name: str):
        self.spark, self.base, self.held = spark, shared_path(spark, name), {"r": [], "q": []}

    def settled(self, df: DataFrame, name: str, holds: str = "") -> DataFrame:
        path = f"{self.base}/{name}"
        with apart(self.spark):
            df.write.parquet(path)
        for kind in holds:
            self.held[kind].append(path)
        return self.spark.read.schema(CELL).parquet(path)

    def drop(self, *names: str) -> None:
        """Files that nothing reads again."""
        paths = [f"{self.base}/{name}" for name in names]
        dropped(self.spark, *paths)
        for held in self.held.values():
            held[:] = [path for path in held if path not in paths]

    def all(self, kind: str, mark: int = 0) -> DataFrame:
        """Everything of a kind, or what has come since there were ``mark`` files of it."""
        return self.spark.read.schema(CELL).parquet(*self.held[kind][mark:])


def panel(state: DataFrame, layout: Layout, k: int, ib: int, files: Folder, keep: bool, rows: tuple[int, int, Pieces] | None = None) -> tuple[DataFrame, DataFrame, list[str]]:
    """Written rows below the heads, written heads with their merges done, and the names of what the former are read from."""
    names, last = [f"local{k}"], not keep and k == layout.panels - 1
    done = files.settled(local_pass(state, layout, k, ib, keep, rows), f"local{k}", "q")
    below, level = [], 0
    if layout.variant == "full":
        for stage in range(1, merge_stages(max(len(layout.rows(d, k)) for d in layout.active(k))) + 1):
            level += 1
            member = (F.col("tag") == "A") & (local_place(layout, k) % 2 ** (stage - 1) == 0)
            below.append(done.where("tag = 'A'").where(~member))
            done = files.settled(merged(done.where(member), layout, k, level, ["p"], local_place(layout, k), stage, ib, keep), f"local{k}s{stage}", "q")
            names.append(f"local{k}s{stage}")
            if last:  # what is below the heads is of no more use
                files.drop(names.pop(0))
    at_head = (F.col("tag") == "A") & F.col("i1").isin(layout.heads(k))
    below.append(done.where("tag = 'A'").where(~at_head))
    heads = done.where(at_head)
    for stage in range(1, merge_stages(len(layout.active(k))) + 1):
        heads = merged(heads, layout, k, level + stage, [], head_place(layout, k), stage, ib, keep)
    rest = below[0]
    for x in below[1:]:
        rest = rest.unionByName(x)
    return rest, files.settled(heads.withColumn("tag", F.when(F.col("tag") == "A", "H").otherwise(F.col("tag"))), f"heads{k}", "rq"), names


def as_tiles(heads: DataFrame) -> DataFrame:
    return heads.where("tag = 'H'").withColumn("tag", F.lit("A"))


def local_apply(tiles: DataFrame, factors: DataFrame, layout: Layout, k: int, columns: list[int], trans: bool) -> DataFrame:
    """``Q'`` or ``Q`` of a panel's folds: for each (domain, tile column) a stream of tiles and factors. The domain's head
    comes first and stays; then rows come in the order of the folds (or against it), each with its factor before it."""
    alone = layout.variant == "full"
    f = factors.where("level = 0").withColumn("bj", F.explode(F.array(*map(F.lit, columns))))
    first = F.greatest(F.lit(k), F.col("p") * layout.loc)
    row = F.when(F.col("tag") == "Q", F.when(F.col("i2") >= 0, F.col("i2")).otherwise(F.col("i1"))).otherwise(F.col("i1"))
    both = tiles.unionByName(f).withColumns({"row": row, "is_tile": F.col("tag") == "A"})
    if not alone:
        # the head, its own factor first when folds are followed and last when they are undone
        early = F.when(F.col("row") != first, 2).when(F.col("tag") == "A", 0).otherwise(1 if trans else 3)
        both = both.withColumn("turn", early)
    else:
        both = both.withColumn("turn", F.lit(2))
    step = F.col("row") if trans else -F.col("row")
    keys = ["row", "bj"] if alone else ["p", "bj"]
    dealt = both.repartition(*keys).sortWithinPartitions("p", "bj", "turn", step, "is_tile")

    def run(batches):
        yield from packed(applied(batches, k, trans, alone))

    return dealt.select(*[c.split()[0] for c in CELL.split(", ")]).mapInArrow(run, CELL)


def applied(batches, k: int, trans: bool, alone: bool) -> Iterator[tuple]:
    now, top, i1, fold = None, None, -1, None
    for b in batches:
        names = ("tag", "kind", "p", "i1", "i2", "bj", "nr", "nc", "ib")
        cols = [b.column(c).to_pylist() for c in names]
        t_of = b.column("t").to_pylist()
        for (tag, kind, p, a, c, j, nr, nc, ib), x, t in zip(zip(*cols), arrays(b.column("a")), t_of):
            x = np.array(x).reshape(nr, nc)
            if not alone and now != (p, j):
                if top is not None:
                    yield tile_row(k, now[0], i1, now[1], top)
                now, top, i1, fold = (p, j), None, -1, None
            if tag == "Q":
                if kind == "F" and not alone:
                    top = K.tile_apply(x, np.array(t).reshape(ib, nc), top, trans)
                else:
                    fold = x, np.array(t).reshape(ib, nc)
            elif alone:
                yield tile_row(k, p, a, j, K.tile_apply(*fold, x, trans))
            elif top is None:
                top, i1 = x, a
            else:
                top, x = K.stack_apply(*fold, top, x, trans)
                yield tile_row(k, p, a, j, x)
    if top is not None:
        yield tile_row(k, now[0], i1, now[1], top)


def merge_apply(rows: DataFrame, factors: DataFrame, layout: Layout, k: int, level: int, group: list[str], place, stage: int, columns: list[int], trans: bool) -> DataFrame:
    """One stage of the tree on tiles; a group is a pair's two tiles of one tile column."""
    f = factors.where(f"level = {level}").withColumn("bj", F.explode(F.array(*map(F.lit, columns)))).withColumn("g", pair_of(place, stage))

    def run(key, left, right):
        held = tiles_of(left)
        if len(right):
            update(held, factors_of(right), sorted({j for _, j in held}), trans)
        return rows_out([tile_row(k, layout.domain_of(i), i, j, a) for (i, j), a in held.items()])

    keys = [*group, "g", "bj"]
    return rows.withColumn("g", pair_of(place, stage)).groupBy(*keys).cogroup(f.groupBy(*keys)).applyInArrow(run, CELL)


def apply_panel(tiles: DataFrame, factors: DataFrame, layout: Layout, k: int, columns: list[int], files: Folder, name: str, trans: bool = True) -> DataFrame:
    """``Q'`` or ``Q`` of one panel on tiles of any matrix with the same tile rows. Members of a stage are written with it, so
    rows that are done with are not read again."""
    own = factors.where(f"k = {k}")
    local = merge_stages(max(len(layout.rows(d, k)) for d in layout.active(k))) if layout.variant == "full" else 0
    tree = merge_stages(len(layout.active(k)))
    at_head = F.col("i1").isin(layout.heads(k))
    active, rest = tiles.where(F.col("i1") >= k), tiles.where(F.col("i1") < k)

    def fold(x: DataFrame) -> DataFrame:
        return files.settled(local_apply(x, own, layout, k, columns, trans), f"{name}fold{k}")

    def inside(x: DataFrame, stages) -> DataFrame:
        for s in stages:
            member = local_place(layout, k) % 2 ** (s - 1) == 0
            done = files.settled(merge_apply(x.where(member), own, layout, k, s, ["p"], local_place(layout, k), s, columns, trans), f"{name}inside{k}s{s}")
            x = x.where(~member).unionByName(done)
        return x

    def across(x: DataFrame, stages) -> DataFrame:
        heads = x.where(at_head)
        for s in stages:
            heads = merge_apply(heads, own, layout, k, local + s, [], head_place(layout, k), s, columns, trans)
        return x.where(~at_head).unionByName(files.settled(heads, f"{name}heads{k}")) if tree else x

    if trans:
        out = across(inside(fold(active), range(1, local + 1)), range(1, tree + 1))
    else:
        out = fold(inside(across(active, range(tree, 0, -1)), range(local, 0, -1)))
    return rest.unionByName(out)


def as_state(tiles: DataFrame, layout: Layout) -> DataFrame:
    return tiles.select(F.lit("A").alias("tag"), F.lit(0).alias("k"), F.lit(0).alias("level"), F.lit(0).alias("seq"), F.lit("").alias("kind"), F.floor(F.col("bi") / layout.loc).cast("int").alias("p"), F.col("bi").alias("i1"), F.lit(-1).alias("i2"), "bj", "nr", "nc", "a", F.lit(None).cast("array<double>").alias("t"), F.lit(0).alias("ib"))


def numbered(df: DataFrame, x: str, order: list[str]) -> tuple[DataFrame, int, Pieces]:
    """Rows with their numbers in the given order, how many there are, and their files; several factorizations can share them."""
    return indexed(df.select(F.col(x).cast("array<double>").alias("x"), *(F.col(c).alias(f"order{i}") for i, c in enumerate(order))), [f"order{i}" for i in range(len(order))], pieces=True)


def qr(df: DataFrame, x: str = "x", order: list[str] | None = None, variant: str = "domain", domains: int = 1, tile: int = 200, inner: int = 40, fused: bool | None = None, want: str = "factors", lookahead: bool = False, rows: tuple[DataFrame, int, Pieces] | None = None) -> QRResult:
    """QR of an array column, rows in the given order. ``fused`` updates all tile columns as the panel streams by (the default
    but for ``tile`` and ``tree_sync``); a task holds two tile rows. ``want='r'`` keeps no factors: no Q, less to write.

    With ``lookahead`` (split form only) the next tile column is updated first, and its panel is factored while another thread's
    jobs update the rest: the panel leaves the critical path where the cluster has room for both."""
    if lookahead and variant == "tree_sync":
        raise ValueError("tree_sync waits for all updates by definition")
    fused = False if lookahead else fused
    order, spark, keep = order or ["row_id"], df.sparkSession, want == "factors"
    rows, m, pieces = rows or numbered(df, x, order)
    head = rows.select(F.size("x").alias("n")).first()
    if head is None:
        raise ValueError("a matrix without rows")
    n = head["n"]
    if 16 * tile * n > STRIP_BYTES:
        raise ValueError(f"two tile rows of {tile} x {n} numbers are too much for a task: take smaller tiles")
    layout = Layout(-(-m // tile), -(-n // tile), domains, variant)
    # one tile column leaves nothing to update, so without factors rows fold as they come in every variant
    fused = variant not in ("tile", "tree_sync") or layout.nt == 1 and not keep if fused is None else fused
    files, barriers = Folder(spark, "qr"), 1
    state, shape, old = rows, (tile, n, pieces), []
    if not fused:
        state, shape = files.settled(as_state(to_tiles(rows.select("row_idx", sound(n)), tile, n, m), layout), "tiles"), None
        barriers += 1
    if fused:
        for k in range(layout.panels):
            below, heads, names = panel(state, layout, k, inner, files, keep, shape)
            if not keep:
                files.drop(*old)
            old, state, shape = names, below.unionByName(as_tiles(heads)).where(f"i1 > {k} and bj > {k}"), None
            barriers += 2
    else:
        barriers += split_panels(state, layout, inner, files, lookahead)
    entry = F.posexplode("a").alias("at", "raw")
    done = files.all("r").where("tag = 'H' and i1 = k")
    raw = done.select("i1", "bj", "nc", entry).select((F.col("i1") * tile + F.floor(F.col("at") / F.col("nc"))).cast("int").alias("i"), (F.col("bj") * tile + F.col("at") % F.col("nc")).cast("int").alias("j"), "raw").where("i <= j")
    signs = raw.where("i = j").select("i", F.when(F.col("raw") < 0, -1.0).otherwise(1.0).alias("sign"))  # n numbers
    r = raw.join(F.broadcast(signs), "i").select("i", "j", (F.col("raw") * F.col("sign") + 0.0).alias("r"))
    merges = sum(merge_stages(len(layout.active(k))) for k in range(layout.panels))
    meta = {"layout": layout, "tile": tile, "inner": inner, "m": m, "barriers": barriers, "stages": merges, "signs": signs, "order": order, "x": x}
    return QRResult(r, n, files.all("q").where("tag = 'Q'") if keep else None, meta=meta)


def split_panels(state: DataFrame, layout: Layout, ib: int, files: Folder, lookahead: bool) -> int:
    """Panels and updates as jobs of their own; gives the number of barriers."""
    column, rest, barriers = state.where("bj = 0"), lambda: state.where("bj > 0"), 0

    def updated(k: int, part: DataFrame, made: DataFrame, columns: list[int], name: str) -> DataFrame:
        out = apply_panel(part, made, layout, k, columns, files, name)
        files.settled(out.where(f"i1 = {k}").withColumn("tag", F.lit("H")), f"{name}top{k}", "r")
        return out.where(f"i1 > {k}")

    with ThreadPoolExecutor(1) as pool:
        for k in range(layout.panels):
            mark, later = len(files.held["q"]), list(range(k + 1, layout.nt))
            panel(column, layout, k, ib, files, True)
            barriers += 2
            if not later:
                continue
            made, trailing = files.all("q", mark).where("tag = 'Q'"), rest()  # waits for updates still under way
            barriers += 2
            if lookahead:
                column = updated(k, trailing.where(f"bj = {k + 1}"), made, later[:1], "near")
                job = pool.submit(updated, k, trailing.where(f"bj > {k + 1}"), made, later[1:], "far") if later[1:] else None
                rest = job.result if job else rest
            else:
                whole = updated(k, trailing, made, later, "update")
                column, rest = whole.where(f"bj = {k + 1}"), lambda whole=whole, k=k: whole.where(f"bj > {k + 1}")
    return barriers


def sound(n: int):
    """``x`` where it has ``n`` finite numbers; an error where it has not."""
    fine = F.coalesce(F.size("x") == n, F.lit(False))
    finite = F.forall("x", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf")))
    checked = F.assert_true(fine, F.lit("rows differ in length")).isNull() & F.assert_true(finite, F.lit("a matrix entry is null, NaN or infinite")).isNull()
    return F.when(checked, F.col("x")).alias("x")


def apply_q(result: QRResult, b: DataFrame, trans: bool = True) -> DataFrame:
    """``Q'b`` or ``Qb`` for ``b`` in row form (``row_idx, x``), with the implicit Q of the factors."""
    if result.factors is None:
        raise ValueError("no factors were kept: factor with want='factors'")
    layout, tile = result.meta["layout"], result.meta["tile"]
    m, n = b.agg(F.count("*"), F.first(F.size("x"))).first()
    files = Folder(b.sparkSession, "q")
    tiles = files.settled(as_state(to_tiles(b, tile, n, m), layout), "rhs")
    columns = list(range(-(-n // tile)))
    for k in range(layout.panels) if trans else range(layout.panels)[::-1]:
        tiles = apply_panel(tiles, result.factors, layout, k, columns, files, "q", trans)
    return rows_of(tiles, tile)


def rows_of(state: DataFrame, tile: int) -> DataFrame:
    from ..sources import from_tiles

    return from_tiles(state.select(F.col("i1").alias("bi"), "bj", "nr", "nc", "a"), tile)


def form_q(result: QRResult) -> DataFrame:
    """The economy Q, ``row_idx, x`` with as many columns as R has rows; its signs go with the canonical R."""
    m, width = result.meta["m"], min(result.meta["m"], result.n)
    sign = {r["i"]: r["sign"] for r in result.meta["signs"].collect()}  # n numbers
    eye = result.r.sparkSession.range(m).select(F.col("id").alias("row_idx"), F.transform(F.sequence(F.lit(0), F.lit(width - 1)), lambda j: F.when(j == F.col("id"), 1.0).otherwise(0.0)).alias("x"))
    q = apply_q(result, eye, trans=False)
    flips = F.array(*(F.lit(sign.get(i, 1.0)) for i in range(width)))
    return q.select("row_idx", F.zip_with("x", flips, lambda a, s: a * s + 0.0).alias("x"))


def indirect_q(df: DataFrame, r: np.ndarray, x: str = "x", passes: int = 1) -> DataFrame:
    """``A R^-1`` row by row, without factors; a second pass repairs what an ill-conditioned R has cost."""
    from .tree import tree_r

    def through(frame: DataFrame, inverse: np.ndarray) -> DataFrame:
        def run(batches):
            for b in batches:
                col = b.column(b.schema.get_field_index(x))
                a = col.flatten().to_numpy(zero_copy_only=False).reshape(len(col), -1) @ inverse
                new = pa.array(list(a), NUMBERS)
                yield pa.RecordBatch.from_arrays([new if n == x else b.column(i) for i, n in enumerate(b.schema.names)], names=b.schema.names)

        return frame.mapInArrow(run, frame.schema)

    out = through(df.withColumn(x, F.col(x).cast("array<double>")), np.linalg.inv(r))
    for _ in range(passes - 1):
        out = settled(out, "q")
        out = through(out, np.linalg.inv(tree_r(out, [x]).dense()))
    return out


def save_result(result: QRResult, path: str) -> None:
    """R, the factors (a folder per panel) and what is needed to go on with them, under ``path``."""
    spark = result.r.sparkSession
    result.r.write.parquet(f"{path}/r")
    if result.factors is not None:
        result.factors.withColumn("step", F.col("k" if "k" in result.factors.columns else "level")).write.partitionBy("step").parquet(f"{path}/factors")
    meta = {k: v for k, v in result.meta.items() if k not in ("layout", "signs")}
    if "layout" in result.meta:
        lay = result.meta["layout"]
        meta |= {"layout": [lay.mt, lay.nt, lay.p, lay.variant]}
        result.meta["signs"].write.parquet(f"{path}/signs")
    else:
        meta |= {"signs": result.meta.get("signs")}
    spark.createDataFrame([(json.dumps({"n": result.n, "factors": result.factors is not None, "meta": meta}),)], "meta string").write.parquet(f"{path}/meta")


def load_result(spark, path: str) -> QRResult:
    """A saved result; a step of Q reads that panel's folder only."""
    held = json.loads(spark.read.parquet(f"{path}/meta").first()["meta"])
    meta = held["meta"]
    if "layout" in meta:
        meta |= {"layout": Layout(*meta["layout"]), "signs": spark.read.parquet(f"{path}/signs")}
    factors = None
    if held["factors"]:
        read = spark.read.parquet(f"{path}/factors")
        # the folder's name says the same as the column, and prunes files
        factors = read.withColumn("k" if "k" in read.columns else "level", F.col("step")).drop("step")
    return QRResult(spark.read.schema("i int, j int, r double").parquet(f"{path}/r"), held["n"], factors, meta=meta)
