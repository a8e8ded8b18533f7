"""One-panel tree QR: the path for very tall matrices.

Every input split folds its rows into one small triangle while it streams by, and triangles (packed) merge in a tree.
The matrix itself never moves: what is shuffled is ``n (n + 1) / 2`` numbers per split and stage.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.kernels import canonical, pack, unpack, upper
from ..plans.plan import merge_stages
from ..sources import shared_path

TRIANGLE = "p int, n_rows bigint, r array<double>"


@dataclass
class QRResult:
    """``r`` has ``i, j, r`` (upper part, diagonal not negative); the rest only where asked for."""

    r: DataFrame
    n: int
    factors: DataFrame | None = None
    qtb: DataFrame | None = None
    meta: dict = field(default_factory=dict)

    def dense(self) -> np.ndarray:
        """On the driver: ``n * n`` numbers."""
        out = np.zeros((self.n, self.n))
        for i, j, v in self.r.collect():
            out[i, j] = v
        return out


def block_of(batch: pa.RecordBatch) -> np.ndarray:
    """The numbers of a batch: its double columns, or its one array column."""
    if pa.types.is_list(batch.schema.field(0).type):
        col = batch.column(0)
        flat = col.flatten().to_numpy(zero_copy_only=False)
        return flat.reshape(len(col), -1) if len(col) else np.zeros((0, 0))
    return np.column_stack([c.to_numpy(zero_copy_only=False) for c in batch.columns])


def checked(a: np.ndarray) -> np.ndarray:
    if not np.isfinite(a).all():
        raise ValueError("a matrix entry is null, NaN or infinite")
    return a


def fold(blocks, n: int, rows: int) -> tuple[int, np.ndarray]:
    """The triangle of a stream of blocks; about ``rows`` rows are taken at a time, whatever the batches."""
    r, held, count, seen = np.zeros((0, n)), [], 0, 0

    def absorb():
        return upper(np.vstack([r, *held]))

    for b in blocks:
        for i in range(0, len(b), rows):
            held.append(b[i : i + rows])
            count += len(held[-1])
            seen += len(held[-1])
            if count >= rows:
                r, held, count = absorb(), [], 0
    return seen, absorb() if held else (r if len(r) else np.zeros((n, n)))


def matrix(df: DataFrame, cols: list[str] | None, rhs: list[str] | None = None, extra: list | None = None) -> tuple[DataFrame, int]:
    """The selected columns (doubles or one array), and how many there are. An array's length is that of the first row.
    ``extra`` columns stand behind."""
    cols = list(cols or df.columns)
    if len(cols) == 1 and df.schema[cols[0]].dataType.typeName() == "array":
        head = df.select(F.size(cols[0]).alias("n")).first()
        n, x = (head["n"] if head else 0), F.col(cols[0]).cast("array<double>")
        right = len(rhs or [])
        if rhs:
            x = F.concat(x, F.array(*(F.col(c).cast("double") for c in rhs)))
        sound = F.assert_true(F.coalesce(F.size(x) == n + right, F.lit(False)), F.lit("rows differ in length"))
        return df.select(F.when(sound.isNull(), x).alias("x"), *(extra or [])), n + right
    every = cols + list(rhs or [])
    return df.select(*(F.col(c).cast("double").alias(f"c{i}") for i, c in enumerate(every)), *(extra or [])), len(every)


def leaves(rows: DataFrame, n: int, domains: int | str, batch: int) -> DataFrame:
    """One triangle per domain. With ``splits`` a domain is an input split and nothing moves; a number deals splits into so
    many domains, of which each still folds per split first."""
    count = None if domains == "splits" else int(domains)

    def run(batches):
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        seen, r = fold((checked(block_of(b)) for b in batches), n, batch)
        if seen:
            yield pa.RecordBatch.from_pydict({"p": pa.array([part if count is None else part % count], pa.int32()), "n_rows": pa.array([seen], pa.int64()), "r": pa.array([pack(r)], pa.list_(pa.float64()))})

    return rows.mapInArrow(run, TRIANGLE)


def merge_stage(triangles: DataFrame, n: int, arity: int) -> DataFrame:
    """Triangles whose domain numbers agree when divided by ``arity`` become one; members merge in their order."""

    def run(key, table):
        order = np.argsort(table.column("p").to_numpy(), kind="stable")
        packed = table.column("r").to_pylist()
        r = np.vstack([unpack(np.array(packed[i]), n) for i in order])
        return pa.table({"p": pa.array([key[0].as_py()], pa.int32()), "n_rows": pa.array([sum(table.column("n_rows").to_pylist())], pa.int64()), "r": pa.array([pack(upper(r))], pa.list_(pa.float64()))})

    return triangles.withColumn("g", F.floor(F.col("p") / arity).cast("int")).groupBy("g").applyInArrow(run, TRIANGLE)


def emit(triangles: DataFrame, n: int) -> DataFrame:
    """``i, j, r`` of the canonical factor; no rows where there is no triangle."""

    def run(batches):
        i, j = np.triu_indices(n)
        for b in batches:
            for r in b.column("r").to_pylist():
                full = canonical(unpack(np.array(r), n))
                yield pa.RecordBatch.from_pydict({"i": pa.array(i, pa.int32()), "j": pa.array(j, pa.int32()), "r": full[i, j]})

    return triangles.mapInArrow(run, "i int, j int, r double")


def tree_r(df: DataFrame, cols: list[str] | None = None, domains: int | str = "splits", arity: int | str = 2, rhs: list[str] | None = None, group: int | None = None, batch: int | None = None) -> QRResult:
    """R of the selected columns. ``arity`` 2 is the binary tree, ``'flat'`` one merge of all. ``group`` merges so many
    neighbouring domains first, as a node would its own. Right-hand sides ride along as last columns."""
    rows, n = matrix(df, cols, rhs)
    if n == 0:
        raise ValueError("no columns, or an array column without rows")
    d = rows.rdd.getNumPartitions() if domains == "splits" else int(domains)
    level = leaves(rows, n, domains, batch or max(256, 8 * n))
    left, stages = d, 0
    if domains != "splits" and rows.rdd.getNumPartitions() > d:
        level, stages = merge_stage(level, n, 1), 1  # splits of one domain meet
    if group:
        level, left, stages = merge_stage(level, n, group), -(-left // group), stages + 1
    a = max(2, left) if arity == "flat" else int(arity)
    for _ in range(merge_stages(left, a)):
        level, stages = merge_stage(level, n, a), stages + 1
    return QRResult(emit(level, n), n, meta={"domains": d, "stages": stages, "arity": a, "shuffled_numbers": d * n * (n + 1) // 2})


def tree_stages(df: DataFrame, cols: list[str], arity: int = 2) -> DataFrame:
    """``stage, p, products``: the triangles of every stage, domains being splits, each as its ``R'R``."""
    rows, n = matrix(df, cols)
    level, left, stage = leaves(rows, n, "splits", max(256, 8 * n)), rows.rdd.getNumPartitions(), 0

    def products(batches):
        for b in batches:
            full = [unpack(np.array(r), n) for r in b.column("r").to_pylist()]
            yield pa.RecordBatch.from_pydict({"p": b.column("p"), "products": pa.array([(r.T @ r).tolist() for r in full], pa.list_(pa.list_(pa.float64())))})

    out = None
    while True:
        own = level.mapInArrow(products, "p int, products array<array<double>>").select(F.lit(stage).alias("stage"), "p", "products")
        out = own if out is None else out.unionByName(own)
        if left <= 1:
            return out
        level, left, stage = merge_stage(level, n, arity), -(-left // arity), stage + 1


def tree_r_by(df: DataFrame, keys: list[str], cols: list[str], most_keys: int = 20_000) -> DataFrame:
    """One small factor per key: ``keys, n, r`` (packed, canonical). A task keeps a triangle for each of up to ``most_keys``
    keys before it sends them on, so a key with very many rows leaves a task as one triangle or a few."""
    if {"n", "r"} & set(keys):
        raise ValueError("keys named n or r would clash with the result")
    n, own = len(cols), [f"k{i}" for i in range(len(keys))]
    rows = df.select(*(F.col(f"`{k}`").alias(o) for k, o in zip(keys, own)), *(F.col(c).cast("double").alias(f"c{i}") for i, c in enumerate(cols)))
    shape = T.StructType([*rows.schema.fields[: len(keys)], T.StructField("n", T.LongType()), T.StructField("r", T.ArrayType(T.DoubleType()))])

    def sent(held: dict, schema: pa.Schema) -> pa.RecordBatch:
        columns = [pa.array([k[i] for k in held], schema.field(o).type) for i, o in enumerate(own)]
        counts, triangles = pa.array([c for c, _ in held.values()], pa.int64()), pa.array([pack(r) for _, r in held.values()], pa.list_(pa.float64()))
        return pa.RecordBatch.from_arrays([*columns, counts, triangles], names=[*own, "n", "r"])

    def partial(batches):
        held, schema = {}, None
        for b in batches:
            schema = b.schema
            x = checked(np.column_stack([b.column(f"c{i}").to_numpy(zero_copy_only=False) for i in range(n)]))
            groups = pa.table([*(b.column(o) for o in own), pa.array(np.arange(len(b)))], names=[*own, "at"]).group_by(own, use_threads=False).aggregate([("at", "list")])
            at = groups.column("at_list").combine_chunks()
            ends, places = at.offsets.to_numpy(), at.values.to_numpy()
            for key, lo, hi in zip(zip(*(groups.column(o).to_pylist() for o in own)), ends, ends[1:]):
                count, r = held.get(key, (0, np.zeros((0, n))))
                held[key] = count + int(hi - lo), upper(np.vstack([r, x[places[lo:hi]]]))
            if len(held) > most_keys:
                yield sent(held, schema)
                held = {}
        if held:
            yield sent(held, schema)

    def merge(key, table):
        r = upper(np.vstack([unpack(np.array(p), n) for p in table.column("r").to_pylist()]))
        total = sum(table.column("n").to_pylist())
        return pa.table({**{o: table.column(o).slice(0, 1) for o in own}, "n": pa.array([total], pa.int64()), "r": pa.array([pack(canonical(r))], pa.list_(pa.float64()))})

    merged = rows.mapInArrow(partial, shape).groupBy(*own).applyInArrow(merge, shape)
    return merged.select(*(F.col(o).alias(k) for k, o in zip(keys, own)), "n", "r")


# the tree with its factors

PART = "tag string, p int, level int, seq int, n_rows bigint, r array<double>, low array<double>, top array<double>, keys array<bigint>"


def parts_out(rows: list[tuple]) -> pa.Table:
    kinds = [pa.string(), pa.int32(), pa.int32(), pa.int32(), pa.int64(), *[pa.list_(pa.float64())] * 3, pa.list_(pa.int64())]
    names = [x.split()[0] for x in PART.split(", ")]
    return pa.table({c: pa.array(v, k) for c, v, k in zip(names, zip(*rows) if rows else [[]] * len(names), kinds)})


def tree_factors(df: DataFrame, cols: list[str], key: str, arity: int = 16, batch: int | None = None) -> QRResult:
    """R and the factors of the tree, out of one scan. Each split folds its rows block by block; the orthogonal factor of each
    step is kept in two parts, for what was folded before (``top``) and for the block's own rows (``low``), under the rows'
    ``key``. A merge keeps the part of each member. All are written as the scan goes on; ``tree_form_q`` puts Q together."""
    rows, n = matrix(df.select(key, *cols), cols, extra=[F.col(key).cast("bigint").alias("key")])
    if n == 0:
        raise ValueError("no columns, or an array column without rows")
    size = batch or max(256, 8 * n)

    def run(batches):
        from pyspark import TaskContext

        part, seq, seen, r = TaskContext.get().partitionId(), 0, 0, np.zeros((0, n))
        for b in batches:
            x, ids = checked(block_of(b.drop_columns(["key"]))), b.column("key").to_numpy()
            for i in range(0, len(x), size):
                block = x[i : i + size]
                q, new = np.linalg.qr(np.vstack([r, block]))
                top, low = np.zeros((n, n)), np.zeros((len(block), n))
                top[: len(r), : len(new)], low[:, : len(new)] = q[: len(r)], q[len(r) :]
                yield from parts_out([("Q", part, 0, seq, len(block), None, low.ravel(), top.ravel(), ids[i : i + size])]).to_batches()
                r, seq, seen = new, seq + 1, seen + len(block)
        if seen:
            yield from parts_out([("R", part, 0, 0, seen, pack(upper(r)), None, None, None)]).to_batches()

    base = shared_path(df.sparkSession, "tree")
    paths = [f"{base}/level=0"]
    rows.mapInArrow(run, PART).write.parquet(paths[0])

    def read(path: str) -> DataFrame:
        return df.sparkSession.read.schema(PART).parquet(path)

    def merge(level: int):
        def join(key, table):
            order = np.argsort(table.column("p").to_numpy(), kind="stable")
            packed, members = table.column("r").to_pylist(), table.column("p").to_pylist()
            q, r = np.linalg.qr(np.vstack([unpack(np.array(packed[i]), n) for i in order]))
            out = [("Q", members[i], level, 0, n, None, q[at * n : (at + 1) * n].ravel(), None, None) for at, i in enumerate(order)]
            return parts_out([*out, ("R", key[0].as_py(), level, 0, sum(table.column("n_rows").to_pylist()), pack(r), None, None, None)])

        return join

    triangles, left, levels = read(paths[0]).where("tag = 'R'"), rows.rdd.getNumPartitions(), 0
    while left > 1:
        levels, left = levels + 1, -(-left // arity)
        paths.append(f"{base}/level={levels}")
        triangles.withColumn("g", F.floor(F.col("p") / arity).cast("int")).groupBy("g").applyInArrow(merge(levels), PART).write.parquet(paths[-1])
        triangles = read(paths[-1]).where("tag = 'R'")
    factors = df.sparkSession.read.schema(PART).parquet(*paths).where("tag = 'Q'")
    return QRResult(emit(triangles.select("p", "n_rows", "r"), n), n, factors, meta={"kind": "tree", "levels": levels, "arity": arity, "signs": signs_of(triangles, n)})


def signs_of(triangles: DataFrame, n: int) -> list[float]:
    """Of the rows of R, as ``canonical`` turns them; ``n`` numbers."""
    r = triangles.select("r").first()
    return np.where(np.diag(unpack(np.array(r["r"]), n)) < 0, -1.0, 1.0).tolist() if r else [1.0] * n


def tree_form_q(result: QRResult) -> DataFrame:
    """``key, x``: the rows of the economy Q that goes with the canonical R. What each member of a merge is multiplied with
    goes down the tree, ``n x n`` numbers a split; then every split's factors, in one shuffle, from the last to the first."""
    n, arity = result.n, result.meta["arity"]
    spark = result.factors.sparkSession
    root = np.diag(result.meta["signs"]).ravel().tolist()
    down = spark.createDataFrame([(0, root)], "p int, c array<double>")
    square = pa.list_(pa.float64())

    def times(batches):
        for b in batches:
            parts, cs = (b.column(x).to_pylist() for x in ("low", "c"))
            yield pa.RecordBatch.from_pydict({"p": b.column("p"), "c": pa.array([(np.array(x).reshape(n, n) @ np.array(c).reshape(n, n)).ravel() for x, c in zip(parts, cs)], square)})

    for level in range(result.meta["levels"], 0, -1):
        own = result.factors.where(f"level = {level}").select("p", F.floor(F.col("p") / arity).cast("int").alias("g"), "low")
        down = own.join(down.withColumnRenamed("p", "g"), "g").select("p", "low", "c").mapInArrow(times, "p int, c array<double>")
    steps = result.factors.where("level = 0").select("p", "seq", "low", "top", "keys", F.lit(None).cast("array<double>").alias("c"))
    heads = down.select("p", F.lit(2**31 - 1).alias("seq"), F.lit(None).cast("array<double>").alias("low"), F.lit(None).cast("array<double>").alias("top"), F.lit(None).cast("array<bigint>").alias("keys"), "c")
    dealt = steps.unionByName(heads).repartition("p").sortWithinPartitions("p", F.desc("seq"))

    def rows(batches):
        c = None
        for b in batches:
            for low, top, keys, head in zip(*(b.column(x) for x in ("low", "top", "keys", "c"))):
                if head.is_valid:
                    c = head.values.to_numpy().reshape(n, n)
                    continue
                x = low.values.to_numpy().reshape(-1, n) @ c
                c = top.values.to_numpy().reshape(n, n) @ c
                yield pa.RecordBatch.from_arrays([keys.values, pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * n), pa.array(x.ravel()))], names=["key", "x"])

    return dealt.mapInArrow(rows, "key bigint, x array<double>")
