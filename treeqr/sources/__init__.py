"""Where matrices come from and go to: table scans, generators, tiles, row numbers, domains, saved factors."""

from __future__ import annotations

import ctypes
import gc
import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from functools import reduce
from itertools import accumulate
from typing import NamedTuple

import pyarrow as pa
from py4j.protocol import Py4JError
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TILE = "bi int, bj int, nr int, nc int, a array<double>"


#: Lists of paths that are being noted down, one for each ``passing`` that is under way.
NOTED: list[list[str]] = []
#: Spark's switch for removing a query's shuffle files when it ends.
SHUFFLES_GO = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
UNIONS_MEET = "spark.sql.unionOutputPartitioning"


def load(spark: SparkSession, where: str, name: str, fmt: str = "parquet", **options) -> DataFrame:
    path = f"{where}/{name}.{fmt}"
    return spark.read.parquet(path) if fmt == "parquet" else spark.read.format(fmt).options(**options).load(path)


def shared_path(spark: SparkSession, name: str) -> str:
    """A new path in the folder that all executors share. Where the session names none, a local one is made in local mode
    (tests); on a cluster that is an error."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir names no folder that all executors share")
        import tempfile

        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="shared-"))
        found = spark.sparkContext.getCheckpointDir()
    path = f"{found.rstrip('/')}/{name}-{uuid.uuid4().hex}"
    for noted in NOTED:
        noted.append(path)
    return path


def dropped(spark: SparkSession, *paths: str) -> None:
    """Deletes files of the shared folder that nothing reads any more."""
    for path in paths:
        at = spark._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


@contextmanager
def passing(spark: SparkSession) -> Iterator[None]:
    """What is written to the shared folder within goes at the end, and the shuffle files of a query when it ends: for results
    that have been used by then."""
    before = spark.conf.get(SHUFFLES_GO, None)
    NOTED.append(noted := [])
    spark.conf.set(SHUFFLES_GO, "true")
    try:
        yield
    finally:
        NOTED.remove(noted)
        spark.conf.unset(SHUFFLES_GO) if before is None else spark.conf.set(SHUFFLES_GO, before)
        dropped(spark, *noted)


def settled(df: DataFrame, name: str, most: int = 0) -> DataFrame:
    """``df`` written to the shared folder and read again, which cuts its lineage and survives lost executors. Files have
    ``most`` rows, where that is given."""
    path = shared_path(df.sparkSession, name)
    df.write.option("maxRecordsPerFile", most).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def give_back() -> None:
    """Returns freed memory of this Python process to the system."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def released(spark: SparkSession) -> bool:
    """What a step has left on the driver goes: garbage of Python and of the JVM, and what the C library still holds of the
    memory that the JVM's threads have freed, in an arena for each of many threads. False where this JDK can't give the
    last one back (17.0.9 or later can, on Linux)."""
    gc.collect()
    jvm = spark.sparkContext._jvm
    jvm.System.gc()
    give_back()
    try:
        # by its interface, as the server's own class is not open to calls
        invoke = next(m for m in jvm.java.lang.Class.forName("javax.management.MBeanServerConnection").getMethods() if m.getName() == "invoke")
        call = spark.sparkContext._gateway.new_array(jvm.java.lang.Object, 4)
        call[0], call[1] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap"
        invoke.invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), call)
    except Py4JError:
        return False
    return True


def uniform_matrix(spark: SparkSession, m: int, n: int, seed: int = 1, lo: float = -1.0, hi: float = 1.0, partitions: int | None = None) -> DataFrame:
    """``row_id, x``: entries depend on seed, row and column alone, so any partitioning gives the same matrix."""
    unit = F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda j: (F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.col("row_id"), j), 11)) * (2.0**-53) * (hi - lo) + lo)
    return spark.range(0, m, 1, partitions or spark.sparkContext.defaultParallelism).select(F.col("id").alias("row_id"), unit.alias("x"))


def normal_matrix(spark: SparkSession, m: int, n: int, seed: int = 1) -> DataFrame:
    """Standard normal entries out of two uniform ones each."""
    u = uniform_matrix(spark, m, 2 * n, seed, 0.0, 1.0)
    pair = F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda j: F.sqrt(-2 * F.log(F.get("x", j) + 2.0**-54)) * F.cos(2 * 3.141592653589793 * F.get("x", j + n)))
    return u.select("row_id", pair.alias("x"))


def conditioned_matrix(spark: SparkSession, m: int, n: int, cond: float, seed: int = 1, rank: int | None = None) -> DataFrame:
    """Singular values fall evenly on a log scale from 1 to ``1 / cond`` (zero beyond ``rank``) to within the spread of a tall
    random matrix: a random block times a diagonal times a fixed orthogonal matrix."""
    import numpy as np

    q, _ = np.linalg.qr(np.random.default_rng(seed).normal(size=(n, n)))
    d = np.logspace(0, -np.log10(cond), n)
    d[rank or n :] = 0
    right = (d[:, None] * q.T) * np.sqrt(3.0 / m)
    columns = [F.array(*map(F.lit, right[:, j].tolist())) for j in range(n)]
    mixed = [F.aggregate(F.zip_with("x", c, lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v) for c in columns]
    return uniform_matrix(spark, m, n, seed).select("row_id", F.array(*mixed).alias("x"))


def with_row_index(df: DataFrame, order: list[str], name: str = "row_idx") -> DataFrame:
    return indexed(df, order, name)[0]


class Pieces(NamedTuple):
    """Files that hold numbered rows in order, along each of which ``key`` counts up by one."""

    rows: DataFrame
    key: str
    files: list[tuple[int, int, str, int]]  # number of its first row, how many rows, path, key of its first row


def indexed(df: DataFrame, order: list[str], name: str = "row_idx", pieces: bool = False) -> tuple:
    """Dense numbers from 0 in the given order, and how many rows there are: range partitions, a count for each (one number
    per partition reaches the driver), and a running number within. The range-sorted rows are written once, so both passes
    see the same ones. Rows that lie in that order already stay where they are. ``pieces`` adds the files, for ``in_spans``."""
    found = in_place(df, order)
    if found:
        total = sum(n for _, n, _, _ in found.files)
        offsets = df.sparkSession.createDataFrame([(file, at - low) for at, _, file, low in found.files], "_file string, _shift bigint")  # a row per file
        by_file = df.withColumn("_file", F.col("_metadata.file_path")).join(F.broadcast(offsets), "_file")
        out = by_file.withColumn(name, F.col(order[0]).cast("bigint") + F.col("_shift")).drop("_file", "_shift"), total
        return (*out, found) if pieces else out
    ranged = settled(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumns({"_part": F.spark_partition_id(), "_mono": F.monotonically_increasing_id()}), "ranged")
    counts = sorted((r["_part"], r["count"], r["low"], r["file"]) for r in ranged.groupBy("_part", F.col("_metadata.file_path").alias("file")).agg(F.count("*").alias("count"), F.min("_mono").alias("low")).collect())
    total, shift, files = 0, {}, []
    for part, n, low, file in sorted(counts, key=lambda c: c[2]):
        files.append((total, n, file, low))
        shift.setdefault(part, total - low)
        total += n
    offsets = df.sparkSession.createDataFrame(list(shift.items()) or [(0, 0)], "_part int, _shift bigint")  # a row per partition
    out = ranged.join(F.broadcast(offsets), "_part").withColumn(name, F.col("_mono") + F.col("_shift")).drop("_part", "_mono", "_shift"), total
    return (*out, Pieces(ranged, "_mono", files)) if pieces else out


def scanned(df: DataFrame) -> bool:
    """Whether rows come from files as they are there: none is left out, repeated or moved."""
    plan = df._jdf.queryExecution().optimizedPlan()
    while plan.nodeName() == "Project":
        plan = plan.children().apply(0)
    return plan.nodeName().startswith("LogicalRelation") or plan.nodeName().startswith("Relation")


def in_place(df: DataFrame, order: list[str]) -> Pieces | None:
    """Files along each of which the one order column counts up by one, and no two of which overlap in it (a row per file
    reaches the driver): their rows need no shuffle and no copy to be numbered. None for all others."""
    if len(order) > 1 or df.schema[order[0]].dataType.typeName() not in ("integer", "long") or not scanned(df):
        return None
    key = F.col(order[0]).cast("bigint")
    low = key - F.col("_metadata.row_index")
    try:
        by_file = df.groupBy(F.col("_metadata.file_path").alias("file")).agg(F.count("*").alias("n"), F.count(key).alias("known"), F.min(low).alias("low"), F.max(low).alias("high"))
    except AnalysisException:  # files without row numbers
        return None
    found = by_file.collect()
    if not found or any(f["n"] != f["known"] or f["low"] != f["high"] for f in found):
        return None
    found.sort(key=lambda f: f["low"])
    if any(a["low"] + a["n"] > b["low"] for a, b in zip(found, found[1:])):
        return None
    starts = [0, *accumulate(f["n"] for f in found)]
    return Pieces(df, order[0], [(at, f["n"], f["file"], f["low"]) for at, f in zip(starts, found)])


def in_spans(pieces: Pieces, cuts: list[int], name: str = "row_idx") -> DataFrame:
    """Numbered rows, a partition for each span of numbers that begins at a cut, read in order out of the files that hold them in
    order: nothing is shuffled or sorted. To be used within ``apart``."""
    total, spans = sum(n for _, n, _, _ in pieces.files), []
    for lo, hi in zip(cuts, [*cuts[1:], total]):
        parts = []
        for at, n, file, low in pieces.files:
            if max(at, lo) < min(at + n, hi):
                number = F.col(pieces.key).cast("bigint") + (at - low)
                part = pieces.rows.where(F.col("_metadata.file_path") == file)
                inside = at >= lo and at + n <= hi
                parts.append((part if inside else part.where(number.between(lo, hi - 1))).withColumn(name, number))
        if parts:
            spans.append(reduce(DataFrame.unionAll, parts).coalesce(1))
    return reduce(DataFrame.unionAll, spans)


@contextmanager
def apart(spark: SparkSession) -> Iterator[None]:
    """Single partitions that are put together stay partitions of their own (Spark 4.1 would make one of them)."""
    before = spark.conf.get(UNIONS_MEET, None)
    spark.conf.set(UNIONS_MEET, "false")
    try:
        yield
    finally:
        spark.conf.unset(UNIONS_MEET) if before is None else spark.conf.set(UNIONS_MEET, before)


def with_domain(df: DataFrame, p: int, how: str = "split", key: str | None = None) -> DataFrame:
    """Adds ``p``: the input split a row is in, a range or hash of ``key``, or ``key`` itself."""
    if how == "split":
        return df.withColumn("p", F.spark_partition_id() % p)
    if how == "hash":
        return df.withColumn("p", F.pmod(F.xxhash64(key), F.lit(p)).cast("int"))
    if how == "key":
        return df.withColumn("p", F.col(key).cast("int"))
    bounds = df.approxQuantile(key, [i / p for i in range(1, p)], 0.01) if p > 1 else []
    cells = sum((F.when(F.col(key) > b, 1).otherwise(0) for b in bounds), F.lit(0))
    return df.withColumn("p", cells.cast("int"))


def to_tiles(df: DataFrame, nb: int, n: int, m: int, index: str = "row_idx", x: str = "x") -> DataFrame:
    """Row form (dense ``index``, array ``x`` of ``n`` numbers) to square tiles of order ``nb``; the last ones are ragged."""
    nt = -(-n // nb)
    cut = F.posexplode(F.array(*(F.slice(x, j * nb + 1, min(nb, n - j * nb)) for j in range(nt)))).alias("bj", "part")
    cells = df.select(F.floor(F.col(index) / nb).cast("int").alias("bi"), F.col(index).alias("i"), cut)
    rows = F.transform(F.array_sort(F.collect_list(F.struct("i", "part"))), lambda r: r["part"])
    tiles = cells.groupBy("bi", "bj").agg(rows.alias("rows"))
    return tiles.select("bi", "bj", F.size("rows").alias("nr"), F.size(F.get("rows", F.lit(0))).alias("nc"), F.flatten("rows").alias("a"))


def from_tiles(tiles: DataFrame, nb: int) -> DataFrame:
    """Back to ``row_idx, x``."""
    each = tiles.select("bi", "bj", F.explode(F.transform(F.sequence(F.lit(0), F.col("nr") - 1), lambda i: F.struct((F.col("bi") * nb + i).cast("bigint").alias("row_idx"), F.slice("a", i * F.col("nc") + 1, F.col("nc")).alias("part")))).alias("r"))
    parts = F.transform(F.array_sort(F.collect_list(F.struct("bj", "r.part"))), lambda r: r["part"])
    return each.groupBy("r.row_idx").agg(F.flatten(parts).alias("x"))
