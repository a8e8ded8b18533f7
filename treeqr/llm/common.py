"""Helpers shared by the corpus operators."""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources import give_back, released


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One given table; only Spark's reader touches the path."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. Where the session names none, a local one is made in local mode (tests);
    on a cluster that is an error."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir names no folder that all executors share")
        found = tempfile.mkdtemp(prefix="shared-")
        spark.sparkContext.setCheckpointDir(found)
        found = spark.sparkContext.getCheckpointDir()
    return found.rstrip("/")


#: Folders of the steps that run now, innermost last; empty lists outside any.
_SCRATCH: list[list[tuple[str, str]]] = []


def written(df: DataFrame, name: str, outside: bool = False) -> DataFrame:
    """``df`` written to the shared folder and read again: lineage is cut and lost executors cost nothing. Within
    ``scratch`` the folder goes with the step, unless it is ``outside``."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    if _SCRATCH and not outside:
        _SCRATCH[-1].append((name, path))
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


@contextmanager
def scratch(spark: SparkSession, keep: str = ""):
    """Tables written inside are deleted at the end, but those named ``keep``, which go with the step around; and the
    driver drops what it no longer holds, so that Spark's cleaner removes the shuffle files of the step."""
    _SCRATCH.append([])
    try:
        yield
    finally:
        own = _SCRATCH.pop()
        for name, path in own:
            if name != keep:
                drop_path(spark, path)
            elif _SCRATCH:
                _SCRATCH[-1].append((name, path))
        released(spark)


def drop_path(spark: SparkSession, path: str) -> None:
    """Removes a folder by the file system that holds it."""
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def drop_shared(spark: SparkSession, df: DataFrame) -> None:
    """Removes the files of a table that ``written`` gave."""
    for path in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        drop_path(spark, path)


#: A column that is different in every row; no given table has one of this name.
ROW = "_row_of_table"


def with_row(df: DataFrame) -> DataFrame:
    """``df`` with the column ``ROW``: file and place where it is just a table read from Parquet, else a number given as
    it is written to the shared folder. Either way each reading gives the same."""
    if df._jdf.queryExecution().analyzed().getClass().getSimpleName() == "LogicalRelation":
        try:
            return df.select("*", F.concat_ws(":", F.hex(F.xxhash64("_metadata.file_path")), F.col("_metadata.row_index").cast("string")).alias(ROW))
        except AnalysisException:  # not Parquet
            pass
    return written(df.withColumn(ROW, F.monotonically_increasing_id()), "rows")


def keyed_texts(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id`` and ``text`` as UTF-8 bytes (null: empty); other columns, whatever their names, are left behind."""
    return df.select(df[id_col].alias("doc_id"), F.coalesce(df[text_col].cast("binary"), F.lit(b"")).alias("text"))


def byte_blocks(batches: Iterable[pa.RecordBatch], most: int = 1 << 20) -> Iterator[tuple[list, list[bytes]]]:
    """Ids and texts of a ``keyed_texts`` stream in runs of about ``most`` bytes (a longer text is a run of its own)."""
    for batch in batches:
        ids, texts = batch.column(0), batch.column(1)
        sizes = [x or 0 for x in pa.compute.binary_length(texts).to_pylist()]
        start, held = 0, 0
        for i, n in enumerate(sizes):
            if held and held + n > most:
                yield ids[start:i].to_pylist(), texts[start:i].to_pylist()
                start, held = i, 0
            held += n
        if start < len(sizes):
            yield ids[start:].to_pylist(), texts[start:].to_pylist()


def map_blocks(df: DataFrame, make: Callable[[], Callable[[list, list[bytes]], list]], schema: str, most: int = 1 << 20) -> DataFrame:
    """Runs ``make()`` once per task and the function it gives on every byte-balanced block; that returns columns."""
    fields = to_arrow(schema)
    names, kinds = [n for n, _ in fields], [k for _, k in fields]

    def run(batches):
        import pyarrow.compute  # noqa: F401  byte_blocks needs it on the executor

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        step = make()
        for ids, texts in byte_blocks(batches, most):
            columns = step(ids, texts)
            del ids, texts
            yield pa.RecordBatch.from_arrays([pa.array(c, type=k) for c, k in zip(columns, kinds)], names=names)
            del columns
        give_back()

    return df.mapInArrow(run, schema)


_KEPT: dict = {}


def kept(kind: type, path: str):
    """``kind(path)``, made once per Python worker: its next tasks find the tables loaded and the memo filled. A worker
    keeps one such object, of bounded size."""
    if (kind, path) not in _KEPT:
        _KEPT.clear()
        _KEPT[kind, path] = kind(path)
    return _KEPT[kind, path]


def to_arrow(schema: str) -> list[tuple[str, pa.DataType]]:
    from pyspark.sql.pandas.types import to_arrow_type
    from pyspark.sql.types import _parse_datatype_string

    return [(f.name, to_arrow_type(f.dataType)) for f in _parse_datatype_string(schema)]


def id_type(df: DataFrame) -> str:
    """The type of the id column, as it stands in a schema string."""
    return df.schema["doc_id"].dataType.simpleString()
