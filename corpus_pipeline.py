"""A corpus from raw documents to training ids, in stages that each write a table for the next.

Every stage but the last takes and returns rows of ``documents``:

1. quality: the classifier, trained on the labelled documents, scores every text; rejected documents go.
2. near_duplicates: one document of each group of similar documents stays, the one of smallest id
   (null ids last; of rows that repeat an id, one).
3. repeats: words in passages that stand elsewhere too go; a text that loses none stays as it is.
4. mixture: sources are brought to their target weights; a document taken twice stands there twice, in training order.
5. encoding: ids of every document, checked by decoding digests.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treeqr.llm import bpe, mixing, quality, queries, simhash, substrings
from treeqr.llm.common import ROW, table, with_row, written


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    model = quality.train(docs, table(spark, sf_dir, "labels"))
    return quality.with_score(docs, model).where("_quality_score >= 0.5").select(*docs.columns)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    rows = with_row(docs)
    return rows.join(simhash.repeated_rows(rows, ROW), ROW, "left_anti").select(*docs.columns)


def repeat_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    kept = substrings.remove_repeats(docs, window=35, carry=docs.columns)
    return kept.withColumns({"text": F.col("kept"), "n_chars": F.length("kept").cast(docs.schema["n_chars"].dataType)}).select(*docs.columns)


def mixture_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed(docs)


def encoding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return bpe.encode_decode(docs, queries.tokenizer("word_bpe_49k.json"))


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality", quality_stage),
    ("near_duplicates", near_duplicate_stage),
    ("repeats", repeat_stage),
    ("mixture", mixture_stage),
    ("encoding", encoding_stage),
]

#: Training, fingerprints and encoding have no SQL form; tests hold the stages against brute force instead.
ORACLE_SQL: str | None = None


#: Rows of a batch between the JVM and Python: whole texts, of which both sides hold a batch or two for each task.
BATCH_ROWS = 1000


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", BATCH_ROWS)  # changes memory, not results
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
