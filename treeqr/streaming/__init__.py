"""Factors of streams: a triangle is a mergeable state, so what has been read so far is always exactly factored.

Event times are instants; a time without a zone counts as UTC, so windows don't depend on the session's time zone.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.kernels import canonical, pack, unpack, upper
from ..operators.tree import tree_r, tree_r_by


class RunningR:
    """R over micro-batches. State is a folder with one small file per batch, named by batch id: a batch that is replayed
    after a failure overwrites its own file, so it counts once."""

    def __init__(self, spark: SparkSession, path: str, cols: list[str]):
        self.spark, self.path, self.cols = spark, path.rstrip("/"), cols

    def absorb(self, batch: DataFrame, batch_id: int) -> None:
        cols = [F.col(c).cast("double").alias(c) for c in self.cols]
        tree_r(batch.select(*cols), self.cols, arity=16).r.write.mode("overwrite").parquet(f"{self.path}/batch={batch_id}")

    def start(self, stream: DataFrame, checkpoint: str):
        return stream.writeStream.foreachBatch(self.absorb).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()

    def current(self) -> DataFrame:
        """``i, j, r`` of everything absorbed: the batches' triangles, as rows, are one more tall matrix."""
        n = len(self.cols)
        parts = self.spark.read.schema("i int, j int, r double, batch bigint").parquet(self.path)
        cells = F.map_from_entries(F.collect_list(F.struct("j", "r")))
        rows = parts.groupBy("batch", "i").agg(cells.alias("c")).select(F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda j: F.coalesce(F.element_at("c", j), F.lit(0.0))).alias("x"))
        return tree_r(rows, ["x"], arity=16).r


def micros(df: DataFrame, ts: str) -> Column:
    """A time as microseconds since 1970, whatever the session's time zone."""
    if isinstance(df.schema[ts].dataType, T.TimestampNTZType):
        return F.expr(f"timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', `{ts}`)")
    return F.unix_micros(F.col(ts))


def duration(text: str) -> int:
    return int(pd.Timedelta(text) / pd.Timedelta("1us"))


def window_starts(at: str, size: int, slide: int) -> Column:
    """Starts of all windows that hold a time, in microseconds."""
    last = F.col(at) - F.pmod(F.col(at), F.lit(slide))
    return F.sequence(last - (size // slide - 1) * slide, last, F.lit(slide))


def windowed_r(events: DataFrame, cols: list[str], ts: str = "ts", size: str = "1 day", slide: str | None = None, late: str = "1 hour", running: bool = False) -> DataFrame:
    """``start, n, r`` per window that has rows (``start`` without a zone).

    On a table, windows factor their panes, and sliding ones merge the factors of theirs, so a row is factored once and
    nothing is ever taken out of a factor again. On a stream a window's triangle is state: rows that come ``late`` by more
    than that behind the newest are dropped by the watermark, and a window leaves once, when the watermark has passed its
    end (append mode); with ``running`` it leaves after each batch that has rows of it (update mode)."""
    width, step = duration(size), duration(slide or size)
    if width % step:
        raise ValueError("a window has to be a whole number of slides")
    rows = events.select(micros(events, ts).alias("at"), *(F.col(c).cast("double").alias(c) for c in cols))
    if events.isStreaming:
        return named_start(stream_windows(rows, cols, width, step, late, running))
    panes = tree_r_by(rows.select((F.col("at") - F.pmod("at", F.lit(step))).alias("begin"), *cols), ["begin"], cols)
    if width == step:
        return named_start(panes)
    n = len(cols)

    def merge(pdf: pd.DataFrame) -> pd.DataFrame:
        r = upper(np.vstack([unpack(np.array(x), n) for x in pdf["r"]]))
        return pd.DataFrame({"begin": [pdf["begin"].iloc[0]], "n": [int(pdf["n"].sum())], "r": [pack(canonical(r))]})

    spread = panes.select(F.explode(window_starts("begin", width, step)).alias("begin"), "n", "r")
    return named_start(spread.groupBy("begin").applyInPandas(merge, "begin bigint, n bigint, r array<double>"))


def named_start(windows: DataFrame) -> DataFrame:
    return windows.select(F.expr("timestampadd(MICROSECOND, begin, timestamp_ntz'1970-01-01 00:00:00')").alias("start"), "n", "r")


def stream_windows(rows: DataFrame, cols: list[str], width: int, step: int, late: str, running: bool) -> DataFrame:
    from pyspark.sql.streaming.state import GroupStateTimeout

    n = len(cols)

    def absorb(key, frames, state):
        if state.hasTimedOut:
            count, packed = state.get
            state.remove()
            yield pd.DataFrame({"begin": [key[0]], "n": [count], "r": [pack(canonical(unpack(np.array(packed), n)))]})
            return
        count, packed = state.get if state.exists else (0, [])
        blocks = [unpack(np.array(packed), n)] if count else []
        for f in frames:
            blocks.append(f[cols].to_numpy(float))
            count += len(f)
        r = pack(upper(np.vstack(blocks)))
        state.update((int(count), r.tolist()))
        state.setTimeoutTimestamp(int(key[0] + width) // 1000)
        if running:
            yield pd.DataFrame({"begin": [key[0]], "n": [count], "r": [pack(canonical(unpack(r, n)))]})

    timed = rows.withColumn("instant", F.timestamp_micros("at")).withWatermark("instant", late)
    spread = timed.select("instant", F.explode(window_starts("at", width, step)).alias("begin"), *cols)
    return spread.groupBy("begin").applyInPandasWithState(absorb, "begin bigint, n bigint, r array<double>", "n bigint, r array<double>", "update" if running else "append", GroupStateTimeout.EventTimeTimeout)


def dropped_late(query) -> int:
    """Rows that the watermark has kept from the state, over all batches that the query still reports."""
    return sum(int(s.get("numRowsDroppedByWatermark", 0)) for p in map(as_dict, query.recentProgress) for s in p.get("stateOperators", []))


def as_dict(progress) -> dict:
    import json

    return progress if isinstance(progress, dict) else json.loads(progress.json)


def session_r(events: DataFrame, key: str, cols: list[str], ts: str = "ts", gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """``key, start, n, r`` per session: rows of a key with less than ``gap`` between neighbours. Sums of products are
    aggregated in the JVM, on tables and streams alike (append mode), and Cholesky's steps are expressions on them: meant
    for a few well-conditioned columns, like normal equations."""
    at = F.timestamp_micros(micros(events, ts))
    rows = events.select(F.col(key), at.alias("instant"), *(F.col(c).cast("double").alias(c) for c in cols))
    rows = rows.withWatermark("instant", late) if events.isStreaming else rows
    n = len(cols)
    sums = [F.sum(F.col(cols[i]) * F.col(cols[j])).alias(f"g_{i}_{j}") for i in range(n) for j in range(i, n)]
    out = rows.groupBy(F.col(key), F.session_window("instant", gap).alias("w")).agg(F.count("*").alias("n"), *sums)
    for i in range(n):
        less = [F.col(f"r_{p}_{i}") for p in range(i)]
        out = out.withColumn(f"r_{i}_{i}", F.sqrt(F.greatest(F.col(f"g_{i}_{i}") - sum((x * x for x in less), F.lit(0.0)), F.lit(0.0))))
        for j in range(i + 1, n):
            rest = F.col(f"g_{i}_{j}") - sum((F.col(f"r_{p}_{i}") * F.col(f"r_{p}_{j}") for p in range(i)), F.lit(0.0))
            out = out.withColumn(f"r_{i}_{j}", F.when(F.col(f"r_{i}_{i}") > 0, rest / F.col(f"r_{i}_{i}")).otherwise(0.0))
    start = F.expr("timestampadd(MICROSECOND, unix_micros(w.start), timestamp_ntz'1970-01-01 00:00:00')")
    return out.select(key, start.alias("start"), "n", F.array(*(F.col(f"r_{i}_{j}") for i in range(n) for j in range(i, n))).alias("r"))


def running_r_by_key(stream: DataFrame, key: str, cols: list[str], idle: str | None = None) -> DataFrame:
    """Per key the triangle of all its rows so far, sent out after each batch that has rows of it (update mode). With
    ``idle``, keys leave the state after so much processing time without rows; a query that waits for such timeouts never
    ends by itself, so leave it out with ``availableNow``."""
    from pyspark.sql.streaming.state import GroupStateTimeout

    n = len(cols)
    kind = stream.schema[key].dataType.simpleString()

    def step(k, frames, state):
        if state.hasTimedOut:
            state.remove()
            return
        count, packed = state.get if state.exists else (0, [])
        blocks = [unpack(np.array(packed), n)] if count else []
        for f in frames:
            blocks.append(f[cols].to_numpy(float))
            count += len(f)
        r = pack(upper(np.vstack(blocks))).tolist()
        state.update((count, r))
        if idle:
            state.setTimeoutDuration(int(pd.Timedelta(idle).total_seconds() * 1000))
        yield pd.DataFrame({key: [k[0]], "n": [count], "r": [pack(canonical(unpack(np.array(r), n)))]})

    timeout = GroupStateTimeout.ProcessingTimeTimeout if idle else GroupStateTimeout.NoTimeout
    return stream.select(key, *cols).groupBy(key).applyInPandasWithState(step, f"{key} {kind}, n bigint, r array<double>", "n bigint, r array<double>", "update", timeout)


def late_rows(events: DataFrame, arrival: str, ts: str = "ts", late: str = "1 hour", block: int = 100_000) -> DataFrame:
    """Rows whose time lies further behind the newest time that arrived before them than a watermark allows: what a stream
    that reads in ``arrival`` order row by row would drop. The running maximum goes by blocks of arrivals: a row's block
    against the blocks before it (a row per block, in blocks of blocks), and the row inside its own."""
    from pyspark.sql import Window

    at = micros(events, ts)
    rows = events.withColumns({"_at": at, "_block": F.floor(F.col(arrival) / block), "_far": F.floor(F.col(arrival) / (block * block))})
    past = lambda *keys: Window.partitionBy(*keys)
    tops = rows.groupBy("_far", "_block").agg(F.max("_at").alias("top"))
    far = tops.groupBy("_far").agg(F.max("top").alias("top"))
    above_far = far.select("_far", F.max("top").over(Window.orderBy("_far").rowsBetween(Window.unboundedPreceding, -1)).alias("_above_far"))  # a row per block of blocks
    above = tops.select("_far", "_block", F.max("top").over(past("_far").orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)).alias("_above"))
    seen = rows.withColumn("_newest", F.max("_at").over(past("_far", "_block").orderBy(arrival).rowsBetween(Window.unboundedPreceding, -1)))
    seen = seen.join(above, ["_far", "_block"]).join(above_far, "_far")
    kept = seen.where(F.col("_at") < F.greatest("_newest", "_above", "_above_far") - duration(late))
    return kept.select(*events.columns)
