"""Substring deduplication by fixed-block anchors.

A window of ``window`` words holds a whole block of ``block`` words that starts at a multiple of ``block``, since
``2 * block - 1 <= window``. So two equal windows meet at an anchor: a non-overlapping reference block of one
document that is also a rolling window of the other. Three passes over the documents, dealt into groups:

1. every group sends the hashes of its reference blocks and of all its rolling windows of ``block`` words to the
   hash's bucket, each hash once per group; buckets answer with the reference blocks that stand more than once;
2. windows of ``window`` words over an anchor extend the hits: their 96-bit hashes go to buckets in turn, which
   answer with those that start at two places or more; runs of them are the maximal exact repeats;
3. the words that such windows cover are removed.

Hashes travel packed, five bytes for a block, and never more than once per group, so a passage that very many
documents share costs a bucket one entry per group. A false anchor only costs a check in pass 2.

Words are runs of anything but space and U+0009 to U+000D. Null or empty text has none; documents shorter than a
window lose nothing; repeated rows are repeats of each other; other columns are ignored unless asked for with
``carry``; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from .common import ROW, give_back, with_row
from .words import hashed_words

FIRST, SECOND = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
KEY_BITS = 38


def powers(hashes: np.ndarray, factor: np.uint64, size: int) -> np.ndarray:
    """At each place the polynomial in ``factor`` of the next ``size`` hashes (wrapping 64-bit; places too near the end
    hold what is left), put together from runs of doubling length."""
    out, done, run, length, step = None, 0, hashes, 1, factor
    while True:
        if size & length:
            if out is None:
                out = run.copy()
            else:
                out[: len(out) - done] += run[done:] * np.uint64(pow(int(factor), done, 1 << 64))
            done += length
        length *= 2
        if length > size:
            return out
        half = length // 2
        longer = run.copy()
        longer[: max(0, len(run) - half)] += run[half:] * step
        run, step = longer, np.uint64(pow(int(step), 2, 1 << 64))


def mixed(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(32))
    h = h * np.uint64(0xD6E8FEB86659FD93)
    return h ^ (h >> np.uint64(29))


class Words:
    """The words of a group's documents, end to end."""

    def __init__(self, texts: list[bytes]):
        give_back()  # what the group before has left
        self.texts = texts
        self.hashes, self.lengths = hashed_words(texts)
        self.starts = np.cumsum(self.lengths) - self.lengths
        self.place = np.arange(len(self.hashes)) - np.repeat(self.starts, self.lengths)
        self.left = np.repeat(self.lengths, self.lengths) - self.place

    def blocks(self, block: int, buckets: int) -> tuple[np.ndarray, np.ndarray]:
        """Places where a block fits, and there bucket and key in one number (bucket above ``KEY_BITS``)."""
        at = np.flatnonzero(self.left >= block)
        h = mixed(powers(self.hashes, FIRST, block))[at]
        bucket = (h >> np.uint64(KEY_BITS)) % np.uint64(buckets)
        return at, bucket << np.uint64(KEY_BITS) | h & np.uint64((1 << KEY_BITS) - 1)

    def windows(self, window: int) -> tuple[np.ndarray, np.ndarray]:
        """Two hashes of the window at each place, the second of 32 bits."""
        return mixed(powers(self.hashes, FIRST, window)), mixed(powers(self.hashes, SECOND, window)) >> np.uint64(32)


def pack(values: np.ndarray, width: int) -> bytes:
    return np.ascontiguousarray(values.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width]).tobytes()


def unpack(data: bytes, width: int) -> np.ndarray:
    out = np.zeros((len(data) // width, 8), np.uint8)
    out[:, :width] = np.frombuffer(data, np.uint8).reshape(-1, width)
    return out.reshape(-1).view("<u8")


def joined(column, width: int) -> tuple[np.ndarray, np.ndarray]:
    """All packed values of a column, and the row that each comes from."""
    data = column.to_pylist()
    return unpack(b"".join(data), width), np.repeat(np.arange(len(data)), [len(x) // width for x in data])


def runs(ordered: np.ndarray) -> np.ndarray:
    """Starts of the runs of equal values."""
    return np.flatnonzero(np.r_[True, ordered[1:] != ordered[:-1]]) if len(ordered) else np.zeros(0, np.int64)


def message(column: str, own: list[int], other: int, data: list[bytes], reverse: bool = False) -> pa.Table:
    names = ("grp", "bucket") if not reverse else ("bucket", "grp")
    return pa.table({names[1]: pa.array(own, pa.int64()), names[0]: pa.array([other] * len(own), pa.int64()), column: pa.array(data, pa.binary())})


def by_bucket(bucket: np.ndarray, grp: int, values: np.ndarray, width: int) -> pa.Table:
    """Messages from a group, one per bucket; ``bucket`` is in order."""
    at = runs(bucket)
    ends = np.r_[at[1:], len(bucket)]
    return message("data", bucket[at].astype(np.int64).tolist(), grp, [pack(values[a:b], width) for a, b in zip(at, ends)])


def answers(table: pa.Table, keep: np.ndarray, source: np.ndarray, values: np.ndarray, width: int) -> pa.Table:
    """Messages from a bucket back to the groups that asked."""
    source, values = source[keep], values[keep]
    order = np.argsort(source, kind="stable")
    source, values = source[order], values[order]
    at = runs(source)
    ends = np.r_[at[1:], len(source)]
    groups = table.column("grp").to_pylist()
    return pa.table({"grp": pa.array([groups[source[a]] for a in at], pa.int64()), "bucket": pa.array([table.column("bucket")[0].as_py()] * len(at), pa.int64()), "data": pa.array([pack(values[a:b], width) for a, b in zip(at, ends)], pa.binary())})


MESSAGE = "bucket bigint, grp bigint, data binary"
ANSWER = "grp bigint, bucket bigint, data binary"


def remove_repeats(df: DataFrame, window: int = 35, block: int | None = None, id_col: str = "doc_id", text_col: str = "text", carry: list[str] | None = None, group_bytes: int = 5 << 20, bucket_words: int = 1 << 20) -> DataFrame:
    """``doc_id, n_words, n_removed, kept_sha256`` per row. With ``carry``, those columns of ``df`` and ``kept`` (the text
    itself where nothing is removed, else the kept words joined by one space) instead."""
    block = block or (window + 1) // 2
    assert 2 * block - 1 <= window
    rows = with_row(df)  # groups are dealt by row, so rows of one id, or of none, are many groups
    blank = F.coalesce(rows[text_col].cast("binary"), F.lit(b""))
    total = df.agg(F.sum(F.octet_length(df[text_col]))).first()[0] or 0
    groups, buckets = max(8, -(-total // group_bytes)), min(1 << 24, max(8, -(-total // 6 // bucket_words)))
    extra = [rows[c] for c in carry or []]
    docs = rows.select(F.pmod(F.xxhash64(ROW), F.lit(groups)).alias("grp"), rows[id_col].alias("doc_id"), blank.alias("text"), *(c.alias(f"carry{i}") for i, c in enumerate(extra)))

    def ask(key, table):
        words = Words(table.column("text").to_pylist())
        at, code = words.blocks(block, buckets)
        reference = (words.place[at] % block == 0).astype(np.uint64)
        code = np.sort(code << np.uint64(2) | reference << np.uint64(1))
        first = runs(code >> np.uint64(2))
        if not len(first):
            return message("data", [], 0, [])
        several = (np.diff(np.r_[first, len(code)]) > 1).astype(np.uint64)
        found = np.bitwise_or.reduceat(code, first) | several
        return by_bucket(found >> np.uint64(KEY_BITS + 2), key[0].as_py(), found, 5)

    def anchors(key, table):
        value, source = joined(table.column("data"), 5)
        order = np.argsort(value >> np.uint64(2), kind="stable")
        value, source = value[order], source[order]
        first = runs(value >> np.uint64(2))
        size = np.diff(np.r_[first, len(value)])
        flags = np.bitwise_or.reduceat(value, first)
        good = ((size > 1) | (flags & np.uint64(1) > 0)) & (flags & np.uint64(2) > 0)
        return answers(table, np.repeat(good, size), source, value >> np.uint64(2), 5)

    def extend(key, docs, replies):
        if not len(docs) or not len(replies):
            return message("data", [], 0, [])
        words = Words(docs.column("text").to_pylist())
        at, code = words.blocks(block, buckets)
        known, source = joined(replies.column("data"), 5)
        known = known | np.array(replies.column("bucket").to_pylist(), np.uint64)[source] << np.uint64(KEY_BITS)
        hit = np.zeros(len(words.hashes) + 1, np.int64)
        hit[at[np.isin(code, known)] + 1] = 1
        before = np.cumsum(hit)
        full = np.flatnonzero(words.left >= window)
        full = full[before[full + window - block + 1] > before[full]]
        a, b = words.windows(window)
        a, b = a[full], b[full]
        order = np.lexsort((a, b))
        a, b = a[order], b[order]
        twice = (a[1:] == a[:-1]) & (b[1:] == b[:-1])
        keep = np.r_[True, ~(twice[1:] & twice[:-1]), True][: len(a)] if len(a) > 1 else np.ones(len(a), bool)
        a, b = a[keep], b[keep]  # a window that a group has more than once goes out twice
        bucket = b * np.uint64(buckets) >> np.uint64(32)
        at = runs(bucket)
        ends = np.r_[at[1:], len(bucket)]
        return message("data", bucket[at].astype(np.int64).tolist(), key[0].as_py(), [pack(a[x:y], 8) + pack(b[x:y], 4) for x, y in zip(at, ends)])

    def repeated(key, table):
        give_back()
        data = table.column("data").to_pylist()
        n = [len(x) // 12 for x in data]
        a = unpack(b"".join([x[: 8 * k] for x, k in zip(data, n)]), 8)
        b = unpack(b"".join([x[8 * k :] for x, k in zip(data, n)]), 4)
        source = np.repeat(np.arange(len(data)), n)
        order = np.lexsort((source, b, a))
        a, b, source = a[order], b[order], source[order]
        first = np.flatnonzero(np.r_[True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])])
        size = np.diff(np.r_[first, len(a)])
        keep = np.repeat(size > 1, size)
        return answers(table, keep, source, a, 8)

    def removed(docs: pa.Table, replies: pa.Table) -> tuple[Words, np.ndarray]:
        words = Words(docs.column("text").to_pylist())
        drop = np.zeros(len(words.hashes) + 1, np.int64)
        if len(replies):
            known, _ = joined(replies.column("data"), 8)
            full = np.flatnonzero(words.left >= window)
            full = full[np.isin(words.windows(window)[0][full], known)]
            np.add.at(drop, full, 1)
            np.add.at(drop, full + window, -1)
        return words, np.cumsum(drop)[:-1] > 0

    def clean(key, docs, replies):
        words, drop = removed(docs, replies)
        kept, gone = [], []
        for text, start, n in zip(words.texts, words.starts.tolist(), words.lengths.tolist()):
            out = drop[start : start + n]
            gone.append(int(out.sum()))
            whole = text.split()
            kept.append(b" ".join([w for w, x in zip(whole, out.tolist()) if not x] if gone[-1] else whole))
        if carry is not None:
            texts = [t if not g else k for t, k, g in zip(words.texts, kept, gone)]
            columns = [docs.column(f"carry{i}") for i in range(len(carry))]
            return pa.table([*columns, pa.array(texts, pa.binary())], schema=carried)
        return pa.table({"doc_id": docs.column("doc_id"), "n_words": pa.array(words.lengths), "n_removed": pa.array(gone, pa.int64()), "kept_sha256": pa.array([hashlib.sha256(k).hexdigest() for k in kept], pa.string())})

    kinds = [df.schema[c].dataType for c in carry or []]
    carried = pa.schema([*((f"carry{i}", to_arrow_type(k)) for i, k in enumerate(kinds)), ("kept", pa.binary())])
    shape = ", ".join([*(f"carry{i} {k.simpleString()}" for i, k in enumerate(kinds)), "kept binary"]) if carry is not None else f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_words bigint, n_removed bigint, kept_sha256 string"
    blocks = docs.groupBy("grp").applyInArrow(ask, MESSAGE).groupBy("bucket").applyInArrow(anchors, ANSWER)
    found = docs.groupBy("grp").cogroup(blocks.groupBy("grp")).applyInArrow(extend, MESSAGE).groupBy("bucket").applyInArrow(repeated, ANSWER)
    out = docs.groupBy("grp").cogroup(found.groupBy("grp")).applyInArrow(clean, shape)
    if carry is None:
        return out
    return out.select(*(F.col(f"carry{i}").alias(c) for i, c in enumerate(carry)), F.col("kept").cast("string").alias("kept"))
