"""Token ids in a content-addressed store.

Each document's ids (library encoding, end id appended) are cut into chunks where a rolling hash of the last
``WINDOW`` ids ends in zero bits, so equal passages give equal chunks wherever they stand. The store has

* ``chunks``: every distinct chunk once, under its SHA-256 (``hash, ids``; little-endian unsigned ids),
* ``recipes``: per document in ascending ``doc_id`` order its chunk hashes, length, start and Merkle root,
* ``manifest``: per recipe part the number of ids and the Merkle root over its documents' roots.

Reading back checks each chunk against its hash, each recipe against its root and each part against the
manifest; a document is not ``verified`` where a chunk is lost or changed, or its part differs from the manifest
(``store_faults`` lists such parts). CRC-32 is combined from the stored chunks' own values, so payload moves once, for
deduplication, with a partial aggregate before the shuffle.

Null text is an empty document (the end id alone). Rows with one ``doc_id`` follow each other, in the order of
a digest of their chunks. Other columns are ignored. An empty table gives an empty store.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import drop_path, id_type, kept, keyed_texts, map_blocks, shared_dir
from .words import WordCoder

WINDOW = 16


class LibraryWords(WordCoder):
    """Ids from the tokenizers library, which gets new pre-tokens many at a time."""

    def __init__(self, path: str, memo_words: int = 3 << 19):
        from tokenizers import Tokenizer

        super().__init__(path, memo_words)
        self.library = Tokenizer.from_file(path)
        self.library.no_truncation()
        self.library.no_padding()
        names = {i: x for x, i in self.library.get_vocab().items()}
        self.ends = np.array([names.get(i, "").endswith(self.spec["model"]["end_of_word_suffix"]) for i in range(max(names) + 1)])
        del self.spec

    def batch(self, texts: list[str]) -> list[list[int]]:
        return [e.ids for e in self.library.encode_batch_fast(texts, add_special_tokens=False)]

    def word_coded(self, word: str) -> np.ndarray:
        return np.array(self.batch([word])[0], np.uint32)

    def pieces_coded(self, pieces: list[str], size: int = 256) -> tuple[np.ndarray, np.ndarray]:
        """Many to a text, told apart again by the ids that end a word."""
        every, counts = [np.zeros(0, np.uint32)], [np.zeros(0, np.int64)]
        runs = [pieces[i : i + size] for i in range(0, len(pieces), size)]
        for run, found in zip(runs, self.batch([" ".join(r) for r in runs])):
            ids = np.array(found, np.uint32)
            lengths = np.diff(np.flatnonzero(self.ends[ids]) + 1, prepend=0)
            if len(lengths) != len(run) or lengths.sum() != len(ids):
                each = self.batch(run)
                ids, lengths = np.array(sum(each, []), np.uint32), np.array(list(map(len, each)))
            every.append(ids)
            counts.append(lengths)
        return np.concatenate(every), np.concatenate(counts)


def marks(ids: np.ndarray, lengths: np.ndarray, bits: int) -> list[np.ndarray]:
    """Per stream the places after which the hash of the last ``WINDOW`` ids has ``bits`` zero bits; streams stand end to
    end in ``ids``. The sum over a window is put together from halves of doubling length."""
    starts = np.cumsum(lengths) - lengths
    gaps = np.repeat(np.arange(1, len(lengths) + 1) * WINDOW, lengths)
    h = np.zeros(len(ids) + (len(lengths) + 1) * WINDOW, np.uint64)  # nothing reaches over the zeros between streams
    mixed = (ids.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    at = np.arange(len(ids)) + gaps
    h[at] = mixed ^ (mixed >> np.uint64(29))
    size = 1
    while size < WINDOW:
        h[size:] += h[:-size] << np.uint64(size)
        size *= 2
    top = (h[at] * np.uint64(0xBF58476D1CE4E5B9)) >> np.uint64(64 - bits)
    found = np.flatnonzero(top == 0)
    cut = np.searchsorted(found, np.append(starts, len(ids)))
    return [found[a:b] - s + 1 for a, b, s in zip(cut, cut[1:], starts.tolist())]


def cut_points(marked: np.ndarray, n: int, least: int, most: int) -> list[int]:
    """Ends of the chunks of a stream of ``n`` ids: its marks, never closer than ``least`` to the cut before, never further
    than ``most`` from it."""
    cuts, at = [], 0
    for c in marked.tolist():
        while c - at > most:
            at += most
            cuts.append(at)
        if c - at >= least:
            cuts.append(c)
            at = c
    while n - at > most:
        at += most
        cuts.append(at)
    if at < n:
        cuts.append(n)
    return cuts


def merkle(leaves: list[bytes]) -> bytes:
    """Root of a binary tree of SHA-256; inner nodes and leaves are told apart by their first byte, an odd node moves up."""
    level = [hashlib.sha256(b"\0" + x).digest() for x in leaves]
    while len(level) > 1:
        paired = [hashlib.sha256(b"\1" + a + b).digest() for a, b in zip(level[::2], level[1::2])]
        level = paired + level[len(level) - len(level) % 2 :]
    return level[0] if level else hashlib.sha256(b"").digest()


@lru_cache(maxsize=4096)
def shift_columns(n_bytes: int) -> tuple[int, ...]:
    """What each bit of a CRC-32 becomes when ``n_bytes`` zero bytes follow."""
    blank = zlib.crc32(bytes(n_bytes))
    return tuple(zlib.crc32(bytes(n_bytes), 1 << k) ^ blank for k in range(32))


@dataclass(frozen=True)
class IdStore:
    path: str
    width: int

    def read(self, spark: SparkSession, part: str) -> DataFrame:
        return spark.read.parquet(f"{self.path}/{part}")


def write_ids(df: DataFrame, tokenizer_path: str, end_id: int, path: str | None = None, id_col: str = "doc_id", text_col: str = "text", bits: int = 8, least: int = 32, most: int = 2048, width: int = 2) -> IdStore:
    """Encodes every row and writes the store. ``width`` is the bytes of an id in the files (2 where the vocabulary allows)."""
    docs = keyed_texts(df, id_col, text_col)
    spark, kind = df.sparkSession, id_type(docs)
    path = path or f"{shared_dir(spark)}/ids-{uuid.uuid4().hex}"
    unit = f"<u{width}"

    def make():
        words_of = kept(LibraryWords, tokenizer_path)

        def step(ids, texts):
            found, n = words_of.streams(texts)
            streams = np.insert(found, np.cumsum(n), end_id)
            n = n + 1
            stored, out = streams.astype(unit).tobytes(), [ids, n, [], []]
            for first, length, marked in zip((np.cumsum(n) - n).tolist(), n.tolist(), marks(streams, n, bits)):
                cuts = cut_points(marked, length, least, most)
                chunks = [stored[width * (first + a) : width * (first + b)] for a, b in zip([0, *cuts], cuts)]
                out[2].append([hashlib.sha256(c).digest() for c in chunks])
                out[3].append(chunks)
            return out

        return step

    encoded = map_blocks(docs, make, f"doc_id {kind}, n_tokens bigint, hashes array<binary>, chunks array<binary>", 2 << 20)
    encoded.write.option("compression", "zstd").parquet(f"{path}/staged")
    staged = spark.read.parquet(f"{path}/staged")
    pairs = staged.select(F.explode(F.arrays_zip("hashes", "chunks")).alias("x")).select(F.col("x.hashes").alias("hash"), F.col("x.chunks").alias("ids"))
    pairs.groupBy("hash").agg(F.first("ids").alias("ids")).write.option("compression", "zstd").parquet(f"{path}/chunks")
    write_recipes(staged.select("doc_id", "n_tokens", "hashes"), path, kind)
    drop_path(spark, f"{path}/staged")
    return IdStore(path, width)


def write_recipes(staged: DataFrame, path: str, kind: str) -> None:
    """Rows of one id, or of none, may fill many parts: their order goes on by a digest of their chunks and by their place
    in the files."""
    parts = max(1, staged.rdd.getNumPartitions())
    order = ["doc_id", "digest", "place"]
    placed = staged.withColumns({"digest": F.xxhash64("hashes"), "place": F.monotonically_increasing_id()})
    ordered = placed.repartitionByRange(parts, *order).sortWithinPartitions(*order).drop("digest", "place")

    def number(batches):
        part, before = TaskContext.get().partitionId(), 0
        for b in batches:
            n = b.column("n_tokens").to_numpy()
            ends = before + np.cumsum(n)
            roots = pa.array([merkle(x) for x in b.column("hashes").to_pylist()], pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(n), part, np.int64)), pa.array(ends - n), *b.columns, roots], names=["part", "before", *b.schema.names, "root"])
            before = int(ends[-1]) if len(n) else before

    numbered = ordered.mapInArrow(number, f"part bigint, before bigint, doc_id {kind}, n_tokens bigint, hashes array<binary>, root binary")
    numbered.write.parquet(f"{path}/recipes")
    recipes = staged.sparkSession.read.schema(numbered.schema).parquet(f"{path}/recipes")
    recipes.groupBy("part").agg(F.sum("n_tokens").alias("n_tokens"), F.count("*").alias("n_docs"), part_root().alias("root")).write.parquet(f"{path}/manifest")


def part_root():
    """Digest over the documents' roots in stored order; a part has a bounded number of documents."""
    ordered = F.array_sort(F.collect_list(F.struct("before", "root")))
    return F.sha2(F.array_join(F.transform(ordered, lambda x: F.hex(x["root"])), ""), 256)


def read_ids(spark: SparkSession, store: IdStore) -> DataFrame:
    """From the files alone: ``doc_id, start, n_tokens, ids_crc32, n_chunks, verified`` per document."""
    width = store.width

    def facts(batches):
        for b in batches:
            ends, data = lists_of(b.column(1))
            wide = memoryview(np.frombuffer(data, f"<u{width}").astype("<u4").tobytes())
            spans, scale = list(zip(ends, ends[1:])), 4 // width
            good = [hashlib.sha256(data[x:y]).digest() == h for (x, y), h in zip(spans, b.column(0).to_pylist())]
            crc = [zlib.crc32(wide[scale * x : scale * y]) for x, y in spans]
            yield pa.RecordBatch.from_pydict({"hash": b.column(0), "n": pa.array(np.diff(ends) // width, pa.int64()), "crc": pa.array(crc, pa.int64()), "good": pa.array(good, pa.bool_())})

    chunks = store.read(spark, "chunks").select("hash", "ids").mapInArrow(facts, "hash binary, n bigint, crc bigint, good boolean")
    recipes = store.read(spark, "recipes")
    # a row per range partition, so one task can add them up
    so_far = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = store.read(spark, "manifest").select("part", F.coalesce(F.sum("n_tokens").over(so_far), F.lit(0)).alias("offset"), F.col("root").alias("listed"))
    again = recipes.groupBy("part").agg(part_root().alias("found"))
    offsets = offsets.join(again, "part").select("part", "offset", (F.col("listed") == F.col("found")).alias("part_good"))
    entries = recipes.select("part", "before", "root", F.posexplode("hashes").alias("pos", "hash"))
    joined = entries.join(chunks, "hash", "left")
    return finish(recipes, joined, offsets)


def lists_of(column) -> tuple[list[int], memoryview]:
    """Bounds and bytes of a binary column's values, without a copy of each."""
    offsets, data = column.buffers()[1:]
    ends = np.frombuffer(offsets, np.int32)[column.offset : column.offset + len(column) + 1]
    low = int(ends[0]) if len(ends) else 0
    return (ends - low).tolist(), memoryview(data)[low : int(ends[-1])] if data is not None and len(ends) else memoryview(b"")


def combined(crc: np.ndarray, n: np.ndarray, first: np.ndarray) -> np.ndarray:
    """CRC-32 per document from those of its chunks, which have ``n`` ids each; document ``i`` has the chunks from
    ``first[i]`` up to ``first[i + 1]``. All documents take a step at a time: what has been read is shifted by the bytes of
    the next chunk, a bit after the other."""
    lengths, at = np.unique(n, return_inverse=True)
    shifts = np.array([shift_columns(4 * int(x)) for x in lengths], np.int64).reshape(-1, 32)
    out, live = crc[first[:-1]].copy(), np.arange(len(first) - 1)
    step = 1
    while len(live := live[first[live] + step < first[live + 1]]):
        now = first[live] + step
        value, own = out[live], shifts[at[now]]
        moved = crc[now].copy()
        for k in range(32):
            moved ^= own[:, k] & -(value >> k & 1)
        out[live] = moved
        step += 1
    return out


def finish(recipes: DataFrame, joined: DataFrame, offsets: DataFrame) -> DataFrame:
    """Per document the facts of its chunks in order; ``(part, before)`` names a document, since every one has an id at least.
    A chunk that the store has lost counts as one of no ids that is not good."""
    fact = F.struct("pos", "hash", F.coalesce("n", F.lit(0)).alias("n"), F.coalesce("crc", F.lit(0)).alias("crc"), F.coalesce("good", F.lit(False)).alias("good"))
    gathered = joined.groupBy("part", "before").agg(F.first("root").alias("root"), F.array_sort(F.collect_list(fact)).alias("x"))

    def combine(batches):
        for b in batches:
            if not len(b):
                continue
            column = b.column("x")
            first = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
            flat = column.values.slice(int(first[0]), int(first[-1] - first[0]))
            first -= first[0]
            hashes = flat.field("hash").to_pylist()
            n, crc = (flat.field(c).to_numpy() for c in ("n", "crc"))
            bounds = first.tolist()
            sound = np.array([merkle(hashes[x:y]) == root for x, y, root in zip(bounds, bounds[1:], b.column("root").to_pylist())])
            good = np.minimum.reduceat(flat.field("good").to_numpy(zero_copy_only=False), first[:-1]) & sound
            yield pa.RecordBatch.from_pydict({"part": b.column("part"), "before": b.column("before"), "n": pa.array(np.add.reduceat(n, first[:-1])), "ids_crc32": pa.array(combined(crc, n, first)), "n_chunks": pa.array(np.diff(first)), "doc_good": pa.array(good)})

    found = gathered.mapInArrow(combine, "part bigint, before bigint, n bigint, ids_crc32 bigint, n_chunks bigint, doc_good boolean")
    names = recipes.select("part", "before", "doc_id", "n_tokens")
    sound = F.col("doc_good") & F.coalesce("part_good", F.lit(False)) & (F.col("n") == F.col("n_tokens"))
    return (
        found.join(names, ["part", "before"])
        .join(offsets, "part", "left")
        .select("doc_id", (F.col("offset") + F.col("before")).alias("start"), F.col("n").alias("n_tokens"), "ids_crc32", "n_chunks", sound.alias("verified"))
    )


def store_faults(spark: SparkSession, store: IdStore) -> DataFrame:
    """``part, n_docs, listed_docs, sound``: parts whose recipes are not those that the manifest lists, also where all
    recipes of a part, or its line of the manifest, are gone. No rows for a sound store."""
    listed = store.read(spark, "manifest").select("part", F.col("n_docs").alias("listed_docs"), F.col("root").alias("listed"))
    found = store.read(spark, "recipes").groupBy("part").agg(F.count("*").alias("n_docs"), part_root().alias("found"))
    both = found.join(listed, "part", "full").withColumn("sound", F.coalesce(F.col("listed") == F.col("found"), F.lit(False)))
    return both.where("not sound").select("part", "n_docs", "listed_docs", "sound")


def restore_ids(spark: SparkSession, store: IdStore) -> DataFrame:
    """``doc_id, ids`` (binary, in the stored width) of every document, put together from its chunks."""
    entries = store.read(spark, "recipes").select("part", "before", "doc_id", F.posexplode("hashes").alias("pos", "hash"))
    joined = entries.join(store.read(spark, "chunks"), "hash").groupBy("part", "before", "doc_id").agg(F.array_sort(F.collect_list(F.struct("pos", "ids"))).alias("x"))

    def paste(batches):
        for b in batches:
            yield pa.RecordBatch.from_pydict({"doc_id": b.column("doc_id"), "ids": pa.array([b"".join(y["ids"] for y in x) for x in b.column("x").to_pylist()], pa.binary())})

    return joined.mapInArrow(paste, f"doc_id {id_type(joined)}, ids binary")
