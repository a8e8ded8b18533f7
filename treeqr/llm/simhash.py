"""SimHash near-duplicates found by a generalised pigeonhole.

The 64 fingerprint bits are dealt into partitions, bits that correlate together, and each partition gets its own
threshold. Two fingerprints within ``most`` bits agree to within the threshold in one partition at least whenever
the thresholds plus one add up to ``most + 1``. A dynamic programme picks the thresholds (and the number of
partitions) of least estimated work, from bit statistics of all fingerprints. Every fingerprint probes, in each
partition in use, all values within its threshold; what it meets is verified on all 64 bits.

Keys that very many different fingerprints share are not paired up: fingerprints within two bits are exactly those
that share a point at one bit or less from both, so such fingerprints are linked through their 65 points.

Texts: words are runs of anything but space and U+0009 to U+000D, A-Z lower-cased. Null or empty text has no words
and fingerprint zero, linked like any other. Repeated rows and ties count as often as they stand; other columns are
ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass
from functools import reduce
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_shared, give_back, id_type, keyed_texts, map_blocks, released, scratch, written
from .components import components
from .words import hashed_words, run_hashes, sets_of

SEED = 42
#: Words of 64 bits in the parity sketch of a set of shingles.
SKETCH = 16


def shingles(text: bytes, size: int) -> list[bytes]:
    words = text.lower().split()
    if len(words) <= size:
        return [b" ".join(words)] if words else []
    if size == 1:
        return words
    return [b" ".join(x) for x in zip(*(words[k:] for k in range(size)))]


def hashed(items: list[bytes]) -> np.ndarray:
    from xxhash import xxh64_intdigest

    return np.array([xxh64_intdigest(x, SEED) for x in items], np.uint64)


def fingerprint(h: np.ndarray, root_counts: bool = False) -> int:
    """A bit is set if it is set in over half the hashes; with ``root_counts`` a hash weighs the root of its count."""
    if not len(h):
        return 0
    weight = None
    if root_counts:
        h, n = np.unique(h, return_counts=True)
        weight = np.sqrt(n)
    votes, total = np.zeros(64), len(h) if weight is None else weight.sum()
    for i in range(0, len(h), 1 << 16):
        bits = np.unpackbits(h[i : i + (1 << 16)].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        votes += bits.sum(0) if weight is None else weight[i : i + (1 << 16)] @ bits
    return int(np.packbits(2 * votes > total, bitorder="little").view("<u8")[0])


def fingerprints(df: DataFrame, words: int, root_counts: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, fp`` (the 64 bits as a signed bigint)."""
    docs = keyed_texts(df, id_col, text_col)

    def make():
        def step(ids, texts):
            found = [fingerprint(hashed(shingles(t, words)), root_counts) for t in texts]
            return [ids, np.array(found, np.uint64).view(np.int64)]

        return step

    return map_blocks(docs, make, f"doc_id {id_type(docs)}, fp bigint")


@dataclass(frozen=True)
class Part:
    bits: tuple[int, ...]
    within: int  # -1: not used

    @property
    def mask(self) -> int:
        return signed(sum(1 << b for b in self.bits))

    def flips(self) -> list[int]:
        """Every change of at most ``within`` of the partition's bits."""
        return [signed(sum(1 << b for b in c)) for k in range(self.within + 1) for c in combinations(self.bits, k)]


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def bit_counts(fps: DataFrame) -> tuple[int, np.ndarray]:
    """How many fingerprints there are, and how often each two bits are set together; over all rows."""

    def count(batches):
        both, n = np.zeros((64, 64)), 0
        for b in batches:
            x = np.unpackbits(b.column(0).to_numpy().astype("<i8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").astype(np.float32)
            both += x.T @ x
            n += len(b)
        if n:
            yield pa.RecordBatch.from_pydict({"n": [n], "both": [both.astype(np.int64).ravel()]})

    rows = fps.select("fp").mapInArrow(count, "n bigint, both array<bigint>")
    cells = rows.select(F.posexplode(F.concat("both", F.array("n")))).groupBy("pos").agg(F.sum("col").alias("x")).collect()  # 4097 numbers
    flat = np.zeros(4097)
    for r in cells:
        flat[r["pos"]] = r["x"]
    return int(flat[4096]), flat[:4096].reshape(64, 64)


def correlated_groups(n: int, both: np.ndarray, parts: int) -> list[list[int]]:
    """Bits dealt into groups of about equal size; a group starts from the free bit that the others explain best and
    takes the free bits that correlate most with it."""
    p = np.diag(both) / n
    spread = np.sqrt(np.maximum(p * (1 - p), 1e-9))
    corr = np.abs(both / n - np.outer(p, p)) / np.outer(spread, spread)
    np.fill_diagonal(corr, 0)
    free, out = list(range(64)), []
    for k in range(parts):
        size = len(free) // (parts - k)
        group = [max(free, key=lambda b: corr[b, free].sum())]
        free.remove(group[0])
        while len(group) < size:
            group.append(max(free, key=lambda b: corr[b, group].sum()))
            free.remove(group[-1])
        out.append(sorted(group))
    return out


def differing(p: np.ndarray, most: int) -> np.ndarray:
    """Probability that two fingerprints differ in at most 0..most of the bits with these frequencies."""
    out = np.zeros(most + 1)
    out[0] = 1
    for d in 2 * p * (1 - p):
        out[1:], out[0] = out[1:] * (1 - d) + out[:-1] * d, out[0] * (1 - d)
    return np.cumsum(out)


def allocate(n: int, both: np.ndarray, most: int, probe_cost: float = 4.0) -> list[Part]:
    """The partitions and thresholds of least estimated work: a probe costs ``probe_cost``, a candidate one."""
    n = max(n, 1)  # of no fingerprints at all, probes still cost
    p, best = np.diag(both) / n, (np.inf, [])
    for m in range(1, most + 3):
        groups = correlated_groups(n, both, m)
        # least[s]: work when the partitions so far have used up s of the most + 1 steps
        least, choice = np.full(most + 2, np.inf), []
        least[0] = 0
        for g in groups:
            near, new, took = differing(p[g], most), np.full(most + 2, np.inf), np.zeros(most + 2, int)
            for s in range(most + 2):
                for step in range(s + 1):
                    t = step - 1
                    probes = sum(comb(len(g), k) for k in range(t + 1))
                    work = n * probes * probe_cost + 0.5 * n * n * near[t] if step else 0.0
                    if probes <= 2048 and least[s - step] + work < new[s]:
                        new[s], took[s] = least[s - step] + work, step
            least = new
            choice.append(took)
        if least[-1] < best[0]:
            s, parts = most + 1, []
            for g, took in zip(groups[::-1], choice[::-1]):
                parts.append(Part(tuple(g), int(took[s]) - 1))
                s -= int(took[s])
            best = least[-1], parts[::-1]
    return best[1]


def hamming_links(fps: DataFrame, most: int, dense: int = 256) -> DataFrame:
    """Links ``a < b`` between the different values of ``fp`` whose components are those of all pairs within ``most``
    bits. Every such pair is a link itself, but for pairs (``most`` 2) that only meet at a key of over ``dense``
    fingerprints. Different values are never within no bits; within one bit of each there are 64 values to look up."""
    fps = written(fps.select("fp").distinct(), "fps")
    if most < 2:
        flips = F.array(*(F.lit(signed(1 << b)) for b in range(64))) if most else F.array().cast("array<bigint>")
        beside = fps.select(F.col("fp").alias("a"), F.explode(flips).alias("flip")).select("a", F.expr("a ^ flip").alias("fp"))
        return beside.join(fps, "fp").where("a < fp").select("a", F.col("fp").alias("b"))
    parts = [p for p in allocate(*bit_counts(fps), most) if p.within >= 0]
    own = F.array(*(F.struct(F.lit(i).alias("part"), F.col("fp").bitwiseAND(p.mask).alias("key")) for i, p in enumerate(parts)))
    index = fps.select("fp", F.explode(own).alias("k")).select("fp", "k.part", "k.key")
    probe = index.where(F.col("part").isin([i for i, p in enumerate(parts) if p.within == 0]))
    for i, p in enumerate(parts):
        if p.within > 0:
            flips = fps.select("fp", F.explode(F.array(*map(F.lit, p.flips()))).alias("flip"))
            probe = probe.union(flips.select("fp", F.lit(i), F.col("fp").bitwiseAND(p.mask).bitwiseXOR(F.col("flip"))))
    near = F.expr(f"fp < other and bit_count(fp ^ other) <= {most}")
    if most > 2:  # no points to go through: every pair is verified
        met = probe.join(index.select("part", "key", F.col("fp").alias("other")), ["part", "key"]).where(near)
        return met.select(F.col("fp").alias("a"), F.col("other").alias("b")).distinct()
    crowded = written(index.groupBy("part", "key").count().where(F.col("count") > dense).select("part", "key"), "crowded")
    calm = index.join(crowded, ["part", "key"], "left_anti").select("part", "key", F.col("fp").alias("other"))
    pairs = probe.join(calm, ["part", "key"]).where(near).select(F.col("fp").alias("a"), F.col("other").alias("b"))
    packed = probe.join(crowded, ["part", "key"], "left_semi").select("fp").union(index.join(crowded, ["part", "key"], "left_semi").select("fp")).distinct()
    points = F.array(F.lit(0).cast("bigint"), *(F.lit(signed(1 << b)) for b in range(64)))
    around = packed.select("fp", F.explode(points).alias("flip")).select("fp", F.expr("fp ^ flip").alias("point"))
    hubs = around.groupBy("point").agg(F.min("fp").alias("low"), F.max("fp").alias("high")).where("low < high").select("point", "low")
    through = around.join(hubs, "point").where("fp <> low").select(F.col("low").alias("a"), F.col("fp").alias("b"))
    return pairs.union(through).distinct()


def near_duplicate_groups(df: DataFrame, words: int = 3, most: int = 2, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, fingerprint, component_id`` per row: fingerprints within ``most`` bits are linked, and a component is
    named after its smallest ``doc_id``."""
    prints = written(fingerprints(df, words, id_col=id_col, text_col=text_col), "prints")
    least = prints.groupBy("fp").agg(F.min("doc_id").alias("least"))
    roots = components(hamming_links(prints, most))
    placed = least.join(roots, least.fp == roots.node, "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    names = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    named = by_root(placed, names).select("fp", "component_id")
    return prints.join(named, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def similar_documents(df: DataFrame, words: int = 5, similarity: float = 0.8, most: int = 2, crowd: int = 32, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, component_id`` of every document that is linked to one with a smaller id: same words, or sets of
    ``words``-word shingles that are ``similarity`` alike (Jaccard) or more. No link is lost:

    1. Documents are grouped by fingerprints of single words (each weighing the root of its count) within ``most`` bits.
       Each is verified against the member nearest to its group's bitwise majority, so that a group of thousands costs as
       many verifications as it has members. This finds most links; the next step needs none of it to be complete.
    2. Two sets that are alike share one of their rarest shingles (``prefix_places``). All pairs of different components
       that do, and whose sizes and parity sketches allow the similarity, are candidates. Sketches lose nothing: sets with
       ``c`` elements not shared differ in at most ``c`` bits. Where many share a shingle, each is first verified against
       the pivot of such a place that its sketch is nearest to; then each document against one partner, and then all
       pairs that are still of different components.

    Verification compares whole sets of shingles (five bytes of each hash). Ids should be unique; rows that repeat an id
    share its fate, and a null id is never linked."""
    placed = similar_roots(keyed_texts(df, id_col, text_col).where("doc_id is not null"), words, similarity, most, crowd)
    names = placed.groupBy("root").agg(F.min("doc_id").alias("component_id"))
    return by_root(placed, names).where("doc_id <> component_id").select("doc_id", "component_id")


def repeated_rows(df: DataFrame, row_col: str, words: int = 5, similarity: float = 0.8, most: int = 2, crowd: int = 32, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``row_col`` (different in every row) of all rows but one of each component: the one of smallest id stays, null ids
    come last, and of rows with one id the smallest ``row_col`` stays."""
    placed = similar_roots(keyed_texts(df, row_col, text_col), words, similarity, most, crowd, unique=True)
    order = df.select(df[row_col].alias("doc_id"), F.struct(df[id_col].isNull().alias("none"), df[id_col].alias("id"), df[row_col].alias("row")).alias("at"))
    placed = placed.join(order, "doc_id")
    kept = placed.groupBy("root").agg(F.min("at").alias("kept"))
    return by_root(placed, kept).where("doc_id <> kept.row").select(F.col("doc_id").alias(row_col))


def by_root(rows: DataFrame, facts: DataFrame, salts: int = 16) -> DataFrame:
    """``rows`` joined with the one row of ``facts`` for their root. The rows of a root are dealt over ``salts`` keys, so one
    giant component is not one task."""
    salted = rows.withColumn("salt", F.pmod(F.xxhash64(*rows.columns), F.lit(salts)).cast("int"))
    return salted.join(facts.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))).hint("merge"), ["root", "salt"]).drop("salt")


def similar_roots(docs: DataFrame, words: int, similarity: float, most: int, crowd: int, unique: bool = False) -> DataFrame:
    """``doc_id, root`` per row of ``keyed_texts``: rows of one component have one root. ``unique``: no id stands twice."""
    spark = docs.sparkSession

    def make():
        def step(ids, texts):
            single, counts = hashed_words(texts, lower=True)
            ends = np.cumsum(counts).tolist()
            fp = [signed(fingerprint(single[a:b], True)) for a, b in zip([0, *ends], ends)]
            held = sets_of(*run_hashes(single, counts, words))
            node = [node_of(single[a:b]) for a, b in zip([0, *ends], ends)]
            return [ids, node, fp, list(map(len, held)), *zip(*map(parities, held))]

        return step

    parity = [f"p{k}" for k in range(SKETCH)]
    seen = written(map_blocks(docs, make, f"doc_id {id_type(docs)}, node bigint, fp bigint, size bigint, {', '.join(f'{p} bigint' for p in parity)}"), "seen")
    released(spark)  # what steps before have left
    with scratch(spark):
        nodes = written(seen.groupBy("node").agg(F.min("doc_id").alias("doc_id"), *(F.first(c).alias(c) for c in ("fp", "size", *parity))), "nodes")
        with scratch(spark, keep="alike"):
            links = verified(docs, nodes, pivot_pairs(nodes, most, similarity), words, similarity, unique)
        met = prefix_places(docs, nodes, words, similarity, crowd)
        with scratch(spark, keep="alike"):
            links = links.union(verified(docs, nodes, star_pairs(met, with_roots(nodes, links), similarity), words, similarity, unique))
        with scratch(spark, keep="candidates"):
            candidates = written(prefix_pairs(met, with_roots(nodes, links), similarity), "candidates")
        tried = candidates.groupBy("b").agg(F.min("a").alias("first"))
        with scratch(spark, keep="alike"):
            links = links.union(verified(docs, nodes, tried.select(F.col("first").alias("a"), "b"), words, similarity, unique))
        rooted = with_roots(nodes, links).select("node", "root")
        one, other = (rooted.select(F.col("node").alias(c), F.col("root").alias(f"root_{c}")) for c in "ab")
        rest = candidates.join(tried, "b").where("a <> first").select("a", "b")
        apart = rest.join(one.hint("merge"), "a").join(other.hint("merge"), "b").where("root_a <> root_b").select("a", "b")
        with scratch(spark, keep="alike"):
            links = links.union(verified(docs, nodes, apart, words, similarity, unique))
        roots = components(links)
        out = written(seen.select("doc_id", "node").join(roots, "node", "left").select("doc_id", F.coalesce("root", "node").alias("root")), "roots", outside=True)
    drop_shared(spark, seen)
    return out


def with_roots(nodes: DataFrame, links: DataFrame) -> DataFrame:
    return written(nodes.join(components(links).hint("merge"), "node", "left").withColumn("root", F.coalesce("root", "node")), "rooted")


def node_of(words: np.ndarray) -> int:
    """A name for all texts with these words (their hashes, in order)."""
    return int.from_bytes(hashlib.sha256(words.tobytes()).digest()[:8], "little", signed=True)


def parities(held: np.ndarray) -> list[int]:
    """A bit for each of ``64 * SKETCH`` residues of the hashes: whether an odd number of them falls there."""
    odd = np.bincount((held % np.uint64(64 * SKETCH)).astype(np.int64), minlength=64 * SKETCH) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").view("<i8").tolist()


def may_be_alike(one, other, similarity: float):
    """Whether sizes and parity sketches of two structs allow sets that are ``similarity`` alike. Such sets have at most
    ``(1 - similarity) / (1 + similarity)`` of their added sizes in elements not shared."""
    apart = bits_apart(one, other)
    least, most = F.least(one["size"], other["size"]), F.greatest(one["size"], other["size"])
    return (least >= similarity * most - 1e-6) & (apart <= (1 - similarity) / (1 + similarity) * (one["size"] + other["size"]) + 1e-6)


def bits_apart(one, other):
    return sum((F.bit_count(one[f"p{k}"].bitwiseXOR(other[f"p{k}"])) for k in range(SKETCH)), F.lit(0))


def sketch():
    return F.struct("size", *(f"p{k}" for k in range(SKETCH)))


def pivot_pairs(nodes: DataFrame, most: int, similarity: float) -> DataFrame:
    """``a, b``: in every group of fingerprints that are linked within ``most`` bits, the member nearest to the bitwise
    majority and each other member."""
    roots = components(hamming_links(nodes, most, dense=2048)).select(F.col("node").alias("fp"), "root")
    rows = written(nodes.select("node", "fp", sketch().alias("held")).join(roots, "fp", "left").withColumn("root", F.coalesce("root", "fp")), "grouped")
    votes = [F.sum(F.expr(f"cast(((fp >> {b}) & 1) * 2 - 1 as int)")).alias(f"v{b}") for b in range(64)]
    majority = F.lit(0).cast("bigint")
    for b in range(64):
        majority = majority.bitwiseOR(F.when(F.col(f"v{b}") > 0, F.lit(signed(1 << b))).otherwise(F.lit(0).cast("bigint")))
    several = rows.groupBy("root").agg(F.count("*").alias("n"), *votes).where("n > 1").select("root", majority.alias("centre"))
    near = by_root(rows, several).select("root", F.struct(F.expr("bit_count(fp ^ centre)").alias("away"), "node", "held").alias("at"))
    pivots = near.groupBy("root").agg(F.min("at").alias("pivot"))
    pairs = by_root(near.select("root", "at.node", "at.held"), pivots).where((F.col("node") != F.col("pivot.node")) & may_be_alike(F.col("held"), F.col("pivot.held"), similarity))
    return pairs.select(F.col("pivot.node").alias("a"), F.col("node").alias("b"))


def frequent_shingles(docs: DataFrame, n: int, words: int, sample: int = 8000, most: int = 200_000) -> tuple[np.ndarray, np.ndarray]:
    """Hashes (sorted) and counts of shingles that several of about ``sample`` texts hold. They only order the shingles
    of ``prefix_pairs``: any order gives the same pairs in the end."""
    some = docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < int(min(1.0, sample / max(n, 1)) * (1 << 30)))

    def make():
        return lambda ids, texts: [[x.view(np.int64) for x in sets_of(*run_hashes(*hashed_words(texts, lower=True), words))]]

    held = map_blocks(some, make, "held array<bigint>").select(F.explode("held").alias("h"))
    several = written(held.groupBy("h").count().where("count > 1"), "several")
    # the lowest count with which so many of them fit the driver; it gets a row per count, then ``most`` rows at the most
    by_count = sorted(((r["count"], r["n"]) for r in several.groupBy("count").agg(F.count("*").alias("n")).collect()), reverse=True)
    fits = [c for (c, _), total in zip(by_count, np.cumsum([n for _, n in by_count])) if total <= most]
    found = several.where(F.col("count") >= (fits[-1] if fits else 1 << 62)).toArrow()
    h, count = found["h"].to_numpy().view(np.uint64), found["count"].to_numpy()
    order = np.argsort(h)
    return h[order], count[order]


def prefix(held: np.ndarray, frequent: np.ndarray, counts: np.ndarray, similarity: float) -> np.ndarray:
    """The rarest of a set's hashes, so many that a set which is ``similarity`` alike can't miss all of them: it shares
    ``similarity`` of this one at least, and both sets are put in one order (count in the sample, then hash)."""
    many = len(held) - int(np.ceil(similarity * len(held) - 1e-9)) + 1 if len(held) else 0
    rank = np.zeros(len(held), np.int64)
    if len(frequent):
        at = np.minimum(np.searchsorted(frequent, held), len(frequent) - 1)
        rank = np.where(frequent[at] == held, counts[at], 0)
    return held[np.lexsort((held, rank))[:many]]


def prefix_places(docs: DataFrame, nodes: DataFrame, words: int, similarity: float, crowd: int) -> DataFrame:
    """``a, b, full``: all pairs of nodes that share a hash of their prefixes and whose sizes allow the similarity, so every
    pair that is ``similarity`` alike. Hashes travel packed, a row per block of texts and bucket of hashes. Up to ``crowd``
    members of a hash are paired up where the bucket is; where there are more, ``full`` rows have the place as ``a`` and a
    member as ``b``."""
    n, total = nodes.agg(F.count("*"), F.coalesce(F.sum("size"), F.lit(0))).first()
    frequent, counts = frequent_shingles(docs, n, words)
    buckets = max(32, int((1 - similarity) * total + n) >> 18)
    entry = np.dtype([("key", "<u4"), ("size", "<u4"), ("node", "<i8")])

    def make():
        def step(ids, texts):
            single, n = hashed_words(texts, lower=True)
            ends = np.cumsum(n).tolist()
            own = {node_of(single[a:b]): h for a, b, h in zip([0, *ends], ends, sets_of(*run_hashes(single, n, words)))}
            found = []
            for node, h in own.items():
                size, h = len(h), prefix(h, frequent, counts, similarity)
                found.append((h, np.full(len(h), size, np.uint32), np.full(len(h), node, np.int64)))
            h, size, node = (np.concatenate(x) for x in zip(*found))
            bucket = (h % np.uint64(buckets)).astype(np.int64)
            order = np.argsort(bucket, kind="stable")
            packed = np.empty(len(h), entry)
            packed["key"], packed["size"], packed["node"] = (h[order] // np.uint64(buckets)) & np.uint64(0xFFFFFFFF), size[order], node[order]
            held, start = np.unique(bucket[order], return_index=True)
            return [held, [x.tobytes() for x in np.split(packed, start[1:])] if len(h) else []]

        return step

    def meet(key, group):
        give_back()
        packed = np.frombuffer(b"".join(group.column("packed").to_pylist()), entry)
        names, first, node = np.unique(packed["node"], return_index=True, return_inverse=True)
        sizes = packed["size"][first].astype(float)
        both = np.unique(packed["key"].astype(np.uint64) << np.uint64(32) | node.astype(np.uint64))  # a group has fewer than 2**32 rows
        at, node = both >> np.uint64(32), both & np.uint64(0xFFFFFFFF)
        start = np.flatnonzero(np.r_[True, at[1:] != at[:-1]])
        size = np.repeat(np.diff(np.r_[start, len(at)]), np.diff(np.r_[start, len(at)]))
        full = size > crowd
        place, member = at[full].astype(np.int64) * buckets + key[0].as_py(), names[node[full]]
        at, node = at[(size > 1) & ~full], node[(size > 1) & ~full]
        pairs = np.zeros(0, np.uint64)
        for k in range(1, crowd):
            same = np.flatnonzero(at[k:] == at[:-k])
            if not len(same):
                break
            a, b = node[same], node[same + k]  # nodes of a key are in order
            alike = np.minimum(sizes[a], sizes[b]) >= similarity * np.maximum(sizes[a], sizes[b]) - 1e-6
            pairs = np.union1d(pairs, a[alike] << np.uint64(32) | b[alike])
        a, b = names[pairs >> np.uint64(32)], names[pairs & np.uint64(0xFFFFFFFF)]
        return pa.table({"a": np.r_[a, place], "b": np.r_[b, member], "full": np.r_[np.zeros(len(pairs), bool), np.ones(len(place), bool)]})

    rows = map_blocks(docs, make, "bucket bigint, packed binary", 2 << 20)
    return written(rows.groupBy("bucket").applyInArrow(meet, "a bigint, b bigint, full boolean"), "met")


def members(met: DataFrame, nodes: DataFrame) -> DataFrame:
    """``place, b, root_b, held_b`` of places with more than one root."""
    other = nodes.select(F.col("node").alias("b"), F.col("root").alias("root_b"), sketch().alias("held_b"))
    places = met.where("full").select(F.col("a").alias("place"), "b").join(other.hint("merge"), "b")
    mixed = places.groupBy("place").agg(F.min("root_b").alias("low"), F.max("root_b").alias("high")).where("low < high").select("place")
    return written(places.join(mixed.hint("merge"), "place", "left_semi"), "places")


def star_pairs(met: DataFrame, nodes: DataFrame, similarity: float) -> DataFrame:
    """``a, b``: for each member of a crowded place the one of its places' pivots that its sketch is nearest to, if that is of
    another root. Pivots differ from place to place, so members of one group meet many."""
    places = members(met, nodes)
    order = F.struct(F.xxhash64("place", "b").alias("at"), F.col("b").alias("a"), F.col("root_b").alias("root_a"), F.col("held_b").alias("held_a"))
    pivots = places.groupBy("place").agg(F.min(order).alias("pivot"))
    near = (F.col("pivot.root_a") != F.col("root_b")) & may_be_alike(F.col("pivot.held_a"), F.col("held_b"), similarity)
    met_pivots = places.join(pivots.hint("merge"), "place").where(near).select("b", F.struct(bits_apart(F.col("pivot.held_a"), F.col("held_b")).alias("apart"), F.col("pivot.a").alias("a")).alias("x"))
    return met_pivots.groupBy("b").agg(F.min("x").alias("x")).select("x.a", "b")


def prefix_pairs(met: DataFrame, nodes: DataFrame, similarity: float) -> DataFrame:
    """``a, b`` (``a < b``): the pairs of ``prefix_places`` that are of different ``root`` and whose sketches allow the
    similarity; pairs in crowded places by a join, each at the first place that both are in."""
    one, other = (nodes.select(F.col("node").alias(c), F.col("root").alias(f"root_{c}"), sketch().alias(f"held_{c}")) for c in "ab")
    alike = (F.col("a") < F.col("b")) & (F.col("root_a") != F.col("root_b")) & may_be_alike(F.col("held_a"), F.col("held_b"), similarity)
    pairs = met.where("not full").select("a", "b").distinct().join(one.hint("merge"), "a").join(other.hint("merge"), "b").where(alike)
    right = members(met, nodes)
    own = right.groupBy("b").agg(F.sort_array(F.collect_set("place")).alias("own"))  # at most as many as its prefix has
    right = written(right.join(own.hint("merge"), "b"), "placed")
    left = right.select("place", F.col("b").alias("a"), F.col("root_b").alias("root_a"), F.col("held_b").alias("held_a"), F.col("own").alias("own_a"))
    first = F.array_min(F.array_intersect("own_a", "own")) == F.col("place")
    return pairs.select("a", "b").union(left.join(right, "place").where(alike & first).select("a", "b")).distinct()


def long_parities(held: np.ndarray) -> bytes:
    """The same with a bit for each hash or more. The number of bits is a power of two, so a longer one folds onto a shorter."""
    bits = 1 << max(6, (len(held) - 1).bit_length())
    odd = np.bincount((held % np.uint64(bits)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def long_bits_apart(one: bytes, other: bytes) -> int:
    """At how many residues two sets differ in ``long_parities``; never more than there are elements not shared."""
    a, b = int.from_bytes(one, "little"), int.from_bytes(other, "little")
    n, m = 8 * len(one), 8 * len(other)
    while n != m:
        if n < m:
            a, b, n, m = b, a, m, n
        n //= 2
        a = a >> n ^ a & (1 << n) - 1
    return (a ^ b).bit_count()


def verified(docs: DataFrame, nodes: DataFrame, pairs: DataFrame, words: int, similarity: float, unique: bool, small: int = 1 << 18, moved: int = 1 << 22) -> DataFrame:
    """The pairs whose sets of shingles are alike enough; sets are made for texts in a pair only. Texts are named to every task,
    up to ``small`` of them at a time, so that other texts don't move. Pairs carry long parity sketches to each other first, and
    sets only where these allow the similarity (``may_be_alike``). Both go in rounds of about as many bytes as half of all
    shingles have (``moved`` shingles at least), so the disk doesn't grow with the number of pairs."""
    spark = docs.sparkSession
    pairs = written(pairs, "pairs")
    wanted = pairs.select(F.col("a").alias("node")).union(pairs.select("b")).distinct()
    wanted = written(nodes.select("node", "doc_id", "size").join(wanted, "node"), "wanted")
    slices = max(1, -(-wanted.count() // small))
    every = nodes.agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]

    def make():
        def step(ids, texts):
            single, n = hashed_words(texts, lower=True)
            ends = np.cumsum(n).tolist()
            # rows that repeat an id may have other words
            own = {i: x for i, a, b, x in zip(ids, [0, *ends], ends, sets_of(*run_hashes(single, n, words))) if node_of(single[a:b]) == i}
            return [list(own), [np.ascontiguousarray(x.view(np.uint8).reshape(-1, 8)[:, :5]).tobytes() for x in own.values()], list(map(long_parities, own.values())), list(map(len, own.values()))]

        return step

    def sets_of_slice(i: int) -> DataFrame:
        own = wanted.where(F.pmod(F.xxhash64("node"), F.lit(slices)) == i).select("node", "doc_id")
        sets = map_blocks(docs.join(F.broadcast(own), "doc_id").select(F.col("node").alias("doc_id"), "text"), make, "doc_id bigint, held binary, parity binary, n bigint")
        return written(sets if unique else sets.dropDuplicates(["doc_id"]), "sets")

    sets = reduce(DataFrame.union, map(sets_of_slice, range(slices)))

    def carried(pairs: DataFrame, columns: list[str], test, per_round: int, name: str) -> DataFrame:
        """The pairs that pass ``test`` with these columns of both, in rounds of about so many shingles."""
        total = pairs.join(wanted.select(F.col("node").alias("a"), "size"), "a").agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]
        rounds = max(1, -(-total // per_round))
        one, other = (sets.select(F.col("doc_id").alias(s), *(F.col(c).alias(f"{c}_{s}") for c in columns)) for s in "ab")

        def alike(batches):
            for batch in batches:
                for i in range(0, len(batch), 256):
                    part = batch.slice(i, 256)
                    keep = [test(*x) for x in zip(*(part.column(f"{c}_{s}").to_pylist() for c in columns for s in "ab"))]
                    yield pa.RecordBatch.from_pydict({"a": part.column("a"), "b": part.column("b")}).filter(pa.array(keep, pa.bool_()))
            give_back()

        def of_round(i: int) -> DataFrame:
            own = pairs.where(F.pmod(F.xxhash64("a", "b"), F.lit(rounds)) == i)
            both = own.join(one.hint("merge"), "a").join(other.hint("merge"), "b")
            with scratch(spark, keep=name):
                return written(both.mapInArrow(alike, "a bigint, b bigint"), name)

        return reduce(DataFrame.union, map(of_round, range(rounds)))

    def may_be(x: bytes, y: bytes, n: int, m: int) -> bool:
        return long_bits_apart(x, y) <= (1 - similarity) / (1 + similarity) * (n + m) + 1e-6

    def are(x: bytes, y: bytes) -> bool:
        x, y = wide(x), wide(y)
        common = len(np.intersect1d(x, y, assume_unique=True))
        return common >= similarity * (len(x) + len(y) - common)

    share = max(moved, every // 2)
    near = carried(pairs, ["parity", "n"], may_be, 20 * share, "near")  # a shingle has up to two bits there, 40 in the sets
    return carried(near, ["held"], are, share, "alike")


def wide(packed: bytes) -> np.ndarray:
    """Five-byte numbers as 64-bit ones."""
    out = np.zeros((len(packed) // 5, 8), np.uint8)
    out[:, :5] = np.frombuffer(packed, np.uint8).reshape(-1, 5)
    return out.reshape(-1).view("<u8")
