"""Every corpus operator against brute force, with nulls, empty and long texts, repeated rows and clashing columns."""

import hashlib
import random
import re
import zlib
from collections import Counter

import numpy as np
from treeqr import _tokenizer_assets as P
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from treeqr.llm import bpe, id_store, licenses, media, mixing, quality, rules, simhash, substrings, token_counts

RNG = random.Random(3)
WORDS = ["alpha", "beta", "gamma's", "ΔΣς", "the", "of", "naïve", "x1", "!!", "ünder", "<|endoftext|>"]


def sentence(n):
    return " ".join(RNG.choice(WORDS) + str(RNG.randint(0, 300)) for _ in range(n))


PASSAGE = sentence(60)
COPY = sentence(120).split()
TEXTS = [
    None, "", "   \n ", "one", "one two", PASSAGE, f"{sentence(30)}\n{PASSAGE} {sentence(20)}", " ".join(COPY), " ".join([*COPY[:-1], "changed"]), " ".join(COPY),
    "Released under the MIT License.\nLicensed under the Apache License, Version 2.0. cc-by-nc", "This file is under the GNU General Public License, version 3.",
    sentence(3000), "a b c d e f g h " * 30, "l1 x\nl1 x\n\nl1 x\nl2", "tab\tand\x0bvt  double", "日本語 한글 🙂🏽 é é", "w" * 5000,
]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "de" if i % 3 else "en", None if i == 4 else f"s{i % 4}", i, 1) for i, t in enumerate(TEXTS)]
    return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_words bigint, node bigint").repartition(3).cache()


def by_id(df):
    out = df.toPandas().sort_values("doc_id").reset_index(drop=True)
    return out


def raw(t):
    return (t or "").encode()


def split(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def test_counts(docs):
    tok = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    got = by_id(token_counts.count_tokens(docs, P.path("byte_bpe_50k.json")))
    assert got.n_tokens.tolist() == [len(tok.encode(t or "").ids) for t in TEXTS] and got.n_bytes.tolist() == [len(raw(t)) for t in TEXTS]


def test_counts_of_long_texts(spark):
    """Texts without spaces, with lines, marks and blanks of all kinds, long enough to be split."""
    tok, rng = Tokenizer.from_file(P.path("byte_bpe_50k.json")), random.Random(4)
    texts = []
    for letters in ("ab1'\n\n\u3002\uff0c\u65e5\u672c", "x\n", "\u65e5\u672c\u8a9e\u3002", "a b\n \t\u00a0\u3002s'!<|endoftext|>"):
        texts += ["".join(rng.choices(letters, k=70_000)), "".join(rng.choices(letters, k=200))]
    got = by_id(token_counts.count_tokens(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string"), P.path("byte_bpe_50k.json")))
    assert got.n_tokens.tolist() == [len(tok.encode(t, add_special_tokens=False).ids) for t in texts]


def encoded():
    tok = Tokenizer.from_file(P.path("word_bpe_49k.json"))
    return tok, [tok.encode(t or "", add_special_tokens=False).ids for t in TEXTS]


def test_bpe(docs):
    tok, ids = encoded()
    got = by_id(bpe.encode_decode(docs, P.path("word_bpe_49k.json")))
    assert got.ids_sha256.tolist() == [hashlib.sha256(np.array(x, "<u4").tobytes()).hexdigest() for x in ids]
    assert got.decoded_sha256.tolist() == [hashlib.sha256(tok.decode(x, skip_special_tokens=False).encode()).hexdigest() for x in ids]


def test_id_store(spark, docs):
    _, ids = encoded()
    store = id_store.write_ids(docs, P.path("word_bpe_49k.json"), 1, bits=4, least=4, most=64)
    got = by_id(id_store.read_ids(spark, store))
    n = [len(x) + 1 for x in ids]
    assert got.n_tokens.tolist() == n and got.start.tolist() == [sum(n[:i]) for i in range(len(n))] and got.verified.all()
    assert got.ids_crc32.tolist() == [zlib.crc32(np.array([*x, 1], "<u4").tobytes()) for x in ids]
    back = by_id(id_store.restore_ids(spark, store))
    assert [np.frombuffer(x, "<u2").tolist() for x in back.ids] == [[*x, 1] for x in ids]
    assert store.read(spark, "chunks").count() < sum(got.n_chunks)


@pytest.mark.parametrize("kind", [bpe.WordBpe, id_store.LibraryWords])
def test_words_as_the_library(kind):
    """Short words over letters, digits, marks, controls and letters that fall apart or compose."""
    tok, _ = encoded()
    rng, letters = random.Random(8), "aAbZ'sStTdDmMlL.,-_<|>09\x00\x1c\x7f\u00e9\u0301\u0130\u03a3\u00a0\u65e5"
    words = {"".join(rng.choices(letters, k=rng.randint(1, 6))).encode() for _ in range(20000)}
    words |= {"".join(rng.choices("abcXYZ", k=rng.randint(1, 9))).encode() + rng.choice([b"", b"'", b"'s", b".", b"7", b"\x1c"]) for _ in range(5000)}
    known = kind(P.path("word_bpe_49k.json")).known(words)
    ids = {w: known[w] if kind is id_store.LibraryWords else known[w][0] for w in words}
    assert ids == {w: np.array(tok.encode(w.decode(), add_special_tokens=False).ids, "<u4").tobytes() for w in words}


def test_media(docs):
    got = by_id(media.sniff(media.store_texts(docs)))
    for g, t in zip(got.itertuples(), TEXTS):
        x = raw(t)
        p = x + bytes(max(64, -(-len(x) // 64) * 64) - len(x))
        assert (g.n_bytes, g.payload_bytes, g.payload_sha256, g.tail_crc32) == (len(x), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]))
    assert set(got.actual) == {"audio/wav"} and got.corrected.all()


def test_carving():
    import gzip
    import struct

    chunk = lambda k, d: struct.pack(">I", len(d)) + k + d + struct.pack(">I", zlib.crc32(k + d))
    png = b"\x89PNG\r\n\x1a\n" + chunk(b"IHDR", struct.pack(">IIBBBBB", 1, 1, 8, 0, 0, 0, 0)) + chunk(b"IDAT", zlib.compress(b"\0\0")) + chunk(b"IEND", b"")
    gif = b"GIF89a" + struct.pack("<HHBBB", 1, 1, 0, 0, 0) + b"\x2c" + struct.pack("<HHHHB", 0, 0, 1, 1, 0) + b"\x02\x02\x44\x01\x00\x3b"
    gz = gzip.compress(b"hello")
    blob = b"junk BM \x1f\x8b GIF89a RIFF" + png + b"--" + gif + gz + b"tail"
    spans = media.Sniffer().spans(blob)
    assert [(blob[a : a + n], k) for a, n, k in spans] == [(png, "image/png"), (gif, "image/gif"), (gz, "application/gzip")]
    assert [x[2] for x in media.Sniffer().spans(media.wav(blob + bytes(7)))] == ["audio/wav", "image/png", "image/gif", "application/gzip"]
    assert media.Sniffer().spans(png[:-1]) == []


def test_carving_follows_ends():
    """Updated documents, archives in archives, and hostile runs of magic bytes."""
    import io
    import time
    import zipfile

    pdf = b"%PDF-1.4\n1 0 obj\nendobj\nstartxref\n9\n%%EOF"
    updated = pdf + b"\n2 0 obj\nendobj\nstartxref\n50\n%%EOF"

    def archive(name, content):
        out = io.BytesIO()
        with zipfile.ZipFile(out, "w", zipfile.ZIP_STORED) as z:
            z.writestr(name, content)
        return out.getvalue()

    inner = archive("a.txt", b"hello")
    outer = archive("b.zip", inner)
    blob = b"--" + updated + b" text %%EOF " + outer + b"++" + inner + pdf
    got = [(blob[a : a + n], k) for a, n, k in media.Sniffer().spans(blob)]
    assert got == [(updated, "application/pdf"), (outer, "application/zip"), (inner, "application/zip"), (pdf, "application/pdf")]
    t = time.time()
    for bad in (b"%PDF-", b"PK\x03\x04", b"PK\x05\x06" + bytes(18) + b"PK\x03\x04", b"\x1f\x8b\x08"):
        media.Sniffer().spans(bad * 100_000)
    assert time.time() - t < 20


def linked(n, pairs):
    root = list(range(n))

    def find(a):
        while root[a] != a:
            a = root[a]
        return a

    for a, b in pairs:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


def test_simhash(docs):
    from xxhash import xxh64_intdigest

    def fp(t):
        w = split(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        g = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] if len(w) >= 3 else [" ".join(w)] * bool(w)
        h = [xxh64_intdigest(x.encode(), 42) for x in g]
        return sum(1 << k for k in range(64) if 2 * sum(x >> k & 1 for x in h) > len(h))

    want = [fp(t) for t in TEXTS]
    got = by_id(simhash.near_duplicate_groups(docs))
    assert [int(x, 16) for x in got.fingerprint] == want
    pairs = [(i, j) for i in range(len(want)) for j in range(i) if (want[i] ^ want[j]).bit_count() <= 2]
    assert got.component_id.tolist() == linked(len(want), pairs)


@pytest.mark.parametrize("dense", [2, 256])
def test_hamming_links(spark, monkeypatch, dense):
    """Dense clusters and chains, whether keys are paired up or linked through points."""
    base = [RNG.getrandbits(64) for _ in range(40)]
    for _ in range(200):
        x = RNG.choice(base)
        base.append(x ^ sum(1 << b for b in RNG.sample(range(64), RNG.randint(1, 3))))
    values = sorted({simhash.signed(x) for x in base})
    fps = spark.createDataFrame([(x,) for x in values], "fp bigint")
    pairs = [(i, j) for i in range(len(values)) for j in range(i) if ((values[i] ^ values[j]) & (2**64 - 1)).bit_count() <= 2]
    from treeqr.llm import components

    want = [values[r] for r in linked(len(values), pairs)]
    for block in (components.BLOCK, 8):  # in one task, and by rounds
        monkeypatch.setattr(components, "BLOCK", block)
        roots = dict(map(tuple, components.components(simhash.hamming_links(fps, 2, dense)).collect()))
        assert [roots.get(v, v) for v in values] == want


@pytest.mark.parametrize("most,n", [(2, 0), (6, 0), (2, 10**3), (2, 10**9), (6, 10**5), (3, 10**7)])
def test_thresholds_cover(most, n):
    parts = simhash.allocate(n, np.full((64, 64), n / 4) + np.eye(64) * n / 4, most)
    assert sum(len(p.flips()) for p in parts) < 1 << 16
    assert sum(p.within + 1 for p in parts) == most + 1 and sorted(b for p in parts for b in p.bits) == list(range(64))


def test_similar_documents(spark, docs):
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_documents(docs).collect()}
    assert got == {1: 0, 2: 0, 8: 7, 9: 7}
    star = [" ".join(COPY)] + [" ".join([*COPY[:i], f"new{i}", *COPY[i + 1 :]]) for i in range(5, 115)]
    crowd = spark.createDataFrame(list(enumerate(star)), "doc_id bigint, text string")
    names = [r["component_id"] for r in simhash.similar_documents(crowd, crowd=8).collect()]
    assert names.count(0) >= 0.95 * 110  # a fingerprint may lie further off than the threshold


def alike_groups(texts, similarity=0.8):
    """Smallest index per text, by comparing all five-word shingle sets; as the operator gives it, without the smallest."""
    sets = [set(simhash.shingles(t.encode(), 5)) for t in texts]
    pairs = [(i, j) for i in range(len(sets)) for j in range(i) if len(sets[i] & sets[j]) >= similarity * len(sets[i] | sets[j])]
    return {i: r for i, r in enumerate(linked(len(texts), pairs)) if i != r}


def test_similar_documents_of_changed_blocks(spark):
    """Copies with a block appended, cut or replaced, which moves many fingerprint bits."""
    rng = random.Random(11)

    def words(n):
        return [f"w{int(rng.paretovariate(0.7)) % 5000}" for _ in range(n)]

    texts = []
    for n in (60, 120, 300) * 12:
        w, k = words(n), int(n * rng.choice((0.1, 0.15, 0.18)))
        texts += [w, w + words(k), w[: n - k], words(k // 2) + w[k // 2 :]]
    texts = [" ".join(t) for t in texts]
    want = alike_groups(texts)
    assert len(want) > 90
    got = simhash.similar_documents(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string"))
    assert dict(map(tuple, got.collect())) == want


def test_similar_documents_of_chains_in_a_crowd(spark):
    """Groups of over ``crowd`` texts in which each is alike to its neighbours only."""
    texts = []
    for g in range(3):
        w = [f"g{g}x{i}" for i in range(200)]
        for k in range(30):
            w[k * 6] = f"g{g}new{k}"
            texts.append(" ".join(w))
    random.Random(2).shuffle(texts)
    want = alike_groups(texts)
    assert len(want) == 87
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = simhash.similar_documents(df, crowd=4)
    assert dict(map(tuple, got.collect())) == want


def test_pairs_are_verified_in_rounds(spark, tmp_path, monkeypatch):
    """Texts named by slices and sets carried in rounds give the links of one go, and a round carries a part of the pairs."""
    rng = np.random.default_rng(8)
    words = [f"w{x}" for x in rng.integers(0, 999, 120)]
    texts = [" ".join([*words[: 119 - 2 * i], f"end{i}"]) for i in range(20)]
    docs = simhash.keyed_texts(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string"))
    hashed = [simhash.hashed_words([t.encode()], lower=True)[0] for t in texts]
    nodes = spark.createDataFrame([(simhash.node_of(h), i, len(h) - 4) for i, h in enumerate(hashed)], "node bigint, doc_id bigint, size bigint")
    a, b = (nodes.select(F.col("node").alias(c)) for c in "ab")
    pairs = a.crossJoin(b).where("a < b")
    rounds, sets, plain = [], [], simhash.written

    def counted(df, name, outside=False):
        out = plain(df, name, outside)
        (rounds if name == "alike" else sets if name == "sets" else []).append(name)
        return out

    monkeypatch.setattr(simhash, "written", counted)
    whole = {tuple(r) for r in simhash.verified(docs, nodes, pairs, 5, 0.8, True).collect()}
    assert (len(rounds), len(sets)) == (1, 1)
    parts = [tuple(r) for r in simhash.verified(docs, nodes, pairs, 5, 0.8, True, small=16, moved=1).collect()]
    assert len(rounds) > 9 and len(sets) == 3 and len(parts) == len(set(parts)) and set(parts) == whole
    assert 0 < len(whole) < 20 * 19 // 2


def test_pairs_far_apart_carry_no_sets(spark):
    """Sketches of all lengths never differ in more bits than there are elements not shared; pairs far below the similarity move
    their sketches only."""
    from treeqr.operators.measures import spark_traffic

    rng = np.random.default_rng(9)
    for _ in range(300):
        pool = rng.integers(0, 1 << 63, int(rng.integers(1, 400)), dtype=np.uint64)
        x, y = (np.unique(rng.choice(pool, int(rng.integers(0, len(pool) + 1)))) for _ in "ab")
        apart = simhash.long_bits_apart(simhash.long_parities(x), simhash.long_parities(y))
        assert apart <= len(np.setxor1d(x, y))
    texts = [" ".join(f"w{x}" for x in rng.integers(0, 1 << 40, 2000)) for _ in range(20)]
    docs = simhash.keyed_texts(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string"))
    hashed = [simhash.hashed_words([t.encode()], lower=True)[0] for t in texts]
    nodes = spark.createDataFrame([(simhash.node_of(h), i, len(h) - 4) for i, h in enumerate(hashed)], "node bigint, doc_id bigint, size bigint")
    a, b = (nodes.select(F.col("node").alias(c)) for c in "ab")
    pairs, found = a.crossJoin(b).where("a < b"), []
    moved = spark_traffic(spark, lambda: found.extend(simhash.verified(docs, nodes, pairs, 5, 0.8, True).collect()))["shuffle_write_bytes"]
    assert not found and moved < 20 * 2000 * 5 * 2


def test_sketch_loses_no_similar_pair(spark):
    """Sets around the threshold: every pair 0.8 alike passes sizes and sketches; most pairs far below do not."""
    rng = np.random.default_rng(5)
    rows, true = [], []
    for i in range(400):
        n, keep = int(rng.integers(1, 300)), rng.uniform(0.5, 1)
        a = np.unique(rng.integers(0, 1 << 63, n).astype(np.uint64))
        b = np.unique(np.concatenate([a[: max(1, int(len(a) * keep))], rng.integers(0, 1 << 63, int(rng.integers(0, 9))).astype(np.uint64)]))
        common = len(np.intersect1d(a, b))
        true.append(common / (len(a) + len(b) - common))
        rows.append((i, (len(a), *simhash.parities(a)), (len(b), *simhash.parities(b))))
    kind = f"struct<size: bigint, {', '.join(f'p{k}: bigint' for k in range(simhash.SKETCH))}>"
    df = spark.createDataFrame(rows, f"i int, x {kind}, y {kind}")
    got = {r["i"] for r in df.where(simhash.may_be_alike(df.x, df.y, 0.8)).collect()}
    assert {i for i, t in enumerate(true) if t >= 0.8} <= got
    assert sum(i in got for i, t in enumerate(true) if t < 0.6) < 0.1 * sum(t < 0.6 for t in true)


def test_substrings(docs):
    got = by_id(substrings.remove_repeats(docs))
    words = [split(t) for t in TEXTS]
    seen = Counter(tuple(w[i : i + 35]) for w in words for i in range(len(w) - 34))
    for g, w in zip(got.itertuples(), words):
        drop = {j for i in range(len(w) - 34) if seen[tuple(w[i : i + 35])] > 1 for j in range(i, i + 35)}
        kept = " ".join(x for i, x in enumerate(w) if i not in drop)
        assert (g.n_words, g.n_removed, g.kept_sha256) == (len(w), len(drop), hashlib.sha256(kept.encode()).hexdigest())


def test_mixing(docs):
    got = by_id(mixing.plan_mix(docs))
    assert (got.taken <= 2 * got["size"]).all() and got["size"].tolist() == [len(split(t)) for t in TEXTS]
    source = [None if i == 4 else f"s{i % 4}" for i in range(len(TEXTS))]
    per = got.assign(source=[s or "~" for s in source]).groupby("source").agg(target=("target", "first"), taken=("taken", "sum"), longest=("size", "max"), total=("size", "sum"))
    assert np.isclose(per.target.sum(), 1.5 * per.total.sum()) and (per.target <= 2 * per.total + 1e-9).all()
    assert ((per.target - per.taken).abs() <= per.longest).all()
    assert by_id(mixing.plan_mix(docs)).equals(got)
    assert mixing.mixed(docs).count() == got.copies.sum() and mixing.mixed(docs).columns == docs.columns


def test_licenses(docs):
    got = by_id(licenses.scan_licenses(docs))
    assert got.base_labels[10] == "apache-2,cc-by-nc,mit" and (got.n_base[10], got.first_word[10]) == (3, 1)
    assert got.labels[11] == "gpl-3" and got.base_labels[11] == "" and got["first_word"].isna()[11]
    assert got.score.between(0, 1).all() and (got.labels.drop([10, 11]) == "").all() and (got.score.drop([10, 11]) == 0).all()


def licenses_by_force(texts):
    """Every entry at every place of every text."""
    low = [re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) for t in texts]
    df = Counter(w for words in low for w in set(words))
    idf = lambda w: max(0.01, np.log((1 + max(1, len(texts))) / (1 + df[w])))
    out = []
    for words in low:
        at = {}
        for i, w in enumerate(words):
            at.setdefault(w, []).append(i)
        base, labels, score = [], set(), 0.0
        for phrase, label in licenses.PHRASES.items():
            p = phrase.split()
            found = [i for i in at.get(p[0], []) if words[i : i + len(p)] == p]
            base += found
            labels |= {label} if found else set()
            score = 1.0 if found else score
        named = ",".join(sorted(labels))
        for t in licenses.TEMPLATES:
            k = t.key.split()
            for i in at.get(k[0], []):
                if words[i : i + len(k)] == k:
                    a = i - t.key_at
                    hit = sum(idf(w) for q, w in enumerate(t.words) if 0 <= a + q < len(words) and words[a + q] == w) / sum(map(idf, t.words))
                    if hit >= 0.5:
                        labels.add(t.label)
                        score = max(score, hit)
        out.append((len(words), len(base), min(base, default=None), max(base, default=None), named, ",".join(sorted(labels)), round(min(1.0, score), 6)))
    return out


def test_licenses_by_force(spark):
    rng = random.Random(5)
    texts = [r["text"] for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("text").collect()]
    for t in licenses.TEMPLATES:
        w = t.words
        texts += [t.text.upper(), " ".join(w[: len(w) // 2]), f"{sentence(20)} {t.text}. {sentence(20)}", " ".join(x if rng.random() < 0.9 else "zz" for x in w)]
    texts += [" ".join(x.text for x in licenses.TEMPLATES), None, "", "MIT license under", "the mit license " * 30, "cc by nc " * 3 + sentence(4000)]
    got = by_id(licenses.scan_licenses(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")))
    found = [(g.n_words, g.n_base, None if g.n_base == 0 else int(g.first_word), None if g.n_base == 0 else int(g.last_word), g.base_labels, g.labels, round(g.score, 6)) for g in got.itertuples()]
    assert found == licenses_by_force(texts)


def test_licenses_of_many_notices(spark):
    """Every template is found, whatever else the text holds and however common its words are."""
    every = [t.text for t in licenses.TEMPLATES]
    labels = sorted({t.label for t in licenses.TEMPLATES})
    texts = [" filler words ".join(every)] * 3 + every + ["plain text"] * 40
    for rows in (texts, texts[:3], [*every]):
        df = spark.createDataFrame(list(enumerate(rows)), "doc_id bigint, text string")
        got = by_id(licenses.scan_licenses(df))
        for text, found in zip(rows, got.labels):
            if text in every:
                assert licenses.TEMPLATES[every.index(text)].label in found.split(",")
            elif text != "plain text":
                assert found.split(",") == labels


def test_quality(spark, docs):
    texts = [(i, ("good plain words here " if i % 4 else "bad!! $$$ stuff!! ") * 8 + str(i)) for i in range(200)]
    df = spark.createDataFrame([*texts, (900, None), (901, "")], "doc_id bigint, text string")
    labels = spark.createDataFrame([(i, 1 if i % 4 else 0) for i in range(200)], "doc_id bigint, quality int")
    model = quality.train(df, labels)
    got = by_id(quality.score_quality(df, model))
    assert got.held_out.tolist() == [zlib.crc32(str(i).encode()) % 3 == 1 for i in got.doc_id]
    assert got.predicted[:200].tolist() == [1 if i % 4 else 0 for i in range(200)] and got.score[200] == got.score[201]
    assert len(by_id(quality.score_quality(docs, quality.train(docs, labels.limit(0))))) == len(TEXTS)


def test_rules(spark, docs):
    got = by_id(rules.judge(docs, spark.createDataFrame([], "doc_id bigint, quality int")))
    for g, t in zip(got.itertuples(), TEXTS):
        w, at = split(t), {}
        for k in range(len(w) - 7):
            at.setdefault(tuple(w[k : k + 8]), []).append(k)
        lines = [x for x in (t or "").split("\n") if split(x)]
        assert (g.n_words, g.word_chars, g.n_dup_lines) == (len(w), sum(map(len, w)), len(lines) - len(set(lines)))
        assert g.n_repeat_words == len({j for v in at.values() if len(v) > 1 for k in v for j in range(k, k + 8)})
        assert g.n_symbols == len(re.findall(r"[#*$%&|<>]", t or "")) and g.kept == (not g.base_failed)
    assert rules.tail(10, 10, 0.5) == 1 and np.isclose(rules.tail(2, 0, 0.5), 0.25) and not rules.safe(10, 0, 0.02, 0.01) and rules.safe(1000, 2, 0.02, 0.01)


def test_cutoffs(spark):
    """Of texts that are good, all rules of a stratum together reject few; an id labelled both ways and repeats count once."""
    rng = np.random.default_rng(3)
    rows, labels = [], []
    for i in range(12000):
        lang = ["a", "b", None][i % 3]
        bad = i % 4 == 0
        words = 100
        symbols = int(rng.binomial(500, 0.4 if bad and lang == "a" else 0.01))
        lines = int(rng.binomial(100, 0.5 if bad and lang == "b" else 0.001))
        rows.append((i, lang, words, 500, symbols, lines, 0))
        labels += [(i, 0 if bad else 1)]
    kind = "doc_id bigint, stratum string, n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint"
    measured, known = spark.createDataFrame(rows, kind), spark.createDataFrame(labels, "doc_id bigint, quality int")
    cuts = {r["name"] if not r["none"] else None: r for r in rules.choose_cutoffs(measured, known).collect()}
    assert set(cuts) == {"a", "b", None}
    assert cuts["a"]["symbols"] < 0.3 * 40 and cuts["b"]["dup_lines"] < 0.4 * 40
    both = known.union(known).union(spark.createDataFrame([(i, 0) for i in range(12000) if i % 2], known.schema))
    few = rules.choose_cutoffs(measured.union(measured), both.where("doc_id < 3000")).collect()
    one = rules.choose_cutoffs(measured.where("doc_id < 3000 and doc_id % 2 = 0"), known.where("doc_id < 3000")).collect()
    assert sorted(few, key=str) == sorted(one, key=str)
    assert rules.choose_cutoffs(measured, known.limit(0)).count() == 0


def test_cutoffs_keep_the_risk():
    """Over many draws from a population that a cutoff would reject too often, the cutoff is hardly ever chosen."""
    rng = np.random.default_rng(1)
    risk, level, wrong = 0.005, 0.05 / 16, 0
    for _ in range(300):
        n = 4000
        over = int(rng.binomial(n, 0.006))  # above cutoff 10: more than the risk
        found = rules.lowest_safe({5: n - over, 11: over}, risk, level)
        wrong += found is not None and found <= 10
    assert wrong <= 4
    assert rules.lowest_safe({5: 4000}, risk, level) == 1 + 0 * 5 or rules.lowest_safe({5: 4000}, risk, level) == 5
    assert rules.lowest_safe({5: 100}, risk, level) is None


def test_curriculum(spark):
    """In each tenth of training every source has the share of its demand that its schedule says, second copies too."""
    rows = [(i, "w " * (1 + i % 9), f"s{i % 3}") for i in range(9000)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, source string")
    plan = mixing.places(mixing.with_row(df), mixing.WEIGHTS, mixing.SCHEDULES, 1.5, 2.0, "doc_id", "text", "source")
    taken = plan.where("copies > 0").select("*", F.explode(F.sequence(F.lit(0), F.col("copies") - 1)).alias("k"))
    got = taken.select("name", "size", "target", "w_start", "w_end", mixing.position(F.col("k")).alias("t")).toPandas()
    for _, g in got.groupby("name"):
        a, b, target = g.w_start.iloc[0], g.w_end.iloc[0], g.target.iloc[0]
        ends = np.arange(11) / 10
        demand = target * (a * ends + (b - a) * ends**2 / 2) / ((a + b) / 2)
        words = np.histogram(g.t, ends, weights=g["size"])[0]
        assert np.allclose(words, np.diff(demand), atol=20 + 0.01 * target / 10)
    out = mixing.plan_mix(df).select("first_position").toPandas().first_position.dropna()
    assert out.is_monotonic_increasing
    order = [r["doc_id"] for r in mixing.mixed(df).collect()]
    assert len(order) == len(got)


def test_damaged_stores(spark, docs):
    """A chunk, recipe or manifest line that is changed or lost is told."""
    p = P.path("word_bpe_49k.json")

    def damaged(part, change):
        store = id_store.write_ids(docs, p, 1, bits=4, least=4, most=64)
        assert id_store.store_faults(spark, store).count() == 0
        rows = spark.createDataFrame(store.read(spark, part).toPandas(), store.read(spark, part).schema)
        change(rows).write.mode("overwrite").parquet(f"{store.path}/{part}-new")
        id_store.drop_path(spark, f"{store.path}/{part}")
        spark.read.parquet(f"{store.path}/{part}-new").write.parquet(f"{store.path}/{part}")
        return store

    longest = by_id(token_counts.count_tokens(docs, P.path("byte_bpe_50k.json"))).n_bytes.idxmax()
    chunk = by_id(id_store.write_ids(docs, p, 1, bits=4, least=4, most=64).read(spark, "recipes")).hashes[longest][1]
    lost = F.col("hash") == F.lit(bytearray(chunk))
    for change in (lambda d: d.where(~lost), lambda d: d.withColumn("ids", F.when(lost, F.lit(bytearray(b"xx"))).otherwise(F.col("ids")))):
        got = by_id(id_store.read_ids(spark, damaged("chunks", change)))
        assert not got.verified[longest] and got.verified.sum() >= len(got) - 2 and len(got) == len(TEXTS)
    store = damaged("recipes", lambda d: d.withColumn("hashes", F.when(F.col("doc_id") == int(longest), F.reverse("hashes")).otherwise(F.col("hashes"))))
    got = by_id(id_store.read_ids(spark, store))
    assert not got.verified[longest]
    store = damaged("manifest", lambda d: d.withColumn("root", F.when(F.col("part") == 0, F.lit("0")).otherwise(F.col("root"))))
    assert not by_id(id_store.read_ids(spark, store)).verified.all() and id_store.store_faults(spark, store).count() == 1
    store = damaged("manifest", lambda d: d.where("part <> 0"))
    assert not by_id(id_store.read_ids(spark, store)).verified.fillna(False).all() and id_store.store_faults(spark, store).count() == 1


@pytest.mark.parametrize("most", [0, 1])
def test_hamming_links_of_few_bits(spark, most):
    values = sorted({simhash.signed(x) for x in (0, 1, 3, 7, 1 << 63, (1 << 63) | 1, 0xF0, 0xF1, 0xF6)})
    fps = spark.createDataFrame([(x,) for x in values], "fp bigint")
    want = {(a, b) for a in values for b in values if a < b and ((a ^ b) & (2**64 - 1)).bit_count() <= most}
    assert {tuple(r) for r in simhash.hamming_links(fps, most, dense=1).collect()} == want


@pytest.mark.parametrize("n", [40, 200, 500])
def test_recall_of_varied_copies(spark, n):
    """Variants of one text with one to eight words changed: every link is found, as by comparing all pairs."""
    rng = random.Random(n)
    base = [f"w{rng.randint(0, 3000)}" for _ in range(400)]
    texts = [" ".join(base)]
    for v in range(n):
        w = list(base)
        for i in rng.sample(range(400), rng.randint(1, 8)):
            w[i] = f"new{v}x{i}"
        texts.append(" ".join(w))
    rng.shuffle(texts)
    got = simhash.similar_documents(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string"))
    assert dict(map(tuple, got.collect())) == alike_groups(texts)


def test_pipeline_stages_on_odd_tables(spark):
    """Null columns, repeated rows, clashing names and no rows at all, through every stage."""
    import corpus_pipeline as pipeline

    d = "/root/testdata/sf0.001"
    given = spark.read.parquet(f"{d}/documents.parquet")
    rows = given.limit(60).withColumns({"score": F.lit(0.1), "node": F.lit(1), "root": F.lit("r"), "grp": F.lit(2), "h": F.lit("x")})
    odd = rows.unionByName(rows.limit(5)).unionByName(rows.limit(4).withColumn("text", F.lit(None).cast("string"))).unionByName(rows.limit(3).withColumns({c: F.lit(None).cast(rows.schema[c].dataType) for c in ("doc_id", "source", "lang", "n_chars")}))
    for df in (odd, odd.limit(0)):
        docs = pipeline.written(df, "odd")
        for name, stage in pipeline.STAGES[:-1]:
            out = pipeline.written(stage(spark, docs, d), name)
            assert out.columns == df.columns, name
            assert out.count() <= docs.count() * 2
            docs = out
        assert pipeline.STAGES[-1][1](spark, docs, d).count() == docs.count()


def test_texts_of_a_megabyte(spark):
    """One very long text, and one word as long, through the operators that read texts."""
    long = " ".join(f"w{i % 5000} x{i}" for i in range(80_000))
    texts = [long, long + " end", "y" * 1_000_000, "short one"]
    df = spark.createDataFrame([(i, t, "en", "s") for i, t in enumerate(texts)], "doc_id bigint, text string, lang string, source string")
    lengths = [len(t.encode()) for t in texts]
    assert by_id(token_counts.count_tokens(df.where("doc_id <> 2"), P.path("byte_bpe_50k.json"))).n_bytes.tolist() == [lengths[i] for i in (0, 1, 3)]
    assert by_id(media.sniff(media.store_texts(df))).n_bytes.tolist() == lengths
    ids = by_id(bpe.encode_decode(df.where("doc_id <> 2"), P.path("word_bpe_49k.json")))
    store = by_id(id_store.read_ids(spark, id_store.write_ids(df.where("doc_id <> 2"), P.path("word_bpe_49k.json"), 1)))
    assert (store.n_tokens - 1).tolist() == ids.n_tokens.tolist() and store.verified.all()
    got = by_id(substrings.remove_repeats(df))
    assert got.n_removed.tolist() == [160_000, 160_000, 0, 0]
    assert by_id(simhash.near_duplicate_groups(df)).component_id[1] == 0
    assert [tuple(r) for r in simhash.similar_documents(df).collect()] == [(1, 0)]
    assert by_id(licenses.scan_licenses(df)).n_words.tolist() == [160_000, 160_001, 1, 2]
    assert by_id(mixing.plan_mix(df))["size"].tolist() == [160_000, 160_001, 1, 2]
    assert by_id(rules.judge(df, spark.createDataFrame([], "doc_id bigint, quality int"))).n_words.tolist() == [160_000, 160_001, 1, 2]


def test_quality_on_given_labels(spark):
    """Held-out accuracy and ranking on the given tables."""
    d = "/root/testdata/sf0.01"
    docs, labels = (spark.read.parquet(f"{d}/{n}.parquet") for n in ("documents", "labels"))
    scored = quality.score_quality(docs, quality.train(docs, labels)).where("held_out").join(labels, "doc_id").toPandas()
    good, bad = scored[scored.quality == 1].score.to_numpy(), scored[scored.quality == 0].score.to_numpy()
    assert (scored.predicted == scored.quality).mean() > 0.9 and (good[:, None] > bad[None]).mean() > 0.95


def test_empty_table(spark, docs):
    none = docs.limit(0)
    p = P.path("word_bpe_49k.json")
    labels = spark.createDataFrame([(1, 1)], "doc_id bigint, quality int")
    made = [quality.score_quality(none, quality.train(none, labels)), rules.judge(none, labels), token_counts.count_tokens(none, p), bpe.encode_decode(none, p), media.sniff(media.store_texts(none)), substrings.remove_repeats(none), mixing.plan_mix(none), licenses.scan_licenses(none), simhash.near_duplicate_groups(none), simhash.similar_documents(none)]
    assert [x.count() for x in made] == [0] * len(made)
    assert id_store.read_ids(spark, id_store.write_ids(none, p, 1)).count() == 0


def test_repeated_rows_and_null_ids(spark):
    twice = spark.createDataFrame([(1, PASSAGE, "s"), (1, PASSAGE, "s"), (None, PASSAGE, None)], "doc_id bigint, text string, source string")
    assert [r["n_removed"] for r in substrings.remove_repeats(twice).collect()] == [60] * 3
    assert mixing.plan_mix(twice).count() == 3 and simhash.near_duplicate_groups(twice).count() == 3
    assert simhash.similar_documents(twice).count() == 0
    got = id_store.read_ids(spark, id_store.write_ids(twice, P.path("word_bpe_49k.json"), 1)).toPandas()
    assert len(got) == 3 and got.verified.all() and len(set(got.start)) == 3


def test_stages_with_repeated_and_null_ids(spark, tmp_path):
    """Rows of one id are rows of their own: each is taken as often as planned, and copies are reduced to one."""
    import corpus_pipeline as pipeline

    rows = [(7, f"{PASSAGE} t{i}", "s") for i in range(6)] + [(None, sentence(50), "s") for _ in range(6)] + [(i, sentence(40), "t") for i in range(20, 30)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, source string")
    df.write.parquet(f"{tmp_path}/docs")
    for docs in (df, spark.read.parquet(f"{tmp_path}/docs")):
        taken = mixing.plan_mix(docs).agg({"copies": "sum"}).first()[0]
        got = [r["text"] for r in mixing.mixed(docs).collect()]
        assert len(got) == taken and max(Counter(got).values()) <= 2
    copies = [(None, PASSAGE, "s"), (None, PASSAGE, "s"), (3, PASSAGE, "s"), (3, PASSAGE, "s"), (3, sentence(40), "s"), (None, COPY[0], "s"), (None, COPY[0], "s")]
    kept = pipeline.near_duplicate_stage(spark, spark.createDataFrame(copies, df.schema), "").collect()
    assert sorted(map(tuple, kept), key=str) == sorted([copies[2], copies[4], copies[5]], key=str)


def test_pipeline(spark):
    pipeline = pytest.importorskip("corpus_pipeline")
    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    for name, stage in pipeline.STAGES[:-1]:
        out = stage(spark, docs, d)
        assert out.columns == docs.columns, name
        docs = pipeline.written(out, name)
    assert pipeline.STAGES[-1][1](spark, docs, d).count() == docs.count() > 0


def test_steps_release_the_driver(monkeypatch):
    """Every step that is over gives the driver's memory back, also one that fails."""
    from treeqr.llm import common

    calls = []
    monkeypatch.setattr(common, "released", calls.append)
    with common.scratch("outer"):
        with pytest.raises(ValueError), common.scratch("inner"):
            raise ValueError
        assert calls == ["inner"]
    assert calls == ["inner", "outer"]
