"""Media columns: what bytes are, by their own structure.

Magic bytes are found by one Aho-Corasick pass over a blob; at each place a validator of that format walks its
structure and gives its exact length, or refuses. A blob whose first byte begins a confirmed format has that
type, whatever was declared; confirmed formats further in are carved as embedded media (spans inside an
already confirmed span are left to it unless it is an uncompressed container, whose samples may hold media).

Null blobs count as empty: type ``application/octet-stream``, no embedded media. Repeated rows give repeated
rows; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from functools import cached_property

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import id_type, keyed_texts, map_blocks

RATE = 8000


# validators: (bytes, start) -> length of the confirmed object, or 0


def riff_length(b: bytes, at: int) -> int:
    """Chunk by chunk until the declared size; sound needs its format chunk before the samples."""
    if len(b) - at < 12:
        return 0
    end = at + 8 + struct.unpack_from("<I", b, at + 4)[0]
    if end > len(b) or b[at + 8 : at + 12] not in (b"WAVE", b"AVI ", b"WEBP"):
        return 0
    p, seen = at + 12, []
    while p + 8 <= end:
        seen.append(b[p : p + 4])
        n = struct.unpack_from("<I", b, p + 4)[0]
        p += 8 + n + n % 2
    good = p in (end, end + 1) and bool(seen)
    if b[at + 8 : at + 12] == b"WAVE":
        good = good and b"data" in seen and seen[0] == b"fmt "
    return end - at if good else 0


def png_length(b: bytes, at: int) -> int:
    p, first = at + 8, True
    while p + 12 <= len(b):
        n, kind = struct.unpack_from(">I", b, p)[0], b[p + 4 : p + 8]
        end = p + 12 + n
        if end > len(b) or first != (kind == b"IHDR") or zlib.crc32(b[p + 4 : end - 4]) != struct.unpack_from(">I", b, end - 4)[0]:
            return 0
        if kind == b"IEND":
            return end - at
        p, first = end, False
    return 0


def gif_length(b: bytes, at: int) -> int:
    if b[at + 3 : at + 6] not in (b"87a", b"89a") or len(b) - at < 14:
        return 0
    p = at + 13 + (3 << (b[at + 10] & 7) + 1 if b[at + 10] & 0x80 else 0)
    while p < len(b):
        kind = b[p]
        if kind == 0x3B:
            return p + 1 - at
        if kind == 0x21:
            p += 2
        elif kind == 0x2C and p + 10 < len(b):
            p += 11 + (3 << (b[p + 9] & 7) + 1 if b[p + 9] & 0x80 else 0)
        else:
            return 0
        while p < len(b) and b[p]:
            p += b[p] + 1
        p += 1
    return 0


def jpeg_length(b: bytes, at: int) -> int:
    p, scans = at + 2, 0
    while p + 4 <= len(b):
        if b[p] != 0xFF:
            return 0
        kind = b[p + 1]
        if kind == 0xD9:
            return p + 2 - at if scans else 0
        if not 0xC0 <= kind <= 0xFE or 0xD0 <= kind <= 0xD8:
            return 0
        p += 2 + struct.unpack_from(">H", b, p + 2)[0]
        if kind == 0xDA:
            scans += 1
            while p + 1 < len(b) and not (b[p] == 0xFF and b[p + 1] not in (0, *range(0xD0, 0xD8))):
                p = max(b.find(b"\xff", p + 1), 0) or len(b)
    return p + 2 - at if scans and b[p : p + 2] == b"\xff\xd9" else 0


def bmp_length(b: bytes, at: int) -> int:
    if len(b) - at < 54:
        return 0
    size, zero, offset, head = struct.unpack_from("<IIII", b, at + 2)
    width, height, planes, depth = struct.unpack_from("<iiHH", b, at + 18)
    rows = (width * depth + 31) // 32 * 4 * abs(height)
    good = zero == 0 and head in (40, 108, 124) and planes == 1 and depth in (1, 4, 8, 16, 24, 32) and width > 0 and 14 + head <= offset and offset + rows <= size
    return size if good and at + size <= len(b) else 0


def gzip_length(b: bytes, at: int, step: int = 1 << 16) -> int:
    if b[at + 2 : at + 3] != b"\x08" or len(b) - at < 18 or b[at + 3] & 0xE0:
        return 0
    d, p = zlib.decompressobj(31), at
    try:
        while not d.eof and p < len(b):
            rest = b[p : p + step]
            p += len(rest)
            while rest and not d.eof:  # what a step unfolds to leaves in parts of a megabyte
                d.decompress(rest, 1 << 20)
                rest = d.unconsumed_tail
    except zlib.error:
        return 0
    return p - len(d.unused_data) - at if d.eof else 0


class Ends:
    """Marks that end an object, looked for once in a blob and only where a format asks."""

    def __init__(self, b: bytes):
        self.b = b

    @cached_property
    def pdf(self) -> dict[int, int]:
        """End by start: the last end mark before another header that has a ``startxref`` of its own, so later updates of a
        document belong to it."""
        out, head, ready = {}, None, False
        for m in re.finditer(rb"%PDF-|startxref|%%EOF", self.b):
            if m[0] == b"%PDF-":
                head, ready = m.start(), False
            elif m[0] == b"startxref":
                ready = True
            elif ready and head is not None:
                out[head], ready = m.end(), False
        return out

    @cached_property
    def zip(self) -> dict[int, int]:
        """End by start: every end record says where its archive begins; of several for one place the last holds, so an archive
        may store others as they are."""
        out = {}
        for m in re.finditer(b"PK\x05\x06", self.b):
            p = m.start()
            if p + 22 > len(self.b):
                continue
            size, start, note = struct.unpack_from("<IIH", self.b, p + 12)
            at = p - size - start
            if at >= 0 and p + 22 + note <= len(self.b) and self.b[at + start : at + start + 4] in (b"PK\x01\x02", b"PK\x05\x06"):
                out[at] = p + 22 + note
        return out


def pdf_length(b: bytes, at: int, ends: Ends) -> int:
    return ends.pdf.get(at, at) - at


def zip_length(b: bytes, at: int, ends: Ends) -> int:
    return ends.zip.get(at, at) - at


#: Magic bytes and media types of the formats.
FORMATS = {
    b"RIFF": ("riff", riff_length),
    b"\x89PNG\r\n\x1a\n": ("image/png", png_length),
    b"GIF8": ("image/gif", gif_length),
    b"\xff\xd8\xff": ("image/jpeg", jpeg_length),
    b"BM": ("image/bmp", bmp_length),
    b"\x1f\x8b": ("application/gzip", gzip_length),
    b"%PDF-": ("application/pdf", pdf_length),
    b"PK\x03\x04": ("application/zip", zip_length),
}
RIFF_TYPES = {b"WAVE": "audio/wav", b"AVI ": "video/avi", b"WEBP": "image/webp"}
UNKNOWN = "application/octet-stream"


class Sniffer:
    """Finds confirmed formats. The automaton works on Latin-1 strings, where a character is a byte."""

    def __init__(self):
        import ahocorasick

        self.magic = ahocorasick.Automaton()
        for m in FORMATS:
            self.magic.add_word(m.decode("latin-1"), m)
        self.magic.make_automaton()

    def spans(self, blob: bytes) -> list[tuple[int, int, str]]:
        """Confirmed ``(start, length, type)`` in order. Samples of sound at the front are searched as well."""
        found, done, ends = [], 0, Ends(blob)
        for last, m in self.magic.iter(blob.decode("latin-1")):
            at = last + 1 - len(m)
            if at < done:
                continue
            kind, length = FORMATS[m]
            if n := length(blob, at, ends) if length in (pdf_length, zip_length) else length(blob, at):
                kind = RIFF_TYPES[blob[at + 8 : at + 12]] if kind == "riff" else kind
                found.append((at, n, kind))
                done = at + (12 if kind == "audio/wav" else n)
        return found


def wav(samples: bytes) -> bytes:
    """8-bit mono sound whose samples are the given bytes; an even number of them needs no padding."""
    head = struct.pack("<4sI4s4sIHHIIHH4sI", b"RIFF", 36 + len(samples), b"WAVE", b"fmt ", 16, 1, 1, RATE, RATE, 1, 8, b"data", len(samples))
    return head + samples


def wav_samples(media: bytes) -> bytes:
    p = 12
    while p + 8 <= len(media):
        kind, n = media[p : p + 4], struct.unpack_from("<I", media, p + 4)[0]
        if kind == b"data":
            return media[p + 8 : p + 8 + n]
        p += 8 + n + n % 2
    return b""


def store_texts(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", block: int = 64) -> DataFrame:
    """``doc_id, n_bytes, media, declared``: each text, zero-filled to a positive multiple of ``block``, as sound."""
    docs = keyed_texts(df, id_col, text_col)

    def make():
        def step(ids, texts):
            filled = [t + bytes(max(block, -(-len(t) // block) * block) - len(t)) for t in texts]
            return [ids, list(map(len, texts)), list(map(wav, filled)), ["text/plain"] * len(ids)]

        return step

    return map_blocks(docs, make, f"doc_id {id_type(docs)}, n_bytes bigint, media binary, declared string")


def sniff(df: DataFrame, media_col: str = "media", declared_col: str = "declared", carve: bool = False) -> DataFrame:
    """Adds to ``doc_id`` and ``n_bytes`` what the stored bytes turn out to be: ``actual`` type, ``corrected`` (it
    differs from the declared one), sizes and digests of the media and of its payload (sound: the samples; else the
    whole), ``feature``, and with ``carve`` the embedded objects as ``embedded`` (start, type, bytes)."""
    rows = df.select("doc_id", "n_bytes", df[media_col].alias("media"), df[declared_col].alias("declared"))
    names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "declared", "actual", "corrected", "n_embedded", "feature"]
    schema = f"doc_id {id_type(rows)}, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, declared string, actual string, corrected boolean, n_embedded bigint, feature string"
    spans_type = pa.list_(pa.struct([("start", pa.int64()), ("kind", pa.string()), ("content", pa.binary())]))
    if carve:
        schema += ", embedded array<struct<start:bigint,kind:string,content:binary>>"

    def run(batches):
        sniffer = Sniffer()
        for batch in batches:
            for i in range(0, len(batch), 64):
                part = batch.slice(i, 64)
                media = [m or b"" for m in part.column("media").to_pylist()]
                out = [part.column("doc_id"), part.column("n_bytes")]
                facts = [describe(sniffer, m, d) for m, d in zip(media, part.column("declared").to_pylist())]
                out += map(pa.array, zip(*[f[:-1] for f in facts]))
                if carve:
                    out.append(pa.array([[{"start": a, "kind": k, "content": m[a : a + n]} for a, n, k in f[-1]] for m, f in zip(media, facts)], spans_type))
                yield pa.RecordBatch.from_arrays(out, names=names + ["embedded"] * carve)

    return rows.mapInArrow(run, schema)


def describe(sniffer: Sniffer, media: bytes, declared: str | None) -> tuple:
    spans = sniffer.spans(media)
    whole = spans[0] if spans and spans[0][0] == 0 else None
    actual = whole[2] if whole else UNKNOWN
    inner = spans[1:] if whole else spans
    payload = wav_samples(media) if actual == "audio/wav" else media
    level = sum(payload) // len(payload) if payload else 0
    carved = ",".join(f"{k}@{a}+{n}" for a, n, k in inner)
    feature = f"{actual};length={whole[1] if whole else len(media)};level={level};peak={max(payload, default=0)};inside={carved}"
    declared = declared or UNKNOWN
    return (len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]), len(media), hashlib.sha256(media).hexdigest(), declared, actual, actual != declared, len(inner), feature, inner)
