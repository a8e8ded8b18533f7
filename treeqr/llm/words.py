"""Words of many texts at once, as numpy arrays: spans, 64-bit hashes, and hashes of runs of words.

A word is a run of anything but space and U+0009 to U+000D. All texts of a block lie end to end with a blank after
each, so nothing here costs a Python object per word.
"""

from __future__ import annotations

import json
import unicodedata
from collections import defaultdict
from itertools import count

import numpy as np
import regex

BLANK = np.isin(np.arange(256), [9, 10, 11, 12, 13, 32])
LOW = np.frombuffer(bytes(range(256)).lower(), np.uint8)
MULTIPLY, STIR = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)
#: The lowest 0 to 8 bytes of a number.
LOWEST = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)


def word_spans(letters: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the words of a text that ends in a blank."""
    edge = np.flatnonzero(np.diff(BLANK[letters], prepend=True))
    return edge[::2], edge[1::2]


def word_hashes(letters: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64 bits per word, eight letters at a time; longer words go on until none is left."""
    held = np.append(letters, np.zeros(8, np.uint8))
    eights = np.lib.stride_tricks.as_strided(held[:8].view("<u8"), (len(held) - 7,), (1,))
    left = end - start
    h = left.astype(np.uint64) * STIR
    live, at = np.arange(len(start)), start
    while len(live):
        x = h[live] ^ (eights[at] & LOWEST[np.minimum(left, 8)])
        x *= MULTIPLY
        h[live] = (x ^ (x >> np.uint64(32))) * STIR
        more = left > 8
        live, at, left = live[more], at[more] + 8, left[more] - 8
    return h


def hashed_words(texts: list[bytes], lower: bool = False, slice_bytes: int = 1 << 20) -> tuple[np.ndarray, np.ndarray]:
    """A hash for every word of the texts in turn, and how many words each text has; ``lower`` folds A to Z. Texts go by in
    slices of about ``slice_bytes``, so what is held between is hashes only."""
    hashes, counts, begun, held = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)], 0, 0
    for i in range(len(texts) + 1):
        if i == len(texts) or held and held + len(texts[i]) > slice_bytes:
            own = texts[begun:i]
            letters = np.frombuffer(b" ".join(own) + b" ", np.uint8)
            start, end = word_spans(letters)
            bounds = np.cumsum(np.fromiter(map(len, own), np.int64, len(own)) + 1)
            hashes.append(word_hashes(LOW[letters] if lower else letters, start, end))
            counts.append(np.diff(np.searchsorted(start, bounds), prepend=0))
            begun, held = i, 0
        if i < len(texts):
            held += len(texts[i])
    return np.concatenate(hashes), np.concatenate(counts)


def run_hashes(h: np.ndarray, counts: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """A hash for every run of ``size`` words within a text, in order, and how many runs each text has. A text of fewer
    words, if it has any, counts as one run. Runs are put together from halves of doubling length."""
    gaps = np.repeat(np.arange(len(counts)) * size, counts)  # nothing reaches over the zeros between texts
    at = np.arange(len(h)) + gaps
    part = np.zeros(len(h) + (len(counts) + 1) * size, np.uint64)
    part[at] = h
    out, done, length = np.zeros_like(part), 0, 1
    while True:
        if size & length:
            out[: len(out) - done] += part[done:] * np.uint64(pow(int(MULTIPLY), done, 1 << 64))
            done += length
        if length * 2 > size:
            break
        part[:-length] += part[length:] * np.uint64(pow(int(MULTIPLY), length, 1 << 64))
        length *= 2
    place = np.arange(len(h)) - np.repeat(np.cumsum(counts) - counts, counts)
    runs = np.where(counts > 0, np.maximum(counts - size + 1, 1), 0)
    x = out[at[place < np.repeat(runs, counts)]]
    x = (x ^ (x >> np.uint64(32))) * STIR
    return x ^ (x >> np.uint64(29)), runs


def sets_of(values: np.ndarray, counts: np.ndarray) -> list[np.ndarray]:
    """Per text its different values, in ascending order."""
    ends = np.cumsum(counts).tolist()
    return [np.unique(values[a:b]) for a, b in zip([0, *ends], ends)]


class Pool:
    """Runs of numbers end to end, a numbered row each."""

    def __init__(self, kind=np.uint32):
        self.data, self.ends, self.n = np.zeros(1 << 16, kind), np.zeros(1 << 14, np.int64), 0

    def add(self, values: np.ndarray, lengths: np.ndarray) -> None:
        begun = int(self.ends[self.n])
        while len(self.ends) <= self.n + len(lengths):
            self.ends = np.concatenate([self.ends, np.zeros_like(self.ends)])
        while len(self.data) < begun + len(values):
            self.data = np.concatenate([self.data, np.zeros_like(self.data)])
        self.data[begun : begun + len(values)] = values
        self.ends[self.n + 1 : self.n + 1 + len(lengths)] = begun + np.cumsum(lengths)
        self.n += len(lengths)

    def take(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The numbers of these rows, end to end, and how many each row has."""
        start = self.ends[rows]
        n = self.ends[rows + 1] - start
        before = np.cumsum(n) - n
        return self.data[np.repeat(start - before, n) + np.arange(int(n.sum()))], n


class Memo:
    """Ids of different strings, found again by 64-bit hashes of them. Among two million strings two are mistaken for each
    other with a chance of one in ten million. Above ``most`` strings it starts anew."""

    def __init__(self, most: int):
        self.most = most
        self.forget()

    def forget(self) -> None:
        self.keys, self.rows, self.pool = np.zeros(0, np.uint64), np.zeros(0, np.int32), Pool()

    def take(self, h: np.ndarray, coded) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the strings with these hashes, end to end, and how many each has. ``coded`` gets the places of new
        strings, one of each, and gives their ids in the same form."""
        if len(self.keys) > self.most:
            self.forget()
        order = np.argsort(h)
        ordered = h[order]
        new = np.append(True, ordered[1:] != ordered[:-1])[: len(h)]
        place = np.empty(len(h), np.int64)
        place[order] = np.cumsum(new) - 1
        own, sample = ordered[new], order[new]
        at = np.searchsorted(self.keys, own)
        fresh = at == len(self.keys)
        fresh[~fresh] = self.keys[at[~fresh]] != own[~fresh]
        if fresh.any():
            begun = self.pool.n
            self.pool.add(*coded(sample[fresh]))
            self.rows = np.insert(self.rows, at[fresh], np.arange(begun, self.pool.n, dtype=np.int32))
            self.keys = np.insert(self.keys, at[fresh], own[fresh])
            at = np.searchsorted(self.keys, own)
        return self.pool.take(self.rows[at][place])


class WordCoder:
    """Ids of texts by a vocabulary with word ends. Words between ASCII blanks are independent, so each different one (but
    for the case of ASCII letters) is coded once. New words are normalised, lower-cased and cut into pre-tokens all at once,
    and the new pre-tokens are coded together; words where that might not be the same are coded whole.

    A subclass says how pre-tokens (``pieces_coded``) and whole words (``word_coded``) are."""

    def __init__(self, path: str, memo_words: int = 3 << 19):
        with open(path, encoding="utf-8") as f:
            self.spec = json.load(f)
        rule = next(x["pattern"]["Regex"] for x in self.spec["pre_tokenizer"]["pretokenizers"] if x["type"] == "Split")
        self.rule = rule.replace(r"\s", r"\p{White_Space}")
        self.pieces = regex.compile(self.rule + r"|\n", regex.V1)
        self.blanks = regex.compile(r"[\p{White_Space}--\n]", regex.V1)
        self.memo = Memo(memo_words)

    def pieces_coded(self, pieces: list[str]) -> tuple[np.ndarray, np.ndarray]:
        raise NotImplementedError

    def word_coded(self, word: str) -> np.ndarray:
        raise NotImplementedError

    def doubtful(self, text: str, low: str) -> bool:
        """Whether text might not be the sum of its parts: an added token, a sigma (lower-cased by context), a blank that
        the normaliser makes a space, or letters that compose anew once they are lower-cased."""
        return "<|" in text or not text.isascii() and ("Σ" in text or self.blanks.search(text) is not None or not unicodedata.is_normalized("NFC", low))

    def plain(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray] | None:
        """Ids of the words, end to end, and how many each has; nothing where the text is doubtful."""
        text = b"\n".join(words).decode("utf-8", "replace")
        text = text if text.isascii() else unicodedata.normalize("NFC", text)
        low = text.lower()
        if self.doubtful(text, low):
            return None
        found = self.pieces.findall(low)
        number = defaultdict(count().__next__, {"\n": -1})
        rows = np.fromiter(map(number.__getitem__, found), np.int64, len(found))
        last = np.append(np.flatnonzero(rows < 0), len(rows))
        pool = Pool()
        pool.add(*self.pieces_coded(list(number)[1:]))
        ids, n = pool.take(rows[rows >= 0])
        return ids, np.diff(np.append(0, np.cumsum(n))[last - np.arange(len(last))], prepend=0)

    def divided(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """As ``plain``; a run with doubtful words is halved until they stand alone."""
        if (found := self.plain(words)) is not None:
            return found
        if len(words) == 1:
            ids = self.word_coded(words[0].decode("utf-8", "replace"))
            return ids, np.array([len(ids)])
        half = len(words) // 2
        (a, m), (b, n) = self.divided(words[:half]), self.divided(words[half:])
        return np.concatenate([a, b]), np.concatenate([m, n])

    def streams(self, texts: list[bytes], size: int = 8192) -> tuple[np.ndarray, np.ndarray]:
        """Ids of many texts, end to end, and how many each text has."""
        whole = b" ".join(texts) + b" "
        letters = np.frombuffer(whole, np.uint8)
        start, end = word_spans(letters)

        def coded(places: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            words = [whole[a:b] for a, b in zip(start[places].tolist(), end[places].tolist())]
            found = [self.divided(words[i : i + size]) for i in range(0, len(words), size)]
            return np.concatenate([a for a, _ in found]), np.concatenate([n for _, n in found])

        # an added token is told by its case; its text is hashed as it is
        ids, n = self.memo.take(word_hashes(letters if b"<|" in whole else LOW[letters], start, end), coded)
        bounds = np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)) + 1)
        return ids, np.diff(np.append(0, np.cumsum(n))[np.searchsorted(start, bounds)], prepend=0)

    def known(self, words) -> dict:
        """What each word is coded as, in little-endian unsigned 32-bit."""
        words = list(words)
        ids, n = self.streams(words)
        return {w: x.astype("<u4").tobytes() for w, x in zip(words, np.split(ids, np.cumsum(n)[:-1]))}
