"""BPE encoding and decoding over a public vocabulary file with word ends.

Encoding: words become rows of symbols in a doubly linked list; a priority queue holds (rank, place) of
every adjacent pair that can merge, and entries whose symbols have changed since are skipped when they
come up. Decoding concatenates vocabulary strings, with the blank that the format puts between tokens.

Null text is empty (no ids, empty decoded text); repeated rows give repeated rows; other columns are
ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import heapq
import unicodedata

import numpy as np
import regex
from pyspark.sql import DataFrame

from .common import give_back, id_type, kept, keyed_texts, map_blocks
from .words import Memo, Pool, WordCoder, word_hashes, word_spans


def byte_letters() -> list[str]:
    """The printable letter that stands for each byte: itself where printable in Latin-1, else from U+0100 on."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b if b in plain else next(spare)) for b in range(256)]


class WordBpe(WordCoder):
    """The encoder of one file."""

    def __init__(self, path: str, memo_words: int = 3 << 18):
        super().__init__(path, memo_words)
        model = self.spec["model"]
        self.ids: dict[str, int] = model["vocab"]
        self.added = {x["content"]: x["id"] for x in self.spec["added_tokens"]}
        self.end = model["end_of_word_suffix"] or ""
        pairs = [tuple(x) if isinstance(x, list) else tuple(x.split(" ")) for x in model["merges"]]
        self.ranks = {self.ids[a] << 32 | self.ids[b]: rank for rank, (a, b) in enumerate(pairs)}
        self.made = [self.ids[a + b] for a, b in pairs]
        self.missing = len(pairs)
        self.parts = regex.compile(self.rule, regex.V1)
        self.spaces = regex.compile(r"\p{White_Space}+", regex.V1)
        self.special = regex.compile("|".join(regex.escape(x) for x in self.added) or r"(?!)")
        self.inner = [self.ids[x] for x in byte_letters()]
        self.last = {self.ids[x]: self.ids[x + self.end] for x in byte_letters()}
        # ranks of the pairs of letters inside a word, by their bytes
        self.first = [[self.ranks.get(a << 32 | b, self.missing) for b in self.inner] for a in self.inner]
        self.piece_memo = Memo(memo_words // 2)
        names = {v: k.encode() + b" " for k, v in {**self.ids, **self.added}.items()}
        listed = [names.get(i, b"") for i in range(max(names) + 1)]
        self.names = Pool(np.uint8)  # vocabulary strings, each with the blank that follows it
        self.names.add(np.frombuffer(b"".join(listed), np.uint8), np.array(list(map(len, listed))))
        del self.spec, model, names, listed  # they are in the tables above
        give_back()

    def merged(self, piece: str) -> list[int]:
        """A queue entry is one integer, rank above place. A rank names its pair, so an entry is stale when the
        pair that now stands at its place has another rank."""
        letters = piece.encode("utf-8")
        ids = [self.inner[b] for b in letters]
        ids[-1] = self.last[ids[-1]]
        if (n := len(ids)) == 1:
            return ids
        ranks, made, missing, first = self.ranks, self.made, self.missing, self.first
        after = [*range(1, n), -1]
        before = [*range(-1, n - 1)]
        now = [first[a][b] for a, b in zip(letters, letters[1:])]  # rank of the pair that starts here
        now[-1] = ranks.get(ids[-2] << 32 | ids[-1], missing)
        now.append(missing)
        queue = [r << 32 | i for i, r in enumerate(now) if r < missing]
        heapq.heapify(queue)
        while queue:
            top = heapq.heappop(queue)
            i, rank = top & 0xFFFFFFFF, top >> 32
            if now[i] != rank:
                continue  # stale
            j = after[i]
            left, right = before[i], after[j]
            ids[i] = new = made[rank]
            ids[j], now[j], after[i] = -1, missing, right
            if right >= 0:
                before[right] = i
                now[i] = r = ranks.get(new << 32 | ids[right], missing)
                if r < missing:
                    heapq.heappush(queue, r << 32 | i)
            else:
                now[i] = missing
            if left >= 0:
                now[left] = r = ranks.get(ids[left] << 32 | new, missing)
                if r < missing:
                    heapq.heappush(queue, r << 32 | left)
        return [x for x in ids if x >= 0]

    def pieces_coded(self, pieces: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Pre-tokens that have come up before stand in a memo of their own, as words that differ in marks share them."""
        if not pieces:
            return np.zeros(0, np.uint32), np.zeros(0, np.int64)
        letters = np.frombuffer("\n".join(pieces).encode() + b"\n", np.uint8)

        def coded(places: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            found = [self.merged(pieces[i]) for i in places.tolist()]
            return np.array([x for ids in found for x in ids], np.uint32), np.array(list(map(len, found)))

        return self.piece_memo.take(word_hashes(letters, *word_spans(letters)), coded)

    def word_coded(self, word: str) -> np.ndarray:
        """A word that may hold added tokens, or letters whose lower case depends on what stands beside them: lower-cased
        letter by letter."""
        out, at = [], 0
        for m in [*self.special.finditer(word), None]:
            text = self.spaces.sub(" ", unicodedata.normalize("NFC", word[at : m.start() if m else len(word)]))
            for piece in self.parts.findall("".join([c.lower() for c in text])):
                out += self.merged(piece)
            if m:
                out.append(self.added[m[0]])
                at = m.end()
        return np.array(out, np.uint32)

    def decoded(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Letters of the ids' strings with the blank after each, end to end, and how many each id has."""
        return self.names.take(ids)

    def known(self, words) -> dict[bytes, tuple[bytes, bytes]]:
        words = list(words)
        return dict(zip(words, self.encode_all(words)))

    def encode_all(self, texts: list[bytes]) -> list[tuple[bytes, bytes]]:
        """Ids (little-endian unsigned 32-bit) and decoded text of each text."""
        ids, n = self.streams(texts)
        letters, m = self.decoded(ids)
        ends = np.cumsum(n)
        after = np.append(0, np.cumsum(m))[np.append(0, ends)].tolist()
        packed, text, ends = ids.astype("<u4").tobytes(), letters.tobytes(), [0, *ends.tolist()]
        return [(packed[4 * a : 4 * b], text[c : max(c, d - 1)]) for a, b, c, d in zip(ends, ends[1:], after, after[1:])]


def encode_decode(df: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", with_values: bool = False) -> DataFrame:
    """``doc_id, n_tokens, ids_sha256, decoded_sha256`` for every row; ``with_values`` adds ``ids`` (little-endian
    unsigned 32-bit in a binary) and ``decoded``."""
    docs = keyed_texts(df, id_col, text_col)
    more = ", ids binary, decoded string" if with_values else ""

    def make():
        bpe = kept(WordBpe, tokenizer_path)

        def step(ids, texts):
            found = bpe.encode_all(texts)
            columns = [ids, [len(a) // 4 for a, _ in found], [hashlib.sha256(a).hexdigest() for a, _ in found], [hashlib.sha256(b).hexdigest() for _, b in found]]
            return columns + ([[a for a, _ in found], [b.decode() for _, b in found]] if with_values else [])

        return step

    return map_blocks(docs, make, f"doc_id {id_type(docs)}, n_tokens bigint, ids_sha256 string, decoded_sha256 string{more}")
