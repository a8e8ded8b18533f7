"""Token counts: batch encoding in an Arrow function that returns lengths only.

Texts travel in blocks of about equal bytes. Each is split at safe boundaries, a single space with a
non-space character on either side: the byte-level pattern starts a new word there whatever follows, no
added token contains a space, and so the counts of the pieces add up to that of the text. Long texts are first
split at single line ends between other characters, which are words of their own, and behind full stops and commas
of scripts without spaces where a letter follows, since the pattern never joins marks to the letters after them. Pieces
not seen before go through ``encode_batch`` in byte-balanced batches; their lengths are kept in a bounded memo.

Null text counts as empty (0 tokens); repeated rows give repeated rows; columns other than id and text
are ignored; an empty table gives an empty result with the same schema.
"""

from __future__ import annotations

import re

import regex
from pyspark.sql import DataFrame

from .common import id_type, keyed_texts, map_blocks

SAFE = re.compile(r" (?<=\S )(?=\S)")
#: Where long texts are split first: a line end that is a word of its own, or nothing between a mark and a letter.
LINE = re.compile(r"\n(?<=\S\n)(?=\S)")
MARK = regex.compile(r"(?<=[\u3001\u3002\uff0c\uff01\uff1f])(?=\p{L})")
LONG = 1 << 16


def balanced(pieces, most: int):
    """Lists of pieces of about ``most`` characters each, longest pieces first so that lists end up alike."""
    run, held = [], 0
    for p in sorted(pieces, key=len, reverse=True):
        if held and held + len(p) > most:
            yield run
            run, held = [], 0
        run.append(p)
        held += len(p)
    if run:
        yield run


class PieceLengths:
    """Lengths of pieces in tokens. ``memo_chars`` bounds what is kept between blocks."""

    def __init__(self, path: str, batch_chars: int, memo_chars: int):
        from tokenizers import Tokenizer

        self.encoder = Tokenizer.from_file(path)
        self.encoder.no_truncation()
        self.encoder.no_padding()
        self.batch_chars, self.memo_chars = batch_chars, memo_chars
        self.memo: dict[str, int] = {}
        self.held = 0

    def learn(self, pieces, prefix: str) -> dict[str, int]:
        """Lengths of ``prefix + piece``."""
        out = {}
        for run in balanced(pieces, self.batch_chars):
            found = self.encoder.encode_batch_fast([prefix + p for p in run], add_special_tokens=False)
            out.update(zip(run, map(len, found)))
        return out

    def counts(self, texts: list[str]) -> list[int]:
        """Of each text; long ones are put together from their parts and the line ends between them."""
        if not any(len(t) > LONG for t in texts):
            return self.short_counts(texts)
        line_end, parts, owner, ends = self.learn(["\n"], "")["\n"], [], [], [0] * len(texts)
        for i, t in enumerate(texts):
            lines = LINE.split(t) if len(t) > LONG else [t]
            ends[i] = len(lines) - 1
            own = [x for line in lines for x in (MARK.split(line) if len(line) > LONG else [line])]
            parts += own
            owner += [i] * len(own)
        out = [line_end * n for n in ends]
        for i, n in zip(owner, self.short_counts(parts)):
            out[i] += n
        return out

    def short_counts(self, texts: list[str]) -> list[int]:
        split = [SAFE.split(t) for t in texts]
        heads = self.learn({p[0] for p in split}, "")
        if self.held > self.memo_chars:
            self.memo, self.held = {}, 0
        fresh = set().union(*(p[1:] for p in split)).difference(self.memo)
        self.memo |= self.learn(fresh, " ")
        self.held += sum(map(len, fresh)) + 64 * len(fresh)
        of = self.memo.__getitem__
        return [heads[p[0]] + sum(map(of, p[1:])) for p in split]


def count_tokens(df: DataFrame, tokenizer_path: str, limit: int = 512, id_col: str = "doc_id", text_col: str = "text", batch_chars: int = 1 << 18, memo_chars: int = 48 << 20) -> DataFrame:
    """``doc_id, n_bytes, n_tokens, over_limit`` for every row of ``df``; no special tokens are added."""
    docs = keyed_texts(df, id_col, text_col)

    def make():
        lengths = PieceLengths(tokenizer_path, batch_chars, memo_chars)

        def step(ids, texts):
            n = lengths.counts([t.decode("utf-8", "replace") for t in texts])
            return [ids, list(map(len, texts)), n, [x > limit for x in n]]

        return step

    return map_blocks(docs, make, f"doc_id {id_type(docs)}, n_bytes bigint, n_tokens bigint, over_limit boolean")
