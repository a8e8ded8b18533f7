"""License scans with a positional index of rare words, all in DataFrame expressions.

Phrases, notices and whole license texts form an index (word to places in them). Document frequencies of their words
over the whole corpus give IDFs. The word of highest IDF in each entry's mandatory phrase is looked up in every text,
as no text without it can match; every place and posting give an entry and an offset, equal ones meet (that is the
intersection by relative position), and at each such alignment the entry is compared word by word: its mandatory phrase
must stand there in full, and the share of IDF that agrees is the score. For the base phrases, all of a phrase is
mandatory, so their verified alignments are the places where they stand.

Words are runs of digits, ASCII letters (lower-cased) and anything above U+007F. Null or empty text has no words, no
labels (empty strings), score 0 and null places. Repeated rows give repeated rows; other columns are ignored; an
empty table gives an empty result.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

GAP = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


@dataclass(frozen=True)
class Template:
    label: str
    text: str
    key: str

    @property
    def words(self) -> list[str]:
        return self.text.split()

    @property
    def key_at(self) -> int:
        k = self.key.split()
        return next(i for i in range(len(self.words)) if self.words[i : i + len(k)] == k)


#: Phrases that alone give a label.
PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}

#: Texts of licenses and the notices that files carry, as words.
MIT_TEXT = """permission is hereby granted free of charge to any person obtaining a copy of this software and associated
documentation files the software to deal in the software without restriction including without limitation the rights to
use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the
software is furnished to do so subject to the following conditions the above copyright notice and this permission notice
shall be included in all copies or substantial portions of the software the software is provided as is without warranty
of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular
purpose and noninfringement in no event shall the authors or copyright holders be liable for any claim damages or other
liability whether in an action of contract tort or otherwise arising from out of or in connection with the software or
the use or other dealings in the software"""
ISC_TEXT = """permission to use copy modify and or distribute this software for any purpose with or without fee is hereby
granted provided that the above copyright notice and this permission notice appear in all copies the software is
provided as is and the author disclaims all warranties with regard to this software including all implied warranties of
merchantability and fitness in no event shall the author be liable for any special direct indirect or consequential
damages or any damages whatsoever resulting from loss of use data or profits whether in an action of contract negligence
or other tortious action arising out of or in connection with the use or performance of this software"""
BSD_TEXT = """redistribution and use in source and binary forms with or without modification are permitted provided that the
following conditions are met redistributions of source code must retain the above copyright notice this list of
conditions and the following disclaimer redistributions in binary form must reproduce the above copyright notice this
list of conditions and the following disclaimer in the documentation and or other materials provided with the
distribution"""
APACHE_NOTICE = """you may obtain a copy of the license at http www apache org licenses license 2 0 unless required by applicable
law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties
or conditions of any kind either express or implied see the license for the specific language governing permissions and
limitations under the license"""
GPL_NOTICE = """free software you can redistribute it and or modify it under the terms of the gnu general public license as
published by the free software foundation either version {} of the license or at your option any later version"""

#: Notices and texts, each with the phrase that must stand in full.
TEMPLATES = (
    Template("mit", MIT_TEXT, "without restriction including without limitation the rights"),
    Template("isc", ISC_TEXT, "appear in all copies the software is provided as is and the author disclaims"),
    Template("bsd", BSD_TEXT, "redistributions of source code must retain"),
    Template("apache-2", APACHE_NOTICE, "unless required by applicable law or agreed to in writing"),
    Template("gpl-2", GPL_NOTICE.format(2), "gnu general public license as published by the free software foundation either version 2"),
    Template("gpl-3", GPL_NOTICE.format(3), "gnu general public license as published by the free software foundation either version 3"),
    Template("mit", "released under the mit license", "the mit license"),
    Template("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", "permission is hereby granted free of charge"),
    Template("apache-2", "licensed under the apache license version 2 0", "apache license version 2"),
    Template("apache-2", "you may not use this file except in compliance with the license", "except in compliance with the license"),
    Template("cc-by-nc", "licensed under cc by nc 4 0", "cc by nc"),
    Template("cc-by-nc", "licensed under a creative commons attribution noncommercial 4 0 international license", "creative commons attribution noncommercial"),
    Template("cc-by", "licensed under a creative commons attribution 4 0 international license", "creative commons attribution 4 0"),
    Template("gpl-3", "this file is part of the gnu general public license version 3", "gnu general public license version 3"),
    Template("gpl-2", "under the terms of the gnu general public license version 2", "gnu general public license version 2"),
    Template("gpl", "redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation", "gnu general public license as published"),
    Template("lgpl", "under the terms of the gnu lesser general public license", "gnu lesser general public license"),
    Template("bsd", "redistribution and use in source and binary forms with or without modification are permitted", "redistribution and use in source and binary forms"),
    Template("mpl-2", "subject to the terms of the mozilla public license v 2 0", "mozilla public license"),
    Template("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee", "copy modify and or distribute this software"),
)


def literal(value) -> str:
    """A Python value as a SQL literal; lists become arrays."""
    if isinstance(value, (list, tuple)):
        return "array(" + ", ".join(map(literal, value)) + ")"
    return f"'{value}'" if isinstance(value, str) else f"{value!r}D" if isinstance(value, float) else repr(value)


def words_of(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    low = F.translate(F.coalesce(df[text_col], F.lit("")), UPPER, LOWER)
    return df.select(df[id_col].alias("doc_id"), F.array_remove(F.split(low, GAP), "").alias("words"))


def inverse_frequencies(words: DataFrame, vocabulary: list[str]) -> dict[str, float]:
    """IDF of each index word over all rows; as many numbers as the templates have words."""
    found = words.select(F.explode(F.array_union(F.array_intersect("words", F.lit(vocabulary)), F.array(F.lit("")))).alias("w"))
    counts = {r["w"]: r["n"] for r in found.groupBy("w").agg(F.count("*").alias("n")).collect()}
    n = max(1, counts.get("", 0))
    return {w: math.log((1 + n) / (1 + counts.get(w, 0))) for w in vocabulary}


def scan_licenses(df: DataFrame, phrases: dict[str, str] = PHRASES, templates: tuple[Template, ...] = TEMPLATES, least_score: float = 0.5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score`` per row."""
    docs = words_of(df, id_col, text_col)
    entries = [*(Template(label, phrase, phrase) for phrase, label in phrases.items()), *templates]
    vocabulary = sorted({w for t in entries for w in t.words})
    idf = inverse_frequencies(docs, vocabulary)
    postings: dict[str, list[tuple[int, int]]] = {}
    for t, x in enumerate(entries):
        q = max(range(x.key_at, x.key_at + len(x.key.split())), key=lambda q: idf[x.words[q]])
        postings.setdefault(x.words[q], []).append((t, q))
    anchors = sorted(postings)
    post_map = "map(" + ", ".join(f"{literal(w)}, array(" + ", ".join(f"struct({t} as t, {q} as q)" for t, q in postings[w]) + ")" for w in anchors) + ")"
    facts = "array(" + ", ".join(f"struct({literal(t.label)} as label, {literal(t.words)} as words, {literal([max(idf[w], 0.01) for w in t.words])} as idf, {t.key_at} as key_at, {len(t.key.split())} as key_n)" for t in entries) + ")"

    step = docs.withColumns({"n_words": F.size("words").cast("bigint"), "anchors": F.array_intersect("words", F.lit(anchors))})
    # places of the anchors, then alignments (entry, offset), each once
    step = step.withColumn("places", F.expr("if(size(anchors) > 0, filter(sequence(0, cast(n_words as int) - 1), i -> array_contains(anchors, words[i])), cast(array() as array<int>))"))
    step = step.withColumn("aligned", F.expr(f"array_distinct(flatten(transform(places, i -> transform(element_at({post_map}, words[i]), p -> struct(p.t as t, i - p.q as at)))))"))
    keyed = "forall(sequence(x.f.key_at, x.f.key_at + x.f.key_n - 1), q -> get(words, x.at + q) <=> x.f.words[q])"
    step = step.withColumn("keyed", F.expr(f"filter(transform(aligned, a -> struct({facts}[a.t] as f, a.t as t, a.at as at)), x -> {keyed})"))
    agree = "aggregate(sequence(0, size(x.f.words) - 1), 0D, (s, q) -> s + if(get(words, x.at + q) <=> x.f.words[q], x.f.idf[q], 0D)) / aggregate(x.f.idf, 0D, (s, v) -> s + v)"
    step = step.withColumn("matched", F.expr(f"filter(transform(keyed, x -> struct(x.t as t, x.at as at, x.f.label as label, {agree} as score)), m -> m.score >= {least_score!r}D)"))
    step = step.withColumn("base", F.expr(f"filter(matched, m -> m.t < {len(phrases)})"))
    return step.select(
        "doc_id",
        "n_words",
        F.size("base").cast("bigint").alias("n_base"),
        F.expr("cast(array_min(base.at) as bigint)").alias("first_word"),
        F.expr("cast(array_max(base.at) as bigint)").alias("last_word"),
        F.expr("array_join(array_sort(array_distinct(base.label)), ',')").alias("base_labels"),
        F.expr("array_join(array_sort(array_distinct(matched.label)), ',')").alias("labels"),
        F.expr("least(1D, coalesce(array_max(matched.score), 0D))").alias("score"),
    )
