"""Quality rules with risk-controlled thresholds.

Per text: words, characters in words, symbols, repeated lines, and words in repeated 8-word windows. Base rules are
fixed. On top, each ratio gets a cutoff per stratum (language), chosen on labelled texts that pass the base rules, so
that all rules of a stratum together reject good texts at a rate of at most ``risk``, with a chance of error of
``delta`` over all strata: each rule gets its share of both, and its cutoffs are tested from the highest down by an
exact binomial test that stops at the first failure, so only rules and strata count in the correction. The last
cutoff that passes is used, none where the highest fails. Rates are counted over all labelled rows.

Words are runs of anything but space and U+0009 to U+000D. Null or empty text has none and fails the base rule.
Repeated rows give repeated rows, and count once in a rate, at the worst of their ratios; an id labelled both good and
bad counts in none. A null stratum is a stratum of its own; other columns are ignored; with no labels only the base
rules hold; an empty table gives an empty result.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_type, keyed_texts, map_blocks, written
from .substrings import FIRST, mixed, powers

SYMBOLS = b"#*$%&|<>"
WINDOW = 8


def repeat_words(words: list[bytes]) -> int:
    """How many words lie in a window of 8 that the text has twice or more. Words are numbered, so only the polynomial
    of a window is a hash."""
    n = len(words)
    if n <= WINDOW:
        return 0
    number: dict[bytes, int] = {}
    ids = np.fromiter((number.setdefault(w, len(number) + 1) for w in words), np.uint64, n)
    h = powers(mixed(ids * FIRST), FIRST, WINDOW)[: n - WINDOW + 1]
    _, at, count = np.unique(h, return_inverse=True, return_counts=True)
    twice = np.flatnonzero(count[at] > 1)
    if not len(twice):
        return 0
    cover = np.zeros(n + 1, np.int64)
    cover[twice] += 1
    cover[twice + WINDOW] -= 1
    return int((np.cumsum(cover) > 0).sum())


def repeat_lines(text: bytes) -> int:
    if b"\n" not in text:
        return 0
    lines = [x for x in text.split(b"\n") if x and not x.isspace()]
    return len(lines) - len(set(lines))


def measures(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", stratum_col: str = "lang") -> DataFrame:
    """``doc_id, stratum, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words``."""
    docs = df.select(F.struct(df[id_col].alias("id"), df[stratum_col].cast("string").alias("stratum")).alias("doc_id"), df[text_col].alias("text"))
    docs = keyed_texts(docs)

    def make():
        def step(ids, texts):
            out = [ids, [], [], [], [], []]
            for t in texts:
                words = t.split()
                joined = b"".join(words)
                row = len(words), len(joined.decode("utf-8", "replace")), len(joined) - len(joined.translate(None, SYMBOLS)), repeat_lines(t), repeat_words(words)
                for column, x in zip(out[1:], row):
                    column.append(x)
            return out

        return step

    found = map_blocks(docs, make, f"doc_id {id_type(docs)}, n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint")
    return found.select(F.col("doc_id.id").alias("doc_id"), F.col("doc_id.stratum").alias("stratum"), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


#: Ratios of which much is bad, and the cutoffs tried, lowest first.
RULES = {
    "symbols": "n_symbols / greatest(word_chars, 1L)",
    "dup_lines": "n_dup_lines / greatest(n_words, 1L)",
    "repeats": "n_repeat_words / greatest(n_words, 1L)",
    "long_words": "word_chars / greatest(n_words, 1L) / 40",
}
CUTOFFS = tuple(k / 40 for k in range(1, 41))


def tail(n: int, k: int, p: float) -> float:
    """P(X <= k) for X binomial(n, p), exactly."""
    if k >= n:
        return 1.0
    logs = [math.lgamma(n + 1) - math.lgamma(i + 1) - math.lgamma(n - i + 1) + i * math.log(p) + (n - i) * math.log1p(-p) for i in range(k + 1)]
    top = max(logs)
    return min(1.0, math.exp(top) * sum(math.exp(x - top) for x in logs))


def safe(n: int, rejected: int, risk: float, level: float) -> bool:
    """Whether a rejection rate above ``risk`` is refuted: so few rejections would have a chance of ``level`` at most.
    The same as an exact upper bound for the rate that lies at ``risk`` or below."""
    return rejected <= risk * n and tail(n, rejected, risk) <= level


def slot(rule: str):
    """The first cutoff (from 1) that the ratio is not above; 0 for none at all."""
    return F.ceil(F.least(F.expr(RULES[rule]), F.lit(1.0)) * len(CUTOFFS) - 1e-9).cast("int")


def lowest_safe(counts: dict[int, int], risk: float, level: float) -> int | None:
    """Number of the last cutoff, from the highest down, of which all before are safe as well; ``counts`` by slot."""
    n, rejected, found = sum(counts.values()), 0, None
    for k in range(len(CUTOFFS), 0, -1):  # rejected: above the cutoff, so in a later slot
        rejected += counts.get(k + 1, 0)
        if not safe(n, rejected, risk, level):
            break
        found = k
    return found


def choose_cutoffs(measured: DataFrame, labels: DataFrame, risk: float = 0.02, delta: float = 0.05, id_col: str = "doc_id", label_col: str = "quality") -> DataFrame:
    """``none, name`` (the stratum; ``none`` marks the null one) and per rule the number of its cutoff, null for none. A
    stratum is a group of at most rules x cutoffs counts."""
    known = labels.where(F.col(label_col).isin(0, 1)).groupBy(F.col(id_col).alias("doc_id")).agg(F.min(label_col).alias("least"))
    good = known.where("least = 1 and doc_id is not null").select("doc_id")
    rows = measured.where(~base_failed()).join(good, "doc_id").groupBy("stratum", "doc_id").agg(*(F.max(slot(k)).alias(k) for k in RULES))
    cells = rows.select("stratum", F.explode(F.array(*(F.struct(F.lit(k).alias("rule"), F.col(k).alias("slot")) for k in RULES))).alias("x"))
    counts = cells.groupBy(F.col("stratum").isNull().alias("none"), F.coalesce("stratum", F.lit("")).alias("name"), "x.rule", "x.slot").agg(F.count("*").alias("n"))
    counts = written(counts, "counts")
    strata = counts.select("none", "name").distinct().count()
    level, share = delta / max(1, strata * len(RULES)), risk / len(RULES)

    def choose(key, table):
        by_rule: dict[str, dict[int, int]] = {k: {} for k in RULES}
        for rule, at, n in zip(*(table.column(c).to_pylist() for c in ("rule", "slot", "n"))):
            by_rule[rule][at] = n
        return pa.table({"none": [key[0].as_py()], "name": [key[1].as_py()], **{k: pa.array([lowest_safe(c, share, level)], pa.int32()) for k, c in by_rule.items()}})

    return counts.groupBy("none", "name").applyInArrow(choose, f"none boolean, name string, {', '.join(f'{k} int' for k in RULES)}")


def base_failed():
    return (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))


def judge(df: DataFrame, labels: DataFrame, risk: float = 0.02, delta: float = 0.05, id_col: str = "doc_id", text_col: str = "text", stratum_col: str = "lang", label_col: str = "quality") -> DataFrame:
    """``doc_id``, the measures, ``base_failed``, ``kept`` and ``failed_rules`` per row."""
    measured = written(measures(df, id_col, text_col, stratum_col), "measures")
    cutoffs = written(choose_cutoffs(measured, labels, risk, delta, id_col, label_col), "cutoffs")  # a row per stratum, its size known
    marked = measured.withColumns({"none": F.col("stratum").isNull(), "name": F.coalesce("stratum", F.lit("")), "base_failed": base_failed()})
    failed = F.concat_ws(",", *(F.when(slot(k) > F.col(k), F.lit(k)) for k in sorted(RULES)))
    verdict = marked.join(cutoffs, ["none", "name"], "left").withColumn("failed_rules", failed)
    kept = ~F.col("base_failed") & (F.col("failed_rules") == "")
    return verdict.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"), "failed_rules")
