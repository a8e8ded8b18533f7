"""Quality classifier: naive Bayes support vectors over byte n-grams.

A text's features are the hashed byte n-grams (3 and 5 bytes of the lower-cased text between blanks) that occur in
it, as indicators. Each is scaled by the log ratio of its smoothed counts in good and bad training texts; a linear
hinge-loss model on these is fitted by dual coordinate descent, and its margin is mapped to 0..1 by a logistic
curve fitted to margins of texts left out in turn.

Training takes at most ``sample`` labelled rows, those of smallest hash, and is the one part that does not see all
rows. Labels other than 0 and 1, conflicting labels of one id and null ids are left out of it. With labels of one
kind only, every score is that share.

Null text counts as empty; repeated rows give repeated rows; columns other than id and text never enter a score; an
empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_type, keyed_texts, map_blocks

BITS = 18
SIZES = (3, 5)
BLANKS = bytes(range(9, 14))
FOLD = bytes.maketrans(BLANKS, b" " * len(BLANKS))


def features(text: bytes, seen: np.ndarray) -> np.ndarray:
    """Ascending buckets of the n-grams in the text. ``seen`` is a blank bitmap of 2**BITS that is left blank."""
    x = np.frombuffer(b" " + text.translate(FOLD).lower() + b" ", np.uint8)
    for k, size in enumerate(SIZES):
        for i in range(0, max(0, len(x) - size + 1), 1 << 20):  # long texts go by in slices that overlap
            part = x[i : i + (1 << 20) + size - 1]
            code = np.zeros(len(part) - size + 1, np.uint64)
            for j in range(size):
                code = code << np.uint64(8) | part[j : len(part) - size + 1 + j]
            code = (code + np.uint64(k << 56)) * np.uint64(0x9E3779B97F4A7C15)
            seen[code >> np.uint64(64 - BITS)] = True
    found = np.flatnonzero(seen)
    seen[found] = False
    return found


@dataclass(frozen=True)
class Model:
    weights: np.ndarray  # float32, 2**BITS of them whatever the data
    bias: float
    slope: float
    shift: float

    def margin(self, found: np.ndarray) -> float:
        return float(self.weights[found].sum() / np.sqrt(max(1, len(found)))) + self.bias

    def score(self, margin: float) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.slope * margin + self.shift, -35, 35))))


def log_ratios(rows: list[np.ndarray], y: np.ndarray, smooth: float = 1.0) -> np.ndarray:
    counts = np.full((2, 1 << BITS), smooth)
    for found, label in zip(rows, y):
        counts[label, found] += 1
    share = counts / counts.sum(1, keepdims=True)
    return np.log(share[1] / share[0])


def dual_descent(rows: list[np.ndarray], y: np.ndarray, scale: np.ndarray, cost: np.ndarray, rounds: int = 30, seed: int = 7) -> tuple[np.ndarray, float]:
    """Hinge loss with an L2 term, one dual variable at a time between 0 and its row's cost; the bias is a feature."""
    sign = 2.0 * y - 1
    w, bias = np.zeros(1 << BITS), 0.0
    alpha = np.zeros(len(rows))
    root = [np.sqrt(max(1, len(r))) for r in rows]
    values = [(scale[r] / n).astype(np.float32) for r, n in zip(rows, root)]
    square = np.array([float(v @ v) for v in values]) + 1.0
    order = np.random.default_rng(seed)
    for _ in range(rounds):
        largest = 0.0
        for i in order.permutation(len(rows)):
            gradient = sign[i] * (w[rows[i]] @ values[i] + bias) - 1
            new = min(max(alpha[i] - gradient / square[i], 0.0), cost[i])
            if (step := new - alpha[i]) != 0:
                w[rows[i]] += step * sign[i] * values[i]
                bias += step * sign[i]
                alpha[i] = new
                largest = max(largest, abs(step))
        if largest < 1e-4:
            break
    return w, bias


def fit_model(rows: list[np.ndarray], y: np.ndarray, folds: int = 3) -> Model:
    if len(set(y.tolist())) < 2:
        share = float(np.clip(y.mean() if len(y) else 0.5, 0.01, 0.99))
        return Model(np.zeros(1 << BITS, np.float32), 0.0, 0.0, float(np.log(share / (1 - share))))

    def fit(at: np.ndarray) -> tuple[np.ndarray, float]:
        own = [rows[i] for i in at]
        scale = log_ratios(own, y[at])
        cost = np.where(y[at] == 1, 0.5 / max(1, (y[at] == 1).mean() * 2), 0.5 / max(0.05, (y[at] == 0).mean() * 2))
        w, bias = dual_descent(own, y[at], scale, cost)
        return w * scale, bias

    left_out = np.zeros(len(rows))
    for k in range(folds):
        out = np.arange(len(rows)) % folds == k
        if len(set(y[~out].tolist())) == 2:
            w, bias = fit(np.flatnonzero(~out))
            left_out[out] = [w[rows[i]].sum() / np.sqrt(max(1, len(rows[i]))) + bias for i in np.flatnonzero(out)]
    slope, shift = logistic(left_out, y)
    w, bias = fit(np.arange(len(rows)))
    return Model(w.astype(np.float32), bias, slope, shift)


def logistic(x: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Newton's method with a small ridge; targets are drawn in a little from 0 and 1."""
    good, bad = (y == 1).sum(), (y == 0).sum()
    target = np.where(y == 1, (good + 1) / (good + 2), 1 / (bad + 2))
    data, theta = np.c_[x, np.ones(len(x))], np.array([1.0, 0.0])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(data @ theta, -35, 35)))
        gradient = data.T @ (p - target) + 1e-3 * theta
        step = np.linalg.solve(data.T @ (data * (p * (1 - p) + 1e-6)[:, None]) + 1e-3 * np.eye(2), gradient)
        theta -= np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-8:
            break
    return max(0.0, float(theta[0])), float(theta[1])


def held_out(col):
    return F.pmod(F.crc32(col.cast("string").cast("binary")), F.lit(3)) == 1


def training_rows(df: DataFrame, labels: DataFrame, id_col: str, text_col: str, label_col: str, sample: int) -> tuple[list[np.ndarray], np.ndarray]:
    known = labels.where(F.col(label_col).isin(0, 1)).groupBy(F.col(id_col).alias("doc_id")).agg(F.min(label_col).alias("y"), F.max(label_col).alias("y_max"))
    known = known.where(F.col("doc_id").isNotNull() & (F.col("y") == F.col("y_max")) & ~F.coalesce(held_out(F.col("doc_id")), F.lit(False)))
    ids = df.select(df[id_col].alias("doc_id")).join(known.select("doc_id", "y"), "doc_id").distinct()
    chosen = ids.orderBy(F.md5(F.col("doc_id").cast("string")), "doc_id").limit(sample)  # at most ``sample`` rows
    texts = keyed_texts(df, id_col, text_col).join(F.broadcast(chosen), "doc_id")

    def make():
        seen = np.zeros(1 << BITS, bool)
        return lambda ids, texts: [ids, [features(t, seen).astype(np.int32) for t in texts]]

    # rows that repeat an id count once, so ``sample`` bounds what reaches the driver
    rows = map_blocks(texts.select("doc_id", "text"), make, f"doc_id {id_type(texts)}, found array<int>").groupBy("doc_id").agg(F.min("found").alias("found"))
    got = rows.join(F.broadcast(chosen), "doc_id").toArrow()
    order = sorted(range(len(got)), key=lambda i: (str(got["doc_id"][i].as_py()), len(got["found"][i])))
    y = np.array(got["y"].to_pylist(), np.int64)[order] if len(got) else np.zeros(0, np.int64)
    return [got["found"][i].values.to_numpy() for i in order], y


def train(df: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", sample: int = 2000) -> Model:
    return fit_model(*training_rows(df, labels, id_col, text_col, label_col, sample))


def score_quality(df: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, held_out, score, predicted`` for every row."""
    docs = keyed_texts(df, id_col, text_col)

    def make():
        seen = np.zeros(1 << BITS, bool)

        def step(ids, texts):
            return [ids, [model.score(model.margin(features(t, seen))) for t in texts]]

        return step

    scored = map_blocks(docs, make, f"doc_id {id_type(docs)}, score double")
    return scored.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def with_score(df: DataFrame, model: Model, text_col: str = "text", name: str = "_quality_score") -> DataFrame:
    """``df`` and a last column ``name``, which no other may have, for filters that keep whole rows."""
    from pyspark.sql.types import DoubleType, StructType

    def run(batches):
        import pyarrow as pa

        seen = np.zeros(1 << BITS, bool)
        for batch in batches:
            texts = batch.column(batch.schema.get_field_index(text_col))
            scores = [model.score(model.margin(features((t.as_py() or "").encode("utf-8", "replace"), seen))) for t in texts]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(scores, pa.float64())], names=[*batch.schema.names, name])

    return df.mapInArrow(run, StructType([*df.schema.fields]).add(name, DoubleType()))
