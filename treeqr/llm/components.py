"""Connected components of a graph given as links, by rounds of star contraction over DataFrames."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


#: Most links that one task solves at once.
BLOCK = 1 << 18


def forest(batches):
    """Replaces the links that one task holds by (node, smallest node it reaches through them): fewer links, same
    components. Memory follows the rows of a block, not the task."""
    for b in gathered(batches, BLOCK):
        a, c = b.column(0).to_numpy(), b.column(1).to_numpy()
        nodes, at = np.unique(np.concatenate([a, c]), return_inverse=True)
        left, right = at[: len(a)], at[len(a) :]
        root = np.arange(len(nodes))
        while True:
            low = np.minimum(root[left], root[right])
            new = root.copy()
            np.minimum.at(new, root[left], low)
            np.minimum.at(new, root[right], low)
            new = new[new]
            if (new == root).all() and (root[left] == root[right]).all():
                break
            root = new
        keep = root != np.arange(len(nodes))
        yield pa.RecordBatch.from_arrays([pa.array(nodes[keep]), pa.array(nodes[root[keep]])], names=["a", "b"])


def gathered(batches, most: int):
    held, n = [], 0
    for b in batches:
        held.append(b)
        n += len(b)
        if n >= most:
            yield pa.Table.from_batches(held).combine_chunks()
            held, n = [], 0
    if n:
        yield pa.Table.from_batches(held).combine_chunks()


def components(links: DataFrame, most_rounds: int = 60) -> DataFrame:
    """``node, root`` for every node of ``links`` (two bigint columns ``a`` and ``b``) that has a smaller node in its
    component; ``root`` is the smallest. Nodes not returned are their own root.

    Each round points the larger neighbours of a node to its smallest neighbour, and then a node's own smaller
    neighbours likewise, which leaves stars after a logarithmic number of rounds in practice. Every round is written
    to the shared folder; only two numbers per round reach the driver. Links that are one task's block from the start, or
    after tasks have reduced theirs, need no rounds."""
    links = written(links.where("a <> b").mapInArrow(forest, "a bigint, b bigint"), "links")
    if links.count() <= BLOCK:
        return written(links.coalesce(1).mapInArrow(forest, "a bigint, b bigint"), "stars").select(F.col("a").alias("node"), F.col("b").alias("root"))
    state = None
    for _ in range(most_rounds):
        both = links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min("b").alias("low")).select("a", F.least("a", "low").alias("low"))
        outer = both.where("b > a").join(low.hint("merge"), "a").select(F.col("b").alias("a"), F.col("low").alias("b"))
        # now every link goes from a larger node to a smaller one
        least = outer.groupBy("a").agg(F.min("b").alias("low"))
        inner = outer.join(least.hint("merge"), "a").select(F.col("b").alias("a"), F.col("low").alias("b")).where("a <> b")
        inner = inner.union(least.select("a", F.col("low").alias("b")))
        links = written(inner.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links")
        now = links.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")), F.count_distinct("a")).first()
        if tuple(now) == state and now[0] == now[2]:
            break
        state = tuple(now)
    else:
        raise RuntimeError(f"no stars after {most_rounds} rounds")
    return links.select(F.col("a").alias("node"), F.col("b").alias("root"))
