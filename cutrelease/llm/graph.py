"""Connected components of links between documents, by shuffles only."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import checkpointed, tidied

MOST_ROUNDS = 60
#: Links that a task contracts in one go.
TOGETHER = 1 << 20


def spread(a: np.ndarray, b: np.ndarray, count: int) -> np.ndarray:
    """Least connected row of each row."""
    label = np.arange(count)
    while True:
        least = np.minimum(label[a], label[b])
        now = label.copy()
        np.minimum.at(now, a, least)
        np.minimum.at(now, b, least)
        # a row's old label falls with the row
        np.minimum.at(now, label, now)
        now = now[now]
        if np.array_equal(now, label):
            return label
        label = now


def contracted(links: DataFrame) -> DataFrame:
    """The links that a task has, as stars around the least nodes: at most as many, and connecting the same."""

    def run(batches):
        some, rows = [], 0
        for batch in batches:
            some.append(batch)
            rows += batch.num_rows
            if rows >= TOGETHER:
                yield stars(some)
                some, rows = [], 0
        if rows:
            yield stars(some)

    def stars(some):
        a, b = (np.concatenate([x.column(k).to_numpy() for x in some]) for k in (0, 1))
        nodes, at = np.unique(np.concatenate((a, b)), return_inverse=True)
        label = spread(at[: len(a)], at[len(a) :], len(nodes))
        moved = np.flatnonzero(label != np.arange(len(nodes)))
        return pa.RecordBatch.from_arrays([pa.array(nodes[label[moved]]), pa.array(nodes[moved])], names=["a", "b"])

    return links.select("a", "b").mapInArrow(tidied(run), "a long, b long")


def components(links: DataFrame) -> DataFrame:
    """(node, component) for every node of `links` (a, b): component is the least node that it reaches.

    Each task first contracts the links that it has. Rounds of two contractions follow: neighbours above a node go to
    its least neighbour, then those below. Links stay fewer than at the start, and stars around least nodes are left at
    the end. A hub meets its links by a join on its
    id that is split when skewed, after a minimum that is combined before the shuffle."""
    links = checkpointed(links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a < b").distinct())
    links = checkpointed(contracted(links).distinct())
    before = _mark(links)
    for _ in range(MOST_ROUNDS):
        if before[0] == 0:
            break
        links = checkpointed(contracted(_below(_above(links))).distinct())
        now = _mark(links)
        if now == before:
            break
        before = now
    else:
        raise RuntimeError("components did not settle")
    return links.select(F.col("b").alias("node"), F.col("a").alias("component"))


def _mark(links: DataFrame) -> tuple:
    row = links.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
    return row[0], row[1]


def _above(links: DataFrame) -> DataFrame:
    """Each node sends its greater neighbours to the least of its neighbours and itself."""
    least = links.select(F.col("b").alias("node"), F.col("a").alias("n")).groupBy("node").agg(F.min("n").alias("least"))
    # all greater neighbours of a node are the rows that have it as `a`
    moved = links.join(least.withColumnRenamed("node", "a"), "a", "left")
    return moved.select(F.coalesce("least", "a").alias("a"), "b").distinct()


def _below(links: DataFrame) -> DataFrame:
    """Each node sends its lesser neighbours, and itself, to the least of them."""
    least = links.groupBy("b").agg(F.min("a").alias("least"))
    joined = links.join(least, "b")
    itself = joined.select(F.col("least").alias("a"), "b")
    others = joined.where("a > least").select(F.col("least").alias("a"), F.col("a").alias("b"))
    return itself.unionByName(others).distinct()
