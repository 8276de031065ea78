"""Which rows a block keeps when the fewest are dropped, and the functions registered for SQL."""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def keep_counts(counts: list[int], nums: list[int], dens: list[int]) -> list[int]:
    """The unique largest counts, none above its share of their sum.

    The real relaxation is linear between the points where values reach their counts, so its root takes a step a
    value; the whole numbers below it settle by capping again and again."""
    total = Fraction(sum(counts))
    while True:
        full = [n * q <= p * total for n, p, q in zip(counts, nums, dens, strict=True)]
        slope = sum((Fraction(p, q) for p, q, f in zip(nums, dens, full, strict=True) if not f), Fraction(0))
        if slope >= 1:
            break
        root = Fraction(sum(n for n, f in zip(counts, full, strict=True) if f)) / (1 - slope)
        if root >= total:
            break
        total = root
    whole = int(total)
    while True:
        kept = [min(n, p * whole // q) for n, p, q in zip(counts, nums, dens, strict=True)]
        if sum(kept) >= whole:
            return [min(n, p * sum(kept) // q) for n, p, q in zip(counts, nums, dens, strict=True)] if sum(kept) > whole else kept
        whole = sum(kept)


def class_counts_kept(by_class: list[dict[int, int]], dropped: list[int]) -> dict[int, int]:
    """Class counts of what stays: of each value's dropped rows those of minority classes go first, by label."""
    total: dict[int, int] = {}
    for counts in by_class:
        for c, n in counts.items():
            total[c] = total.get(c, 0) + n
    if not total:
        return {}
    major = min(total, key=lambda c: (-total[c], c))
    kept = dict.fromkeys(total, 0)
    for counts, d in zip(by_class, dropped, strict=True):
        for c in [*sorted(x for x in counts if x != major), *([major] if major in counts else [])]:
            gone = min(d, counts[c])
            d -= gone
            kept[c] += counts[c] - gone
    return kept


def keep_lists(counts: np.ndarray, nums: np.ndarray, dens: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """keep_counts of many blocks at once: values of all blocks in a row, `lengths` of them for each.

    Caps fall together until they hold everywhere. A block of slow fall (thresholds near 1 beside few other rows) goes
    on alone, by the steps of keep_counts."""
    first = np.cumsum(lengths) - lengths
    filled = lengths > 0
    kept = counts.copy()
    for _ in range(64):
        sums = np.zeros(len(lengths), dtype=kept.dtype)
        if filled.any():
            sums[filled] = np.add.reduceat(kept, first[filled])
        now = np.minimum(counts, nums * np.repeat(sums, lengths) // dens)
        if np.array_equal(now, kept):
            return kept
        moved, kept = now != kept, now
    for i in np.unique(np.repeat(np.arange(len(lengths)), lengths)[moved]):
        some = slice(first[i], first[i] + lengths[i])
        kept[some] = keep_counts(*(list(map(int, x[some])) for x in (counts, nums, dens)))
    return kept


@F.pandas_udf(T.ArrayType(T.LongType()))
def keep_counts_udf(n: pd.Series, num: pd.Series, den: pd.Series) -> pd.Series:
    lengths = n.map(len).to_numpy(dtype=np.int64)
    if not lengths.sum():
        return pd.Series([[] for _ in range(len(n))])
    counts, nums, dens = (np.concatenate([np.asarray(x) for x in c]) for c in (n, num, den))
    if any(x.dtype == object for x in (nums, dens)) or int(counts.sum()).bit_length() + int(dens.max()).bit_length() > 62:
        counts, nums, dens = (np.array([int(v) for v in x], dtype=object) for x in (counts, nums, dens))
    kept = keep_lists(counts, nums, dens, lengths).astype(np.int64)
    return pd.Series(np.split(kept, np.cumsum(lengths)[:-1]))


class CutChildren:
    """Nodes below a tree node, for SQL: parents is the tree's parent of each node."""

    def eval(self, parents: list[int], node: int) -> Iterator[tuple[int]]:
        for i, p in enumerate(parents):
            if p == node:
                yield (i,)


class EnumerateCuts:
    """All cuts of one tree, for SQL: a row for each, with its nodes."""

    def eval(self, parents: list[int]) -> Iterator[tuple[int, list[int]]]:
        from ..taxonomy import Taxonomy

        def nest(i):
            return (str(i), [nest(c) for c, p in enumerate(parents) if p == i])

        yield from ((k, list(cut)) for k, cut in enumerate(Taxonomy.of("", nest(0)).cuts()))


def register(spark: SparkSession) -> None:
    """keep_counts, cut_children and enumerate_cuts for SQL."""
    spark.udf.register("keep_counts", keep_counts_udf)
    spark.udtf.register("cut_children", F.udtf(CutChildren, returnType="node int"))
    spark.udtf.register("enumerate_cuts", F.udtf(EnumerateCuts, returnType="cut_id long, nodes array<int>"))
