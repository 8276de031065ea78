"""Defences against readers who know that a release is the cheapest one."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import Cut, ReleaseSpec, Thresholds
from ..taxonomy import Taxonomy


def pick_random(top: list[tuple[int, Cut]], seed: int) -> tuple[int, Cut]:
    """One of the cheapest cuts, by a seeded draw."""
    return random.Random(seed).choice(top)


def roll_up_value(cut: Cut, trees: tuple[Taxonomy, ...], seed: int) -> Cut:
    """The cut with one random value's parent in place of all values below that parent. Blocks only merge, so a cut
    without violations stays so; the root cut stays as it is."""
    values = [(a, n) for a, nodes in enumerate(cut) for n in nodes if trees[a].parent[n] >= 0]
    if not values:
        return cut
    a, n = random.Random(seed).choice(values)
    top = trees[a].parent[n]
    lo, hi = trees[a].leaf_lo[top], trees[a].leaf_hi[top]
    kept = [x for x in cut[a] if not (lo <= trees[a].leaf_lo[x] and trees[a].leaf_hi[x] <= hi)]
    return tuple(tuple(sorted([*kept, top])) if k == a else nodes for k, nodes in enumerate(cut))


def drop_random(df: DataFrame, id_column: str, share: float, seed: int) -> DataFrame:
    """Without about `share` of the rows; the same rows go in every run."""
    return df.where(F.pmod(F.xxhash64(F.col(id_column), F.lit(seed)), F.lit(1_000_000)) >= int(share * 1_000_000))


def perturb(df: DataFrame, spec: ReleaseSpec, cut: Cut, thresholds: Thresholds, scheme: str, *, p_roll: float = 1.0, p_drop: float = 0.0, seed: int = 0) -> tuple[DataFrame, Cut]:
    """A release with extra distortion: perhaps one value rolled up, and random rows dropped beforehand, which can
    make new violations, so the scheme runs on what is left."""
    from . import cells as C
    from .publish import release

    if random.Random(seed).random() < p_roll:
        cut = roll_up_value(cut, spec.trees, seed)
    rows = df
    if p_drop > 0:
        rows = df.withColumn("__id", spec.id()).transform(lambda d: drop_random(d, "__id", p_drop, seed)).drop("__id")
    return release(rows, spec, cut, C.build(rows, spec), thresholds, scheme), cut


def amplify(cells_or_rows: DataFrame, names: list[str], sizes: list[int], alpha: int, seed: int = 1) -> DataFrame:
    """alpha variants of each row: the first as it is; in each other one a random number of the named leaf columns,
    from one to all, are drawn anew from their domains (0..size-1). Draws are hashes, so every run gives the same."""
    variants = cells_or_rows.withColumn("variant", F.explode(F.sequence(F.lit(0), F.lit(alpha - 1))))
    base = [F.col(c) for c in cells_or_rows.columns]

    def draw(k: int, what: int):
        return F.pmod(F.xxhash64(*base, F.col("variant"), F.lit(seed), F.lit(k), F.lit(what)), F.lit(1 << 30))

    many = draw(0, 0) % len(names) + 1
    # an attribute is redrawn if its hash is among the `many` least
    ranks = F.array_sort(F.array(*(draw(k, 1) for k in range(len(names)))))
    limit = F.element_at(ranks, many.cast("int"))
    redrawn = {n: F.when((F.col("variant") > 0) & (draw(k, 1) <= limit), (draw(k, 2) % s).cast("int")).otherwise(F.col(n)) for k, (n, s) in enumerate(zip(names, sizes, strict=True))}
    return variants.withColumns(redrawn)
