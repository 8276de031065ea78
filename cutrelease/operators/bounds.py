"""Lower bounds on the cost of every cut in a subtree of the enumeration tree, as aggregations.

A block of the node's cut is split at the subtree's finest cut; its bound uses its value counts and the sizes, losses
and classes of those parts. The forms differ by metric and scheme; `search.measures` has the same in numpy, and tests
hold the two together."""

from __future__ import annotations

from decimal import Decimal

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.columns import WIDE, by_leaf, least_removals, violates, wide
from ..functions.keep import keep_counts_udf
from ..spec import BLANK_ALL, BLANK_VIOLATORS, CLASSIFY, DISCERN, DROP_ALL, DROP_MINIMUM, LOSS, NONE, Cut, Thresholds, loss_scale, loss_weights
from ..taxonomy import Taxonomy
from .blocks import blocks, blocks_of, costs_of, keys
from .cells import labelled


def parts_of(both: DataFrame, trees: tuple[Taxonomy, ...], at: list[str]) -> DataFrame:
    """The columns `at`, f_1.., n_sub, largest_class, weight (LOSS of a row at the finest cut, in 1/loss_scale), from rows
    of at, f_1.., cls, cnt."""
    fine = [f"f_{k + 1}" for k in range(len(trees))]
    scale = loss_scale(trees)
    weight = sum((by_leaf(loss_weights(t, scale), F.col(f), "long") for t, f in zip(trees, fine, strict=True)), F.lit(0).cast("long"))
    by_class = both.groupBy(*at, *fine, "cls").agg(F.sum("cnt").alias("n"))
    return by_class.groupBy(*at, *fine).agg(F.sum("n").alias("n_sub"), F.max("n").alias("largest_class")).withColumn("weight", weight)


def sub_blocks(cells: DataFrame, trees: tuple[Taxonomy, ...], cut: Cut, finest: Cut) -> DataFrame:
    return parts_of(labelled(labelled(cells, trees, cut, "g"), trees, finest, "f"), trees, keys(trees))


def gen_cost(metric: str):
    if metric == LOSS:
        return F.sum(wide(F.col("n_sub")) * wide(F.col("weight"))).cast(WIDE)
    if metric == DISCERN:
        return F.sum(wide(F.col("n_sub")) * wide(F.col("n_sub"))).cast(WIDE)
    return F.sum(F.col("n_sub") - F.col("largest_class")).cast(WIDE)


def unit_cost(trees: tuple[Taxonomy, ...], scheme: str, metric: str, rows: int) -> int:
    """What one suppressed value or row costs."""
    if metric == LOSS:
        return len(trees) * loss_scale(trees) * (1 if scheme in (BLANK_VIOLATORS, BLANK_ALL) else 2)
    return rows if metric == DISCERN else 1


def bound_gen(cells: DataFrame, trees: tuple[Taxonomy, ...], cut: Cut, finest: Cut, metric: str) -> DataFrame:
    """All rows merely generalized at the finest cut."""
    return sub_blocks(cells, trees, cut, finest).groupBy(*keys(trees)).agg(gen_cost(metric).alias("bound"))


def removed_of(whole: DataFrame, at: list[str], recursive: bool) -> DataFrame:
    """The columns `at`, n, bad, d: least removals of each block, and whether it has a violation."""
    zero = F.lit(0).cast("long")
    bad = F.exists("hist", lambda h: violates(h["n"], F.col("n"), h["num"], h["den"]))
    if recursive:
        kept = F.aggregate(keep_counts_udf(F.col("hist.n"), F.col("hist.num"), F.col("hist.den")), zero, lambda a, x: a + x)
        return whole.select(*at, "n", bad.alias("bad"), F.when(bad, F.col("n") - kept).otherwise(zero).alias("d"))
    return whole.select(*at, "n", bad.alias("bad"), F.aggregate("hist", zero, lambda a, h: a + least_removals(h["n"], F.col("n"), h["num"], h["den"])).alias("d"))


def removed_rows(cells: DataFrame, trees: tuple[Taxonomy, ...], cut: Cut, thresholds: Thresholds, recursive: bool) -> DataFrame:
    return removed_of(blocks(cells, trees, cut, thresholds), keys(trees), recursive)


def times(d: Column, unit: int) -> Column:
    return wide(d) * wide(F.lit(unit))


def bound_generic(cells, trees, cut, finest, thresholds, scheme, metric, rows=0) -> DataFrame:
    """The larger of removals alone and generalization alone."""
    drop = scheme not in (BLANK_VIOLATORS, BLANK_ALL)
    d = removed_rows(cells, trees, cut, thresholds, drop)
    both = bound_gen(cells, trees, cut, finest, metric).join(d, keys(trees))
    return both.select(*keys(trees), F.greatest("bound", times(F.col("d"), unit_cost(trees, scheme, metric, rows)).cast(WIDE)).alias("bound"))


def bound_blank(cells, trees, cut, finest, thresholds, metric=LOSS) -> DataFrame:
    """Blanked values and generalization add up, as every row stays."""
    d = removed_rows(cells, trees, cut, thresholds, False)
    both = bound_gen(cells, trees, cut, finest, metric).join(d, keys(trees))
    return both.select(*keys(trees), (F.col("bound") + times(F.col("d"), unit_cost(trees, BLANK_ALL, metric, 0))).cast(WIDE).alias("bound"))


def steps_of(parts: DataFrame, at: list[str], metric: str) -> DataFrame:
    """The columns `at` and `steps`, (c, m) by c: m rows of the block cost c each at the finest cut. Equal costs are one
    step, so a block's list is as long as it has different row costs."""
    if metric == CLASSIFY:
        steps = parts.select(*at, F.inline(F.array(F.struct(F.lit(0).cast("long").alias("c"), F.col("largest_class").alias("m")), F.struct(F.lit(1).cast("long").alias("c"), (F.col("n_sub") - F.col("largest_class")).alias("m")))))
    else:
        steps = parts.select(*at, (F.col("weight") if metric == LOSS else F.col("n_sub")).alias("c"), F.col("n_sub").alias("m"))
    return steps.groupBy(*at, "c").agg(F.sum("m").alias("m")).groupBy(*at).agg(F.array_sort(F.collect_list(F.struct("c", "m"))).alias("steps"))


def cheapest(steps: Column, room: Column) -> Column:
    """Cost of the `room` cheapest rows of a block's steps."""
    start = F.struct(room.alias("room"), F.lit(0).cast(WIDE).alias("sum"))

    def walk(a, s):
        taken = F.least(a["room"], s["m"])
        return F.struct((a["room"] - taken).alias("room"), (a["sum"] + wide(taken) * wide(s["c"])).cast(WIDE).alias("sum"))

    return F.aggregate(steps, start, walk)["sum"]


def bound_drop_sorted(cells, trees, cut, finest, thresholds, scheme, metric, rows=0) -> DataFrame:
    """d dropped rows and the n - d cheapest others, for costs that deletions leave as they are."""
    steps = steps_of(sub_blocks(cells, trees, cut, finest), keys(trees), metric)
    both = steps.join(removed_rows(cells, trees, cut, thresholds, True), keys(trees))
    return both.select(*keys(trees), (cheapest(F.col("steps"), F.col("n") - F.col("d")) + times(F.col("d"), unit_cost(trees, scheme, metric, rows))).cast(WIDE).alias("bound"))


def levelled(steps: Column, d: Column, rows: int) -> Column:
    """Least of D * rows + the sum of squares that is left when D >= d rows go from the largest parts first.

    `steps` are (c, m) by c: m rows in parts of c. Parts are lowered to a common size; the cost is convex in D, and of
    parts above a size it falls by rows - (2 * size - 1) for a row that stays, so sizes up to half of the rows are worth
    keeping. It is the cost at that size, or at d dropped rows where that drops fewer."""
    return levelled_udf(steps["c"], steps["m"], d, F.lit(rows).cast("long"))


@F.pandas_udf(T.DecimalType(38, 0))
def levelled_udf(sizes: pd.Series, held: pd.Series, d: pd.Series, rows: pd.Series) -> pd.Series:
    out = []
    for cs, ms, least, total in zip(sizes, held, d, rows, strict=True):
        parts = [(int(c), int(m) // int(c)) for c, m in zip(cs, ms, strict=True)]
        n = sum(c * k for c, k in parts)
        # a part's row at place x costs 2 * x - 1 if it stays and `total` if it goes
        top = (int(total) + 1) // 2
        stays = min(sum(min(c, top) * k for c, k in parts), n - int(least))
        out.append(Decimal((n - stays) * int(total) + lowered(parts, stays)))
    return pd.Series(out)


def lowered(parts: list[tuple[int, int]], stays: int) -> int:
    """Least sum of squares of `stays` survivors of (size, number) parts, by size."""
    count, under, squares = sum(k for _, k in parts), 0, 0
    for size, k in parts:
        if under + size * count >= stays:
            break
        under, squares, count = under + size * k, squares + size * size * k, count - k
    if not count:
        return squares
    flat, more = divmod(stays - under, count)
    return squares + more * (flat + 1) ** 2 + (count - more) * flat**2


def bound_safe(cells, trees, cut, finest, thresholds, rows) -> DataFrame:
    """DISCERN with DROP_MINIMUM: deletions also lower the cost of the parts that they hit, so the sorted bound is too
    high where a part has more than half of the rows; here the parts are lowered first."""
    steps = steps_of(sub_blocks(cells, trees, cut, finest), keys(trees), DISCERN)
    both = steps.join(removed_rows(cells, trees, cut, thresholds, True), keys(trees))
    return both.select(*keys(trees), levelled(F.col("steps"), F.col("d"), rows).alias("bound"))


def bound_none(cells, trees, cut, finest, thresholds, metric) -> DataFrame:
    """Null (beyond any cost) for a block with a violation, since one of its parts keeps it; else generalization."""
    bad = removed_rows(cells, trees, cut, thresholds, False)
    return bound_gen(cells, trees, cut, finest, metric).join(bad, keys(trees)).select(*keys(trees), F.when(~F.col("bad"), F.col("bound")).alias("bound"))


def bounds_of(both: DataFrame, trees: tuple[Taxonomy, ...], at: list[str], thresholds: Thresholds, scheme: str, metric: str, rows: int, mode: str = "safe") -> DataFrame:
    """The columns `at`, cost and bound (both null beyond any cost) and n_parts of each block, for rows of at, f_1.., sa,
    cls, cnt: the tightest form for the metric and scheme, and the true cost of a block that the finest cut leaves
    whole."""
    whole = blocks_of(both, at, thresholds)
    parts = parts_of(both, trees, at)
    gen = parts.groupBy(*at).agg(gen_cost(metric).alias("gen_fine"), F.count(F.lit(1)).alias("n_parts"))
    d, unit = F.col("d"), unit_cost(trees, scheme, metric, rows)
    if scheme == NONE:
        bound = F.when(~F.col("bad"), F.col("gen_fine"))
    elif scheme in (BLANK_VIOLATORS, BLANK_ALL):
        bound = F.col("gen_fine") + times(d, unit)
    elif metric == CLASSIFY:
        bound = F.greatest(d.cast(WIDE), F.col("gen_fine"))
    elif metric == DISCERN and scheme == DROP_MINIMUM and mode != "safe":
        bound = F.greatest(times(d, unit).cast(WIDE), F.col("gen_fine"))
    else:
        gen = gen.join(steps_of(parts, at, metric), at)
        bound = levelled(F.col("steps"), d, rows) if metric == DISCERN and scheme == DROP_MINIMUM else cheapest(F.col("steps"), F.col("n_rows") - d) + times(d, unit)
    gone = removed_of(whole, at, scheme in (DROP_ALL, DROP_MINIMUM)).withColumnRenamed("n", "n_rows")
    costs = costs_of(whole, trees, at, scheme, metric, rows)
    joined = gen.join(gone, at).join(costs, at)
    cost = (F.col("gen") + F.col("supp")).cast(WIDE)
    if scheme == NONE:
        cost = F.when(~F.col("violated"), cost)
    return joined.select(*at, cost.alias("cost"), F.when(F.col("n_parts") == 1, cost).otherwise(bound.cast(WIDE)).alias("bound"), "n_parts")


def table_bound(block_bounds: DataFrame) -> DataFrame:
    """Bounds add up over blocks."""
    return block_bounds.agg(F.sum("bound").cast("decimal(38,0)").alias("bound"))
