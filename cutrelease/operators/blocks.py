"""Blocks of a cut, what suppression does to them, and what that costs. Everything is a sum over blocks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.columns import WIDE, by_leaf, largest_class_kept, least_removals, violates, wide
from ..functions.keep import keep_counts_udf
from ..spec import BLANK_ALL, BLANK_VIOLATORS, DISCERN, DROP_ALL, DROP_MINIMUM, LEGAL, LOSS, NONE, Cut, Thresholds, loss_scale, loss_weights
from ..taxonomy import Taxonomy
from .cells import labelled


def _zero() -> Column:
    return F.lit(0).cast("long")


def keys(trees: tuple[Taxonomy, ...]) -> list[str]:
    return [f"g_{k + 1}" for k in range(len(trees))]


def histogram_of(rows: DataFrame, at: list[str]) -> DataFrame:
    """The columns `at`, sa, n_i, by_class: counts of each value in each block, from rows of at, sa, cls, cnt."""
    by_class = rows.groupBy(*at, "sa", "cls").agg(F.sum("cnt").alias("n"))
    return by_class.groupBy(*at, "sa").agg(F.sum("n").alias("n_i"), F.array_sort(F.collect_list(F.struct("cls", "n"))).alias("by_class"))


def histogram(cells: DataFrame, trees: tuple[Taxonomy, ...], cut: Cut) -> DataFrame:
    """g_1.., sa, n_i, by_class."""
    return histogram_of(labelled(cells, trees, cut), keys(trees))


def blocks_of(rows: DataFrame, at: list[str], thresholds: Thresholds) -> DataFrame:
    num, den = thresholds.columns(F.col("sa"))
    rows = histogram_of(rows, at).select(*at, F.struct("sa", F.col("n_i").alias("n"), num.alias("num"), den.alias("den"), "by_class").alias("h"))
    return rows.groupBy(*at).agg(F.sum("h.n").alias("n"), F.array_sort(F.collect_list("h"), lambda a, b: F.when(a["sa"] < b["sa"], -1).when(a["sa"] > b["sa"], 1).otherwise(0)).alias("hist"))


def blocks(cells: DataFrame, trees: tuple[Taxonomy, ...], cut: Cut, thresholds: Thresholds) -> DataFrame:
    """A row for each block: its rows n and, for each value, its count, threshold and classes."""
    return blocks_of(labelled(cells, trees, cut), keys(trees), thresholds)


def confidence(cells: DataFrame, trees: tuple[Taxonomy, ...], cut: Cut) -> DataFrame:
    """g_1.., sa, n_i, n: the share of each value in its block is n_i / n."""
    counts = histogram(cells, trees, cut).drop("by_class")
    totals = counts.groupBy(*keys(trees)).agg(F.sum("n_i").alias("n"))
    return counts.join(totals, keys(trees))


def violations(cells: DataFrame, trees: tuple[Taxonomy, ...], cut: Cut, thresholds: Thresholds) -> DataFrame:
    """The values above their threshold, block by block."""
    num, den = thresholds.columns(F.col("sa"))
    return confidence(cells, trees, cut).where(violates(F.col("n_i"), F.col("n"), num, den))


def removals(cells: DataFrame, trees: tuple[Taxonomy, ...], cut: Cut, thresholds: Thresholds, recursive: bool = False) -> DataFrame:
    """g_1.., sa, n_i, n, removed: least removals of each value, alone or, recursively, until no value is above."""
    if not recursive:
        num, den = thresholds.columns(F.col("sa"))
        return confidence(cells, trees, cut).withColumn("removed", least_removals(F.col("n_i"), F.col("n"), num, den))
    whole = blocks(cells, trees, cut, thresholds).withColumn("kept", _kept())
    rows = whole.select(*keys(trees), "n", F.inline(F.arrays_zip(F.col("hist.sa").alias("sa"), F.col("hist.n").alias("n_i"), F.col("kept").alias("kept"))))
    return rows.select(*keys(trees), "sa", "n_i", "n", (F.col("n_i") - F.col("kept")).alias("removed"))


def _kept() -> Column:
    return keep_counts_udf(F.col("hist.n"), F.col("hist.num"), F.col("hist.den"))


def suppressed(block_rows: DataFrame, scheme: str) -> DataFrame:
    """Adds violated, and `left`: for each value the rows that stay (DROP_*) or the values that stay visible."""
    bad = F.exists("hist", lambda h: violates(h["n"], F.col("n"), h["num"], h["den"]))
    out = block_rows.withColumn("violated", bad)
    counts = F.col("hist.n")
    nothing = F.transform("hist", lambda h: F.lit(0).cast("long"))
    if scheme == NONE:
        return out.withColumn("left", counts)
    if scheme == BLANK_VIOLATORS:
        return out.withColumn("left", F.transform("hist", lambda h: F.when(violates(h["n"], F.col("n"), h["num"], h["den"]), F.lit(0).cast("long")).otherwise(h["n"])))
    if scheme in (BLANK_ALL, DROP_ALL):
        return out.withColumn("left", F.when(F.col("violated"), nothing).otherwise(counts))
    # only blocks with a violation go through Python
    return out.withColumn("left", F.when(F.col("violated"), _kept()).otherwise(counts))


def costs_of(block_rows: DataFrame, trees: tuple[Taxonomy, ...], at: list[str], scheme: str, metric: str, rows: int = 0) -> DataFrame:
    """The columns `at` (g_1.. among them), n, n_suppressed, violated, gen, supp: cost parts of each block, as
    decimal(38,0) so that no product of counts overflows. LOSS is in 1/loss_scale. DISCERN needs the number of all rows."""
    if scheme not in LEGAL[metric]:
        raise ValueError(f"{metric} is not defined for {scheme}")
    done = suppressed(block_rows, scheme)
    left = F.aggregate("left", _zero(), lambda a, x: a + x)
    done = done.withColumn("stays", left).withColumn("n_suppressed", F.col("n") - F.col("stays"))
    blank = scheme in (BLANK_VIOLATORS, BLANK_ALL)
    if metric == LOSS:
        scale, m = loss_scale(trees), len(trees)
        weight = sum((by_leaf(loss_weights(t, scale), F.col(f"g_{k + 1}"), "long") for k, t in enumerate(trees)), _zero())
        gen = wide(F.col("n") if blank else F.col("stays")) * wide(weight)
        supp = wide(F.col("n_suppressed")) * wide(F.lit((m if blank else 2 * m) * scale))
    elif metric == DISCERN:
        gen, supp = wide(F.col("stays")) * wide(F.col("stays")), wide(F.col("n_suppressed")) * wide(F.lit(rows))
    else:
        if scheme == DROP_MINIMUM:
            largest = F.when(F.col("n_suppressed") > 0, largest_class_kept(F.col("hist"), F.col("left"))).otherwise(_largest_class())
        else:
            largest = F.when(F.col("stays") == 0, _zero()).otherwise(_largest_class())
        gen, supp = F.col("stays") - largest, F.col("n_suppressed")
    return done.select(*at, "n", "n_suppressed", "violated", gen.cast(WIDE).alias("gen"), supp.cast(WIDE).alias("supp"))


def block_costs(cells: DataFrame, trees: tuple[Taxonomy, ...], cut: Cut, thresholds: Thresholds, scheme: str, metric: str, rows: int | None = None) -> DataFrame:
    """g_1.. and the cost parts of each block of a cut."""
    return costs_of(blocks(cells, trees, cut, thresholds), trees, keys(trees), scheme, metric, rows or 0)


def _largest_class() -> Column:
    every = F.flatten(F.col("hist.by_class"))
    labels = F.array_distinct(F.transform(every, lambda x: x["cls"]))
    totals = F.transform(labels, lambda c: F.aggregate(F.filter(every, lambda x: x["cls"].eqNullSafe(c)), _zero(), lambda a, x: a + x["n"]))
    return F.array_max(totals)


def cost(cells: DataFrame, trees: tuple[Taxonomy, ...], cut: Cut, thresholds: Thresholds, scheme: str, metric: str, rows: int | None = None) -> DataFrame:
    """One row: total, gen, supp, n_blocks, n_suppressed; total is null where NONE leaves a violation."""
    if metric == DISCERN and rows is None:
        rows = cells.agg(F.sum("cnt")).first()[0] or 0
    per_block = block_costs(cells, trees, cut, thresholds, scheme, metric, rows)
    total = F.sum(F.col("gen") + F.col("supp"))
    if scheme == NONE:
        total = F.when(~F.max("violated"), total)
    return per_block.agg(total.cast("decimal(38,0)").alias("total"), F.sum("gen").cast("decimal(38,0)").alias("gen"), F.sum("supp").cast("decimal(38,0)").alias("supp"), F.count(F.lit(1)).alias("n_blocks"), F.sum("n_suppressed").alias("n_suppressed"))


def residual_risk(cells: DataFrame, trees: tuple[Taxonomy, ...], cut: Cut, thresholds: Thresholds, scheme: str = BLANK_VIOLATORS) -> DataFrame:
    """Blocks whose mark gives its value away: some value is blanked, and all others of the domain but one are seen."""
    domain = cells.select("sa").distinct().count()
    done = suppressed(blocks(cells, trees, cut, thresholds), scheme)
    seen = F.size(F.filter("left", lambda x: x > 0))
    blanked = F.aggregate(F.zip_with("hist", "left", lambda h, x: h["n"] - x), _zero(), lambda a, x: a + x)
    return done.select(*keys(trees), "n", seen.cast("long").alias("n_seen"), blanked.alias("n_blanked"), F.lit(domain).cast("long").alias("n_domain"), ((blanked > 0) & (seen == domain - 1)).alias("guessable")).where("n_blanked > 0")
