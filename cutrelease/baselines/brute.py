"""All cuts: cells meet each attribute's cuts, and blocks of all cuts are counted in one plan."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import largest_class_kept, violates
from ..functions.keep import keep_counts_udf
from ..search.local import LocalTable, cut_cost
from ..search.measures import Task
from ..spec import BLANK_ALL, BLANK_VIOLATORS, DISCERN, DROP_ALL, DROP_MINIMUM, LOSS, NONE, Cut, Thresholds, iter_cuts, loss_scale, loss_weights, space_size
from ..taxonomy import Taxonomy

#: Cuts that brute force takes on.
MOST_CUTS = 50_000


def all_blocks(cells: DataFrame, trees: tuple[Taxonomy, ...]) -> DataFrame:
    """cut_id, g_1.., sa, cls, n for every cut, numbered as in spec.cuts_df. The tables of labels are small and
    broadcast; counts are combined before the shuffle."""
    if (n := space_size(trees)) > MOST_CUTS:
        raise ValueError(f"{n} cuts are too many to try")
    spark = cells.sparkSession
    rows, number = cells, F.lit(0).cast("long")
    for k, t in enumerate(trees):
        table = [(i, leaf, node) for i, cut in enumerate(t.cuts()) for leaf, node in enumerate(t.leaf_labels(cut))]
        rows = rows.join(F.broadcast(spark.createDataFrame(table, f"c_{k + 1} long, leaf_{k + 1} int, g_{k + 1} int")), f"leaf_{k + 1}")
        number = number * t.n_cuts() + F.col(f"c_{k + 1}")
    return rows.groupBy(number.alias("cut_id"), *(f"g_{k + 1}" for k in range(len(trees))), "sa", "cls").agg(F.sum("cnt").alias("n"))


def cut_costs(cells: DataFrame, trees: tuple[Taxonomy, ...], thresholds: Thresholds, scheme: str, metric: str) -> DataFrame:
    """cut_id, total of every allowed cut."""
    at = ["cut_id", *(f"g_{k + 1}" for k in range(len(trees)))]
    zero = F.lit(0).cast("long")
    num, den = thresholds.columns(F.col("sa"))
    values = all_blocks(cells, trees).groupBy(*at, "sa").agg(F.sum("n").alias("n"), F.array_sort(F.collect_list(F.struct("cls", "n"))).alias("by_class"))
    blocks = values.groupBy(*at).agg(F.sum("n").alias("n"), F.array_sort(F.collect_list(F.struct("sa", "n", num.alias("num"), den.alias("den"), "by_class"))).alias("hist"))
    bad = F.exists("hist", lambda h: violates(h["n"], F.col("n"), h["num"], h["den"]))
    blocks = blocks.withColumn("bad", bad)
    if scheme == NONE:
        gone = zero
    elif scheme == BLANK_VIOLATORS:
        gone = F.aggregate("hist", zero, lambda a, h: a + F.when(violates(h["n"], F.col("n"), h["num"], h["den"]), h["n"]).otherwise(zero))
    elif scheme in (BLANK_ALL, DROP_ALL):
        gone = F.when(F.col("bad"), F.col("n")).otherwise(zero)
    else:
        blocks = blocks.withColumn("kept", F.when(F.col("bad"), keep_counts_udf(F.col("hist.n"), F.col("hist.num"), F.col("hist.den"))).otherwise(F.col("hist.n")))
        gone = F.col("n") - F.aggregate("kept", zero, lambda a, x: a + x)
    blocks = blocks.withColumn("gone", gone)
    blank = scheme in (BLANK_VIOLATORS, BLANK_ALL)
    stays = F.col("n") - F.col("gone")
    scale = loss_scale(trees)
    if metric == LOSS:
        weight = zero
        for k, t in enumerate(trees):
            weight = weight + F.element_at(F.array(*(F.lit(w).cast("long") for w in loss_weights(t, scale))), F.col(f"g_{k + 1}") + 1)
        cost = (F.col("n") if blank else stays) * weight + F.col("gone") * len(trees) * scale * (1 if blank else 2)
    elif metric == DISCERN:
        rows = int(cells.agg(F.sum("cnt")).first()[0] or 0)
        cost = (stays.cast("decimal(19,0)") * stays + F.col("gone").cast("decimal(19,0)") * F.lit(rows)).cast("decimal(38,0)")
    else:
        from ..operators.blocks import _largest_class

        largest = F.when(stays == 0, zero).otherwise(_largest_class())
        if scheme == DROP_MINIMUM:
            largest = F.when(F.col("gone") > 0, largest_class_kept(F.col("hist"), F.col("kept"))).otherwise(largest)
        cost = stays - largest + F.col("gone")
    total = blocks.withColumn("cost", cost).groupBy("cut_id").agg(F.sum("cost").cast("decimal(38,0)").alias("total"), F.max("bad").alias("bad"))
    return (total.where("not bad") if scheme == NONE else total).select("cut_id", "total")


def brute_force(table: LocalTable, trees: tuple[Taxonomy, ...], task: Task) -> list[tuple[int, Cut]]:
    """(cost, cut) of all allowed cuts, cheapest first, on the driver."""
    found = ((cut_cost(table, trees, cut, task)[0], cut) for cut in iter_cuts(trees))
    return sorted((c, cut) for c, cut in found if c is not None)
