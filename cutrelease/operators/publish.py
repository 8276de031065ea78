"""Rows as they are released, the check of a release, and what a reader of it can see."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.columns import by_leaf, major_class, violates
from ..spec import BLANK_ALL, BLANK_VIOLATORS, DROP_ALL, NONE, Cut, ReleaseSpec, Thresholds
from ..taxonomy import Taxonomy
from .blocks import blocks, keys, suppressed
from .cells import encode, labelled

#: Salts that a value's rows of one block are dealt to when some of them are dropped.
SALTS = 64


def decisions(cells: DataFrame, trees: tuple[Taxonomy, ...], cut: Cut, thresholds: Thresholds, scheme: str) -> DataFrame:
    """g_1.., sa, n_i, n_left for the values of violating blocks. Clean blocks need no decision."""
    done = suppressed(blocks(cells, trees, cut, thresholds), scheme).where("violated")
    major = major_class(F.col("hist"))
    return done.select(*keys(trees), major.alias("major"), F.inline(F.arrays_zip(F.col("hist.sa").alias("sa"), F.col("hist.n").alias("n_i"), F.col("left").alias("n_left"), F.col("hist.by_class").alias("by_class"))))


def release(df: DataFrame, spec: ReleaseSpec, cut: Cut, cells: DataFrame, thresholds: Thresholds, scheme: str, salts: int = SALTS) -> DataFrame:
    """id, labels, sa (null where blanked), sa_blanked, cls of the rows that stay.

    The decision table has a row for each value of each violating block and joins by the planner's choice: broadcast
    when its measured size allows, else by shuffle. For DROP_MINIMUM only values that lose rows are ranked: minority
    classes go first, then smaller ids, of any type; ranks are counted in parts, so a large block is not one task."""
    trees = spec.trees
    rows = labelled(encode(df, spec), trees, cut)
    names = {t.attr: by_leaf([t.label[n] for n in t.leaf_labels(c)], F.col(f"leaf_{k + 1}"), "string") for k, (t, c) in enumerate(zip(trees, cut, strict=True))}
    if scheme == NONE:
        return rows.select("id", *(x.alias(n) for n, x in names.items()), "sa", F.lit(False).alias("sa_blanked"), "cls")
    chosen = decisions(cells, trees, cut, thresholds, scheme)
    at = [*keys(trees), "sa"]
    joined = rows.join(chosen.drop("by_class").withColumnsRenamed({"n_i": "__n", "n_left": "__left", "major": "__major"}), at, "left")
    labels = [x.alias(n) for n, x in names.items()]
    if scheme in (BLANK_VIOLATORS, BLANK_ALL):
        gone = F.coalesce(F.col("__left") < F.col("__n"), F.lit(False))
        return joined.select("id", *labels, F.when(~gone, F.col("sa")).alias("sa"), gone.alias("sa_blanked"), "cls")
    keep_all = F.col("__left").isNull() | (F.col("__left") == F.col("__n"))
    untouched = joined.where(keep_all)
    if scheme == DROP_ALL:
        return untouched.select("id", *labels, "sa", F.lit(False).alias("sa_blanked"), "cls")
    some = joined.where(~keep_all & (F.col("__left") > 0))
    kept = first_by_order(some, at, [F.when(F.col("cls").eqNullSafe(F.col("__major")), 0).otherwise(1).alias("__o1"), F.col("cls").alias("__o2"), F.col("id").alias("__o3")], F.col("__left"), salts)
    both = untouched.unionByName(kept)
    return both.select("id", *labels, "sa", F.lit(False).alias("sa_blanked"), "cls")


def place_of(rows: DataFrame, by: list[str], column: str) -> tuple[DataFrame, Column]:
    """(rows with what the expression needs, expression): a number that never falls as the column rises within a group.
    Texts give that of their first bytes behind what all texts of the group begin with."""
    kind = rows.schema[column].dataType
    if isinstance(kind, T.NumericType):
        return rows, F.col(column)
    if isinstance(kind, (T.DateType, T.TimestampType, T.TimestampNTZType)):
        return rows, F.col(column).cast("timestamp").cast("double")
    text = F.col(column).cast("string")
    ends = rows.groupBy(*by).agg(F.min(text).alias("__lo"), F.max(text).alias("__hi"))
    shortest = F.least(F.length("__lo"), F.length("__hi"))
    same = F.filter(F.sequence(F.lit(0), shortest), lambda i: F.substring("__lo", F.lit(1), i) == F.substring("__hi", F.lit(1), i))
    ends = ends.withColumn("__same", F.coalesce(F.array_max(same), F.lit(0))).drop("__lo", "__hi")
    digits = F.rpad(F.hex(F.encode(F.substring(text, F.col("__same") + 1, F.lit(7)), "UTF-8")), 14, "0")
    return equal_join(rows, ends, by), F.conv(F.substring(digits, 1, 14), 16, 10).cast("long")


def equal_join(rows: DataFrame, groups: DataFrame, by: list[str]) -> DataFrame:
    """Rows with the columns of their group's only row; null keys are equal."""
    named = groups.withColumnsRenamed({c: f"__by_{c}" for c in by})
    condition = reduce(lambda a, b: a & b, (F.col(c).eqNullSafe(F.col(f"__by_{c}")) for c in by))
    return rows.join(named, condition).drop(*(f"__by_{c}" for c in by))


def first_by_order(rows: DataFrame, by: list[str], order: list[Column], quota: Column, salts: int) -> DataFrame:
    """The rows of each group that a descending order puts last are dropped: `quota` of them stay.

    Order: majority class first, then greater class label, then greater id, so what goes are minority rows and smaller
    ids. Ids of any type that has an order are dealt to parts by approximate quantiles of their group, which keep the
    order whatever gaps ids have; part sizes below a row and its place in its part give its rank, so that no group is
    one task."""
    o1, o2, o3 = order
    dealt = rows.withColumns({"__o1": o1, "__o2": o2, "__o3": o3})
    dealt, number = place_of(dealt, by, "__o3")
    dealt = dealt.withColumn("__number", number)
    shares = F.array(*(F.lit(k / salts) for k in range(1, salts)))
    dealt = equal_join(dealt, dealt.groupBy(*by).agg(F.percentile_approx("__number", shares, F.lit(1000)).alias("__bounds")), by)
    dealt = dealt.withColumn("__part", F.size(F.filter("__bounds", lambda x: x < F.col("__number"))))
    part = ["__o1", "__o2", "__part"]
    sizes = dealt.groupBy(*by, *part).agg(F.count(F.lit(1)).alias("__size"))
    before = Window.partitionBy(*by).orderBy(F.col("__o1"), F.col("__o2").desc_nulls_last(), F.col("__part").desc()).rowsBetween(Window.unboundedPreceding, -1)
    sizes = sizes.withColumn("__before", F.coalesce(F.sum("__size").over(before), F.lit(0)))
    ranked = equal_join(dealt, sizes.drop("__size"), [*by, *part])
    inside = F.row_number().over(Window.partitionBy(*by, *part).orderBy(F.col("__o3").desc()))
    return ranked.withColumn("__rank", F.col("__before") + inside).where(F.col("__rank") <= quota).select(*rows.columns)


def check_release(published: DataFrame, labels: list[str], thresholds: Thresholds) -> DataFrame:
    """Values above their threshold in published blocks; no row if the release is safe. Blanked rows count in a
    block's size and in no value."""
    counts = published.groupBy(*labels, "sa").agg(F.count(F.lit(1)).alias("n_i"))
    totals = published.groupBy(*labels).agg(F.count(F.lit(1)).alias("n"))
    num, den = thresholds.columns(F.col("sa"))
    return counts.join(totals, labels).where(F.col("sa").isNotNull() & violates(F.col("n_i"), F.col("n"), num, den))


def overlapping_labels(published: DataFrame, tree: Taxonomy) -> DataFrame:
    """Pairs of different published labels of one attribute whose leaves overlap; none if values are exclusive."""
    nodes = F.broadcast(tree.to_df(published.sparkSession).select("node_id", "label", "leaf_lo", "leaf_hi"))
    seen = published.select(F.col(tree.attr).alias("label")).distinct().join(nodes, "label")
    # a label that several nodes carry stands for the lowest
    seen = seen.groupBy("label").agg(F.max_by(F.struct("leaf_lo", "leaf_hi"), "node_id").alias("r")).select("label", "r.*")
    a, b = seen.alias("a"), seen.alias("b")
    return a.join(b, (F.col("a.label") < F.col("b.label")) & (F.col("a.leaf_lo") <= F.col("b.leaf_hi")) & (F.col("b.leaf_lo") <= F.col("a.leaf_hi"))).select(F.col("a.label").alias("label_a"), F.col("b.label").alias("label_b"))


def dropped_rows(df: DataFrame, spec: ReleaseSpec, published: DataFrame) -> DataFrame:
    """Ids of complete rows that the release leaves out."""
    return encode(df, spec).select("id").exceptAll(published.select("id"))
