"""Expressions that stay in generated code: labels of leaves and exact threshold arithmetic."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


#: Sums and products of counts.
WIDE = "decimal(38,0)"


def wide(number: Column) -> Column:
    """A 64-bit number whose product with another one fits WIDE."""
    return number.cast("decimal(19,0)")


def by_leaf(values: list, leaf: Column, kind: str) -> Column:
    """The entry of a literal array at a leaf number from 0."""
    return F.element_at(F.array(*(F.lit(v) for v in values)).cast(f"array<{kind}>"), leaf + 1)


def div(a: Column, b: Column) -> Column:
    """Whole quotient, towards zero."""
    return F.call_function("div", a, b)


def ceil_div(a: Column, b: Column) -> Column:
    return div(a + b - 1, b)


def violates(n_i: Column, n: Column, num: Column, den: Column) -> Column:
    """n_i / n above num / den, in whole numbers."""
    return n_i * den > num * n


def least_removals(n_i: Column, n: Column, num: Column, den: Column) -> Column:
    """Fewest occurrences of a value to remove while the other values stay."""
    over = n_i * den - num * n
    return F.when(over > 0, ceil_div(over, F.greatest(den - num, F.lit(1).cast("long"))).cast("long")).otherwise(F.lit(0).cast("long"))


def kept_total(hist: Column) -> Column:
    """Closed form of the rows that a block keeps if the fewest go; `hist` is an array of struct<n, num, den>.

    It looks at every total up to the block's size and is meant for small blocks and as a reference; keep_counts of
    `functions.keep` needs a step a value."""
    zero = F.lit(0).cast("long")
    total = F.aggregate(hist, zero, lambda a, h: a + h["n"])

    def capped(x: Column) -> Column:
        return F.aggregate(hist, zero, lambda a, h: a + F.least(h["n"], div(x * h["num"], h["den"])))

    return F.array_max(F.filter(F.sequence(zero, total), lambda x: capped(x) >= x))


def major_class(hist: Column) -> Column:
    """The class of most rows, the smallest label of several; `hist` is an array of struct<by_class array<struct<cls, n>>>."""
    every = F.flatten(hist["by_class"])
    zero = F.lit(0).cast("long")
    labels = F.array_distinct(F.transform(every, lambda x: x["cls"]))
    totals = F.transform(labels, lambda c: F.named_struct(F.lit("n"), -F.aggregate(F.filter(every, lambda x: x["cls"].eqNullSafe(c)), zero, lambda a, x: a + x["n"]), F.lit("cls"), c))
    return F.array_min(totals)["cls"]


def largest_class_kept(hist: Column, left: Column) -> Column:
    """Rows of the largest class of what stays. Of each value's dropped rows those of minority classes go first, by
    label; `left` is what stays of each value."""
    zero = F.lit(0).cast("long")
    major = major_class(hist)
    labels = F.array_distinct(F.transform(F.flatten(hist["by_class"]), lambda x: x["cls"]))
    values = F.zip_with(hist, left, lambda h, x: F.named_struct(F.lit("by_class"), h["by_class"], F.lit("gone"), h["n"] - x))

    def before(v: Column, c: Column) -> Column:
        first = F.filter(v["by_class"], lambda x: ~x["cls"].eqNullSafe(major) & (c.eqNullSafe(major) | (x["cls"] < c)))
        return F.aggregate(first, zero, lambda a, x: a + x["n"])

    def stays(v: Column, c: Column) -> Column:
        own = F.aggregate(F.filter(v["by_class"], lambda x: x["cls"].eqNullSafe(c)), zero, lambda a, x: a + x["n"])
        return own - F.least(own, F.greatest(v["gone"] - before(v, c), zero))

    return F.array_max(F.transform(labels, lambda c: F.aggregate(values, zero, lambda a, v: a + stays(v, c))))
