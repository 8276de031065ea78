"""What the holder declares: quasi-identifier attributes with trees, sensitive and class columns; thresholds; cuts."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from fractions import Fraction
from itertools import product
from math import lcm, prod

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .taxonomy import Taxonomy

#: A cut: for each attribute the sorted nodes of its tree.
Cut = tuple[tuple[int, ...], ...]

NONE, BLANK_VIOLATORS, BLANK_ALL, DROP_MINIMUM, DROP_ALL = SCHEMES = ("NONE", "BLANK_VIOLATORS", "BLANK_ALL", "DROP_MINIMUM", "DROP_ALL")
LOSS, DISCERN, CLASSIFY = METRICS = ("LOSS", "DISCERN", "CLASSIFY")
#: Schemes that each metric is defined for.
LEGAL = {LOSS: SCHEMES, DISCERN: (NONE, DROP_ALL, DROP_MINIMUM), CLASSIFY: (NONE, DROP_ALL, DROP_MINIMUM)}


@dataclass(frozen=True)
class Attribute:
    """A tree, and the expression that gives a row's leaf (from 0), null where the value is missing."""

    tree: Taxonomy
    leaf: Callable[[], Column]


@dataclass(frozen=True)
class ReleaseSpec:
    qi: tuple[Attribute, ...]
    sa: Callable[[], Column]
    id: Callable[[], Column]
    cls: Callable[[], Column] = lambda: F.lit(0)
    #: What becomes of rows with a missing value: "drop", or "error".
    missing: str = "drop"

    @property
    def trees(self) -> tuple[Taxonomy, ...]:
        return tuple(a.tree for a in self.qi)

    @property
    def names(self) -> list[str]:
        return [f"leaf_{k + 1}" for k in range(len(self.qi))]


@dataclass(frozen=True)
class Thresholds:
    """Largest shares, exact: value -> (numerator, denominator); `other` holds for values not listed."""

    shares: tuple[tuple[object, int, int], ...] = ()
    other: tuple[int, int] = (1, 1)

    def __post_init__(self):
        for p, q in [*((p, q) for _, p, q in self.shares), self.other]:
            if not 0 < p <= q:
                raise ValueError(f"a threshold is above 0 and at most 1, not {p}/{q}")

    @classmethod
    def uniform(cls, parts: int) -> Thresholds:
        """No value above 1/parts."""
        return cls((), (1, parts))

    @classmethod
    def custom(cls, shares: dict, other: tuple[int, int] = (1, 1)) -> Thresholds:
        return cls(tuple(sorted(((v, *pq) for v, pq in shares.items()), key=lambda r: str(r[0]))), other)

    @classmethod
    def from_counts(cls, counts: dict, base: tuple[int, int]) -> Thresholds:
        """base for values no more frequent than the average, and base * frequency / average, at most 1, for others."""
        total, kinds = sum(counts.values()), len(counts)
        out = {}
        for value, n in counts.items():
            share = min(Fraction(1), Fraction(*base) * max(Fraction(1), Fraction(n * kinds, total)))
            out[value] = (share.numerator, share.denominator)
        return cls.custom(out, base)

    @classmethod
    def by_frequency(cls, cells: DataFrame, base: tuple[int, int]) -> Thresholds:
        return cls.from_counts({r[0]: int(r[1]) for r in cells.groupBy("sa").agg(F.sum("cnt")).collect()}, base)

    def of(self, value) -> tuple[int, int]:
        return next(((p, q) for v, p, q in self.shares if v == value), self.other)

    def mean(self, values) -> Fraction:
        """Unweighted mean over the values."""
        return sum((Fraction(*self.of(v)) for v in values), Fraction(0)) / len(values)

    def columns(self, sa: Column) -> tuple[Column, Column]:
        """(numerator, denominator) as expressions of the sensitive column. Large ones, as of thresholds by frequency,
        are decimals, so that their products with counts don't overflow."""
        kind = "long" if max(q for _, q in [*((p, q) for _, p, q in self.shares), self.other]) < 1 << 20 else "decimal(19,0)"
        p, q = F.lit(self.other[0]).cast(kind), F.lit(self.other[1]).cast(kind)
        if not self.shares:
            return p, q
        keys = [F.lit(v) for v, _, _ in self.shares]
        nums = F.map_from_arrays(F.array(*keys), F.array(*(F.lit(n).cast(kind) for _, n, _ in self.shares)))
        dens = F.map_from_arrays(F.array(*keys), F.array(*(F.lit(d).cast(kind) for _, _, d in self.shares)))
        return F.coalesce(F.try_element_at(nums, sa), p), F.coalesce(F.try_element_at(dens, sa), q)

    def to_df(self, spark: SparkSession, values) -> DataFrame:
        return spark.createDataFrame([(v, *self.of(v)) for v in values], f"sa {'int' if all(isinstance(v, int) for v in values) else 'string'}, num long, den long")


# --- cuts over all attributes -------------------------------------------------------------------------------------


def root_cut(trees: tuple[Taxonomy, ...]) -> Cut:
    return tuple((0,) for _ in trees)


def leaf_cut(trees: tuple[Taxonomy, ...]) -> Cut:
    return tuple(tuple(sorted(t.leaf_nodes)) for t in trees)


def space_size(trees: tuple[Taxonomy, ...]) -> int:
    return prod(t.n_cuts() for t in trees)


def iter_cuts(trees: tuple[Taxonomy, ...]) -> Iterator[Cut]:
    return product(*(tuple(t.cuts()) for t in trees))


def cuts_df(spark: SparkSession, trees: tuple[Taxonomy, ...]) -> DataFrame:
    """All cuts with the label of each leaf: cut_id, nodes. The lists of each attribute are made on the driver, the
    product of them on the executors."""
    out = None
    for k, tree in enumerate(trees):
        part = spark.createDataFrame([(i, [(k, n) for n in cut]) for i, cut in enumerate(tree.cuts())], f"c{k} long, n{k} array<struct<attr:int,node:int>>")
        out = part if out is None else out.join(F.broadcast(part))
    number = F.lit(0).cast("long")
    for k, tree in enumerate(trees):
        number = number * tree.n_cuts() + F.col(f"c{k}")
    return out.select(number.alias("cut_id"), F.concat(*(F.col(f"n{k}") for k in range(len(trees)))).alias("nodes"))


def loss_scale(trees: tuple[Taxonomy, ...]) -> int:
    """Loss costs are whole numbers of 1/loss_scale."""
    return lcm(*(max(1, t.n_leaves - 1) for t in trees))


def loss_weights(tree: Taxonomy, scale: int) -> list[int]:
    """Loss of a value at each node, in 1/scale; a tree of one leaf loses nothing."""
    return [0 if tree.n_leaves == 1 else (tree.leaves_under(n) - 1) * scale // (tree.n_leaves - 1) for n in range(len(tree.parent))]


@dataclass(frozen=True)
class CutNode:
    """A node of the enumeration tree: values that may still be specialized, in order, and those that may not."""

    trees: tuple[Taxonomy, ...]
    open: tuple[tuple[int, int], ...]
    locked: tuple[tuple[int, int], ...]

    @classmethod
    def root(cls, trees: tuple[Taxonomy, ...]) -> CutNode:
        tops = [(a, 0) for a in range(len(trees))]
        return cls(trees, tuple(v for v in tops if not trees[v[0]].is_leaf(0)), tuple(v for v in tops if trees[v[0]].is_leaf(0)))

    def cut(self) -> Cut:
        values = [*self.open, *self.locked]
        return tuple(tuple(sorted(n for a, n in values if a == k)) for k in range(len(self.trees)))

    def children(self) -> Iterator[CutNode]:
        """The i-th child specializes the i-th open value; those before it are locked there, its leaves too."""
        for i, (a, n) in enumerate(self.open):
            below = [(a, c) for c in self.trees[a].children[n]]
            inner = tuple(v for v in below if not self.trees[a].is_leaf(v[1]))
            leaves = tuple(v for v in below if self.trees[a].is_leaf(v[1]))
            yield CutNode(self.trees, (*inner, *self.open[i + 1 :]), (*self.locked, *self.open[:i], *leaves))

    def ordered(self, occurrences: dict[tuple[int, int], int] | None, order: str = "desc") -> CutNode:
        if order == "given" or occurrences is None:
            return self
        sign = -1 if order == "desc" else 1
        return CutNode(self.trees, tuple(sorted(self.open, key=lambda v: (sign * occurrences.get(v, 0), v))), self.locked)

    def subtree_size(self) -> int:
        return prod(self.trees[a].cuts_below[n] for a, n in self.open)

    def finest(self) -> Cut:
        """The cut below which nothing of this subtree goes: locked values, and leaves below open ones."""
        out: list[list[int]] = [[] for _ in self.trees]
        for a, n in self.locked:
            out[a].append(n)
        for a, n in self.open:
            out[a] += [self.trees[a].leaf_nodes[x] for x in range(self.trees[a].leaf_lo[n], self.trees[a].leaf_hi[n] + 1)]
        return tuple(tuple(sorted(x)) for x in out)
