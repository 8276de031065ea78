"""Taxonomy trees, and cuts through them."""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from functools import cached_property
from itertools import product
from math import prod

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMA = "attr string, node_id int, parent_id int, label string, depth int, leaf_lo int, leaf_hi int, n_leaves int, is_leaf boolean, n_cuts decimal(38,0)"


@dataclass(frozen=True)
class Taxonomy:
    """A rooted tree whose nodes are numbered in preorder; node 0 is the root. Leaves are numbered from left to right,
    and `leaf_lo`..`leaf_hi` (inclusive) are the leaves below a node."""

    attr: str
    parent: tuple[int, ...]
    label: tuple[str, ...]
    leaf_lo: tuple[int, ...]
    leaf_hi: tuple[int, ...]
    leaf_nodes: tuple[int, ...]
    values: tuple = field(default=())

    # --- making trees -------------------------------------------------------------------------------------------

    @classmethod
    def of(cls, attr: str, nested, values: Iterable | None = None) -> Taxonomy:
        """From nested pairs (label, [children]); a leaf is (label, [])."""
        parent, label, lo, hi, leaves = [], [], [], [], []

        def add(node, above):
            at = len(parent)
            parent.append(above)
            label.append(str(node[0]))
            lo.append(len(leaves))
            hi.append(0)
            if not node[1]:
                leaves.append(at)
            for child in node[1]:
                add(child, at)
            hi[at] = len(leaves) - 1

        add(nested, -1)
        return cls(attr, tuple(parent), tuple(label), tuple(lo), tuple(hi), tuple(leaves), tuple(values) if values is not None else tuple(label[i] for i in leaves))

    @classmethod
    def from_edges(cls, edges: DataFrame | Iterable[tuple], attr: str, child: str = "child", parent: str = "parent") -> Taxonomy:
        """From child/parent rows, the root's parent null; children go by label. Raises unless there is one root, every
        parent exists, every child has one parent and all nodes hang below the root."""
        rows = [(r[0], r[1]) for r in edges.select(child, parent).collect()] if isinstance(edges, DataFrame) else [tuple(e) for e in edges]
        names = [c for c, _ in rows]
        roots = [c for c, p in rows if p is None]
        if len(set(names)) != len(names):
            raise ValueError(f"{attr}: a child has two parents")
        if len(roots) != 1:
            raise ValueError(f"{attr}: {len(roots)} roots")
        if missing := {p for _, p in rows if p is not None} - set(names):
            raise ValueError(f"{attr}: unknown parents {sorted(map(str, missing))}")
        below: dict = {}
        for c, p in rows:
            below.setdefault(p, []).append(c)
        reached = []

        def nest(name):
            reached.append(name)
            return (name, [nest(c) for c in sorted(below.get(name, []), key=lambda x: (str(type(x)), x))])

        tree = nest(roots[0])
        if len(reached) != len(names):
            raise ValueError(f"{attr}: a cycle")
        return cls.of(attr, tree)

    @classmethod
    def from_ranges(cls, attr: str, lo: int, hi: int, widths: Iterable[int], leaf_width: int = 1) -> Taxonomy:
        """Leaves of `leaf_width` from lo to hi (inclusive), below ranges of each width, widest outermost, under one
        root. A range of one child is that child."""
        leaves = list(range(lo, hi + 1, leaf_width))

        def name(a, b):
            return f"{a}" if a == b and leaf_width == 1 else f"[{a},{b + leaf_width - 1}]"

        def split(part, wide):
            if len(part) == 1:
                return (name(part[0], part[0]), [])
            wide = [w for w in wide if w > leaf_width]
            while wide:
                groups: dict = {}
                for x in part:
                    groups.setdefault((x - lo) // wide[0], []).append(x)
                if len(groups) > 1:
                    return (name(part[0], part[-1]), [split(g, wide[1:]) for g in groups.values()])
                wide = wide[1:]
            return (name(part[0], part[-1]), [(name(x, x), []) for x in part])

        tree = split(leaves, sorted(widths, reverse=True))
        return cls.of(attr, ("any", tree[1] or []), leaves)

    @classmethod
    def from_levels(cls, df: DataFrame | Iterable[tuple], attr: str, columns: list[str] | None = None) -> Taxonomy:
        """From columns fine to coarse, a row for each leaf. Levels of one child collapse."""
        rows = sorted({tuple(r) for r in (df.select(*columns).distinct().collect() if isinstance(df, DataFrame) else df)}, key=lambda r: tuple(map(str, r[::-1])))

        def nest(part, level, name):
            if level < 0 or len(part) == 1:
                return (part[0][0] if len(part) == 1 else name, [])
            groups: dict = {}
            for r in part:
                groups.setdefault(r[level], []).append(r)
            children = [nest(g, level - 1, k) for k, g in groups.items()]
            return (name, children) if len(children) > 1 else (name, children[0][1])

        return cls.of(attr, nest(rows, len(rows[0]) - 1, "any"))

    # --- shape --------------------------------------------------------------------------------------------------

    @cached_property
    def children(self) -> tuple[tuple[int, ...], ...]:
        below: list[list[int]] = [[] for _ in self.parent]
        for i, p in enumerate(self.parent):
            if p >= 0:
                below[p].append(i)
        return tuple(map(tuple, below))

    @cached_property
    def depth(self) -> tuple[int, ...]:
        out: list[int] = []
        for p in self.parent:
            out.append(0 if p < 0 else out[p] + 1)
        return tuple(out)

    @property
    def n_leaves(self) -> int:
        return len(self.leaf_nodes)

    def leaves_under(self, node: int) -> int:
        return self.leaf_hi[node] - self.leaf_lo[node] + 1

    def is_leaf(self, node: int) -> bool:
        return not self.children[node]

    @cached_property
    def cuts_below(self) -> tuple[int, ...]:
        """Cuts of the subtree of each node: the node itself, or any choice of its children's cuts; one for a leaf."""
        out = [1] * len(self.parent)
        for i in range(len(self.parent) - 1, -1, -1):
            if self.children[i]:
                out[i] = 1 + prod(out[c] for c in self.children[i])
        return tuple(out)

    def n_cuts(self) -> int:
        return self.cuts_below[0]

    def height(self) -> int:
        return max(self.depth)

    # --- cuts of this tree --------------------------------------------------------------------------------------

    def cuts(self, node: int = 0) -> Iterator[tuple[int, ...]]:
        yield (node,)
        if self.children[node]:
            for parts in product(*(tuple(self.cuts(c)) for c in self.children[node])):
                yield tuple(sorted(sum(parts, ())))

    def leaf_labels(self, cut: Iterable[int]) -> list[int]:
        """The node of the cut above each leaf. Raises unless the cut has one node on each path."""
        out = [-1] * self.n_leaves
        for node in cut:
            for leaf in range(self.leaf_lo[node], self.leaf_hi[node] + 1):
                if out[leaf] >= 0:
                    raise ValueError(f"{self.attr}: two nodes above leaf {leaf}")
                out[leaf] = node
        if -1 in out:
            raise ValueError(f"{self.attr}: no node above leaf {out.index(-1)}")
        return out

    def level_cut(self, level: int) -> tuple[int, ...]:
        """Nodes at a depth, and leaves above it."""
        return tuple(i for i in range(len(self.parent)) if self.depth[i] == level or self.is_leaf(i) and self.depth[i] < level)

    # --- other granularities ------------------------------------------------------------------------------------

    def _nested(self, node: int, keep, values) -> tuple:
        if keep(node):
            values.append(self.leaf_lo[node])
            return (self.label[node], [])
        return (self.label[node], [self._nested(c, keep, values) for c in self.children[node]])

    def truncate(self, levels: int) -> tuple[Taxonomy, list[int]]:
        """The tree down to a depth, whose frontier are the new leaves, and the new leaf of each old one."""
        starts: list[int] = []
        tree = Taxonomy.of(self.attr, self._nested(0, lambda n: self.depth[n] == levels or self.is_leaf(n), starts), None)
        return tree, [max(k for k, s in enumerate(starts) if s <= leaf) for leaf in range(self.n_leaves)]

    def regroup(self, fanouts: Iterable[int]) -> Taxonomy:
        """The same leaves under groups of the given numbers of leaves, widest outermost."""
        order = sorted(fanouts, reverse=True)

        def split(leaves, wide):
            wide = [w for w in wide if w < len(leaves)]
            if not wide:
                return [(self.label[self.leaf_nodes[x]], []) for x in leaves]
            groups = [leaves[i : i + wide[0]] for i in range(0, len(leaves), wide[0])]
            return [(self.label[self.leaf_nodes[g[0]]], []) if len(g) == 1 else (f"{self.label[self.leaf_nodes[g[0]]]}..{self.label[self.leaf_nodes[g[-1]]]}", split(g, wide[1:])) for g in groups]

        return Taxonomy.of(self.attr, (self.label[0], split(list(range(self.n_leaves)), order)), self.values)

    def rows(self) -> list[tuple]:
        return [(self.attr, i, p if p >= 0 else None, self.label[i], self.depth[i], self.leaf_lo[i], self.leaf_hi[i], self.leaves_under(i), self.is_leaf(i), self.cuts_below[i]) for i, p in enumerate(self.parent)]

    def to_df(self, spark: SparkSession) -> DataFrame:
        from decimal import Decimal

        return spark.createDataFrame([(*r[:-1], Decimal(r[-1])) for r in self.rows()], SCHEMA)


def find_cycles(edges: DataFrame, child: str = "child", parent: str = "parent") -> DataFrame:
    """Rows of an edge table whose parent is no child of any row: with one null-parent root there must be none."""
    known = edges.select(F.col(child).alias(parent))
    return edges.where(F.col(parent).isNotNull()).join(known, parent, "left_anti")
