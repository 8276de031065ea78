"""Leaf codes, and the group table: counts by leaf codes, sensitive value and class.

All blocks of all cuts are unions of its rows, so one pass over the data serves every method."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import by_leaf
from ..spec import Cut, ReleaseSpec
from ..taxonomy import Taxonomy

CELL_COLUMNS = ("sa", "cls", "cnt")


def codes(df: DataFrame, spec: ReleaseSpec) -> DataFrame:
    """id, leaf_1.., sa, cls of every row, complete or not; a narrow projection, so that scans read the columns used only."""
    columns = [spec.id().alias("id"), *(a.leaf().cast("int").alias(n) for a, n in zip(spec.qi, spec.names, strict=True)), spec.sa().alias("sa"), spec.cls().cast("int").alias("cls")]
    return df.select(*columns)


def encode(df: DataFrame, spec: ReleaseSpec) -> DataFrame:
    """The codes of every complete row. With missing="error" a row with a missing value raises when it is met."""
    rows = codes(df, spec)
    needed = [*spec.names, "sa"]
    if spec.missing == "error":
        bad = F.greatest(*(F.col(c).isNull().cast("int") for c in needed)) > 0
        return rows.withColumn("sa", F.when(bad, F.raise_error(F.lit("a value is missing or not in its tree")).cast(rows.schema["sa"].dataType)).otherwise(F.col("sa")))
    return rows.dropna(subset=needed)


def build(df: DataFrame, spec: ReleaseSpec) -> DataFrame:
    """The group table; partial counts are made before the one shuffle."""
    return encode(df, spec).groupBy(*spec.names, "sa", "cls").agg(F.count(F.lit(1)).alias("cnt"))


def leaf_names(cells: DataFrame) -> list[str]:
    return [c for c in cells.columns if c.startswith("leaf_")]


def labelled(cells: DataFrame, trees: tuple[Taxonomy, ...], cut: Cut, prefix: str = "g") -> DataFrame:
    """Adds g_1..: the node of the cut above each leaf."""
    labels = {f"{prefix}_{k + 1}": by_leaf(t.leaf_labels(c), F.col(f"leaf_{k + 1}"), "int") for k, (t, c) in enumerate(zip(trees, cut, strict=True))}
    return cells.withColumns(labels)


def roll_up(cells: DataFrame, trees: tuple[Taxonomy, ...], cut: Cut) -> DataFrame:
    """Cells merged to the finest cut of a subtree: each leaf code becomes the first leaf below its label, so labels of
    coarser cuts stay right and nothing finer is needed below that node."""
    first = {f"leaf_{k + 1}": by_leaf([t.leaf_lo[n] for n in t.leaf_labels(c)], F.col(f"leaf_{k + 1}"), "int") for k, (t, c) in enumerate(zip(trees, cut, strict=True))}
    return cells.withColumns(first).groupBy(*first, "sa", "cls").agg(F.sum("cnt").alias("cnt"))


def occurrences(cells: DataFrame, trees: tuple[Taxonomy, ...]) -> dict[tuple[int, int], int]:
    """Rows below each node: leaf counts of all attributes come from one pass with grouping sets."""
    names = leaf_names(cells)
    sets = cells.groupingSets([[F.col(n)] for n in names], *(F.col(n) for n in names)).agg(F.sum("cnt").alias("n"), F.grouping_id().alias("gid"))
    by_leaf_count: list[dict[int, int]] = [{} for _ in names]
    for row in sets.collect():
        # bit k from the left is 0 for the attribute that is grouped by
        k = next(i for i in range(len(names)) if not row["gid"] >> (len(names) - 1 - i) & 1)
        by_leaf_count[k][row[k]] = row["n"]
    out = {}
    for a, t in enumerate(trees):
        for node in range(len(t.parent)):
            out[a, node] = sum(by_leaf_count[a].get(x, 0) for x in range(t.leaf_lo[node], t.leaf_hi[node] + 1))
    return out


def occurrences_df(cells: DataFrame, trees: tuple[Taxonomy, ...]) -> DataFrame:
    """attr, node_id, label, n for every node, by a range join of leaf counts with the nodes' leaf intervals."""
    spark = cells.sparkSession
    out = None
    for k, t in enumerate(trees):
        nodes = F.broadcast(t.to_df(spark).select("attr", "node_id", "label", "leaf_lo", "leaf_hi"))
        leaves = cells.groupBy(F.col(f"leaf_{k + 1}").alias("leaf")).agg(F.sum("cnt").alias("n"))
        part = leaves.join(nodes, F.col("leaf").between(F.col("leaf_lo"), F.col("leaf_hi"))).groupBy("attr", "node_id", "label").agg(F.sum("n").alias("n"))
        out = part if out is None else out.unionByName(part)
    return out


def generalize(df: DataFrame, spec: ReleaseSpec, cut: Cut, literal_leaves: int = 100_000) -> DataFrame:
    """id, sa, cls and the label of each attribute under its own name. Labels come from literal arrays in generated
    code; a tree of more leaves is joined as a table."""
    rows = encode(df, spec)
    for name, attribute, nodes in zip(spec.names, spec.qi, cut, strict=True):
        tree = attribute.tree
        labels = [tree.label[n] for n in tree.leaf_labels(nodes)]
        if tree.n_leaves <= literal_leaves:
            rows = rows.withColumn(tree.attr, by_leaf(labels, F.col(name), "string"))
        else:
            table = df.sparkSession.createDataFrame(list(enumerate(labels)), f"{name} int, {tree.attr} string")
            rows = rows.join(table, name)
    return rows.select("id", *(t.attr for t in spec.trees), "sa", "cls")
