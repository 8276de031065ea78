"""The experiment workloads on the given tables: a frame of one row a subject, and what its holder declares."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import partial

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import cells as C
from ..sources.tables import table
from ..spec import Attribute, ReleaseSpec, Thresholds
from ..taxonomy import Taxonomy


@dataclass(frozen=True)
class Workload:
    rows: DataFrame
    spec: ReleaseSpec

    def cells(self) -> DataFrame:
        return C.build(self.rows, self.spec)

    @property
    def trees(self) -> tuple[Taxonomy, ...]:
        return self.spec.trees

    def coded(self) -> Workload:
        """The same over its rows as ids, leaf codes, sensitive value and class, kept until `rows` are given free: joins and
        codes are made once for all that reads them. Rows that miss a value are left out, or an error, where cells are made."""
        qi = tuple(Attribute(a.tree, partial(F.col, n)) for a, n in zip(self.spec.qi, self.spec.names, strict=True))
        spec = replace(self.spec, qi=qi, sa=partial(F.col, "sa"), id=partial(F.col, "id"), cls=partial(F.col, "cls"))
        return Workload(C.codes(self.rows, self.spec).persist(), spec)

    def prefix(self, m: int) -> Workload:
        """The first m attributes only."""
        return replace(self, spec=replace(self.spec, qi=self.spec.qi[:m]))


def within(leaf: Column, size: int) -> Column:
    """A leaf number, null outside of the tree."""
    return F.when(leaf.between(0, size - 1), leaf.cast("int"))


def ranges(attr: str, lo: int, hi: int, widths: list[int], value: Column) -> Attribute:
    tree = Taxonomy.from_ranges(attr, lo, hi, widths)
    return Attribute(tree, lambda: within(value - lo, tree.n_leaves))


def listed(attr: str, groups: list[list[str]], value: Column) -> Attribute:
    """Leaves in the given order, in groups; a group of one hangs below the root."""
    nested = [(g[0], []) if len(g) == 1 else (f"{g[0]}..{g[-1]}", [(x, []) for x in g]) for g in groups]
    flat = [x for g in groups for x in g]
    keys, codes = F.array(*(F.lit(x) for x in flat)), F.array(*(F.lit(i) for i in range(len(flat))))
    return Attribute(Taxonomy.of(attr, ("any", nested), flat), lambda: F.try_element_at(F.map_from_arrays(keys, codes), value))


def nation_attribute(spark: SparkSession, sf_dir: str, attr: str, key: Column) -> Attribute:
    """nation below region; both tables are dimensions of fixed size, read whole."""
    nations = table(spark, sf_dir, "nation").join(F.broadcast(table(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    rows = sorted((r["r_name"], r["n_name"], r["n_nationkey"]) for r in nations.select("r_name", "n_name", "n_nationkey").collect())
    edges = [("any", None), *sorted({(r, "any") for r, _, _ in rows}), *((n, r) for r, n, _ in rows)]
    tree = Taxonomy.from_edges(edges, attr)
    at = {tree.label[n]: i for i, n in enumerate(tree.leaf_nodes)}
    by_key = F.map_from_arrays(F.array(*(F.lit(k) for _, _, k in rows)), F.array(*(F.lit(at[n]) for _, n, _ in rows)))
    return Attribute(tree, lambda: F.try_element_at(by_key, key.cast("int")))


def quarters(attr: str, when: Column, first_year: int = 1995, n: int = 27) -> Attribute:
    years = [[f"{first_year + q // 4}Q{q % 4 + 1}" for q in range(y * 4, min(n, y * 4 + 4))] for y in range(-(-n // 4))]
    tree = Taxonomy.of(attr, ("any", [(str(first_year + i), [(q, []) for q in y]) for i, y in enumerate(years)]))
    return Attribute(tree, lambda: within((F.year(when) - first_year) * 4 + F.quarter(when) - 1, n))


def quarters_of(attr: str, when: Column, years: list[int]) -> Attribute:
    """All quarters of these years, which may have gaps."""
    tree = Taxonomy.of(attr, ("any", [(str(y), [(f"{y}Q{q}", []) for q in range(1, 5)]) for y in years]))
    place = F.map_from_arrays(F.array(*(F.lit(y) for y in years)), F.array(*(F.lit(4 * i) for i in range(len(years)))))
    return Attribute(tree, lambda: (F.try_element_at(place, F.year(when)) + F.quarter(when) - 1).cast("int"))


HASH = 2654435761


def cust(spark: SparkSession, sf_dir: str) -> Workload:
    band = F.floor(F.col("c_acctbal") / 1000)
    par = ((F.col("c_nationkey") + band + 1) % 2 == 1) != (F.col("c_custkey") * HASH % 100 < 15)
    qi = (nation_attribute(spark, sf_dir, "nation", F.col("c_nationkey")), ranges("balance", -1, 9, [4, 2], band))
    rows = table(spark, sf_dir, "customer")
    return Workload(rows, ReleaseSpec(qi, lambda: F.col("c_mktsegment"), lambda: F.col("c_custkey"), lambda: par.cast("int")))


def ord_(spark: SparkSession, sf_dir: str, sensitive: str = "items", levels: int | None = None) -> Workload:
    """`levels` cuts the nation and quarter trees to so many levels below the root."""
    items = table(spark, sf_dir, "lineitem").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.count(F.lit(1)).alias("items"))
    rows = table(spark, sf_dir, "orders").join(items, "o_orderkey", "left")
    rows = rows.join(table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey", "c_mktsegment"), "o_custkey")
    band = F.floor(F.col("o_totalprice") / 10000)
    hi = (band >= 25) != (F.col("o_orderkey") * HASH % 100 < 15)
    qi = [
        nation_attribute(spark, sf_dir, "nation", F.col("c_nationkey")),
        quarters("quarter", F.col("o_orderdate")),
        ranges("price", 0, 49, [10], band),
        listed("segment", [[s] for s in ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")], F.col("c_mktsegment")),
        listed("status", [[s] for s in ("F", "O", "P")], F.col("o_orderstatus")),
    ]
    if levels is not None:
        qi[:2] = [truncated(a, levels) for a in qi[:2]]
    sa = (lambda: F.coalesce(F.col("items"), F.lit(0)).cast("int")) if sensitive == "items" else (lambda: F.col("o_orderpriority"))
    return Workload(rows, ReleaseSpec(tuple(qi), sa, lambda: F.col("o_orderkey"), lambda: hi.cast("int")))


def truncated(attribute: Attribute, levels: int) -> Attribute:
    tree, codes = attribute.tree.truncate(levels)
    lookup = F.array(*(F.lit(c) for c in codes))
    return Attribute(tree, lambda: F.element_at(lookup, attribute.leaf() + 1))


def percent(column: str) -> Column:
    return F.round(F.col(column) * 100).cast("int")


def line5(spark: SparkSession, sf_dir: str, quantity: tuple[int, ...] = (10,)) -> Workload:
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand", "p_type")
    # part grows with the data: the planner broadcasts it only below its size limit
    rows = table(spark, sf_dir, "lineitem").join(part, "l_partkey")
    qi = (
        ranges("quantity", 1, 50, list(quantity), F.col("l_quantity").cast("int")),
        ranges("discount", 0, 10, [6], percent("l_discount")),
        ranges("tax", 0, 8, [5], percent("l_tax")),
        ranges("linenumber", 1, 7, [4], F.col("l_linenumber")),
        listed("returnflag", [[x] for x in "ANR"], F.col("l_returnflag")),
    )
    number = F.col("l_orderkey") * 8 + F.col("l_linenumber")
    return Workload(rows, ReleaseSpec(qi, lambda: F.col("p_brand"), lambda: number, lambda: (F.col("l_linestatus") == "O").cast("int")))


def line7(spark: SparkSession, sf_dir: str, every_year: bool = False) -> Workload:
    """Rows shipped outside of 1995 to 2001 have no quarter and are left out, unless the tree has `every_year` that occurs."""
    base = line5(spark, sf_dir)
    years = set(range(1995, 2002))
    if every_year:
        years |= {r[0] for r in table(spark, sf_dir, "lineitem").select(F.year("l_shipdate")).distinct().collect() if r[0] is not None}
    supplier = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey")
    types = sorted(r[0] for r in table(spark, sf_dir, "part").select("p_type").distinct().collect())
    qi = (
        nation_attribute(spark, sf_dir, "nation", F.col("s_nationkey")),
        base.spec.qi[0],
        quarters_of("quarter", F.col("l_shipdate"), sorted(years)),
        *base.spec.qi[1:4],
        listed("type", [types[:3], types[3:]], F.col("p_type")),
    )
    return Workload(base.rows.join(supplier, "l_suppkey"), replace(base.spec, qi=qi))


def evt(spark: SparkSession, sf_dir: str, rows: DataFrame | None = None) -> Workload:
    rows = table(spark, sf_dir, "events") if rows is None else rows
    qi = (
        ranges("hour", 0, 23, [6], F.hour("ts")),
        ranges("weekday", 1, 7, [4], F.dayofweek("ts")),
        ranges("k", 0, 99, [20], F.get_json_object("props", "$.k").cast("int")),
    )
    return Workload(rows, ReleaseSpec(qi, lambda: F.col("event_type"), lambda: F.col("event_id"), lambda: (F.col("value") > 250).cast("int")))


def doc(spark: SparkSession, sf_dir: str) -> Workload:
    labels = table(spark, sf_dir, "labels")
    rows = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars").join(labels, "doc_id")
    sources = [f"src{k}" for k in range(20)]
    qi = (
        listed("lang", [["de", "en"], ["es", "fr"]], F.col("lang")),
        listed("source", [sources[k : k + 5] for k in range(0, 20, 5)], F.col("source")),
        ranges("length", 0, 16, [4], F.length(F.bin(F.greatest("n_chars", F.lit(1)))) - 1),
    )
    return Workload(rows, ReleaseSpec(qi, lambda: F.col("toxic"), lambda: F.col("doc_id"), lambda: F.col("quality")))


DOC_THRESHOLDS = Thresholds.custom({1: (1, 5), 0: (1, 1)})


def conv(spark: SparkSession, sf_dir: str) -> Workload:
    turns = table(spark, sf_dir, "conversations")
    roles = turns.groupBy("conv_id", "role").agg(F.count(F.lit(1)).alias("n")).groupBy("conv_id").agg(F.min_by("role", F.struct(-F.col("n"), "role")).alias("dominant"))
    rows = turns.groupBy("conv_id").agg(F.count(F.lit(1)).alias("turns"), F.avg(F.length("text")).alias("mean_length")).join(roles, "conv_id")
    qi = (ranges("turns", 2, 8, [4], F.col("turns")), ranges("length", 0, 19, [5], F.least(F.floor(F.col("mean_length") / 50), F.lit(19))))
    return Workload(rows, ReleaseSpec(qi, lambda: F.col("dominant"), lambda: F.col("conv_id")))


#: Ten rows: two small trees, and a sensitive value with three kinds.
TOY_ROWS = [
    (1, "Jr", "UK", "Asthma"), (2, "Sr", "France", "Cancer"), (3, "Jr", "France", "Flu"), (4, "Sr", "UK", "Flu"), (5, "Ba", "UK", "Asthma"),
    (6, "Ba", "USA", "Asthma"), (7, "Ba", "Canada", "Flu"), (8, "Grad", "USA", "Asthma"), (9, "Grad", "USA", "Cancer"), (10, "Grad", "Canada", "Cancer"),
]


def toy(spark: SparkSession, sf_dir: str = "") -> Workload:
    education = Taxonomy.of("education", ("AnyEdu", [("Sec", [("Jr", []), ("Sr", [])]), ("Uni", [("Ba", []), ("Grad", [])])]))
    country = Taxonomy.of("country", ("AnyCountry", [("Eu", [("UK", []), ("France", [])]), ("Am", [("USA", []), ("Canada", [])])]))

    def coded(tree: Taxonomy, value: Column) -> Attribute:
        names = [tree.label[n] for n in tree.leaf_nodes]
        lookup = F.map_from_arrays(F.array(*(F.lit(x) for x in names)), F.array(*(F.lit(i) for i in range(len(names)))))
        return Attribute(tree, lambda: F.try_element_at(lookup, value))

    rows = spark.createDataFrame(TOY_ROWS, "id int, edu string, land string, disease string")
    return Workload(rows, ReleaseSpec((coded(education, F.col("edu")), coded(country, F.col("land"))), lambda: F.col("disease"), lambda: F.col("id")))


WORKLOADS = {"cust": cust, "ord": ord_, "line5": line5, "line7": line7, "evt": evt, "doc": doc, "conv": conv, "toy": toy}
