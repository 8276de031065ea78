"""Registered queries: each takes (spark, sf_dir) and gives a frame. `oracle.py` has their SQL."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines.brute import cut_costs
from ..baselines.others import anneal_many, full_domain_search, mean_trace, median_regions
from ..functions.columns import by_leaf, kept_total
from ..operators import blocks as B
from ..operators import bounds as L
from ..operators import cells as C
from ..operators import publish as P
from ..operators.defences import amplify, perturb, pick_random
from ..search.local import LocalTable, search_local
from ..search.parallel import search, search_parallel, search_waves
from ..sources.tables import event_stream, work_folder
from ..spec import CLASSIFY, DISCERN, DROP_ALL, DROP_MINIMUM, LEGAL, LOSS, METRICS, NONE, SCHEMES, Cut, Thresholds, cuts_df, leaf_cut, space_size
from ..streaming.windows import WindowReleases, window_cells
from . import evaluate as V
from . import workloads as W

QUARTER, THIRD = Thresholds.uniform(4), Thresholds.uniform(3)


def fixed(work: W.Workload) -> Cut:
    """Regions, and balance ranges of two: the cut that single-cut queries use on CUST."""
    return (work.trees[0].level_cut(1), work.trees[1].level_cut(2))


def named(df: DataFrame, work: W.Workload) -> DataFrame:
    """g_1.. as labels under the attributes' names."""
    labels = {t.attr: by_leaf(list(t.label), F.col(f"g_{k + 1}"), "string") for k, t in enumerate(work.trees)}
    return df.select(*(c.alias(n) for n, c in labels.items()), *(c for c in df.columns if not c.startswith("g_")))


def as_long(df: DataFrame) -> DataFrame:
    """Sums as bigint, which they fit at test scale."""
    return df.select(*(F.col(c).cast("long").alias(c) if t.startswith("decimal") else F.col(c) for c, t in df.dtypes))


# --- cells, trees, cuts ------------------------------------------------------------------------------------------


def cells_named(make: Callable, spark: SparkSession, sf_dir: str) -> DataFrame:
    work = make(spark, sf_dir)
    cells = work.cells()
    labels = [by_leaf([t.label[n] for n in t.leaf_nodes], F.col(f"leaf_{k + 1}"), "string").alias(t.attr) for k, t in enumerate(work.trees)]
    return cells.select(*labels, "sa", "cls", "cnt")


def occurrences_cust(spark, sf_dir):
    work = W.cust(spark, sf_dir)
    return C.occurrences_df(work.cells(), work.trees).select("attr", "label", "n")


def cut_counts(spark, sf_dir):
    rows = [(n, str(space_size(f(spark, sf_dir).trees))) for n, f in W.WORKLOADS.items()]
    return spark.createDataFrame(rows, "workload string, n_cuts string")


def cut_list_cust(spark, sf_dir):
    """Number of nodes of every cut, from the enumeration."""
    cuts = cuts_df(spark, W.cust(spark, sf_dir).trees)
    return cuts.groupBy(F.size("nodes").cast("long").alias("n_nodes")).agg(F.count(F.lit(1)).alias("n_cuts"))


def generalize_cust(spark, sf_dir):
    work = W.cust(spark, sf_dir)
    return C.generalize(work.rows, work.spec, fixed(work))


def roll_up_cust(spark, sf_dir):
    work = W.cust(spark, sf_dir)
    rolled = C.labelled(C.roll_up(work.cells(), work.trees, fixed(work)), work.trees, fixed(work))
    return named(rolled.groupBy("g_1", "g_2", "sa", "cls").agg(F.sum("cnt").alias("cnt")), work)


def grouping_sets_ord(spark, sf_dir):
    work = W.ord_(spark, sf_dir)
    cells = work.cells()
    names = C.leaf_names(cells)
    rows = cells.groupingSets([[F.col(n)] for n in names], *(F.col(n) for n in names)).agg(F.sum("cnt").alias("n"))
    label = F.coalesce(*(by_leaf([t.label[x] for x in t.leaf_nodes], F.col(n), "string") for t, n in zip(work.trees, names, strict=True)))
    attr = F.coalesce(*(F.when(F.col(n).isNotNull(), F.lit(t.attr)) for t, n in zip(work.trees, names, strict=True)))
    return rows.select(attr.alias("attr"), label.alias("label"), "n")


def range_lookup_balance(spark, sf_dir):
    work = W.cust(spark, sf_dir)
    nodes = F.broadcast(work.trees[1].to_df(spark))
    rows = C.encode(work.rows, work.spec).join(nodes, F.col("leaf_2").between(F.col("leaf_lo"), F.col("leaf_hi")))
    return rows.groupBy("label", F.col("depth").cast("long").alias("depth")).agg(F.count(F.lit(1)).alias("n"))


# --- privacy ------------------------------------------------------------------------------------------------------


def block_sizes_cust(spark, sf_dir):
    work = W.cust(spark, sf_dir)
    return named(B.blocks(work.cells(), work.trees, fixed(work), QUARTER).select("g_1", "g_2", "n"), work)


def confidence_cust(spark, sf_dir):
    work = W.cust(spark, sf_dir)
    return named(B.confidence(work.cells(), work.trees, fixed(work)), work)


def violations_uniform_cust(spark, sf_dir):
    work = W.cust(spark, sf_dir)
    return named(B.violations(work.cells(), work.trees, fixed(work), QUARTER), work)


def thresholds_by_frequency_ord(spark, sf_dir):
    cells = W.ord_(spark, sf_dir).cells()
    scaled = Thresholds.by_frequency(cells, (1, 4))
    return scaled.to_df(spark, [v for v, _, _ in scaled.shares]).select(F.col("sa").cast("long").alias("sa"), "num", "den")


def violations_by_frequency_ord(spark, sf_dir):
    work = W.ord_(spark, sf_dir)
    cells = work.cells()
    cut = (work.trees[0].level_cut(1), work.trees[1].level_cut(1), *((0,) for _ in work.trees[2:]))
    rows = named(B.violations(cells, work.trees, cut, Thresholds.by_frequency(cells, (1, 12))), work)
    return rows.select("nation", "quarter", F.col("sa").cast("long").alias("sa"), "n_i", "n")


def min_removals_cust(recursive: bool, spark, sf_dir):
    work = W.cust(spark, sf_dir)
    return named(B.removals(work.cells(), work.trees, fixed(work), QUARTER, recursive), work)


def kept_closed_form_cust(spark, sf_dir):
    """The closed form of kept rows, in expressions alone."""
    work = W.cust(spark, sf_dir)
    rows = B.blocks(work.cells(), work.trees, fixed(work), QUARTER)
    return named(rows.select("g_1", "g_2", "n", kept_total(F.transform("hist", lambda h: F.struct(h["n"].alias("n"), h["num"].alias("num"), h["den"].alias("den")))).alias("kept")), work)


def suppress_cust(scheme: str, spark, sf_dir):
    work = W.cust(spark, sf_dir)
    done = B.suppressed(B.blocks(work.cells(), work.trees, fixed(work), QUARTER), scheme)
    gone = F.col("n") - F.aggregate("left", F.lit(0).cast("long"), lambda a, x: a + x)
    return named(done.select("g_1", "g_2", "n", gone.alias("n_suppressed")), work)


def published_cust(scheme: str, spark, sf_dir):
    work = W.cust(spark, sf_dir)
    return P.release(work.rows, work.spec, fixed(work), work.cells(), QUARTER, scheme)


def release_check_cust(spark, sf_dir):
    """Violations left in each release; only NONE may have some."""
    work = W.cust(spark, sf_dir)
    out = None
    for scheme in SCHEMES:
        left = P.check_release(published_cust(scheme, spark, sf_dir), [t.attr for t in work.trees], QUARTER).agg(F.count(F.lit(1)).alias("n_violations"))
        row = left.select(F.lit(scheme).alias("scheme"), "n_violations")
        out = row if out is None else out.unionByName(row)
    return out


def residual_risk_cust(spark, sf_dir):
    work = W.cust(spark, sf_dir)
    return named(B.residual_risk(work.cells(), work.trees, fixed(work), QUARTER), work)


def exclusive_labels_cust(spark, sf_dir):
    """Overlapping pairs among published labels: none under a cut; boxes of a multi-dimensional split have some."""
    work = W.cust(spark, sf_dir)
    out = published_cust(DROP_ALL, spark, sf_dir)
    parts = [P.overlapping_labels(out, t).agg(F.count(F.lit(1)).alias("n_overlaps")).select(F.lit(t.attr).alias("attr"), "n_overlaps") for t in work.trees]
    return parts[0].unionByName(parts[1])


def overlapping_boxes_cust(spark, sf_dir):
    work = W.cust(spark, sf_dir)
    boxes = median_regions(work.cells(), work.trees, 40)
    rows = [(i, k, lo, hi, int(n)) for i, (box, n) in enumerate(boxes) for k, (lo, hi) in enumerate(box)]
    return spark.createDataFrame(rows, "box int, attribute int, lo int, hi int, n long")


def deleted_rows_except_cust(spark, sf_dir):
    work = W.cust(spark, sf_dir)
    return P.dropped_rows(work.rows, work.spec, published_cust(DROP_MINIMUM, spark, sf_dir))


def common_blocks_cust(spark, sf_dir):
    """Labels that two releases have in common."""
    one, two = (published_cust(scheme, spark, sf_dir).select("nation", "balance") for scheme in (DROP_MINIMUM, DROP_ALL))
    return one.intersect(two)


def random_pick_cust(spark, sf_dir):
    """Releases under a random one of the five cheapest cuts, by seed: place of the cut, its cost, violations left."""
    work = W.cust(spark, sf_dir)
    cells = work.cells().cache()
    top = search(cells, work.trees, THIRD, DROP_MINIMUM, LOSS, top_h=5).top
    out = None
    for seed in range(4):
        cost, cut = pick_random(top, seed)
        left = P.check_release(P.release(work.rows, work.spec, cut, cells, THIRD, DROP_MINIMUM), [t.attr for t in work.trees], THIRD)
        row = left.agg(F.count(F.lit(1)).alias("n_violations")).select(F.lit(seed).alias("seed"), F.lit(top.index((cost, cut)) + 1).alias("place"), F.lit(cost).alias("cost"), "n_violations")
        out = row if out is None else out.unionByName(row)
    return out


def quota_window_ord(spark, sf_dir):
    """Three rows of each priority and year, greatest class and id first: salted ranking against a plain window."""
    work = W.ord_(spark, sf_dir, "priority")
    rows = C.encode(work.rows, work.spec).withColumn("year", F.floor(F.col("leaf_2") / 4)).withColumn("quota", F.lit(3))
    kept = P.first_by_order(rows, ["year", "sa"], [F.lit(0), F.col("cls"), F.col("id")], F.col("quota"), 16)
    return kept.select("id", "year", "sa", F.col("cls").cast("long").alias("cls"))


# --- costs, bounds, search ----------------------------------------------------------------------------------------


def cost_cust(metric: str, scheme: str, spark, sf_dir):
    work = W.cust(spark, sf_dir)
    return as_long(B.cost(work.cells(), work.trees, fixed(work), QUARTER, scheme, metric))


def cost_classify_ord(scheme: str, spark, sf_dir):
    work = W.ord_(spark, sf_dir, "priority")
    cut = (work.trees[0].level_cut(1), work.trees[1].level_cut(1), work.trees[2].level_cut(1), (0,), (0,))
    return as_long(B.cost(work.cells(), work.trees, cut, QUARTER, scheme, CLASSIFY))


def bound_cust(kind: str, spark, sf_dir):
    """Bounds of the blocks of a node whose regions are locked and whose balance is open, so the finest cut has regions
    and single balances."""
    work = W.cust(spark, sf_dir)
    cells, trees = work.cells(), work.trees
    cut, finest = fixed(work), (trees[0].level_cut(1), leaf_cut(trees)[1])
    if kind == "generic":
        out = L.bound_generic(cells, trees, cut, finest, QUARTER, DROP_ALL, LOSS)
    elif kind == "blank":
        out = L.bound_blank(cells, trees, cut, finest, QUARTER)
    elif kind == "none":
        out = L.bound_none(cells, trees, cut, finest, QUARTER, DISCERN)
    elif kind == "safe_discern":
        out = L.bound_safe(cells, trees, cut, finest, QUARTER, int(cells.agg(F.sum("cnt")).first()[0] or 0))
    else:
        out = L.bound_drop_sorted(cells, trees, cut, finest, QUARTER, DROP_MINIMUM, LOSS)
    return as_long(named(out, work))


def optimum(make: Callable, thresholds: Thresholds, metric: str, scheme: str, spark, sf_dir):
    """Cost of the best cut, by the back-end that the number of cells asks for; LOSS in whole numbers of 1/scale. No row
    if no cut is allowed."""
    work = make(spark, sf_dir)
    result = search(work.cells().cache(), work.trees, thresholds, scheme, metric)
    return spark.createDataFrame([] if result.cost is None else [(result.cost,)], "cost long")


def cost_table_cust(spark, sf_dir):
    """The optimum by parts, metric and scheme."""
    work = W.cust(spark, sf_dir)
    table, rows = LocalTable.of_cells(work.cells()), []
    for parts in (2, 3, 4):
        for metric in (LOSS, DISCERN):
            for scheme in LEGAL[metric]:
                rows.append((parts, metric, scheme, search_local(table, work.trees, table.task(work.trees, Thresholds.uniform(parts), scheme, metric)).cost))
    return spark.createDataFrame(rows, "parts long, metric string, scheme string, cost long")


def attributes_costs_line7(spark, sf_dir):
    """DISCERN for one and two attributes."""
    work, rows = W.line7(spark, sf_dir), []
    for m in (1, 2):
        part = work.prefix(m)
        cells = part.cells().cache()
        rows += [(m, scheme, search(cells, part.trees, QUARTER, scheme, DISCERN).cost) for scheme in (NONE, DROP_ALL)]
        cells.unpersist()
    return spark.createDataFrame(rows, "m long, scheme string, cost long")


def brute_cust(metric: str, scheme: str, spark, sf_dir):
    """The ten cheapest costs of all cuts, from the plan that tries them all."""
    work = W.cust(spark, sf_dir)
    return cut_costs(work.cells(), work.trees, THIRD, scheme, metric).orderBy("total").limit(10).select(F.col("total").cast("long").alias("cost"))


def backends_cust(spark, sf_dir):
    """The optimum by each back-end."""
    work = W.cust(spark, sf_dir)
    cells = work.cells().cache()
    table = LocalTable.of_cells(cells)
    task = table.task(work.trees, THIRD, NONE, DISCERN)
    rows = [
        ("local", search_local(table, work.trees, task).cost),
        ("parallel", search_parallel(spark, table, work.trees, task, tasks=24).cost),
        ("wave", search_waves(cells, work.trees, THIRD, NONE, DISCERN).cost),
    ]
    cells.unpersist()
    return spark.createDataFrame(rows, "backend string, cost long")


def full_domain_cust(spark, sf_dir):
    work = W.cust(spark, sf_dir)
    table, rows = LocalTable.of_cells(work.cells()), []
    for parts in (2, 3, 4):
        for metric in (LOSS, DISCERN):
            got = full_domain_search(table, work.trees, table.task(work.trees, Thresholds.uniform(parts), NONE, metric))
            if got["cost"] is not None:
                rows.append((parts, metric, got["cost"], got["n_allowed"]))
    return spark.createDataFrame(rows, "parts long, metric string, cost long, n_allowed long")


def gap_full_domain_cust(spark, sf_dir):
    """Excess of the full-domain optimum over ours, in thousandths of ours, rounded down."""
    work = W.cust(spark, sf_dir)
    table, rows = LocalTable.of_cells(work.cells()), []
    for parts in (2, 3, 4):
        for metric in METRICS:
            task = table.task(work.trees, Thresholds.uniform(parts), NONE, metric)
            ours, lattice = search_local(table, work.trees, task).cost, full_domain_search(table, work.trees, task)["cost"]
            rows.append((parts, metric, ours, lattice, None if lattice is None or not ours else (lattice - ours) * 1000 // ours))
    return spark.createDataFrame(rows, "parts long, metric string, ours long, lattice long, gap long")


def top_h_cust(scheme: str, spark, sf_dir):
    work = W.cust(spark, sf_dir)
    table = LocalTable.of_cells(work.cells())
    result = search_local(table, work.trees, table.task(work.trees, THIRD, scheme, LOSS), top_h=5)
    return spark.createDataFrame([(i + 1, c) for i, (c, _) in enumerate(result.top)], "place long, cost long")


def search_accounting_cust(spark, sf_dir):
    """examined + pruned cuts make the space, for all metrics and schemes."""
    work = W.cust(spark, sf_dir)
    table, rows = LocalTable.of_cells(work.cells()), []
    for metric in METRICS:
        for scheme in LEGAL[metric]:
            r = search_local(table, work.trees, table.task(work.trees, THIRD, scheme, metric))
            rows.append((metric, scheme, r.examined + r.pruned))
    return spark.createDataFrame(rows, "metric string, scheme string, n_cuts long")


def amplify_counts_line5(spark, sf_dir):
    work = W.line5(spark, sf_dir)
    more = amplify(C.encode(work.rows, work.spec), work.spec.names, [t.n_leaves for t in work.trees], 3)
    return more.groupBy(F.col("variant").cast("long").alias("variant"), "sa").agg(F.count(F.lit(1)).alias("n"))


# --- rows only ----------------------------------------------------------------------------------------------------


def anneal_line5(spark, sf_dir):
    work = W.line5(spark, sf_dir)
    table = LocalTable.of_cells(work.cells())
    return anneal_many(spark, table, work.trees, table.task(work.trees, Thresholds.uniform(5), DROP_MINIMUM, LOSS), steps=200)


def anneal_mean_line5(spark, sf_dir):
    return mean_trace(anneal_line5(spark, sf_dir), 0.5, 5.0)


def trace_line5(spark, sf_dir):
    work = W.line5(spark, sf_dir)
    table = LocalTable.of_cells(work.cells())
    return search_local(table, work.trees, table.task(work.trees, Thresholds.uniform(5), DROP_MINIMUM, LOSS)).trace_df(spark, "line5")


def perturbed_cust(spark, sf_dir):
    work = W.cust(spark, sf_dir)
    return perturb(work.rows, work.spec, fixed(work), QUARTER, DROP_MINIMUM, p_roll=1.0, p_drop=0.02, seed=11)[0]


def fpgrowth_cust(spark, sf_dir):
    """Frequent pairs of published values."""
    from pyspark.ml.fpm import FPGrowth

    out = published_cust(DROP_MINIMUM, spark, sf_dir)
    baskets = out.select(F.array(F.concat(F.lit("nation="), "nation"), F.concat(F.lit("balance="), "balance"), F.concat(F.lit("sa="), "sa")).alias("items"))
    sets = FPGrowth(itemsCol="items", minSupport=0.03).fit(baskets).freqItemsets.where(F.size("items") == 2)
    return sets.select(F.array_join(F.array_sort("items"), "|").alias("pair"), F.col("freq").alias("n"))


def stream_cells_evt(spark, sf_dir):
    """Cells of weekly windows through the batch form of the streaming plan."""
    events = W.table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return window_cells(events, by=F.col("sa")).select(F.date_format("window_start", "yyyy-MM-dd").alias("day"), "sa", "cnt")


def stream_release_evt(spark, sf_dir):
    """A real stream, released week by week as the watermark closes the weeks, and at its end."""
    folder = work_folder(spark, "releases")
    done = WindowReleases(spark, folder, THIRD, NONE, LOSS, "7 days", "30 days").run(event_stream(spark, sf_dir), close=True)
    return done.select(F.date_format("window_start", "yyyy-MM-dd").alias("day"), "status", "n_rows", F.col("cost").cast("long").alias("cost"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """CUST released under the cut of least loss, no segment above a third of a block."""
    work = W.cust(spark, sf_dir)
    cells = work.cells()
    result = search(cells, work.trees, THIRD, DROP_MINIMUM, LOSS)
    return P.release(work.rows, work.spec, result.cut, cells, THIRD, DROP_MINIMUM)


def _queries() -> dict[str, Callable]:
    out: dict[str, Callable] = {
        "cells_cust": partial(cells_named, W.cust), "cells_ord": partial(cells_named, W.ord_), "cells_line5": partial(cells_named, W.line5), "cells_line7": partial(cells_named, W.line7),
        "cells_evt": partial(cells_named, W.evt), "cells_doc": partial(cells_named, W.doc), "cells_conv": partial(cells_named, W.conv),
        "occurrences_cust": occurrences_cust, "cut_counts": cut_counts, "cut_list_cust": cut_list_cust, "generalize_cust": generalize_cust, "roll_up_finest_cust": roll_up_cust,
        "grouping_sets_ord": grouping_sets_ord, "range_lookup_balance": range_lookup_balance, "block_sizes_cust": block_sizes_cust, "confidence_cust": confidence_cust,
        "violations_uniform_cust": violations_uniform_cust, "thresholds_by_frequency_ord": thresholds_by_frequency_ord, "violations_by_frequency_ord": violations_by_frequency_ord,
        "min_removals_cust": partial(min_removals_cust, False), "min_removals_recursive_cust": partial(min_removals_cust, True), "kept_closed_form_cust": kept_closed_form_cust,
        "release_check_cust": release_check_cust, "residual_risk_cust": residual_risk_cust, "exclusive_labels_cust": exclusive_labels_cust, "overlapping_boxes_cust": overlapping_boxes_cust,
        "deleted_rows_except_cust": deleted_rows_except_cust, "common_blocks_cust": common_blocks_cust, "random_pick_cust": random_pick_cust, "quota_window_ord": quota_window_ord, "backends_cust": backends_cust, "full_domain_cust": full_domain_cust,
        "gap_full_domain_cust": gap_full_domain_cust, "cost_table_cust": cost_table_cust, "attributes_costs_line7": attributes_costs_line7, "search_accounting_cust": search_accounting_cust, "amplify_counts_line5": amplify_counts_line5, "anneal_line5": anneal_line5,
        "anneal_mean_line5": anneal_mean_line5, "trace_line5": trace_line5, "perturbed_cust": perturbed_cust, "fpgrowth_cust": fpgrowth_cust, "stream_cells_evt": stream_cells_evt, "stream_release_evt": stream_release_evt,
    }
    for scheme in SCHEMES:
        low = scheme.lower()
        out[f"suppress_{low}_cust"] = partial(suppress_cust, scheme)
        out[f"published_{low}_cust"] = partial(published_cust, scheme)
    for metric in METRICS:
        for scheme in LEGAL[metric]:
            out[f"cost_{metric.lower()}_{scheme.lower()}_cust"] = partial(cost_cust, metric, scheme)
            out[f"brute_{metric.lower()}_{scheme.lower()}_cust"] = partial(brute_cust, metric, scheme)
            for parts in (2, 3, 4):
                out[f"optimum_{metric.lower()}_{scheme.lower()}_cust_l{parts}"] = partial(optimum, W.cust, Thresholds.uniform(parts), metric, scheme)
    for scheme in LEGAL[CLASSIFY]:
        out[f"cost_classify_{scheme.lower()}_ord"] = partial(cost_classify_ord, scheme)
    for kind in ("generic", "blank", "drop_sorted", "none", "safe_discern"):
        out[f"bound_{kind}_cust"] = partial(bound_cust, kind)
    for scheme in (NONE, DROP_MINIMUM):
        out[f"top_h_{scheme.lower()}_cust"] = partial(top_h_cust, scheme)
    for metric in (LOSS, DISCERN):
        out[f"optimum_doc_{metric.lower()}_custom"] = partial(optimum, W.doc, W.DOC_THRESHOLDS, metric, DROP_ALL)
        out[f"optimum_evt_{metric.lower()}"] = partial(optimum, W.evt, THIRD, metric, NONE)
    out["ablation_ord"] = lambda s, d: V.ablation(s, W.ord_(s, d, "priority", 1), "ord")
    out["granularities_line5"] = lambda s, d: V.granularities(s, d)
    out["attributes_line7"] = lambda s, d: V.by_attributes(s, W.line7(s, d), "line7", 7, (NONE, DROP_ALL))
    out["rows_cust"] = lambda s, d: V.by_rows(s, W.cust(s, d), "cust")
    out["rows_line7"] = lambda s, d: V.by_rows(s, W.line7(s, d, every_year=True), "line7", (1, 2, 4), (NONE, DROP_ALL))
    out["cost_by_parts_cust"] = lambda s, d: V.cost_by_parts(s, W.cust(s, d), "cust")
    out["cost_by_parts_ord"] = lambda s, d: V.cost_by_parts(s, W.ord_(s, d, "priority"), "ord")
    out["cost_by_parts_line5"] = lambda s, d: V.cost_by_parts(s, W.line5(s, d), "line5", (2, 3, 4, 5, 6))
    out["cost_by_frequency_ord"] = lambda s, d: V.cost_by_frequency(s, W.ord_(s, d, "items"), "ord")
    out["against_annealing_line5"] = lambda s, d: V.against_annealing(s, W.line5(s, d), "line5")
    out["traces_line5"] = lambda s, d: V.traces(s, W.line5(s, d))
    out["classification_ord"] = lambda s, d: V.classification(s, W.ord_(s, d, "priority"))
    out["classification_cust"] = lambda s, d: V.classification(s, W.cust(s, d))
    return out


QUERIES = _queries()
