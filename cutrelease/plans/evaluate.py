"""Measures on releases and experiments over the workloads: one row a setting."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines.others import anneal_many, full_domain_many, greedy_descend, mean_trace, relative_gap
from ..operators import cells as C
from ..operators.defences import amplify
from ..operators.publish import release
from ..search import parallel
from ..search.local import LocalTable, SearchResult, search_local
from ..spec import CLASSIFY, DISCERN, DROP_ALL, DROP_MINIMUM, LEGAL, LOSS, METRICS, NONE, SCHEMES, Thresholds, space_size
from . import workloads as W

RESULT = "experiment string, workload string, metric string, scheme string, setting string, cost double, examined long, before_best long, cells_touched long, space string, share double, seconds double, note string"


class Solver:
    """Searches over the cells of one workload, which are collected once if they are few enough."""

    def __init__(self, cells: DataFrame, trees):
        self.cells, self.trees, self.spark = cells.persist(), trees, cells.sparkSession
        self.table = LocalTable.of_few(self.cells, parallel.LOCAL_CELLS)
        self.sent = None

    def shared(self):
        """The table's broadcast, made once for all searches and lattices."""
        if self.sent is None:
            self.sent = self.spark.sparkContext.broadcast(self.table)
        return self.sent

    def best(self, asked: list[tuple[Thresholds, str, str]]) -> list[SearchResult]:
        """Of each (thresholds, scheme, metric); all are searched together."""
        if self.table is None:
            return [parallel.search_waves(self.cells, self.trees, *one) for one in asked]
        return parallel.search_many(self.spark, self.table, self.trees, [self.task(*one) for one in asked], sent=self.shared())

    def full_domain(self, asked: list[tuple[Thresholds, str, str]]) -> list[dict]:
        return full_domain_many(self.spark, self.table, self.trees, [self.task(*one) for one in asked], self.shared())

    def task(self, thresholds: Thresholds, scheme: str, metric: str):
        return self.table.task(self.trees, thresholds, scheme, metric)

    def counts(self) -> dict:
        """Rows of each sensitive value."""
        if self.table is None:
            return {r["sa"]: int(r["n"]) for r in self.cells.groupBy("sa").agg(F.sum("cnt").alias("n")).collect()}
        return self.table.frequencies()

    def done(self) -> None:
        self.cells.unpersist()
        if self.sent is not None:
            self.sent.unpersist()


def _row(experiment, workload, metric, scheme, setting, result, note=""):
    cost = None if result.cost is None else result.cost / (result.scale if metric == LOSS else 1)
    return (experiment, workload, metric, scheme, str(setting), cost, result.examined, result.examined_at_best, result.cells_touched, str(result.space), result.examined / result.space, result.elapsed, note if result.finished else note + " stopped")


def _table(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, RESULT)


def cost_by_parts(spark: SparkSession, work: W.Workload, name: str, parts=(2, 3, 4)) -> DataFrame:
    """Costs of all metrics and legal schemes as thresholds tighten, and the full-domain optimum beside NONE. Where no
    cut is allowed the cost is null and the note says so."""
    solver, rows = Solver(work.cells(), work.trees), []
    asked = [(n, metric, scheme) for n in parts for metric in METRICS for scheme in LEGAL[metric]]
    results = solver.best([(Thresholds.uniform(n), scheme, metric) for n, metric, scheme in asked])
    beside = [(n, metric) for n, metric, scheme in asked if scheme == NONE and solver.table is not None]
    lattices = dict(zip(beside, solver.full_domain([(Thresholds.uniform(n), NONE, metric) for n, metric in beside]), strict=True))
    for (n, metric, scheme), result in zip(asked, results, strict=True):
        note = "infeasible" if result.cost is None else ""
        if scheme == NONE and (n, metric) in lattices:
            lattice = lattices[n, metric]
            cost = None if lattice["cost"] is None else lattice["cost"] / (result.scale if metric == LOSS else 1)
            note += f" full-domain {cost} gap {relative_gap(lattice['cost'], result.cost)}"
        rows.append(_row("cost_by_parts", name, metric, scheme, n, result, note.strip()))
    solver.done()
    return _table(spark, rows)


def cost_by_frequency(spark: SparkSession, work: W.Workload, name: str, parts=(2, 3, 4), schemes=(NONE,)) -> DataFrame:
    """The same under thresholds that rise with a value's frequency, with the average in parts."""
    solver, rows = Solver(work.cells(), work.trees), []
    counts = solver.counts()
    scaled = {n: Thresholds.from_counts(counts, (1, n)) for n in parts}
    asked = [(n, metric, scheme) for n in parts for metric in METRICS for scheme in schemes]
    found = solver.best([(thresholds, scheme, metric) for n, metric, scheme in asked for thresholds in (Thresholds.uniform(n), scaled[n])])
    for (n, metric, scheme), a, b in zip(asked, found[::2], found[1::2], strict=True):
        average = float(1 / scaled[n].mean([v for v, _, _ in scaled[n].shares]))
        saved = None if not a.cost or b.cost is None else (a.cost - b.cost) / a.cost
        rows.append(_row("cost_by_frequency", name, metric, scheme, n, b, f"average parts {average:.2f} uniform cost {a.cost if metric != LOSS or a.cost is None else a.cost / a.scale} saved {saved}"))
    solver.done()
    return _table(spark, rows)


def ablation(spark: SparkSession, work: W.Workload, name: str, parts: int = 4) -> DataFrame:
    """DISCERN: all techniques, ascending order, no refresh of bounds; one task, so that effort compares."""
    solver, rows = Solver(work.cells(), work.trees), []
    ways = {"full": {}, "ascending": {"order": "asc"}, "no refresh": {"refresh": False}}
    for scheme in LEGAL[DISCERN]:
        for way, options in ways.items():
            rows.append(_row("ablation", name, DISCERN, scheme, way, search_local(solver.table, work.trees, solver.task(Thresholds.uniform(parts), scheme, DISCERN), **options)))
    solver.done()
    return _table(spark, rows)


def granularities(spark: SparkSession, sf_dir: str, schemes=LEGAL[DISCERN]) -> DataFrame:
    """Three sets of ranges of one attribute. They have the same leaves, so cells are made and collected once."""
    works = {widths: W.line5(spark, sf_dir, widths) for widths in ((10,), (25, 5), (20, 10, 5))}
    solver, rows = Solver(works[10,].cells(), works[10,].trees), []
    for widths, work in works.items():
        solver.trees = work.trees
        rows += [_row("granularities", "line5", DISCERN, scheme, widths, result) for scheme, result in zip(schemes, solver.best([(Thresholds.uniform(4), x, DISCERN) for x in schemes]), strict=True)]
    solver.done()
    return _table(spark, rows)


def by_attributes(spark: SparkSession, work: W.Workload, name: str, most: int, schemes=LEGAL[DISCERN]) -> DataFrame:
    """Growing prefixes of the attribute list."""
    rows, work = [], work.coded()
    for m in range(1, most + 1):
        part = work.prefix(m)
        solver = Solver(part.cells(), part.trees)
        rows += [_row("by_attributes", name, DISCERN, scheme, m, result) for scheme, result in zip(schemes, solver.best([(Thresholds.uniform(4), x, DISCERN) for x in schemes]), strict=True)]
        solver.done()
    work.rows.unpersist()
    return _table(spark, rows)


def by_rows(spark: SparkSession, work: W.Workload, name: str, alphas=(1, 2, 4, 8), schemes=LEGAL[DISCERN]) -> DataFrame:
    """Amplified data: variants of each row. DISCERN needs no classes, so cells are without."""
    rows = []
    sizes = [t.n_leaves for t in work.trees]
    coded = C.encode(work.rows, work.spec).persist()
    for alpha in alphas:
        more = amplify(coded, work.spec.names, sizes, alpha).groupBy(*work.spec.names, "sa", F.lit(0).alias("cls")).agg(F.count(F.lit(1)).alias("cnt"))
        solver = Solver(more, work.trees)
        rows += [_row("by_rows", name, DISCERN, scheme, alpha, result) for scheme, result in zip(schemes, solver.best([(Thresholds.uniform(4), x, DISCERN) for x in schemes]), strict=True)]
        solver.done()
    coded.unpersist()
    return _table(spark, rows)


def against_annealing(spark: SparkSession, work: W.Workload, name: str, parts: int = 5, seeds: int = 6, steps: int = 200) -> DataFrame:
    """Best costs and the time to them, LOSS under all schemes. Annealing's are means over its seeds; all costs are in
    units of the measure."""
    solver, rows = Solver(work.cells(), work.trees), []
    for scheme in SCHEMES:
        task = solver.task(Thresholds.uniform(parts), scheme, LOSS)
        exact = search_local(solver.table, work.trees, task)
        runs = anneal_many(spark, solver.table, work.trees, task, seeds, steps).groupBy("seed").agg(F.min("best_cost").alias("cost"), F.max("elapsed_s").alias("sec")).collect()
        costs = [r["cost"] for r in runs if r["cost"] is not None]
        greedy = greedy_descend(solver.table, work.trees, task)[0]
        note = "infeasible" if exact.cost is None else f"greedy {None if greedy is None else greedy / task.scale:.1f}"
        if costs:
            note += f"; annealing mean best {sum(costs) / len(costs) / task.scale:.1f}, {len(costs)} seeds, last gain after {sum(r['sec'] for r in runs) / len(runs):.2f} s, reached the optimum in {sum(c == exact.cost for c in costs)}"
        rows.append(_row("against_annealing", name, LOSS, scheme, parts, exact, note))
    solver.done()
    return _table(spark, rows)


def traces(spark: SparkSession, work: W.Workload, parts: int = 5, seeds: int = 6, steps: int = 200, step: float = 0.25, until: float = 5.0) -> DataFrame:
    """scheme, method, elapsed_s, mean_best (null before the first): our search beside the mean of annealing's seeds."""
    solver, out = Solver(work.cells(), work.trees), None
    for scheme in SCHEMES:
        task = solver.task(Thresholds.uniform(parts), scheme, LOSS)
        ours = spark.createDataFrame([(0, t, n, c) for t, n, c in search_local(solver.table, work.trees, task).trace], "seed long, elapsed_s double, examined long, best_cost long")
        for method, trace in (("exact", ours), ("annealing", anneal_many(spark, solver.table, work.trees, task, seeds, steps))):
            part = mean_trace(trace, step, until).select(F.lit(scheme).alias("scheme"), F.lit(method).alias("method"), "elapsed_s", (F.col("mean_best") / task.scale).alias("mean_best"))
            out = part if out is None else out.unionByName(part)
    return out


def counted(rows: DataFrame, labels: list[str]) -> DataFrame:
    """How many rows have each combination of labels and class: n."""
    return rows.groupBy(*labels, F.col("cls").cast("double").alias("label")).agg(F.count(F.lit(1)).cast("double").alias("n"))


def classification_error(train: DataFrame, test: DataFrame, labels: list[str], depth: int = 6, bins: int = 256, least: int = 8) -> float:
    """Error of an entropy decision tree on categories. It stands in for a gain-ratio tree with pruning, from which it
    differs in both.

    The tree learns from counts of equal rows as weights, which gives that of the rows themselves: categories are numbered
    by their rows, a node's least number of rows is a share of all rows' weight, and few different rows are dealt to
    more, since the learner takes no more bins than it has rows."""
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.evaluation import MulticlassClassificationEvaluator
    from pyspark.ml.feature import StringIndexerModel, VectorAssembler

    counts, tested = counted(train, labels).persist(), counted(test, labels)
    rows, different = counts.agg(F.sum("n"), F.count(F.lit(1))).first()
    pairs = counts.select(F.explode(F.array(*(F.struct(F.lit(k).alias("k"), F.col(c).cast("string").alias("name")) for k, c in enumerate(labels)))).alias("x"), "n")
    ranked = sorted((-r["n"], r["name"], r["k"]) for r in pairs.groupBy("x.k", "x.name").agg(F.sum("n").alias("n")).where("name IS NOT NULL").collect())
    names = [[name for _, name, j in ranked if j == k] for k in range(len(labels))]
    parts = F.least(F.col("n"), F.lit(bins if different < bins else 1)).cast("int")
    dealt = counts.withColumn("parts", parts).select(*labels, "label", F.explode(F.sequence(F.lit(1), "parts")).alias("i"), "parts", "n")
    dealt = dealt.select(*labels, "label", (F.floor(F.col("n") / F.col("parts")) + (F.col("i") <= F.col("n") % F.col("parts")).cast("int")).cast("double").alias("n"))
    index = StringIndexerModel.from_arrays_of_labels(names, labels, [f"i_{c}" for c in labels], handleInvalid="keep")
    vectors = VectorAssembler(inputCols=[f"i_{c}" for c in labels], outputCol="x")
    # a share of the weight between two numbers of rows; fewer rows than twice the least have no split
    grown = {"maxDepth": depth, "minWeightFractionPerNode": (least - 0.5) / rows} if rows >= 2 * least else {"maxDepth": 0}
    learner = DecisionTreeClassifier(featuresCol="x", labelCol="label", weightCol="n", impurity="entropy", maxBins=bins, **grown)
    model = learner.fit(vectors.transform(index.transform(dealt)))
    counts.unpersist()
    got = model.transform(vectors.transform(index.transform(tested)))
    return 1 - MulticlassClassificationEvaluator(labelCol="label", weightCol="n", metricName="accuracy").evaluate(got)


def two_thirds(ids: DataFrame) -> int:
    """The id at which the last third of the rows begins, in the order of their only column."""
    n = ids.count()
    after = ids.sort(ids.columns[0]).offset(2 * n // 3).limit(1).collect()
    return after[0][0] if after else 0


def classification(spark: SparkSession, work: W.Workload, split_at: int | None = None, parts=(2, 3, 4)) -> DataFrame:
    """setting, method, error, cost: of raw data, and of releases under the best CLASSIFY cut with DROP_MINIMUM, with NONE,
    and under the full-domain optimum. Trees learn from rows of ids below `split_at` (the first two thirds of the rows
    if not given) and are tested on the others."""
    names, work = [t.attr for t in work.trees], work.coded()
    raw = C.generalize(work.rows, work.spec, tuple(tuple(sorted(t.leaf_nodes)) for t in work.trees))
    split_at = two_thirds(raw.select("id")) if split_at is None else split_at
    rows = [("raw", "raw", classification_error(raw.where(F.col("id") < split_at), raw.where(F.col("id") >= split_at), names), None)]
    solver = Solver(work.cells(), work.trees)
    results = solver.best([(Thresholds.uniform(n), scheme, CLASSIFY) for n in parts for scheme in (DROP_MINIMUM, NONE)])
    lattices = solver.full_domain([(Thresholds.uniform(n), NONE, CLASSIFY) for n in parts])
    for k, n in enumerate(parts):
        thresholds = Thresholds.uniform(n)
        levels = lattices[k]["levels"]
        full = None if levels is None else tuple(t.level_cut(x) for t, x in zip(work.trees, levels, strict=True))
        best, none = results[2 * k : 2 * k + 2]
        for method, scheme, cost, cut in (("best", DROP_MINIMUM, best.cost, best.cut), ("no suppression", NONE, none.cost, none.cut), ("full-domain", NONE, lattices[k]["cost"], full)):
            if cut is None:
                rows.append((f"1/{n}", method, None, None))
                continue
            out = release(work.rows, work.spec, cut, solver.cells, thresholds, scheme)
            # a test row keeps its published labels; dropped ones are tested by their labels under the same cut
            test = C.generalize(work.rows, work.spec, cut).where(F.col("id") >= split_at)
            rows.append((f"1/{n}", method, classification_error(out.where(F.col("id") < split_at), test, names), cost))
    solver.done()
    work.rows.unpersist()
    return spark.createDataFrame(rows, "setting string, method string, error double, cost long")
