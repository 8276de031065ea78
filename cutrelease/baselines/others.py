"""Full-domain lattice search, annealing, greedy descent, and a multi-dimensional split."""

from __future__ import annotations

import math
import random
import time
from functools import reduce
from itertools import product

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..search.local import LocalTable, SearchResult, cut_cost
from ..search.measures import Task
from ..spec import NONE, Cut, space_size
from ..taxonomy import Taxonomy


def level_vectors(trees: tuple[Taxonomy, ...]) -> list[tuple[int, ...]]:
    return list(product(*(range(t.height() + 1) for t in trees)))


def full_domain_search(table: LocalTable, trees: tuple[Taxonomy, ...], task: Task) -> dict:
    """One depth for each attribute, no suppression. A vector coarser than an allowed one is allowed, so vectors are
    tried from fine to coarse and what lies above an allowed one isn't tested; the optimum is then among the minimal
    allowed ones, since both costs grow upwards. Branches that end above a depth keep their leaf."""
    assert task.scheme == NONE
    allowed: dict[tuple[int, ...], bool] = {}
    minimal, tested = [], 0
    for levels in sorted(level_vectors(trees), key=lambda v: -sum(v)):
        finer = [tuple(x + (k == i) for k, x in enumerate(levels)) for i in range(len(levels)) if levels[i] < trees[i].height()]
        if any(allowed[f] for f in finer):
            allowed[levels] = True
            continue
        tested += 1
        cost, _ = cut_cost(table, trees, tuple(t.level_cut(x) for t, x in zip(trees, levels, strict=True)), task)
        allowed[levels] = cost is not None
        if cost is not None:
            minimal.append((cost, levels))
    best = min(minimal, default=(None, None))
    return {"cost": best[0], "levels": best[1], "n_allowed": sum(allowed.values()), "n_vectors": len(allowed), "n_tested": tested, "minimal": minimal}


def full_domain_many(spark, table: LocalTable, trees: tuple[Taxonomy, ...], tasks: list[Task], sent=None) -> list[dict]:
    """The lattices of several tasks, each searched by a Spark task over broadcast cells; `sent` is the table's broadcast,
    if it has one already."""
    if not tasks:
        return []
    held = spark.sparkContext.broadcast(table) if sent is None else sent

    def work(j: int) -> dict:
        return full_domain_search(held.value, trees, tasks[j])

    return spark.sparkContext.parallelize(range(len(tasks)), len(tasks)).map(work).collect()


def neighbours(cut: Cut, trees: tuple[Taxonomy, ...]) -> list[Cut]:
    """Cuts one step away: one value specialized, or one full set of siblings merged."""
    out = []
    for a, (nodes, t) in enumerate(zip(cut, trees, strict=True)):
        have = set(nodes)
        changed = [tuple(sorted((have - {n}) | set(t.children[n]))) for n in nodes if t.children[n]]
        parents = {t.parent[n] for n in nodes if t.parent[n] >= 0}
        changed += [tuple(sorted((have - set(t.children[p])) | {p})) for p in sorted(parents) if have >= set(t.children[p])]
        out += [tuple(c if k == a else nodes_k for k, nodes_k in enumerate(cut)) for c in changed]
    return out


def anneal(table: LocalTable, trees: tuple[Taxonomy, ...], task: Task, seed: int, steps: int = 400, temp0: float = 0.05, alpha: float = 0.985) -> SearchResult:
    """Random moves; uphill ones with probability exp(-increase / temperature), which cools by a constant factor. The
    temperature starts as a share of the first cost. Violating cuts of NONE are never entered."""
    dice = random.Random(seed)
    began = time.monotonic()
    now: Cut = tuple((0,) for _ in trees)
    cost = cut_cost(table, trees, now, task)[0]
    space = space_size(trees)
    if cost is None:
        return SearchResult(None, None, 1, 0, space, 0, 0.0, True, scale=task.scale)
    # a random legal start: a few free moves from the root
    for _ in range(dice.randrange(4 * len(trees))):
        move = dice.choice(neighbours(now, trees) or [now])
        c = cut_cost(table, trees, move, task)[0]
        if c is not None:
            now, cost = move, c
    best, best_cut = cost, now
    temp = temp0 * max(cost, 1)
    trace, examined = [(time.monotonic() - began, 1, cost)], 1
    for _ in range(steps):
        options = neighbours(now, trees)
        if not options:
            break
        move = dice.choice(options)
        c = cut_cost(table, trees, move, task)[0]
        examined += 1
        if c is not None and (c <= cost or dice.random() < math.exp(-(c - cost) / max(temp, 1e-9))):
            now, cost = move, c
            if c < best:
                best, best_cut = c, move
                trace.append((time.monotonic() - began, examined, c))
        temp *= alpha
    return SearchResult(best, best_cut, examined, 0, space, 0, time.monotonic() - began, True, trace, [(best, best_cut)], scale=task.scale)


def anneal_many(spark, table: LocalTable, trees: tuple[Taxonomy, ...], task: Task, seeds: int = 6, steps: int = 400) -> DataFrame:
    """seed, elapsed_s, examined, best_cost: traces of several seeds, each a task over broadcast cells."""
    shared = spark.sparkContext.broadcast((table, trees, task))

    def work(pdf: pd.DataFrame) -> pd.DataFrame:
        result = anneal(*shared.value, seed=int(pdf["seed"].iloc[0]), steps=steps)
        return pd.DataFrame([(int(pdf["seed"].iloc[0]), t, n, c) for t, n, c in result.trace], columns=["seed", "elapsed_s", "examined", "best_cost"])

    return spark.range(seeds).withColumnRenamed("id", "seed").groupBy("seed").applyInPandas(work, "seed long, elapsed_s double, examined long, best_cost long")


def mean_trace(traces: DataFrame, step: float, until: float) -> DataFrame:
    """Mean over seeds of the best cost known at each time of a grid: an as-of join through a window."""
    from pyspark.sql import Window

    spark = traces.sparkSession
    grid = spark.range(int(until / step) + 1).select((F.col("id") * step).alias("elapsed_s"))
    seeds = traces.select("seed").distinct()
    points = seeds.join(F.broadcast(grid)).withColumn("best_cost", F.lit(None).cast("long")).withColumn("grid", F.lit(1))
    both = traces.select("seed", "elapsed_s", "best_cost", F.lit(0).alias("grid")).unionByName(points.select("seed", "elapsed_s", "best_cost", "grid"))
    order = Window.partitionBy("seed").orderBy("elapsed_s", "grid").rowsBetween(Window.unboundedPreceding, 0)
    filled = both.withColumn("best_cost", F.last("best_cost", ignorenulls=True).over(order)).where("grid = 1")
    return filled.groupBy("elapsed_s").agg(F.avg("best_cost").alias("mean_best"), F.count("best_cost").alias("seeds"))


def greedy_descend(table: LocalTable, trees: tuple[Taxonomy, ...], task: Task) -> tuple[int | None, Cut, int]:
    """From the root the best single specialization, until none is better: (cost, cut, examined)."""
    now: Cut = tuple((0,) for _ in trees)
    cost, examined = cut_cost(table, trees, now, task)[0], 1
    while True:
        best = None
        for a, nodes in enumerate(now):
            for n in nodes:
                below = trees[a].children[n]
                if below:
                    cut = tuple(tuple(sorted((set(x) - {n}) | set(below))) if k == a else x for k, x in enumerate(now))
                    c = cut_cost(table, trees, cut, task)[0]
                    examined += 1
                    if c is not None and (best is None or c < best[0]):
                        best = (c, cut)
        if best is None or cost is not None and best[0] >= cost:
            return cost, now, examined
        cost, now = best


def median_regions(cells: DataFrame, trees: tuple[Taxonomy, ...], least: int, depth: int = 8) -> list[tuple[list[tuple[int, int]], int]]:
    """Multi-dimensional recoding for comparison only: boxes of leaf intervals, halved at the weighted median of their
    widest attribute while both halves keep `least` rows. Labels of different boxes overlap, which full-subtree cuts
    never do. One aggregation a level finds all medians."""
    boxes = [[(0, t.n_leaves - 1) for t in trees]]
    done = []
    spark = cells.sparkSession
    names = [f"leaf_{k + 1}" for k in range(len(trees))]
    for _ in range(depth):
        if not boxes:
            break
        rows = spark.createDataFrame([(i, *[x for b in box for x in b], max(range(len(box)), key=lambda k: box[k][1] - box[k][0])) for i, box in enumerate(boxes)], "box int, " + ", ".join(f"lo_{k} int, hi_{k} int" for k in range(len(trees))) + ", wide int")
        inside = cells.join(F.broadcast(rows), reduce(lambda a, b: a & b, (F.col(n).between(F.col(f"lo_{k}"), F.col(f"hi_{k}")) for k, n in enumerate(names))))
        value = F.element_at(F.array(*(F.col(n) for n in names)), F.col("wide") + 1)
        medians = inside.withColumn("v", value).groupBy("box", "wide").agg(F.percentile("v", F.lit(0.5), F.col("cnt")).alias("mid"), F.sum("cnt").alias("n"))
        stats = {r["box"]: r for r in medians.collect()}
        following = []
        for i, box in enumerate(boxes):
            r = stats.get(i)
            if r is None:
                continue
            lo, hi = box[r["wide"]]
            mid = min(int(r["mid"]), hi - 1)
            if r["n"] < 2 * least or hi <= lo or mid < lo:
                done.append((box, r["n"]))
            else:
                following += [[(lo, mid) if k == r["wide"] else b for k, b in enumerate(box)], [(mid + 1, hi) if k == r["wide"] else b for k, b in enumerate(box)]]
        boxes = following
    return done + [(b, -1) for b in boxes]


def relative_gap(baseline: int | None, ours: int | None) -> float | None:
    """(baseline - ours) / ours."""
    return None if not ours or baseline is None else (baseline - ours) / ours
