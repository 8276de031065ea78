"""Subtrees of the enumeration tree as tasks, in rounds; and waves of nodes as aggregations, for cells of any size."""

from __future__ import annotations

import heapq
import time

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import by_leaf
from ..operators.blocks import keys
from ..operators.bounds import bounds_of
from ..operators.cells import leaf_names, occurrences
from ..spec import Cut, CutNode, Thresholds, loss_scale, space_size
from ..taxonomy import Taxonomy
from .local import LocalTable, Paused, Search, SearchResult, Stopped, deep, search_local
from .measures import Task

#: Cells that may be collected and broadcast: some 20 bytes each, and 20 to 28 a point. Those of LINE-5 are 5,197,500 at
#: most, however many rows there are.
LOCAL_CELLS = 16_000_000
#: Space above which subtrees are searched in parallel.
PARALLEL_SPACE = 2_000_000


def search(cells: DataFrame, trees: tuple[Taxonomy, ...], thresholds: Thresholds, scheme: str, metric: str, *, order: str = "desc", refresh: bool = True, top_h: int = 1, time_limit: float | None = None, budget: int | None = None, backend: str = "auto", bound_mode: str = "safe") -> SearchResult:
    """The cheapest of all cuts, or the top_h cheapest. `backend` is local, parallel, wave, or auto: local for cells within
    LOCAL_CELLS, parallel also for a space above PARALLEL_SPACE, wave for more cells or for costs beyond 64 bits. A
    budget is a number of examined cuts; a search that it ends is not finished."""
    if backend == "auto":
        n = cells.limit(LOCAL_CELLS + 1).count()
        rows = int(cells.agg(F.sum("cnt")).first()[0] or 0)
        large = n > LOCAL_CELLS or not Task.fits(rows, len(trees), loss_scale(trees), metric)
        backend = "wave" if large else "parallel" if space_size(trees) > PARALLEL_SPACE else "local"
    if backend == "wave":
        if not refresh:
            raise ValueError("waves measure every bound anew; searches without that are local or parallel")
        return search_waves(cells, trees, thresholds, scheme, metric, order=order, top_h=top_h, time_limit=time_limit, budget=budget, bound_mode=bound_mode)
    table = LocalTable.of_cells(cells, LOCAL_CELLS) if backend == "parallel" else LocalTable.of_cells(cells)
    task = table.task(trees, thresholds, scheme, metric, bound_mode)
    if backend == "parallel":
        return search_parallel(cells.sparkSession, table, trees, task, order=order, refresh=refresh, top_h=top_h, time_limit=time_limit, budget=budget)
    return search_local(table, trees, task, order=order, refresh=refresh, top_h=top_h, time_limit=time_limit, budget=budget)


class Best:
    """The top_h cheapest cuts met so far."""

    def __init__(self, top_h: int):
        self.top_h, self.heap, self.examined_at, self.trace, self.met = top_h, [], 0, [], 0
        self.began = time.monotonic()

    def limit(self) -> int | None:
        """The cost that a cut must stay below to be among them."""
        return -self.heap[0][0] if len(self.heap) == self.top_h else None

    def take(self, cost: int | None, cut: Cut | None, examined: int) -> None:
        if cost is None or (self.limit() is not None and cost >= self.limit()):
            return
        if not self.heap or cost < min(-c for c, _, _ in self.heap):
            self.examined_at = examined
            self.trace.append((time.monotonic() - self.began, examined, cost))
        self.met += 1
        heapq.heappush(self.heap, (-cost, -self.met, cut))
        if len(self.heap) > self.top_h:
            heapq.heappop(self.heap)

    def result(self, examined: int, pruned: int, space: int, finished: bool, touched: int, scale: int) -> SearchResult:
        top = [(-c, cut) for c, _, cut in sorted(self.heap, key=lambda x: (-x[0], -x[1]))]
        cost, cut = top[0] if top else (None, None)
        return SearchResult(cost, cut, examined, pruned, space, self.examined_at, time.monotonic() - self.began, finished, self.trace, top, touched, scale)


def frontier(trees: tuple[Taxonomy, ...], counts: dict, order: str, tasks: int) -> tuple[list[CutNode], list[Cut]]:
    """(disjoint subtrees, cuts outside of them): the widest subtrees are opened until there are enough."""
    whole, single = [CutNode.root(trees)], []
    while len(whole) < tasks:
        whole.sort(key=lambda n: n.subtree_size())
        if not whole or whole[-1].subtree_size() == 1:
            break
        top = whole.pop().ordered(counts, order)
        single.append(top.cut())
        whole += list(top.children())
    return whole, single


def search_parallel(spark, table: LocalTable, trees: tuple[Taxonomy, ...], task: Task, *, order: str = "desc", refresh: bool = True, top_h: int = 1, tasks: int | None = None, time_limit: float | None = None, budget: int | None = None) -> SearchResult:
    """Disjoint subtrees as tasks over broadcast cells, in rounds; each round starts from the best costs so far, which
    can only weaken pruning when old. The incumbent starts as the best of the opened cuts. A budget ends the search
    between rounds."""
    from .local import cut_cost

    best = Best(top_h)
    slots = spark.sparkContext.defaultParallelism
    counts = table.occurrences(trees)
    nodes, single = frontier(trees, counts, order, tasks or 8 * slots)
    examined, pruned, touched = len(single), 0, 0
    for cut in single:
        best.take(cut_cost(table, trees, cut, task)[0], cut, examined)
    shared = spark.sparkContext.broadcast((table, trees, task))
    nodes.sort(key=lambda n: -n.subtree_size())
    finished = True
    while nodes:
        now, nodes = nodes[: 2 * slots], nodes[2 * slots :]
        limit = best.limit()
        left = None if time_limit is None else max(0.1, time_limit - (time.monotonic() - best.began))
        rows = [(i, [list(v) for v in n.open], [list(v) for v in n.locked]) for i, n in enumerate(now)]
        todo = spark.createDataFrame(rows, "i int, open array<array<int>>, locked array<array<int>>").repartition(len(rows), "i")

        def work(frames, limit=limit, left=left):
            held, its_trees, its_task = shared.value
            for frame in frames:
                for i, opened, locked in zip(frame["i"], frame["open"], frame["locked"], strict=True):
                    node = CutNode(its_trees, tuple(tuple(map(int, v)) for v in opened), tuple(tuple(map(int, v)) for v in locked))
                    one = Search(held, its_trees, its_task, order=order, refresh=refresh, top_h=top_h, incumbent=limit, time_limit=left)
                    done = True
                    try:
                        one.run(node)
                    except Stopped:
                        done = False
                    found = sorted(one.heap, reverse=True)
                    cuts = [[[int(x) for x in part] for part in cut] for _, _, cut in found]
                    yield pd.DataFrame([(int(i), [int(-c) for c, _, _ in found], cuts, one.examined, str(one.pruned), one.touched, one.examined_at_best, done)], columns=["i", "costs", "cuts", "examined", "pruned", "touched", "at_best", "done"])

        schema = "i int, costs array<long>, cuts array<array<array<int>>>, examined long, pruned string, touched long, at_best long, done boolean"
        for row in sorted(todo.mapInPandas(work, schema).collect(), key=lambda r: r["i"]):
            for cost, cut in zip(row["costs"], row["cuts"], strict=True):
                best.take(cost, tuple(tuple(p) for p in cut), examined + row["at_best"])
            examined += row["examined"]
            pruned += int(row["pruned"])
            touched += row["touched"]
            finished &= row["done"]
        late = time_limit is not None and time.monotonic() - best.began > time_limit
        if nodes and (late or budget is not None and examined >= budget):
            finished = False
            break
    return best.result(examined, pruned, space_size(trees), finished, touched, task.scale)


#: Subtrees that a round of `search_many` runs, and the cells a subtree may touch in it, as multiples of the table and at
#: most (but once the table): fixed, so that results and effort don't depend on the machine.
ROUND, ALLOWANCE, ALLOWED = 96, 24, 1 << 25


def search_many(spark, table: LocalTable, trees: tuple[Taxonomy, ...], tasks: list[Task], *, width: int = ROUND, allowance: int | None = None, sent=None) -> list[SearchResult]:
    """Several searches of one table at once, each exact. A subtree is a task; one that spends its allowance gives back
    what is left as subtrees of their own, which go on in later rounds, from the best costs known by then. Searches take
    turns, deepest subtrees first. Seconds are those of a search's tasks together. `sent` is the table's broadcast, if it
    has one already."""
    space = space_size(trees)
    if not len(table.cnt):
        return [search_local(table, trees, task) for task in tasks]
    counts = table.occurrences(trees)
    held = spark.sparkContext.broadcast(table) if sent is None else sent
    shared = spark.sparkContext.broadcast((trees, tasks, counts))
    most = max(1, len(table.cnt), min(ALLOWANCE * len(table.cnt), ALLOWED)) if allowance is None else allowance

    def work(item):
        its_trees, its_tasks, its_counts = shared.value
        j, opened, locked, met, limit = item
        deep(its_trees)
        one = Search(held.value, its_trees, its_tasks[j], incumbent=limit, allowance=most, counts=its_counts)
        try:
            one.run(CutNode(its_trees, opened, locked), met)
        except Paused:
            pass
        return j, one.best_cost, one.best_cut, one.examined, one.pruned, one.touched, one.examined_at_best, time.monotonic() - one.began, [(n.open, n.locked) for n in one.rest]

    bests = [Best(1) for _ in tasks]
    examined, pruned, touched, seconds = ([0] * len(tasks) for _ in range(4))
    root = CutNode.root(trees)
    left = [[(root.open, root.locked, False)] for _ in tasks]
    while any(left):
        now = []
        while len(now) < width and any(left):
            now += [(j, *x.pop(), bests[j].limit()) for j, x in enumerate(left) if x]
        back: list[list] = [[] for _ in tasks]
        for j, cost, cut, n, gone, cells, at_best, took, rest in spark.sparkContext.parallelize(now, len(now)).map(work).collect():
            bests[j].take(cost, cut, examined[j] + at_best)
            examined[j] += n
            pruned[j] += gone
            touched[j] += cells
            seconds[j] += took
            back[j] += [(*node, True) for node in rest]
        for x, more in zip(left, back, strict=True):
            x += more[::-1]
    shared.unpersist()
    if sent is None:
        held.unpersist()
    out = [b.result(examined[j], pruned[j], space, True, touched[j], tasks[j].scale) for j, b in enumerate(bests)]
    for r, s in zip(out, seconds, strict=True):
        r.elapsed = s
    return out


def node_values(cells: DataFrame, trees: tuple[Taxonomy, ...], nodes: list[CutNode], thresholds: Thresholds, scheme: str, metric: str, rows: int, bound_mode: str = "safe") -> list[tuple[int | None, int | None, int]]:
    """(cost, bound, parts) of enumeration nodes in one job, cost and bound None where nothing is allowed.

    Cells are first rolled up to what the finest cuts of all nodes need. Each such cell then meets each node once, as a
    number, and counts by node, block, part and value are aggregations with partial sums before each shuffle: no task
    holds the cells of a block together, be it the only block of the root."""
    names = leaf_names(cells)
    finest, cuts = [n.finest() for n in nodes], [n.cut() for n in nodes]
    first = []
    for k, tree in enumerate(trees):
        labels = [tree.leaf_labels(f[k]) for f in finest]
        first.append([tree.leaf_lo[min((x[leaf] for x in labels), key=tree.leaves_under)] for leaf in range(tree.n_leaves)])
    rolled = cells.select(*(by_leaf(x, F.col(n), "int").alias(n) for x, n in zip(first, names, strict=True)), "sa", "cls", "cnt").groupBy(*names, "sa", "cls").agg(F.sum("cnt").alias("cnt"))
    numbers = rolled.withColumn("node", F.explode(F.array(*(F.lit(i) for i in range(len(nodes))))))

    def label(k: int, made: list[Cut]):
        flat = [x for c in made for x in trees[k].leaf_labels(c[k])]
        return by_leaf(flat, F.col("node") * trees[k].n_leaves + F.col(names[k]), "int")

    at = keys(trees)
    both = numbers.select("node", *(label(k, cuts).alias(n) for k, n in enumerate(at)), *(label(k, finest).alias(f"f_{k + 1}") for k in range(len(trees))), "sa", "cls", "cnt")
    values = bounds_of(both, trees, ["node", *at], thresholds, scheme, metric, rows, bound_mode)
    never = lambda c: F.max(F.col(c).isNull()).alias(f"no_{c}")
    got = {r["node"]: r for r in values.groupBy("node").agg(F.sum("cost").alias("cost"), F.sum("bound").alias("bound"), never("cost"), never("bound"), F.sum("n_parts").alias("parts")).collect()}
    out = []
    for i in range(len(nodes)):
        r = got.get(i)
        out.append((0, 0, 0) if r is None else (None if r["no_cost"] else int(r["cost"]), None if r["no_bound"] else int(r["bound"]), int(r["parts"])))
    return out


def search_waves(cells: DataFrame, trees: tuple[Taxonomy, ...], thresholds: Thresholds, scheme: str, metric: str, *, order: str = "desc", top_h: int = 1, width: int = 24, time_limit: float | None = None, budget: int | None = None, bound_mode: str = "safe") -> SearchResult:
    """Depth-first batches: the deepest, leftmost open nodes are measured together, so good cuts are met as early as one
    by one. Only costs, bounds and cuts come to the driver, as whole numbers of any size."""
    cells = cells.persist()
    counts = occurrences(cells, trees)
    rows = int(cells.agg(F.sum("cnt")).first()[0] or 0)
    best = Best(top_h)
    stack = [CutNode.root(trees)]
    examined = pruned = touched = 0
    finished = True
    while stack:
        if time_limit is not None and time.monotonic() - best.began > time_limit or budget is not None and examined >= budget:
            finished = False
            break
        wave = [stack.pop() for _ in range(min(width, len(stack)))]
        more = []
        for node, (cost, bound, parts) in zip(wave, node_values(cells, trees, wave, thresholds, scheme, metric, rows, bound_mode), strict=True):
            examined, touched = examined + 1, touched + parts
            if bound is None or best.limit() is not None and bound >= best.limit():
                pruned += node.subtree_size() - 1
                continue
            best.take(cost, node.cut(), examined)
            more.append(list(node.ordered(counts, order).children()))
        # the first node's children are on top
        for children in reversed(more):
            stack += children[::-1]
    cells.unpersist()
    return best.result(examined, pruned, space_size(trees), finished, touched, loss_scale(trees))
