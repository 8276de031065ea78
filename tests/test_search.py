"""Suppression, bounds and the exact search against brute force and fixed values."""

import random
from fractions import Fraction
from itertools import product

import numpy as np
import pytest
from pyspark.sql import functions as F

from cutrelease.baselines.brute import brute_force, cut_costs
from cutrelease.baselines.others import anneal, full_domain_search, greedy_descend
from cutrelease.functions.keep import class_counts_kept, keep_counts
from cutrelease.plans import workloads as W
from cutrelease.search.local import LocalTable, Search, cut_cost, search_local
from cutrelease.search.measures import NEVER, levelled, safe_drop_bound
from cutrelease.operators import bounds
from cutrelease.search import measures, parallel
from cutrelease.search.parallel import node_values, search_parallel, search_waves
from cutrelease.spec import BLANK_ALL, BLANK_VIOLATORS, CLASSIFY, DISCERN, DROP_ALL, DROP_MINIMUM, LEGAL, LOSS, METRICS, NONE, CutNode, Thresholds

from .test_trees import EDU, LAND, random_tree

GOLDEN = {
    (2, LOSS): {NONE: 250, DROP_ALL: 250, BLANK_ALL: 250, BLANK_VIOLATORS: 250, DROP_MINIMUM: Fraction(2249, 10)},
    (3, LOSS): {NONE: Fraction(2298, 5), DROP_ALL: Fraction(2298, 5), BLANK_ALL: Fraction(2298, 5), BLANK_VIOLATORS: Fraction(1934, 5), DROP_MINIMUM: Fraction(9941, 30)},
    (4, LOSS): {NONE: Fraction(15271, 10), DROP_ALL: Fraction(15271, 10), BLANK_ALL: Fraction(15271, 10), BLANK_VIOLATORS: 1063, DROP_MINIMUM: Fraction(6981, 10)},
    (2, DISCERN): {NONE: 31818, DROP_ALL: 31818, DROP_MINIMUM: 31818},
    (3, DISCERN): {NONE: 96874, DROP_ALL: 96874, DROP_MINIMUM: 68073},
    (4, DISCERN): {NONE: 243286, DROP_ALL: 243286, DROP_MINIMUM: 165417},
    (2, CLASSIFY): {NONE: 594, DROP_ALL: 474, DROP_MINIMUM: 303},
    (3, CLASSIFY): {NONE: 659, DROP_ALL: 659, DROP_MINIMUM: 548},
    (4, CLASSIFY): {NONE: 702, DROP_ALL: 702, DROP_MINIMUM: 636},
}


@pytest.fixture(scope="module")
def cust(spark):
    work = W.cust(spark, "/root/testdata/sf0.01")
    cells = work.cells().cache()
    return work, cells, LocalTable.of_cells(cells)


def random_table(dice, trees, n=40, values=3):
    rows = {}
    for _ in range(n):
        key = (*(dice.randrange(t.n_leaves) for t in trees), dice.randrange(values), dice.randrange(2))
        rows[key] = rows.get(key, 0) + dice.randrange(1, 6)
    return LocalTable.of_rows([(*k, v) for k, v in rows.items()])


def test_least_removals_by_hand():
    assert keep_counts([3, 2, 1], [1] * 3, [3] * 3) == [1, 1, 1]
    assert keep_counts([1, 2], [1, 1], [2, 2]) == [1, 1]
    assert keep_counts([5], [1], [2]) == [0] and keep_counts([5, 0], [1, 1], [1, 1]) == [5, 0]
    assert keep_counts([], [], []) == []


@pytest.mark.parametrize("seed", range(40))
def test_kept_counts_are_the_largest_allowed(seed):
    dice = random.Random(seed)
    n = [dice.randrange(0, 7) for _ in range(3)]
    p, q = zip(*((dice.randrange(1, 5), 5) for _ in n), strict=True)
    kept = keep_counts(n, list(p), list(q))
    best = 0
    for a in range(n[0] + 1):
        for b in range(n[1] + 1):
            for c in range(n[2] + 1):
                if all(r * d <= m * (a + b + c) for r, m, d in zip((a, b, c), p, q, strict=True)):
                    best = max(best, a + b + c)
    assert sum(kept) == best and all(r * d <= m * sum(kept) for r, m, d in zip(kept, p, q, strict=True))


def test_minority_rows_go_first():
    assert class_counts_kept([{0: 3, 1: 2}, {0: 1, 1: 1}], [3, 0]) == {0: 3, 1: 1}
    assert class_counts_kept([{0: 2, 1: 2}], [1]) == {0: 2, 1: 1}
    assert class_counts_kept([], []) == {}


def test_levelling():
    for sizes in ([5, 3, 1], [4, 4], [9]):
        for x in range(sum(sizes) + 1):
            rest = list(sizes)
            for _ in range(sum(sizes) - x):
                rest[rest.index(max(rest))] -= 1
            assert levelled(np.array(sizes), x) == sum(r * r for r in rest)


def test_the_generic_bound_is_not_sound_for_large_blocks():
    """Sub-blocks for which removals alone or generalization alone exceed a true cost."""
    sizes = np.array([28, 4, 6])
    assert safe_drop_bound(sizes, 0, 38) <= 780


@pytest.mark.parametrize("scheme,gone", [(BLANK_VIOLATORS, 2), (BLANK_ALL, 3), (DROP_MINIMUM, 1), (DROP_ALL, 3), (NONE, 0)])
def test_worked_block(scheme, gone):
    """One value once and another twice, at one half."""
    table = LocalTable.of_rows([(3, 2, "Asthma", 0, 1), (3, 2, "Cancer", 0, 2)])
    task = table.task((EDU, LAND), Thresholds.uniform(2), scheme, LOSS)
    assert cut_cost(table, (EDU, LAND), ((0,), (0,)), task)[1] == gone


def test_fixed_optima(cust):
    work, _, table = cust
    for (parts, metric), costs in GOLDEN.items():
        for scheme, cost in costs.items():
            task = table.task(work.trees, Thresholds.uniform(parts), scheme, metric)
            result = search_local(table, work.trees, task)
            assert Fraction(result.cost, task.scale if metric == LOSS else 1) == cost, (parts, metric, scheme)
            assert result.examined + result.pruned == result.space == 2508
            assert cut_cost(table, work.trees, result.cut, task)[0] == result.cost


def test_orders_refresh_and_back_ends_agree(spark, cust):
    work, cells, table = cust
    for scheme, metric in ((NONE, LOSS), (DROP_ALL, DISCERN), (DROP_MINIMUM, CLASSIFY)):
        task = table.task(work.trees, Thresholds.uniform(3), scheme, metric)
        best = search_local(table, work.trees, task).cost
        for way in ({"order": "asc"}, {"order": "given"}, {"refresh": False}):
            r = search_local(table, work.trees, task, **way)
            assert r.cost == best and r.examined + r.pruned == r.space
    task = table.task(work.trees, Thresholds.uniform(4), NONE, DISCERN)
    for r in (search_parallel(spark, table, work.trees, task, tasks=20), search_waves(cells, work.trees, Thresholds.uniform(4), NONE, DISCERN)):
        assert r.cost == 243286 and r.examined + r.pruned == r.space
        assert cut_cost(table, work.trees, r.cut, task)[0] == r.cost


def test_wave_measures_equal_local_ones(cust):
    work, cells, table = cust
    node = CutNode.root(work.trees)
    nodes = [node, *node.children(), *next(iter(node.children())).children()][:5]
    for metric in METRICS:
        for scheme in LEGAL[metric]:
            task = table.task(work.trees, Thresholds.uniform(3), scheme, metric)
            got = node_values(cells, work.trees, nodes, Thresholds.uniform(3), scheme, metric, 1500)
            for n, (cost, bound, parts) in zip(nodes, got, strict=True):
                one = Search(table, work.trees, task)
                one.start(n)
                assert (one.total_cost(), one.total_bound()) == (NEVER if cost is None else cost, NEVER if bound is None else bound), (metric, scheme)
                assert parts > 0


@pytest.mark.parametrize(("metric", "scheme"), [(LOSS, DROP_MINIMUM), (DISCERN, DROP_ALL), (CLASSIFY, NONE)])
def test_all_back_ends_give_the_cheapest_five(cust, monkeypatch, metric, scheme):
    work, cells, table = cust
    thresholds = Thresholds.uniform(2)
    want = [c for c, _ in brute_force(table, work.trees, table.task(work.trees, thresholds, scheme, metric))[:5]]
    for backend in ("local", "parallel"):
        got = parallel.search(cells, work.trees, thresholds, scheme, metric, top_h=5, backend=backend)
        assert [c for c, _ in got.top] == want and got.cost == want[0], backend
        assert got.examined + got.pruned == got.space and got.cells_touched > 0
    if metric == DISCERN:  # chosen by size
        monkeypatch.setattr(parallel, "LOCAL_CELLS", 10)
        got = parallel.search(cells, work.trees, thresholds, scheme, metric, top_h=5)
        assert [c for c, _ in got.top] == want and got.examined + got.pruned == got.space and got.cells_touched > 0
        with pytest.raises(ValueError, match="anew"):
            parallel.search(cells, work.trees, thresholds, scheme, metric, refresh=False)


def test_costs_beyond_64_bits(cust):
    """Every row 2^24 times: squares leave 64 bits, and costs of DISCERN under NONE are 2^48 times as high."""
    work, cells, _ = cust
    many = cells.withColumn("cnt", F.col("cnt") * (1 << 24))
    with pytest.raises(OverflowError):
        LocalTable.of_cells(many).task(work.trees, Thresholds.uniform(4), NONE, DISCERN)
    assert parallel.search(many, work.trees, Thresholds.uniform(4), NONE, DISCERN).cost == 243286 << 48


def test_thresholds_beyond_64_bits(cust):
    work, cells, table = cust
    big = 10**15 + 1
    for scheme, metric in ((DROP_MINIMUM, LOSS), (DROP_ALL, DISCERN)):
        near = Thresholds.custom({}, (big // 3, big))
        task = table.task(work.trees, near, scheme, metric)
        assert search_local(table, work.trees, task).cost == node_values(cells, work.trees, [CutNode(work.trees, (), tuple((k, n) for k, part in enumerate(search_local(table, work.trees, task).cut) for n in part))], near, scheme, metric, 1500)[0][0]


@pytest.mark.parametrize("seed", range(30))
def test_a_split_keeps_a_violation(seed):
    """However a block with a violation is split, some part has one."""
    dice = random.Random(seed)
    task = random_table(dice, (EDU, LAND)).task((EDU, LAND), Thresholds.custom({0: (1, 2), 1: (2, 5), 2: (1, 3)}), NONE, LOSS)
    for _ in range(50):
        whole = np.array([[dice.randrange(9) for _ in task.num]])
        part = np.array([[dice.randint(0, int(x)) for x in whole[0]]])
        if measures.violating(whole, task).any():
            assert measures.violating(np.concatenate((part, whole - part)), task).any()


def test_suppression_is_not_monotone():
    """A finer cut may suppress more rows or fewer, so allowed cuts under suppression can't be pruned by generality."""
    found = set()
    for seed in range(60):
        dice = random.Random(seed)
        table = random_table(dice, (EDU, LAND))
        task = table.task((EDU, LAND), Thresholds.custom({0: (1, 2), 1: (1, 2), 2: (1, 2)}), DROP_ALL, LOSS)
        gone = [cut_cost(table, (EDU, LAND), cut, task)[1] for cut in (((0,), (0,)), ((1, 4), (0,)), ((1, 4), (1, 4)))]
        found |= {np.sign(b - a) for a, b in zip(gone[:-1], gone[1:], strict=True)}
    assert {1, -1} <= found


@pytest.mark.parametrize("seed", range(20))
def test_the_levelled_bound_is_the_least_over_all_deletions(seed):
    """Against every number of survivors of every part, for DISCERN: what the drop bound is in general."""
    dice = random.Random(seed)
    sizes = [dice.randrange(1, 7) for _ in range(3)]
    n, rows = sum(sizes), dice.randrange(1, 14)
    for d in range(n + 1):
        least = min((n - sum(x)) * rows + sum(v * v for v in x) for x in product(*(range(s + 1) for s in sizes)) if sum(x) <= n - d)
        assert safe_drop_bound(np.array(sizes), d, max(rows, 1)) == least or 2 * max(sizes) <= rows
        parts = sorted(((s, sizes.count(s)) for s in set(sizes)))
        stays = min(sum(min(s, (rows + 1) // 2) * k for s, k in parts), n - d)
        assert (n - stays) * rows + bounds.lowered(parts, stays) == least


@pytest.mark.parametrize("seed", range(8))
def test_bounds_are_sound_and_optima_exact_on_random_tables(seed):
    dice = random.Random(seed)
    trees = (random_tree(dice, "a", 2), random_tree(dice, "b", 2))
    table = random_table(dice, trees)
    for metric in METRICS:
        for scheme in LEGAL[metric]:
            task = table.task(trees, Thresholds.custom({0: (1, 2), 1: (2, 5), 2: (9, 10)}), scheme, metric)
            truth = brute_force(table, trees, task)
            found = search_local(table, trees, task)
            assert found.cost == (truth[0][0] if truth else None), (metric, scheme)
            assert found.examined + found.pruned == found.space

            def walk(node):
                one = Search(table, trees, task)
                one.start(node)
                low = min([one.total_cost(), *(walk(c) for c in node.children())])
                assert one.total_bound() <= low or low >= NEVER, (metric, scheme, node)
                return low

            walk(CutNode.root(trees))


def test_top_h_time_limit_and_infeasible(cust):
    work, _, table = cust
    task = table.task(work.trees, Thresholds.uniform(3), DROP_MINIMUM, LOSS)
    top = search_local(table, work.trees, task, top_h=5).top
    assert [Fraction(c, task.scale) for c, _ in top] == [Fraction(9941, 30), Fraction(669, 2), Fraction(5147, 15), Fraction(5194, 15), Fraction(1049, 3)]
    assert search_local(table, work.trees, table.task(work.trees, Thresholds.uniform(5), NONE, LOSS)).cost is None
    assert not search_local(table, work.trees, task, time_limit=0.0).finished


def test_full_domain_annealing_greedy(cust):
    work, _, table = cust
    expect = {(2, LOSS): (250, 10), (2, DISCERN): (31818, 10), (3, LOSS): (657, 6), (3, DISCERN): (152442, 6), (4, LOSS): (Fraction(16347, 10), 4), (4, DISCERN): (388718, 4)}
    for (parts, metric), (cost, allowed) in expect.items():
        task = table.task(work.trees, Thresholds.uniform(parts), NONE, metric)
        got = full_domain_search(table, work.trees, task)
        assert Fraction(got["cost"], task.scale if metric == LOSS else 1) == cost and got["n_allowed"] == allowed and got["n_vectors"] == 12
    task = table.task(work.trees, Thresholds.uniform(3), DROP_MINIMUM, LOSS)
    best = search_local(table, work.trees, task).cost
    assert anneal(table, work.trees, task, 1, steps=60).cost >= best and greedy_descend(table, work.trees, task)[0] >= best


def test_spark_brute_force_has_the_same_costs(spark, cust):
    work, cells, table = cust
    got = [int(r[0]) for r in cut_costs(cells, work.trees, Thresholds.uniform(3), BLANK_ALL, LOSS).select("total").orderBy("total").collect()]
    task = table.task(work.trees, Thresholds.uniform(3), BLANK_ALL, LOSS)
    assert got == [c for c, _ in brute_force(table, work.trees, task)]


def test_thresholds():
    with pytest.raises(ValueError):
        Thresholds.custom({"a": (3, 2)})
    scaled = Thresholds.from_counts({"a": 1, "b": 1, "c": 4}, (1, 4))
    assert scaled.of("a") == (1, 4) and scaled.of("c") == (1, 2) and scaled.mean(["a", "b", "c"]) == Fraction(1, 3)


def test_classification_learns_from_two_thirds_at_every_size(spark, monkeypatch):
    from cutrelease.plans import evaluate
    from cutrelease.plans.queries import QUERIES

    sizes = []
    monkeypatch.setattr(evaluate, "classification_error", lambda train, test, names: sizes.append((train.count(), test.count())) or 0.0)
    for n, folder in ((1500, "sf0.01"), (150, "sf0.001")):
        sizes.clear()
        assert QUERIES["classification_cust"](spark, f"/root/testdata/{folder}").count() == 10
        assert sizes[0] == (2 * n // 3, n - 2 * n // 3) and all(test == n - 2 * n // 3 for _, test in sizes)


def test_all_cells_that_line5_can_have_are_collected(spark, sf):
    import inspect

    from cutrelease.plans import workloads as W
    from cutrelease.search import parallel

    most = 25 * 2
    for tree in W.line5(spark, sf).trees:
        most *= tree.n_leaves
    assert most <= parallel.LOCAL_CELLS and most <= inspect.signature(LocalTable.of_cells).parameters["most"].default


def test_cells_lie_by_points_and_numbers_are_dense():
    from cutrelease.search.measures import numbered

    dice = np.random.default_rng(3)
    codes = [dice.integers(0, n, 500) for n in (4, 3)]
    sa, cls, cnt = dice.integers(0, 5, 500), dice.integers(0, 2, 500), dice.integers(1, 9, 500)
    table = LocalTable(codes, sa, cls, cnt, list(range(5)), [0, 1])
    assert len(table.leaf[0]) == 12 and sorted(zip(*(x.tolist() for x in (*codes, sa, cls, cnt)), strict=True)) == sorted(zip(*(x.tolist() for x in (*table.codes, table.sa, table.cls, table.cnt)), strict=True))
    cells, owner = table.cells_of(np.array([2, 7]))
    assert table.point[cells].tolist() == np.array([2, 7])[owner].tolist() and len(cells) == np.isin(table.point, [2, 7]).sum()
    for key in (np.array([5, 1, 5, 9]), np.array([1 << 40, 3, 1 << 40])):
        k, number = numbered(key)
        assert k == len(set(key.tolist())) and sorted(set(number.tolist())) == list(range(k)) and (number[0] == number[2]) and number[0] != number[1]
    assert numbered(np.zeros(0, np.int64))[0] == 0


@pytest.mark.parametrize("seed", range(2))
def test_searches_together_are_exact_however_often_they_pause(spark, seed):
    """Every allowance gives the optimum of each search, and examined and pruned cuts make the space."""
    dice = random.Random(seed)
    trees = (random_tree(dice, "a", 2), random_tree(dice, "b", 2))
    table = random_table(dice, trees, 60)
    tasks = [table.task(trees, Thresholds.custom({0: (1, 2), 1: (2, 5), 2: (9, 10)}), scheme, metric) for metric in METRICS for scheme in LEGAL[metric]]
    for allowance in (1, None):
        for task, found in zip(tasks, parallel.search_many(spark, table, trees, tasks, width=16, allowance=allowance), strict=True):
            assert found.cost == search_local(table, trees, task).cost and found.finished, (task.metric, task.scheme)
            assert found.examined + found.pruned == found.space
            assert found.cost is None or cut_cost(table, trees, found.cut, task)[0] == found.cost


def test_locked_values_merge_points_and_undo(cust):
    """A search leaves the points, blocks and totals of its start as they were, and touches fewer cells than it would by
    counting all cells of each block anew."""
    work, _, table = cust
    for metric, scheme in ((LOSS, BLANK_ALL), (CLASSIFY, DROP_MINIMUM), (DISCERN, DROP_ALL)):
        one = Search(table, work.trees, table.task(work.trees, Thresholds.uniform(3), scheme, metric))
        one.start(CutNode.root(work.trees))
        points, block, before = one.points, one.points.block.copy(), (one.total_cost(), one.total_bound())
        at = np.flatnonzero(points.leaf[0] >= 0)
        one._lock(0, 0, at)
        assert len(one.points.size) == work.trees[1].n_leaves and one.points.cnt.sum() == one.points.size.sum() == points.size.sum()
        one.points = points
        one.below(CutNode.root(work.trees))
        assert one.points is points and (points.block == block).all() and (one.total_cost(), one.total_bound()) == before


def test_costs_by_frequency_need_no_collected_cells(spark, monkeypatch):
    from cutrelease.plans import evaluate

    want = evaluate.cost_by_frequency(spark, W.cust(spark, "/root/testdata/sf0.001"), "cust", (2,)).collect()
    monkeypatch.setattr(parallel, "LOCAL_CELLS", 10)
    got = evaluate.cost_by_frequency(spark, W.cust(spark, "/root/testdata/sf0.001"), "cust", (2,)).collect()
    assert [(r["metric"], r["cost"], r["note"]) for r in got] == [(r["metric"], r["cost"], r["note"]) for r in want]


@pytest.mark.parametrize("n", (60, 400, 3000))
def test_trees_learn_from_counts_as_from_rows(spark, monkeypatch, n):
    """The learner reads different rows only, and errs as one that reads every row."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.feature import StringIndexer, VectorAssembler

    from cutrelease.plans import evaluate

    dice = random.Random(n)
    made = [(i, f"a{dice.randrange(5)}", f"b{dice.randrange(80)}") for i in range(n)]
    rows = spark.createDataFrame([(i, a, b, int((ord(a[1]) + int(b[1:]) // 9) % 2 != (dice.random() < 0.2))) for i, a, b in made], "id int, a string, b string, cls int").persist()
    train, test = rows.where(F.col("id") < 2 * n // 3), rows.where(F.col("id") >= 2 * n // 3)
    steps = [*(StringIndexer(inputCol=c, outputCol=f"i_{c}", handleInvalid="keep") for c in "ab"), VectorAssembler(inputCols=["i_a", "i_b"], outputCol="x")]
    plain = Pipeline(stages=[*steps, DecisionTreeClassifier(featuresCol="x", labelCol="cls", impurity="entropy", maxDepth=6, maxBins=256, minInstancesPerNode=8)]).fit(train)
    want = plain.transform(test).where("prediction != cls").count() / test.count()
    fit, seen = DecisionTreeClassifier._fit, []
    monkeypatch.setattr(DecisionTreeClassifier, "_fit", lambda self, data: seen.append(data.count()) or fit(self, data))
    assert evaluate.classification_error(train, test, ["a", "b"]) == pytest.approx(want, abs=1e-12)
    assert len(seen) == 1 and (n < 3000 or seen[0] == train.select("a", "b", "cls").distinct().count() < train.count())
    rows.unpersist()


@pytest.mark.parametrize("metric,scheme", [(metric, scheme) for metric in METRICS for scheme in LEGAL[metric]])
def test_counts_in_a_grid_give_the_same_search(cust, monkeypatch, metric, scheme):
    from cutrelease.search import local

    work, _, table = cust
    task = table.task(work.trees, Thresholds.uniform(3), scheme, metric)
    monkeypatch.setattr(local, "GRID_CELLS", 1 << 60)
    want = search_local(table, work.trees, task, top_h=3)
    monkeypatch.setattr(local, "GRID_CELLS", 0)
    one = Search(table, work.trees, task)
    one.start(CutNode.root(work.trees))
    assert one.points.grid.counts.sum() == table.cnt.sum() and one.points.cnt is None
    one._lock(0, 0, np.arange(len(one.points.size)))
    assert one.points.grid.counts.shape[0] == 1 and one.points.grid.counts.sum() == table.cnt.sum()
    got = search_local(table, work.trees, task, top_h=3)
    assert (got.cost, got.examined, got.pruned) == (want.cost, want.examined, want.pruned) and [c for c, _ in got.top] == [c for c, _ in want.top]


def test_sums_along_axes():
    from cutrelease.search.local import along

    dice = np.random.default_rng(5)
    x = dice.integers(0, 9, (6, 5, 4, 3))
    for starts in ([[0, 1, 2, 5], [0, 2, 4], [0]], [[0], [0, 1, 2, 3, 4], [0, 3]], [[0, 3, 4, 5], [0, 4], [0, 1, 2, 3]]):
        want = x
        for k, s in enumerate(starts):
            want = np.add.reduceat(want, s, axis=k)
        assert (along(x, [np.array(s) for s in starts]) == want).all()


def test_amplified_cells_of_a_tenth_of_a_gigabyte_are_collected(spark, sf):
    """Six times the rows of sf0.1 in four variants each; cells are at most the rows."""
    work = W.line7(spark, sf).prefix(5)
    assert 4 * 6 * 600_000 <= parallel.LOCAL_CELLS
    places = 25
    for tree in work.trees:
        places *= tree.n_leaves
    from cutrelease.search import local

    assert places <= local.GRID_PLACES


def test_coded_rows_give_the_cells_of_every_prefix(spark):
    """Also of rows that miss a value of a later attribute."""
    from dataclasses import replace

    work = W.cust(spark, "/root/testdata/sf0.001")
    work = replace(work, rows=work.rows.withColumn("c_acctbal", F.when(F.col("c_custkey") % 3 > 0, F.col("c_acctbal"))))
    coded = work.coded()
    for m in (1, 2):
        assert sorted(map(str, coded.prefix(m).cells().collect())) == sorted(map(str, work.prefix(m).cells().collect()))
    assert coded.prefix(1).cells().agg(F.sum("cnt")).first()[0] > coded.cells().agg(F.sum("cnt")).first()[0]
    coded.rows.unpersist()


def test_cells_of_points_and_least_shares_as_by_each_value():
    from cutrelease.search.local import cells_of

    first = np.array([0, 1, 4, 5, 7])
    for points in ([0, 2], [0, 1, 3], [1], []):
        cells, owner = cells_of(first, np.array(points, dtype=np.int64))
        assert cells.tolist() == [c for p in points for c in range(first[p], first[p + 1])] and owner.tolist() == [i for i, p in enumerate(points) for _ in range(first[p], first[p + 1])]
    for num, den in (([1, 1, 1], [3, 3, 3]), ([1, 2, 1], [3, 5, 1])):
        task = measures.Task(np.array(num), np.array(den), NONE, DISCERN, 100, 1, 1, 1)
        hist = np.array([[3, 3, 3], [4, 3, 2], [0, 0, 5], [1, 2, 0]])
        assert (measures.violating(hist, task) == (hist * np.array(den) > np.array(num) * hist.sum(1, keepdims=True))).all()


def test_granularities_make_and_collect_cells_once(spark, sf, monkeypatch):
    """The costs and cuts of a search over each set of ranges by itself."""
    from cutrelease.plans import evaluate

    made, cells = [], W.Workload.cells
    monkeypatch.setattr(W.Workload, "cells", lambda self: made.append(1) or cells(self))
    got = {r["setting"]: r for r in evaluate.granularities(spark, sf, (NONE,)).collect()}
    assert len(made) == 1 and len(got) == 3
    for widths in ((10,), (25, 5), (20, 10, 5)):
        work = W.line5(spark, sf, widths)
        table = LocalTable.of_cells(work.cells())
        alone = search_local(table, work.trees, table.task(work.trees, Thresholds.uniform(4), NONE, DISCERN))
        assert (got[str(widths)]["cost"], got[str(widths)]["space"]) == (alone.cost, str(alone.space))


def test_cells_reach_the_driver_as_numbers(spark, monkeypatch):
    """Also where classes are null or values many; in Arrow's strings only if they don't fit a number."""
    from cutrelease.search import local

    rows = [(i % 3, i % 7, f"v{i % 5}", None if i % 4 == 0 else i % 4, i + 1) for i in range(90)]
    cells = spark.createDataFrame(rows, "leaf_1 int, leaf_2 int, sa string, cls int, cnt long").groupBy("leaf_1", "leaf_2", "sa", "cls").agg(F.sum("cnt").alias("cnt"))
    tables, widths, to_arrow = [], [], type(cells).toArrow
    monkeypatch.setattr(type(cells), "toArrow", lambda self: widths.append(self.columns) or to_arrow(self))
    for listed in (local.LISTED, 3):
        monkeypatch.setattr(local, "LISTED", listed)
        tables.append(LocalTable.of_cells(cells))
    assert widths == [["key", "cnt"], cells.columns]
    content = [sorted((*(int(c[i]) for c in t.codes), t.values[t.sa[i]], int(t.classes[t.cls[i]]), int(t.cnt[i])) for i in range(len(t.cnt))) for t in tables]
    assert content[0] == content[1] == sorted((a, b, v, -1 if c is None else c, n) for a, b, v, c, n in cells.collect())
    a, b = tables
    assert (a.first == b.first).all() and (a.point == b.point).all() and all((x == y).all() for x, y in zip(a.leaf, b.leaf, strict=True)) and a.point.dtype == b.point.dtype
    assert LocalTable.of_few(cells, 10) is None and len(LocalTable.of_cells(cells.limit(0)).cnt) == 0


def test_costs_by_frequency_count_values_in_collected_cells(spark, monkeypatch):
    """No pass over the cells for each threshold; products of counts find the same violations as divisions."""
    from cutrelease.plans import evaluate

    work = W.ord_(spark, "/root/testdata/sf0.001", "items")
    cells = work.cells().cache()
    want = Thresholds.by_frequency(cells, (1, 3))
    assert Thresholds.from_counts(LocalTable.of_cells(cells).frequencies(), (1, 3)) == want
    monkeypatch.setattr(Thresholds, "by_frequency", None)
    assert len(evaluate.cost_by_frequency(spark, W.cust(spark, "/root/testdata/sf0.001"), "cust", (2,)).collect()) == 3
    dice = np.random.default_rng(7)
    hist = dice.integers(0, 9, (200, 3)) * dice.integers(0, 2, (200, 3))
    for big in (7, 10**17 + 3):
        task = measures.Task(np.array([1, 2, big // 3]), np.array([3, 5, big]), NONE, DISCERN, 1000, 1, 1, 1)
        exact = [[int(h) * int(q) > int(p) * int(row.sum()) for h, p, q in zip(row, task.num, task.den, strict=True)] for row in hist]
        assert measures.violating(hist, task).tolist() == exact and (measures.most_of(hist) == hist.max(1)).all()


def test_searches_and_lattices_share_a_broadcast(spark, monkeypatch):
    from cutrelease.plans import evaluate

    sent, broadcast = [], type(spark.sparkContext).broadcast
    monkeypatch.setattr(type(spark.sparkContext), "broadcast", lambda self, value: sent.append(str(value).count("LocalTable")) or broadcast(self, value))
    work = W.cust(spark, "/root/testdata/sf0.001")
    rows = evaluate.cost_by_parts(spark, work, "cust", (2, 3)).collect()
    assert len(rows) == 22 and sum(sent) == 1
    table = LocalTable.of_cells(work.cells())
    for r in rows:
        task = table.task(work.trees, Thresholds.uniform(int(r["setting"])), r["scheme"], r["metric"])
        cost = search_local(table, work.trees, task).cost
        assert r["cost"] == (None if cost is None else cost / (task.scale if r["metric"] == LOSS else 1))


def test_rows_of_all_years_and_attributes_are_amplified(spark, sf, tmp_path, monkeypatch):
    """rows_line7 reads rows shipped before 1995 and after 2001 too, and all seven attributes."""
    from cutrelease.plans import evaluate
    from cutrelease.plans import queries as Q

    for name in ("part", "supplier", "nation", "region"):
        spark.read.parquet(f"{sf}/{name}.parquet").write.parquet(f"{tmp_path}/{name}.parquet")
    items = spark.read.parquet(f"{sf}/lineitem.parquet")
    moved = F.when(F.col("l_orderkey") % 3 == 0, F.expr("l_shipdate - interval 5 years")).when(F.col("l_orderkey") % 3 == 1, F.expr("l_shipdate + interval 9 years")).otherwise(F.col("l_shipdate"))
    items.withColumn("l_shipdate", moved).write.parquet(f"{tmp_path}/lineitem.parquet")
    asked = []
    monkeypatch.setattr(evaluate, "by_rows", lambda spark, work, *rest: asked.append((work, rest)))
    for folder in (sf, str(tmp_path)):
        Q.QUERIES["rows_line7"](spark, folder)
    (given, rest), (work, _) = asked
    assert rest[1:] == ((1, 2, 4), (NONE, DROP_ALL)) and len(work.trees) == 7
    assert work.cells().agg(F.sum("cnt")).first()[0] == items.count()
    assert given.trees == W.line7(spark, sf).trees
