"""Trees, cuts and the enumeration tree."""

import random

import pytest

from cutrelease.plans import workloads as W
from cutrelease.spec import CutNode, iter_cuts, leaf_cut, loss_scale, loss_weights, space_size
from cutrelease.taxonomy import Taxonomy

EDU = Taxonomy.of("edu", ("AnyEdu", [("Sec", [("Jr", []), ("Sr", [])]), ("Uni", [("Ba", []), ("Grad", [])])]))
LAND = Taxonomy.of("land", ("AnyCountry", [("Eu", [("UK", []), ("France", [])]), ("Am", [("USA", []), ("Canada", [])])]))


def random_tree(dice, name, depth=3):
    def grow(d):
        return (str(dice.random()), [grow(d - 1) for _ in range(dice.choice([0, 2, 3]))] if d else [])

    return Taxonomy.of(name, grow(depth))


def test_cut_counts():
    assert EDU.n_cuts() == 5 and space_size((EDU, LAND)) == 25
    assert Taxonomy.from_ranges("q", 1, 50, [10]).n_cuts() == 33
    assert Taxonomy.from_ranges("q", 1, 50, [25, 5]).n_cuts() == 1090
    assert Taxonomy.from_ranges("q", 1, 50, [20, 10, 5]).n_cuts() == 3381
    assert Taxonomy.from_ranges("b", -1, 9, [4, 2]).n_cuts() == 76


def test_cuts_cover_each_leaf_once():
    for cut in EDU.cuts():
        assert sorted(EDU.leaf_labels(cut)) and -1 not in EDU.leaf_labels(cut)
    with pytest.raises(ValueError):
        EDU.leaf_labels((0, 1))
    with pytest.raises(ValueError):
        EDU.leaf_labels((1,))


@pytest.mark.parametrize("seed", range(6))
def test_enumeration_tree_has_every_cut_once(seed):
    dice = random.Random(seed)
    trees = (EDU, LAND) if seed == 0 else (random_tree(dice, "a"), random_tree(dice, "b", 2))
    seen = []

    def walk(node):
        inside = [node.cut()]
        # any order of the open values at each node gives every cut once
        mixed = CutNode(trees, tuple(dice.sample(node.open, len(node.open))), node.locked)
        for child in mixed.children():
            inside += walk(child)
        assert len(inside) == node.subtree_size()
        labels = [t.leaf_labels(c) for t, c in zip(trees, node.finest(), strict=True)]
        for cut in inside:
            for t, c, fine in zip(trees, cut, labels, strict=True):
                assert all(t.leaf_lo[n] <= t.leaf_lo[f] and t.leaf_hi[f] <= t.leaf_hi[n] for n, f in zip(t.leaf_labels(c), fine, strict=True))
        return inside

    seen = walk(CutNode.root(trees))
    assert len(seen) == len(set(seen)) == space_size(trees) and set(seen) == set(iter_cuts(trees))


def test_subtree_sizes_of_the_toy_space():
    root = CutNode.root((EDU, LAND))
    first, second = root.children()
    assert root.subtree_size() == 25 and first.subtree_size() == 20 and second.subtree_size() == 4


def test_edges_and_levels(spark):
    rows = spark.createDataFrame([("any", None), ("a", "any"), ("b", "any"), ("a1", "a"), ("a2", "a")], "child string, parent string")
    tree = Taxonomy.from_edges(rows, "x")
    assert tree.n_leaves == 3 and tree.n_cuts() == 3
    for bad in ([("a", None), ("b", None)], [("a", None), ("b", "z")], [("a", None), ("b", "c"), ("c", "b")], [("a", None), ("b", "a"), ("b", "a")]):
        with pytest.raises(ValueError):
            Taxonomy.from_edges(bad, "x")
    levels = spark.createDataFrame([("1995Q1", "1995"), ("1995Q2", "1995"), ("1996Q1", "1996")], "q string, y string")
    tree = Taxonomy.from_levels(levels, "when", ["q", "y"])
    assert tree.n_leaves == 3 and tree.label[0] == "any" and tree.n_cuts() == 3


def test_truncation_and_regrouping():
    tree, codes = EDU.truncate(1)
    assert [tree.label[n] for n in tree.leaf_nodes] == ["Sec", "Uni"] and codes == [0, 0, 1, 1]
    assert Taxonomy.from_ranges("q", 1, 50, []).regroup([10]).n_cuts() == 33


def test_loss_weights():
    scale = loss_scale((EDU, LAND))
    assert scale == 3 and loss_weights(EDU, scale) == [3, 1, 0, 0, 1, 0, 0]
    assert loss_weights(Taxonomy.of("one", ("x", [])), 3) == [0]


def test_workload_spaces(spark, sf):
    sizes = {n: space_size(f(spark, sf).trees) for n, f in W.WORKLOADS.items()}
    assert sizes == {"cust": 2508, "ord": 561924, "line5": 8250, "line7": 87800625, "evt": 2805, "doc": 1445, "conv": 85, "toy": 25}
    assert len(leaf_cut((EDU, LAND))[0]) == 4
