"""Operators that compare texts, against brute force over all pairs; and the pipeline."""

import random
import re
from collections import defaultdict

import numpy as np
import pytest

import corpus_pipeline
from cutrelease.llm import graph
from cutrelease.llm import op3_sparse_suffixes as op3
from cutrelease.llm import op6_super_minhash as op6
from cutrelease.llm import op8_line_dedup as op8

from .conftest import ROWS

LOW = {i: i + 32 for i in range(65, 91)}


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(LOW))


def shingles(text, size):
    w = words(text)
    return frozenset(tuple(w[k : k + size]) for k in range(max(1, len(w) - size + 1))) if w else frozenset()


def classes(rows, size, percent):
    """Least reachable id of each id, from all pairs."""
    sets = [(i, shingles(t, size)) for i, t in rows if i is not None]
    root = {i: i for i, _ in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(sets)):
        for b in range(a):
            (i, s), (j, t) = sets[a], sets[b]
            if s and t and 100 * len(s & t) >= percent * len(s | t):
                x, y = find(i), find(j)
                root[max(x, y)] = min(x, y)
    return {i: find(i) for i, _ in sets}


def near_copies(n=60, seed=2):
    """A base text, copies with some words changed, and copies of those."""
    dice = random.Random(seed)
    base = [f"w{dice.randrange(5000)}" for _ in range(120)]
    out = []
    for i in range(n):
        text = list(base)
        for _ in range(dice.randrange(0, 7)):
            text[dice.randrange(len(text))] = f"x{dice.randrange(9999)}"
        out.append((i * 3 + 1, " ".join(text)))
    return out + [(1000 + k, out[k][1].upper()) for k in range(5)]


@pytest.mark.parametrize("block", [256, 8])
def test_components_of_a_hot_group_in_any_blocks(spark, monkeypatch, block):
    rows = near_copies()
    monkeypatch.setattr(op6, "SET_BLOCK", block)
    monkeypatch.setattr(op6, "SIGNATURE_BLOCK", block)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r for r in op6.near_duplicates(docs, 3, 85).collect()}
    assert {i: r["component_id"] for i, r in got.items()} == classes(rows, 3, 85)
    assert all(r["kept"] == (i == r["component_id"]) and r["n_shingles"] == len(shingles(dict(rows)[i], 3)) for i, r in got.items())


def test_near_duplicates_of_the_small_table_and_edges(spark, edge, nothing, small, plain):
    got = {r["doc_id"]: r["component_id"] for r in op6.near_duplicates(small).collect()}
    assert got == classes(plain, 5, 80)
    rows = op6.near_duplicates(edge).collect()
    assert len(rows) == len(ROWS)
    by = {r["doc_id"]: r for r in rows if r["doc_id"] is not None}
    assert {i: r["component_id"] for i, r in by.items()} == classes(ROWS, 5, 80)
    assert by[1]["kept"] and by[2]["kept"] and by[3]["kept"] and by[9]["component_id"] == 8
    assert all(r["kept"] and r["component_id"] is None for r in rows if r["doc_id"] is None)
    assert op6.near_duplicates(nothing).count() == 0


def test_signatures_estimate_similarity():
    dice = np.random.default_rng(0)
    pool = dice.integers(0, 1 << 62, 1200, dtype=np.uint64)
    a, b = np.unique(pool[:1000]), np.unique(pool[200:])
    s = op6.signatures([a, b, a[:3], np.zeros(0, np.uint64)])
    assert abs((s[0] == s[1]).mean() - 800 / 1200) < 0.2 and np.isinf(s[3]).all() and not np.isinf(s[:3]).any()
    # each element leaves one value in each register: a single one fills all, with whole parts 0..m-1
    assert sorted(np.floor(op6.signatures([a[:1]])[0]).astype(int)) == list(range(op6.REGISTERS))


def test_components_of_chains_and_stars(spark):
    links = [(k, k + 1) for k in range(40)] + [(100, k) for k in range(101, 160)] + [(7, 7), (300, 200)]
    got = {r["node"]: r["component"] for r in graph.components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert all(got[k] == 0 for k in range(1, 41)) and all(got[k] == 100 for k in range(101, 160)) and got[300] == 200
    assert graph.components(spark.createDataFrame([], "a long, b long")).count() == 0


def removed(rows, keys):
    """Lines that go, of each different (doc_id, text); keys order the texts of one doc_id."""
    docs = sorted({(i is None, i or 0, keys[t], i, t) for i, t in rows if t is not None}, key=lambda d: d[:3])
    lines = [(i, t, k, frozenset(words(x))) for *_, i, t in docs for k, x in enumerate(t.split("\n"))]
    lines = [line for line in lines if line[3]]
    out = defaultdict(list)
    for n, (i, text, k, s) in enumerate(lines):
        if any(5 * len(s & t) >= 4 * len(s | t) for *_, t in lines[:n]):
            out[i, text].append(k)
    return dict(out)


def text_keys(spark, rows):
    texts = spark.createDataFrame([(t,) for _, t in rows], "text string")
    return {r["text"]: r["k"] for r in texts.selectExpr("text", "xxhash64(text) k").collect()}


def removed_by(docs):
    rows = op8.with_removed(docs).collect()
    return {(r["doc_id"], r["text"]): list(r["__removed"]) for r in rows if r["__removed"] is not None}


def some_lines(seed=4):
    """Documents of lines that are near copies of a few, some of them under repeated and null ids."""
    dice = random.Random(seed)
    base = [[f"w{dice.randrange(400)}" for _ in range(dice.choice([3, 5, 9, 14, 90, 150]))] for _ in range(12)]
    rows = []
    for i in range(25):
        lines = []
        for _ in range(4):
            line = list(dice.choice(base))
            for _ in range(dice.randrange(3)):
                line[dice.randrange(len(line))] = f"v{dice.randrange(50)}"
            lines.append(" ".join(line))
        rows.append((dice.choice([i, i, 7, None]), "\n".join(lines)))
    return rows


@pytest.mark.parametrize(("postings", "together"), [(512, 1 << 19), (3, 1 << 19), (3, 16)])
def test_lines_removed_with_short_and_long_lists(spark, monkeypatch, postings, together):
    monkeypatch.setattr(op8, "POSTINGS", postings)
    monkeypatch.setattr(op8, "TOGETHER", together)
    rows = some_lines()
    assert removed_by(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)) == removed(rows, text_keys(spark, rows))


def test_links_of_lists_with_the_same_classes(spark):
    # ten lists of the same sixty classes, each in an order of its own: one star around the least class
    dice, names = random.Random(5), list(range(100, 160))
    orders = [dice.sample(names, len(names)) for _ in range(10)]
    rows = op8.Postings(np.array([n for o in orders for n in o]), np.full(600, 20 * 4096), np.zeros(600, np.uint64), np.ones(600, np.int64))
    at = np.arange(600).reshape(10, 60)
    got = {link for some in at for link in rows.linked(np.repeat(some[0], 59), some[1:])}
    assert got == {(100, n) for n in names[1:]}
    assert len(rows.linked(np.repeat(at[:, 0], 59), at[:, 1:].ravel())) == 59


def test_lines_of_repeated_and_null_ids(spark):
    """A line goes for an earlier similar one only, whatever ids the rows have."""
    same, own = "a b c d e f g h i j", "unique unrelated line never seen before ok"
    rows = [(1, same), (2, same), (2, own), (2, own), ((1 << 63) - 1, "k l m n o p"), (None, "k l m n o p\nq r"), (None, "s t u v w"), (None, "x y z\nq r")]
    got = removed_by(spark.createDataFrame(rows, "doc_id long, text string"))
    assert got == removed(rows, text_keys(spark, rows)) and (2, own) not in got and got[None, "k l m n o p\nq r"][0] == 0
    out = op8.stage_line_dedup(spark, spark.createDataFrame(rows, "doc_id long, text string"), "").collect()
    left = sorted((r["doc_id"] or -1, r["text"]) for r in out)
    assert (2, own) in left and (2, same) not in left and (-1, "s t u v w") in left and len(left) == 6


def test_lines_of_edge_rows(spark, edge, nothing):
    assert removed_by(edge) == removed(ROWS, text_keys(spark, ROWS))
    assert op8.removals(nothing).count() == 0
    out = op8.stage_line_dedup(spark, edge, "")
    texts = {r["doc_id"]: r["text"] for r in out.collect()}
    # 7 repeats the passage of 5 and 9 the word of 8, so nothing is left of them
    assert out.columns == edge.columns and 7 not in texts and 9 not in texts and texts[3] is not None
    assert texts[1] is None and texts[11] == "a b c d e f g h i j" and texts[8] == "one"


def test_lines_of_the_small_table_in_any_partitions(small, plain, spark):
    want = removed(plain, text_keys(spark, plain))
    assert removed_by(small) == want and removed_by(small.repartition(7)) == want


def spans(rows, least):
    seen = defaultdict(set)
    text = {i: words(t) for i, t in rows if i is not None}
    for i, w in text.items():
        for k in range(len(w) - least + 1):
            seen[tuple(w[k : k + least])].add(i)
    out = {}
    for i, w in text.items():
        hit = set()
        for k in range(len(w) - least + 1):
            if len(seen[tuple(w[k : k + least])]) > 1:
                hit |= set(range(k, k + least))
        if hit:
            edges = [k for k in sorted(hit) if k - 1 not in hit]
            out[i] = ",".join(f"{a}:{next(b for b in range(a, len(w) + 1) if b not in hit)}" for a in edges)
    return out


def test_repeated_passages(spark, edge, nothing, small, plain):
    assert {r["doc_id"]: r["spans"] for r in op3.repeated_passages(small).collect()} == spans(plain, 50)
    assert {r["doc_id"]: r["spans"] for r in op3.repeated_passages(edge).collect()} == spans(ROWS, 50)
    assert op3.repeated_passages(nothing).count() == 0


def test_passages_that_hold_a_frequent_line(spark):
    """Pairs share some words and a line of 45 words that many others hold too; their tails differ from all others."""
    dice = random.Random(4)
    fresh = lambda n: [f"f{dice.randrange(10**9)}" for _ in range(n)]
    line = fresh(45)
    rows = [(i, " ".join(fresh(60) + line + fresh(60))) for i in range(300)]
    for k in range(40):
        own = fresh(8)
        rows += [(1000 + 2 * k + j, " ".join(fresh(60) + own + line + fresh(60))) for j in (0, 1)]
    found = op3.repeated_passages(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r["doc_id"]: r["spans"] for r in found} == spans(rows, 50)
    assert {r["doc_id"]: r["partner"] for r in found} == {1000 + k: 1000 + (k ^ 1) for k in range(80)}


def test_passages_held_once_here_and_often_there(spark):
    dice = random.Random(5)
    fresh = lambda n: [f"g{dice.randrange(10**9)}" for _ in range(n)]
    rows = []
    for k in range(40):
        passage = fresh(60)
        rows += [(2 * k, " ".join(fresh(40) + passage + fresh(40))), (2 * k + 1, " ".join(x for n in (30, 70, 90) for x in fresh(n) + passage) + " end")]
    rows += [(500, " ".join(x for n in range(200) for x in [f"h{n}", *passage]))]
    assert {r["doc_id"]: r["spans"] for r in op3.repeated_passages(spark.createDataFrame(rows, "doc_id long, text string")).collect()} == spans(rows, 50)


def test_passages_over_many_partitions(spark):
    """A passage in many documents, at partition ends too, and one that only repeats within its own document."""
    dice = random.Random(9)
    fresh = lambda n: [f"n{dice.randrange(10**9)}" for _ in range(n)]
    shared, own = fresh(60), fresh(55)
    rows = [(i, " ".join(fresh(dice.randrange(80)) + shared + fresh(dice.randrange(80)))) for i in range(60)] + [(100, " ".join(own + fresh(5) + own)), (101, " ".join(fresh(200)))]
    old = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "23")
    try:
        got = {r["doc_id"]: r["spans"] for r in op3.repeated_passages(spark.createDataFrame(rows, "doc_id long, text string").repartition(5)).collect()}
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", old)
    assert got == spans(rows, 50) and set(got) == set(range(60))


def test_pipeline_stages_keep_columns_and_clean_documents(spark, sf, small):
    docs = small
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf).cache()
        assert out.columns == docs.columns, name
        assert 0 < out.count() <= docs.count()
        docs = out
    last = corpus_pipeline.run(spark, sf)
    assert last.count() == docs.count() and {"doc_id", "piece_ids", "n_pieces"} <= set(last.columns)
    empty = small.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        empty = stage(spark, empty, sf)
    assert empty.count() == 0
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "line_dedup", "near_duplicates", "decontamination", "encode"]


def test_long_lists_are_split_by_a_second_word(spark, monkeypatch):
    """Lines that have only frequent words don't meet each other in blocks; wide ones meet by their sizes."""
    monkeypatch.setattr(op8, "POSTINGS", 16)
    monkeypatch.setattr(op8, "WIDE", 40)
    sent, in_blocks = [], op8.in_blocks
    monkeypatch.setattr(op8, "in_blocks", lambda rows, *rest: sent.append(rows.count()) or in_blocks(rows, *rest))
    dice = random.Random(9)
    lines = [[f"w{dice.randrange(120)}" for _ in range(dice.choice([12, 20, 30]))] for _ in range(160)] + [[f"w{dice.randrange(300)}" for _ in range(n)] for n in range(36, 60)]
    near = [[w if k else "other" for k, w in enumerate(line)] for line in lines[::7]]
    rows = [(i, " ".join(line)) for i, line in enumerate([*lines, *near])]
    want = removed(rows, text_keys(spark, rows))
    assert removed_by(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)) == want and len(want) >= 20
    # by their words alone several hundred rows met
    assert sent[0] <= 60, sent


def test_batches_without_postings(spark):
    """Lines too short for a prefix, and classes without a word of a long list."""
    assert removed_by(spark.createDataFrame([(1, "a b"), (2, "c\na b")], "doc_id long, text string")) == {(2, "c\na b"): [1]}
    lines = op8.lines_of(spark.createDataFrame([(1, "a b c d e f g h i j")], "doc_id long, text string"), spark.sparkContext.broadcast(np.arange(op8.BUCKETS)))
    assert op8.dealt(lines, 3).count() > 0 and op8.dealt(lines, 3, spark.sparkContext.broadcast(np.array([7], np.int32))).count() == 0
