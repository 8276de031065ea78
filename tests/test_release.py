"""Cells, releases, bounds as aggregations, streams, and registered queries against their SQL."""

from dataclasses import replace

import duckdb
import pytest
from pyspark.sql import functions as F

from cutrelease.functions.keep import register
from cutrelease.operators import blocks as B
from cutrelease.operators import bounds as L
from cutrelease.operators import cells as C
from cutrelease.operators import publish as P
from cutrelease.operators.defences import amplify, drop_random, perturb, pick_random, roll_up_value
from cutrelease.plans import oracle
from cutrelease.plans import queries as Q
from cutrelease.plans import workloads as W
from cutrelease.search.local import LocalTable, Search, cut_cost
from cutrelease.sources import tables as S
from cutrelease.spec import BLANK_VIOLATORS, DISCERN, DROP_ALL, DROP_MINIMUM, LOSS, NONE, SCHEMES, CutNode, ReleaseSpec, Thresholds, leaf_cut, root_cut
from cutrelease.streaming.windows import WindowReleases, stream_cells, window_cells

HALF = Thresholds.uniform(2)


@pytest.fixture(scope="module")
def toy(spark):
    work = W.toy(spark)
    return work, work.cells().cache()


def test_cells_and_labels(spark, toy):
    work, cells = toy
    assert cells.agg(F.sum("cnt")).first()[0] == 10
    out = {r["id"]: (r["education"], r["country"]) for r in C.generalize(work.rows, work.spec, ((1, 4), (0,))).collect()}
    assert out[1] == ("Sec", "AnyCountry") and out[9] == ("Uni", "AnyCountry")
    joined = C.generalize(work.rows, work.spec, ((1, 4), (0,)), literal_leaves=0)
    assert {r["id"]: (r["education"], r["country"]) for r in joined.collect()} == out
    assert "BroadcastHashJoin" not in C.generalize(work.rows, work.spec, ((1, 4), (0,)))._jdf.queryExecution().executedPlan().toString()
    assert C.occurrences(cells, work.trees) == LocalTable.of_cells(cells).occurrences(work.trees)


def test_missing_values_are_dropped_or_raise(spark, toy):
    work, _ = toy
    rows = work.rows.unionByName(spark.createDataFrame([(11, None, "UK", "Flu"), (12, "Jr", "Mars", "Flu"), (13, "Jr", "UK", None)], work.rows.schema))
    assert C.build(rows, work.spec).agg(F.sum("cnt")).first()[0] == 10
    strict = ReleaseSpec(work.spec.qi, work.spec.sa, work.spec.id, work.spec.cls, "error")
    with pytest.raises(Exception, match="missing"):
        C.encode(rows, strict).collect()
    assert C.encode(work.rows, strict).count() == 10


@pytest.mark.parametrize("scheme", SCHEMES)
def test_releases_are_safe_and_account_for_all_rows(spark, toy, scheme):
    work, cells = toy
    table = LocalTable.of_cells(cells)
    for cut in (((1, 4), (1, 4)), ((1, 5, 6), (0,)), leaf_cut(work.trees), root_cut(work.trees)):
        out = P.release(work.rows, work.spec, cut, cells, HALF, scheme).cache()
        task = table.task(work.trees, HALF, scheme, LOSS)
        cost, gone = cut_cost(table, work.trees, cut, task)
        bad = P.check_release(out, ["education", "country"], HALF).count()
        assert (bad > 0) == (scheme == NONE and cost is None)
        lost = 10 - out.count() if scheme.startswith("DROP") else out.where("sa_blanked").count()
        assert lost == gone
        assert sorted(r[0] for r in P.dropped_rows(work.rows, work.spec, out).collect()) == sorted({*range(1, 11)} - {r["id"] for r in out.collect()})
        if cost is not None:
            assert int(B.cost(cells, work.trees, cut, HALF, scheme, LOSS).first()["total"]) == cost
        for t in work.trees:
            assert P.overlapping_labels(out, t).count() == 0


def test_column_bounds_equal_array_bounds(spark):
    work = W.cust(spark, "/root/testdata/sf0.001")
    cells = work.cells().cache()
    table = LocalTable.of_cells(cells)
    node = next(iter(CutNode.root(work.trees).children()))
    for scheme, metric, make in (
        (BLANK_VIOLATORS, LOSS, lambda c, f: L.bound_blank(cells, work.trees, c, f, HALF)),
        (DROP_ALL, DISCERN, lambda c, f: L.bound_drop_sorted(cells, work.trees, c, f, HALF, DROP_ALL, DISCERN, 150)),
        (DROP_MINIMUM, LOSS, lambda c, f: L.bound_drop_sorted(cells, work.trees, c, f, HALF, DROP_MINIMUM, LOSS)),
    ):
        one = Search(table, work.trees, table.task(work.trees, HALF, scheme, metric))
        one.start(node)
        assert int(L.table_bound(make(node.cut(), node.finest())).first()[0]) <= one.total_bound()


def test_roll_up_keeps_costs_of_coarser_cuts(spark):
    work = W.cust(spark, "/root/testdata/sf0.001")
    table = LocalTable.of_cells(work.cells())
    fine = (work.trees[0].level_cut(1), work.trees[1].level_cut(2))
    small = table.merged(work.trees, fine)
    task = table.task(work.trees, HALF, DROP_MINIMUM, LOSS)
    for cut in (fine, (work.trees[0].level_cut(1), (0,)), root_cut(work.trees)):
        assert cut_cost(small, work.trees, cut, task) == cut_cost(table, work.trees, cut, task)
    assert C.roll_up(work.cells(), work.trees, fine).count() == len(small.cnt)


def test_defences(spark, toy):
    work, _ = toy
    cut = ((2, 3, 4), (1, 4))
    rolled = roll_up_value(cut, work.trees, 3)
    assert rolled != cut and all(len(t.leaf_labels(c)) == t.n_leaves for t, c in zip(work.trees, rolled, strict=True))
    assert roll_up_value(root_cut(work.trees), work.trees, 1) == root_cut(work.trees)
    assert pick_random([(1, cut), (2, rolled)], 5) == pick_random([(1, cut), (2, rolled)], 5)
    assert drop_random(spark.range(10_000), "id", 0.1, 1).count() == pytest.approx(9000, abs=150)
    out, _ = perturb(work.rows, work.spec, cut, HALF, DROP_MINIMUM, p_drop=0.3, seed=2)
    assert P.check_release(out, ["education", "country"], HALF).count() == 0
    coded = C.encode(work.rows, work.spec)
    more = amplify(coded, work.spec.names, [4, 4], 5).cache()
    assert more.count() == 50 and more.where("variant = 0").select(*coded.columns).exceptAll(coded).count() == 0
    changed = more.alias("v").join(coded.alias("o"), "id").where("v.variant > 0").select(((F.col("v.leaf_1") != F.col("o.leaf_1")) | (F.col("v.leaf_2") != F.col("o.leaf_2"))).alias("c"))
    assert changed.where("c").count() > 10


def test_sql_functions(spark):
    register(spark)
    assert list(spark.sql("select keep_counts(array(3L, 2L, 1L), array(1L, 1L, 1L), array(3L, 3L, 3L)) k").first()["k"]) == [1, 1, 1]
    assert spark.sql("select count(*) n from enumerate_cuts(array(-1, 0, 1, 1, 0, 4, 4))").first()["n"] == 5
    assert sorted(r[0] for r in spark.sql("select * from cut_children(array(-1, 0, 1, 1, 0), 1)").collect()) == [2, 3]


def test_sources_and_sinks(spark, toy, tmp_path):
    work, cells = toy
    (tmp_path / "tree.csv").write_text("child,parent\nany,\na,any\nb,any\n")
    assert S.read_tree(spark, str(tmp_path / "tree.csv"), "x").n_cuts() == 2
    out = P.release(work.rows, work.spec, ((1, 4), (1, 4)), cells, HALF, DROP_ALL)
    S.write_release(out, str(tmp_path / "out"), partition_by="education")
    assert spark.read.parquet(str(tmp_path / "out")).count() == out.count()
    S.write_release(out, str(tmp_path / "csv"), "csv")
    S.write_cells(cells, str(tmp_path / "cells"), work.trees[0], 0)
    assert spark.read.parquet(str(tmp_path / "cells")).where("top = 1").agg(F.sum("cnt")).first()[0] == 4


def some_events(spark, folder, parts):
    """Event files of the small table, by a rule of the event id."""
    events = spark.read.parquet("/root/testdata/sf0.001/events.parquet")
    (folder / "in").mkdir()
    for k, rule in enumerate(parts):
        events.where(rule).coalesce(1).write.parquet(str(folder / f"p{k}"))
        next((folder / f"p{k}").glob("part*")).rename(folder / "in" / f"events{k}.parquet")
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def test_streams(spark, tmp_path):
    """Windows are released once each, whatever files their events come in; repeated events count once."""
    rows = some_events(spark, tmp_path, ["event_id % 2 = 0", "event_id % 2 = 1 or event_id < 50"])
    run = WindowReleases(spark, str(tmp_path / "out"), Thresholds.uniform(3), DROP_MINIMUM, LOSS, late="60 days")
    log = run.run(S.event_stream(spark, str(tmp_path / "in")), close=True).collect()
    want = {r["w"]: r["n"] for r in rows.groupBy(F.window("ts", "7 days")["start"].alias("w")).agg(F.count("event_id").alias("n")).collect()}
    assert sorted(r["window_start"] for r in log) == sorted(want) and all(r["status"] == "RELEASED" and 0 < r["n_rows"] <= want[r["window_start"]] for r in log)
    out = spark.read.parquet(str(tmp_path / "out" / "released"))
    assert out.groupBy("id").count().where("count > 1").count() == 0
    for name in [r[0] for r in out.select("of_window").distinct().collect()]:
        assert P.check_release(out.where(F.col("of_window") == name), ["hour", "weekday", "k"], Thresholds.uniform(3)).count() == 0
    assert run.run(S.event_stream(spark, str(tmp_path / "in")), close=True).count() == len(log)
    assert window_cells(rows).agg(F.sum("cnt")).first()[0] <= 1000
    assert window_cells(rows, slide="1 day").count() >= window_cells(rows).count()
    assert window_cells(rows, session="1 hour").count() > 0


def test_windows_without_a_cut_and_late_events(spark, tmp_path):
    rows = some_events(spark, tmp_path, ["true"])
    run = WindowReleases(spark, str(tmp_path / "out"), Thresholds.uniform(50), "NONE", LOSS, late="1 day")
    log = run.run(S.event_stream(spark, str(tmp_path / "in"))).collect()
    assert log and all(r["status"] == "BLOCKED" and r["cost"] is None for r in log)
    closed = {r["window_start"] for r in log}
    assert max(closed) < rows.agg(F.max("ts")).first()[0]  # the last window is open yet
    run.batch(rows.where(F.window("ts", "7 days")["start"].isin(*closed)).limit(3), 7)
    assert spark.read.parquet(str(tmp_path / "out" / "late")).count() == 3 and {r["window_start"] for r in run.log().collect()} == closed


def test_streamed_cells_of_closed_windows(spark, tmp_path):
    rows = some_events(spark, tmp_path, ["event_id % 2 = 0", "event_id % 2 = 1"])
    got = stream_cells(spark, str(tmp_path / "in"), str(tmp_path / "cells"), str(tmp_path / "check"), late="60 days")
    assert set(got.columns) == set(window_cells(rows).columns) and got.select("window_start").distinct().count() < window_cells(rows).select("window_start").distinct().count() + 1


@pytest.mark.parametrize("kind", ["string", "date", "double"])
def test_dropped_rows_for_ids_of_any_type(spark, kind):
    """Which rows go follows the order of the ids, with gaps and a common beginning."""
    work = W.cust(spark, "/root/testdata/sf0.001")
    long = F.col("c_custkey")
    made = {"string": F.concat(F.lit("user-0"), F.lpad((long * 7919 % 1000).cast("string"), 3, "0"), F.lit("é")), "date": F.date_add(F.lit("2000-01-01"), (long * 31 % 977).cast("int")), "double": F.pow(F.lit(1.9), long % 150)}[kind]
    spec = replace(work.spec, id=lambda: made)
    cut, third = tuple((0,) for _ in work.trees), Thresholds.custom({"BUILDING": (1, 9), "MACHINERY": (1, 12)}, (1, 1))
    out = P.release(work.rows, spec, cut, work.cells(), third, DROP_MINIMUM, salts=5)
    kept = {(r["sa"], r["id"]) for r in out.collect()}
    for value in ("BUILDING", "MACHINERY"):
        rows = [(r["cls"], r["id"]) for r in C.encode(work.rows, spec).where(F.col("sa") == value).collect()]
        n, total = sum(s == value for s, _ in kept), len(rows)
        major = [c for c in (0, 1)][int(C.encode(work.rows, spec).agg(F.avg("cls")).first()[0] > 0.5)]
        best = sorted(rows, key=lambda r: (r[0] == major, r[0], r[1]), reverse=True)[:n]
        assert 0 < n < total and {i for s, i in kept if s == value} == {i for _, i in best}


CHEAP = [
    "cells_cust", "cells_ord", "cells_doc", "cells_conv", "cells_evt", "occurrences_cust", "cut_list_cust", "roll_up_finest_cust", "grouping_sets_ord", "range_lookup_balance", "confidence_cust", "violations_uniform_cust",
    "thresholds_by_frequency_ord", "min_removals_cust", "min_removals_recursive_cust", "kept_closed_form_cust", "residual_risk_cust", "suppress_drop_minimum_cust", "published_drop_minimum_cust", "published_blank_violators_cust",
    "cost_loss_drop_minimum_cust", "cost_classify_drop_minimum_cust", "cost_discern_drop_all_cust", "bound_generic_cust", "bound_drop_sorted_cust", "optimum_loss_drop_minimum_cust_l3", "full_domain_cust", "quota_window_ord", "stream_cells_evt", "bound_safe_discern_cust", "common_blocks_cust", "optimum_doc_loss_custom", "optimum_doc_discern_custom", "gap_full_domain_cust",
]


@pytest.mark.parametrize("name", CHEAP)
def test_query_equals_its_sql(spark, sf, name):
    con = duckdb.connect()
    for t in S.TABLES:
        con.execute(f"create view {t} as select * from read_parquet('{sf}/{t}.parquet')")
    got = Q.QUERIES[name](spark, sf)
    found = con.execute(oracle.ORACLES[name])
    names = [d[0] for d in found.description]
    assert sorted(names) == sorted(got.columns)
    want = sorted((tuple(map(str, r)) for r in found.fetchall()))
    assert sorted(tuple(str(r[c]) for c in names) for r in got.collect()) == want


def test_every_oracle_has_a_query_and_the_entry_runs(spark):
    import __spark_entry__ as entry

    queries = entry.queries()
    assert set(entry.oracle_sql()) <= set(queries)
    assert entry.entry(spark).count() > 0
