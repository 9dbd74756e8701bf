"""Curves, joins, streams and reports around the indexes."""

import itertools

import duckdb
import pandas as pd
import pytest
from pyspark.sql import functions as F

from slicewise import experiments, queries as registry, streams
from slicewise.functions.boxes import intersects
from slicewise.functions.curves import decompose, hilbert_of
from slicewise.model import BoxSpec, RangeQuery
from slicewise.operators.base import Files, Places
from slicewise.operators.joins import asof, box_join, interval_join, range_broadcast
from slicewise.operators.nested import NestedSlicingIndex
from slicewise.operators.rtree import StrRTree
from slicewise.plans import metrics, study, workload
from slicewise.streaming.events import GrowingIndex

SF = "/root/testdata/sf0.001"
S2 = BoxSpec(("id",), 2)
SCHEMA2 = "id int, lo_0 double, hi_0 double, lo_1 double, hi_1 double"


@pytest.mark.parametrize("d,bits", [(2, 3), (3, 3), (1, 4)])
def test_hilbert_is_a_path_and_its_intervals_are_exact(d, bits):
    cells = list(itertools.product(range(1 << bits), repeat=d))
    at = {hilbert_of(c, bits): c for c in cells}
    assert sorted(at) == list(range(1 << bits * d))
    assert all(sum(abs(x - y) for x, y in zip(at[k], at[k + 1])) == 1 for k in range(len(at) - 1))
    found = {c for a, b in decompose((1,) * d, (5,) * d, bits, None, hilbert_of) for c in range(a, b + 1)}
    assert found == {hilbert_of(c, bits) for c in cells if all(1 <= x <= 5 for x in c)}


def test_box_join_equals_all_pairs(spark):
    rows = [(i, float(i % 9 - 4), float(i % 9 - 4 + i % 3), float(i // 9), float(i // 9 + i % 4)) for i in range(80)]
    a = spark.createDataFrame(rows, SCHEMA2)
    b = a.toDF("other", "qlo_0", "qhi_0", "qlo_1", "qhi_1")
    want = {(x[0], y[0]) for x in rows for y in rows if x[2] >= y[1] and x[1] <= y[2] and x[4] >= y[3] and x[3] <= y[4]}
    got = [tuple(r) for r in box_join(a, b, 1.5, 2).select("id", "other").collect()]
    assert len(got) == len(want) and set(got) == want
    assert {tuple(r) for r in range_broadcast(a, b, 2).select("id", "other").collect()} == want
    with pytest.raises(ValueError):
        range_broadcast(a, b, 2, most=79)


def test_interval_join_closed_ends_and_empty(spark):
    spans = spark.createDataFrame([(1, 0.0, 10.0), (2, 10.0, 10.0)], "s int, s_lo double, s_hi double").withColumn("k", F.lit(1))
    points = spark.createDataFrame([(7, 10.0), (8, 10.5), (9, 0.0)], "x int, p double").withColumn("k", F.lit(1))
    assert sorted((r["s"], r["x"]) for r in interval_join(spans, points, ["k"], 3.0).collect()) == [(1, 7), (1, 9), (2, 7)]
    assert interval_join(spans.where("s > 9"), points, ["k"], 3.0).count() == 0


def test_asof_carries_over_buckets_and_breaks_ties(spark):
    left = spark.createDataFrame([("a", 5.0, 1), ("a", 95.0, 2), ("a", 0.5, 3), ("b", 50.0, 4)], "k string, t double, id int")
    right = spark.createDataFrame([("a", 5.0, 10), ("a", 5.0, 11), ("a", 1.0, 12), ("a", 96.0, 13)], "k string, t double, id int")
    assert {r["id"]: r["found"] for r in asof(left, right, "k", 10.0).collect()} == {1: 11, 2: 11, 3: None, 4: None}


def test_growing_index_finds_boxes_wider_than_those_before(spark):
    q = RangeQuery(0, (3.0, 0.0), (5.0, 3.0))
    index = GrowingIndex(S2, most=2, tau=5)
    with pytest.raises(ValueError):
        index.query(q)
    seen = []
    for rows in ([(i, i / 10, i / 10 + 0.1, 0.0, 1.0) for i in range(100)], [(200, 1.0, 4.0, 1.0, 2.0)], [(201, -50.0, 50.0, 3.0, 9.0)]):
        index.append(spark.createDataFrame(rows, SCHEMA2))
        seen += rows
        found = sorted(r["id"] for r in index.query(q).collect())
    want = [i for i, a, b, c, d in seen if b >= 3 and a <= 5 and d >= 0 and c <= 3]
    assert len(index.parts) == 1 and want[-2:] == [200, 201] and found == want


@pytest.mark.parametrize("order", ["percentile", "hilbert"])
def test_other_packings_keep_every_row(spark, order):
    rows = [(i, float(i % 7), float(i % 7 + 1), float(i % 11), float(i % 11 + 1)) for i in range(300)] + [(400 + i, 3.0, 3.0, 3.0, 3.0) for i in range(100)]
    index = StrRTree(spark.createDataFrame(rows, SCHEMA2), S2, capacity=20, order=order)
    assert index.query(RangeQuery(0, (-1.0, -1.0), (99.0, 99.0))).count() == 400
    assert sorted(r["id"] for r in index.query(RangeQuery(1, (3.0, 3.0), (3.0, 3.0))).collect()) == sorted(r[0] for r in rows if r[1] <= 3 <= r[2] and r[3] <= 3 <= r[4])


def test_new_uniform_queries_find_more_and_more_slices_done(spark):
    rows = registry.QUERIES["e7_refined_share"](spark, SF).orderBy("window").collect()
    assert [r["n"] for r in rows] == [10] * 4 and rows[0]["refined"] < 5 and rows[-1]["refined"] > rows[0]["refined"]


def test_interval_function_equals_the_decomposition(spark):
    found = streams.d_udtf_intervals(spark, SF)
    assert any(f.endswith("orders.parquet") for f in found.inputFiles())
    got = found.groupBy("o_orderkey").agg(F.array_sort(F.collect_list(F.struct("code_lo", "code_hi"))).alias("v")).collect()
    rows = {r["o_orderkey"]: r for r in experiments.boxes(spark, SF, "uni3").collect()}
    at = lambda r, end: tuple(max(0, min(63, int(r[f"{end}_{i}"] // 156.25))) for i in range(3))
    assert len(got) == len(rows) > 0
    for r in got:
        b = rows[r["o_orderkey"]]
        assert [tuple(x) for x in r["v"]] == decompose(at(b, "lo"), at(b, "hi"), 6, 64)


def test_maps_are_of_the_parts(spark):
    got = registry.QUERIES["f_maps"](spark, SF)
    assert any(f.endswith("part.parquet") for f in got.inputFiles())
    want = duckdb.sql(registry.SQL["f_maps"].replace("FROM part", f"FROM '{SF}/part.parquet'")).fetchall()
    assert sorted(map(tuple, got.select("p_partkey", "name", "twice").collect())) == sorted(want)


def test_the_last_row_is_found_by_one_pass(spark):
    plan = registry.QUERIES["w_last"](spark, SF)._jdf.queryExecution().optimizedPlan().toString()
    assert "last(l_orderkey" in plan and "currentrow$(), unboundedfollowing$()" not in plan


def test_rows_find_their_box_by_a_key(spark):
    df = spark.createDataFrame([(i, i % 40 / 4, i % 40 / 4, i // 40 / 2, i // 40 / 2) for i in range(800)], SCHEMA2)
    tiles = [((), (float(x), float(y)), (x + 1.0, y + 2.0)) for x in range(10) for y in range(0, 10, 2)]
    rows, _ = Places(Files(df, "tiles"), [S2.at(i) for i in range(2)]).rows(tiles)
    assert "_cell" in rows._jdf.queryExecution().optimizedPlan().toString()
    got = rows.select("id", "_w", "lo_0", "lo_1").collect()
    assert len(got) == 800 and all(r["_w"] == int(r["lo_0"]) * 5 + int(r["lo_1"] // 2) for r in got)
    index = NestedSlicingIndex(df, S2, tau=5, policy="virtual")
    index.leaves(RangeQuery(0, (1.0, 1.0), (8.0, 8.0)))
    met = index.leaves(RangeQuery(1, (2.0, 2.0), (7.0, 7.0)))
    joined = index._joined(met)
    assert 0 < len(joined) < len(met) and index._located(joined).count() == sum(s.n for s in met)


def test_all_methods_in_a_trace_agree_on_hits(spark):
    df, log = experiments.boxes(spark, SF, "trade3"), {}
    for m in study.METHODS:
        log[m] = study.trace(df, experiments.T, m, experiments.W1[:2])
    assert all([r[4] for r in rows] == [r[4] for r in log["scan"]] for rows in log.values())
    at = {n.split()[0]: i for i, n in enumerate(study.LOG.split(", "))}
    n = df.count()
    for m, rows in log.items():
        assert all(r[at["candidates"]] >= r[at["hits"]] for r in rows)
        assert (m in study.INCREMENTAL) == (rows[0][at["moved"]] > 0)
        assert m == "scan" or rows[-1][at["size"]] > 0 and rows[-1][at["bytes"]] > 0
    assert log["nested"][1][at["candidates"]] < n / 10 and [r[at["scanned"]] for r in log["scan"]] == [n, n]


def test_deviation_of_clusters_as_sides_or_as_volume():
    domain = ((0, 100),) * 3
    wide, narrow = (workload.clustered(domain, 1, 200, 1e-3, sigma=s) for s in (1.0, "volume"))
    spread = lambda qs: pd.Series([q.lo[0] for q in qs]).std()
    assert 8 < spread(wide) < 12 and 0.08 < spread(narrow) < 0.12  # a side is 10 of 100, a volume a thousandth


def test_approximate_aggregates_are_within_their_bounds(spark):
    """HyperLogLog within three standard errors of 5 %, percentiles within a rank error of 1 / 10000, KLL within 2 % of rank."""
    values = [r[0] for r in experiments.boxes(spark, SF, "trade3").select("lo_0").collect()]
    frame = spark.createDataFrame([(v,) for v in values], "v double")
    n = frame.agg(F.approx_count_distinct("v")).first()[0]
    assert abs(n - len(set(values))) <= 0.15 * len(set(values))
    ranked = sorted(values)
    rank = lambda x: (sum(v < x for v in ranked) / len(ranked), sum(v <= x for v in ranked) / len(ranked))
    for p in (0.1, 0.5, 0.9):
        a, b = rank(frame.agg(F.percentile_approx("v", p, 10000)).first()[0])
        assert a - 2e-4 <= p <= b + 2e-4
        a, b = rank(frame.agg(F.expr(f"kll_sketch_get_quantile_double(kll_sketch_agg_double(v), {p}D)")).first()[0])
        assert a - 0.02 <= p <= b + 0.02


def test_hilbert_column_equals_the_function(spark):
    from slicewise.functions.curves import hilbert, hilbert_of

    cells = [(x, y) for x in range(16) for y in range(16)]
    got = spark.createDataFrame(cells, "x long, y long").select("x", "y", hilbert([F.col("x"), F.col("y")], 4).alias("h")).collect()
    assert {(r["x"], r["y"]): r["h"] for r in got} == {c: hilbert_of(c, 4) for c in cells} and sorted(r["h"] for r in got) == list(range(256))
    by = sorted(got, key=lambda r: r["h"])
    assert all(abs(a["x"] - b["x"]) + abs(a["y"] - b["y"]) == 1 for a, b in zip(by, by[1:]))


EVENT_MEASURES = ("x_break_even", "x_build_split", "x_convergence", "x_cumulative", "x_cumulative_ratio", "x_data_to_insight", "x_done_while_building", "x_first_over_scan", "x_insight_ratio")


@pytest.mark.parametrize("name", EVENT_MEASURES)
def test_measures_read_the_events(spark, name):
    got = registry.QUERIES[name](spark, SF)
    assert any(f.endswith("events.parquet") for f in got.inputFiles())
    con = duckdb.connect()
    con.sql(f"CREATE VIEW events AS SELECT * FROM read_parquet('{SF}/events.parquet')")
    want = con.sql(registry.SQL[name])
    assert sorted(map(str, map(tuple, got.select(*want.columns).collect()))) == sorted(map(str, want.fetchall()))


def test_reports_over_all_pairs_equal_those_of_each(spark):
    log = registry._log(spark)
    (row,) = metrics.break_evens(log, ("incremental",), ("static",)).collect()
    assert tuple(row) == ("incremental", "static", metrics.break_even(log, "incremental", "static").first()[0])
    met = metrics.pairs(log, ("incremental",), ("static",))
    assert met.where("a <= wait").count() == metrics.done_while_building(log, "incremental", "static").first()[0]
    assert sorted(map(tuple, met.select("qid", metrics.permille(F.col("a"), F.col("b"))).collect())) == sorted(map(tuple, metrics.ratios(log, "incremental", "static").collect()))


def test_methods_without_state_count_the_same_at_once(spark):
    df, at = experiments.boxes(spark, SF, "trade3"), {n.split()[0]: i for i, n in enumerate(study.LOG.split(", "))}
    same = [at[c] for c in ("run", "qid", "hits", "candidates", "moved", "reads", "scanned", "cuts", "intervals", "size")]
    for m in ("scan", "grid", "sortedcurve", "rtree"):
        one, all_ = study.trace(df, experiments.T, m, experiments.W1[:2]), study.at_once(df, experiments.T, m, experiments.W1[:2])
        assert [[r[i] for i in same] for r in one] == [[r[i] for i in same] for r in all_]


def test_an_index_is_built_once_for_several_logs(spark):
    df = experiments.boxes(spark, SF, "uni3")
    rtree = StrRTree(df, experiments.U)
    first = study.trace(df, experiments.U, "rtree", experiments.W2["v3"][:1], rtree)
    where = rtree._path
    again = study.trace(df, experiments.U, "rtree", experiments.W2["v3"][:1], rtree)
    assert again[0][2] == first[0][2] > 0 and rtree._path == where


def test_the_scan_holds_queries_as_rows(spark):
    """One condition a query in one aggregate was more code than the JVM compiles."""
    df = experiments.boxes(spark, SF, "trade3")
    queries = [RangeQuery(9, (0.0,) * 3, (5000.0 * k, 2600.0, 57.0)) for k in range(60)]  # qids may repeat
    met = study.held(df, experiments.T, queries).groupBy("qid").count()
    assert "count_if" not in met._jdf.queryExecution().analyzed().toString()
    steps = study.at_once(df, experiments.T, "scan", queries)
    assert [s[4] for s in steps] == [df.where(intersects(q, experiments.T)).count() if k % 20 == 0 else s[4] for k, (q, s) in enumerate(zip(queries, steps))]
    assert {r["qid"]: r["count"] for r in met.collect()} == {k: s[4] for k, s in enumerate(steps) if s[4]}


def test_queries_of_more_than_one_job_count_the_same(spark, monkeypatch):
    """One plan for all queries grew with the workload."""
    df = experiments.boxes(spark, SF, "trade3")
    logs = []
    for together in (2, 5):
        monkeypatch.setattr(study, "TOGETHER", together)
        logs.append([r[1:2] + r[4:-1] for r in study.at_once(df, experiments.T, "grid", experiments.W1[:5])])
    assert logs[0] == logs[1] and len(logs[0]) == 5
