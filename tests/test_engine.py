"""The indexes: worked fixtures, invariants, and equality with the full scan and with SQL."""

import itertools
import math
import re

import duckdb
import pytest
from pyspark.sql import functions as F

from slicewise import queries as registry
from slicewise.functions.boxes import intersects
from slicewise.functions.curves import decompose, morton_of, next_in_box
from slicewise.model import BoxSpec, RangeQuery, validate_boxes
from slicewise.operators.base import FullScan
from slicewise.operators.cracking import ColumnCracker, CurveCracking, SortedCurve, enclosing
from slicewise.operators.grid import UniformGrid, sweep
from slicewise.operators.joins import box_join, nearest
from slicewise.operators.nested import NestedSlicingIndex, midpoint, slice_type, threshold_ladder
from slicewise.operators.octree import IncrementalOctree
from slicewise.operators.rtree import StrRTree
from slicewise.plans import workload
from slicewise.sources.carriers import CARRIERS, boxes

SF = "/root/testdata/sf0.001"
S2 = BoxSpec(("id",), 2)
SCHEMA2 = "id int, lo_0 double, hi_0 double, lo_1 double, hi_1 double"
# fixed values: ten boxes (x from, to, y from, to)
TEN = [(6, 7, 1, 1.75), (2.25, 3, 1, 1.5), (0.5, 1.5, 3, 3.75), (3, 3.75, 2.5, 3.25), (2.5, 3.75, 6, 6.75), (5.25, 6.25, 8, 8.75), (3.5, 4.5, 5.5, 6.5), (7.5, 8.5, 6, 7), (4.5, 6, 2, 3), (8, 9, 9.25, 10)]


def two(spark, rows):
    return spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(rows)], SCHEMA2)


def ids(df):
    return sorted(r["id"] for r in df.collect())


@pytest.mark.parametrize("policy", ["virtual", "touched_only", "eager"])
def test_worked_example(spark, policy):
    index = NestedSlicingIndex(two(spark, TEN), S2, taus=[4, 2], policy=policy)
    assert ids(index.query(RangeQuery(1, (3.5, 6.0), (4.0, 9.0)))) == [4, 6]
    assert [s.n for s in index.top] == [1, 4, 5] and [s.refined for s in index.top] == [True, True, False]
    assert [s.n for s in index.top[1].children] == [2, 2]
    assert (index.counts["candidates"], index.counts["moved"], index.counts["cuts"]) == (2, 14, 4)
    index.counts.clear()
    assert ids(index.query(RangeQuery(2, (4.75, 1.5), (5.5, 3.5)))) == [8]
    assert (index.counts["candidates"], index.counts["moved"], index.counts["cuts"]) == (2, 5, 1)
    assert [s.n for s in index.top] == [1, 4, 2, 3]


def test_a_box_that_begins_before_the_query_is_found(spark):
    rows = [(1, 4, 1, 2), *((i / 10, i / 10 + 0.1, 0, 1) for i in range(100))]
    q = RangeQuery(0, (3.0, 0.0), (5.0, 3.0))
    assert 0 in ids(NestedSlicingIndex(two(spark, rows), S2, tau=5).query(q))
    kept = two(spark, rows).where((F.col("lo_0") >= 3) & (F.col("lo_0") <= 5)).where(intersects(q, S2))
    assert 0 not in ids(kept)  # what the middle part alone would give


METHODS = {
    "nested": lambda df, s: NestedSlicingIndex(df, s, tau=20),
    "nested virtual": lambda df, s: NestedSlicingIndex(df, s, tau=20, policy="virtual"),
    "nested upper": lambda df, s: NestedSlicingIndex(df, BoxSpec(s.keys, s.d, "upper"), tau=20),
    "curve cracking": lambda df, s: CurveCracking(df, s),
    "sorted curve": lambda df, s: SortedCurve(df, s, mode="naive"),
    "octree": lambda df, s: IncrementalOctree(df, s),
    "octree replicate": lambda df, s: IncrementalOctree(df, s, assign="replicate"),
    "grid": lambda df, s: UniformGrid(df, s, 8),
    "grid refpoint": lambda df, s: UniformGrid(df, s, 8, "replicate", "refpoint"),
    "r-tree": lambda df, s: StrRTree(df, s),
}


@pytest.mark.parametrize("name", METHODS)
def test_methods_equal_the_scan_on_edge_queries(spark, name):
    """Queries that repeat, shift, contain, touch, are empty, cover all, or have no volume; boxes with ties and duplicates."""
    rows = [(i % 7, i % 7 + 1, i // 7, i // 7 + (i % 3)) for i in range(150)] + [(3, 3, 3, 3)] * 40
    df = two(spark, rows).cache()
    index, scan = METHODS[name](df, S2), FullScan(df, S2)
    for k, (lo, hi) in enumerate([((2, 2), (4, 5)), ((2, 2), (4, 5)), ((3, 3.5), (5, 6.5)), ((2.5, 3), (3, 4)), ((1, 1), (6, 9)), ((-9, -9), (99, 99)), ((50, 50), (60, 60)), ((8, 0), (9, 30)), ((3, 3), (3, 3))]):
        q = RangeQuery(k, tuple(map(float, lo)), tuple(map(float, hi)))
        assert ids(index.query(q)) == ids(scan.query(q)), (name, q)


@pytest.mark.parametrize("name", METHODS)
@pytest.mark.parametrize("rows", [[], [(0, 1, 0, 1)]])
def test_methods_on_no_or_one_box(spark, name, rows):
    q = RangeQuery(0, (0.5, 0.5), (2.0, 2.0))
    assert ids(METHODS[name](two(spark, rows), S2).query(q)) == list(range(len(rows)))


def test_invariants_after_each_query(spark):
    spec = CARRIERS["trade3"].spec
    df = boxes(spark, SF, "trade3").cache()
    index = NestedSlicingIndex(df, spec, policy="virtual")
    for q in registry.load("trade3", 1e-3, 3):
        index.query(q).count()
        stack = [index.top]
        while stack:
            family = stack.pop()
            level = family[0].level
            assert all(a.cut[level][1] <= b.cut[level][0] for a, b in itertools.pairwise(family))  # in order, no overlap
            for s in family:
                assert s.n <= index.taus[level] or not s.refined or s.oversize
                if s.children:
                    assert s.refined and sum(c.n for c in s.children) == s.n
                    stack.append(s.children)
        assert sum(s.n for s in index.top) == df.count()
    some = [s for s in index.catalog() if s.refined][:5]
    for s in some:
        got = df.where(s.where(spec)).agg(F.count("*"), *(F.min(f"lo_{i}") for i in range(3)), *(F.max(f"hi_{i}") for i in range(3))).first()
        assert got[0] == s.n and all(s.lo[i] <= got[1 + i] and s.hi[i] >= got[4 + i] for i in range(3))


def test_a_repeated_query_moves_nothing_and_reads_its_segments_only(spark):
    spec = CARRIERS["uni3"].spec
    index = NestedSlicingIndex(boxes(spark, SF, "uni3"), spec)
    q = registry.load("uni3", 1e-2, 1)[0]
    first = index.query(q).count()
    moved, cuts = index.counts["moved"], index.counts["cuts"]
    warm = index.query(q)
    plan = warm._jdf.queryExecution().executedPlan().toString()
    assert warm.count() == first and (index.counts["moved"], index.counts["cuts"]) == (moved, cuts)
    assert "Exchange" not in plan and "PushedFilters: [" in plan and all("slices-" in f for f in warm.inputFiles())


def file_scans(df) -> int:
    return df._jdf.queryExecution().executedPlan().toString().count("FileScan")


def test_slices_are_counted_by_one_scan_and_later_queries_open_their_files(spark, tmp_path):
    """One scan of a table for all slices of all levels that a query cuts; later queries in a first-level slice read its files alone."""
    spec = CARRIERS["uni3"].spec
    df = boxes(spark, SF, "uni3")
    index, seen = NestedSlicingIndex(df, spec), []
    celled = index._celled
    index._celled = lambda plans: seen.append((file_scans(out := celled(plans)), sorted({f for p in plans for f in p.slice.files}), out.inputFiles())) or out
    index.query(RangeQuery(0, (4000.0,) * 3, (6000.0,) * 3)).count()
    assert seen and all(n == 1 for n, _, _ in seen)
    seen.clear()
    near = [s for s in index.top if s.cut[0][0] <= 5000 < s.cut[0][1]][0]
    inside = (near.cut[0][0] + near.cut[0][1]) / 2
    q = RangeQuery(1, (inside, 100.0, 100.0), (inside, 3000.0, 3000.0))
    got = index.query(q)
    assert got.count() == FullScan(df, spec).query(q).count() and seen
    for n, files, paths in seen:  # neither the source nor files of other slices
        assert n == 1 and files and len(paths) == len(files) and all("slices-" in x for x in paths)
    assert all("slices-" in x for x in got.inputFiles()) or not got.inputFiles()


@pytest.mark.parametrize("options", [{"policy": "deferred"}, {"policy": "eager", "file_rows": 25}, {"ext_scope": "slice"}, {"recurse": "all", "midpoint": "floor"}])
def test_slices_after_queries_do_not_depend_on_how_they_are_kept(spark, options):
    """Slices by level, candidates and answers of each policy; files hold each row once among the live slices."""
    df, spec = boxes(spark, SF, "trade3").cache(), CARRIERS["trade3"].spec
    a, b = NestedSlicingIndex(df, spec, policy="virtual", **{k: v for k, v in options.items() if k not in ("policy", "file_rows")}), NestedSlicingIndex(df, spec, **options)
    for q in registry.load("trade3", n=2):
        want = sorted(map(tuple, FullScan(df, spec).query(q).select(*spec.keys).collect()))
        assert sorted(map(tuple, a.query(q).select(*spec.keys).collect())) == want
        assert sorted(map(tuple, b.query(q).select(*spec.keys).collect())) == want
    b.settle()
    shape = lambda index: sorted((s.level, s.cut, s.n, s.refined, tuple(s.lo), tuple(s.hi)) for s in index.catalog())
    assert shape(a) == shape(b) and {s.level for s in a.catalog()} == {0, 1, 2}
    b.counts.clear(), a.counts.clear()
    for q in registry.load("trade3", n=2):
        a.query(q), b.query(q)
    assert a.counts["candidates"] == b.counts["candidates"] < 0.2 * df.count() and not b.counts["moved"] and b.last_refined
    if options.get("policy") != "virtual":
        ends = [s for s in b.catalog() if not s.children and s.files]
        rows, _ = b.places.rows([(s.files, [x for x, _ in s.cut] + [-math.inf] * (3 - len(s.cut)), [y for _, y in s.cut] + [math.inf] * (3 - len(s.cut))) for s in ends])
        assert rows.count() == sum(s.n for s in ends) == rows.select(*spec.keys).distinct().count()


def test_a_deferred_query_answers_before_it_refines(spark):
    df, spec = boxes(spark, SF, "uni3"), CARRIERS["uni3"].spec
    index, q = NestedSlicingIndex(df, spec, policy="deferred"), RangeQuery(0, (4000.0,) * 3, (6000.0,) * 3)
    first = index.query(q)
    assert len(index.catalog()) == 1 and index.counts["candidates"] == df.count() and not index.counts["moved"]
    again = index.query(q)
    assert index.counts["written"] and index.counts["moved"] and again.count() == first.count()
    index.counts.clear()
    index.query(q)
    assert not index.counts["moved"] and index.counts["candidates"] < df.count() / 10 and not index.pending


def test_catalog_saved_and_loaded_and_vacuum(spark, tmp_path):
    df, spec = boxes(spark, SF, "uni3"), CARRIERS["uni3"].spec
    index = NestedSlicingIndex(df, spec, policy="eager", file_rows=400)
    queries = workload.uniform(CARRIERS["uni3"].domain, 4, 1e-2)
    want = [FullScan(df, spec).query(q).count() for q in queries]
    assert [index.query(q).count() for q in queries] == want
    where = index.save(str(tmp_path), 1)
    with pytest.raises(Exception):
        index.save(str(tmp_path), 1)  # another writer was first
    again = NestedSlicingIndex.load(df, spec, where, policy="eager")
    shape = lambda index: sorted((s.level, s.cut, s.n, s.refined, s.files, s.own, tuple(s.lo), tuple(s.hi), tuple(s.ext)) for s in index.catalog())
    assert shape(again) == shape(index)
    assert [again.query(q).count() for q in queries] == want and not again.counts["moved"] and not again.counts["written"]
    before = index.files.size()
    assert index.vacuum(live=0.9) > 0 and index.files.size() < before and [index.query(q).count() for q in queries] == want
    assert index.files.there() == {f for s in index.catalog() if not s.children for f in s.files}


@pytest.mark.parametrize("bad", [(math.nan, 1, 0, 1), (0, math.inf, 0, 1), (None, 1, 0, 1), (2, 1, 0, 1)])
def test_indexes_refuse_faulty_boxes(spark, bad):
    df = spark.createDataFrame([(0, 0.0, 1.0, 0.0, 1.0), (1, *(None if v is None else float(v) for v in bad))], SCHEMA2)
    for make in (*METHODS.values(), ColumnCracker):
        with pytest.raises(ValueError):
            make(df, S2).query(RangeQuery(0, (0.0, 0.0), (1.0, 1.0)))


@pytest.mark.parametrize("d", [4, 8])
def test_more_dimensions(spark, d):
    name = f"vec{d}p"
    df, spec = boxes(spark, SF, name).cache(), CARRIERS[name].spec
    index = NestedSlicingIndex(df, spec, tau=10)
    for q in (RangeQuery(0, (-0.1,) * d, (0.15,) * d), RangeQuery(1, (-0.15,) * d, (0.05,) * d)):
        assert index.query(q).count() == FullScan(df, spec).query(q).count() > 0
    assert max(s.level for s in index.catalog()) == d - 1


def test_octree_splits_by_one_scan(spark):
    df, spec = boxes(spark, SF, "uni3"), CARRIERS["uni3"].spec
    index, q = IncrementalOctree(df, spec), RangeQuery(0, (3000.0,) * 3, (5000.0,) * 3)
    rows, seen = index._rows, []
    index._rows = lambda cells, **more: seen.append(file_scans(out := rows(cells, **more))) or out
    for _ in range(4):
        assert index.query(q).count() == FullScan(df, spec).query(q).count()
    assert seen and max(seen) == 1
    assert not [c for c in index._touched(q) if index._open(c)] and index.last_refined
    assert "Exchange" not in index.query(q)._jdf.queryExecution().executedPlan().toString()


def test_rtree_reads_the_ranges_of_its_nodes(spark):
    df, spec = boxes(spark, SF, "uni3"), CARRIERS["uni3"].spec
    index, q = StrRTree(df, spec), RangeQuery(0, (3000.0,) * 3, (5000.0,) * 3)
    got = index.query(q)
    assert got.count() == FullScan(df, spec).query(q).count()
    plan = spark._jvm.org.apache.spark.sql.api.python.PythonSQLUtils.explainString(got._jdf.queryExecution(), "formatted")
    assert re.search(r"PushedFilters: \[.*\(node,", plan) and index.counts["candidates"] < df.count()


def test_rtree_candidates_of_many_queries_take_one_small_plan(spark):
    """One scan of each level for twenty queries, as for one; the counts are those of the candidates themselves."""
    report = registry.QUERIES["e1_candidates_rtree_trade3"](spark, SF)
    assert file_scans(report) <= 3 and report.count() == 20
    index = StrRTree(boxes(spark, SF, "uni3"), CARRIERS["uni3"].spec)
    whole, off = RangeQuery(7, (-1e9,) * 3, (1e9,) * 3), RangeQuery(8, (-9.0,) * 3, (-8.0,) * 3)
    queries = [*registry.load("uni3", 1e-2, 3), whole, off, whole]
    got = sorted((r["qid"], r["n"]) for r in index.tested(queries).collect())
    assert got == sorted((q.qid, index.candidates(q).count()) for q in queries) and got[-3:] == [(7, 1500), (7, 1500), (8, 0)]
    assert file_scans(index.tested(queries * 10)) == file_scans(index.tested([off])) == len(index.levels)
    assert [tuple(r) for r in StrRTree(two(spark, []), S2).tested([RangeQuery(3, (0.0,) * 2, (1.0,) * 2)]).collect()] == [(3, 0)]


def test_many_curve_intervals_push_few_ranges(spark):
    df, spec = boxes(spark, SF, "uni3"), CARRIERS["uni3"].spec
    for make in (lambda: SortedCurve(df, spec, bits=6, mode="exact"), lambda: CurveCracking(df, spec, bits=6, mode="exact"), lambda: CurveCracking(df, spec, bits=6, curve="hilbert")):
        index, q = make(), RangeQuery(0, (3000.0,) * 3, (5000.0,) * 3)
        found = index.intervals(q)
        assert len(found) > 32 and index.query(q).count() == FullScan(df, spec).query(q).count()
    spans = [(0, 1), (5, 6), (8, 9), (100, 101), (103, 104)]
    assert enclosing(spans, 2) == [(0, 9), (100, 104)] and enclosing(spans, 5) == spans


def test_wide_boxes_are_joined_on_coarser_grids(spark):
    g = workload.Numbers(3)
    make = lambda n, lo, hi: [(i, *(v for _ in range(2) for x in [1000 * g.uniform() - 200] for v in (x, x + (0 if i % 9 == 0 else 3000 if i % 7 == 0 else 5 * g.uniform())))) for i in range(n)]
    a = spark.createDataFrame(make(200, 0, 0), "a int, lo_0 double, hi_0 double, lo_1 double, hi_1 double")
    b = spark.createDataFrame(make(150, 0, 0), "b int, qlo_0 double, qhi_0 double, qlo_1 double, qhi_1 double")
    got = box_join(a, b, 4.0, 2)
    want = {(x["a"], y["b"]) for x in a.collect() for y in b.collect() if all(x[f"hi_{i}"] >= y[f"qlo_{i}"] and x[f"lo_{i}"] <= y[f"qhi_{i}"] for i in range(2))}
    assert sorted((r["a"], r["b"]) for r in got.collect()) == sorted(want) and len(want) > 1000


def test_nearest_boxes_wherever_they_lie(spark):
    df = two(spark, [(x, x + 1, 0, 1) for x in (10**6, 2 * 10**6, -(10**6))])
    for k, want in ((1, [0]), (2, [0, 2]), (5, [0, 2, 1])):
        assert [r["id"] for r in nearest(NestedSlicingIndex(df, S2), (1.0, 0.0), k, 1.0).orderBy("rank").collect()] == want


def test_coordinate_reads_of_the_first_query(spark):
    """The nested index looks at one dimension at a time over ever fewer boxes; the octree at all of them."""
    df, spec = boxes(spark, SF, "trade3").cache(), CARRIERS["trade3"].spec
    q = registry.load("trade3")[0]
    a, b = NestedSlicingIndex(df, spec, policy="virtual"), IncrementalOctree(df, spec)
    a.query(q), b.query(q)
    assert a.counts["reads"] < b.counts["reads"] and a.counts["candidates"] < b.counts["candidates"]


def test_threshold_ladder_and_slice_types():
    # fixed values: the study's sizes
    assert [threshold_ladder(n, 60, 3) for n in (450_000_000, 500_000_000, 10**9)] == [[2304960, 11760, 60], [2472540, 12180, 60], [3932160, 15360, 60]]
    assert threshold_ladder(10, 2, 2) == [6, 2] and threshold_ladder(0, 60, 2) == [60, 60]
    assert [slice_type(0, 10, *c) for c in ((2, 4), (-1, 4), (-1, 11))] == ["both", "one", "none"]
    assert midpoint(0, 5, "floor") == 2 and midpoint(0.1, 0.2, "floor") == pytest.approx(0.15)


def test_decomposition_equals_brute_force():
    bits, d = 3, 3
    code = {c: morton_of(c, bits) for c in itertools.product(range(8), repeat=d)}
    g = workload.Numbers(5)
    for _ in range(40):
        ends = [sorted((int(8 * g.uniform()), int(8 * g.uniform()))) for _ in range(d)]
        lo, hi = tuple(a for a, _ in ends), tuple(b for _, b in ends)
        want = {v for c, v in code.items() if all(a <= x <= b for x, a, b in zip(c, lo, hi))}
        assert {v for a, b in decompose(lo, hi, bits, None) for v in range(a, b + 1)} == want
        capped = decompose(lo, hi, bits, 6)
        assert len(capped) <= 6 + 8 and want <= {v for a, b in capped for v in range(a, b + 1)}
        for start in (0, 100, 511):
            assert next_in_box(start, lo, hi, bits) == min((v for v in want if v >= start), default=None)


def test_column_cracking_leaves_sorted_pieces(spark):
    df = spark.createDataFrame([(i, float((i * 37) % 100), float((i * 37) % 100)) for i in range(100)], "id int, lo_0 double, hi_0 double")
    c = ColumnCracker(df, BoxSpec(("id",), 1))
    assert c.query(RangeQuery(0, (20.0,), (29.0,))).count() == 10 and c.pieces.n == [20, 10, 70]
    assert c.query(RangeQuery(1, (25.0,), (60.0,))).count() == 36 and c.pieces.n == [20, 5, 5, 31, 39] and c.counts["moved"] == 100 + 80


def test_grid_replication_and_sweep(spark):
    df, spec = boxes(spark, SF, "uni3").cache(), CARRIERS["uni3"].spec
    rep = UniformGrid(df, spec, 16, "replicate")
    assert rep.cells.count() > df.count() and rep.cells.select("o_orderkey").distinct().count() == df.count()
    found = sweep(df, spec, registry.load("uni3", 1e-3, 2), [2, 8])
    assert found[8] < found[2]


def test_rtree_nodes_hold_up_to_the_capacity(spark):
    t = StrRTree(boxes(spark, SF, "uni3"), CARRIERS["uni3"].spec)
    q = registry.load("uni3", 1e-2, 1)[0]
    t.query(q).count()
    sizes = [r["n"] for r in t.levels[0].collect()]
    assert max(sizes) <= 60 and sum(sizes) == 1500 and t.levels[-1].count() == 1 and t.candidates(q).count() < 1500


def test_validation(spark):
    for row in ((None, 1, 0, 1), (math.nan, 1, 0, 1), (0, math.inf, 0, 1), (2, 1, 0, 1)):
        with pytest.raises(ValueError):
            validate_boxes(spark.createDataFrame([(0, *(None if v is None else float(v) for v in row))], SCHEMA2), S2)
    with pytest.raises(ValueError):
        RangeQuery(0, (2.0,), (1.0,))
    with pytest.raises(ValueError):
        FullScan(two(spark, TEN), S2).query(RangeQuery(0, (1.0,), (2.0,)))


@pytest.mark.parametrize("name", [n for n in registry.SQL if not n.startswith(("scan_", "e3_", "e9_"))][::9] + ["k_knn", "x_break_even", "x_cumulative"])
def test_registry_equals_sql(spark, name):
    con = duckdb.connect()
    for t in ("lineitem", "orders", "events", "embeddings", "part", "documents", "conversations", "pages", "customer", "supplier", "nation", "region"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SF}/{t}.parquet')")
    want = con.sql(registry.SQL[name])
    got = registry.QUERIES[name](spark, SF)
    assert sorted(got.columns) == sorted(want.columns)
    rows = sorted(map(str, map(tuple, got.select(*want.columns).collect())))
    assert rows == sorted(map(str, want.fetchall()))


@pytest.mark.parametrize("make", [CurveCracking, IncrementalOctree, lambda df, s: IncrementalOctree(df, s, assign="replicate")])
def test_a_query_asked_again_is_read_from_its_own_segments(spark, make):
    df, spec = boxes(spark, SF, "uni3"), CARRIERS["uni3"].spec
    index, q = make(df, spec), RangeQuery(0, (4000.0,) * 3, (6000.0,) * 3)
    want = sorted(r[0] for r in df.where(intersects(q, spec)).select("o_orderkey").collect())
    for _ in range(3):
        assert sorted(r[0] for r in index.query(q).select("o_orderkey").collect()) == want
    assert index.counts["written"] > 0


def test_many_reached_leaves_do_not_grow_the_plan(spark):
    """A binary search that a filter was moved through was written out twice a step."""
    df = spark.range(6000).selectExpr("id", *(f"CAST(id AS DOUBLE) AS {e}_0" for e in ("lo", "hi")))
    index, q = StrRTree(df, BoxSpec(("id",), 1), capacity=2), RangeQuery(0, (10.0,), (5009.0,))
    got = index.query(q)
    assert len(got._jdf.queryExecution().optimizedPlan().toString()) < 20_000
    assert sorted(r["id"] for r in got.select("id").collect()) == list(range(10, 5010))


def test_many_intervals_do_not_grow_the_plan(spark):
    """The boxes as they came are held against one enclosing range; the search for an interval stays below the filter, its steps once each."""
    df, spec = boxes(spark, SF, "uni3"), CARRIERS["uni3"].spec
    q = registry.load("uni3")[0]
    for index in (CurveCracking(df, spec, policy="virtual"), SortedCurve(df, spec)):
        got = index.query(q)
        assert len(index.intervals(q)) > 32
        plan = got._jdf.queryExecution().optimizedPlan().toString()
        assert max(line.count("_a#") for line in plan.splitlines()) < 10
        assert sorted(got.select("o_orderkey").collect()) == sorted(FullScan(df, spec).query(q).select("o_orderkey").collect())
