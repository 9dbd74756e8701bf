"""The registry: every method over its carriers, structures and measures, with SQL that checks each."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from .functions import boxes as B
from .functions.curves import cell, morton
from .model import BoxSpec, RangeQuery
from .operators.base import FullScan
from .operators.cracking import ColumnCracker, CurveCracking, SortedCurve
from .operators.grid import UniformGrid
from .operators.joins import box_join, nearest
from .operators.nested import NestedSlicingIndex, threshold_ladder
from .operators.octree import IncrementalOctree
from .operators.rtree import StrRTree
from .plans import metrics, workload
from .sources.carriers import CARRIERS, boxes, boxes_sql

QUERIES, SQL = {}, {}


def load(name: str, volume: float | None = None, n: int = 3) -> list[RangeQuery]:
    """W1 (two clusters of queries), or W2 (uniform) of a given volume. The tables are small, so W1's volume is larger than the study's 1e-4."""
    domain = CARRIERS[name].domain
    if name.startswith("vec") and name.endswith("p") and not volume:  # points of many dimensions lie near the middle
        return workload.uniform(((-0.1, 0.1),) * len(domain), n, 1.25 ** len(domain))
    return workload.uniform(domain, n, volume) if volume else workload.clustered(domain, 2, n - 1, {"trade3": 1e-3, "act3": 3e-2}.get(name, 1e-2))


def hits_sql(name: str, queries: list[RangeQuery]) -> str:
    d, keys = len(CARRIERS[name].domain), CARRIERS[name].keys
    meet = " AND ".join(f"hi_{i} >= qlo_{i} AND lo_{i} <= qhi_{i}" for i in range(d))
    return f"SELECT CAST(qid AS INTEGER) AS qid, {', '.join(keys)} FROM ({boxes_sql(name)}) b JOIN {workload.values_sql(queries)} ON {meet}"


def method(qid: str, carrier: str, make, queries: list[RangeQuery]) -> None:
    spec = CARRIERS[carrier].spec
    QUERIES[qid] = lambda spark, sf: make(boxes(spark, sf, carrier), spec).replay(queries)
    SQL[qid] = hits_sql(carrier, queries)


for _name in CARRIERS:
    method(f"scan_{_name}", _name, FullScan, load(_name))
for _name in ("trade3", "uni3", "act3", "order2", "vec3", "part2", "vec4p", "vec8p"):
    method(f"nested_{_name}_w1", _name, NestedSlicingIndex, load(_name))
for _label, _v in (("v5", 1e-5), ("v3", 1e-3), ("v2", 1e-2), ("v1", 1e-1)):
    method(f"nested_uni3_{_label}", "uni3", NestedSlicingIndex, load("uni3", _v))
for _label, _o in {"eager": {"policy": "eager"}, "virtual": {"policy": "virtual"}, "deferred": {"policy": "deferred"}, "floor": {"midpoint": "floor"}, "recurse_all": {"recurse": "all"}, "slice_ext": {"ext_scope": "slice"}}.items():
    method(f"nested_{_label}_trade3", "trade3", lambda df, s, o=_o: NestedSlicingIndex(df, s, **o), load("trade3"))
for _anchor in ("upper", "center"):
    method(f"nested_{_anchor}_trade3", "trade3", lambda df, s, a=_anchor: NestedSlicingIndex(df, BoxSpec(s.keys, s.d, a)), load("trade3"))
for _name in ("doc1", "price1"):
    method(f"column_crack_{_name}", _name, ColumnCracker, workload.uniform(CARRIERS[_name].domain, 10, 0.05))
for _name in ("trade3", "uni3", "order2"):
    for _mode in ("cover", "naive"):
        method(f"curvecrack_{_name}_{_mode}", _name, lambda df, s, m=_mode: CurveCracking(df, s, mode=m), load(_name))
method("curvecrack_uni3_exact", "uni3", lambda df, s: CurveCracking(df, s, bits=4, mode="exact"), load("uni3"))
method("curvecrack_uni3_full", "uni3", lambda df, s: CurveCracking(df, s, extension="full"), load("uni3"))
for _name in ("trade3", "uni3"):
    for _mode in ("cover", "naive"):
        method(f"sortedcurve_{_name}_{_mode}", _name, lambda df, s, m=_mode: SortedCurve(df, s, mode=m), load(_name))
for _name in ("trade3", "uni3", "act3"):
    for _assign in ("center", "replicate"):
        method(f"octree_{_name}_{_assign}", _name, lambda df, s, a=_assign: IncrementalOctree(df, s, assign=a), load(_name))
    for _label, _o in {"ext": {}, "rep": {"assign": "replicate"}, "refpoint": {"assign": "replicate", "dedupe": "refpoint"}}.items():
        method(f"grid_{_name}_{_label}", _name, lambda df, s, o=_o: UniformGrid(df, s, **o), load(_name))
for _name in ("trade3", "uni3", "act3", "order2"):
    method(f"rtree_{_name}", _name, StrRTree, load(_name))


def query(sql: str):
    def put(f):
        QUERIES[f.__name__], SQL[f.__name__] = f, sql
        return f

    return put


_T = CARRIERS["trade3"].spec
_Q = workload.clustered(CARRIERS["trade3"].domain, 1, 1, 1e-2)[0]
_KEYS = ", ".join(_T.keys)


def _cond(op) -> str:
    return " AND ".join(op(i) for i in range(3))


for _label, _f, _op in (
    ("p_intersects", B.intersects, lambda i: f"hi_{i} >= {_Q.lo[i]!r}e0 AND lo_{i} <= {_Q.hi[i]!r}e0"),
    ("p_within", B.within, lambda i: f"lo_{i} >= {_Q.lo[i]!r}e0 AND hi_{i} <= {_Q.hi[i]!r}e0"),
    ("p_contains", B.contains, lambda i: f"lo_{i} <= {_Q.lo[i]!r}e0 AND hi_{i} >= {_Q.hi[i]!r}e0"),
):
    QUERIES[_label] = lambda spark, sf, f=_f: boxes(spark, sf, "trade3").where(f(_Q, _T)).select(*_T.keys)
    SQL[_label] = f"SELECT {_KEYS} FROM ({boxes_sql('trade3')}) WHERE {_cond(_op)}"


@query(f"SELECT count(*) AS n, {', '.join(f'max(hi_{i} - lo_{i}) AS e_{i}' for i in range(3))} FROM ({boxes_sql('trade3')})")
def m_max_extent(spark, sf):
    return boxes(spark, sf, "trade3").agg(F.count("*").alias("n"), *(F.max(F.col(f"hi_{i}") - F.col(f"lo_{i}")).alias(f"e_{i}") for i in range(3)))


@query("""WITH n AS (SELECT count(*) AS n FROM lineitem), r AS (SELECT min(k) AS r FROM range(1, 2000) t(k), n WHERE k * k * k * 60 >= n)
SELECT CAST(l AS INTEGER) AS level, CAST(60 * r ** (3 - l) AS BIGINT) AS tau FROM r, range(1, 4) v(l)""")
def m_threshold_ladder(spark, sf):
    taus = threshold_ladder(boxes(spark, sf, "trade3").count(), 60, 3)
    return spark.createDataFrame([(i + 1, t) for i, t in enumerate(taus)], "level int, tau long")


@query(f"""WITH b AS ({boxes_sql('trade3')}), e AS (SELECT max(hi_0 - lo_0) AS e FROM b)
SELECT CAST(CASE WHEN lo_0 < {_Q.lo[0]!r}e0 - e THEN 0 WHEN lo_0 <= {_Q.hi[0]!r}e0 THEN 1 ELSE 2 END AS INTEGER) AS part, count(*) AS n FROM b, e GROUP BY ALL""")
def m_threeway_counts(spark, sf):
    """Rows left of, within and right of the first query's cuts on the first dimension."""
    b = boxes(spark, sf, "trade3")
    e = b.agg(F.max(F.col("hi_0") - F.col("lo_0"))).first()[0]
    part = F.when(F.col("lo_0") < _Q.lo[0] - e, 0).when(F.col("lo_0") <= _Q.hi[0], 1).otherwise(2)
    return b.groupBy(part.alias("part")).agg(F.count("*").alias("n"))


def _cells_sql(bits: int) -> str:
    return ", ".join(f"CAST(greatest(0, least({(1 << bits) - 1}, floor((lo_{i} - 0) / {10000 / (1 << bits)!r}e0))) AS BIGINT) AS c{i}" for i in range(3))


_BITS = " + ".join(f"((c{i} // {1 << b}) % 2) * {1 << (3 * b + 2 - i)}" for b in range(10) for i in range(3))


@query(f"SELECT o_orderkey, CAST({_BITS} AS BIGINT) AS code FROM (SELECT o_orderkey, {_cells_sql(10)} FROM ({boxes_sql('uni3')}))")
def c_morton_codes(spark, sf):
    return boxes(spark, sf, "uni3").select("o_orderkey", morton([cell(F.col(f"lo_{i}"), 0.0, 10000.0, 10) for i in range(3)], 10).alias("code"))


@query(f"SELECT c0, c1, c2, count(*) AS n FROM (SELECT {_cells_sql(4)} FROM ({boxes_sql('uni3')})) GROUP BY ALL")
def g_cells(spark, sf):
    return boxes(spark, sf, "uni3").groupBy(*(cell(F.col(f"lo_{i}"), 0.0, 10000.0, 4).alias(f"c{i}") for i in range(3))).agg(F.count("*").alias("n"))


# the measures, over a fixed log: a scan, a static run with a build, an incremental one that converges
_LOG = [(r, q, 100 if r == "static" else 0, {"static": 20 + q % 3, "incremental": max(12, 60 - 7 * q) + q % 2, "scan": 41}[r], r == "incremental" and q > 6 and q % 3 > 0) for r in ("static", "incremental", "scan") for q in range(30)]
_LOG_SQL = "(VALUES " + ", ".join(f"('{r}', {q}, {b}, {c}, {str(d).upper()})" for r, q, b, c, d in _LOG) + ") l(run, qid, build, cost, refined)"
_TOTAL_SQL = f"(SELECT run, CAST(qid AS INTEGER) AS qid, CAST(build + sum(cost) OVER (PARTITION BY run ORDER BY qid) AS BIGINT) AS total FROM {_LOG_SQL})"
_PAIR_SQL = f"{_TOTAL_SQL} a JOIN {_TOTAL_SQL} b ON a.qid = b.qid AND a.run = 'incremental' AND b.run = 'static'"
_FIRST_SQL = f"(SELECT run, CAST(build + cost AS BIGINT) AS insight FROM {_LOG_SQL} WHERE qid = 0)"


def _log(spark):
    return spark.createDataFrame(_LOG, "run string, qid int, build long, cost long, refined boolean")


def measure(name: str, sql: str, of) -> None:
    QUERIES[name], SQL[name] = (lambda spark, sf: of(_log(spark))), sql


# some of the measures over a log of the events table: a run for each type, a query for each day, an event's ``k`` in its cost
_ROLES = {"purchase": "static", "click": "incremental", "view": "scan"}
_US, _DAY_US = 1704067200000000, 86400000000
_EVENT_RUN = "CASE event_type " + " ".join(f"WHEN '{a}' THEN '{b}'" for a, b in _ROLES.items()) + " ELSE event_type END"
_EVENTS_SQL = f"""(WITH e AS (SELECT {_EVENT_RUN} AS run, CAST(floor((epoch_us(ts) - {_US}) / {_DAY_US}e0) AS INTEGER) AS qid, coalesce(TRY_CAST(json_extract_string(props, '$.k') AS BIGINT), 0) AS k FROM events WHERE event_type IS NOT NULL AND ts IS NOT NULL),
g AS (SELECT run, qid, count(*) AS n, CAST(sum(k + CASE WHEN run = 'incremental' THEN greatest(0, 60 - 7 * qid) ELSE 0 END) AS BIGINT) AS cost FROM e GROUP BY ALL)
SELECT run, qid, CAST(CASE WHEN run = 'static' THEN 8 * sum(n) OVER (PARTITION BY run) ELSE 0 END AS BIGINT) AS build, cost FROM g)"""
_EVENT_TOTAL_SQL = f"(SELECT run, qid, CAST(build + sum(cost) OVER (PARTITION BY run ORDER BY qid) AS BIGINT) AS total FROM {_EVENTS_SQL})"
_EVENT_PAIR_SQL = f"{_EVENT_TOTAL_SQL} a JOIN {_EVENT_TOTAL_SQL} b ON a.qid = b.qid AND a.run = 'incremental' AND b.run = 'static'"
_EVENT_FIRST_SQL = f"(SELECT run, CAST(max(build) + arg_min(cost, qid) AS BIGINT) AS insight FROM {_EVENTS_SQL} GROUP BY run)"


def event_log(spark, sf):
    """run, qid, build, cost: purchases stand for a static method (its build: eight for each of its events), clicks for an incremental one
    (an event of an early day costs more), views for the scan."""
    run = F.expr(_EVENT_RUN)
    day = F.expr(f"CAST(floor((unix_micros(CAST(ts AS TIMESTAMP)) - {_US}) / {_DAY_US}D) AS INT)")
    k = F.expr("coalesce(try_cast(get_json_object(props, '$.k') AS BIGINT), 0L)")
    more = F.when(F.col("run") == "incremental", F.greatest(F.lit(0), 60 - 7 * F.col("qid"))).otherwise(0)
    e = spark.read.parquet(f"{sf}/events.parquet").where("event_type IS NOT NULL AND ts IS NOT NULL").select(run.alias("run"), day.alias("qid"), k.alias("k"))
    g = e.groupBy("run", "qid").agg(F.count("*").alias("n"), F.sum(F.col("k") + more).alias("cost"))
    build = F.when(F.col("run") == "static", 8 * F.sum("n").over(Window.partitionBy("run"))).otherwise(0)
    return g.select("run", "qid", build.alias("build"), "cost")


def event_measure(name: str, sql: str, of) -> None:
    QUERIES[name], SQL[name] = (lambda spark, sf: of(event_log(spark, sf))), sql


event_measure("x_cumulative", f"SELECT * FROM {_EVENT_TOTAL_SQL}", lambda log: metrics.cumulative(log).select("run", "qid", "total"))
event_measure("x_break_even", f"SELECT min(CASE WHEN a.total > b.total THEN a.qid END) AS break_even FROM {_EVENT_PAIR_SQL}", lambda log: metrics.break_even(log, "incremental", "static"))
event_measure("x_cumulative_ratio", f"SELECT a.qid, 1000 * a.total // b.total AS permille FROM {_EVENT_PAIR_SQL}", lambda log: metrics.ratios(log, "incremental", "static"))
event_measure("x_done_while_building", f"SELECT count(*) AS n FROM {_EVENT_TOTAL_SQL} WHERE run = 'incremental' AND total <= (SELECT max(build) FROM {_EVENTS_SQL} WHERE run = 'static')", lambda log: metrics.done_while_building(log, "incremental", "static"))
measure("x_moving_average", f"SELECT run, CAST(qid AS INTEGER) AS qid, CAST(floor(1000 * avg(cost) OVER (PARTITION BY run ORDER BY qid ROWS 9 PRECEDING) + 1e-9) AS BIGINT) AS mean_milli FROM {_LOG_SQL}", metrics.moving_average)
event_measure("x_data_to_insight", f"SELECT * FROM {_EVENT_FIRST_SQL}", metrics.data_to_insight)
event_measure("x_insight_ratio", f"SELECT 1000 * a.insight // b.insight AS permille FROM {_EVENT_FIRST_SQL} a, {_EVENT_FIRST_SQL} b WHERE a.run = 'static' AND b.run = 'incremental'", lambda log: metrics.insight_ratio(log, "static", "incremental"))
event_measure("x_first_over_scan", f"SELECT a.run, 1000 * a.insight // b.insight AS permille FROM {_EVENT_FIRST_SQL} a, {_EVENT_FIRST_SQL} b WHERE b.run = 'scan'", lambda log: metrics.first_over(log, "scan"))
event_measure("x_convergence", f"WITH l AS {_EVENTS_SQL}, s AS (SELECT CAST(sum(cost) AS BIGINT) AS s, count(*) AS c FROM l WHERE run = 'static'), w AS (SELECT run, qid, CAST(sum(cost) OVER v AS BIGINT) AS x, count(*) OVER v AS k FROM l WINDOW v AS (PARTITION BY run ORDER BY qid ROWS 9 PRECEDING)) SELECT run, qid, 1000 * x * c // (s * k) AS permille FROM w, s", lambda log: metrics.convergence(log, "static"))
measure("x_refined_share", f"SELECT run, CAST(qid // 10 AS INTEGER) AS \"window\", count(*) FILTER (WHERE refined) AS refined, count(*) AS n FROM {_LOG_SQL} GROUP BY ALL", lambda log: metrics.refined_share(log, 10))
measure("x_refined_speedup", f"SELECT count(*) AS n, CAST(1000 * sum(a.cost) // sum(b.cost) AS BIGINT) AS permille FROM {_LOG_SQL} JOIN {_LOG_SQL.replace(' l(', ' a(')} ON a.qid = l.qid AND a.run = 'scan' JOIN {_LOG_SQL.replace(' l(', ' b(')} ON b.qid = l.qid AND b.run = 'incremental' WHERE l.run = 'incremental' AND l.refined", lambda log: metrics.refined_speedup(log, "incremental", "scan"))
event_measure("x_build_split", f"SELECT run, max(build) AS build, CAST(sum(cost) AS BIGINT) AS queries, CAST(1000 * max(build) // (max(build) + sum(cost)) AS BIGINT) AS permille FROM {_EVENTS_SQL} GROUP BY run", metrics.build_split)
measure("x_preprocessing_share", f"SELECT 1000 * a.cost // b.build AS permille FROM {_LOG_SQL.replace(' l(', ' a(')}, {_LOG_SQL.replace(' l(', ' b(')} WHERE a.run = 'incremental' AND a.qid = 0 AND b.run = 'static' AND b.qid = 0", lambda log: metrics.preprocessing_share(log, "incremental", "static"))


def _hits(spark, sf, *payload):
    return NestedSlicingIndex(boxes(spark, sf, "trade3", payload), _T).query(_Q)


_HITS = f"(SELECT * FROM ({boxes_sql('trade3', ('l_returnflag', 'l_linestatus'))}) WHERE {_cond(lambda i: f'hi_{i} >= {_Q.lo[i]!r}e0 AND lo_{i} <= {_Q.hi[i]!r}e0')})"


@query(f"SELECT l_returnflag, l_linestatus, count(*) AS n FROM {_HITS} GROUP BY ALL")
def a_region_composition(spark, sf):
    return _hits(spark, sf, "l_returnflag", "l_linestatus").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query(f"SELECT l_returnflag, l_linestatus, count(*) AS n FROM {_HITS} GROUP BY CUBE (l_returnflag, l_linestatus)")
def a_cube(spark, sf):
    return _hits(spark, sf, "l_returnflag", "l_linestatus").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query(f"SELECT n_name, r_name, count(*) AS n FROM {_HITS} JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ALL")
def j_hits_nation(spark, sf):
    read = lambda t: spark.read.parquet(f"{sf}/{t}.parquet")
    h = _hits(spark, sf).join(read("supplier"), F.col("s_suppkey") == F.col("l_suppkey"))
    return h.join(read("nation"), F.col("n_nationkey") == F.col("s_nationkey")).join(read("region"), F.col("r_regionkey") == F.col("n_regionkey")).groupBy("n_name", "r_name").agg(F.count("*").alias("n"))


@query(hits_sql("uni3", load("uni3", 1e-3, 20)))
def j_range_bucketed(spark, sf):
    """Many queries at once: cells of grids as the join key, the exact test, each pair kept in one cell only."""
    return box_join(boxes(spark, sf, "uni3"), workload.frame(spark, load("uni3", 1e-3, 20)), 1250.0, 3).select("qid", "o_orderkey")


@query(f"SELECT CAST(row_number() OVER (ORDER BY d, o_orderkey) AS INTEGER) AS rank, o_orderkey FROM (SELECT o_orderkey, {' + '.join(f'greatest(0e0, lo_{i} - 5000e0, 5000e0 - hi_{i}) * greatest(0e0, lo_{i} - 5000e0, 5000e0 - hi_{i})' for i in range(3))} AS d FROM ({boxes_sql('uni3')})) QUALIFY rank <= 10")
def k_knn(spark, sf):
    """The nearest boxes to a point."""
    return nearest(NestedSlicingIndex(boxes(spark, sf, "uni3"), CARRIERS["uni3"].spec), (5000.0,) * 3, 10, 250.0)


from . import around, experiments, streams  # noqa: E402,F401  they add their queries to those above
