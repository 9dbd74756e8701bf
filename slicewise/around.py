"""Registers what stands around range answers: predicates, joins, aggregates, windows, set operators, functions, SQL, files."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from .functions import boxes as B
from .functions.curves import cell, morton
from .model import RangeQuery
from .operators.base import segment_dir
from .operators.joins import asof, box_join, interval_join, range_broadcast
from .operators.nested import NestedSlicingIndex
from .plans import workload
from .queries import QUERIES, SQL, hits_sql, load, query
from .sources.carriers import CARRIERS, boxes, boxes_sql
from .sources.files import read_boxes, scan_files, write_boxes, write_segments

T, U = CARRIERS["trade3"].spec, CARRIERS["uni3"].spec
KEYS = ", ".join(T.keys)
PAYLOAD = ("l_returnflag", "l_linestatus", "l_quantity", "l_shipdate")
NEAR = workload.clustered(CARRIERS["trade3"].domain, 1, 2, 1e-2, sigma=0.3)
CENTER = RangeQuery(0, (4000.0,) * 3, (6000.0,) * 3)


def table(spark, sf, name):
    return spark.read.parquet(f"{sf}/{name}.parquet")


def put(name: str, sql: str | None, f) -> None:
    QUERIES[name] = f
    if sql:
        SQL[name] = sql


def answers(spark, sf):
    """Hits of two neighbouring regions: qid, keys, payload and box."""
    index, out = NestedSlicingIndex(boxes(spark, sf, "trade3", PAYLOAD), T, policy="virtual"), None
    for q in NEAR:
        one = index.query(q).withColumn("qid", F.lit(q.qid))
        out = one if out is None else out.unionByName(one)
    return out


_MEET = " AND ".join(f"hi_{i} >= qlo_{i} AND lo_{i} <= qhi_{i}" for i in range(3))
HITS = f"(SELECT b.*, CAST(qid AS INTEGER) AS qid FROM ({boxes_sql('trade3', PAYLOAD)}) b JOIN {workload.values_sql(NEAR)} ON {_MEET}) h"
UNI = f"({boxes_sql('uni3')}) u"


def _and(part) -> str:
    return " AND ".join(part(i) for i in range(3))


# predicates on uni3

_P = (5000.0,) * 3
for _name, _f, _sql in (
    ("p_disjoint", lambda: ~B.intersects(CENTER, U), "NOT (" + _and(lambda i: f"hi_{i} >= 4000e0 AND lo_{i} <= 6000e0") + ")"),
    ("p_partial", lambda: B.partial(CENTER, U, (0, 2)), "hi_0 >= 4000e0 AND lo_0 <= 6000e0 AND hi_2 >= 4000e0 AND lo_2 <= 6000e0"),
    ("p_extended", lambda: B.extended(CENTER, U, (1000.0,) * 3), _and(lambda i: f"lo_{i} BETWEEN 3000e0 AND 6000e0")),
):
    put(_name, f"SELECT o_orderkey FROM {UNI} WHERE {_sql}", lambda spark, sf, f=_f: boxes(spark, sf, "uni3").where(f()).select("o_orderkey"))


_ORDER2, _PART2 = CARRIERS["order2"].spec, CARRIERS["part2"].spec
_SIZE = RangeQuery(0, (10.0, 1000.0), (20.0, 1900.0))
put("p_point", f"SELECT o_orderkey FROM ({boxes_sql('order2')}) WHERE lo_0 <= 1000 AND hi_0 >= 1000 AND lo_1 <= 150000 AND hi_1 >= 150000", lambda spark, sf: boxes(spark, sf, "order2").where(B.contains(RangeQuery(0, (1000.0, 150000.0), (1000.0, 150000.0)), _ORDER2)).select("o_orderkey"))
put("p_touches", f"SELECT p_partkey FROM ({boxes_sql('part2')}) WHERE lo_0 BETWEEN 10 AND 20 AND lo_1 BETWEEN 1000 AND 1900 AND (lo_0 IN (10, 20) OR lo_1 IN (1000, 1900))", lambda spark, sf: boxes(spark, sf, "part2").where(B.touches(_SIZE, _PART2)).select("p_partkey"))


@query("SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, CASE WHEN l_linestatus = 'O' THEN 'open' ELSE coalesce(l_returnflag, '?') END AS state FROM lineitem WHERE l_returnflag IN ('A', 'R') AND l_linestatus LIKE '%F%' OR regexp_matches(l_returnflag, '^[N]$') AND l_linestatus IS NOT NULL")
def p_in_like_case_null(spark, sf):
    flag, status = F.col("l_returnflag"), F.col("l_linestatus")
    rows = table(spark, sf, "lineitem").where(flag.isin("A", "R") & status.like("%F%") | flag.rlike("^[N]$") & status.isNotNull())
    return rows.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.when(status == "O", "open").otherwise(F.coalesce(flag, F.lit("?"))).alias("state"))


# sources and sinks

put("s_scan_carrier", f"SELECT * FROM {UNI}", lambda spark, sf: boxes(spark, sf, "uni3"))
for _fmt in ("csv", "json", "orc"):
    put(f"s_{_fmt}_roundtrip", f"SELECT * FROM {UNI}", lambda spark, sf, f=_fmt: read_boxes(spark, write_boxes(boxes(spark, sf, "uni3"), segment_dir(spark, f"boxes-{f}"), f), U, "o_orderkey long", f))


@query(f"SELECT o_orderkey, lo_0 FROM {UNI}")
def s_partitioned_sink(spark, sf):
    return spark.read.parquet(write_segments(boxes(spark, sf, "uni3"), ["lo_0"], segment_dir(spark, "ranges"))).select("o_orderkey", "lo_0")


@query(f"SELECT o_orderkey FROM {UNI} WHERE {_and(lambda i: f'hi_{i} >= 4000e0 AND lo_{i} <= 6000e0')}")
def s_scan_files(spark, sf):
    """Only files whose range of lo_0 can hold answers are opened."""
    written = spark.read.parquet(write_segments(boxes(spark, sf, "uni3"), ["lo_0"], segment_dir(spark, "ranges")))
    spans = written.groupBy(F.input_file_name().alias("path")).agg(F.min("lo_0").alias("a"), F.max("hi_0").alias("b")).where("a <= 6000 AND b >= 4000")
    return scan_files(spark, [r["path"] for r in spans.collect()], written.schema, RangeQuery(0, (4000.0,) * 3, (6000.0,) * 3), CARRIERS["uni3"].spec).select("o_orderkey")


# joins

_UQ = load("uni3", 1e-3, 20)
put("j_range_broadcast", hits_sql("uni3", _UQ), lambda spark, sf: range_broadcast(boxes(spark, sf, "uni3"), workload.frame(spark, _UQ), 3).select("qid", "o_orderkey"))


@query(f"SELECT u.o_orderkey, v.o_orderkey AS other FROM {UNI} JOIN ({boxes_sql('uni3')}) v ON u.o_orderkey < v.o_orderkey AND " + _and(lambda i: f"u.hi_{i} >= v.lo_{i} AND u.lo_{i} <= v.hi_{i}"))
def j_box_box(spark, sf):
    a = boxes(spark, sf, "uni3")
    b = a.select(F.col("o_orderkey").alias("other"), *(F.col(f"{e}_{i}").alias(f"q{e}_{i}") for i in range(3) for e in ("lo", "hi")))
    return box_join(a, b, 500.0, 3).where("o_orderkey < other").select("o_orderkey", "other")


for _name, _hint in (("j_hits_orders_smj", "merge"), ("j_hits_orders_shj", "shuffle_hash")):
    put(_name, f"SELECT o_orderstatus, count(*) AS n FROM {HITS} JOIN orders ON o_orderkey = l_orderkey GROUP BY ALL", lambda spark, sf, h=_hint: answers(spark, sf).join(table(spark, sf, "orders").hint(h), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n")))

_ALL = [*NEAR, RangeQuery(99, (-9.0,) * 3, (-8.0,) * 3)]
for _how in ("left", "right", "full"):

    def _outer(spark, sf, how=_how):
        q, n = workload.frame(spark, _ALL).select("qid"), answers(spark, sf).groupBy("qid").agg(F.count("*").alias("n"))
        return (n.join(q, "qid", how) if how == "right" else q.join(n, "qid", how)).select("qid", F.coalesce("n", F.lit(0)).cast("long").alias("n"))

    put(f"j_{_how}", f"SELECT CAST(q.qid AS INTEGER) AS qid, coalesce(n, 0) AS n FROM (VALUES {', '.join(f'({q.qid})' for q in _ALL)}) q(qid) LEFT JOIN (SELECT qid, count(*) AS n FROM {HITS} GROUP BY qid) c ON c.qid = q.qid", _outer)

for _name, _how, _not in (("j_touched", "left_semi", ""), ("j_untouched", "left_anti", "NOT ")):
    put(_name, f"SELECT {KEYS} FROM ({boxes_sql('trade3')}) b WHERE {_not}EXISTS (SELECT 1 FROM {workload.values_sql(NEAR)} WHERE {_MEET})", lambda spark, sf, how=_how: boxes(spark, sf, "trade3").select(*T.keys).join(answers(spark, sf).select(*T.keys), list(T.keys), how))


@query(f"SELECT c, (SELECT count(*) FROM {UNI} WHERE lo_0 >= 1250e0 * c) AS n FROM (SELECT CAST(range AS INTEGER) AS c FROM range(8))")
def j_cross(spark, sf):
    """Cells of a small grid by the one row of statistics: how many boxes begin at or above each."""
    one = boxes(spark, sf, "uni3").agg(*(F.count_if(F.col("lo_0") >= 1250.0 * c).alias(f"n{c}") for c in range(8)))
    cells = spark.range(8).select(F.col("id").cast("int").alias("c"))
    return cells.crossJoin(F.broadcast(one)).select("c", F.element_at(F.array(*(f"n{c}" for c in range(8))), F.col("c") + 1).alias("n"))


_SECONDS = "((unix_micros(CAST(ts AS TIMESTAMP)) - 1704067200000000) / 1000000D)"


@query("""WITH o AS (SELECT o_orderkey, o_custkey % 100 AS u, dayofyear(o_orderdate) * 7200e0 AS t FROM orders), e AS (SELECT event_id, user_id AS u, (epoch_us(ts) - 1704067200000000) / 1000000e0 AS t FROM events)
SELECT o_orderkey, event_id FROM o LEFT JOIN e ON e.u = o.u AND e.t <= o.t QUALIFY row_number() OVER (PARTITION BY o_orderkey ORDER BY e.t DESC NULLS LAST, event_id DESC) = 1""")
def j_asof(spark, sf):
    """Each order with the last event of a user before an instant made from its day of the year."""
    left = table(spark, sf, "orders").select((F.col("o_custkey") % 100).alias("u"), (F.dayofyear("o_orderdate") * 7200.0).alias("t"), F.col("o_orderkey").alias("id"))
    right = table(spark, sf, "events").select(F.col("user_id").alias("u"), F.expr(_SECONDS).alias("t"), F.col("event_id").alias("id"))
    return asof(left, right, "u", 86400.0).select(F.col("id").alias("o_orderkey"), F.col("found").alias("event_id"))


_ACT = f"({boxes_sql('act3', ('user_id',))})"


@query(f"SELECT s.event_id, p.event_id AS other FROM {_ACT} s JOIN {_ACT} p ON s.user_id = p.user_id AND p.lo_0 BETWEEN s.lo_0 AND s.hi_0")
def j_interval(spark, sf):
    a = boxes(spark, sf, "act3", ("user_id",))
    spans = a.select("event_id", "user_id", F.col("lo_0").alias("s_lo"), F.col("hi_0").alias("s_hi"))
    return interval_join(spans, a.select("user_id", F.col("event_id").alias("other"), F.col("lo_0").alias("p")), ["user_id"], 3600.0).select("event_id", "other")


# aggregates of hits

_VOLUME = [1.0, 1.0]
for _k, _q in enumerate(NEAR):
    for _a, _b in zip(_q.lo, _q.hi):
        _VOLUME[_k] *= _b - _a


@query(f"SELECT qid, count(*) AS n, CAST(floor(count(*) * 1e9 / CASE qid WHEN 0 THEN {_VOLUME[0]!r}e0 ELSE {_VOLUME[1]!r}e0 END) AS BIGINT) AS per_volume FROM {HITS} GROUP BY qid")
def a_region_density(spark, sf):
    volume = F.when(F.col("qid") == 0, _VOLUME[0]).otherwise(_VOLUME[1])
    return answers(spark, sf).groupBy("qid").agg(F.count("*").alias("n")).select("qid", "n", F.floor(F.col("n") * 1e9 / volume).cast("long").alias("per_volume"))


def grouped(name: str, sql: str, f) -> None:
    put(name, f"SELECT {sql}", lambda spark, sf: f(answers(spark, sf)))


_FLAGS = ("l_returnflag", "l_linestatus")
def _n():
    return F.count("*").alias("n")


put("a_extent_stats", f"SELECT {', '.join(f'min(hi_{i} - lo_{i}) AS least_{i}, max(hi_{i} - lo_{i}) AS most_{i}' for i in range(3))} FROM {UNI}", lambda spark, sf: boxes(spark, sf, "uni3").agg(*(f(F.col(f"hi_{i}") - F.col(f"lo_{i}")).alias(f"{n}_{i}") for i in range(3) for n, f in (("least", F.min), ("most", F.max)))))
grouped("a_enclosing_box", f"l_returnflag, {', '.join(f'min(lo_{i}) AS lo_{i}, max(hi_{i}) AS hi_{i}' for i in range(3))} FROM {HITS} GROUP BY ALL", lambda h: h.groupBy("l_returnflag").agg(*(f(f"{e}_{i}").alias(f"{e}_{i}") for i in range(3) for e, f in (("lo", F.min), ("hi", F.max)))))
grouped("a_distinct", f"qid, count(DISTINCT l_partkey) AS n FROM {HITS} GROUP BY qid", lambda h: h.groupBy("qid").agg(F.count_distinct("l_partkey").alias("n")))
grouped("a_rollup", f"l_returnflag, l_linestatus, count(*) AS n FROM {HITS} GROUP BY ROLLUP (l_returnflag, l_linestatus)", lambda h: h.rollup(*_FLAGS).agg(_n()))
grouped("a_grouping_sets", f"l_returnflag, l_linestatus, count(*) AS n, CAST(grouping(l_returnflag, l_linestatus) AS BIGINT) AS which FROM {HITS} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))", lambda h: h.groupingSets([["l_returnflag"], ["l_linestatus"]], *_FLAGS).agg(_n(), F.grouping_id().cast("long").alias("which")))
grouped("a_pivot", f"qid, {', '.join(f'''nullif(count(*) FILTER (WHERE l_returnflag = '{v}'), 0) AS {v}''' for v in 'ANR')} FROM {HITS} GROUP BY qid", lambda h: h.groupBy("qid").pivot("l_returnflag", ["A", "N", "R"]).count())
grouped("a_having", f"l_returnflag, l_linestatus, count(*) AS n FROM {HITS} GROUP BY ALL HAVING count(*) > 3", lambda h: h.groupBy(*_FLAGS).agg(_n()).where("n > 3"))
grouped("a_filter_agg", f"qid, count(*) FILTER (WHERE l_quantity > 25) AS n, max(CASE WHEN l_returnflag = 'N' THEN l_extendedprice END) AS top FROM {HITS} GROUP BY qid", lambda h: h.groupBy("qid").agg(F.count_if(F.col("l_quantity") > 25).alias("n"), F.max(F.when(F.col("l_returnflag") == "N", F.col("l_extendedprice"))).alias("top")))
grouped("a_collect", f"qid, string_agg(CAST(l_orderkey AS VARCHAR), ',' ORDER BY l_orderkey) AS found FROM {HITS} GROUP BY qid", lambda h: h.groupBy("qid").agg(F.concat_ws(",", F.array_sort(F.collect_list("l_orderkey")).cast("array<string>")).alias("found")))
grouped("a_percentile_exact", f"qid, quantile_cont(l_quantity, 0.5) AS p50 FROM {HITS} GROUP BY qid", lambda h: h.groupBy("qid").agg(F.percentile("l_quantity", 0.5).alias("p50")))
put("a_approx_distinct", None, lambda spark, sf: boxes(spark, sf, "trade3").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts")))
put("a_percentile", None, lambda spark, sf: boxes(spark, sf, "trade3").agg(*(F.percentile_approx(f"lo_{i}", [0.25, 0.5, 0.75], 1000).alias(f"cuts_{i}") for i in range(3))))
put("a_kll", None, lambda spark, sf: boxes(spark, sf, "trade3").agg(F.kll_sketch_agg_double("lo_0").alias("sketch")).select(F.kll_sketch_get_quantile_double("sketch", F.lit(0.5)).alias("median")))

# windows over hits

_ORDER = ("l_extendedprice", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
_FULL = f"(PARTITION BY qid ORDER BY {', '.join(_ORDER)})"
_TIED = "(PARTITION BY qid ORDER BY l_quantity)"


def _by(*order):
    return Window.partitionBy("qid").orderBy(*order)


_MICRO = "CAST(floor({} * 1000000e0) AS BIGINT)"
for _name, _f, _sql in (
    ("row_number", lambda: F.row_number().over(_by(*_ORDER)).cast("long"), f"row_number() OVER {_FULL}"),
    ("rank", lambda: F.rank().over(_by("l_quantity")).cast("long"), f"rank() OVER {_TIED}"),
    ("dense_rank", lambda: F.dense_rank().over(_by("l_quantity")).cast("long"), f"dense_rank() OVER {_TIED}"),
    ("ntile", lambda: F.ntile(7).over(_by(*_ORDER)).cast("long"), f"ntile(7) OVER {_FULL}"),
    ("percent_rank", lambda: F.floor(F.percent_rank().over(_by("l_quantity")) * 1e6).cast("long"), _MICRO.format(f"percent_rank() OVER {_TIED}")),
    ("cume_dist", lambda: F.floor(F.cume_dist().over(_by("l_quantity")) * 1e6).cast("long"), _MICRO.format(f"cume_dist() OVER {_TIED}")),
    ("lag", lambda: F.lag("l_orderkey").over(_by(*_ORDER)), f"lag(l_orderkey) OVER {_FULL}"),
    ("lead", lambda: F.lead("l_orderkey", 2).over(_by(*_ORDER)), f"lead(l_orderkey, 2) OVER {_FULL}"),
    ("first", lambda: F.first("l_orderkey").over(_by(*_ORDER)), f"first_value(l_orderkey) OVER {_FULL}"),
    # a frame's last row is the partition's from every row, so the frame is the whole partition: Spark goes through one that shrinks anew for each row
    ("last", lambda: F.last("l_orderkey").over(_by(*_ORDER).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)),f"last_value(l_orderkey) OVER {_FULL[:-1]} ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)"),
    ("nth", lambda: F.nth_value("l_orderkey", 3).over(_by(*_ORDER)), f"nth_value(l_orderkey, 3) OVER {_FULL}"),
    ("running", lambda: F.count("*").over(_by(*_ORDER)), f"count(*) OVER {_FULL}"),
    ("moving", lambda: F.max("l_quantity").over(_by(*_ORDER).rowsBetween(-9, 0)), f"max(l_quantity) OVER {_FULL[:-1]} ROWS BETWEEN 9 PRECEDING AND CURRENT ROW)"),
    ("range", lambda: F.count("*").over(_by("day").rangeBetween(-30, 0)), "count(*) OVER (PARTITION BY qid ORDER BY day RANGE BETWEEN 30 PRECEDING AND CURRENT ROW)"),
):
    grouped(f"w_{_name}", f"qid, {KEYS}, {_sql} AS v FROM (SELECT *, CAST(lo_1 AS INTEGER) AS day FROM {HITS})", lambda h, f=_f: h.withColumn("day", F.col("lo_1").cast("int")).select("qid", *T.keys, f().alias("v")))

# top-k, order, set operators

@query(f"SELECT c, count(*) AS n FROM (SELECT CAST(floor(lo_0 / 625e0) AS BIGINT) AS c FROM {UNI}) GROUP BY c ORDER BY n DESC, c LIMIT 5")
def k_topk(spark, sf):
    return boxes(spark, sf, "uni3").groupBy(cell(F.col("lo_0"), 0.0, 10000.0, 4).alias("c")).agg(_n()).orderBy(F.desc("n"), "c").limit(5)


grouped("k_topk_per_group", f"qid, {KEYS} FROM (SELECT *, row_number() OVER {_FULL} AS r FROM {HITS}) WHERE r <= 3", lambda h: h.withColumn("r", F.row_number().over(_by(*_ORDER))).where("r <= 3").select("qid", *T.keys))
put("k_sort", f"SELECT o_orderkey, lo_0 FROM {UNI}", lambda spark, sf: boxes(spark, sf, "uni3").select("o_orderkey", "lo_0").orderBy("lo_0", "o_orderkey"))
put("k_offset", f"SELECT o_orderkey, lo_0 FROM {UNI} ORDER BY lo_0, o_orderkey LIMIT 10 OFFSET 5", lambda spark, sf: boxes(spark, sf, "uni3").select("o_orderkey", "lo_0").orderBy("lo_0", "o_orderkey").offset(5).limit(10))
for _name, _f, _sql in (
    ("union", lambda a, b: a.union(b).distinct(), "UNION"),
    ("union_all", lambda a, b: a.unionAll(b), "UNION ALL"),
    ("intersect", lambda a, b: a.intersect(b), "INTERSECT"),
    ("intersect_all", lambda a, b: a.intersectAll(b), "INTERSECT ALL"),
    ("except", lambda a, b: a.subtract(b), "EXCEPT"),
    ("except_all", lambda a, b: a.exceptAll(b), "EXCEPT ALL"),
):
    grouped(f"u_{_name}", f"l_returnflag, l_quantity FROM {HITS} WHERE qid = 0 {_sql} SELECT l_returnflag, l_quantity FROM {HITS} WHERE qid = 1", lambda h, f=_f: f(*(h.where(F.col("qid") == k).select("l_returnflag", "l_quantity") for k in (0, 1))))

# functions



def _over():
    """Volume a box shares with the cube in the middle."""
    side = [F.greatest(F.lit(0.0), F.least(F.col(f"hi_{i}"), F.lit(6000.0)) - F.greatest(F.col(f"lo_{i}"), F.lit(4000.0))) for i in range(3)]
    return side[0] * side[1] * side[2]


_OVER_SQL = " * ".join(f"greatest(0e0, least(hi_{i}, 6000e0) - greatest(lo_{i}, 4000e0))" for i in range(3))
_VOL_SQL = "(hi_0 - lo_0) * (hi_1 - lo_1) * (hi_2 - lo_2)"
_DIST_SQL = " + ".join(f"greatest(0e0, lo_{i} - 5000e0, 5000e0 - hi_{i}) * greatest(0e0, lo_{i} - 5000e0, 5000e0 - hi_{i})" for i in range(3))
for _name, _f, _sql in (
    ("volume", lambda: B.volume(U), _VOL_SQL),
    ("center", lambda: (F.col("lo_0") + F.col("hi_0")) / 2, "(lo_0 + hi_0) / 2"),
    ("overlap", lambda: _over(), _OVER_SQL),
    ("mindist", lambda: B.min_distance2(_P, U), _DIST_SQL),
    ("iou", lambda: _over() * 1e12 / (B.volume(U) + 8e9 - _over()), f"({_OVER_SQL}) * 1e12 / ({_VOL_SQL} + 8e9 - ({_OVER_SQL}))"),
):
    put(f"f_{_name}", f"SELECT o_orderkey, CAST(floor({_sql}) AS BIGINT) AS v FROM {UNI}", lambda spark, sf, f=_f: boxes(spark, sf, "uni3").select("o_orderkey", F.floor(f()).cast("long").alias("v")))



def _two():
    return [cell(F.col(f"lo_{i}"), 0.0, 10000.0, 8) for i in range(2)]


_TWO_SQL = f"(SELECT o_orderkey, {', '.join(f'CAST(floor(lo_{i} / 39.0625e0) AS BIGINT) AS c{i}' for i in range(2))} FROM {UNI})"
put("f_morton2", f"SELECT o_orderkey, CAST({' + '.join(f'((c{i} // {1 << b}) % 2) * {1 << (2 * b + 1 - i)}' for b in range(8) for i in range(2))} AS BIGINT) AS code FROM {_TWO_SQL}", lambda spark, sf: boxes(spark, sf, "uni3").select("o_orderkey", morton(_two(), 8).alias("code")))


@query(f"SELECT o_orderkey, c0, c1 FROM {_TWO_SQL}")
def f_unmorton(spark, sf):
    from .functions.curves import unmorton

    coded = boxes(spark, sf, "uni3").select("o_orderkey", morton(_two(), 8).alias("code"))
    return coded.select("o_orderkey", *(c.alias(f"c{i}") for i, c in enumerate(unmorton(F.col("code"), 2, 8))))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")
def f_json_extent(spark, sf):
    return table(spark, sf, "events").select("event_id", F.expr("try_cast(get_json_object(props, '$.k') AS INT)").alias("k"))


@query("SELECT o_orderkey, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS day, CAST(year(o_orderdate) AS INTEGER) AS year, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month FROM orders")
def f_dates(spark, sf):
    at = F.col("o_orderdate")
    return table(spark, sf, "orders").select("o_orderkey", F.datediff(at.cast("date"), F.lit("1995-01-01").cast("date")).alias("day"), F.year(at).alias("year"), F.date_format(F.date_trunc("month", at), "yyyy-MM-dd").alias("month"))


@query("SELECT p_partkey, CAST(length(p_name) AS INTEGER) AS n, upper(p_brand) AS brand, substring(p_type, 1, 4) AS head, split_part(p_name, ' ', 1) AS word, regexp_extract(p_brand, '[0-9]+') AS digits, concat_ws('|', p_brand, p_type) AS both FROM part")
def f_strings(spark, sf):
    c = F.col
    return table(spark, sf, "part").select("p_partkey", F.length("p_name").alias("n"), F.upper("p_brand").alias("brand"), F.substring("p_type", 1, 4).alias("head"), F.split_part(c("p_name"), F.lit(" "), F.lit(1)).alias("word"), F.regexp_extract("p_brand", "[0-9]+", 0).alias("digits"), F.concat_ws("|", "p_brand", "p_type").alias("both"))


@query("SELECT vec_id, embedding[1] AS head, list_max(embedding[1:4]) AS top, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS positive FROM embeddings")
def f_arrays(spark, sf):
    e = F.col("embedding")
    return table(spark, sf, "embeddings").select("vec_id", F.element_at(e, 1).alias("head"), F.array_max(F.slice(e, 1, 4)).alias("top"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"))


@query("SELECT p_partkey, 'size' AS name, CAST(2 * p_size AS INTEGER) AS twice FROM part UNION ALL SELECT p_partkey, 'chars' AS name, CAST(2 * length(p_name) AS INTEGER) AS twice FROM part")
def f_maps(spark, sf):
    one = table(spark, sf, "part").select("p_partkey", F.map_from_arrays(F.array(F.lit("size"), F.lit("chars")), F.array(F.col("p_size").cast("int"), F.length("p_name"))).alias("m"))
    return one.select("p_partkey", F.explode(F.transform_values("m", lambda _, v: v * 2)).alias("name", "twice"))


@query(f"SELECT o_orderkey, lo_1 AS low, hi_1 AS high FROM {UNI}")
def f_structs(spark, sf):
    nested = boxes(spark, sf, "uni3").select("o_orderkey", F.struct(*(F.struct(F.col(f"lo_{i}").alias("lo"), F.col(f"hi_{i}").alias("hi")).alias(f"d{i}") for i in range(3))).alias("box"))
    return nested.select("o_orderkey", F.col("box").getField("d1").getField("lo").alias("low"), F.col("box.d1.hi").alias("high"))


# SQL surface

_SQL_HIT = f"SELECT o_orderkey FROM {UNI} WHERE " + _and(lambda i: f"hi_{i} >= 4000e0 AND lo_{i} <= 6000e0")


@query(_SQL_HIT)
def q_sql(spark, sf):
    boxes(spark, sf, "uni3").createOrReplaceTempView("boxes_uni3")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION spans_meet(a DOUBLE, b DOUBLE, c DOUBLE, d DOUBLE) RETURNS BOOLEAN RETURN b >= c AND a <= d")
    return spark.sql("SELECT o_orderkey FROM boxes_uni3 WHERE " + _and(lambda i: f"spans_meet(lo_{i}, hi_{i}, 4000D, 6000D)"))


@query(_SQL_HIT)
def q_prepared(spark, sf):
    args = {f"{e}{i}": v for i in range(3) for e, v in (("a", 4000.0), ("b", 6000.0))}
    return spark.sql("SELECT o_orderkey FROM {u} WHERE " + _and(lambda i: f"hi_{i} >= :a{i} AND lo_{i} <= :b{i}"), args=args, u=boxes(spark, sf, "uni3"))


_LARGE = "SELECT o_orderkey FROM {u} WHERE hi_0 - lo_0 > (SELECT 4 * min(hi_0 - lo_0) + 5 FROM {u})"
put("q_subquery", _LARGE.replace("{u}", f"({boxes_sql('uni3')})"), lambda spark, sf: spark.sql(_LARGE, u=boxes(spark, sf, "uni3")))
_CTE = "WITH sides AS (SELECT o_orderkey, hi_0 - lo_0 AS side FROM {u}), wide AS (SELECT * FROM sides WHERE side > 10) SELECT count(*) AS n, max(side) AS widest FROM wide"
put("q_cte", _CTE.replace("{u}", f"({boxes_sql('uni3')})"), lambda spark, sf: spark.sql(_CTE, u=boxes(spark, sf, "uni3")))
