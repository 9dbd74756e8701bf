"""Registers structures of the indexes, and the study's experiments as reports over query logs.

Counters (rows moved, coordinates read, candidates, rows scanned) are the deterministic stand-in for time, and what the reports here
compare; the logs hold times too, and ``bench.py --study`` runs the longer workloads and reports those. Reports over one workload share
its log.
"""

from __future__ import annotations

import math

from pyspark.sql import functions as F

from .functions.boxes import intersects
from .functions.curves import cell, decompose, morton, morton_of
from .model import RangeQuery
from .operators.base import FullScan, tally
from .operators.cracking import ColumnCracker
from .operators.grid import UniformGrid
from .operators.joins import range_broadcast
from .operators.nested import NestedSlicingIndex
from .operators.octree import IncrementalOctree
from .operators.rtree import StrRTree
from .plans import metrics, study, workload
from .queries import QUERIES, SQL, hits_sql, load, method, query
from .sources.carriers import CARRIERS, boxes, boxes_sql

T, U, P = CARRIERS["trade3"].spec, CARRIERS["uni3"].spec, CARRIERS["price1"].spec
TRADE, UNI = f"({boxes_sql('trade3')})", f"({boxes_sql('uni3')})"
#: Five clusters of four queries, at the study's volume.
W1 = workload.clustered(CARRIERS["trade3"].domain, 5, 4, 1e-4)
W1_OF = {"trade3": W1, "act3": workload.clustered(CARRIERS["act3"].domain, 5, 4, 1e-4), "uni3": workload.clustered(CARRIERS["uni3"].domain, 5, 4, 1e-4)}
W2 = {v: workload.uniform(CARRIERS["uni3"].domain, 20, x) for v, x in (("v5", 1e-5), ("v3", 1e-3), ("v2", 1e-2), ("v1", 1e-1))}


def w1_log(spark, sf):
    """The log of every method over the clustered workload."""
    methods = [m for m in study.METHODS if m != "grid_rep"]
    return study.known_log(spark, ("w1", sf), lambda: study.log(spark, boxes(spark, sf, "trade3"), T, methods, W1, timed=False))


# structures

_Q = workload.clustered(CARRIERS["trade3"].domain, 3, 2, 1e-3)[0]
_AT = "floor((lo_0 - a) / ((z - a) / 32))"


@query(f"WITH b AS {TRADE}, s AS (SELECT min(lo_0) AS a, max(lo_0) AS z FROM b) SELECT CAST(least(31, {_AT}) AS INTEGER) AS cell, count(*) AS n FROM b, s GROUP BY ALL")
def m_dyadic_histogram(spark, sf):
    """Counts of the first dimension's anchors in the cells that five halvings make."""
    index = FullScan(boxes(spark, sf, "trade3"), T)
    a, z = index.stats[1][0]
    return spark.createDataFrame(list(tally(index.df, F.col("lo_0"), [a + k * (z - a) / 32 for k in range(1, 32)]).items()), "cell int, n long")


@query(f"""WITH b AS {TRADE}, e AS (SELECT max(hi_0 - lo_0) AS e FROM b)
SELECT CAST(row_number() OVER (ORDER BY part) AS INTEGER) AS at, n, lo, hi FROM (SELECT CASE WHEN lo_0 < {_Q.lo[0]!r}e0 - e THEN 0 WHEN lo_0 <= {_Q.hi[0]!r}e0 THEN 1 ELSE 2 END AS part, count(*) AS n, min(lo_0) AS lo, max(hi_0) AS hi FROM b, e GROUP BY part)""")
def m_slice_boxes_first_query(spark, sf):
    """First-level slices of the index after one query whose parts need no halving."""
    df = boxes(spark, sf, "trade3")
    n = df.count()
    index = NestedSlicingIndex(df, T, taus=[n - 1, n, n], policy="virtual")
    index.leaves(_Q)
    return spark.createDataFrame([(k + 1, s.n, s.lo[0], s.hi[0]) for k, s in enumerate(index.top)], "at int, n long, lo double, hi double")


_EXT = " AND ".join(f"lo_{i} >= {_Q.lo[i]!r}e0 - e_{i} AND lo_{i} <= {_Q.hi[i]!r}e0" for i in range(3))


@query(f"WITH b AS {TRADE}, e AS (SELECT {', '.join(f'max(hi_{i} - lo_{i}) AS e_{i}' for i in range(3))} FROM b) SELECT {', '.join(T.keys)} FROM b, e WHERE {_EXT}")
def m_extended_candidates(spark, sf):
    index = FullScan(boxes(spark, sf, "trade3"), T)
    ends = [index.reach(_Q, i) for i in range(3)]
    return index.df.where(" AND ".join(f"lo_{i} BETWEEN {a!r}D AND {b!r}D" for i, (a, b) in enumerate(ends))).select(*T.keys)


_CELLS = ((6, 5, 3), (11, 9, 8))


def _code():
    return [cell((F.col(f"lo_{i}") + F.col(f"hi_{i}")) / 2, 0.0, 10000.0, 4) for i in range(3)]


_CODED = f"(SELECT o_orderkey, {', '.join(f'CAST(least(15, floor((lo_{i} + hi_{i}) / 2 / 625e0)) AS BIGINT) AS c{i}' for i in range(3))} FROM {UNI})"
_BITS = " + ".join(f"((c{i} // {1 << b}) % 2) * {1 << (3 * b + 2 - i)}" for b in range(4) for i in range(3))


@query(f"SELECT o_orderkey FROM {_CODED} WHERE {_BITS} BETWEEN {morton_of(_CELLS[0], 4)} AND {morton_of(_CELLS[1], 4)}")
def c_naive_interval_candidates(spark, sf):
    return boxes(spark, sf, "uni3").where(morton(_code(), 4).between(*(morton_of(c, 4) for c in _CELLS))).select("o_orderkey")


@query(f"SELECT o_orderkey FROM {_CODED} WHERE " + " AND ".join(f"c{i} BETWEEN {_CELLS[0][i]} AND {_CELLS[1][i]}" for i in range(3)))
def c_interval_hits(spark, sf):
    """Boxes whose code lies in the exact intervals of a box of cells: those whose cell lies in it."""
    found = decompose(*_CELLS, 4, None)
    rows = F.broadcast(spark.createDataFrame(found, "a long, b long"))
    return boxes(spark, sf, "uni3").withColumn("code", morton(_code(), 4)).join(rows, F.col("code").between(F.col("a"), F.col("b")), "left_semi").select("o_orderkey")


_PQ = workload.uniform(CARRIERS["price1"].domain, 3, 0.05)


def _pieces(spark, sf, queries):
    index = ColumnCracker(boxes(spark, sf, "price1"), P)
    for q in queries:
        index.candidates(q)
    return spark.createDataFrame(list(enumerate(index.pieces.n)), "piece int, n long")


def _pieces_sql(queries) -> str:
    ends = sorted([(q.lo[0], "<=") for q in queries] + [(q.hi[0], "<") for q in queries])
    piece = " + ".join(f"CAST({v!r}e0 {op} o_totalprice AS INTEGER)" for v, op in ends)
    return f"SELECT CAST(p AS INTEGER) AS piece, count({'o_totalprice'}) AS n FROM range({len(ends) + 1}) r(p) LEFT JOIN orders ON {piece} = p GROUP BY p"


QUERIES["c_column_crack_three"], SQL["c_column_crack_three"] = lambda spark, sf: _pieces(spark, sf, _PQ[:1]), _pieces_sql(_PQ[:1])
QUERIES["c_cracked_pieces"], SQL["c_cracked_pieces"] = lambda spark, sf: _pieces(spark, sf, _PQ), _pieces_sql(_PQ)

def _str_sql(carrier: str) -> str:
    keys = ", ".join(CARRIERS[carrier].keys)
    return f"""WITH b AS ({boxes_sql(carrier)}), k AS (SELECT CAST(ceil(round(pow(ceil(count(*) / 60e0), 1 / 3e0), 9)) AS BIGINT) AS k FROM b),
x AS (SELECT *, (row_number() OVER (ORDER BY lo_0, {keys}) - 1) // (60 * k * k) AS s0 FROM b, k),
y AS (SELECT *, (row_number() OVER (PARTITION BY s0 ORDER BY lo_1, {keys}) - 1) // (60 * k) AS s1 FROM x),
leaf AS (SELECT *, CAST((s0 * 1048576 + s1) * 1048576 + (row_number() OVER (PARTITION BY s0, s1 ORDER BY lo_2, {keys}) - 1) // 60 AS BIGINT) AS node FROM y)"""


_STR = _str_sql("uni3")


def _packed(spark, sf) -> StrRTree:
    index = StrRTree(boxes(spark, sf, "uni3"), U)
    index.candidates(RangeQuery(0, (0.0,) * 3, (1.0,) * 3))
    return index


@query(f"{_STR} SELECT o_orderkey, node FROM leaf")
def r_str_tiles(spark, sf):
    return _packed(spark, sf).rows.select("o_orderkey", "node")


_BOX = ", ".join(f"min(lo_{i}) AS lo_{i}, max(hi_{i}) AS hi_{i}" for i in range(3))


@query(f"{_STR} SELECT node, count(*) AS n, {_BOX} FROM leaf GROUP BY node")
def r_leaf_boxes(spark, sf):
    return _packed(spark, sf).levels[0].select("node", "n", *(f"{e}_{i}" for i in range(3) for e in ("lo", "hi")))


@query(f"WITH RECURSIVE t(level, nodes) AS (SELECT CAST(0 AS INTEGER), CAST((SELECT count(*) FROM ({_STR} SELECT DISTINCT node FROM leaf)) AS BIGINT) UNION ALL SELECT level + 1, (nodes + 59) // 60 FROM t WHERE nodes > 1) SELECT level, nodes FROM t")
def r_node_levels(spark, sf):
    return spark.createDataFrame([(k, level.count()) for k, level in enumerate(_packed(spark, sf).levels)], "level int, nodes long")


# the grid's cells

def _grid(carrier: str, parts: int) -> tuple[str, str]:
    """SQL for the boxes with statistics of their centres, and for the cell of a value."""
    d = len(CARRIERS[carrier].domain)
    stats = ", ".join(f"min((lo_{i} + hi_{i}) / 2) AS a_{i}, max((lo_{i} + hi_{i}) / 2) AS z_{i}, max(hi_{i} - lo_{i}) AS e_{i}" for i in range(d))
    return f"WITH b AS ({boxes_sql(carrier)}), s AS (SELECT {stats} FROM b)", f"greatest(0, least({parts - 1}, floor(({{x}} - a_{{i}}) / ((z_{{i}} - a_{{i}}) / {parts}))))"


_HEAD, _CELL = _grid("trade3", 16)


def _in_cells(cell: str, assign: str) -> str:
    """The boxes that a query tests, by the cells of centres or of whole boxes."""
    if assign == "ext":
        return " AND ".join(f"{cell.format(x=f'(lo_{i} + hi_{i}) / 2', i=i)} BETWEEN {cell.format(x=f'(qlo_{i} - e_{i} / 2)', i=i)} AND {cell.format(x=f'(qhi_{i} + e_{i} / 2)', i=i)}" for i in range(3))
    return " AND ".join(f"{cell.format(x=f'lo_{i}', i=i)} <= {cell.format(x=f'qhi_{i}', i=i)} AND {cell.format(x=f'hi_{i}', i=i)} >= {cell.format(x=f'qlo_{i}', i=i)}" for i in range(3))


def _candidates_sql(carrier: str, parts: int, assign: str, queries) -> str:
    head, cell = _grid(carrier, parts)
    return f"{head} SELECT CAST(qid AS INTEGER) AS qid, count(*) FILTER (WHERE {_in_cells(cell, assign)}) AS n FROM b, s, {workload.values_sql(queries)} GROUP BY qid"


def _tested(spark, index, queries):
    """Candidates of each query: one plan for all, as the static indexes answer without state."""
    out = None
    for q in queries:
        one = index.candidates(q).agg(F.lit(q.qid).alias("qid"), F.count("*").alias("n"))
        out = one if out is None else out.unionAll(one)
    return out


for _carrier, _queries in W1_OF.items():
    for _label, _o in (("ext", {}), ("rep", {"assign": "replicate"})):
        QUERIES[f"e1_candidates_grid_{_label}_{_carrier}"] = lambda spark, sf, c=_carrier, o=_o, q=_queries: _tested(spark, UniformGrid(boxes(spark, sf, c), CARRIERS[c].spec, **o), q)
        SQL[f"e1_candidates_grid_{_label}_{_carrier}"] = _candidates_sql(_carrier, 16, _label, _queries)
    QUERIES[f"e1_candidates_rtree_{_carrier}"] = lambda spark, sf, c=_carrier, q=_queries: StrRTree(boxes(spark, sf, c), CARRIERS[c].spec).tested(q)
    SQL[f"e1_candidates_rtree_{_carrier}"] = f"{_str_sql(_carrier)}, t AS (SELECT node, count(*) AS n, {', '.join(f'min(lo_{i}) AS lo_{i}, max(hi_{i}) AS hi_{i}' for i in range(3))} FROM leaf GROUP BY node) SELECT CAST(qid AS INTEGER) AS qid, CAST(coalesce(sum(n) FILTER (WHERE {' AND '.join(f'hi_{i} >= qlo_{i} AND lo_{i} <= qhi_{i}' for i in range(3))}), 0) AS BIGINT) AS n FROM t, {workload.values_sql(_queries)} GROUP BY qid"


@query(f"{_HEAD} SELECT count(*) AS n, CAST(sum({' * '.join('(' + _CELL.format(x=f'hi_{i}', i=i) + ' - ' + _CELL.format(x=f'lo_{i}', i=i) + ' + 1)' for i in range(3))}) AS BIGINT) AS replicas FROM b, s")
def e1_replication_factor(spark, sf):
    index = UniformGrid(boxes(spark, sf, "trade3"), T, assign="replicate")
    return spark.createDataFrame([(index.stats[0], index.cells.count())], "n long, replicas long")


def _span_sql(i: int) -> str:
    return f"generate_series(CAST({_CELL.format(x=f'lo_{i}', i=i)} AS BIGINT), CAST({_CELL.format(x=f'hi_{i}', i=i)} AS BIGINT)) AS r_{i}"


@query(f"""{_HEAD}, r AS (SELECT {', '.join(_span_sql(i) for i in range(3))} FROM b, s), x AS (SELECT unnest(r_0) AS g_0, r_1, r_2 FROM r), y AS (SELECT g_0, unnest(r_1) AS g_1, r_2 FROM x), z AS (SELECT g_0, g_1, unnest(r_2) AS g_2 FROM y)
SELECT CAST(g_0 AS INTEGER) AS g_0, CAST(g_1 AS INTEGER) AS g_1, CAST(g_2 AS INTEGER) AS g_2, count(*) AS n FROM z GROUP BY ALL""")
def g_replicas(spark, sf):
    """Replicas in each cell."""
    index = UniformGrid(boxes(spark, sf, "trade3"), T, assign="replicate")
    return index.cells.groupBy("g_0", "g_1", "g_2").agg(F.count("*").alias("n"))


_REF = ", ".join(f"CAST({_CELL.format(x=f'greatest(lo_{i}, {_Q.lo[i]!r}e0)', i=i)} AS INTEGER) AS g_{i}" for i in range(3))


@query(f"{_HEAD} SELECT {_REF}, count(*) AS n FROM b, s WHERE {' AND '.join(f'hi_{i} >= {_Q.lo[i]!r}e0 AND lo_{i} <= {_Q.hi[i]!r}e0' for i in range(3))} GROUP BY ALL")
def g_refpoint_hits(spark, sf):
    """Hits of one query by the cell that counts them."""
    index = UniformGrid(boxes(spark, sf, "trade3"), T, assign="replicate", dedupe="refpoint")
    return index.in_cells(_Q).where(intersects(_Q, T)).groupBy("g_0", "g_1", "g_2").agg(F.count("*").alias("n"))


# the octree's cells, after queries for everything

_WHOLE = RangeQuery(0, (-1e9,) * 3, (1e9,) * 3)
_MID = ", ".join(f"min((lo_{i} + hi_{i}) / 2) AS a_{i}, (min((lo_{i} + hi_{i}) / 2) + max((lo_{i} + hi_{i}) / 2)) / 2 AS m_{i}, max((lo_{i} + hi_{i}) / 2) AS z_{i}" for i in range(3))
_UP = [f"CAST((lo_{i} + hi_{i}) / 2 >= m_{i} AS INTEGER)" for i in range(3)]
_UP2 = [f"CAST((lo_{i} + hi_{i}) / 2 >= CASE WHEN {_UP[i]} = 1 THEN (m_{i} + z_{i}) / 2 ELSE (a_{i} + m_{i}) / 2 END AS INTEGER)" for i in range(3)]
_OCTANTS = f"WITH b AS {UNI}, s AS (SELECT {_MID} FROM b), k AS (SELECT {_UP[0]} + 2 * {_UP[1]} + 4 * {_UP[2]} AS first, {_UP2[0]} + 2 * {_UP2[1]} + 4 * {_UP2[2]} AS second FROM b, s)"


def _octants(spark, sf, times: int) -> list[tuple[int, int, int]]:
    """depth, path (an octal digit a level) and rows of each leaf after ``times`` queries for everything."""
    index = IncrementalOctree(boxes(spark, sf, "uni3"), U, policy="virtual")
    for _ in range(times):
        index.candidates(_WHOLE)
    root = [a for a, _ in index.stats[1]], [b for _, b in index.stats[1]]
    out = []
    for c in index.cells:
        path, lo, hi = 0, *root
        for _ in range(c.depth):
            mid = [(a + b) / 2 for a, b in zip(lo, hi)]
            up = [x >= m for x, m in zip(c.lo, mid)]
            path = path * 8 + sum(u << i for i, u in enumerate(up))
            lo, hi = [m if u else a for a, m, u in zip(lo, mid, up)], [b if u else m for b, m, u in zip(hi, mid, up)]
        out.append((c.depth, path, c.n))
    return out


@query(f"{_OCTANTS} SELECT CAST(first AS INTEGER) AS child, count(*) AS n FROM k GROUP BY first")
def o_children_counts(spark, sf):
    return spark.createDataFrame([(path, n) for _, path, n in _octants(spark, sf, 1)], "child int, n long")


@query(f"{_OCTANTS}, l AS (SELECT *, CASE WHEN count(*) OVER (PARTITION BY first) > 60 THEN 2 ELSE 1 END AS depth FROM k) SELECT CAST(depth AS INTEGER) AS depth, CAST(CASE WHEN depth = 2 THEN first * 8 + second ELSE first END AS INTEGER) AS leaf, count(*) AS n FROM l GROUP BY ALL")
def o_leaf_counts(spark, sf):
    return spark.createDataFrame(_octants(spark, sf, 2), "depth int, leaf int, n long")


# the workloads themselves

_WORKLOADS = [(f"w_clustered_{c}", c, load(c)) for c in ("trade3", "act3")]
_WORKLOADS += [(f"w_uniform_uni3_{v}", "uni3", load("uni3", x, 20)) for v, x in (("v5", 1e-5), ("v3", 1e-3), ("v2", 1e-2), ("v1", 1e-1))]
for _label, _name, _rows in _WORKLOADS:

    def _sizes(spark, sf, carrier=_name, rows=_rows):
        met = range_broadcast(boxes(spark, sf, carrier), workload.frame(spark, rows), 3)
        return met.groupBy("qid").agg(F.count("*").alias("hits"))

    QUERIES[_label], SQL[_label] = _sizes, f"SELECT qid, count(*) AS hits FROM ({hits_sql(_name, _rows)}) GROUP BY qid"

PARTS = (4, 8, 16, 32)
for _name in ("uni3", "act3"):

    def _occupancy(spark, sf, carrier=_name):
        out = None
        for p in PARTS:
            g = UniformGrid(boxes(spark, sf, carrier), CARRIERS[carrier].spec, p)
            one = g.cells.groupBy(*(f"g_{i}" for i in range(3))).count().agg(F.lit(p).alias("parts"), F.count("*").alias("occupied"), F.max("count").alias("fullest"))
            out = one if out is None else out.unionAll(one)
        return out

    _all = []
    for _p in PARTS:
        _head, _c = _grid(_name, _p)
        _by = ", ".join(_c.format(x=f"(lo_{i} + hi_{i}) / 2", i=i) + f" AS c{i}" for i in range(3))
        _all.append(f"(SELECT CAST({_p} AS INTEGER) AS parts, count(*) AS occupied, max(n) AS fullest FROM ({_head} SELECT {_by}, count(*) AS n FROM b, s GROUP BY ALL))")
    QUERIES[f"e2_grid_occupancy_{_name}"], SQL[f"e2_grid_occupancy_{_name}"] = _occupancy, " UNION ALL ".join(_all)


# each carrier under the configurations that suit one or the other: candidates of a workload
for _name, _queries in (("uni3", W2["v3"]), ("act3", W1_OF["act3"])):

    def _swapped(spark, sf, carrier=_name, queries=_queries):
        out = None
        for p in (8, 16, 32):
            one = _tested(spark, UniformGrid(boxes(spark, sf, carrier), CARRIERS[carrier].spec, p), queries).agg(F.lit(p).alias("parts"), F.sum("n").alias("candidates"))
            out = one if out is None else out.unionAll(one)
        return out

    QUERIES[f"e2_grid_swap_{_name}"] = _swapped
    SQL[f"e2_grid_swap_{_name}"] = " UNION ALL ".join(f"(SELECT CAST({p} AS INTEGER) AS parts, CAST(sum(n) AS BIGINT) AS candidates FROM ({_candidates_sql(_name, p, 'ext', _queries)}))" for p in (8, 16, 32))


# answers of all methods over one workload, then reports over its log

for _name in ("nested", "curvecrack", "octree", "sortedcurve", "grid", "rtree"):
    method(f"e3_answers_{_name}", "trade3", study.METHODS[_name], W1)
method("e7_answers_uniform", "uni3", NestedSlicingIndex, W2["v3"])
INCREMENTAL = study.INCREMENTAL


@query(f"WITH h AS (SELECT qid, count(*) AS n FROM ({hits_sql('trade3', W1)}) GROUP BY qid) SELECT method, CAST(q.qid AS INTEGER) AS qid, coalesce(n, 0) AS hits FROM {workload.values_sql(W1)} LEFT JOIN h ON h.qid = q.qid, (VALUES {', '.join(f'({m!r})' for m in study.METHODS if m != 'grid_rep')}) m(method)")
def e3_hits(spark, sf):
    """Hits of every query by every method, from the log."""
    return study.answers(w1_log(spark, sf))


def e3_convergence(spark, sf):
    """Per method and query: mean candidates of the last five queries, in thousandths of the R-tree's mean."""
    return metrics.convergence(w1_log(spark, sf).withColumn("cost", F.col("candidates")), "rtree", 5)


def e4_rows_moved_cumulative(spark, sf):
    """Per incremental method and query: rows moved and coordinates read so far."""
    runs = w1_log(spark, sf).where(F.col("run").isin(*INCREMENTAL)).withColumn("build", F.lit(0).cast("long"))
    reads = metrics.cumulative(runs.withColumn("cost", F.col("reads"))).select("run", "qid", F.col("total").alias("reads_so_far"))
    return metrics.cumulative(runs.withColumn("cost", F.col("moved"))).select("run", "qid", "hits", "moved", F.col("total").alias("moved_so_far")).join(reads, ["run", "qid"])


def _work(log, n: int):
    """The log with coordinates as costs: those read to cut, and d for each row tested; a static method reads d of every row to be built, the
    R-tree and the sorted curve once more for each merge of a sort of n rows."""
    sorts = {"grid": 1, "sortedcurve": math.ceil(math.log2(max(2, n))), "rtree": T.d * math.ceil(math.log2(max(2, n)))}
    build = F.lit(0)
    for name, k in sorts.items():
        build = F.when(F.col("run") == name, T.d * n * k if name == "grid" else n * k).otherwise(build)
    return log.withColumn("build", build.cast("long")).withColumn("cost", F.col("reads") + T.d * F.col("candidates"))


def _worked(spark, sf):
    return _work(w1_log(spark, sf), boxes(spark, sf, "trade3").count())


def e5_first_query(spark, sf):
    """First query of every method against the scan's, in coordinates."""
    return metrics.first_over(_worked(spark, sf), "scan")


def e6_break_even(spark, sf):
    """First query at which an incremental method has cost more coordinates than a static one; null if none."""
    return metrics.break_evens(_worked(spark, sf), INCREMENTAL, study.STATIC)


def e6_cumulative_ratio(spark, sf):
    """After the last query: coordinates of each incremental method in thousandths of each static one's."""
    last = metrics.pairs(_worked(spark, sf), INCREMENTAL, study.STATIC).where(F.col("qid") == len(W1) - 1)
    return last.select("method", "static", metrics.permille(F.col("a"), F.col("b")))


def e6_done_while_building(spark, sf):
    met = metrics.pairs(_worked(spark, sf), INCREMENTAL, ("rtree",))
    return met.groupBy("method").agg(F.count_if(F.col("a") <= F.col("wait")).alias("n"))


def e6_totals(spark, sf):
    """Sizes and counters of every method after the workload."""
    return metrics.totals(w1_log(spark, sf))


def uniform_log(spark, sf):
    """Forty uniform queries, each a new one, by the nested index and the R-tree."""
    queries = workload.uniform(CARRIERS["uni3"].domain, 40, 1e-3)
    return study.known_log(spark, ("w2", sf), lambda: study.log(spark, boxes(spark, sf, "uni3"), U, ("nested", "rtree"), queries))


def e7_refined_share(spark, sf):
    """Of ten new uniform queries after another: those that found all their slices done."""
    return metrics.refined_share(uniform_log(spark, sf).where("run = 'nested'"), 10)


def e7_convergence(spark, sf):
    return metrics.convergence(uniform_log(spark, sf).withColumn("cost", F.col("candidates")), "rtree")


def scale_log(spark, sf):
    """The same uniform workload over the smaller and the larger set."""
    queries = workload.uniform(CARRIERS["uni3"].domain, 8, 1e-3)

    def make():
        runs = [study.log(spark, boxes(spark, sf, c), CARRIERS[c].spec, ("nested", "rtree"), queries).withColumn("run", F.concat_ws("-", "run", F.lit(c))) for c in ("uni3", "uni3_big")]
        return runs[0].unionByName(runs[1])

    return study.known_log(spark, ("scale", sf), make)


def e8_scale(spark, sf):
    """Rows moved, tested and scanned by size of the set."""
    return metrics.totals(scale_log(spark, sf))


def e8_build_split(spark, sf):
    """Build and query time by method and size of the set, in milliseconds, and the build's share."""
    return metrics.build_split(scale_log(spark, sf))


for _f in (e3_convergence, e4_rows_moved_cumulative, e5_first_query, e6_break_even, e6_cumulative_ratio, e6_done_while_building, e6_totals, e7_refined_share, e7_convergence, e8_scale, e8_build_split):
    QUERIES[_f.__name__] = _f

_VOLUMES = {"v5": 1e-5, "v2": 1e-2, "v1": 1e-1}


def volume_log(spark, sf):
    """Six uniform queries of each volume, by the nested index and the R-tree; one R-tree for all volumes, as it has no state."""

    def make():
        df, out = boxes(spark, sf, "uni3"), None
        rtree = StrRTree(df, U)
        for v, x in _VOLUMES.items():
            one = study.log(spark, df, U, ("nested", "rtree"), load("uni3", x, 6), known={"rtree": rtree}).withColumn("volume", F.lit(v))
            out = one if out is None else out.unionByName(one)
        return out

    return study.known_log(spark, ("volumes", sf), make)


@query(" UNION ALL ".join(f"(SELECT '{v}' AS volume, '{m}' AS run, count(*) AS hits FROM ({hits_sql('uni3', load('uni3', x, 6))}))" for v, x in _VOLUMES.items() for m in ("nested", "rtree")))
def e9_hits_by_selectivity(spark, sf):
    return volume_log(spark, sf).groupBy("volume", "run").agg(F.sum("hits").alias("hits"))


def e9_cost_by_selectivity(spark, sf):
    """Counters and milliseconds by volume, build included."""
    sums = [F.sum(c).alias(c) for c in ("candidates", "moved", "scanned", "cost")]
    return volume_log(spark, sf).groupBy("volume", "run").agg(*sums, F.max("build").alias("build"))


QUERIES["e9_cost_by_selectivity"] = e9_cost_by_selectivity
