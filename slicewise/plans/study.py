"""The query log: what each query of a workload costs each method, and the study's runs over it."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.boxes import intersects
from ..model import BoxSpec, RangeQuery
from ..operators.base import FullScan, RangeIndex, segment_dir
from ..operators.cracking import CurveCracking, SortedCurve
from ..operators.grid import UniformGrid
from ..operators.nested import NestedSlicingIndex
from ..operators.octree import IncrementalOctree
from ..operators.rtree import StrRTree
from . import workload

METHODS = {
    "scan": FullScan,
    "nested": NestedSlicingIndex,
    "curvecrack": CurveCracking,
    "octree": IncrementalOctree,
    "sortedcurve": SortedCurve,
    "grid": UniformGrid,
    "grid_rep": lambda df, spec: UniformGrid(df, spec, assign="replicate"),
    "rtree": StrRTree,
}
INCREMENTAL, STATIC = ("nested", "curvecrack", "octree"), ("sortedcurve", "grid", "rtree")
#: One row a query: ``build`` and ``cost`` in milliseconds, the rest counts; ``build`` is the same on all rows of a run.
LOG = "run string, qid int, build long, cost long, hits long, candidates long, moved long, reads long, scanned long, cuts long, intervals long, refined boolean, size long, bytes long"
#: Queries of one job at most: the driver holds the plans and threads of all of them.
TOGETHER = 4


def _built(index: RangeIndex) -> int:
    """Milliseconds of the index's build, which is done at the first call."""
    if index.built is None:
        t = time.perf_counter()
        index.build()
        index.built = round(1000 * (time.perf_counter() - t))
    return index.built


def trace(df: DataFrame, spec: BoxSpec, name: str, queries: list[RangeQuery], index: RangeIndex | None = None) -> list[tuple]:
    """The log of one method over the queries in turn. Candidates of methods without a counter are counted apart from the clock."""
    index = index or METHODS[name](df, spec)
    build, out = _built(index), []
    for q in queries:
        before = dict(index.counts)
        t = time.perf_counter()
        hits = index.query(q).count()
        cost = round(1000 * (time.perf_counter() - t))
        step = {k: index.counts[k] - before.get(k, 0) for k in ("candidates", "moved", "reads", "scanned", "cuts", "intervals", "encoded")}
        if "candidates" not in index.counts:
            step["candidates"] = index.candidates(q).count()
        if name == "curvecrack":  # all coordinates once for the codes, then one code a row moved
            step["reads"] = spec.d * step["encoded"] + step["moved"]
        if name == "scan":
            step["scanned"] = step["candidates"]
        out.append((name, q.qid, build, cost, hits, step["candidates"], step["moved"], step["reads"], step["scanned"], step["cuts"], step["intervals"], bool(getattr(index, "last_refined", not step["moved"])), *index.size()))
    return out


def held(df: DataFrame, spec: BoxSpec, queries: list[RangeQuery]) -> DataFrame:
    """Boxes with the place (``qid``) of each query they meet. All are held against all: the queries are rows beside the boxes, as an aggregate
    of one condition a query is more code than the JVM compiles."""
    asked = workload.frame(df.sparkSession, [RangeQuery(k, q.lo, q.hi) for k, q in enumerate(queries)]) if queries else df.sparkSession.createDataFrame([], "qid int")
    meet = F.lit(True)
    for i in range(spec.d if queries else 0):
        meet = meet & (F.col(spec.hi(i)) >= F.col(f"qlo_{i}")) & (F.col(spec.lo(i)) <= F.col(f"qhi_{i}"))
    return df.join(F.broadcast(asked), meet)


def at_once(df: DataFrame, spec: BoxSpec, name: str, queries: list[RangeQuery], index: RangeIndex | None = None) -> list[tuple]:
    """The log of a method without state, ``TOGETHER`` queries a job: the counters of ``trace``, no times of queries."""
    index = index or METHODS[name](df, spec)
    build, steps, found = _built(index), {}, {}
    if name == "scan":
        n, hits = df.count(), {r["qid"]: r["count"] for r in held(df, spec, queries).groupBy("qid").count().collect()}
        found = {k: (n, hits.get(k, 0)) for k in range(len(queries))}
    else:
        for first in range(0, len(queries), TOGETHER):
            parts = None
            for k, q in enumerate(queries[first : first + TOGETHER], first):
                before = index.counts["intervals"]
                one = index.candidates(q).agg(F.lit(k).alias("k"), F.count("*").alias("n"), F.count_if(intersects(q, spec)).alias("hits"))
                steps[k] = index.counts["intervals"] - before
                parts = one if parts is None else parts.unionAll(one)
            found |= {r["k"]: (r["n"], r["hits"]) for r in parts.collect()}
    return [(name, q.qid, build, None, found[k][1], found[k][0], 0, 0, found[k][0] if name == "scan" else 0, 0, steps.get(k, 0), True, *index.size()) for k, q in enumerate(queries)]


def log(spark: SparkSession, df: DataFrame, spec: BoxSpec, methods, queries: list[RangeQuery], timed: bool = True, known: dict[str, RangeIndex] = {}) -> DataFrame:
    """The logs of several methods, as a written table. ``timed=False``: for reports that compare counters. Methods without state answer several
    queries at once, and then no query of theirs has a time."""
    path = segment_dir(spark, "query-log")
    if timed:
        rows = [r for m in methods for r in trace(df, spec, m, queries, known.get(m))]
    else:
        rows = [r for m in methods for r in (trace if m in INCREMENTAL else at_once)(df, spec, m, queries, known.get(m))]
    spark.createDataFrame(rows, LOG).coalesce(1).write.parquet(path)
    return spark.read.schema(LOG).parquet(path)


_known: dict[tuple, DataFrame] = {}


def known_log(spark: SparkSession, key: tuple, make) -> DataFrame:
    """``make()``, once for a key in the life of the session: reports over one log share it."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _known:
        _known[key] = make()
    return _known[key]


def answers(log_: DataFrame) -> DataFrame:
    return log_.select(F.col("run").alias("method"), "qid", "hits")
