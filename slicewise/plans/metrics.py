"""Measures over query logs (run, qid, build, cost and counts, see ``plans.study``): every ratio in thousandths, rounded down."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def permille(a: Column, b: Column) -> Column:
    return F.floor(F.try_divide(1000 * a, b)).cast("long").alias("permille")


def _run(log: DataFrame, name: str) -> DataFrame:
    return log.where(F.col("run") == name)


def cumulative(log: DataFrame) -> DataFrame:
    """``total``: the run's cost up to the query, with what its build took."""
    w = Window.partitionBy("run").orderBy("qid").rowsBetween(Window.unboundedPreceding, 0)
    return log.withColumn("total", F.sum("cost").over(w) + F.col("build"))


def _two(log: DataFrame, incremental: str, static: str) -> DataFrame:
    c = cumulative(log)
    return _run(c, incremental).select("qid", F.col("total").alias("a")).join(_run(c, static).select("qid", F.col("total").alias("b")), "qid")


def pairs(log: DataFrame, incremental, static) -> DataFrame:
    """Per query and pair of an incremental and a static run: their totals ``a`` and ``b``, and the static one's build ``wait``; one pass over the log."""
    c = cumulative(log)
    a = c.where(F.col("run").isin(*incremental)).select("qid", F.col("run").alias("method"), F.col("total").alias("a"))
    return a.join(c.where(F.col("run").isin(*static)).select("qid", F.col("run").alias("static"), F.col("total").alias("b"), F.col("build").alias("wait")), "qid")


def break_evens(log: DataFrame, incremental, static) -> DataFrame:
    """``break_even`` of every pair."""
    return pairs(log, incremental, static).groupBy("method", "static").agg(F.min(F.when(F.col("a") > F.col("b"), F.col("qid"))).alias("break_even"))


def break_even(log: DataFrame, incremental: str, static: str) -> DataFrame:
    """First query at which the incremental run has cost more than the static one; null if none."""
    return _two(log, incremental, static).agg(F.min(F.when(F.col("a") > F.col("b"), F.col("qid"))).alias("break_even"))


def ratios(log: DataFrame, incremental: str, static: str) -> DataFrame:
    """Per query: cumulative cost of one run as a share of the other's."""
    return _two(log, incremental, static).select("qid", permille(F.col("a"), F.col("b")))


def done_while_building(log: DataFrame, incremental: str, static: str) -> DataFrame:
    """Queries the incremental run has answered by the time the static one is built."""
    build = _run(log, static).agg(F.max("build").alias("b"))
    return _run(cumulative(log), incremental).join(F.broadcast(build), F.col("total") <= F.col("b")).agg(F.count("*").alias("n"))


def moving_average(log: DataFrame, last: int = 10) -> DataFrame:
    w = Window.partitionBy("run").orderBy("qid").rowsBetween(1 - last, 0)
    return log.select("run", "qid", F.floor(F.sum("cost").over(w) * 1000 / F.count("*").over(w)).cast("long").alias("mean_milli"))


def data_to_insight(log: DataFrame) -> DataFrame:
    """Per run: time till the first answer, the build included."""
    return log.groupBy("run").agg((F.min_by("cost", "qid") + F.max("build")).alias("insight"))


def insight_ratio(log: DataFrame, static: str, incremental: str) -> DataFrame:
    """How many thousandths of the incremental run's time to the first answer the static one takes."""
    t = data_to_insight(log)
    a, b = (_run(t, r).select(F.col("insight").alias(n)) for r, n in ((static, "a"), (incremental, "b")))
    return a.join(b).select(permille(F.col("a"), F.col("b")))


def convergence(log: DataFrame, static: str, last: int = 10) -> DataFrame:
    """Per run and query: the mean cost of the last queries as a share of the static run's mean cost a query."""
    w = Window.partitionBy("run").orderBy("qid").rowsBetween(1 - last, 0)
    base = _run(log, static).agg(F.sum("cost").alias("s"), F.count("*").alias("c"))
    rows = log.select("run", "qid", F.sum("cost").over(w).alias("x"), F.count("*").over(w).alias("k"))
    return rows.join(F.broadcast(base)).select("run", "qid", permille(F.col("x") * F.col("c"), F.col("s") * F.col("k")))


def refined_share(log: DataFrame, window: int) -> DataFrame:
    """Per run and window of so many queries: queries whose slices were all done before they came."""
    return log.groupBy("run", F.floor(F.col("qid") / window).cast("int").alias("window")).agg(F.count_if("refined").alias("refined"), F.count("*").alias("n"))


def refined_speedup(log: DataFrame, fast: str, slow: str) -> DataFrame:
    """Mean cost of ``slow`` against that of ``fast``, over the queries that ``fast`` found done."""
    at = _run(log, fast).where("refined").select("qid", F.col("cost").alias("b"))
    return at.join(_run(log, slow).select("qid", F.col("cost").alias("a")), "qid").agg(F.count("*").alias("n"), permille(F.sum("a"), F.sum("b")))


def first_over(log: DataFrame, base: str) -> DataFrame:
    """Per run: the first query's time (with the build) against that of ``base``."""
    t = data_to_insight(log)
    one = _run(t, base).select(F.col("insight").alias("_base"))
    return t.join(F.broadcast(one)).select("run", permille(F.col("insight"), F.col("_base")))


def build_split(log: DataFrame) -> DataFrame:
    """Per run: build, queries, and the build's share."""
    t = log.groupBy("run").agg(F.max("build").alias("build"), F.sum("cost").alias("queries"))
    return t.select("run", "build", "queries", permille(F.col("build"), F.col("build") + F.col("queries")))


def preprocessing_share(log: DataFrame, incremental: str, static: str) -> DataFrame:
    """The incremental run's first query as a share of the static one's build."""
    a = _run(log, incremental).agg(F.min_by("cost", "qid").alias("a"))
    return a.join(_run(log, static).agg(F.max("build").alias("b"))).select(permille(F.col("a"), F.col("b")))


def totals(log: DataFrame) -> DataFrame:
    """Per run: candidates, rows moved, coordinates read, rows scanned, cuts, mean intervals a query (thousandths), slices or files, bytes."""
    sums = [F.sum(c).alias(c) for c in ("hits", "candidates", "moved", "reads", "scanned", "cuts")]
    return log.groupBy("run").agg(*sums, permille(F.sum("intervals"), F.count("*")).alias("mean_intervals"), F.max_by("size", "qid").alias("size"), F.max_by("bytes", "qid").alias("bytes"))
