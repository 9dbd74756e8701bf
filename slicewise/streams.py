"""Registers the streams and the Python-backed operators."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import functions as F

from .functions.curves import decompose, hilbert
from .model import RangeQuery
from .operators.base import segment_dir
from .operators.cracking import ColumnCracker, SortedCurve
from .operators.nested import NestedSlicingIndex
from .operators.rtree import StrRTree
from .plans import workload
from .queries import QUERIES, SQL, hits_sql, load, method, query
from .sources.boxindex import index_view, register
from .sources.carriers import CARRIERS, boxes, boxes_sql
from .sources.files import write_segments
from .streaming import events as S

T, U = CARRIERS["trade3"].spec, CARRIERS["uni3"].spec
UNI = f"({boxes_sql('uni3')}) u"
_MEET = " AND ".join(f"hi_{i} >= 4000e0 AND lo_{i} <= 6000e0" for i in range(3))

method("rtree_percentile_trade3", "trade3", lambda df, s: StrRTree(df, s, order="percentile"), load("trade3"))
method("rtree_hilbert_uni3", "uni3", lambda df, s: StrRTree(df, s, order="hilbert"), load("uni3"))
method("sortedcurve_hilbert_uni3", "uni3", lambda df, s: SortedCurve(df, s, curve="hilbert"), load("uni3"))
method("column_crack_bal1", "bal1", ColumnCracker, workload.uniform(CARRIERS["bal1"].domain, 10, 0.05))


def _events(spark, sf):
    return spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))


def _stream(spark, sf):
    return S.event_stream(spark, f"{sf}/events.parquet")


@query("SELECT epoch_us(ts) // 21600000000 * 21600000000 AS start, count(*) AS n FROM events GROUP BY ALL")
def t_tumbling(spark, sf):
    return S.latest(S.drained(S.window_counts(_stream(spark, sf), "6 hours"), "update", "tumbling"), "start")


@query("SELECT (epoch_us(ts) // 21600000000 - k) * 21600000000 AS start, count(*) AS n FROM events, range(4) r(k) GROUP BY ALL")
def t_sliding(spark, sf):
    return S.latest(S.drained(S.window_counts(_stream(spark, sf), "24 hours", "6 hours"), "update", "sliding"), "start")


@query("""WITH e AS (SELECT user_id, epoch_us(ts) AS t, lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) AS p FROM events),
s AS (SELECT *, sum(CASE WHEN p IS NULL OR t - p > 21600000000 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY t) AS k FROM e) SELECT user_id, min(t) AS start, count(*) AS n FROM s GROUP BY user_id, k""")
def t_session(spark, sf):
    """Sessions of a stream, each emitted once when the watermark has passed its end."""
    return S.sessions_to_the_end(_events(spark, sf).select("user_id", "ts"), "user_id", "6 hours", "sessions")


@query(SQL["t_session"])
def t_session_batch(spark, sf):
    return S.session_counts(_events(spark, sf), "user_id", "6 hours")


@query("SELECT epoch_us(ts) // 21600000000 * 21600000000 AS start, count(*) AS n FROM events WHERE ts >= TIMESTAMP '2024-01-20' GROUP BY ALL")
def t_late(spark, sf):
    """Windows when the events before 20 January come after all others, a batch after the watermark has passed their windows: Spark
    judges late rows by the watermark of the batch before."""
    rows, late = _events(spark, sf).select("event_id", "ts"), F.col("ts") < F.lit("2024-01-20").cast("timestamp")
    frames = [rows.where(~late & (F.col("event_id") % 2 == 0)), rows.where(~late & (F.col("event_id") % 2 == 1)), rows.where(late)]
    return S.latest(S.drained(S.window_counts(S.in_turn(spark, frames, "late"), "6 hours"), "update", "late"), "start")


@query("SELECT DISTINCT event_id FROM events")
def t_dedup(spark, sf):
    twice = _stream(spark, sf).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2))))
    return S.drained(S.once_each(twice, "event_id").select("event_id"), "append", "dedup")


@query("SELECT user_id, min(value) AS lo, max(value) AS hi, count(*) AS n FROM events GROUP BY user_id")
def t_stateful(spark, sf):
    emitted = S.drained(S.running_boxes(_stream(spark, sf)), "update", "boxes")
    return emitted.groupBy("user_id").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.max("n").alias("n"))


@query(hits_sql("uni3", load("uni3")))
def t_stream_join(spark, sf):
    at = segment_dir(spark, "queries")
    frame = workload.frame(spark, load("uni3"))
    frame.coalesce(1).write.parquet(at)
    return S.answer_stream(NestedSlicingIndex(boxes(spark, sf, "uni3"), U), spark.readStream.schema(frame.schema).parquet(at), "answers")


@query(f"SELECT o_orderkey FROM {UNI} WHERE {_MEET}")
def t_ingest(spark, sf):
    """Boxes come in three batches, by their width, with a query after each; the last answer."""
    df, index, q = boxes(spark, sf, "uni3"), S.GrowingIndex(U, most=2), RangeQuery(0, (4000.0,) * 3, (6000.0,) * 3)
    side, hits = F.col("hi_0") - F.col("lo_0"), None
    for lo, hi in ((0, 5), (5, 10), (10, 1e9)):
        index.append(df.where((side >= lo) & (side < hi)))
        hits = index.query(q)
    return hits.select("o_orderkey")


# Python-backed operators

QUERIES["f_hilbert"] = lambda spark, sf: boxes(spark, sf, "uni3").select("o_orderkey", hilbert([F.floor(F.col(f"lo_{i}") / 625).cast("long") for i in range(3)], 4).alias("code"))


def d_udtf_intervals(spark, sf):
    """Curve intervals of each box, by a lateral join of the regions of cells that boxes cover, each once, with a table function."""

    @F.udtf(returnType="code_lo long, code_hi long")
    class Intervals:
        def eval(self, low: list, high: list):
            yield from decompose(tuple(low), tuple(high), 6, 64)

    def cells(end):
        return F.array(*(F.greatest(F.lit(0), F.least(F.lit(63), F.floor(F.col(f"{end}_{i}") / 156.25))).cast("int") for i in range(3)))

    b = boxes(spark, sf, "uni3").select("o_orderkey", cells("lo").alias("low"), cells("hi").alias("high"))
    # few bytes and much work a region: dealt by number, as Spark would put small partitions together
    regions = b.select("low", "high").distinct().repartition(4 * spark.sparkContext.defaultParallelism, "low", "high")
    found = regions.lateralJoin(Intervals(F.col("low").outer(), F.col("high").outer()))
    return b.join(found, ["low", "high"]).select("o_orderkey", "code_lo", "code_hi")


QUERIES["d_udtf_intervals"] = d_udtf_intervals


@query(f"SELECT o_orderkey FROM {UNI} WHERE {_MEET}")
def d_pandas_udf(spark, sf):
    @F.pandas_udf("boolean")
    def meets(low: pd.Series, high: pd.Series) -> pd.Series:
        return (high >= 4000.0) & (low <= 6000.0)

    test = [meets(f"lo_{i}", f"hi_{i}") for i in range(3)]
    return boxes(spark, sf, "uni3").where(test[0] & test[1] & test[2]).select("o_orderkey")


@query("SELECT l_returnflag, l_linestatus, min(lo_0) AS lo, max(hi_0) AS hi FROM (" + boxes_sql("trade3", ("l_returnflag", "l_linestatus")) + ") GROUP BY ALL")
def d_grouped_map(spark, sf):
    """Enclosing boxes in two steps, so that no group is ever in one task as a whole: per Arrow batch, then per group of what is left."""

    def partial(frames):
        for f in frames:
            yield f.groupby(["l_returnflag", "l_linestatus"], as_index=False).agg(lo=("lo_0", "min"), hi=("hi_0", "max"))

    def final(f: pd.DataFrame) -> pd.DataFrame:
        return f.groupby(["l_returnflag", "l_linestatus"], as_index=False).agg(lo=("lo", "min"), hi=("hi", "max"))

    schema = "l_returnflag string, l_linestatus string, lo double, hi double"
    rows = boxes(spark, sf, "trade3", ("l_returnflag", "l_linestatus")).select("l_returnflag", "l_linestatus", "lo_0", "hi_0")
    return rows.mapInPandas(partial, schema).groupBy("l_returnflag", "l_linestatus").applyInPandas(final, schema)


@query(f"SELECT o_orderkey FROM {UNI} WHERE {_MEET}")
def d_map_arrow(spark, sf):
    def keep(batches):
        import pyarrow.compute as pc

        for b in batches:
            hit = None
            for i in range(3):
                one = pc.and_(pc.greater_equal(b[f"hi_{i}"], 4000.0), pc.less_equal(b[f"lo_{i}"], 6000.0))
                hit = one if hit is None else pc.and_(hit, one)
            yield pa.RecordBatch.from_arrays([b["o_orderkey"].filter(hit)], ["o_orderkey"])

    return boxes(spark, sf, "uni3").mapInArrow(keep, "o_orderkey long")


@query(f"SELECT o_orderkey FROM {UNI} WHERE {_MEET}")
def d_boxindex(spark, sf):
    """Boxes through the Python data source, whose files their statistics rule in or out."""
    register(spark)
    path = write_segments(boxes(spark, sf, "uni3"), ["lo_0"], segment_dir(spark, "boxindex"))
    return spark.read.format("boxindex").option("path", path).load().where(_MEET.replace("e0", "D")).select("o_orderkey")


@query(f"SELECT o_orderkey FROM {UNI} WHERE {_MEET}")
def q_box_intersects(spark, sf):
    """The registered views and function, in SQL."""
    register(spark, sf)
    ends = lambda e: f"array({', '.join(f'{e}_{i}' for i in range(3))})"
    return spark.sql(f"SELECT o_orderkey FROM boxes_uni3 WHERE box_intersects({ends('lo')}, {ends('hi')}, array(4000D, 4000D, 4000D), array(6000D, 6000D, 6000D))")


@query(f"SELECT CAST(1 AS INTEGER) AS qid, count(*) AS n FROM {UNI} WHERE {_MEET}")
def q_index_view(spark, sf):
    """SQL over a view that an index answers."""
    index_view(NestedSlicingIndex(boxes(spark, sf, "uni3"), U), RangeQuery(1, (4000.0,) * 3, (6000.0,) * 3), "region_1")
    return spark.sql("SELECT qid, count(*) AS n FROM region_1 GROUP BY qid")
