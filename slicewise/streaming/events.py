"""Streams: windows over events, running boxes per user, queries that arrive, and boxes that are appended to an index.

A stream here reads files, runs until all that is there has been read, and leaves what it emitted in a table of the shared folder.
"""

from __future__ import annotations

import time

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.boxes import intersects
from ..model import BoxSpec, RangeQuery
from ..operators.base import RangeIndex, segment_dir
from ..operators.nested import NestedSlicingIndex


def event_stream(spark: SparkSession, path: str) -> DataFrame:
    """Events as a file stream, ts as an instant. The path is given as a pattern: a plain one has to be a folder, a pattern may match
    one or a single file."""
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).parquet(path[:-1] + "?").withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str, name: str) -> DataFrame:
    """All rows the stream emits until its input ends. A batch that is run again overwrites its own folder, so none counts twice."""
    out = segment_dir(stream.sparkSession, name)

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/rows/batch={number}")

    run = stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{out}/log").trigger(availableNow=True).start()
    run.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{out}/rows").select(*stream.columns)


def window_counts(events: DataFrame, length: str, slide: str | None = None) -> DataFrame:
    """Events by window of time: its start in microseconds, n."""
    rows = events.withWatermark("ts", "1 day") if events.isStreaming else events
    out = rows.groupBy(F.window("ts", length, slide).alias("w")).agg(F.count("*").alias("n"))
    return out.select(F.unix_micros(F.col("w.start")).alias("start"), "n")


def in_turn(spark: SparkSession, frames: list[DataFrame], name: str) -> DataFrame:
    """A stream that reads one frame a batch, in order; each is written as a single file."""
    base = segment_dir(spark, name)
    for k, frame in enumerate(frames):
        frame.coalesce(1).write.mode("append").parquet(base)
        if k + 1 < len(frames):
            time.sleep(1.1)  # files are taken by the second they were written
    return spark.readStream.schema(frames[0].schema).option("maxFilesPerTrigger", 1).parquet(base)


def latest(emitted: DataFrame, key: str) -> DataFrame:
    """The last state of each key: counts only grow, so the largest."""
    return emitted.groupBy(key).agg(F.max("n").alias("n"))


def session_counts(events: DataFrame, by: str, gap: str) -> DataFrame:
    out = (events.withWatermark("ts", "1 hour") if events.isStreaming else events).groupBy(by, F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"))
    return out.select(by, F.unix_micros(F.col("w.start")).alias("start"), "n")


def sessions_to_the_end(events: DataFrame, by: str, gap: str, name: str) -> DataFrame:
    """Sessions of events (by, ts) read as a stream, which emits a session once it is closed. After the events come two rows without ``by``, long
    after them all, so that the watermark passes the last sessions; events without ``by`` are left out."""
    last = events.agg(F.max("ts").alias("ts"))
    none = F.lit(None).cast(events.schema[by].dataType).alias(by)
    ends = [last.select(none, (F.col("ts") + F.expr(f"INTERVAL {k} DAYS")).alias("ts")) for k in (100, 200)]
    stream = in_turn(events.sparkSession, [events.where(F.col(by).isNotNull()), *ends], name)
    return drained(session_counts(stream, by, gap), "append", f"{name}-out").where(F.col(by).isNotNull())


def once_each(events: DataFrame, key: str, delay: str = "1 day") -> DataFrame:
    """Rows without repeats of a key that come within the delay."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark([key])


def running_boxes(events: DataFrame) -> DataFrame:
    """Per user the range of value and the number of events so far, emitted whenever it changes. State is three numbers a user."""

    def step(key, frames, state):
        low, high, n = state.get if state.exists else (float("inf"), float("-inf"), 0)
        for frame in frames:
            low, high, n = min(low, float(frame["value"].min())), max(high, float(frame["value"].max())), n + len(frame)
        state.update((low, high, n))
        yield pd.DataFrame({"user_id": [key[0]], "lo": [low], "hi": [high], "n": [n]})

    return events.select("user_id", "value").groupBy("user_id").applyInPandasWithState(step, "user_id long, lo double, hi double, n long", "lo double, hi double, n long", "update", "NoTimeout")


def answer_stream(index: RangeIndex, queries: DataFrame, name: str) -> DataFrame:
    """Each query box of a stream (qid, qlo_i, qhi_i) answered by the index, in order of qid within a batch; the index refines as they come."""
    out, d = segment_dir(queries.sparkSession, name), index.spec.d

    def answer(batch: DataFrame, number: int) -> None:
        for r in batch.orderBy("qid").toLocalIterator():
            q = RangeQuery(r["qid"], tuple(r[f"qlo_{i}"] for i in range(d)), tuple(r[f"qhi_{i}"] for i in range(d)))
            index.query(q).select(F.lit(q.qid).alias("qid"), *index.spec.keys).write.mode("overwrite").parquet(f"{out}/rows/q={q.qid}")

    queries.writeStream.foreachBatch(answer).option("checkpointLocation", f"{out}/log").trigger(availableNow=True).start().awaitTermination()
    return queries.sparkSession.read.parquet(f"{out}/rows").drop("q")


class GrowingIndex:
    """Boxes in batches, each under an index of its own with its own domain and largest extents, so an answer stays exact however
    wide later boxes are. At ``most`` batches they are put together to one, which the next queries refine anew."""

    def __init__(self, spec: BoxSpec, most: int = 8, **options):
        self.spec, self.most, self.options, self.parts = spec, most, options, []

    def append(self, boxes: DataFrame) -> None:
        path = segment_dir(boxes.sparkSession, "delta")
        boxes.write.parquet(path)
        self.parts.append(NestedSlicingIndex(boxes.sparkSession.read.schema(boxes.schema).parquet(path), self.spec, **self.options))
        if len(self.parts) > self.most:
            whole = self.parts[0].df
            for p in self.parts[1:]:
                whole = whole.unionByName(p.df)
            self.parts = []
            self.append(whole)

    def query(self, q: RangeQuery) -> DataFrame:
        if not self.parts:
            raise ValueError("no boxes yet")
        out = self.parts[0].query(q)
        for p in self.parts[1:]:
            out = out.unionByName(p.query(q))
        return out.where(intersects(q, self.spec))
