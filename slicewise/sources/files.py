"""Boxes in CSV, JSON, ORC and Parquet files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..functions.boxes import intersects
from ..model import BoxSpec, RangeQuery


def write_boxes(df: DataFrame, path: str, fmt: str = "parquet") -> str:
    df.write.format(fmt).save(path)
    return path


def read_boxes(spark: SparkSession, path: str, spec: BoxSpec, keys: str, fmt: str = "parquet") -> DataFrame:
    """keys: the schema of the key columns, as in "id long". Nothing is inferred, so no pass is spent on it."""
    ends = ", ".join(f"{spec.lo(i)} double, {spec.hi(i)} double" for i in range(spec.d))
    return spark.read.format(fmt).schema(f"{keys}, {ends}").load(path)


def write_segments(df: DataFrame, by: list[str], path: str) -> str:
    """Range-partitioned and sorted, so that the statistics of files and row groups tell ranges apart."""
    df.repartitionByRange(*by).sortWithinPartitions(*by).write.parquet(path)
    return path


def scan_files(spark: SparkSession, paths: list[str], schema, q: RangeQuery, spec: BoxSpec) -> DataFrame:
    """Boxes of an explicit list of Parquet files that meet q; no other file is opened, and row groups are pruned by the test."""
    if not paths:
        return spark.createDataFrame([], schema)
    return spark.read.schema(schema).parquet(*paths).where(intersects(q, spec))
