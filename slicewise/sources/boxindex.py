"""The ``boxindex`` data source and the views and functions of the SQL surface.

``spark.read.format("boxindex").option("path", folder).load()`` reads Parquet files of boxes (lo_0, hi_0, ...). Comparisons of these columns
with constants are pushed down: files whose least and largest values rule them out are not read. It works on the files' own statistics and
returns rows in Arrow batches; the indexes themselves read Parquet with Spark's reader.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual
from pyspark.sql.types import StructType

from .carriers import CARRIERS, boxes


class BoxFile(InputPartition):
    def __init__(self, path: str):
        super().__init__(path)


class BoxReader(DataSourceReader):
    def __init__(self, schema: StructType, folder: str):
        self.schema, self.folder, self.bounds = schema, folder, []

    def pushFilters(self, filters):
        """Takes the least and largest values of coordinates; Spark tests every filter again on the rows."""
        for f in filters:
            if isinstance(f, (EqualTo, GreaterThan, GreaterThanOrEqual, LessThan, LessThanOrEqual)) and len(f.attribute) == 1:
                self.bounds.append((type(f).__name__, f.attribute[0], f.value))
            yield f

    def _may_hold(self, path: str) -> bool:
        import pyarrow.parquet as pq

        meta = pq.ParquetFile(path).metadata
        names = {meta.schema.column(i).name: i for i in range(meta.num_columns)}

        def rules_out(group, kind, column, value) -> bool:
            stats = meta.row_group(group).column(names[column]).statistics if column in names else None
            if stats is None or not stats.has_min_max:
                return False
            low, high = stats.min, stats.max
            return {"EqualTo": low > value or high < value, "GreaterThan": high <= value, "GreaterThanOrEqual": high < value, "LessThan": low >= value, "LessThanOrEqual": low > value}[kind]

        return any(not any(rules_out(g, *b) for b in self.bounds) for g in range(meta.num_row_groups))

    def partitions(self):
        import glob
        import os

        folder = self.folder.removeprefix("file://")
        files = sorted(glob.glob(os.path.join(folder, "**", "*.parquet"), recursive=True)) if os.path.isdir(folder) else [folder]
        return [BoxFile(f) for f in files if self._may_hold(f)]

    def read(self, partition):
        import pyarrow.parquet as pq

        for batch in pq.ParquetFile(partition.value).iter_batches(columns=[f.name for f in self.schema]):
            yield batch


class BoxIndexSource(DataSource):
    """Options: ``path``, a file or folder that driver and executors share; the schema is that of the first file unless one is given."""

    @classmethod
    def name(cls):
        return "boxindex"

    def schema(self):
        import glob
        import os

        import pyarrow.parquet as pq
        from pyspark.sql.pandas.types import from_arrow_schema

        folder = self.options["path"].removeprefix("file://")
        first = sorted(glob.glob(os.path.join(folder, "**", "*.parquet"), recursive=True))[0] if os.path.isdir(folder) else folder
        return from_arrow_schema(pq.read_schema(first))

    def reader(self, schema):
        return BoxReader(schema, self.options["path"])


def register(spark: SparkSession, sf_dir: str | None = None) -> None:
    """The SQL surface: ``boxindex`` (with filter pushdown switched on), ``box_intersects(lo, hi, qlo, qhi)`` over arrays, and, of a folder of
    tables, a view ``boxes_<carrier>`` each."""
    spark.dataSource.register(BoxIndexSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    args = "lo ARRAY<DOUBLE>, hi ARRAY<DOUBLE>, qlo ARRAY<DOUBLE>, qhi ARRAY<DOUBLE>"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION box_intersects({args}) RETURNS BOOLEAN RETURN forall(arrays_zip(lo, hi, qlo, qhi), b -> b.hi >= b.qlo AND b.lo <= b.qhi)")
    for name in CARRIERS if sf_dir else ():
        boxes(spark, sf_dir, name).createOrReplaceTempView(f"boxes_{name}")


def index_view(index, q, name: str) -> DataFrame:
    """A view of the answer of a query through an index."""
    out = index.query(q).withColumn("qid", F.lit(q.qid))
    out.createOrReplaceTempView(name)
    return out
