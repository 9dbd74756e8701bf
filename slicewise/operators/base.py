"""What the range indexes share: statistics of the first pass, and counters."""

from __future__ import annotations

import atexit
import bisect
import math
import shutil
import tempfile
import uuid
from collections import Counter

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from ..functions.boxes import intersects
from ..model import FAULTY, BoxSpec, RangeQuery, faulty


class RangeIndex:
    """Rows of ``df`` that meet a box. Subclasses give the candidates; the exact test is the same for all."""

    def __init__(self, df: DataFrame, spec: BoxSpec):
        self.df, self.spec, self.counts = df, spec, Counter()
        self._stats = self.built = None  # built: milliseconds, once a log has timed the build

    def candidates(self, q: RangeQuery) -> DataFrame:
        raise NotImplementedError

    def build(self) -> None:
        """What a static index does before its first query; nothing for the others."""

    def size(self) -> tuple[int, int]:
        """Slices, pieces, cells or nodes, and bytes on disk."""
        return 0, 0

    def query(self, q: RangeQuery) -> DataFrame:
        if len(q.lo) != self.spec.d:
            raise ValueError("the query has other dimensions than the boxes")
        return self.candidates(q).where(intersects(q, self.spec))

    def replay(self, queries: list[RangeQuery]) -> DataFrame:
        """qid and keys of all answers, one query after another."""
        out = None
        for q in queries:
            one = self.query(q).select(F.lit(q.qid).alias("qid"), *self.spec.keys)
            out = one if out is None else out.unionAll(one)
        return out

    @property
    def stats(self):
        """n, and per dimension the least and largest anchor, and the largest extent: one aggregate at the first use, which also checks the
        boxes as ``validate_boxes`` does. Extents are rounded up, so that a box whose high end is a query's low end is never lost."""
        if self._stats is None:
            s, d = self.spec, range(self.spec.d)
            row = self.df.agg(F.count("*").alias("n"), F.count_if(faulty(s)).alias("bad"), *(f(s.at(i)).alias(f"{n}{i}") for i in d for n, f in (("a", F.min), ("b", F.max))), *(F.max(F.col(s.hi(i)) - F.col(s.lo(i))).alias(f"e{i}") for i in d)).first()
            if row["bad"]:
                raise ValueError(FAULTY)
            up = lambda x: math.nextafter(x, math.inf)
            self._stats = (row["n"], [(row[f"a{i}"] or 0.0, row[f"b{i}"] or 0.0) for i in d], [up(up(row[f"e{i}"] or 0.0)) for i in d])
            self.counts["scanned"] += row["n"]
        return self._stats

    def reach(self, q: RangeQuery, i: int, ext: float | None = None) -> tuple[float, float]:
        """Where the anchors of boxes that meet q lie in dimension i."""
        e = self.stats[2][i] if ext is None else ext
        below, above = {"lower": (e, 0.0), "upper": (0.0, e), "center": (e / 2, e / 2)}[self.spec.anchor]
        down = math.nextafter(q.lo[i] - below, -math.inf) if below else q.lo[i]
        return down, math.nextafter(q.hi[i] + above, math.inf) if above else q.hi[i]


class FullScan(RangeIndex):
    def candidates(self, q: RangeQuery) -> DataFrame:
        return self.df


def between(at: Column, lo: float, hi: float) -> Column:
    """lo <= at < hi; infinite ends are left out."""
    out = F.lit(True) if lo == -math.inf else at >= lo
    return out if hi == math.inf else out & (at < hi)


_own_dirs: dict[str, str] = {}


def segment_dir(spark, name: str) -> str:
    """A new path in the folder that driver and executors share (``spark.checkpoint.dir``); on one machine, where the session names none,
    in a temporary folder that goes with the process."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        app = spark.sparkContext
        if not app.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        if app.applicationId not in _own_dirs:
            _own_dirs[app.applicationId] = tempfile.mkdtemp(prefix="slicewise-")
            atexit.register(shutil.rmtree, _own_dirs[app.applicationId], True)
        base = "file://" + _own_dirs[app.applicationId]
    return f"{base}/{name}-{uuid.uuid4().hex}"


def placed(df: DataFrame, **wanted: tuple[str, str, int]) -> DataFrame:
    """``df`` with columns by their names: (coordinate, ascending bounds, of n at most) gives how many of the bounds (an array column) are
    not above the coordinate. A binary search of log2(n) projections in all, in generated code; the plan does not grow with the bounds."""
    columns, found = [f"`{c}`" for c in df.columns], {out: "0" for out in wanted}
    for k in reversed(range(max(n.bit_length() for _, _, n in wanted.values()))):
        step = [f"{found[out]} + if(get({bounds}, {found[out]} + {(1 << k) - 1}) <= {at}, {1 << k}, 0) AS {out}_{k}" for out, (at, bounds, n) in wanted.items() if n >> k]
        step += [f"{found[out]} AS {out}_{k}" for out, (_, _, n) in wanted.items() if not n >> k]
        df = df.selectExpr(*columns, *step)
        found = {out: f"{out}_{k}" for out in wanted}
    return df.selectExpr(*columns, *(f"{f} AS {out}" for out, f in found.items()))


def bytes_below(spark, path: str) -> int:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).getContentSummary(where).getLength()


def one_row(spark, **arrays) -> DataFrame:
    """One row of arrays, as a local table whose size the caller has checked, for ``placed`` over more bounds than a plan should hold."""
    kind = lambda v: pa.float64() if any(isinstance(x, float) for x in v) else pa.int64()
    return spark.createDataFrame(pa.table({c: pa.array([v], pa.list_(kind(v))) for c, v in arrays.items()}))


def tally(df: DataFrame, at: Column, bounds: list[float]) -> dict[int, int]:
    """Rows by the number of ``bounds`` not above their coordinate, in one pass."""
    rows = df.select(at.cast("double").alias("_at"))
    if bounds:
        rows = rows.join(F.broadcast(one_row(df.sparkSession, _b=[float(b) for b in bounds])))
    return {r["_cell"]: r["n"] for r in placed(rows, _cell=("_at", "_b", len(bounds))).groupBy("_cell").agg(F.count("*").alias("n")).collect()}


class Files:
    """Numbered Parquet files with a table's columns below one folder; each is written once, by one task."""

    def __init__(self, df: DataFrame, name: str):
        self.df, self.name, self.root = df, name, None
        self.rows_in: dict[int, int] = {}  # of each file, dead ones too

    def read(self, numbers) -> DataFrame:
        """Rows of the files, and ``_file``; no other file is listed or opened."""
        spark, schema = self.df.sparkSession, StructType([*self.df.schema.fields, StructField("_file", LongType())])
        return spark.read.schema(schema).option("basePath", self.root).parquet(*(f"{self.root}/_file={f}" for f in sorted(numbers)))

    def append(self, rows: DataFrame, place: Column, sizes: list[int], by: list[Column]) -> None:
        """Writes rows of the table to new files: ``place`` is a row's file among the new ones, ``sizes`` their rows."""
        base, spark = len(self.rows_in), self.df.sparkSession
        self.root = self.root or segment_dir(spark, self.name)
        rows = rows.select(*self.df.columns, place.cast("int").alias("_place"), *(c.alias(f"_by{i}") for i, c in enumerate(by)))
        rows = rows.repartitionById(len(sizes), F.col("_place")).sortWithinPartitions("_place", *(f"_by{i}" for i in range(len(by))))
        rows = rows.select(*self.df.columns, (F.col("_place") + F.lit(base).cast("long")).alias("_file"))
        rows.write.mode("append").partitionBy("_file").parquet(self.root)
        self.rows_in |= {base + f: n for f, n in enumerate(sizes)}

    def _path(self, *below_root: str):
        spark = self.df.sparkSession
        path = spark._jvm.org.apache.hadoop.fs.Path("/".join((self.root, *below_root)))
        return path, path.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf())

    def there(self) -> set[int]:
        path, fs = self._path()
        return {int(x.getPath().getName()[6:]) for x in fs.listStatus(path) if x.getPath().getName().startswith("_file=")}

    def size(self) -> int:
        """Bytes on disk."""
        return bytes_below(self.df.sparkSession, self.root) if self.root else 0

    def remove(self, number: int) -> None:
        path, fs = self._path(f"_file={number}")
        fs.delete(path, True)
        self.rows_in[number] = 0


#: Boxes that a row is held against one by one, and intervals of a box on average, at most.
ALONE, SPREAD = 8, 4


class Places:
    """Which rows lie in which of a number of boxes, by the files that hold them."""

    def __init__(self, files: Files, at: list[Column]):
        self.files, self.at = files, at

    def rows(self, boxes: list[tuple], more: dict[str, tuple[pa.DataType, list]] = {}, replicas: tuple | None = None) -> tuple[DataFrame, int]:
        """boxes: (files or none for the source, low ends, high ends; infinite where open). Rows in a box, with its number ``_w`` and its
        values of the columns ``more``: one scan of the source if it holds a box, one of the files of the others, and a broadcast join
        with the boxes (which the driver holds). Also the rows scanned. replicas: (low, high columns) of extents, which need only touch the box."""
        d, spark, df = range(len(self.at)), self.files.df.sparkSession, self.files.df
        at = [(numbers or (-1,), w) for w, (numbers, _, _) in enumerate(boxes)]
        pairs = [(f, w) for numbers, w in at for f in numbers]
        by, edges, cells = (None, [], []) if replicas or len(pairs) <= ALONE else self._told_apart(boxes, pairs)
        if by is not None:
            pairs = [p for p, c in zip(pairs, cells) for _ in c]
        table = {"_f": pa.array([f for f, _ in pairs], pa.int64()), "_w": pa.array([w for _, w in pairs], pa.int32())}
        for i in d:
            table[f"_a{i}"] = pa.array([boxes[w][1][i] for _, w in pairs], pa.float64())
            table[f"_z{i}"] = pa.array([boxes[w][2][i] for _, w in pairs], pa.float64())
        for c, (kind, values) in more.items():
            table[c] = pa.array([values[w] for _, w in pairs], kind)
        numbers, scanned, out = {f for f, _ in pairs}, 0, None
        low, high = replicas or (self.at, self.at)
        within = F.lit(True)
        for i in d:
            a, z = min(b[1][i] for b in boxes), max(b[2][i] for b in boxes)
            within = within & (high[i] >= a if a > -math.inf else F.lit(True)) & (low[i] < z if z < math.inf else F.lit(True))
        if -1 in numbers:
            out = df.withColumn("_file", F.lit(-1).cast("long")).where(within)
        if numbers - {-1}:
            own = self.files.read(numbers - {-1}).where(within)
            out = own if out is None else out.unionByName(own)
            scanned += sum(self.files.rows_in[f] for f in numbers - {-1})
        meet = F.lit(True) if len(pairs) == 1 else F.col("_file") == F.col("_f")
        if by is not None:
            table["_g"] = pa.array([c for span in cells for c in span], pa.int32())
            meet = meet & (F.col("_cell") == F.col("_g"))
        for i in d:
            out = out.withColumn(f"_at{i}", self.at[i])
            meet = meet & ((high[i] >= F.col(f"_a{i}")) if replicas else (F.col(f"_at{i}") >= F.col(f"_a{i}"))) & ((low[i] if replicas else F.col(f"_at{i}")) < F.col(f"_z{i}"))
        if len(pairs) == 1:  # nothing to tell apart: the box and its values are constants
            one = {c: v[0] for c, v in table.items() if c != "_f"}
            put = lambda v: F.expr(f"array({', '.join(f'{x!r}D' for x in v.as_py())})").cast("array<double>") if isinstance(v, pa.ListScalar) else F.lit(v.as_py()).cast({"int32": "int", "double": "double"}[str(v.type)])
            out = out.select("*", *(put(v).alias(c) for c, v in one.items()))
            return out.where(meet), scanned
        if by is not None:
            out = placed(out.join(F.broadcast(one_row(spark, _edges=edges))), _cell=(f"_at{by}", "_edges", len(edges)))
        return out.join(F.broadcast(spark.createDataFrame(pa.table(table))), meet).drop("_edges", "_cell", "_g"), scanned

    def _told_apart(self, boxes: list[tuple], pairs: list[tuple[int, int]]) -> tuple[int | None, list[float], list[range]]:
        """The dimension whose intervals between the boxes' ends leave the fewest boxes to a row, those ends, and each pair's intervals; no
        dimension if a box has too many of them. With it the join has a key beside the file, else a row meets all boxes of its file."""
        best = math.inf, None, [], []
        for i in range(len(self.at)):
            edges = sorted({x for b in boxes for x in (b[1][i], b[2][i]) if abs(x) < math.inf})
            span = [range(bisect.bisect_right(edges, b[1][i]), bisect.bisect_left(edges, b[2][i]) + 1) for b in boxes]
            cells = [span[w] for _, w in pairs]
            if edges and sum(map(len, cells)) <= SPREAD * len(pairs):
                held = Counter((f, c) for (f, _), span_ in zip(pairs, cells) for c in span_)
                best = min(best, (sum(n * n for n in held.values()) / held.total(), i, edges, cells), key=lambda b: b[0])
        return best[1:]
