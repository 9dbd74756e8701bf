"""An R-tree packed by sort-tile-recursion: equal slabs by x, in each by y, in each by z, down to nodes of the capacity.

``order``: ``sort`` by exact ranks; ``percentile`` by approximate cut points, which needs no total order and makes nodes of nearly the
capacity; ``hilbert`` by runs of the Hilbert order of the centres."""

from __future__ import annotations

import math

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import BoxSpec, RangeQuery
from ..functions.boxes import any_of
from ..functions.curves import cell, hilbert
from .base import RangeIndex, bytes_below, segment_dir
from .cracking import PUSHED, enclosing


def global_rank(df: DataFrame, by: list[str], out: str) -> DataFrame:
    """0-based rank in a total order: range partitions, ranks within, and the partitions' offsets. The sorted rows are written first."""
    spark, path = df.sparkSession, segment_dir(df.sparkSession, "ranked")
    ranged = df.repartitionByRange(*by).withColumn("_p", F.spark_partition_id())
    ranged.write.parquet(path)
    rows = spark.read.schema(ranged.schema).parquet(path)
    sizes = sorted((r["_p"], r["count"]) for r in rows.groupBy("_p").count().collect())
    before, total = {}, 0
    for p, n in sizes:
        before[p], total = total, total + n
    first = F.element_at(F.create_map(*(F.lit(x) for kv in before.items() for x in kv)), F.col("_p")) if before else F.lit(0)
    return rows.withColumn(out, first + F.row_number().over(Window.partitionBy("_p").orderBy(*by)) - 1).drop("_p")


#: Reached leaves that the driver takes at most; a query that reaches more joins their table.
NODES = 100_000
#: Slabs per level at most; three levels of it fit in 63 bits.
NODE_STEP = 1 << 20


class StrRTree(RangeIndex):
    def __init__(self, df: DataFrame, spec: BoxSpec, capacity: int = 60, order: str = "sort"):
        super().__init__(df, spec)
        self.capacity, self.order, self.levels = capacity, order, None

    def _by_percentiles(self, slabs: int):
        """Slab numbers _s0, _s1, ... from cut points within the slabs before."""
        out, s = self.df, self.spec
        for i in range(s.d):
            before = [f"_s{k}" for k in range(i)]
            cuts = out.groupBy(*before).agg(F.percentile_approx(s.lo(i), [k / slabs for k in range(1, slabs)] or [1.0], 10000).alias("_cuts"))
            out = out.join(cuts, before) if before else out.crossJoin(F.broadcast(cuts))
            out = out.withColumn(f"_s{i}", F.size(F.filter("_cuts", lambda c, at=F.col(s.lo(i)): c < at)).cast("long")).drop("_cuts")
        return out

    def _by_hilbert(self, bits: int = 16):
        s, domain = BoxSpec(self.spec.keys, self.spec.d, "center"), self.stats[1]
        wide = min(bits, 62 // s.d)
        code = hilbert([cell(s.at(i), domain[i][0], domain[i][1] + self.stats[2][i], wide) for i in range(s.d)], wide)
        ranked = global_rank(self.df.withColumn("_h", code), ["_h", *s.keys], "_r")
        return ranked.withColumn("_s0", F.floor(F.col("_r") / self.capacity).cast("long")).drop("_r", "_h")

    def _by_ranks(self, slabs: int):
        s, d, ids = self.spec, self.spec.d, list(self.spec.keys)
        out = global_rank(self.df, [s.lo(0), *ids], "_r")
        # slab sizes in rows, whole nodes each
        per = [self.capacity * slabs ** (d - 1 - i) for i in range(d)]
        out = out.withColumn("_s0", F.floor(F.col("_r") / per[0]).cast("long")).drop("_r")
        for i in range(1, d):
            w = Window.partitionBy(*(f"_s{k}" for k in range(i))).orderBy(s.lo(i), *ids)
            out = out.withColumn(f"_s{i}", F.floor((F.row_number().over(w) - 1) / per[i]).cast("long"))
        return out

    def _pack(self) -> None:
        s, d, n = self.spec, self.spec.d, self.stats[0]
        leaves = max(1, math.ceil(n / self.capacity))
        slabs = max(1, math.ceil(round(leaves ** (1 / d), 9)))
        if self.order == "hilbert":
            out = self._by_hilbert()
        elif self.order == "percentile":
            out = self._by_percentiles(slabs)
        else:
            out = self._by_ranks(slabs)
        steps = [c for c in out.columns if c in {f"_s{i}" for i in range(d)}]
        node = F.lit(0).cast("long")
        for c in steps:
            node = node * NODE_STEP + F.col(c)
        where = self._path = segment_dir(self.df.sparkSession, "rtree")
        packed = out.withColumn("node", node).drop(*steps)
        packed.repartitionByRange("node").sortWithinPartitions("node").write.parquet(where)
        self.rows = self.df.sparkSession.read.schema(packed.schema).parquet(where)
        box = lambda lo, hi: [f(F.col(c.format(i))).alias(c.format(i)) for i in range(d) for f, c in ((F.min, lo), (F.max, hi))]
        level = self.rows.groupBy("node").agg(F.count("*").alias("n"), *box("lo_{}", "hi_{}"))
        self.levels, self.nodes = [], 0
        level = global_rank(level, ["node"], "at")
        while True:
            level = level.withColumn("parent", (F.col("at") / self.capacity).cast("long"))
            keep = segment_dir(self.df.sparkSession, "rtree-nodes")
            level.write.parquet(keep)
            level = self.df.sparkSession.read.schema(level.schema).parquet(keep)
            self.levels.append(level)
            n = -(-n // self.capacity) if self.nodes else level.count()
            self.nodes += n
            if n <= 1:
                break
            # parents are numbered without gaps: their numbers are their ranks
            level = level.groupBy(F.col("parent").alias("node")).agg(F.sum("n").alias("n"), *box("lo_{}", "hi_{}")).withColumn("at", F.col("node"))

    def build(self) -> None:
        if self.stats[0] and self.levels is None:
            self._pack()

    def size(self) -> tuple[int, int]:
        return (self.nodes, bytes_below(self.df.sparkSession, self._path)) if self.levels else (0, 0)

    def candidates(self, q: RangeQuery) -> DataFrame:
        """Rows of the leaves reached from the root through nodes whose boxes meet the query."""
        if not self.stats[0]:
            return self.df
        self.build()
        meets = F.lit(True)
        for i in range(self.spec.d):
            meets = meets & (F.col(f"lo_{i}") <= q.hi[i]) & (F.col(f"hi_{i}") >= q.lo[i])
        reached = None
        for level in reversed(self.levels):
            here = level.where(meets)
            if reached is not None:
                here = here.join(reached, here.parent == reached._node, "left_semi")
            reached = here.select(F.col("node").alias("_node"), "n")
        # nodes are numbered in the order of the file, so the few that are reached are a few ranges of it
        found = sorted((r["_node"], r["n"]) for r in reached.limit(NODES + 1).collect())
        if not found:
            return self.df.where(F.lit(False))
        if len(found) > NODES:
            return self.rows.join(reached, self.rows.node == reached._node, "left_semi").drop("node")
        self.counts["candidates"] += sum(n for _, n in found)
        nodes = [v for v, _ in found]
        rows = self.rows.where(any_of([F.col("node").between(a, b) for a, b in enclosing([(v, v) for v in nodes], PUSHED)]))
        if len(nodes) > PUSHED:
            table = self.df.sparkSession.createDataFrame(pa.table({"node": pa.array(nodes, pa.int64())}))
            rows = rows.join(F.broadcast(table), "node", "left_semi")
        return rows.select(*self.df.columns)

    def tested(self, queries: list[RangeQuery]) -> DataFrame:
        """qid and n, how many rows ``candidates`` gives, of each query: all go down the tree together, a join a level, and the reached leaves'
        rows are added up. Nothing is collected, and the plan has the levels' size, however many the queries and the leaves they reach."""
        d, spark = range(self.spec.d), self.df.sparkSession
        table = {"_k": pa.array(range(len(queries)), pa.int32()), "qid": pa.array([q.qid for q in queries], pa.int32())}
        for i in d:
            table[f"_a{i}"] = pa.array([q.lo[i] for q in queries], pa.float64())
            table[f"_z{i}"] = pa.array([q.hi[i] for q in queries], pa.float64())
        asked = spark.createDataFrame(pa.table(table))
        if not self.stats[0]:
            return asked.select("qid", F.lit(0).cast("long").alias("n"))
        self.build()
        meets = F.lit(True)
        for i in d:
            meets = meets & (F.col(f"lo_{i}") <= F.col(f"_z{i}")) & (F.col(f"hi_{i}") >= F.col(f"_a{i}"))
        root, *below = reversed(self.levels)
        reached = root.join(F.broadcast(asked), meets)
        for level in below:
            above = reached.select(F.col("node").alias("_above"), *asked.columns)
            reached = level.join(above, (F.col("parent") == F.col("_above")) & meets)
        sums = reached.groupBy("_k").agg(F.sum("n").alias("_n"))
        return asked.join(sums, "_k", "left").select("qid", F.coalesce("_n", F.lit(0).cast("long")).alias("n"))
