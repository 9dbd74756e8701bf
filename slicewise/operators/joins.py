"""Joins on boxes, intervals and times, without all-pairs plans."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.boxes import min_distance2
from ..model import RangeQuery
from .base import RangeIndex


def _at(c: Column, side: float | Column) -> Column:
    return F.floor(c / side).cast("long")


def _all(parts: list[Column]) -> Column:
    out = parts[0]
    for p in parts[1:]:
        out = out & p
    return out


#: Sides of a coarser grid's cells against those of the next finer one.
COARSER = 8


def box_join(a: DataFrame, b: DataFrame, side: float, d: int) -> DataFrame:
    """Pairs of boxes that meet. a has lo_i, hi_i, b has qlo_i, qhi_i. Boxes lie on grids whose cells have the given side, near the usual
    extent, and ``COARSER`` times more on each next grid. A box belongs to the finest grid on which it is at most two cells wide, and is laid
    on that and all coarser ones, so it has a few cells on each however wide it is. A pair is joined on the coarser of its two grids, and
    kept only in the cell of the low corner of what the two share, so none comes twice."""

    def levels(df: DataFrame, lo: str, hi: str) -> DataFrame:
        wide = F.greatest(*(F.col(f"{hi}{i}") - F.col(f"{lo}{i}") for i in range(d))) if d > 1 else F.col(f"{hi}0") - F.col(f"{lo}0")
        return df.withColumn("_own", F.greatest(F.lit(0), F.ceil(F.log(float(COARSER), F.greatest(wide / (2 * side), F.lit(1.0))))).cast("int"))

    def laid(df: DataFrame, lo: str, hi: str, most: int) -> DataFrame:
        df = df.withColumn("_grid", F.explode(F.sequence("_own", F.lit(most)))).withColumn("_side", F.lit(side) * F.pow(F.lit(float(COARSER)), F.col("_grid")))
        for i in range(d):
            df = df.withColumn(f"_g{i}", F.explode(F.sequence(_at(F.col(f"{lo}{i}"), F.col("_side")), _at(F.col(f"{hi}{i}"), F.col("_side")))))
        return df

    a, b = levels(a, "lo_", "hi_"), levels(b, "qlo_", "qhi_")
    most = max(r[0] or 0 for df in (a, b) for r in df.agg(F.max("_own")).collect())
    a, b = laid(a, "lo_", "hi_", most).withColumnRenamed("_own", "_own_a"), laid(b, "qlo_", "qhi_", most).withColumnRenamed("_own", "_own_b").drop("_side")
    meet = [(F.col(f"hi_{i}") >= F.col(f"qlo_{i}")) & (F.col(f"lo_{i}") <= F.col(f"qhi_{i}")) & (F.col(f"_g{i}") == _at(F.greatest(f"lo_{i}", f"qlo_{i}"), F.col("_side"))) for i in range(d)]
    cells = [f"_g{i}" for i in range(d)]
    joined = a.join(b, ["_grid", *cells]).where(F.col("_grid") == F.greatest("_own_a", "_own_b"))
    return joined.where(_all(meet)).drop("_grid", "_side", "_own_a", "_own_b", *cells)


def range_broadcast(boxes: DataFrame, queries: DataFrame, d: int, most: int = 10_000) -> DataFrame:
    """Boxes by the queries they meet; the queries are broadcast, so their number is checked first."""
    if queries.limit(most + 1).count() > most:
        raise ValueError(f"more than {most} queries: use box_join")
    meet = [(F.col(f"hi_{i}") >= F.col(f"qlo_{i}")) & (F.col(f"lo_{i}") <= F.col(f"qhi_{i}")) for i in range(d)]
    return boxes.join(F.broadcast(queries), _all(meet))


def interval_join(spans: DataFrame, points: DataFrame, by: list[str], width: float) -> DataFrame:
    """Points in closed spans of the same ``by``: spans have s_lo, s_hi, points p. Buckets of ``width`` make it an equi-join."""
    s = spans.withColumn("_b", F.explode(F.sequence(_at(F.col("s_lo"), width), _at(F.col("s_hi"), width))))
    p = points.withColumn("_b", _at(F.col("p"), width))
    return s.join(p, [*by, "_b"]).where(F.col("p").between(F.col("s_lo"), F.col("s_hi"))).drop("_b")


def asof(left: DataFrame, right: DataFrame, by: str, width: float) -> DataFrame:
    """Each left row (by, t, id) with ``found``: the id of the last right row (by, t, id) at or before t, of equal times the largest id.
    Only rows of one bucket of time are sorted together; what earlier buckets hold is carried over by one row a bucket."""
    rows = left.select(by, "t", "id", F.lit(1).alias("side")).unionByName(right.select(by, "t", "id", F.lit(0).alias("side")))
    rows = rows.withColumn("_b", _at(F.col("t"), width))
    theirs = F.when(F.col("side") == 0, F.col("id"))
    inside = Window.partitionBy(by, "_b").orderBy("t", "side", "id").rowsBetween(Window.unboundedPreceding, 0)
    buckets = rows.groupBy(by, "_b").agg(F.max(F.when(F.col("side") == 0, F.struct("t", "id")))["id"].alias("_last"))
    before = Window.partitionBy(by).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    carried = buckets.select(by, "_b", F.last("_last", ignorenulls=True).over(before).alias("_carried"))
    near = rows.withColumn("_near", F.last(theirs, ignorenulls=True).over(inside)).where("side = 1")
    return near.join(carried, [by, "_b"]).select(by, "t", "id", F.coalesce("_near", "_carried").alias("found"))


def nearest(index: RangeIndex, point: tuple[float, ...], k: int, side: float) -> DataFrame:
    """``rank`` and keys of the k boxes nearest to a point, ties by key: range queries that grow from ``side`` until k boxes lie within the
    radius searched, or the query holds the whole domain."""
    spec, d = index.spec, range(index.spec.d)
    n, domain, ext = index.stats
    far = max([max(abs(point[i] - (domain[i][0] - ext[i])), abs(domain[i][1] + ext[i] - point[i])) for i in d])
    while True:
        hits = index.query(RangeQuery(0, tuple(x - side for x in point), tuple(x + side for x in point))).withColumn("_d", min_distance2(point, spec))
        if side >= far or hits.where(F.col("_d") <= side * side).count() >= min(k, n):
            break
        side *= 2
    best = hits.orderBy("_d", *spec.keys).limit(k)
    return best.select(F.row_number().over(Window.orderBy("_d", *spec.keys)).alias("rank"), *spec.keys)
