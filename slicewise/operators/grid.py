"""The uniform grid, with query extension or replication."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import BoxSpec, RangeQuery
from .base import RangeIndex, bytes_below, segment_dir


class UniformGrid(RangeIndex):
    """assign: ``center`` (queries grow) or ``replicate``; dedupe of replicas: ``distinct`` by key, or ``refpoint`` (a replica counts only
    in the cell of the low corner of what box and query share: no shuffle)."""


    def __init__(self, df: DataFrame, spec: BoxSpec, parts: int = 16, assign: str = "center", dedupe: str = "distinct"):
        super().__init__(df, BoxSpec(spec.keys, spec.d, "center"))
        self.parts, self.assign, self.dedupe, self._cells = parts, assign, dedupe, None

    def _cell(self, x, i: int):
        lo, hi = self.domain[i]
        side = (hi - lo) / self.parts or 1.0
        return F.greatest(F.lit(0), F.least(F.lit(self.parts - 1), F.floor((x - lo) / side))).cast("int")

    def _cell_of(self, x: float, i: int) -> int:
        lo, hi = self.domain[i]
        side = (hi - lo) / self.parts or 1.0
        return max(0, min(self.parts - 1, int((x - lo) // side)))

    @property
    def cells(self) -> DataFrame:
        """Boxes with their cell, g_0 to g_d-1, one row per replica; written once, sorted by cell."""
        if self._cells is None:
            s = self.spec
            self.domain = self.stats[1]
            out = self.df
            for i in range(s.d):
                if self.assign == "center":
                    out = out.withColumn(f"g_{i}", self._cell(s.at(i), i))
                else:
                    out = out.withColumn(f"g_{i}", F.explode(F.sequence(self._cell(F.col(s.lo(i)), i), self._cell(F.col(s.hi(i)), i))))
            by = [f"g_{i}" for i in range(s.d)]
            path = self._path = segment_dir(self.df.sparkSession, "grid")
            out.repartitionByRange(*by).sortWithinPartitions(*by).write.parquet(path)
            self._cells = self.df.sparkSession.read.schema(out.schema).parquet(path)
        return self._cells

    def build(self) -> None:
        self.cells

    def size(self) -> tuple[int, int]:
        return self.parts**self.spec.d, bytes_below(self.df.sparkSession, self._path)

    def in_cells(self, q: RangeQuery) -> DataFrame:
        """Rows of ``cells`` the query reads, with their cell; by reference point, each box in one cell only."""
        out, s = self.cells, self.spec
        for i in range(s.d):
            a, b = self.reach(q, i) if self.assign == "center" else (q.lo[i], q.hi[i])
            out = out.where(F.col(f"g_{i}").between(self._cell_of(a, i), self._cell_of(b, i)))
        if self.assign == "replicate" and self.dedupe == "refpoint":
            for i in range(s.d):
                out = out.where(F.col(f"g_{i}") == self._cell(F.greatest(F.col(s.lo(i)), F.lit(q.lo[i])), i))
        return out

    def candidates(self, q: RangeQuery) -> DataFrame:
        out = self.in_cells(q).drop(*(f"g_{i}" for i in range(self.spec.d)))
        return out.dropDuplicates(list(self.spec.keys)) if self.assign == "replicate" and self.dedupe == "distinct" else out


def sweep(df: DataFrame, spec: BoxSpec, queries: list[RangeQuery], parts: list[int], **options) -> dict[int, int]:
    """Candidates of a workload for each number of parts."""
    return {p: sum(g.candidates(q).count() for q in queries) for p in parts for g in [UniformGrid(df, spec, p, **options)]}
