"""The incremental octree: each query splits the cells it touches into 2^d equal ones, one level a query.

All cells of a query are split in one pass: rows find their cell by a broadcast join with the cells' boxes, their child by one comparison
a dimension, and an aggregate counts the children, 2^d numbers a cell."""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import BoxSpec, RangeQuery
from .base import Files, Places, RangeIndex

FILE_ROWS = 1_000_000


@dataclass(eq=False)
class Cell:
    lo: tuple[float, ...]
    hi: tuple[float, ...]
    depth: int
    n: int
    files: tuple[int, ...] = ()  # those that hold the cell's boxes; none: the source
    own: bool = False  # whether they were written for this cell
    children: list["Cell"] = field(default_factory=list)


class IncrementalOctree(RangeIndex):
    """Cells that a query splits and reads are written (``policy`` ``touched_only``; ``virtual`` writes nothing), so a later query reads,
    splits and moves only what lies in them. Cells that are done share files, others have their own.

    assign: ``center`` (queries grow by half the largest extents) or ``replicate`` (a box is in every cell it meets; answers are
    taken from the one cell that holds the low corner of what box and query share, so none comes twice)."""

    def __init__(self, df: DataFrame, spec: BoxSpec, capacity: int = 60, max_depth: int = 20, levels_per_query: int = 1, assign: str = "center", policy: str = "touched_only"):
        super().__init__(df, BoxSpec(spec.keys, spec.d, "center"))
        self.capacity, self.max_depth, self.levels, self.assign, self.policy = capacity, max_depth, levels_per_query, assign, policy
        self.root: Cell | None = None
        self.files = Files(df, "cells")
        self.places = Places(self.files, [self.spec.at(i) for i in range(spec.d)])
        self.last_refined = False

    def _start(self) -> None:
        s = self.spec
        n, domain, _ = self.stats
        if self.assign == "replicate":
            row = self.df.agg(*(f(c(i)).alias(f"{k}{i}") for i in range(s.d) for k, f, c in (("a", F.min, s.lo), ("b", F.max, s.hi)))).first()
            domain = [(row[f"a{i}"], row[f"b{i}"]) for i in range(s.d)]
        self.root = Cell(tuple(a for a, _ in domain), tuple(math.nextafter(b, math.inf) for _, b in domain), 0, n)

    @property
    def cells(self) -> list[Cell]:
        """The leaves."""
        out, stack = [], [self.root] if self.root else []
        while stack:
            c = stack.pop()
            out += [] if c.children else [c]
            stack += c.children
        return out

    def size(self) -> tuple[int, int]:
        return len(self.cells), self.files.size()

    def _touched(self, q: RangeQuery) -> list[Cell]:
        ends = [self.reach(q, i) if self.assign == "center" else (q.lo[i], q.hi[i]) for i in range(self.spec.d)]
        out, stack = [], [self.root]
        while stack:
            c = stack.pop()
            self.counts["visited"] += 1
            if c.n and all(x <= b and y > a for x, y, (a, b) in zip(c.lo, c.hi, ends)):
                stack += c.children
                out += [] if c.children else [c]
        return out

    def _open(self, c: Cell) -> bool:
        return c.n > self.capacity and c.depth < self.max_depth and all(a < (a + b) / 2 < b for a, b in zip(c.lo, c.hi))

    def _rows(self, cells: list[Cell], **more) -> DataFrame:
        """Boxes in the cells, with the number ``_w`` and the ends ``_a0``, ``_z0``, ... of the cell."""
        replicas = None if self.assign == "center" else ([F.col(self.spec.lo(i)) for i in range(self.spec.d)], [F.col(self.spec.hi(i)) for i in range(self.spec.d)])
        rows, scanned = self.places.rows([(c.files, c.lo, c.hi) for c in cells], more, replicas)
        self.counts["scanned"] += scanned + (self.stats[0] if any(not c.files for c in cells) else 0)
        return rows

    def _split(self, cells: list[Cell]) -> None:
        d, s = range(self.spec.d), self.spec
        mids = [tuple((a + b) / 2 for a, b in zip(c.lo, c.hi)) for c in cells]
        rows = self._rows(cells, **{f"_m{i}": (pa.float64(), [m[i] for m in mids]) for i in d})
        upper = [F.col(f"_at{i}") >= F.col(f"_m{i}") for i in d]
        if self.assign == "center":
            child = sum((u.cast("int") * (1 << i) for i, u in enumerate(upper)), F.lit(0))
            counted = {(r["_w"], r["_child"]): r["n"] for r in rows.groupBy("_w", child.alias("_child")).agg(F.count("*").alias("n")).collect()}
        else:
            in_ = lambda k: [F.col(s.hi(i)) >= F.col(f"_m{i}") if k >> i & 1 else F.col(s.lo(i)) < F.col(f"_m{i}") for i in d]
            every = [F.count_if(all_of(in_(k))).alias(f"c{k}") for k in range(1 << s.d)]
            counted = {(r["_w"], k): r[f"c{k}"] for r in rows.groupBy("_w").agg(*every).collect() for k in range(1 << s.d)}
        for w, (c, mid) in enumerate(zip(cells, mids)):
            for k in range(1 << s.d):
                n = counted.get((w, k), 0)
                if n:
                    up = [k >> i & 1 for i in d]
                    c.children.append(Cell(tuple(m if u else a for a, m, u in zip(c.lo, mid, up)), tuple(b if u else m for b, m, u in zip(c.hi, mid, up)), c.depth + 1, n, c.files))
        moved = sum(c.n for c in cells)
        self.counts.update(moved=moved, reads=s.d * moved, cuts=len(cells))

    def candidates(self, q: RangeQuery) -> DataFrame:
        if not self.stats[0]:
            return self.df
        if not self.root:
            self._start()
        for level in range(self.levels):
            open_ = [c for c in self._touched(q) if self._open(c)]
            self.last_refined = not open_ if not level else self.last_refined
            if open_:
                self._split(open_)
        met = self._touched(q)
        self.counts["candidates"] += sum(c.n for c in met)
        if not met:
            return self.df.where(F.lit(False))
        if self.policy == "touched_only":
            self._write([c for c in met if not c.own])
        d = range(self.spec.d)
        if self.assign == "center" and all(c.own and not self._open(c) for c in met):
            numbers = {f for c in met for f in c.files}  # done cells alone: what else is there lies out of reach
            rows = self.files.read(numbers)
            self.counts["scanned"] += sum(self.files.rows_in[f] for f in numbers)
            for i in d:
                rows = rows.where((self.spec.at(i) >= min(c.lo[i] for c in met)) & (self.spec.at(i) < max(c.hi[i] for c in met)))
            return rows.select(*self.df.columns)
        rows = self._rows(met)
        if self.assign == "replicate":
            corner = [F.greatest(F.col(self.spec.lo(i)), F.lit(q.lo[i])) for i in d]
            rows = rows.where(all_of([(x >= F.col(f"_a{i}")) & (x < F.col(f"_z{i}")) for i, x in enumerate(corner)]))
        return rows.select(*self.df.columns)

    def _write(self, cells: list[Cell]) -> None:
        if not cells:
            return
        sizes, place, base, room = [], {}, len(self.files.rows_in), 0
        for c in sorted(cells, key=lambda c: (self._open(c), c.lo)):
            if self._open(c) or c.n > room:
                sizes.append(0)
                room = 0 if self._open(c) else FILE_ROWS
            room -= c.n
            sizes[-1] += c.n
            place[id(c)] = len(sizes) - 1
        rows = self._rows(cells, _to=(pa.int32(), [place[id(c)] for c in cells]))
        if self.assign == "replicate":  # a box once a file, however many of its cells are there
            rows = rows.dropDuplicates([*self.spec.keys, "_to"])
        self.files.append(rows, F.col("_to"), sizes, [self.spec.at(i) for i in range(self.spec.d)])
        self.counts["written"] += sum(sizes)
        for c in cells:
            c.files, c.own = (base + place[id(c)],), True


def all_of(parts):
    out = F.lit(True)
    for p in parts:
        out = out & p
    return out
