"""Cracking: one-dimensional over a column, and over Z-order codes; and the sorted curve that is its static counterpart.

Pieces are half-open code or value intervals; a query adds its ends to the piece bounds, and only pieces that a new bound falls
in are rewritten. All new bounds of a query are applied in one pass, which leaves the same pieces as one after another.
"""

from __future__ import annotations

import bisect
import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.boxes import any_of
from ..functions.curves import cell, cell_of, decompose, hilbert, hilbert_of, morton
from ..model import BoxSpec, RangeQuery
from .base import RangeIndex, between, bytes_below, one_row, placed, segment_dir, tally


#: Ranges that reach the scan, and intervals of a query, at most.
PUSHED, INTERVALS = 32, 200_000


def enclosing(spans: list[tuple[int, int]], most: int) -> list[tuple[int, int]]:
    """At most ``most`` ranges that hold the ascending spans: those with the smallest gaps between them are put together."""
    if len(spans) <= most:
        return spans
    gaps = sorted(range(1, len(spans)), key=lambda i: spans[i - 1][1] - spans[i][0])[: most - 1]
    cuts = [0, *sorted(gaps), len(spans)]
    return [(spans[a][0], spans[b - 1][1]) for a, b in zip(cuts, cuts[1:])]


class Pieces:
    """Piece bounds over the column ``at``, with the rows of each piece and the table that holds them.

    A piece is read from where it was last written: the source at first, then the segment of the query that first took it whole."""

    def __init__(self, source: DataFrame, at: Column, n: int):
        self.at = at
        self.bounds: list[float] = []
        self.n = [n]
        self.home = [source]
        self.own = [False]  # whether ``home`` was written for this very piece
        self.paths: list[str] = []

    def span(self, p: int) -> tuple[float, float]:
        return (self.bounds[p - 1] if p else -math.inf), (self.bounds[p] if p < len(self.bounds) else math.inf)

    def crack(self, ends: list[float]) -> tuple[int, int]:
        """Adds the ends; returns rows in the pieces they fall in, and the cuts made."""
        new = sorted({*ends}.difference(self.bounds))
        if not new:
            return 0, 0
        fall: dict[int, list[float]] = {}
        for e in new:
            fall.setdefault(bisect.bisect_right(self.bounds, e), []).append(e)
        by_home: dict[int, list[int]] = {}
        for p in fall:
            if self.n[p]:
                by_home.setdefault(id(self.home[p]), []).append(p)
        counts: dict[tuple[int, int], int] = {}
        for ps in by_home.values():
            spans = [self.span(p) for p in sorted(ps)]
            edges = sorted({x for p, (a, b) in zip(sorted(ps), spans) for x in (a, b, *fall[p]) if abs(x) < math.inf})
            for cell, n in tally(self.home[ps[0]].where(between(self.at, spans[0][0], spans[-1][1])), self.at, edges).items():
                low = edges[cell - 1] if cell else -math.inf
                p = bisect.bisect_right(self.bounds, low)
                if p in fall and self.span(p)[0] <= low:
                    key = (p, bisect.bisect_right(fall[p], low))
                    counts[key] = counts.get(key, 0) + n
        moved = sum(self.n[p] for p in fall)
        for p in sorted(fall, reverse=True):
            k = len(fall[p]) + 1
            self.n[p : p + 1] = [counts.get((p, i), 0) for i in range(k)]
            self.home[p : p + 1] = [self.home[p]] * k
            self.own[p : p + 1] = [False] * k
            self.bounds[p:p] = fall[p]
        return moved, len(new)

    def bytes(self) -> int:
        return sum(bytes_below(self.home[0].sparkSession, p) for p in self.paths)

    def within(self, spans: list[tuple[float, float]]) -> list[int]:
        """Pieces with rows in half-open spans whose ends are bounds."""
        return [p for a, b in spans for p in range(bisect.bisect_right(self.bounds, a), bisect.bisect_left(self.bounds, b) + 1) if self.n[p]]

    def by_home(self, pieces: list[int]) -> list[tuple[DataFrame, list[tuple[float, float]]]]:
        """Each table with the spans to read from it, neighbours put together."""
        out: dict[int, tuple[DataFrame, list[tuple[float, float]]]] = {}
        for p in sorted(pieces):
            spans = out.setdefault(id(self.home[p]), (self.home[p], []))[1]
            lo, hi = self.span(p)
            if spans and spans[-1][1] == lo:
                spans[-1] = (spans[-1][0], hi)
            else:
                spans.append((lo, hi))
        return list(out.values())

    def write(self, pieces: list[int], read, name: str) -> int:
        """Puts pieces that share a table with others into one sorted segment; returns the rows written."""
        new = [p for p in pieces if not self.own[p]]
        if not new:
            return 0
        rows = read(self.by_home(new))
        path = segment_dir(rows.sparkSession, name)
        self.paths.append(path)
        rows.sortWithinPartitions(self.at).write.parquet(path)
        segment = rows.sparkSession.read.schema(rows.schema).parquet(path)
        for p in new:
            self.home[p], self.own[p] = segment, True
        return sum(self.n[p] for p in new)


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


class ColumnCracker(RangeIndex):
    """One dimension of points: below the range first, above it last, the answer between. ``policy``: ``touched_only`` writes a
    query's pieces to a sorted segment, ``virtual`` only cuts."""

    def __init__(self, df: DataFrame, spec: BoxSpec, policy: str = "touched_only"):
        super().__init__(df, spec)
        self.policy, self.pieces = policy, None

    def _read(self, homes) -> DataFrame:
        return _union([rows.where(any_of([between(self.spec.at(0), a, b) for a, b in spans])) for rows, spans in homes])

    def candidates(self, q: RangeQuery) -> DataFrame:
        if self.pieces is None:
            self.pieces = Pieces(self.df, self.spec.at(0), self.stats[0])
        ends = (q.lo[0], math.nextafter(q.hi[0], math.inf))
        moved, cuts = self.pieces.crack(list(ends))
        self.counts.update(moved=moved, cuts=cuts)
        met = self.pieces.within([ends])
        self.counts["candidates"] += sum(self.pieces.n[p] for p in met)
        if not met:
            return self.df.where(F.lit(False))
        if self.policy == "touched_only":
            self.counts["written"] += self.pieces.write(met, self._read, "pieces")
        return self._read(self.pieces.by_home(met))


class _Curve(RangeIndex):
    """Boxes by the code of their centre's cell; queries grow by the extents: half of the largest on either side, or the whole."""

    def __init__(self, df: DataFrame, spec: BoxSpec, bits: int = 10, mode: str = "cover", max_intervals: int | None = 256, extension: str = "half", curve: str = "z"):
        super().__init__(df, BoxSpec(spec.keys, spec.d, "center"))
        if bits * spec.d > 62:
            raise ValueError("bits * dimensions must not exceed 62")
        if curve == "hilbert" and mode == "naive":
            raise ValueError("the corners of a box do not bound its Hilbert codes")
        self.bits, self.mode, self.cap, self.extension, self.curve = bits, mode, max_intervals, extension, curve
        self._coded = None

    @property
    def coded(self) -> DataFrame:
        """All boxes with their codes, written once."""
        if self._coded is None:
            s, domain = self.spec, self.stats[1]
            code = (hilbert if self.curve == "hilbert" else morton)([cell(s.at(i), *domain[i], self.bits) for i in range(s.d)], self.bits)
            path = self._path = segment_dir(self.df.sparkSession, "coded")
            out = self.df.withColumn("code", code)
            self._laid_out(out).write.parquet(path)
            self._coded = self.df.sparkSession.read.schema(out.schema).parquet(path)
        return self._coded

    def _laid_out(self, coded: DataFrame) -> DataFrame:
        return coded

    def intervals(self, q: RangeQuery) -> list[tuple[int, int]]:
        ends, domain = [], self.stats[1]
        for i in range(self.spec.d):
            a, b = self.reach(q, i)
            if self.extension == "full":
                a, b = a - self.stats[2][i] / 2, b + self.stats[2][i] / 2
            if b < domain[i][0] or a > domain[i][1]:
                return []
            ends.append((cell_of(a, *domain[i], self.bits), cell_of(b, *domain[i], self.bits)))
        lo, hi = tuple(a for a, _ in ends), tuple(b for _, b in ends)
        if self.mode == "naive":
            from ..functions.curves import morton_of

            return [(morton_of(lo, self.bits), morton_of(hi, self.bits))]
        return decompose(lo, hi, self.bits, None if self.mode == "exact" else self.cap, hilbert_of if self.curve == "hilbert" else None)

    def _in(self, found: list[tuple[int, int]], source: DataFrame | None = None, pushed: int = PUSHED) -> DataFrame:
        """Rows of ``source`` (all coded boxes) whose code is in one of the disjoint closed intervals, ascending: at most ``pushed`` ranges that
        enclose them reach the scan; more are then told apart by binary search in one broadcast row, of at most ``INTERVALS``."""
        code, rows = F.col("code"), self.coded if source is None else source
        if len(found) > INTERVALS:
            raise ValueError(f"more than {INTERVALS} intervals: set max_intervals or fewer bits")
        rows = rows.where(any_of([code.between(a, b) for a, b in enclosing(found, pushed)]))
        if len(found) <= pushed:
            return rows
        known = one_row(self.df.sparkSession, _a=[a for a, _ in found], _z=[b for _, b in found])
        near = placed(rows.join(F.broadcast(known)), _at=("code", "_a", len(found)))
        # whatever partition: a filter is not moved below such a column, where each step of the search would be written out twice
        near = near.withColumn("_at", F.expr("if(spark_partition_id() < 0, 0, _at)"))
        return near.where(F.get("_z", F.col("_at") - 1) >= code).drop("_a", "_z", "_at")


class CurveCracking(_Curve):
    """Pieces of codes, cut at the interval ends of each query. ``policy``: ``touched_only`` writes a query's pieces to a segment of
    their own, sorted by code, so that a region asked for again is read from there; ``virtual`` only cuts."""

    def __init__(self, df: DataFrame, spec: BoxSpec, bits: int = 10, policy: str = "touched_only", **options):
        super().__init__(df, spec, bits, **options)
        if bits * spec.d > 52:
            raise ValueError("bits * dimensions must not exceed 52, so that piece bounds are exact")
        self.policy, self.pieces = policy, None

    def size(self) -> tuple[int, int]:
        return (len(self.pieces.n), bytes_below(self.df.sparkSession, self._path) + self.pieces.bytes()) if self.pieces else (0, 0)

    def _read(self, homes) -> DataFrame:
        """The boxes as they came are not sorted by code: ranges rule out no row group there, and each row would be held against all of them."""
        top = 1 << self.bits * self.spec.d
        return _union([self._in([(int(max(a, 0)), int(min(b, top)) - 1) for a, b in spans], rows, 1 if rows is self.coded else PUSHED) for rows, spans in homes])

    def candidates(self, q: RangeQuery) -> DataFrame:
        if self.pieces is None:
            self.pieces = Pieces(self.coded, F.col("code"), self.stats[0])
            self.counts["encoded"] += self.stats[0]
        spans = [(float(a), float(b + 1)) for a, b in self.intervals(q)]
        if not spans:
            return self.df.where(F.lit(False))
        moved, cuts = self.pieces.crack([e for span in spans for e in span])
        self.counts.update(moved=moved, cuts=cuts, intervals=len(spans))
        met = self.pieces.within(spans)
        self.counts["candidates"] += sum(self.pieces.n[p] for p in met)
        if not met:
            return self.df.where(F.lit(False))
        if self.policy == "touched_only":
            self.counts["written"] += self.pieces.write(met, self._read, "pieces")
        return self._read(self.pieces.by_home(met)).drop("code")


class SortedCurve(_Curve):
    """Static: range-partitioned and sorted by code, so an interval is a run of row groups."""

    def _laid_out(self, coded: DataFrame) -> DataFrame:
        return coded.repartitionByRange("code").sortWithinPartitions("code")

    def build(self) -> None:
        self.coded

    def size(self) -> tuple[int, int]:
        return 1 << self.bits * self.spec.d, bytes_below(self.df.sparkSession, self._path)

    def candidates(self, q: RangeQuery) -> DataFrame:
        found = self.intervals(q)
        self.counts["intervals"] += len(found)
        return self._in(found).drop("code") if found else self.df.where(F.lit(False))
