"""The nested slicing index: d levels, one per dimension, cut where queries land.

A slice on level l is a conjunction of half-open anchor intervals of dimensions 1..l. A query goes down level by level; the slices it
meets that hold more than their level's threshold are cut at the query's ends (moved by the largest extent) and halved on while they are
too large. All slices to cut are worked in one pass: each row finds its slice by a broadcast join with their boxes and its cells by binary
search among their bounds, level after level but only where the query reaches, and one aggregate counts the cells; the driver puts
cells together to slices. A second pass writes the rows of cut slices to the files of their new parts, and bottom slices to files that
hold nothing else, so a later query opens the files of the slices it meets, and a query whose slices are all done reads them without an exchange.

``policy``: ``touched_only`` writes what lies in first-level slices the query meets, ``eager`` all parts of a cut slice, ``virtual``
nothing (slices stay predicates over the source), ``deferred`` answers from the slices as they are and refines before the next query
(or in ``settle``). Slices, files and rows in them are the catalog, which ``save`` writes as a table and ``load`` reads.
"""

from __future__ import annotations

import bisect
import itertools
import math
from collections import defaultdict
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import BoxSpec, RangeQuery
from .base import Files, Places, RangeIndex, between, placed

INF = math.inf
#: Cells of one pass at most, by the bounds of its slices. Slices that would need more are cut one level a pass.
CELLS = 60_000
#: Rows of a file at most, and live share below which ``vacuum`` writes a file's slices anew.
FILE_ROWS = 1_000_000
LIVE_SHARE = 0.5
POLICIES = ("touched_only", "eager", "virtual", "deferred")


def threshold_ladder(n: int, tau: int, d: int) -> list[int]:
    """Largest slice per level, coarsest first: each level above the last allows r times more, r least with r^d * tau >= n."""
    if n < 0 or tau < 1 or d < 1:
        raise ValueError("n >= 0, tau >= 1 and d >= 1 are needed")
    r = max(1, int((n / tau) ** (1 / d)) - 1)
    while r**d * tau < n:
        r += 1
    return [tau * r ** (d - 1 - level) for level in range(d)]


def slice_type(lo: float, hi: float, a: float, b: float) -> str:
    """Which of the cuts a, b falls strictly inside (lo, hi)."""
    return {0: "none", 1: "one", 2: "both"}[(lo < a < hi) + (lo < b < hi)]


def midpoint(lo: float, hi: float, mode: str = "real") -> float:
    mid = lo + (hi - lo) / 2
    if mode == "floor" and lo < math.floor(mid) < hi:
        return float(math.floor(mid))
    return mid


@dataclass(eq=False)
class Slice:
    level: int
    cut: tuple[tuple[float, float], ...]  # one interval per level down to this one
    n: int
    lo: list[float]
    hi: list[float]
    ext: list[float]
    refined: bool = False
    oversize: bool = False
    files: tuple[int, ...] = ()  # those that hold its rows; none: the source
    own: bool = False  # whether the files hold done bottom slices alone
    children: list["Slice"] = field(default_factory=list)

    def where(self, spec: BoxSpec) -> Column:
        out = F.lit(True)
        for i, (a, b) in enumerate(self.cut):
            out = out & between(spec.at(i), a, b)
        return out


@dataclass(eq=False)
class Plan:
    """Where a slice is to be cut: per level its cuts and the bounds of its cells, and the cells the query reaches."""

    slice: Slice
    levels: dict[int, tuple[list[float], list[float], set[float]]]  # cuts, bounds, points for halving
    reached: dict[int, tuple[int, int]]
    groups: list = field(default_factory=list)  # (cells, counts) of its rows
    parts: list = field(default_factory=list)  # (new slice without children, its groups)

    def spacing(self, i: int) -> tuple[float, float, float]:
        """x, s, o of dimension i: (at - x) * s + o is about the cell of ``at``."""
        bounds = self.levels[i][1] if i in self.levels else []
        if len(bounds) < 2:
            return (bounds[0] if bounds else 0.0), 0.0, 0.0
        gap = min(b - a for a, b in zip(bounds, bounds[1:]))
        return bounds[0], 1 / gap, 1.0

    def even(self, i: int) -> bool:
        """Whether the division finds every cell but for one: it rises with the coordinate, so the bounds decide."""
        bounds = self.levels[i][1] if i in self.levels else []
        x, s, o = self.spacing(i)
        near = lambda at: int(min(max((at - x) * s + o, 0.0), len(bounds)))
        return all(abs(near(v) - k - 1) <= 1 and abs(near(math.nextafter(v, -INF)) - k) <= 1 for k, v in enumerate(bounds))


class NestedSlicingIndex(RangeIndex):
    def __init__(self, df: DataFrame, spec: BoxSpec, tau: int = 60, taus: list[int] | None = None, midpoint: str = "real", recurse: str = "overlap", ext_scope: str = "global", policy: str = "touched_only", file_rows: int = FILE_ROWS):
        super().__init__(df, spec)
        if policy not in POLICIES:
            raise ValueError(f"policy must be one of {POLICIES}")
        self.tau, self.taus, self.mode, self.recurse, self.ext_scope, self.policy, self.file_rows = tau, taus, midpoint, recurse, ext_scope, policy, file_rows
        self.top: list[Slice] = []
        self.files = Files(df, "slices")
        self.places = Places(self.files, [spec.at(i) for i in range(spec.d)])
        self.pending: list[RangeQuery] = []
        self.last_refined = False

    # the tree of slices

    def _start(self) -> None:
        n = self.stats[0]
        self.taus = self.taus or threshold_ladder(n, self.tau, self.spec.d)
        self.top = [self._child(None, n)]

    def _child(self, parent: Slice | None, n: int) -> Slice:
        """The one child of an uncut slice, over the whole domain of the next dimension."""
        level, (_, domain, ext), d = (parent.level + 1 if parent else 0), self.stats, self.spec.d
        a, b = domain[level]
        cut = (*(parent.cut if parent else ()), (a, math.nextafter(b, INF)))
        return Slice(level, cut, n, list(parent.lo) if parent else [-INF] * d, list(parent.hi) if parent else [INF] * d, list(parent.ext if parent else ext), n <= self.taus[level], files=parent.files if parent else ())

    def _ext(self, s: Slice) -> float:
        return s.ext[s.level] if self.ext_scope == "slice" else self.stats[2][s.level]

    def _meets(self, q: RangeQuery, s: Slice) -> bool:
        return s.n > 0 and all(s.lo[i] <= q.hi[i] and s.hi[i] >= q.lo[i] for i in range(self.spec.d))

    def _reached(self, q: RangeQuery, s: Slice) -> bool:
        a, b = self.reach(q, s.level, self._ext(s))
        x, y = s.cut[s.level]
        return x <= b and y > a

    def _overlapping(self, q: RangeQuery, children: list[Slice]) -> list[Slice]:
        """Siblings from the first that can reach the query, until one begins beyond it."""
        i = children[0].level
        a, b = self.reach(q, i)
        first = max(0, bisect.bisect_right(children, a, key=lambda c: c.cut[i][0]) - 1)
        out = []
        for s in itertools.islice(children, first, None):
            if s.cut[i][0] > b:
                break
            self.counts["visited"] += 1
            if self._meets(q, s):
                out.append(s)
            else:
                self.counts["pruned"] += 1
        return out

    def _open(self, s: Slice) -> bool:
        """Whether the slice is to be cut. One with children never is; nor one that no cut can make smaller."""
        x, y = s.cut[s.level]
        return not s.refined and not s.children and s.n > self.taus[s.level] and x < midpoint(x, y, self.mode) < y

    def _descend(self, q: RangeQuery) -> tuple[list[tuple[list[Slice], Slice]], list[Slice]]:
        """Slices to cut for q, each with its siblings, and bottom slices that may hold answers."""
        to_cut, met, families = [], [], [self.top]
        while families:
            family = families.pop()
            for s in self._overlapping(q, family):
                if self._open(s) and self._reached(q, s):
                    to_cut.append((family, s))
                elif s.level == self.spec.d - 1:
                    s.refined = True
                    met.append(s)
                else:
                    s.refined = True
                    s.children = s.children or [self._child(s, s.n)]
                    families.append(s.children)
        return to_cut, met

    def leaves(self, q: RangeQuery) -> list[Slice]:
        """Bottom slices that may hold answers, after refining for q."""
        if not self.top:
            self._start()
        if not self.stats[0]:
            return []
        self.last_refined = True
        while True:
            to_cut, met = self._descend(q)
            fresh = [] if self.policy == "virtual" else [s for s in met if not s.own]
            if not to_cut and not fresh:
                return met
            self.last_refined = self.last_refined and not to_cut
            plans = self._plans(q, [s for _, s in to_cut])
            self._count(plans)
            for (family, s), plan in zip(to_cut, plans):
                at = next(i for i in range(bisect.bisect_left(family, s.cut[s.level][0], key=lambda c: c.cut[s.level][0]), len(family)) if family[i] is s)
                family[at : at + 1] = self._divide(q, s, plan, s.level, plan.groups)
            if self.policy != "virtual":
                cut = {id(p) for plan in plans for p, _ in plan.parts}
                self._write(q, plans, [s for s in self._descend(q)[1] if not s.own and id(s) not in cut])

    # where to cut

    def _plans(self, q: RangeQuery, slices: list[Slice]) -> list[Plan]:
        """As many levels below each slice at once as have few cells together."""
        plans: list[Plan] = []
        for more in range(self.spec.d if self.ext_scope == "global" else 1, 0, -1):
            plans = [self._plan(q, s, min(self.spec.d, s.level + more)) for s in slices]
            if sum(math.prod(len(bounds) + 1 for _, bounds, _ in p.levels.values()) for p in plans) <= CELLS:
                break
        return plans

    def _plan(self, q: RangeQuery, s: Slice, stop: int) -> Plan:
        plan, below_ = Plan(s, {}, {}), s
        for level in range(s.level, stop):
            plan.levels[level] = cuts, bounds, _ = self._bounds(q, below_)
            a, b = self.reach(q, level, self._ext(below_))
            plan.reached[level] = bisect.bisect_right(bounds, a), bisect.bisect_right(bounds, b)
            if level + 1 < stop:
                below_ = self._child(below_, self.taus[level])
        return plan

    def _bounds(self, q: RangeQuery, s: Slice) -> tuple[list[float], list[float], set[float]]:
        """The query's cuts in the slice, all bounds of cells, and the points among them that halving may use."""
        lo, hi = s.cut[s.level]
        a, b = self.reach(q, s.level, self._ext(s))
        cuts = [c for c in (a, math.nextafter(b, INF)) if lo < c < hi]
        if not cuts:
            cuts = [c for c in [midpoint(lo, hi, self.mode)] if lo < c < hi]
        depth = min(11, max(1, math.ceil(math.log2(max(2, s.n / self.taus[s.level])))))
        edges, points = [lo, *cuts, hi], set()
        for x, y in zip(edges, edges[1:]):
            stack = [(x, y, depth)] if self.recurse == "all" or x <= b and y > a else []
            while stack:
                u, v, k = stack.pop()
                m = midpoint(u, v, self.mode)
                if k and u < m < v:
                    points.add(m)
                    stack += [(u, m, k - 1), (m, v, k - 1)]
        return cuts, sorted(points.union(cuts)), points

    # passes over the rows

    def _located(self, held: list[tuple], more: dict = {}) -> DataFrame:
        """Rows of slices, which don't overlap, by their (files, cut), with the number ``_w`` of each row's slice."""
        open_ = [(-INF, INF)] * self.spec.d
        boxes = [(files, *map(list, zip(*(*cut, *open_[len(cut) :])))) for files, cut in held]
        rows, scanned = self.places.rows(boxes, more)
        self.counts["scanned"] += scanned + (self.stats[0] if any(not files for files, _ in held) else 0)
        return rows

    def _joined(self, slices: list[Slice]) -> list[tuple]:
        """(files, cut) of the same rows, with slices that touch in one dimension and are alike in the others put together: a row is held
        against each of those in its file."""
        held = [(s.files, s.cut) for s in slices]
        for i in reversed(range(self.spec.d)):
            out: list[tuple] = []
            for files, cut in sorted(held, key=lambda b: (b[0], len(b[1]), b[1][:i], b[1][i + 1 :], b[1][i : i + 1])):
                last = out[-1][1] if out and out[-1][0] == files else ()
                if i < len(cut) == len(last) and last[:i] == cut[:i] and last[i + 1 :] == cut[i + 1 :] and last[i][1] == cut[i][0]:
                    out[-1] = files, (*cut[:i], (last[i][0], cut[i][1]), *cut[i + 1 :])
                else:
                    out.append((files, cut))
            held = out
        return held

    def _celled(self, plans: list[Plan]) -> DataFrame:
        """Rows of the plans' slices with their cells _c0, _c1, ...; -1 below a level where the query doesn't reach. Evenly spaced bounds are
        found by a division, which the bounds beside it put right; others by binary search."""
        d, more, even = self.spec.d, {}, all(p.even(i) for p in plans for i in range(self.spec.d))
        for i in range(d):
            reached = [p.reached.get(i, (0, 0) if i < p.slice.level else (1, 0)) for p in plans]
            bounds = [p.levels[i][1] if i in p.levels else [] for p in plans]
            more |= {f"_b{i}": (pa.list_(pa.float64()), bounds), f"_p{i}": (pa.int32(), [a for a, _ in reached]), f"_q{i}": (pa.int32(), [b for _, b in reached])}
            if even:
                for k, c in enumerate(("x", "s", "o")):
                    more[f"_{c}{i}"] = (pa.float64(), [p.spacing(i)[k] for p in plans])
                more[f"_m{i}"] = (pa.float64(), [float(len(b)) for b in bounds])
        rows = self._located([(p.slice.files, p.slice.cut) for p in plans], more)
        if not even:
            rows = placed(rows, **{f"_c{i}": (f"_at{i}", f"_b{i}", max(map(len, more[f"_b{i}"][1]))) for i in range(d)})
        for i in range(d):
            near = f"cast(least(greatest((_at{i} - _x{i}) * _s{i} + _o{i}, 0D), _m{i}) AS int)"
            cell = f"{near} + if(get(_b{i}, {near}) <= _at{i}, 1, 0) - if(get(_b{i}, {near} - 1) > _at{i}, 1, 0)" if even else f"_c{i}"
            rows = rows.withColumn(f"_c{i}", F.expr(f"CASE WHEN _c{i - 1} BETWEEN _p{i - 1} AND _q{i - 1} THEN coalesce({cell}, 0) ELSE -1 END" if i else f"coalesce({cell}, 0)"))  # never null, so joins need no test of it
        return rows

    def _count(self, plans: list[Plan]) -> None:
        """Counts, ends and (where slices have their own) extents of the plans' cells, from one scan."""
        if not plans:
            return
        d, spec = range(self.spec.d), self.spec
        stats = [F.count("*").alias("n")]
        for i in d:
            stats += [F.min(spec.lo(i)).alias(f"l{i}"), F.max(spec.hi(i)).alias(f"h{i}"), F.max(f"_at{i}").alias(f"last{i}")]
            if spec.anchor != "lower":
                stats.append(F.min(f"_at{i}").alias(f"first{i}"))
            if self.ext_scope == "slice":
                stats.append(F.max(F.col(spec.hi(i)) - F.col(spec.lo(i))).alias(f"e{i}"))
        counted = self._celled(plans).groupBy("_w", *(f"_c{i}" for i in d)).agg(*stats).toArrow().to_pydict()
        if spec.anchor == "lower":
            counted |= {f"first{i}": counted[f"l{i}"] for i in d}
        cells = [counted.pop(f"_c{i}") for i in d]
        names, w = [c for c in counted if c != "_w"], counted["_w"]
        for k, values in enumerate(zip(*(counted[c] for c in names))):
            plans[w[k]].groups.append((tuple(c[k] for c in cells), dict(zip(names, values))))

    # from cells to slices

    def _divide(self, q: RangeQuery, s: Slice, plan: Plan, level: int, groups: list) -> list[Slice]:
        """The slices that take the place of ``s``, whose rows are those of the groups, with what is known of the levels below them."""
        tau, d = self.taus[level], self.spec.d
        cuts, bounds, inner = plan.levels[level]
        lo, hi = s.cut[level]
        a, b = self.reach(q, level, self._ext(s))
        self.counts["moved"] += s.n
        self.counts["cuts"] += len(cuts)
        self.counts["reads"] += s.n
        by_cell = defaultdict(list)
        for g in groups:
            by_cell[g[0][level]].append(g)
        totals = {c: (sum(r["n"] for _, r in v), min(r[f"first{level}"] for _, r in v), max(r[f"last{level}"] for _, r in v)) for c, v in by_cell.items()}
        out: list[Slice] = []

        def add(x: float, y: float) -> None:
            first, last = bisect.bisect_right(bounds, x) if x > lo else 0, bisect.bisect_left(bounds, y) if y < hi else len(bounds)
            cells = [c for c in range(first, last + 1) if c in totals]
            n = sum(totals[c][0] for c in cells)
            if not n:
                return
            tied = min(totals[c][1] for c in cells) == max(totals[c][2] for c in cells)
            reached, mid = x <= b and y > a, midpoint(x, y, self.mode)
            if n > tau and not tied and mid in inner and (self.recurse == "all" or reached):
                self.counts["moved"] += n
                self.counts["cuts"] += 1
                add(x, mid)
                add(mid, y)
                return
            out.append(self._part(q, s, plan, level, (x, y), n, tied, reached, [g for c in cells for g in by_cell[c]]))

        edges = [lo, *cuts, hi]
        for x, y in zip(edges, edges[1:]):
            add(x, y)
        return out

    def _part(self, q: RangeQuery, s: Slice, plan: Plan, level: int, interval, n: int, tied: bool, reached: bool, groups: list) -> Slice:
        tau, up = self.taus[level], lambda v: math.nextafter(math.nextafter(v, INF), INF)
        done = n <= tau or tied
        low, high = list(s.lo), list(s.hi)
        for i in range(self.spec.d):
            if i == level or done:  # an unfinished slice knows its own dimension only
                low[i], high[i] = min(r[f"l{i}"] for _, r in groups), max(r[f"h{i}"] for _, r in groups)
        p = Slice(level, (*s.cut[:-1], interval), n, low, high, [up(max(r[f"e{i}"] for _, r in groups)) for i in range(self.spec.d)] if self.ext_scope == "slice" else list(s.ext), done, done and n > tau, s.files)
        last = p
        if done and reached and level + 1 < self.spec.d and self._meets(q, p):
            last = self._child(p, n)
            p.children = [last]
            if level + 1 in plan.levels and self._open(last) and self._reached(q, last):
                p.children = self._divide(q, last, plan, level + 1, groups)
                return p
        plan.parts.append((last, groups))
        return p

    # files

    def _write(self, q: RangeQuery | None, plans: list[Plan], whole: list[Slice]) -> None:
        """Writes the parts of cut slices, and ``whole`` bottom slices, to new files: done bottom slices to files that hold nothing else, the
        rest to files of one first-level slice. Each file is one task's; a part beyond ``file_rows`` has several."""
        d, spec = range(self.spec.d), self.spec
        near = {s.cut[0] for s in self.top if self.policy == "eager" or q is None or self._meets(q, s)}
        plans = plans + [Plan(s, {}, {i: (0, 0) for i in d}, parts=[(s, [((0,) * spec.d, None)])]) for s in whole]
        moves = sorted(((p.cut, w, p, groups) for w, plan in enumerate(plans) for p, groups in plan.parts if p.cut[0] in near), key=lambda m: m[:2])
        if not moves:
            return
        used = sorted({w for _, w, _, _ in moves})
        rows = self._celled([plans[w] for w in used])  # of where the slices are before the move
        rows = rows.where((F.col("_at0") >= min(m[2].cut[0][0] for m in moves)) & (F.col("_at0") < max(m[2].cut[0][1] for m in moves)))
        table, sizes, base = defaultdict(list), [], len(self.files.rows_in)
        for done in (True, False):
            room, before = 0, None
            for _, w, p, groups in moves:
                if (p.level == spec.d - 1 and p.refined) != done:
                    continue
                k = max(1, -(-p.n // self.file_rows))
                if p.n > room or not done and before != p.cut[0]:
                    sizes += [0] * k
                    room, before = self.file_rows, p.cut[0]
                room -= p.n
                first = len(sizes) - k
                for f in range(first, len(sizes)):
                    sizes[f] += -(-p.n // k)
                p.files, p.own = tuple(range(base + first, base + len(sizes))), done
                for cells, _ in groups:
                    for c, v in (("_w", used.index(w)), *((f"_c{i}", cells[i]) for i in d), ("_to", first), ("_k", k)):
                        table[c].append(v)
                self.counts["written"] += p.n
        spark = self.df.sparkSession
        to = spark.createDataFrame(pa.table({c: pa.array(v, pa.int32()) for c, v in table.items()}))
        rows = rows.join(F.broadcast(to), ["_w", *(f"_c{i}" for i in d)])
        place = F.col("_to") + F.pmod(F.xxhash64(*spec.keys), F.col("_k")).cast("int")
        self.files.append(rows, place, sizes, [spec.at(i) for i in d])
        self.counts["files"] += len(sizes)
        if any(len(p.files) > 1 for _, _, p, _ in moves):  # a hash may leave one of several files without a row
            there = self.files.there()
            for _, _, p, _ in moves:
                p.files = tuple(f for f in p.files if f in there)

    def vacuum(self, live: float = LIVE_SHARE) -> int:
        """Removes files without a live row, and writes the slices of files with less than the share ``live`` of them anew. Answers that
        were taken before and not yet read may lose their files. Returns the files removed."""
        if not self.files.root:
            return 0
        ends = [s for s in self.catalog() if not s.children]
        held: dict[int, int] = defaultdict(int)
        for s in ends:
            for f in s.files:
                held[f] += -(-s.n // len(s.files))
        poor = {f for f, n in self.files.rows_in.items() if 0 < held[f] < live * n}
        again = [s for s in ends if poor.intersection(s.files)]
        if again:
            self._write(None, [], again)
        used = {f for s in ends for f in s.files}
        gone = [f for f in self.files.there() if f not in used]
        for f in gone:
            self.files.remove(f)
        return len(gone)

    # answers

    def settle(self) -> None:
        """Refines for the queries that were answered before."""
        todo, self.pending = self.pending, []
        for q in todo:
            self.leaves(q)

    def candidates(self, q: RangeQuery) -> DataFrame:
        """Rows of the bottom slices the query meets (with those between them in their files), and of slices left uncut."""
        if not self.top:
            self._start()
        if not self.stats[0]:
            return self.df.where(F.lit(False))
        if self.policy == "deferred":
            self.settle()
            to_cut, met = self._descend(q)
            self.last_refined = not to_cut
            if to_cut or not all(s.own for s in met):
                self.pending.append(q)
            met = met + [s for _, s in to_cut]
        else:
            met = self.leaves(q)
        self.counts["candidates"] += sum(s.n for s in met)
        own, rest = [s for s in met if s.own], [s for s in met if not s.own]
        parts = []
        if own:
            numbers = {f for s in own for f in s.files}
            rows = self.files.read(numbers)
            self.counts["scanned"] += sum(self.files.rows_in[f] for f in numbers)
            for i in range(self.spec.d):
                rows = rows.where((self.spec.at(i) >= min(s.cut[i][0] for s in own)) & (self.spec.at(i) < max(s.cut[i][1] for s in own)))
            parts.append(rows.select(*self.df.columns))
        if rest:
            parts.append(self._located(self._joined(rest)).select(*self.df.columns))
        if not parts:
            return self.df.where(F.lit(False))
        return parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])

    # the catalog

    def catalog(self) -> list[Slice]:
        out, stack = [], list(self.top)
        while stack:
            s = stack.pop()
            out.append(s)
            stack += s.children
        return out

    def size(self) -> tuple[int, int]:
        return len(self.catalog()), self.files.size()

    def save(self, path: str, version: int) -> str:
        """Writes the catalog as version ``version`` below ``path``; fails if that version is there (another writer was first)."""
        if not self.top:
            self._start()
        rows, stack = [], [(s, None) for s in reversed(self.top)]
        while stack:
            s, parent = stack.pop()
            me = len(rows)
            rows.append((me, parent, s.level, [a for a, _ in s.cut], [b for _, b in s.cut], s.n, s.lo, s.hi, s.ext, s.refined, s.oversize, s.own, list(s.files)))
            stack += [(c, me) for c in reversed(s.children)]
        spark, (n, domain, ext) = self.df.sparkSession, self.stats
        where = f"{path}/version={version}"
        state = (n, [a for a, _ in domain], [b for _, b in domain], ext, self.taus, self.files.root, self.files.rows_in)
        spark.createDataFrame([state], "n long, a array<double>, b array<double>, ext array<double>, taus array<long>, root string, rows_in map<long,long>").write.parquet(f"{where}/state")
        spark.createDataFrame(rows, "slice int, parent int, level int, cut_lo array<double>, cut_hi array<double>, n long, lo array<double>, hi array<double>, ext array<double>, refined boolean, oversize boolean, own boolean, files array<long>").write.parquet(f"{where}/slices")
        return where

    @classmethod
    def load(cls, df: DataFrame, spec: BoxSpec, where: str, **options) -> "NestedSlicingIndex":
        """The index as ``save`` left it in ``where``, over the same boxes."""
        index, spark = cls(df, spec, **options), df.sparkSession
        state = spark.read.parquet(f"{where}/state").first()
        index._stats = (state["n"], list(zip(state["a"], state["b"])), list(state["ext"]))
        index.taus, index.files.root, index.files.rows_in = list(state["taus"]), state["root"], dict(state["rows_in"])
        known: dict[int, Slice] = {}
        for r in spark.read.parquet(f"{where}/slices").orderBy("slice").toLocalIterator():
            s = Slice(r["level"], tuple(zip(r["cut_lo"], r["cut_hi"])), r["n"], r["lo"], r["hi"], r["ext"], r["refined"], r["oversize"], tuple(r["files"]), r["own"])
            known[r["slice"]] = s
            (known[r["parent"]].children if r["parent"] is not None else index.top).append(s)
        return index
