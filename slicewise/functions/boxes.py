"""Predicates and measures on boxes, as column expressions that reach the scan."""

from __future__ import annotations

from functools import reduce
from operator import and_, or_

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..model import BoxSpec, RangeQuery


def _all(parts) -> Column:
    return reduce(and_, parts, F.lit(True))


def any_of(parts) -> Column:
    return reduce(or_, parts) if parts else F.lit(False)


def intersects(q: RangeQuery, spec: BoxSpec) -> Column:
    return _all((F.col(spec.hi(i)) >= q.lo[i]) & (F.col(spec.lo(i)) <= q.hi[i]) for i in range(spec.d))


def within(q: RangeQuery, spec: BoxSpec) -> Column:
    """The box lies in the query."""
    return _all((F.col(spec.lo(i)) >= q.lo[i]) & (F.col(spec.hi(i)) <= q.hi[i]) for i in range(spec.d))


def contains(q: RangeQuery, spec: BoxSpec) -> Column:
    """The query lies in the box."""
    return _all((F.col(spec.lo(i)) <= q.lo[i]) & (F.col(spec.hi(i)) >= q.hi[i]) for i in range(spec.d))


def touches(q: RangeQuery, spec: BoxSpec) -> Column:
    """The box and the query share points of their surfaces only."""
    return intersects(q, spec) & any_of([(F.col(spec.hi(i)) == q.lo[i]) | (F.col(spec.lo(i)) == q.hi[i]) for i in range(spec.d)])


def partial(q: RangeQuery, spec: BoxSpec, dims) -> Column:
    return _all((F.col(spec.hi(i)) >= q.lo[i]) & (F.col(spec.lo(i)) <= q.hi[i]) for i in dims)


def extended(q: RangeQuery, spec: BoxSpec, ext) -> Column:
    """Candidates by low ends alone: those within the query grown downwards by the largest extents."""
    return _all(F.col(spec.lo(i)).between(q.lo[i] - ext[i], q.hi[i]) for i in range(spec.d))


def volume(spec: BoxSpec) -> Column:
    return reduce(lambda a, b: a * b, (F.col(spec.hi(i)) - F.col(spec.lo(i)) for i in range(spec.d)))


def min_distance2(point, spec: BoxSpec) -> Column:
    """Squared distance of a point to the box."""
    gaps = [F.greatest(F.lit(0.0), F.col(spec.lo(i)) - point[i], F.lit(point[i]) - F.col(spec.hi(i))) for i in range(spec.d)]
    return reduce(lambda a, b: a + b, (g * g for g in gaps))
