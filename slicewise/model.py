"""Boxes, queries and their checks."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class BoxSpec:
    """Columns of a box table: keys, and a pair of (low, high) columns for each dimension."""

    keys: tuple[str, ...]
    d: int
    anchor: str = "lower"

    def lo(self, i: int) -> str:
        return f"lo_{i}"

    def hi(self, i: int) -> str:
        return f"hi_{i}"

    def at(self, i: int) -> Column:
        """The coordinate that stands for the box in dimension i when it is assigned."""
        if self.anchor == "lower":
            return F.col(self.lo(i))
        if self.anchor == "upper":
            return F.col(self.hi(i))
        return (F.col(self.lo(i)) + F.col(self.hi(i))) / 2


@dataclass(frozen=True)
class RangeQuery:
    qid: int
    lo: tuple[float, ...]
    hi: tuple[float, ...]

    def __post_init__(self):
        if len(self.lo) != len(self.hi) or any(not a <= b for a, b in zip(self.lo, self.hi)):
            raise ValueError(f"query {self.qid}: a low end above its high end, or not a number")


FAULTY = "boxes need finite coordinates, low ends not above high ends"


def faulty(spec: BoxSpec) -> Column:
    """Whether a coordinate is null, not finite, or a low end above its high end."""
    bad = F.lit(False)
    for i in range(spec.d):
        for c in (spec.lo(i), spec.hi(i)):
            bad = bad | F.col(c).isNull() | F.isnan(c) | (F.abs(c) == math.inf)
        bad = bad | (F.col(spec.lo(i)) > F.col(spec.hi(i)))
    return bad


def validate_boxes(df: DataFrame, spec: BoxSpec) -> DataFrame:
    """``df`` itself; raises if a box is faulty. The indexes check the same in their first pass; a full scan does not."""
    if df.where(faulty(spec)).limit(1).count():
        raise ValueError(FAULTY)
    return df
