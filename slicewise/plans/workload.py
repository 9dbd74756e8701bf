"""Range-query workloads: fixed literals from an integer generator, the same for Spark and SQL."""

from __future__ import annotations

from ..model import RangeQuery


class Numbers:
    """A linear congruential generator, its high bits as numbers in [0, 1)."""

    def __init__(self, seed: int):
        self.x = seed

    def uniform(self) -> float:
        self.x = (self.x * 6364136223846793005 + 1442695040888963407) % (1 << 64)
        return (self.x >> 33) / (1 << 31)

    def gauss(self) -> float:
        return sum(self.uniform() for _ in range(12)) - 6.0


def _query(qid: int, center, side) -> RangeQuery:
    return RangeQuery(qid, tuple(round(c - s / 2, 4) for c, s in zip(center, side)), tuple(round(c + s / 2, 4) for c, s in zip(center, side)))


def sides(domain, volume: float) -> list[float]:
    return [(hi - lo) * volume ** (1 / len(domain)) for lo, hi in domain]


def uniform(domain, n: int, volume: float, seed: int = 7) -> list[RangeQuery]:
    g, side = Numbers(seed), sides(domain, volume)
    return [_query(k, [lo + (hi - lo) * g.uniform() for lo, hi in domain], side) for k in range(n)]


def clustered(domain, clusters: int, each: int, volume: float, seed: int = 7, sigma: float | str = 1.0) -> list[RangeQuery]:
    """Gaussian around cluster centres. ``sigma``: in sides of a query, or ``"volume"``, where a query's volume is the deviation as a share
    of the domain's side in each dimension (the other reading of a deviation given as a volume)."""
    g, side, out = Numbers(seed), sides(domain, volume), []
    if sigma == "volume":
        sigma = volume ** (1 - 1 / len(domain))
    for _ in range(clusters):
        center = [lo + (hi - lo) * (0.2 + 0.5 * g.uniform()) for lo, hi in domain]
        out += [[c + sigma * s * g.gauss() for c, s in zip(center, side)] for _ in range(each)]
    return [_query(k, c, side) for k, c in enumerate(out)]


def values_sql(queries: list[RangeQuery]) -> str:
    d = len(queries[0].lo)
    rows = ", ".join(f"({q.qid}, {', '.join(f'{v!r}e0' for v in (*q.lo, *q.hi))})" for q in queries)
    return f"(VALUES {rows}) q(qid, {', '.join([f'qlo_{i}' for i in range(d)] + [f'qhi_{i}' for i in range(d)])})"


def frame(spark, queries: list[RangeQuery]):
    d = len(queries[0].lo)
    names = ", ".join([f"qlo_{i} double" for i in range(d)] + [f"qhi_{i} double" for i in range(d)])
    return spark.createDataFrame([(q.qid, *q.lo, *q.hi) for q in queries], f"qid int, {names}")
