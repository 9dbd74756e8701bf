"""Z-order codes of grid cells, and the intervals of codes that cover a box of cells."""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F


def cell(at: Column, lo: float, hi: float, bits: int) -> Column:
    """Grid cell of a coordinate: 2^bits equal ones over [lo, hi]."""
    side = (hi - lo) / (1 << bits) or 1.0
    return F.greatest(F.lit(0), F.least(F.lit((1 << bits) - 1), F.floor((at - lo) / side))).cast("long")


def cell_of(x: float, lo: float, hi: float, bits: int) -> int:
    side = (hi - lo) / (1 << bits) or 1.0
    return max(0, min((1 << bits) - 1, int((x - lo) // side)))


def morton(cells: list[Column], bits: int) -> Column:
    """Interleaves the cells' bits, those of the first dimension highest."""
    d, code = len(cells), F.lit(0).cast("long")
    for b in range(bits):
        for i, c in enumerate(cells):
            code = code.bitwiseOR(F.shiftleft(F.shiftright(c, b).bitwiseAND(F.lit(1).cast("long")), b * d + (d - 1 - i)))
    return code


def unmorton(code: Column, d: int, bits: int) -> list[Column]:
    """The cells of a code, one column per dimension."""
    out = []
    for i in range(d):
        c = F.lit(0).cast("long")
        for b in range(bits):
            c = c.bitwiseOR(F.shiftleft(F.shiftright(code, b * d + d - 1 - i).bitwiseAND(F.lit(1).cast("long")), b))
        out.append(c)
    return out


def morton_of(cells: tuple[int, ...], bits: int) -> int:
    d = len(cells)
    return sum(((c >> b) & 1) << (b * d + d - 1 - i) for i, c in enumerate(cells) for b in range(bits))


def hilbert_of(cells, bits: int):
    """Hilbert codes of cells; one integer or array per dimension. Axes are turned level by level, then Gray-coded and interleaved."""
    x, d = [c + 0 for c in cells], len(cells)
    for b in range(bits - 1, 0, -1):
        low = (1 << b) - 1
        for i in range(d):
            high = (x[i] >> b) & 1  # where set, turn the first axis over; elsewhere swap its low bits with this one's
            swap = (x[0] ^ x[i]) & low & -(1 - high)
            x[0] = x[0] ^ (low & -high) ^ swap
            x[i] = x[i] ^ swap
    for i in range(1, d):
        x[i] = x[i] ^ x[i - 1]
    turn = x[0] & 0
    for b in range(bits - 1, 0, -1):
        turn = turn ^ (((1 << b) - 1) & -((x[d - 1] >> b) & 1))
    code = x[0] & 0
    for b in range(bits - 1, -1, -1):
        for i in range(d):
            code = (code << 1) | (((x[i] ^ turn) >> b) & 1)
    return code


def hilbert(cells: list[Column], bits: int) -> Column:
    """Hilbert codes, by Arrow batches: as expressions they would nest once for every bit and dimension."""
    @F.pandas_udf("long")
    def code(parts: pd.DataFrame) -> pd.Series:
        return pd.Series(hilbert_of([parts[c].to_numpy(dtype="int64") for c in parts.columns], bits))

    return code(F.struct(*(c.alias(f"c{i}") for i, c in enumerate(cells))))


def decompose(lo: tuple[int, ...], hi: tuple[int, ...], bits: int, cap: int | None = 256, code_of=None) -> list[tuple[int, int]]:
    """Disjoint ascending closed intervals that cover the codes of all cells in the box. Whole blocks of the curve are opened largest
    first until ``cap`` of them wait; what is then still open is taken whole. Without a cap the cover is exact. ``code_of``: another curve
    on which each aligned block is one run of codes, by the codes of its cells."""
    d = len(lo)
    done, queue = [], [(-bits, 0, (0,) * d)]  # (minus level, first code, corner)
    while queue:
        level, first, corner = heapq.heappop(queue)
        side = 1 << -level
        if any(c > h or c + side - 1 < low for c, low, h in zip(corner, lo, hi)):
            continue
        if all(low <= c and c + side - 1 <= h for c, low, h in zip(corner, lo, hi)) or side == 1 or cap and len(queue) + len(done) >= cap:
            done.append((first, first + side**d - 1))
            continue
        half = side >> 1
        for k in range(1 << d):
            at = tuple(c + half * ((k >> (d - 1 - i)) & 1) for i, c in enumerate(corner))
            start = code_of(at, bits) // half**d * half**d if code_of else first + k * half**d
            heapq.heappush(queue, (level + 1, start, at))
    out: list[tuple[int, int]] = []
    for a, b in sorted(done):
        if out and out[-1][1] + 1 == a:
            out[-1] = (out[-1][0], b)
        else:
            out.append((a, b))
    return out


def next_in_box(code: int, lo: tuple[int, ...], hi: tuple[int, ...], bits: int) -> int | None:
    """The least code >= ``code`` of a cell in the box, None if there is none."""
    d = len(lo)

    def search(level: int, first: int, corner: tuple[int, ...]) -> int | None:
        side = 1 << level
        if first + side**d - 1 < code or any(c > h or c + side - 1 < low for c, low, h in zip(corner, lo, hi)):
            return None
        if level == 0:
            return first
        half = side >> 1
        for k in range(1 << d):
            found = search(level - 1, first + k * half**d, tuple(c + half * ((k >> (d - 1 - i)) & 1) for i, c in enumerate(corner)))
            if found is not None:
                return found
        return None

    return search(bits, 0, (0,) * d)
