"""Sizes and regions of a frame: which pixels belong to the background band, which to the object area.

Everything here is constant per frame format, computed once on the driver in whole
numbers; the *_col forms do the same per row.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


def size_at(j: int) -> int:
    """The j-th admissible size: 1, 5, 13, 29, 61, ... (each step of the pyramid maps one to the one before)."""
    return (1 << (j + 1)) - 3


def size_at_col(j: Column) -> Column:
    return (F.pow(F.lit(2), j + 1) - 3).cast("int")


def rank_of(n: int, rule: str = "floor") -> int:
    """Rank of the admissible size nearest to n; ties go to the larger one.

    ``rule='ceiling'`` rounds the rank up instead (16 -> 29, not 13) and is there to
    show why that is wrong.
    """
    j = 1
    while 3 << j <= n + 3:
        j += 1
    if rule == "ceiling" and 3 << (j - 1) < n + 3:
        j += 1
    return j


def nearest_size(n: int, rule: str = "floor") -> int:
    return size_at(rank_of(n, rule))


def nearest_size_col(n: Column) -> Column:
    """nearest_size per row, in whole numbers: the bits of (n + 3) div 3 count the doublings."""
    return size_at_col(F.length(F.bin(F.floor((n + 3) / 3).cast("long"))))


@dataclass(frozen=True)
class Estimate:
    w: int
    b: int
    h: int
    L: int


@dataclass(frozen=True)
class Layout:
    rows: int
    cols: int
    w: int
    L: int
    h: int
    b: int


def estimate(rows: int, cols: int) -> Estimate:
    """Band width (a tenth of the frame's, at least one), object width and height, strip length."""
    w = max(1, cols // 10)
    h = rows - w
    return Estimate(w, cols - 2 * w, h, cols + 2 * h)


def estimate_cols(rows: Column, cols: Column) -> Column:
    w = F.greatest(F.lit(1), F.floor(cols / 10)).cast("int")
    h = rows - w
    return F.struct(w.alias("w"), (cols - 2 * w).alias("b"), h.alias("h"), (cols + 2 * h).alias("L"))


def layout(rows: int, cols: int) -> Layout:
    e = estimate(rows, cols)
    return Layout(rows, cols, nearest_size(e.w), nearest_size(e.L), nearest_size(e.h), nearest_size(e.b))


def _fit(i: int, have: int, want: int, fit: str) -> int:
    """Index in a run of ``have`` for place i of ``want``."""
    if fit == "nearest":
        return min(have - 1, (2 * i + 1) * have // (2 * want))
    # crop centred, or repeat the border
    return min(have - 1, max(0, i + (have - want) // 2))


def band_positions(rows: int, cols: int, fit: str = "nearest") -> list[list[int]]:
    """w lists of L row-major pixel positions: left column turned outward (bottom to
    top), top bar, right column (top to bottom). Line 0 is the outer rim."""
    e, out = estimate(rows, cols), layout(rows, cols)
    lines = []
    for k in range(out.w):
        d = _fit(k, e.w, out.w, fit)  # distance from the rim
        strip = [r * cols + d for r in range(rows - 1, e.w - 1, -1)]
        strip += [d * cols + c for c in range(cols)]
        strip += [r * cols + cols - 1 - d for r in range(e.w, rows)]
        lines.append([strip[_fit(i, len(strip), out.L, fit)] for i in range(out.L)])
    return lines


def object_positions(rows: int, cols: int, fit: str = "nearest") -> list[list[int]]:
    """h lists of b row-major positions: the rectangle below the bar and between the columns."""
    e, out = estimate(rows, cols), layout(rows, cols)
    return [
        [(e.w + _fit(y, e.h, out.h, fit)) * cols + e.w + _fit(x, e.b, out.b, fit) for x in range(out.b)]
        for y in range(out.h)
    ]
