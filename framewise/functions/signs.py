"""Signs: one pixel standing for an area, and the distance between two of them."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

CHANNELS = ("r", "g", "b")


def max_gap(a: Column, b: Column) -> Column:
    """Largest difference of a channel, in levels (0..255)."""
    return F.greatest(*[F.abs(a[c] - b[c]) for c in CHANNELS])


def sign_gap(a: Column, b: Column) -> Column:
    """The same in percent of the 256 levels."""
    return max_gap(a, b) * 100 / 256


def closer(a: Column, b: Column, tolerance: float) -> Column:
    """Gap strictly below ``tolerance`` percent, compared without division."""
    return max_gap(a, b) * 100 < F.lit(tolerance) * 256


def combine(per_channel: dict[str, Column], channels: str = "sum") -> Column:
    """One number from a value per channel: sum, mean, luma or max."""
    r, g, b = (per_channel[c] for c in CHANNELS)
    if channels == "sum":
        return r + g + b
    if channels == "mean":
        return (r + g + b) / 3
    if channels == "luma":
        return (299 * r + 587 * g + 114 * b) / 1000
    if channels == "max":
        return F.greatest(r, g, b)
    raise ValueError(f"unknown combination {channels!r}")
