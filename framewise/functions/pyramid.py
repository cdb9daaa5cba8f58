"""Gaussian pyramid: strips to one line, lines to one pixel.

One step maps 2k + 3 values to k with a five-tap kernel. All steps are linear, so a
whole pyramid is one dot product with fixed whole-number weights over a power of the
kernel's sum; the default rounds once, at the end, half up.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from framewise.functions import geometry

#: Five taps; the sum is the denominator of one step.
KERNEL = (1, 5, 8, 5, 1)
#: Pixels the matrix engine unpacks at once.
PIXELS_AT_ONCE = 1 << 20


def weights(size: int, kernel: tuple[int, ...] = KERNEL) -> tuple[list[int], int]:
    """Whole-number weights that reduce ``size`` values to one, and their denominator."""
    line, steps = [1], 0
    while len(line) < size:
        wider = [0] * (2 * len(line) + 3)
        for k, v in enumerate(line):
            for t, tap in enumerate(kernel):
                wider[2 * k + t] += v * tap
        line, steps = wider, steps + 1
    if len(line) != size:
        raise ValueError(f"{size} is not an admissible size")
    return line, sum(kernel) ** steps


def dot(values: Column, weight: list[int], field: str | None = None) -> Column:
    """Weighted sum of an array of whole numbers (or of one field of an array of structs)."""
    w = F.array(*[F.lit(int(v)) for v in weight]).cast("array<bigint>")
    pick = (lambda v: v) if field is None else (lambda v: v[field])
    return F.aggregate(F.zip_with(values, w, lambda v, x: pick(v).cast("long") * x), F.lit(0).cast("long"), lambda acc, v: acc + v)


def div(total: Column, denominator: int) -> Column:
    """Rounded quotient, half up, of non-negative whole numbers; exact for longs."""
    return F.call_function("div", 2 * total + F.lit(denominator).cast("long"), F.lit(2 * denominator).cast("long"))


def sign_of(signature: Column, size: int, kernel: tuple[int, ...] = KERNEL) -> Column:
    """Signature (array of r, g, b structs) to one pixel."""
    w, total = weights(size, kernel)
    return F.struct(*[div(dot(signature, w, c), total).cast("int").alias(c) for c in ("r", "g", "b")])


def reduce_line(values: Column, size: int, kernel: tuple[int, ...] = KERNEL) -> Column:
    """One step, 2k + 3 to k, not rounded: sums still carry the kernel's factor."""
    return F.transform(
        F.sequence(F.lit(0), F.lit((size - 3) // 2 - 1)),
        lambda k: sum((F.get(values, 2 * k + t).cast("long") * tap for t, tap in enumerate(kernel)), F.lit(0).cast("long")),
    )


def levels(pixels: Column, c: str) -> Column:
    """One channel of an array of packed pixels."""
    return F.transform(pixels, lambda v: channel(v, c))


def channel(pixel: Column, c: str) -> Column:
    return F.call_function("shiftright", pixel, F.lit({"r": 16, "g": 8, "b": 0}[c])).bitwiseAND(F.lit(255))


def signature(pix: Column, rows: int, cols: int, fit: str = "nearest", kernel: tuple[int, ...] = KERNEL) -> Column:
    """Frame (packed row-major pixels) to its signature: each of the L places of the
    band is the weighted column of w pixels."""
    lines = geometry.band_positions(rows, cols, fit)
    w, total = weights(len(lines), kernel)
    if len(lines) == 1:  # nothing to reduce
        return F.transform(F.array(*[F.lit(p) for p in lines[0]]), lambda p: F.struct(*[channel(F.get(pix, p), c).alias(c) for c in ("r", "g", "b")]))
    places = [F.array(*[F.lit(line[i]) for line in lines]) for i in range(len(lines[0]))]
    table = F.array(*places)

    def one(place: Column) -> Column:
        column = F.transform(place, lambda p: F.get(pix, p))
        return F.struct(
            *[div(dot(levels(column, c), w), total).cast("int").alias(c) for c in ("r", "g", "b")]
        )

    return F.transform(table, one)


def object_weights(rows: int, cols: int, fit: str = "nearest", kernel: tuple[int, ...] = KERNEL) -> tuple[list[int], list[int], int]:
    """Positions, weights and denominator of the object area: the outer product of two lines."""
    grid = geometry.object_positions(rows, cols, fit)
    down, d1 = weights(len(grid), kernel)
    across, d2 = weights(len(grid[0]), kernel)
    return (
        [p for line in grid for p in line],
        [y * x for y in down for x in across],
        d1 * d2,
    )


def object_sign(pix: Column, rows: int, cols: int, fit: str = "nearest", kernel: tuple[int, ...] = KERNEL) -> Column:
    positions, w, total = object_weights(rows, cols, fit, kernel)
    area = F.transform(F.array(*[F.lit(p) for p in positions]), lambda p: F.get(pix, p))
    return F.struct(
        *[div(dot(levels(area, c), w), total).cast("int").alias(c) for c in ("r", "g", "b")]
    )


def reduce_frames(
    frames: DataFrame, rows: int, cols: int, engine: str = "native", fit: str = "nearest", kernel: tuple[int, ...] = KERNEL, round_at: str = "end"
) -> DataFrame:
    """frames (video_id, frame_no, pix) to (video_id, frame_no, sig, ba, oa). Pixels end here.

    ``native``: expressions only, for small formats. ``arrow``: the same sums as matrix
    products over batches, for large ones; also where ``round_at='level'`` rounds after
    every step. Frames without pixels are dropped.
    """
    known = frames.where(F.col("pix").isNotNull() & (F.size("pix") == rows * cols))
    if engine == "native":
        if round_at != "end":
            raise ValueError("rounding at every level needs the arrow engine")
        L = geometry.layout(rows, cols).L
        with_sig = known.select(
            "video_id", "frame_no",
            signature(F.col("pix"), rows, cols, fit, kernel).alias("sig"),
            object_sign(F.col("pix"), rows, cols, fit, kernel).alias("oa"),
        )
        return with_sig.select("video_id", "frame_no", "sig", sign_of(F.col("sig"), L, kernel).alias("ba"), "oa")
    band, area = np.array(geometry.band_positions(rows, cols, fit)), np.array(geometry.object_positions(rows, cols, fit))

    def fold(values: np.ndarray, axis: int) -> np.ndarray:
        """Reduces one axis to a single value, rounding as asked."""
        values = np.moveaxis(values, axis, -1).astype(np.int64)
        if round_at == "end":
            w, total = weights(values.shape[-1], kernel)
            return (2 * (values @ np.array(w, np.int64)) + total) // (2 * total)
        while values.shape[-1] > 1:
            n, total = (values.shape[-1] - 3) // 2, sum(kernel)
            sums = sum(values[..., t : t + 2 * n - 1 : 2] * tap for t, tap in enumerate(kernel))
            values = (2 * sums + total) // (2 * total)
        return values[..., 0]

    # Weight of every pixel of the frame in the object's sign. All sums are whole numbers below
    # 2 ** 53, so products of doubles are exact.
    positions, flat, object_total = object_weights(rows, cols, fit, kernel)
    object_line = np.zeros(rows * cols)
    np.add.at(object_line, positions, np.array(flat, np.float64))
    band_line, band_total = (np.array(weights(len(band), kernel)[0], np.float64), weights(len(band), kernel)[1])

    def rounded(sums: np.ndarray, total: int) -> np.ndarray:
        return (2 * sums.astype(np.int64) + total) // (2 * total)

    def whole(channels: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """Signature and object sign, channel by channel as matrix products."""
        if round_at == "end":
            lines = [rounded(np.tensordot(c[:, band].astype(np.float64), band_line, axes=(1, 0)), band_total) for c in channels]
            return np.stack(lines, axis=-1), np.stack([rounded(c.astype(np.float64) @ object_line, object_total) for c in channels], axis=-1)
        rgb = np.stack(channels, axis=-1)
        return fold(rgb[:, band], 1), fold(fold(rgb[:, area], 2), 1)

    def structs(values: np.ndarray) -> pa.StructArray:
        """n x 3 numbers as an array of signs, without a Python object a pixel."""
        return pa.StructArray.from_arrays([pa.array(values[:, c].astype(np.int32)) for c in range(3)], ["r", "g", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = max(1, PIXELS_AT_ONCE // (rows * cols))
        for batch in batches:
            for at in range(0, batch.num_rows, step):
                part = batch.slice(at, step)
                packed = part.column("pix").flatten().to_numpy().reshape(-1, rows * cols)
                sig, oa = whole([packed >> 16 & 255, packed >> 8 & 255, packed & 255])
                ends = np.arange(len(sig) + 1, dtype=np.int32) * sig.shape[1]
                lines = pa.ListArray.from_arrays(pa.array(ends), structs(sig.reshape(-1, 3)))
                yield pa.RecordBatch.from_arrays(
                    [part.column("video_id"), part.column("frame_no"), lines, structs(fold(sig, 1)), structs(oa)],
                    ["video_id", "frame_no", "sig", "ba", "oa"],
                )

    from framewise.schemas import FRAMES_SIG

    return known.select(F.col("video_id").cast("long").alias("video_id"), F.col("frame_no").cast("int").alias("frame_no"), "pix").mapInArrow(run, FRAMES_SIG)
