"""Per shot: mean signs, variances, what moves. From exact whole-number moments, which merge."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from framewise.functions.signs import CHANNELS, combine

AREAS = ("ba", "oa")
SHOT = ("video_id", "shot_no")


def moments(frames: DataFrame, by: tuple[str, ...] = SHOT) -> DataFrame:
    """n, first and last frame, and per area and channel sum and sum of squares (longs)."""
    sums = []
    for area in AREAS:
        for c in CHANNELS:
            x = F.col(f"{area}.{c}").cast("long")
            sums += [F.sum(x).alias(f"s_{area}_{c}"), F.sum(x * x).alias(f"q_{area}_{c}")]
    return frames.groupBy(*by).agg(
        F.count("*").alias("n"), F.min("frame_no").alias("start_frame"), F.max("frame_no").alias("end_frame"), *sums
    )


def merge_moments(parts: DataFrame, by: tuple[str, ...] = SHOT) -> DataFrame:
    """Moments of unions of disjoint parts (chunks, streams, coarser groups)."""
    sums = [F.sum(f"{k}_{a}_{c}").alias(f"{k}_{a}_{c}") for a in AREAS for c in CHANNELS for k in ("s", "q")]
    return parts.groupBy(*by).agg(
        F.sum("n").alias("n"), F.min("start_frame").alias("start_frame"), F.max("end_frame").alias("end_frame"), *sums
    )


def variance(area: str, channels: str = "sum") -> Column:
    """Sample variance of an area's sign, one division; a single frame does not vary."""
    n = F.col("n")

    def one(c: str) -> Column:
        s, q = F.col(f"s_{area}_{c}"), F.col(f"q_{area}_{c}")
        return F.when(n > 1, (n * q - s * s).cast("double") / (n * (n - 1))).otherwise(F.lit(0.0))

    if channels == "sum":
        total = sum((n * F.col(f"q_{area}_{c}") - F.col(f"s_{area}_{c}") * F.col(f"s_{area}_{c}") for c in CHANNELS), F.lit(0).cast("long"))
        return F.when(n > 1, total.cast("double") / (n * (n - 1))).otherwise(F.lit(0.0))
    return combine({c: one(c) for c in CHANNELS}, channels)


def sign_means(frames: DataFrame) -> DataFrame:
    m = moments(frames)
    return m.select(*SHOT, *[(F.col(f"s_{a}_{c}") / F.col("n")).alias(f"mean_{a}_{c}") for a in AREAS for c in CHANNELS])


def shot_variance(frames: DataFrame, channels: str = "sum") -> DataFrame:
    """video_id, shot_no, start_frame, end_frame, n_frames, var_ba, var_oa."""
    return variances(moments(frames), channels)


def variances(parts: DataFrame, channels: str = "sum") -> DataFrame:
    return parts.select(
        *SHOT, "start_frame", "end_frame", F.col("n").alias("n_frames"), variance("ba", channels).alias("var_ba"), variance("oa", channels).alias("var_oa")
    )


def motion_class(shots: DataFrame) -> DataFrame:
    """What the variances say: nothing moves, one of the areas, or both."""
    ba, oa = F.col("var_ba") > 0, F.col("var_oa") > 0
    kind = F.when(~ba & ~oa, "still").when(~ba, "fixed background").when(~oa, "fixed object").otherwise("both move")
    return shots.withColumn("motion", kind)


def shot_table(frames: DataFrame, channels: str = "sum") -> DataFrame:
    """shot_variance plus the lists of both signs in frame order."""
    lists = frames.groupBy(*SHOT).agg(F.array_sort(F.collect_list(F.struct("frame_no", "ba", "oa"))).alias("_f")).select(
        *SHOT, F.transform("_f", lambda x: x["ba"]).alias("signs_ba"), F.transform("_f", lambda x: x["oa"]).alias("signs_oa")
    )
    return shot_variance(frames, channels).join(lists, list(SHOT))
