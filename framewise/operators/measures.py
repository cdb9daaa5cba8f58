"""Accuracy and cost measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def match_cuts(truth: DataFrame, reported: DataFrame, tolerance: int = 0) -> DataFrame:
    """Pairs of a true and a reported cut at most ``tolerance`` frames apart, one to one.

    Both: video_id, frame_no. Mutual nearest pairs first; with tolerance 0 an equi join.
    """
    t, r = truth.select("video_id", F.col("frame_no").alias("true_frame")), reported.select("video_id", F.col("frame_no").alias("found_frame"))
    if tolerance == 0:
        return t.join(r, (t.video_id == r.video_id) & (t.true_frame == r.found_frame)).select(t.video_id, "true_frame", "found_frame")
    # a true cut asks only the frames around it: an equi join on the frame
    asked = t.withColumn("found_frame", F.explode(F.sequence(F.col("true_frame") - tolerance, F.col("true_frame") + tolerance)))
    near = asked.join(r, ["video_id", "found_frame"]).withColumn("gap", F.abs(F.col("true_frame") - F.col("found_frame")))
    by_true = Window.partitionBy("video_id", "true_frame").orderBy("gap", "found_frame")
    by_found = Window.partitionBy("video_id", "found_frame").orderBy("gap", "true_frame")
    ranked = near.withColumns({"_t": F.row_number().over(by_true), "_f": F.row_number().over(by_found)})
    return ranked.where("_t = 1 AND _f = 1").select("video_id", "true_frame", "found_frame")


def cut_counts(truth: DataFrame, reported: DataFrame, tolerance: int = 0) -> DataFrame:
    """Per video: true, reported and correct cuts."""
    count = lambda df, name: df.groupBy("video_id").agg(F.count("*").alias(name))
    parts = count(truth, "n_true").join(count(reported, "n_reported"), "video_id", "full_outer").join(
        count(match_cuts(truth, reported, tolerance), "n_correct"), "video_id", "left"
    )
    return parts.select("video_id", *[F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in ("n_true", "n_reported", "n_correct")])


def rates(counts: DataFrame, *by: str) -> DataFrame:
    """Recall, precision and F1 from summed counts; null where there is nothing to divide by."""
    sums = counts.groupBy(*by).agg(*[F.sum(c).alias(c) for c in ("n_true", "n_reported", "n_correct")]) if by else counts.agg(
        *[F.sum(c).alias(c) for c in ("n_true", "n_reported", "n_correct")]
    )
    return with_rates(sums)


def with_rates(sums: DataFrame) -> DataFrame:
    over = lambda a, b: F.when(F.col(b) > 0, F.col(a) / F.col(b))
    f1 = F.when(F.col("n_true") + F.col("n_reported") > 0, 2 * F.col("n_correct") / (F.col("n_true") + F.col("n_reported")))
    return sums.withColumns({"recall": over("n_correct", "n_true"), "precision": over("n_correct", "n_reported"), "f1": f1})


def by_category(counts: DataFrame, category) -> DataFrame:
    """Rollup of category and video with micro rates; ``depth`` 0 is the total, 1 a category, 2 a video."""
    rolled = counts.withColumn("category", category).rollup("category", "video_id").agg(
        (2 - F.grouping("category") - F.grouping("video_id")).cast("int").alias("depth"), *[F.sum(c).alias(c) for c in ("n_true", "n_reported", "n_correct")]
    )
    return with_rates(rolled)


def macro(counts: DataFrame) -> DataFrame:
    """Unweighted means over videos, beside the rates of the sums."""
    per_video = with_rates(counts).agg(F.avg("recall").alias("macro_recall"), F.avg("precision").alias("macro_precision"))
    return per_video.crossJoin(rates(counts).select(F.col("recall").alias("micro_recall"), F.col("precision").alias("micro_precision")))


def sensitivity(by_threshold: DataFrame) -> DataFrame:
    """How far accuracy moves over a grid: columns method, recall, precision per grid point."""
    return by_threshold.groupBy("method").agg(
        F.count("*").alias("points"), *[f(c).alias(f"{n}_{c}") for c in ("recall", "precision") for n, f in (("min", F.min), ("max", F.max))],
        (F.max("recall") - F.min("recall")).alias("spread_recall"), (F.max("precision") - F.min("precision")).alias("spread_precision"),
    )


def same_class_share(neighbours: DataFrame, classes: DataFrame) -> DataFrame:
    """Share of retrieved shots whose video has the query video's class. classes: video_id, class."""
    q = classes.select(F.col("video_id").alias("q_video"), F.col("class").alias("q_class"))
    rows = neighbours.join(classes.select("video_id", "class"), "video_id").join(q, "q_video")
    return rows.agg(F.count("*").alias("retrieved"), F.sum((F.col("class") == F.col("q_class")).cast("long")).alias("same"),
                    F.avg((F.col("class") == F.col("q_class")).cast("double")).alias("share"))


def joined_below_root(paths: DataFrame, groups: DataFrame) -> DataFrame:
    """Tree quality on planted groups: of all pairs of shots of one group, the share that
    meet below the root. groups: video_id, idx, label."""
    g = paths.join(groups, ["video_id", "idx"])
    a, b = g.alias("a"), g.alias("b")
    pairs = a.join(b, (F.col("a.video_id") == F.col("b.video_id")) & (F.col("a.label") == F.col("b.label")) & (F.col("a.idx") < F.col("b.idx")))
    inner = lambda p: F.slice(p, 2, F.greatest(F.size(p) - 2, F.lit(0)))
    return pairs.agg(F.count("*").alias("pairs"), F.sum(F.arrays_overlap(inner(F.col("a.path")), inner(F.col("b.path"))).cast("long")).alias("joined"))


def compression(frames: int, rows: int, cols: int, length: int, shots: int) -> dict[str, float]:
    """Bytes of pixels, signatures, signs and index rows, and their ratios."""
    pixels, signatures, signs, index = frames * rows * cols * 3, frames * length * 3, frames * 6, shots * 60
    return {"pixels": pixels, "signatures": signatures, "signs": signs, "index": index, "pixels_per_signature": pixels / signatures, "pixels_per_sign": pixels / signs}
