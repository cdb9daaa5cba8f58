"""The methods that the cascade, the tree and the variance index are compared with, in their public textbook forms."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from framewise.functions.signs import closer
from framewise.operators import relate
from framewise.operators.cuts import by_frame


def histogram(pixels: Column, bins: int = 16) -> Column:
    """Counts of levels per channel and bin, one array of 3 * bins, made inside the row."""
    width = 256 // bins
    flat = F.flatten(F.transform(pixels, lambda p: F.array(*[(F.floor(p[c] / width) + k * bins).cast("int") for k, c in enumerate("rgb")])))
    return F.transform(F.sequence(F.lit(0), F.lit(3 * bins - 1)), lambda b: F.size(F.filter(flat, lambda v: v == b)))


def difference(a: Column, b: Column) -> Column:
    """Sum of absolute differences of two histograms."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.abs(x - y)), F.lit(0), lambda acc, v: acc + v)


def histogram_gaps(frames: DataFrame, bins: int = 16) -> DataFrame:
    """video_id, frame_no, gap in percent of the largest possible difference, to the frame before."""
    h = frames.select("video_id", "frame_no", histogram(F.col("sig"), bins).alias("h"), F.size("sig").alias("n"))
    paired = h.withColumn("before", F.lag("h").over(by_frame())).where(F.col("before").isNotNull())
    return paired.select("video_id", "frame_no", (difference(F.col("h"), F.col("before")) * 100 / (6 * F.col("n"))).alias("gap"))


def histogram_cuts(frames: DataFrame, bins: int = 16, t_cut: float = 20.0, t_start: float = 10.0, t_accum: float = 40.0) -> DataFrame:
    """Three thresholds: a hard cut at ``t_cut``; runs of gaps from ``t_start`` up whose sum
    reaches ``t_accum`` are gradual cuts, reported at their first frame."""
    gaps = histogram_gaps(frames, bins)
    hard = gaps.where(F.col("gap") >= t_cut).select("video_id", "frame_no", F.lit("hard").alias("kind"))
    soft = gaps.where((F.col("gap") >= t_start) & (F.col("gap") < t_cut))
    island = F.col("frame_no") - F.row_number().over(by_frame())
    gradual = soft.withColumn("_island", island).groupBy("video_id", "_island").agg(F.min("frame_no").alias("frame_no"), F.sum("gap").alias("total"), F.count("*").alias("n"))
    gradual = gradual.where((F.col("total") >= t_accum) & (F.col("n") > 1)).select("video_id", "frame_no", F.lit("gradual").alias("kind"))
    return hard.union(gradual)


def edges(signature: Column, low: float, high: float) -> Column:
    """0/1 per position: the step to the next pixel is above ``high``, or above ``low`` beside one that is."""
    step = F.transform(
        F.sequence(F.lit(0), F.size(signature) - 2),
        lambda i: F.greatest(*[F.abs(F.get(signature, i + 1)[c] - F.get(signature, i)[c]) for c in "rgb"]),
    )
    strong = F.transform(step, lambda v: v > high)
    return F.transform(step, lambda v, i: ((v > high) | ((v > low) & (F.coalesce(F.get(strong, i - 1), F.lit(False)) | F.coalesce(F.get(strong, i + 1), F.lit(False))))).cast("int"))


def dilate(mask: Column, radius: int) -> Column:
    return F.transform(mask, lambda _, i: F.array_max(F.slice(mask, F.greatest(i - radius, F.lit(0)) + 1, F.lit(2 * radius + 1) + F.least(i - radius, F.lit(0)))))


def edge_change(frames: DataFrame, low: float = 120.0, high: float = 180.0, radius: int = 1) -> DataFrame:
    """video_id, frame_no, ecr: larger share of edges that enter or leave against the dilated other frame."""
    marked = frames.select("video_id", "frame_no", edges(F.col("sig"), low, high).alias("e"))
    marked = marked.select("*", dilate(F.col("e"), radius).alias("d"))
    paired = marked.withColumns({"pe": F.lag("e").over(by_frame()), "pd": F.lag("d").over(by_frame())}).where(F.col("pe").isNotNull())
    total = lambda m: F.aggregate(m, F.lit(0), lambda acc, v: acc + v)
    share = lambda own, other: F.when(total(own) == 0, F.lit(0.0)).otherwise(1 - total(F.zip_with(own, other, lambda x, y: x * y)) / total(own))
    return paired.select("video_id", "frame_no", F.greatest(share(F.col("e"), F.col("pd")), share(F.col("pe"), F.col("d"))).alias("ecr"))


def edge_change_cuts(
    frames: DataFrame, low: float = 120.0, high: float = 180.0, radius: int = 1, t_cut: float = 0.6, t_gradual: float = 0.5, min_length: int = 3
) -> DataFrame:
    """Six parameters: two edge thresholds, dilation radius, hard cut, gradual cut, its shortest length."""
    rates = edge_change(frames, low, high, radius)
    hard = rates.where(F.col("ecr") >= t_cut).select("video_id", "frame_no", F.lit("hard").alias("kind"))
    soft = rates.where((F.col("ecr") >= t_gradual) & (F.col("ecr") < t_cut))
    runs = soft.withColumn("_island", F.col("frame_no") - F.row_number().over(by_frame())).groupBy("video_id", "_island").agg(F.min("frame_no").alias("frame_no"), F.count("*").alias("n"))
    return hard.union(runs.where(F.col("n") >= min_length).select("video_id", "frame_no", F.lit("gradual").alias("kind")))


def pixel_cuts(frames: DataFrame, pix_tol: float = 10.0, changed: float = 0.5) -> DataFrame:
    """A cut where at least a share ``changed`` of aligned pixels differ by ``pix_tol`` percent or more."""
    paired = frames.withColumn("before", F.lag("sig").over(by_frame())).where(F.col("before").isNotNull())
    differ = F.size(F.filter(F.zip_with("before", "sig", lambda x, y: ~closer(x, y, pix_tol)), lambda v: v))
    return paired.where(differ >= F.lit(changed) * F.size("sig")).select("video_id", "frame_no")


def even_hierarchy(shots: DataFrame, fanout: int = 3, depth: int = 3) -> DataFrame:
    """Time alone: equal groups of consecutive shots, each split again. video_id, idx, level, part."""
    order = Window.partitionBy("video_id").orderBy("idx")
    levels = [F.struct(F.lit(d).alias("level"), F.ntile(fanout**d).over(order).alias("part")) for d in range(1, depth + 1)]
    return shots.select("video_id", "idx", F.array(*levels).alias("l")).select("video_id", "idx", F.explode("l").alias("x")).select("video_id", "idx", "x.*")


def adjacent_scenes(lists: DataFrame, tol: float = relate.TOLERANCE) -> DataFrame:
    """Neighbouring related shots merge, nothing else: video_id, idx, scene."""
    order = Window.partitionBy("video_id").orderBy("idx")
    paired = lists.withColumn("before", F.lag("signs").over(order))
    fresh = F.when(F.col("before").isNull() | ~relate.related(F.col("signs"), F.col("before"), tol), 1).otherwise(0)
    return paired.withColumn("_new", fresh).select("video_id", "idx", F.sum("_new").over(order).cast("int").alias("scene"))


def fixed_four_level(lists: DataFrame, tol: float = relate.TOLERANCE) -> DataFrame:
    """video, scene (neighbours merged), group (related shots of the video), shot: always four levels."""
    groups = relate.relation_groups(lists, tol).withColumnRenamed("label", "group_no")
    return adjacent_scenes(lists, tol).join(groups, ["video_id", "idx"])


def manual_hierarchy(shots: DataFrame, mapping: DataFrame) -> DataFrame:
    """Levels given by hand: mapping has video_id, unit, sequence, scene."""
    return shots.join(mapping, "video_id").select("unit", "sequence", "scene", "video_id", "shot_no")


def model_hierarchy(turns: DataFrame, opens: Column) -> DataFrame:
    """A model of the domain says which shots open a scene: video_id, idx, scene."""
    order = Window.partitionBy("video_id").orderBy("idx")
    return turns.select("video_id", "idx", F.greatest(F.lit(1), F.sum(opens.cast("int")).over(order)).cast("int").alias("scene"))


def skim(frames: DataFrame, every: int = 5) -> DataFrame:
    """Fast forward: every n-th frame."""
    return frames.where(F.pmod(F.col("frame_no") - 1, F.lit(every)) == 0)


def keyword_search(documents: DataFrame, terms: DataFrame) -> DataFrame:
    """doc_id, query_id, hits: distinct query words a document has. terms: query_id, text."""
    words = lambda c: F.array_distinct(F.filter(F.split(F.lower(F.coalesce(c, F.lit(""))), r"\s+"), lambda w: w != ""))
    d = documents.select("doc_id", F.explode(words(F.col("text"))).alias("word"))
    q = terms.select("query_id", F.explode(words(F.col("text"))).alias("word"))
    return d.join(q, "word").groupBy("query_id", "doc_id").agg(F.count("*").alias("hits"))


def keyframe_search(representatives: DataFrame, queries: DataFrame, k: int = 3) -> DataFrame:
    """Nearest representative frames by colour. representatives: video_id, shot_no, sign. queries: q_video, q_shot, q_sign.

    Compares each query with every shot: the cost the variance index avoids.
    """
    from framewise.functions.signs import max_gap

    pairs = representatives.join(queries).where(~((F.col("q_video") == F.col("video_id")) & (F.col("q_shot") == F.col("shot_no"))))
    order = Window.partitionBy("q_video", "q_shot").orderBy("gap", "video_id", "shot_no")
    return pairs.select("q_video", "q_shot", "video_id", "shot_no", max_gap(F.col("sign"), F.col("q_sign")).alias("gap")).withColumn(
        "rank", F.row_number().over(order)
    ).where(F.col("rank") <= k)


def mean_colour_search(means: DataFrame, queries: DataFrame, k: int = 3) -> DataFrame:
    """Nearest shots by mean background colour (whole levels). Columns as keyframe_search."""
    return keyframe_search(means, queries, k)


def histogram_search(histograms: DataFrame, queries: DataFrame, k: int = 3) -> DataFrame:
    """Nearest shots by colour distribution. histograms: video_id, shot_no, h. queries: q_video, q_shot, q_h."""
    pairs = histograms.join(queries).where(~((F.col("q_video") == F.col("video_id")) & (F.col("q_shot") == F.col("shot_no"))))
    order = Window.partitionBy("q_video", "q_shot").orderBy("gap", "video_id", "shot_no")
    return pairs.select("q_video", "q_shot", "video_id", "shot_no", difference(F.col("h"), F.col("q_h")).alias("gap")).withColumn(
        "rank", F.row_number().over(order)
    ).where(F.col("rank") <= k)


def largest_class(classes: DataFrame) -> DataFrame:
    """Floor for accuracy: always the most frequent class, the first of equals."""
    return classes.groupBy("class").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "class").limit(1)


def hashed_guess(rows: DataFrame, n_classes: int) -> DataFrame:
    """Another floor: a class number from a hash of the id, the same in every run."""
    return rows.withColumn("guess", F.pmod(F.conv(F.substring(F.md5(F.col("video_id").cast("string")), 1, 8), 16, 10).cast("long"), F.lit(n_classes)).cast("int"))
