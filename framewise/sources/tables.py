"""Reads of the given tables and their views as frame sequences.

Every adapter works in whole numbers, so any engine gives the same frames.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from framewise.functions import pyramid

#: Order of shots in the ten-shot example: equal numbers share a background.
TEN_SHOTS = (0, 1, 0, 1, 2, 0, 2, 3, 3, 3)
STRIP = 29
#: Frames of a text that one Arrow batch holds.
GRIDS_AT_ONCE = 1024


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _md5_byte(text: Column, k: int) -> Column:
    return F.conv(F.substring(F.md5(text), 2 * k + 1, 2), 16, 10).cast("int")


def token_signs(token: Column) -> tuple[Column, Column]:
    """Background and object sign of a word: six bytes of its digest."""
    ba, oa = (F.struct(*[_md5_byte(token, base + i).alias(c) for i, c in enumerate("rgb")]) for base in (0, 3))
    return ba, oa


def word_frames(df: DataFrame, video: Column, shot: Column, text: Column) -> DataFrame:
    """Every word a frame, every row a shot: video_id, shot_no, frame_no (from 1 in the video), ba, oa.

    Null and blank texts have no frames.
    """
    words = F.filter(F.split(text, r"\s+"), lambda w: w != "")
    tokens = df.select(video.cast("long").alias("video_id"), shot.cast("int").alias("shot_no"), F.posexplode(words).alias("at", "word"))
    order = Window.partitionBy("video_id").orderBy("shot_no", "at")
    ba, oa = token_signs(F.col("word"))
    return tokens.select("video_id", "shot_no", F.row_number().over(order).alias("frame_no"), ba.alias("ba"), oa.alias("oa"))


def conversation_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turns are shots."""
    return word_frames(load(spark, sf_dir, "conversations"), F.col("conv_id"), F.col("turn") + 1, F.col("text"))


def document_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines are shots, numbered from 1; blank lines have no frames."""
    lines = load(spark, sf_dir, "documents").select("doc_id", F.posexplode(F.split("text", "\n")).alias("line", "text"))
    return word_frames(lines, F.col("doc_id"), F.col("line") + 1, F.col("text"))


def event_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of a user in time: video_id, frame_no, ts, ba (from the type), oa (from value and k)."""
    events = load(spark, sf_dir, "events")
    return event_signs(events).withColumn(
        "frame_no", F.row_number().over(Window.partitionBy("video_id").orderBy("ts", "event_id"))
    )


def event_signs(events: DataFrame) -> DataFrame:
    ba, _ = token_signs(F.col("event_type"))
    k = F.get_json_object("props", "$.k").cast("int")
    oa = F.struct(
        F.least(F.lit(255), F.floor(F.col("value") * 255 / 500)).cast("int").alias("r"),
        F.floor(k * 255 / 100).cast("int").alias("g"),
        F.lit(0).alias("b"),
    )
    return events.select(F.col("user_id").cast("long").alias("video_id"), "event_id", "ts", ba.alias("ba"), oa.alias("oa"))


def line_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order lines of a supplier: quarters are shots, ordered by all columns."""
    lines = load(spark, sf_dir, "lineitem")
    quarter = (F.year("l_shipdate") * 4 + F.quarter("l_shipdate")).cast("int")
    level = lambda c: F.least(F.lit(255), F.greatest(F.lit(0), F.floor(c))).cast("int")
    ba = F.struct(
        level(F.col("l_quantity") * 5).alias("r"), level(F.round(F.col("l_discount") * 100) * 25).alias("g"), level(F.round(F.col("l_tax") * 100) * 30).alias("b")
    )
    oa = F.struct(level(F.col("l_extendedprice") / 412).alias("r"), F.lit(0).alias("g"), F.lit(0).alias("b"))
    rows = lines.select(F.col("l_suppkey").cast("long").alias("video_id"), quarter.alias("q"), "l_shipdate", "l_orderkey", "l_linenumber", ba.alias("ba"), oa.alias("oa"))
    by_video = Window.partitionBy("video_id")
    order = by_video.orderBy("q", "l_shipdate", "l_orderkey", "l_linenumber", "ba", "oa")
    return rows.select(
        "video_id", F.dense_rank().over(by_video.orderBy("q")).alias("shot_no"), F.row_number().over(order).alias("frame_no"), "ba", "oa"
    )


def strip_frames(spark: SparkSession, sf_dir: str, pattern: str = "distinct", flash: bool = False, scale: int = 512, fade: bool = False) -> DataFrame:
    """Videos of ten shots over planted backgrounds, ten embeddings a video.

    Columns video_id, shot_no (1..10, the truth), frame_no, sig (29 pixels), ba, oa,
    pan. Every shot pans over its vector by (label mod 3) positions a frame. ``flash``
    brightens the third frame of every fourth shot, a decoy. ``fade`` makes every other
    transition gradual: the last three frames of a shot blend into the next one's vector;
    column change then numbers the frames of a transition by the shot it leads to.
    """
    vectors = load(spark, sf_dir, "embeddings").select("vec_id", "label", F.col("embedding").alias("e"))
    if pattern == "distinct":
        shots = vectors.select((F.floor(F.col("vec_id") / 10)).cast("long").alias("video_id"), (F.col("vec_id") % 10).cast("int").alias("slot"), "vec_id", "label", "e")
    elif pattern == "fig5":
        bases = max(TEN_SHOTS) + 1  # every vector is a background, so many of them a video
        slots = F.posexplode(F.array(*[F.lit(s) for s in TEN_SHOTS])).alias("slot", "base")
        videos = vectors.select(F.floor(F.col("vec_id") / bases).cast("long").alias("video_id")).distinct().select("video_id", slots)
        shots = videos.join(vectors, F.col("video_id") * bases + F.col("base") == F.col("vec_id")).select(
            "video_id", "slot", (F.col("video_id") * 10 + F.col("slot")).alias("vec_id"), "label", "e"
        )
    else:
        raise ValueError(f"unknown pattern {pattern!r}")
    levels = F.transform("e", lambda x: F.least(F.lit(255), F.greatest(F.lit(0), F.floor(x.cast("double") * scale + 128))).cast("int"))
    count = (3 + (F.col("vec_id") * 7) % 8).cast("int")
    shots = shots.select("video_id", "slot", (F.col("label") % 3).cast("int").alias("pan"), levels.alias("q"), count.alias("n"))
    extra = []
    if fade:
        following = F.lead("q").over(Window.partitionBy("video_id").orderBy("slot"))
        shots = shots.withColumn("into", F.when(F.col("slot") % 2 == 0, following))
        extra = ["n", "into"]
    shots = shots.select("video_id", "slot", "pan", "q", *extra, F.explode(F.sequence(F.lit(0), F.col("n") - 1)).alias("f"))
    change = []
    if fade:
        step = F.when(F.col("into").isNotNull(), F.greatest(F.col("f") - F.col("n") + 4, F.lit(0))).otherwise(F.lit(0))
        blend = F.zip_with("q", "into", lambda x, y: F.call_function("div", x * (4 - F.col("step")) + y * F.col("step"), F.lit(4)).cast("int"))
        shots = shots.withColumn("step", step).withColumn("q", F.when(F.col("step") > 0, blend).otherwise(F.col("q")))
        shots = shots.withColumn("change", F.when(F.col("step") > 0, F.col("slot") + 2).when((F.col("f") == 0) & (F.col("slot") > 0), F.col("slot") + 1).cast("int"))
        change = ["change"]
    boost = F.when((F.col("f") == 2) & (F.col("slot") % 4 == 3), 100).otherwise(0) if flash else F.lit(0)
    q = lambda i: F.least(F.lit(255), F.get("q", F.pmod(i, F.lit(64))) + boost)
    sig = F.transform(
        F.sequence(F.lit(0), F.lit(STRIP - 1)),
        lambda i: F.struct(*[q(i + F.col("f") * F.col("pan") + d).alias(c) for c, d in zip("rgb", (0, 21, 42), strict=True)]),
    )
    oa = F.struct(*[F.get("q", F.col("f") + d).alias(c) for c, d in zip("rgb", (0, 21, 42), strict=True)])
    order = Window.partitionBy("video_id").orderBy("slot", "f")
    cut = shots.select("video_id", (F.col("slot") + 1).alias("shot_no"), "f", "slot", "pan", *change, sig.alias("sig"), oa.alias("oa"))
    return cut.select(
        "video_id", "shot_no", F.row_number().over(order).alias("frame_no"), "sig", pyramid.sign_of(F.col("sig"), STRIP).alias("ba"), "oa", "pan", *change
    )


def text_pixels(codes: np.ndarray) -> np.ndarray:
    """A pixel a character, r, g and b packed."""
    p = codes.astype(np.int64)
    return (p % 256 << 16 | (5 * p + 7) % 256 << 8 | (11 * p + 3) % 256).astype(np.int32)


def grid_frames(df: DataFrame, video: Column, text: Column, rows: int, cols: int) -> DataFrame:
    """Text chopped into rows x cols characters, a character a pixel: video_id, frame_no from 1, rows, cols, pix.

    The whole text serves: its last frame is padded with spaces. Null and empty texts are
    one blank frame. A text is decoded once and leaves in batches of few frames.
    """
    area = rows * cols

    def batch_of(videos: list[int], numbers: list[int], pixels: list[np.ndarray]) -> pa.RecordBatch:
        flat = np.concatenate(pixels)
        ends = np.arange(0, len(flat) + 1, area, dtype=np.int32)
        n = len(ends) - 1
        frames = [pa.array(videos, pa.int64()), pa.array(numbers, pa.int32()), *(pa.array(np.full(n, k, np.int32)) for k in (rows, cols))]
        return pa.RecordBatch.from_arrays([*frames, pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))], ["video_id", "frame_no", "rows", "cols", "pix"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        videos: list[int] = []
        numbers: list[int] = []
        pixels: list[np.ndarray] = []
        for batch in batches:
            for video_id, t in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                codes = np.frombuffer((t.as_py() or "").encode("utf-32-le", "surrogatepass"), np.uint32)
                n = max(1, -(-len(codes) // area))
                for first in range(0, n, GRIDS_AT_ONCE):
                    part = codes[first * area : (first + GRIDS_AT_ONCE) * area]
                    many = min(n - first, GRIDS_AT_ONCE)
                    pixels.append(text_pixels(np.concatenate([part, np.full(many * area - len(part), 32, np.uint32)])))
                    videos += [video_id] * many
                    numbers += range(first + 1, first + many + 1)
                    if len(videos) >= GRIDS_AT_ONCE:
                        yield batch_of(videos, numbers, pixels)
                        videos, numbers, pixels = [], [], []
        if videos:
            yield batch_of(videos, numbers, pixels)

    return df.select(video.cast("long"), text.cast("string")).mapInArrow(run, "video_id long, frame_no int, rows int, cols int, pix array<int>")


def picture_frames(spark: SparkSession, sf_dir: str, rows: int = 120, cols: int = 160, scale: int = 512) -> DataFrame:
    """The videos of strip_frames as whole pictures: video_id, frame_no, rows, cols, pix.

    The rim shows the shot's vector along the way from bottom left over the top to bottom
    right, smoothly, panning by (label mod 3) of its 29 colours a frame; in the middle an
    object of stripes moves down, a row a frame. A row grows a hundredfold here, so the rows
    are dealt out first.
    """
    strips = strip_frames(spark, sf_dir, scale=scale).select("video_id", "frame_no", "sig", F.col("oa.r").alias("tone"))
    strips = strips.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "video_id", "frame_no")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        y, x = (v.reshape(-1) for v in np.mgrid[0:rows, 0:cols])
        inside = (y >= rows // 3) & (y < rows - rows // 4) & (x >= cols // 3) & (x < cols - cols // 3)
        rim = max(1, cols // 10)
        length = 2 * (rows - rim) + cols
        way = np.where(y < rim, rows - rim + x, np.where(x < rim, rows - 1 - y, (rows - 2 * rim + cols + y).clip(0, length - 1)))
        first, rest = way * (STRIP - 1) // length, way * (STRIP - 1) % length
        for batch in batches:
            for at in range(0, batch.num_rows, 16):
                part = batch.slice(at, 16)
                n = part.num_rows
                levels = part.column("sig").flatten()
                number, tone = (part.column(c).to_numpy().astype(np.int64)[:, None] for c in ("frame_no", "tone"))
                front = (tone + 3 * (y + number)) % 256
                pix = np.zeros((n, rows * cols), np.int64)
                for c, shift in enumerate((16, 8, 0)):
                    line = levels.field(c).to_numpy().astype(np.int64).reshape(n, STRIP)
                    back = (line[:, first] * (length - rest) + line[:, first + 1] * rest) // length
                    pix |= np.where(inside, 255 - front if c == 1 else front, back) << shift
                sizes = [pa.array(np.full(n, k, np.int32)) for k in (rows, cols)]
                ends = np.arange(0, (n + 1) * rows * cols, rows * cols, dtype=np.int32)
                lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(pix.reshape(-1).astype(np.int32)))
                yield pa.RecordBatch.from_arrays([part.column("video_id"), part.column("frame_no"), *sizes, lists], ["video_id", "frame_no", "rows", "cols", "pix"])

    return strips.mapInArrow(run, "video_id long, frame_no int, rows int, cols int, pix array<int>")


def document_grids(spark: SparkSession, sf_dir: str, rows: int = 9, cols: int = 12) -> DataFrame:
    return grid_frames(load(spark, sf_dir, "documents"), F.col("doc_id"), F.col("text"), rows, cols)


def page_grids(spark: SparkSession, sf_dir: str, rows: int = 24, cols: int = 32) -> DataFrame:
    return grid_frames(load(spark, sf_dir, "pages"), F.col("page_id"), F.col("html"), rows, cols)


def truth_cuts(frames: DataFrame) -> DataFrame:
    """First frames of all planted shots but the first: video_id, frame_no."""
    return frames.groupBy("video_id", "shot_no").agg(F.min("frame_no").alias("frame_no")).where("shot_no > 1").select("video_id", "frame_no")


def document_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """video_id, class: language and source."""
    return load(spark, sf_dir, "documents").select(
        F.col("doc_id").cast("long").alias("video_id"), F.concat_ws("/", F.coalesce("lang", F.lit("?")), F.coalesce("source", F.lit("?"))).alias("class")
    )


def supplier_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """video_id, class (region/nation) and its parts."""
    s, n, r = (load(spark, sf_dir, t) for t in ("supplier", "nation", "region"))
    return s.join(n, s.s_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey).select(
        F.col("s_suppkey").cast("long").alias("video_id"), F.concat_ws("/", "r_name", "n_name").alias("class"), "r_name", "n_name", "s_name"
    )
