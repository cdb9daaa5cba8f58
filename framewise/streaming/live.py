"""Live feeds: shots from a stream of signs, with state per video.

A frame opens a new shot if its background sign is not equal to the one before (the
first stage of the cascade at tolerance zero, all a feed of signs allows). State is
fixed in size: the open shot's moments and last sign, and the frames that wait for
the watermark so that late ones still fall into place.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from framewise.operators.state import shared_folder
from framewise.sources import tables

SHOTS = "video_id long, shot_no int, start_ts timestamp, end_ts timestamp, n_frames long, s_r long, q_r long"
STATE = "shot_no int, start_us long, end_us long, n_frames long, s_r long, q_r long, br int, bg int, bb int, waiting string"


def flat_signs(events: DataFrame) -> DataFrame:
    """video_id, event_id, ts (timestamp), br, bg, bb, fr."""
    signs = tables.event_signs(events)
    return signs.select("video_id", "event_id", F.col("ts").cast("timestamp").alias("ts"), *[F.col(f"ba.{c}").alias(f"b{c}") for c in "rgb"], F.col("oa.r").alias("fr"))


def _row(video: int, s: list) -> dict:
    return {
        "video_id": video, "shot_no": s[0], "start_ts": pd.Timestamp(s[1], unit="us"), "end_ts": pd.Timestamp(s[2], unit="us"),
        "n_frames": s[3], "s_r": s[4], "q_r": s[5],
    }


def _fold(video: int, open_shot: list | None, frames: list, out: list) -> list | None:
    """Frames (us, event_id, br, bg, bb, fr) in order into the open shot; closed shots go to ``out``."""
    for us, _, br, bg, bb, fr in frames:
        if open_shot is None:
            open_shot = [1, us, us, 1, fr, fr * fr, br, bg, bb]
        elif open_shot[6:9] == [br, bg, bb]:
            open_shot[2:6] = [us, open_shot[3] + 1, open_shot[4] + fr, open_shot[5] + fr * fr]
        else:
            out.append(_row(video, open_shot))
            open_shot = [open_shot[0] + 1, us, us, 1, fr, fr * fr, br, bg, bb]
    return open_shot


def shots_of_stream(signs: DataFrame, delay: str = "10 minutes", idle_ms: int = 24 * 3_600_000) -> DataFrame:
    """Closed shots of a feed, in append mode. Frames wait until the watermark passes them;
    those later than the watermark are dropped before they get here; duplicates by
    event_id go. A video idle for ``idle_ms`` of event time closes its shot."""
    def advance(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        (video,) = key
        video = int(video)
        held = state.get if state.exists else None
        open_shot = list(held[:9]) if held is not None and held[0] else None
        waiting = [tuple(x) for x in json.loads(held[9])] if held is not None else []
        out: list[dict] = []
        expired = state.hasTimedOut
        if not expired:
            for frame in batches:
                us = frame["ts"].astype("datetime64[us]").astype("int64")
                waiting += list(zip(us.tolist(), frame["event_id"].tolist(), frame["br"].tolist(), frame["bg"].tolist(), frame["bb"].tolist(), frame["fr"].tolist(), strict=True))
        mark = state.getCurrentWatermarkMs() * 1000
        waiting.sort()
        ready = [x for x in waiting if expired or x[0] < mark]
        waiting = waiting[len(ready) :]
        open_shot = _fold(video, open_shot, ready, out)
        if expired and open_shot is not None:
            out.append(_row(video, open_shot))
            state.remove()
        else:
            state.update(tuple(open_shot or [0] * 9) + (json.dumps(waiting),))
            last = max([open_shot[2] if open_shot else 0, *(x[0] for x in waiting)]) // 1000
            state.setTimeoutTimestamp(max(last + idle_ms, state.getCurrentWatermarkMs() + 1))
        if out:
            yield pd.DataFrame(out)

    fed = signs.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])
    return fed.groupBy("video_id").applyInPandasWithState(advance, SHOTS, STATE, "append", GroupStateTimeout.EventTimeTimeout)


def shots_of_batch(signs: DataFrame) -> DataFrame:
    """The same shots from a table: what the stream must give for an in-order, finite feed."""
    from pyspark.sql import Window

    w = Window.partitionBy("video_id").orderBy("ts", "event_id")
    colour = F.struct("br", "bg", "bb")
    cut = F.coalesce((colour != F.lag(colour).over(w)).cast("int"), F.lit(0))
    numbered = signs.withColumn("_c", cut).withColumn("shot_no", (F.sum("_c").over(w) + 1).cast("int"))
    return numbered.groupBy("video_id", "shot_no").agg(
        F.min("ts").alias("start_ts"), F.max("ts").alias("end_ts"), F.count("*").alias("n_frames"),
        F.sum("fr").cast("long").alias("s_r"), F.sum(F.col("fr").cast("long") * F.col("fr")).alias("q_r"),
    )


def replay(spark, sf_dir: str, files: int = 4, per_trigger: int | None = None) -> DataFrame:
    """The events table as a file stream, ``per_trigger`` files at a time (default: all).

    The files are a copy in the shared folder, closed by one far later event of a video
    of its own (id -1), which moves the watermark past all others.
    """
    path = f"{shared_folder(spark)}/feed-{uuid.uuid4().hex}"
    events = flat_signs(tables.load(spark, sf_dir, "events"))
    # files of equal spans of time, written one after the other: the source reads the oldest file first
    us = F.unix_micros("ts")
    low, high = events.agg(F.min(us), F.max(us)).first()
    part = F.floor((us - low) * files / (high - low + 1))
    for k in range(files):
        events.where(part == k).coalesce(1).write.mode("append").parquet(path)
    end = events.agg(F.max("ts").alias("t")).select(
        F.lit(-1).cast("long").alias("video_id"), F.lit(-1).cast("long").alias("event_id"), (F.col("t") + F.expr("INTERVAL 30 DAYS")).alias("ts"),
        *[F.lit(0).alias(c) for c in ("br", "bg", "bb", "fr")],
    )
    end.write.mode("append").parquet(path)
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", per_trigger or files + 1).parquet(path)


def run_to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there now and returns its output as a table."""
    spark = stream.sparkSession
    base = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    q = (
        stream.writeStream.format("parquet").outputMode(mode).option("path", f"{base}/out").option("checkpointLocation", f"{base}/checkpoint")
        .trigger(availableNow=True).start()
    )
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out")
