"""Queries: streams, the SQL surface, formats, the data source."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from framewise.functions import sqlfuncs
from framewise.operators import relate
from framewise.operators.state import shared_folder
from framewise.plans import fragments as S
from framewise.plans.registry import query
from framewise.plans.retrieval import talk_index
from framewise.sources import tables
from framewise.streaming import live

_EVENT_SHOTS = f"""WITH {S.EVENTS}, c AS (SELECT *, coalesce((br <> lag(br) OVER w OR bg <> lag(bg) OVER w OR bb <> lag(bb) OVER w)::INT, 0) AS c FROM ef WINDOW w AS (PARTITION BY video_id ORDER BY ts, event_id)),
    n AS (SELECT *, (sum(c) OVER (PARTITION BY video_id ORDER BY ts, event_id) + 1)::INT AS shot_no FROM c)
    SELECT video_id, shot_no, count(*) AS n_frames, sum(fr)::BIGINT AS s_r, sum(fr * fr)::BIGINT AS q_r FROM n GROUP BY ALL"""


@query("w13_live_shots", _EVENT_SHOTS)
def w13(spark, sf_dir):
    """The whole events table as a stream with late order allowed: the shots of the batch."""
    shots = live.run_to_table(live.shots_of_stream(live.replay(spark, sf_dir)))
    return shots.where("video_id >= 0").select("video_id", "shot_no", "n_frames", "s_r", "q_r")


@query("x57_batch_shots", _EVENT_SHOTS)
def x57(spark, sf_dir):
    return live.shots_of_batch(live.flat_signs(tables.load(spark, sf_dir, "events"))).select("video_id", "shot_no", "n_frames", "s_r", "q_r")


@query("x58_late_and_duplicate", "SELECT count(*) AS events FROM events")
def x58(spark, sf_dir):
    """Every event delivered twice: duplicates within the watermark go."""
    stream = live.replay(spark, sf_dir)
    twice = stream.union(stream).withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"])
    return live.run_to_table(twice.where("video_id >= 0").select("event_id")).agg(F.count("*").alias("events"))


@query("x59_stream_static_join", "SELECT c_mktsegment AS segment, count(*) AS events FROM events JOIN customer ON c_custkey = user_id GROUP BY 1")
def x59(spark, sf_dir):
    stream = live.replay(spark, sf_dir).where("video_id >= 0")
    static = tables.load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("video_id"), F.col("c_mktsegment").alias("segment"))
    joined = live.run_to_table(stream.join(static, "video_id").select("segment", "event_id"))
    return joined.groupBy("segment").agg(F.count("*").alias("events"))


@query("x59_stream_stream_join", f"WITH {S.EVENTS} SELECT a.video_id, a.event_id AS first_event, b.event_id AS second_event FROM ef a JOIN ef b ON a.video_id = b.video_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL '10 minutes'")
def x59_two(spark, sf_dir):
    """Events of a user within ten minutes of each other: two streams, both with watermarks."""
    a = live.replay(spark, sf_dir).where("video_id >= 0").select("video_id", F.col("event_id").alias("first_event"), F.col("ts").alias("t1")).withWatermark("t1", "1 hour")
    b = live.replay(spark, sf_dir).where("video_id >= 0").select(F.col("video_id").alias("v"), F.col("event_id").alias("second_event"), F.col("ts").alias("t2")).withWatermark("t2", "1 hour")
    on = (F.col("video_id") == F.col("v")) & (F.col("t2") > F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr("INTERVAL 10 MINUTES"))
    return live.run_to_table(a.join(b, on).select("video_id", "first_event", "second_event", "t1", "t2")).select("video_id", "first_event", "second_event")


@query("x54_tumbling_stream", f"WITH {S.EVENTS} SELECT time_bucket(INTERVAL '1 hour', ts, TIMESTAMP '1970-01-01') AS hour, count(*) AS n, sum(fr)::BIGINT AS s FROM ef GROUP BY 1")
def x54_stream(spark, sf_dir):
    fed = live.replay(spark, sf_dir).withWatermark("ts", "1 hour")
    hours = fed.groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n"), F.sum("fr").alias("s"), F.min("video_id").alias("low"))
    out = live.run_to_table(hours.select(F.col("window.start").alias("hour"), "n", "s", "low"))
    return out.where("low >= 0").select(F.col("hour").cast("timestamp_ntz").alias("hour"), "n", "s")


@query("x60_sql_functions", "SELECT p_partkey, n, (SELECT s FROM (SELECT (2 ** (j + 1) - 3)::BIGINT AS s FROM range(1, 12) t(j)) ORDER BY abs(s - n), s DESC LIMIT 1) AS size FROM (SELECT p_partkey, 1 + floor(p_retailprice * 10)::BIGINT % 400 AS n FROM part)")
def x60(spark, sf_dir):
    """The nearest size from SQL, of every part's length."""
    sqlfuncs.register(spark)
    lengths = tables.load(spark, sf_dir, "part").select(F.col("p_partkey").cast("long").alias("p_partkey"), (1 + F.floor(F.col("p_retailprice") * 10) % 400).cast("long").alias("n"))
    lengths.createOrReplaceTempView("lengths_of_parts")
    return spark.sql("SELECT p_partkey, n, nearest_size(n) AS size FROM lengths_of_parts")


@query("x60_aggregate_longest_run", f"WITH {S.CONVERSATIONS}, {S.runs('cf')} SELECT video_id, shot_no, max(strength)::INT AS run FROM rn GROUP BY ALL")
def x60_agg(spark, sf_dir):
    from pyspark.sql import Window

    sqlfuncs.register(spark)
    w = Window.partitionBy("video_id", "shot_no").orderBy("frame_no")
    frames = tables.conversation_frames(spark, sf_dir).select("video_id", "shot_no", "frame_no", F.concat_ws("/", "ba.r", "ba.g", "ba.b").alias("sign"))
    # the aggregate sees rows in the order of the sort below it
    frames.withColumn("k", F.row_number().over(w)).createOrReplaceTempView("signs_in_order")
    return spark.sql("SELECT video_id, shot_no, longest_run(sign) AS run FROM signs_in_order GROUP BY video_id, shot_no")


@query("x60_table_function", f"WITH RECURSIVE {S.CONVERSATIONS}, {S.tree('cf')} SELECT video_id, idx, array_to_string(path, '>') AS path FROM tp")
def x60_udtf(spark, sf_dir):
    sqlfuncs.register(spark)
    lists = relate.sign_lists(tables.conversation_frames(spark, sf_dir))
    k = relate.latest_link(lists)
    texts = k.groupBy("video_id").agg(F.array_sort(F.collect_list(F.struct("idx", "link"))).alias("l")).select(
        "video_id", F.array_join(F.transform("l", lambda x: F.concat(x["idx"].cast("string"), F.lit(":"), F.coalesce(x["link"], F.lit(0)).cast("string"))), ",").alias("links")
    )
    sizes = lists.groupBy("video_id").agg(F.max("idx").alias("n")).join(texts, "video_id", "left").select("video_id", "n", F.coalesce("links", F.lit("")).alias("links"))
    sizes.createOrReplaceTempView("links_of_videos")
    return spark.sql("SELECT video_id, t.idx, array_join(t.path, '>') AS path FROM links_of_videos, LATERAL scene_tree(n, links) t")


@query("x61_format_round_trips", f"WITH {S.CONVERSATIONS}, {S.index('cf')} SELECT f AS format, video_id, shot_no, round(sd_ba, 6) AS sd_ba FROM ix, (VALUES ('csv'), ('json'), ('orc'), ('parquet')) t(f)")
def x61(spark, sf_dir):
    index = talk_index(spark, sf_dir).select("video_id", "shot_no", "sd_ba")
    base, out = f"{shared_folder(spark)}/formats-{uuid.uuid4().hex}", None
    for name in ("csv", "json", "orc", "parquet"):
        index.write.format(name).save(f"{base}/{name}")
        back = spark.read.format(name).schema(index.schema).load(f"{base}/{name}").select(F.lit(name).alias("format"), "video_id", "shot_no", F.round("sd_ba", 6).alias("sd_ba"))
        out = back if out is None else out.unionByName(back)
    return out


_SOURCE = """SELECT vec_id // 10 AS video_id, (vec_id % 10 + 1)::INT AS shot_no, f::INT AS at, least(255, greatest(0, floor(embedding[f + 1]::DOUBLE * 512 + 128)))::INT AS level
    FROM embeddings, range(0, 11) g(f) WHERE f < 3 + vec_id * 7 % 8"""


def _stored(spark, sf_dir):
    """The embeddings as files that the data source reads; their folder and number."""
    from framewise.sources.datasource import FrameSource, store

    spark.dataSource.register(FrameSource)
    path = f"{shared_folder(spark)}/vectors-{uuid.uuid4().hex}"
    return path, len(store(tables.load(spark, sf_dir, "embeddings"), path))


@query("x62_data_source", _SOURCE)
def x62(spark, sf_dir):
    path, _ = _stored(spark, sf_dir)
    return spark.read.format("framewise").option("path", path).load()


@query("x62_data_source_stream", _SOURCE)
def x62_stream(spark, sf_dir):
    path, files = _stored(spark, sf_dir)
    return live.run_to_table(spark.readStream.format("framewise").option("path", path).option("filesPerTrigger", max(files, 1)).load())


@query("x64_moments_of_stream", _EVENT_SHOTS.replace("SELECT video_id, shot_no, count(*) AS n_frames", "SELECT video_id, count(*) AS n_frames").replace("GROUP BY ALL", "GROUP BY video_id"))
def x64(spark, sf_dir):
    """Moments of whole videos from the closed shots of a stream: they add up."""
    shots = live.run_to_table(live.shots_of_stream(live.replay(spark, sf_dir))).where("video_id >= 0")
    return shots.groupBy("video_id").agg(F.sum("n_frames").alias("n_frames"), F.sum("s_r").alias("s_r"), F.sum("q_r").alias("q_r"))


