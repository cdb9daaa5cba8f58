"""Queries: the relational operators around the methods, each on frames, shots or the index."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from framewise.operators import baselines, cuts, features, relate, scenetree, search
from framewise.operators.state import checkpointed
from framewise.plans import fragments as S
from framewise.plans.frames import reported
from framewise.plans.registry import query
from framewise.plans.retrieval import LIX, PAIRS, TIX, _examples, line_index, talk_index
from framewise.sources import tables

KEY = ("video_id", "shot_no")


def _strip(spark, sf_dir, flash=True):
    return tables.strip_frames(spark, sf_dir, flash=flash)


@query("x1_scan_pruned", f"WITH {S.strips()} SELECT video_id, frame_no, br, bg, bb FROM sf WHERE pan > 0 AND bg BETWEEN 120 AND 140")
def x1(spark, sf_dir):
    f = tables.strip_frames(spark, sf_dir).where("pan > 0 AND ba.g BETWEEN 120 AND 140")
    return f.select("video_id", "frame_no", *[F.col(f"ba.{c}").alias(f"b{c}") for c in "rgb"])


@query(
    "x2_predicates",
    """SELECT doc_id, CASE WHEN n_chars < 1000 THEN 'short' WHEN n_chars < 5000 THEN 'medium' ELSE 'long' END AS length_class FROM documents
    WHERE lang IN ('en', 'de') AND n_chars BETWEEN 100 AND 20000 AND source LIKE 'src1%' AND regexp_matches(text, '[0-9]') AND text IS NOT NULL""",
)
def x2(spark, sf_dir):
    d = tables.load(spark, sf_dir, "documents")
    kept = d.where(d.lang.isin("en", "de") & d.n_chars.between(100, 20000) & d.source.like("src1%") & d.text.rlike("[0-9]") & d.text.isNotNull())
    return kept.select("doc_id", F.when(d.n_chars < 1000, "short").when(d.n_chars < 5000, "medium").otherwise("long").alias("length_class"))


@query("x3_nested_fields", f"WITH {S.CONVERSATIONS} SELECT video_id, shot_no, frame_no, br - fr AS r_gap, bg AS g FROM cf")
def x3(spark, sf_dir):
    f = tables.conversation_frames(spark, sf_dir).select("video_id", "shot_no", "frame_no", F.struct("ba", "oa").alias("signs"))
    return f.select(*KEY, "frame_no", (F.col("signs.ba.r") - F.col("signs.oa.r")).alias("r_gap"), F.col("signs").getField("ba").getField("g").alias("g"))


@query("x4_class_join", f"WITH {LIX} SELECT video_id, shot_no, r_name || '/' || n_name AS class FROM ix JOIN supplier ON s_suppkey = video_id JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey")
def x4(spark, sf_dir):
    """Shots with their class; nations and regions are of fixed size, the planner broadcasts what it finds small."""
    shots = features.shot_variance(tables.line_frames(spark, sf_dir))
    return shots.join(tables.supplier_classes(spark, sf_dir), "video_id").select(*KEY, "class")


@query("x5_merge_join", f"WITH {S.CONVERSATIONS}, s AS (SELECT video_id, shot_no, min(frame_no) AS start_frame FROM cf GROUP BY ALL) SELECT c.video_id, c.frame_no, c.frame_no - s.start_frame AS at FROM cf c JOIN s ON c.video_id = s.video_id AND c.shot_no = s.shot_no")
def x5(spark, sf_dir):
    f = tables.conversation_frames(spark, sf_dir)
    return f.join(cuts.shots_of(f).hint("merge"), list(KEY)).select("video_id", "frame_no", (F.col("frame_no") - F.col("start_frame")).alias("at"))


@query("x6_hash_join", "SELECT o_orderpriority AS priority, count(*) AS lines, sum(l_quantity)::BIGINT AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def x6(spark, sf_dir):
    lines, orders = tables.load(spark, sf_dir, "lineitem"), tables.load(spark, sf_dir, "orders")
    j = lines.join(orders.hint("shuffle_hash"), lines.l_orderkey == orders.o_orderkey)
    return j.groupBy(F.col("o_orderpriority").alias("priority")).agg(F.count("*").alias("lines"), F.sum("l_quantity").cast("long").alias("quantity"))


_CUTS = f"{S.strips(True)}, {S.verdicts()}"
_SPANS = "sn AS (SELECT f.video_id, f.frame_no, f.shot_no AS true_no, (sum(coalesce(c.is_cut, false)::INT) OVER (PARTITION BY f.video_id ORDER BY f.frame_no) + 1)::INT AS shot_no FROM sf f LEFT JOIN cv c ON f.video_id = c.video_id AND f.frame_no = c.frame_no), sp AS (SELECT video_id, shot_no, min(frame_no) AS a, max(frame_no) AS b FROM sn GROUP BY ALL), tp AS (SELECT video_id, true_no, min(frame_no) AS a, max(frame_no) AS b FROM sn GROUP BY ALL)"


@query("x7_range_join", f"WITH {_CUTS}, {_SPANS} SELECT f.video_id, f.frame_no, s.shot_no FROM sf f JOIN sp s ON f.video_id = s.video_id AND f.frame_no BETWEEN s.a AND s.b")
def x7(spark, sf_dir):
    """Frames inside the interval of a shot: intervals are cut into cells of 16 frames, so the join is an equi join on video and cell."""
    frames = _strip(spark, sf_dir)
    shots = cuts.shots_of(cuts.segment(frames))
    cell = lambda c: F.floor(F.col(c) / 16)
    spans = shots.withColumn("cell", F.explode(F.sequence(cell("start_frame"), cell("end_frame"))))
    j = frames.withColumn("cell", cell("frame_no")).select("video_id", "frame_no", "cell").join(spans, ["video_id", "cell"])
    return j.where(F.col("frame_no").between(F.col("start_frame"), F.col("end_frame"))).select("video_id", "frame_no", "shot_no")


@query("x8_overlap_join", f"WITH {_CUTS}, {_SPANS} SELECT s.video_id, s.shot_no, t.true_no, least(s.b, t.b) - greatest(s.a, t.a) + 1 AS overlap FROM sp s JOIN tp t ON s.video_id = t.video_id AND s.a <= t.b AND t.a <= s.b")
def x8(spark, sf_dir):
    frames = _strip(spark, sf_dir)
    found = cuts.shots_of(cuts.segment(frames)).select("video_id", "shot_no", F.col("start_frame").alias("a"), F.col("end_frame").alias("b"))
    true = cuts.shots_of(frames).select("video_id", F.col("shot_no").alias("true_no"), F.col("start_frame").alias("c"), F.col("end_frame").alias("d"))
    j = found.join(true, "video_id").where("a <= d AND c <= b")
    return j.select("video_id", "shot_no", "true_no", (F.least("b", "d") - F.greatest("a", "c") + 1).alias("overlap"))


@query("x9_as_of_join", "SELECT o.o_orderkey AS order_key, e.event_id FROM orders o ASOF LEFT JOIN (SELECT DISTINCT ON (user_id, ts) * FROM events ORDER BY user_id, ts, event_id DESC) e ON o.o_custkey % 150 = e.user_id AND o.o_orderdate >= e.ts")
def x9(spark, sf_dir):
    """Each order with the latest earlier event of its user: both in one ordered stream, the last event carried on."""
    o = tables.load(spark, sf_dir, "orders").select((F.col("o_custkey") % 150).alias("u"), F.col("o_orderdate").alias("t"), F.lit(1).alias("is_order"), "o_orderkey", F.lit(None).cast("long").alias("event_id"))
    e = tables.load(spark, sf_dir, "events").select(F.col("user_id").alias("u"), F.col("ts").alias("t"), F.lit(0).alias("is_order"), F.lit(None).cast("long").alias("o_orderkey"), "event_id")
    w = Window.partitionBy("u").orderBy("t", "is_order", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    both = o.unionByName(e).withColumn("last", F.last("event_id", ignorenulls=True).over(w))
    return both.where("is_order = 1").select(F.col("o_orderkey").alias("order_key"), F.col("last").alias("event_id"))


_KEYS = ("q_video", "q_shot", "video_id", "shot_no")


@query("x10_nested_loop_join", f"WITH {TIX}, {PAIRS} SELECT q_video, q_shot, video_id, shot_no FROM pr WHERE dx <= 1 AND dy <= 1")
def x10(spark, sf_dir):
    """The tolerance search without cells, for comparison of plans."""
    index = talk_index(spark, sf_dir)
    return search.search_plain(index, search.query_frame(_examples(index))).where(search.not_itself()).select(*_KEYS)


_ALL = "pa AS (SELECT DISTINCT q.video_id, q.shot_no FROM ix x JOIN ix q ON NOT (x.video_id = q.video_id AND x.shot_no = q.shot_no) AND abs(x.diff - q.diff) <= 1 AND abs(x.sd_ba - q.sd_ba) <= 1)"


@query("x11_semi_join", f"WITH {TIX}, {_ALL} SELECT video_id, shot_no FROM pa")
def x11(spark, sf_dir):
    index = talk_index(spark, sf_dir)
    found = search.similar_shots(index, index).select(F.col("q_video").alias("video_id"), F.col("q_shot").alias("shot_no"))
    return index.join(found, list(KEY), "left_semi").select(*KEY)


_TRUE = "tr AS (SELECT video_id, min(frame_no) AS frame_no FROM sf WHERE shot_no > 1 GROUP BY video_id, shot_no), ho AS (SELECT video_id, frame_no FROM cv_1 WHERE 29 - equal >= 0.5 * 29), rc AS (SELECT video_id, frame_no FROM cv WHERE is_cut)"


def _both(spark, sf_dir):
    frames = _strip(spark, sf_dir)
    return tables.truth_cuts(frames), reported(cuts.detect_cuts(frames)), baselines.pixel_cuts(frames)


@query("x12_anti_join", f"WITH {_CUTS}, {_TRUE} SELECT video_id, frame_no, 'false' AS kind FROM rc ANTI JOIN tr USING (video_id, frame_no) UNION ALL SELECT video_id, frame_no, 'missed' FROM tr ANTI JOIN rc USING (video_id, frame_no)")
def x12(spark, sf_dir):
    truth, found, _ = _both(spark, sf_dir)
    on = ["video_id", "frame_no"]
    return found.join(truth, on, "left_anti").withColumn("kind", F.lit("false")).unionByName(truth.join(found, on, "left_anti").withColumn("kind", F.lit("missed")))


@query("x13_full_outer_join", f"WITH {_CUTS}, {_TRUE} SELECT coalesce(a.video_id, b.video_id) AS video_id, coalesce(a.frame_no, b.frame_no) AS frame_no, a.frame_no IS NOT NULL AS by_cascade, b.frame_no IS NOT NULL AS by_pixels FROM rc a FULL JOIN ho b ON a.video_id = b.video_id AND a.frame_no = b.frame_no")
def x13(spark, sf_dir):
    _, a, b = _both(spark, sf_dir)
    j = a.withColumn("x", F.lit(True)).join(b.withColumn("y", F.lit(True)), ["video_id", "frame_no"], "full_outer")
    return j.select("video_id", "frame_no", F.col("x").isNotNull().alias("by_cascade"), F.col("y").isNotNull().alias("by_pixels"))


@query("x14_self_join", f"WITH {S.CONVERSATIONS}, {S.links('cf')} SELECT i - j AS distance, count(*) AS pairs FROM rel GROUP BY 1")
def x14(spark, sf_dir):
    return relate.related_pairs(relate.sign_lists(tables.conversation_frames(spark, sf_dir))).groupBy((F.col("i") - F.col("j")).alias("distance")).agg(F.count("*").alias("pairs"))


@query("x15_lateral_join", f"WITH {TIX}, {PAIRS} SELECT q_video, q_shot, round(sqrt(dx * dx + dy * dy), 6) AS distance FROM pr QUALIFY row_number() OVER (PARTITION BY q_video, q_shot ORDER BY sqrt(dx * dx + dy * dy), video_id, shot_no) <= 3")
def x15(spark, sf_dir):
    """Three best matches per query by a lateral subquery, over a few outside queries.

    The subquery gives out all it orders by: LIMIT per query takes its order only from a
    sort right below it, not through the projection that would drop a hidden column.
    """
    index = checkpointed(talk_index(spark, sf_dir).select("class", *KEY, "sd_ba", "diff"))
    found = search.nearest_lateral(index, search.query_frame(_examples(index)))
    return found.select("q_video", "q_shot", F.round("d", 6).alias("distance"))


@query("x16_null_safe_join", f"WITH {S.CONVERSATIONS}, {S.links('cf')}, g AS (SELECT video_id, link, count(*) AS n FROM lk GROUP BY ALL) SELECT k.video_id, k.idx, g.n FROM lk k JOIN g ON k.video_id = g.video_id AND k.link IS NOT DISTINCT FROM g.link")
def x16(spark, sf_dir):
    k = relate.latest_link(relate.sign_lists(tables.conversation_frames(spark, sf_dir)))
    g = k.groupBy(F.col("video_id").alias("v"), F.col("link").alias("l")).agg(F.count("*").alias("n"))
    return k.join(g, (F.col("video_id") == F.col("v")) & F.col("link").eqNullSafe(F.col("l"))).select("video_id", "idx", "n")


@query("x17_threshold_grid", f"WITH {LIX} SELECT t::INT AS threshold, count(*) FILTER (sd_ba >= t) AS shots FROM ix, range(60, 160, 10) g(t) GROUP BY 1")
def x17(spark, sf_dir):
    """A cross join with a grid of ten constants, counted."""
    grid = F.array(*[F.lit(t) for t in range(60, 160, 10)])
    rows = line_index(spark, sf_dir).select("sd_ba", F.explode(grid).alias("threshold"))
    return rows.groupBy("threshold").agg(F.sum((F.col("sd_ba") >= F.col("threshold")).cast("long")).alias("shots"))


@query("x18_partial_aggregation", f"WITH {S.LINES} SELECT video_id, shot_no, count(*) AS n, sum(br)::BIGINT AS s, sum(br * br)::BIGINT AS q FROM lf GROUP BY ALL")
def x18(spark, sf_dir):
    return features.moments(tables.line_frames(spark, sf_dir)).select(*KEY, "n", F.col("s_ba_r").alias("s"), F.col("q_ba_r").alias("q"))


@query("x19_distinct_signs", f"WITH {S.CONVERSATIONS} SELECT video_id, shot_no, count(DISTINCT (br, bg, bb)) AS signs FROM cf GROUP BY ALL")
def x19(spark, sf_dir):
    return tables.conversation_frames(spark, sf_dir).groupBy(*KEY).agg(F.count_distinct("ba").alias("signs"))


@query(
    "x20_approximate_distinct",
    f"WITH {S.DOCUMENTS} SELECT video_id % 10 AS part, count(DISTINCT (br, bg, bb)) AS exact, true AS approximate_is_close, true AS sketch_is_close FROM df GROUP BY 1",
)
def x20(spark, sf_dir):
    """Exact distinct signs by video, and whether the sketches stay within three times their relative error."""
    f = tables.document_frames(spark, sf_dir).select("video_id", F.concat_ws("/", "ba.r", "ba.g", "ba.b").alias("sign"))
    sums = f.groupBy((F.col("video_id") % 10).alias("part")).agg(
        F.approx_count_distinct("sign", 0.05).alias("a"), F.hll_sketch_estimate(F.hll_sketch_agg("sign", 12)).alias("s"), F.count_distinct("sign").alias("exact")
    )
    close = lambda c, error: F.abs(F.col(c) - F.col("exact")) <= 3 * error * F.col("exact")
    return sums.select("part", "exact", close("a", 0.05).alias("approximate_is_close"), close("s", 0.02).alias("sketch_is_close"))


@query("x21_quantiles", f"WITH {LIX} SELECT video_id, round(quantile_cont(sd_ba, 0.5), 6) AS median, round(quantile_cont(sd_ba, 0.9), 6) AS p90 FROM ix GROUP BY 1")
def x21(spark, sf_dir):
    return line_index(spark, sf_dir).groupBy("video_id").agg(F.round(F.percentile("sd_ba", 0.5), 6).alias("median"), F.round(F.percentile("sd_ba", 0.9), 6).alias("p90"))


@query("x21_quantiles_approximate", f"WITH {LIX} SELECT video_id, round(quantile_disc(sd_ba, 0.5), 6) AS median FROM ix GROUP BY 1")
def x21_approx(spark, sf_dir):
    return line_index(spark, sf_dir).groupBy("video_id").agg(F.round(F.percentile_approx("sd_ba", 0.5, 1000), 6).alias("median"))


@query("x22_ordered_collection", f"WITH {S.CONVERSATIONS} SELECT video_id, shot_no, string_agg(br::VARCHAR, ' ' ORDER BY frame_no) AS reds FROM cf GROUP BY ALL")
def x22(spark, sf_dir):
    lists = relate.sign_lists(tables.conversation_frames(spark, sf_dir))
    return lists.select(*KEY, F.array_join(F.transform("signs", lambda s: s["r"].cast("string")), " ").alias("reds"))


@query("x23_max_by", f"WITH {S.CONVERSATIONS}, s AS (SELECT video_id, shot_no, count(*) AS n FROM cf GROUP BY ALL) SELECT video_id, arg_max(shot_no, n * 1000 - shot_no) AS longest, arg_min(shot_no, n * 1000 + shot_no) AS shortest FROM s GROUP BY 1")
def x23(spark, sf_dir):
    s = cuts.shots_of(tables.conversation_frames(spark, sf_dir))
    return s.groupBy("video_id").agg(
        F.max_by("shot_no", F.struct("n_frames", -F.col("shot_no"))).alias("longest"), F.min_by("shot_no", F.struct("n_frames", "shot_no")).alias("shortest")
    )


@query("x24_mode", f"WITH {S.CONVERSATIONS}, s AS (SELECT video_id, br, bg, bb, count(*) AS n FROM cf GROUP BY ALL) SELECT video_id, br, bg, bb, n FROM s QUALIFY row_number() OVER (PARTITION BY video_id ORDER BY n DESC, br, bg, bb) = 1")
def x24(spark, sf_dir):
    counted = tables.conversation_frames(spark, sf_dir).groupBy("video_id", "ba").agg(F.count("*").alias("n"))
    top = counted.groupBy("video_id").agg(F.min(F.struct((-F.col("n")).alias("m"), "ba")).alias("t"))
    return top.select("video_id", *[F.col(f"t.ba.{c}").alias(f"b{c}") for c in "rgb"], (-F.col("t.m")).alias("n"))


_CLASS = "JOIN supplier ON s_suppkey = video_id JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey"


@query("x25_rollup", f"WITH {LIX} SELECT r_name, n_name, (grouping(r_name) * 2 + grouping(n_name))::BIGINT AS level, count(*) AS shots, round(avg(sd_ba), 6) AS mean_ba FROM ix {_CLASS} GROUP BY ROLLUP (r_name, n_name)")
def x25(spark, sf_dir):
    rows = line_index(spark, sf_dir).join(tables.supplier_classes(spark, sf_dir).select("video_id", "r_name", "n_name"), "video_id")
    return rows.rollup("r_name", "n_name").agg(F.grouping_id().alias("level"), F.count("*").alias("shots"), F.round(F.avg("sd_ba"), 6).alias("mean_ba"))


@query("x26_cube", "SELECT lang, source, count(*) AS documents, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY CUBE (lang, source)")
def x26(spark, sf_dir):
    return tables.load(spark, sf_dir, "documents").cube("lang", "source").agg(F.count("*").alias("documents"), F.sum("n_chars").alias("chars"))


@query("x27_grouping_sets", f"WITH {_CUTS} SELECT video_id % 6 AS category, stage, count(*) AS pairs FROM cv GROUP BY GROUPING SETS ((video_id % 6), (stage), ())")
def x27(spark, sf_dir):
    cuts.detect_cuts(_strip(spark, sf_dir)).withColumn("category", F.col("video_id") % 6).createOrReplaceTempView("verdicts_by_category")
    return spark.sql("SELECT category, stage, count(*) AS pairs FROM verdicts_by_category GROUP BY GROUPING SETS ((category), (stage), ())")


@query("x28_pivot", f"WITH {_CUTS} SELECT f.pan, count(*) FILTER (stage = 1) AS stage_1, count(*) FILTER (stage = 2) AS stage_2, count(*) FILTER (stage = 3) AS stage_3 FROM cv JOIN sf f ON f.video_id = cv.video_id AND f.frame_no = cv.frame_no GROUP BY 1")
def x28(spark, sf_dir):
    frames = _strip(spark, sf_dir)
    v = cuts.detect_cuts(frames).join(frames.select("video_id", "frame_no", "pan"), ["video_id", "frame_no"])
    p = v.groupBy("pan").pivot("stage", [1, 2, 3]).agg(F.count(F.lit(1)))
    return p.select("pan", *[F.coalesce(F.col(str(k)), F.lit(0)).cast("long").alias(f"stage_{k}") for k in (1, 2, 3)])


_TREE = f"WITH RECURSIVE {S.CONVERSATIONS}, {S.tree('cf')}"


@query("x29_string_aggregation", f"{_TREE} SELECT video_id, string_agg(idx::VARCHAR, ',' ORDER BY idx) AS shots, max(path[-1])::INT AS root FROM tp GROUP BY 1")
def x29(spark, sf_dir):
    p = scenetree.scene_paths(tables.conversation_frames(spark, sf_dir))
    return p.groupBy("video_id").agg(
        F.array_join(F.transform(F.array_sort(F.collect_list("idx")), lambda i: i.cast("string")), ",").alias("shots"), F.max(F.element_at("path", -1)).alias("root")
    )


@query("x30_lag_lead", f"WITH {S.EVENTS} SELECT video_id, frame_no, fr - lag(fr) OVER w AS before, lead(fr) OVER w - fr AS after FROM ef WINDOW w AS (PARTITION BY video_id ORDER BY frame_no)")
def x30(spark, sf_dir):
    r = F.col("oa.r")
    return tables.event_frames(spark, sf_dir).select("video_id", "frame_no", (r - F.lag(r).over(cuts.by_frame())).alias("before"), (F.lead(r).over(cuts.by_frame()) - r).alias("after"))


@query("x31_running_sum", f"WITH {S.EVENTS}, c AS (SELECT *, coalesce((br <> lag(br) OVER w)::INT, 0) AS c FROM ef WINDOW w AS (PARTITION BY video_id ORDER BY frame_no)) SELECT video_id, frame_no, (sum(c) OVER (PARTITION BY video_id ORDER BY frame_no) + 1)::BIGINT AS shot_no FROM c")
def x31(spark, sf_dir):
    f = tables.event_frames(spark, sf_dir).withColumn("c", F.coalesce((F.col("ba.r") != F.lag("ba.r").over(cuts.by_frame())).cast("int"), F.lit(0)))
    return f.select("video_id", "frame_no", (F.sum("c").over(cuts.by_frame()) + 1).alias("shot_no"))


@query("x32_ranks", f"WITH {S.LINES}, s AS (SELECT video_id, shot_no, count(*) AS n FROM lf GROUP BY ALL) SELECT video_id, shot_no, row_number() OVER (PARTITION BY video_id ORDER BY n DESC, shot_no)::INT AS rn, rank() OVER w::INT AS rk, dense_rank() OVER w::INT AS dr FROM s WINDOW w AS (PARTITION BY video_id ORDER BY n DESC)")
def x32(spark, sf_dir):
    s = cuts.shots_of(tables.line_frames(spark, sf_dir))
    w = Window.partitionBy("video_id").orderBy(F.desc("n_frames"))
    return s.select(*KEY, F.row_number().over(w.orderBy(F.desc("n_frames"), "shot_no")).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"))


@query("x33_distribution_ranks", f"WITH {S.LINES}, s AS (SELECT video_id, shot_no, count(*) AS n FROM lf GROUP BY ALL) SELECT video_id, shot_no, ntile(4) OVER (PARTITION BY video_id ORDER BY n, shot_no)::INT AS quarter, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd FROM s WINDOW w AS (PARTITION BY video_id ORDER BY n)")
def x33(spark, sf_dir):
    s = cuts.shots_of(tables.line_frames(spark, sf_dir))
    w = Window.partitionBy("video_id").orderBy("n_frames")
    return s.select(*KEY, F.ntile(4).over(w.orderBy("n_frames", "shot_no")).alias("quarter"), F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"))


@query("x34_first_last_nth", f"WITH {S.CONVERSATIONS} SELECT DISTINCT video_id, shot_no, first_value(br) OVER w AS first_red, last_value(br) OVER w AS last_red, nth_value(br, 2) OVER w AS second_red FROM cf WINDOW w AS (PARTITION BY video_id, shot_no ORDER BY frame_no ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def x34(spark, sf_dir):
    w = Window.partitionBy(*KEY).orderBy("frame_no").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    r = F.col("ba.r")
    return tables.conversation_frames(spark, sf_dir).select(*KEY, F.first(r).over(w).alias("first_red"), F.last(r).over(w).alias("last_red"), F.nth_value(r, 2).over(w).alias("second_red")).distinct()


@query("x35_moving_mean", f"WITH {S.EVENTS} SELECT video_id, frame_no, round(avg(fr) OVER (PARTITION BY video_id ORDER BY frame_no ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 6) AS mean FROM ef")
def x35(spark, sf_dir):
    return tables.event_frames(spark, sf_dir).select("video_id", "frame_no", F.round(F.avg("oa.r").over(cuts.by_frame().rowsBetween(-2, 2)), 6).alias("mean"))


@query("x36_event_time_range", f"WITH {S.EVENTS} SELECT video_id, event_id, count(*) OVER w AS n, sum(fr) OVER w::BIGINT AS s FROM ef WINDOW w AS (PARTITION BY video_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW)")
def x36(spark, sf_dir):
    w = Window.partitionBy("video_id").orderBy("us").rangeBetween(-3_600_000_000, 0)
    f = tables.event_frames(spark, sf_dir).withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    return f.select("video_id", "event_id", F.count("*").over(w).alias("n"), F.sum("oa.r").over(w).alias("s"))


@query("x37_gaps_and_islands", f"WITH {S.CONVERSATIONS}, {S.runs('cf')} SELECT video_id, shot_no, frame_no AS start_frame, strength AS length FROM rn WHERE strength > 1")
def x37(spark, sf_dir):
    return scenetree.shot_runs(tables.conversation_frames(spark, sf_dir)).where("length > 1").select(*KEY, "start_frame", "length")


@query("x38_global_sort", f"WITH {S.LINES} SELECT video_id, shot_no, count(*) AS n FROM lf GROUP BY ALL ORDER BY n, video_id, shot_no")
def x38(spark, sf_dir):
    return cuts.shots_of(tables.line_frames(spark, sf_dir)).select(*KEY, F.col("n_frames").alias("n")).orderBy("n", *KEY)


@query("x39_top_k", f"WITH {S.LINES} SELECT video_id, shot_no, count(*) AS n FROM lf GROUP BY ALL ORDER BY n DESC, video_id, shot_no LIMIT 20")
def x39(spark, sf_dir):
    return cuts.shots_of(tables.line_frames(spark, sf_dir)).select(*KEY, F.col("n_frames").alias("n")).orderBy(F.desc("n"), *KEY).limit(20)


@query("x40_top_k_per_group", f"WITH {S.LINES}, s AS (SELECT video_id, shot_no, count(*) AS n FROM lf GROUP BY ALL) SELECT video_id, shot_no, n FROM s QUALIFY row_number() OVER (PARTITION BY video_id ORDER BY n DESC, shot_no) <= 3")
def x40(spark, sf_dir):
    s = cuts.shots_of(tables.line_frames(spark, sf_dir)).withColumn("k", F.row_number().over(Window.partitionBy("video_id").orderBy(F.desc("n_frames"), "shot_no")))
    return s.where("k <= 3").select(*KEY, F.col("n_frames").alias("n"))


@query("x41_paging", f"WITH RECURSIVE {S.CONVERSATIONS}, {S.tree('cf')}, {S.runs('cf')}, {S.NODES} SELECT video_id, node_id, name_shot FROM nd WHERE level = 1 ORDER BY video_id, node_id LIMIT 25 OFFSET 50")
def x41(spark, sf_dir):
    nodes = scenetree.scene_nodes(tables.conversation_frames(spark, sf_dir)).where("level = 1")
    return nodes.select("video_id", "node_id", "name_shot").orderBy("video_id", "node_id").offset(50).limit(25)


@query("x42_union_by_name", f"WITH {_CUTS}, {_TRUE} SELECT video_id, frame_no, 'cascade' AS method FROM rc UNION ALL SELECT video_id, frame_no, 'pixels' FROM ho")
def x42(spark, sf_dir):
    _, a, b = _both(spark, sf_dir)
    return a.withColumn("method", F.lit("cascade")).unionByName(b.select("frame_no", "video_id").withColumn("method", F.lit("pixels")))


@query("x43_intersect", f"WITH {_CUTS}, {_TRUE} SELECT * FROM rc INTERSECT SELECT * FROM ho")
def x43(spark, sf_dir):
    _, a, b = _both(spark, sf_dir)
    return a.intersect(b)


@query("x44_except_all", f"WITH {_CUTS}, {_TRUE} SELECT * FROM ho EXCEPT ALL SELECT * FROM rc")
def x44(spark, sf_dir):
    _, a, b = _both(spark, sf_dir)
    return b.exceptAll(a)


@query("x45_string_functions", r"SELECT doc_id, len(list_filter(regexp_split_to_array(text, '\s+'), lambda w: w <> ''))::INT AS tokens, lower(substr(text, 1, 3)) AS head, md5(text) AS digest, length(replace(text, ' ', ''))::INT AS dense, unicode(text)::INT AS first_code, instr(text, 'the')::INT AS at FROM documents")
def x45(spark, sf_dir):
    t = F.col("text")
    return tables.load(spark, sf_dir, "documents").select(
        "doc_id", F.size(F.filter(F.split(t, r"\s+"), lambda w: w != "")).alias("tokens"), F.lower(F.substring(t, 1, 3)).alias("head"), F.md5(t).alias("digest"),
        F.length(F.replace(t, F.lit(" "), F.lit(""))).alias("dense"), F.ascii(t).alias("first_code"), F.instr(t, "the").alias("at"),
    )


@query("x46_date_functions", "SELECT strftime(date_trunc('month', l_shipdate), '%Y-%m-%d') AS month, quarter(l_shipdate)::INT AS q, count(*) AS lines, sum(date_diff('day', DATE '1992-01-01', l_shipdate::DATE))::BIGINT AS days FROM lineitem GROUP BY 1, 2")
def x46(spark, sf_dir):
    d = tables.load(spark, sf_dir, "lineitem").select(F.to_date("l_shipdate").alias("d"))
    return d.groupBy(F.trunc("d", "month").cast("string").alias("month"), F.quarter("d").alias("q")).agg(
        F.count("*").alias("lines"), F.sum(F.datediff("d", F.lit("1992-01-01").cast("date"))).alias("days")
    )


@query("x47_math_functions", f"WITH {S.LINES}, s AS (SELECT video_id, shot_no, sum(br) AS t, count(*) AS n FROM lf GROUP BY ALL) SELECT video_id, shot_no, floor(sqrt(t))::BIGINT AS root, (t % n)::BIGINT AS rest, abs(t - 128 * n)::BIGINT AS off, least(12, greatest(0, t // 500 + 1))::BIGINT AS bucket FROM s")
def x47(spark, sf_dir):
    m = features.moments(tables.line_frames(spark, sf_dir)).select(*KEY, F.col("s_ba_r").alias("t"), "n")
    bucket = F.least(F.lit(12), F.greatest(F.lit(0), F.floor(F.col("t") / 500) + 1))
    return m.select(*KEY, F.floor(F.sqrt("t")).alias("root"), F.pmod("t", "n").alias("rest"), F.abs(F.col("t") - 128 * F.col("n")).alias("off"), bucket.cast("long").alias("bucket"))


@query("x48_array_functions", f"WITH {S.strips()} SELECT video_id, frame_no, list_sum(r)::BIGINT AS total, len(list_filter(r, lambda v: v > 200))::INT AS bright, list_contains(r, 128) AS has_grey, r[3] + r[4] AS middle FROM sf")
def x48(spark, sf_dir):
    f = tables.strip_frames(spark, sf_dir).select("video_id", "frame_no", F.transform("sig", lambda p: p["r"]).alias("r"))
    return f.select(
        "video_id", "frame_no", F.aggregate("r", F.lit(0).cast("long"), lambda a, v: a + v).alias("total"), F.size(F.filter("r", lambda v: v > 200)).alias("bright"),
        F.exists("r", lambda v: v == 128).alias("has_grey"), F.aggregate(F.slice("r", 3, 2), F.lit(0), lambda a, v: a + v).alias("middle"),
    )


@query("x49_map_functions", f"WITH {S.strips()}, b AS (SELECT video_id, frame_no, unnest(r) // 64 AS b FROM sf), c AS (SELECT video_id, frame_no, b, count(*) AS n FROM b GROUP BY ALL) SELECT video_id, frame_no, count(*)::INT AS bins, sum(n) FILTER (b >= 2)::INT AS bright FROM c GROUP BY 1, 2")
def x49(spark, sf_dir):
    f = tables.strip_frames(spark, sf_dir).select("video_id", "frame_no", F.transform("sig", lambda p: F.floor(p["r"] / 64)).alias("b"))
    m = F.map_from_entries(F.transform(F.array_distinct("b"), lambda k: F.struct(k, F.size(F.filter("b", lambda v: v == k)))))
    with_map = f.select("video_id", "frame_no", m.alias("m"))
    bright = F.aggregate(F.map_values(F.map_filter("m", lambda k, _: k >= 2)), F.lit(0), lambda a, v: a + v)
    return with_map.select("video_id", "frame_no", F.size("m").alias("bins"), F.when(bright > 0, bright).alias("bright"))


@query("x50_json_in", "SELECT event_id, (props::JSON->>'k')::INT AS k FROM events")
def x50(spark, sf_dir):
    return tables.load(spark, sf_dir, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("x50_json_out", f"WITH RECURSIVE {S.CONVERSATIONS}, {S.tree('cf')}, {S.runs('cf')}, {S.NODES} SELECT nd.video_id, nd.node_id, '{{\"level\":' || level || ',\"name_shot\":' || name_shot || ',\"first_shot\":' || first_shot || ',\"last_shot\":' || last_shot || '}}' AS node FROM nd JOIN nz ON nd.video_id = nz.video_id AND nd.node_id = nz.node_id")
def x50_out(spark, sf_dir):
    return scenetree.scene_nodes(tables.conversation_frames(spark, sf_dir)).select("video_id", "node_id", F.to_json(F.struct("level", "name_shot", "first_shot", "last_shot")).alias("node"))


@query("x51_explode", f"{_TREE} SELECT video_id, idx, (k - 1)::INT AS depth, path[k]::INT AS node_id FROM (SELECT video_id, idx, path, unnest(range(1, len(path) + 1)) AS k FROM tp)")
def x51(spark, sf_dir):
    return scenetree.scene_paths(tables.conversation_frames(spark, sf_dir)).select("video_id", "idx", F.posexplode("path").alias("depth", "node_id"))


@query("x52_correlated_subquery", f"WITH {S.LINES}, s AS (SELECT video_id, shot_no, count(*) AS n FROM lf GROUP BY ALL) SELECT video_id, shot_no, n FROM s a WHERE n * (SELECT count(*) FROM s b WHERE b.video_id = a.video_id) > (SELECT sum(n) FROM s b WHERE b.video_id = a.video_id) AND n > (SELECT min(n) FROM s)")
def x52(spark, sf_dir):
    cuts.shots_of(tables.line_frames(spark, sf_dir)).withColumnRenamed("n_frames", "n").createOrReplaceTempView("shot_sizes")
    return spark.sql(
        """SELECT video_id, shot_no, n FROM shot_sizes a WHERE n * (SELECT count(*) FROM shot_sizes b WHERE b.video_id = a.video_id) >
        (SELECT sum(n) FROM shot_sizes b WHERE b.video_id = a.video_id) AND n > (SELECT min(n) FROM shot_sizes)"""
    )


@query("x53_ancestors", f"{_TREE} SELECT DISTINCT video_id, unnest(path[2:])::INT AS ancestor FROM tp WHERE idx = 2")
def x53(spark, sf_dir):
    """Ancestors of the second shot by a recursive query over the edges."""
    scenetree.tree_edges(scenetree.scene_paths(tables.conversation_frames(spark, sf_dir))).createOrReplaceTempView("edges_of_trees")
    return spark.sql(
        """WITH RECURSIVE up(video_id, ancestor) AS (
        SELECT video_id, parent FROM edges_of_trees WHERE child = 2
        UNION ALL SELECT e.video_id, e.parent FROM up JOIN edges_of_trees e ON e.video_id = up.video_id AND e.child = up.ancestor)
        SELECT DISTINCT video_id, ancestor FROM up"""
    )


@query("x54_tumbling_window", f"WITH {S.EVENTS} SELECT time_bucket(INTERVAL '1 hour', ts, TIMESTAMP '1970-01-01') AS hour, count(*) AS n, sum(fr)::BIGINT AS s FROM ef GROUP BY 1")
def x54(spark, sf_dir):
    f = tables.event_signs(tables.load(spark, sf_dir, "events"))
    return f.groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n"), F.sum("oa.r").alias("s")).select(F.col("window.start").alias("hour"), "n", "s")


@query("x55_sliding_window", f"WITH {S.EVENTS} SELECT time_bucket(INTERVAL '15 minutes', ts, TIMESTAMP '1970-01-01') - k * INTERVAL '15 minutes' AS begins, count(*) AS n, sum(fr)::BIGINT AS s FROM ef, range(0, 4) g(k) GROUP BY 1")
def x55(spark, sf_dir):
    f = tables.event_signs(tables.load(spark, sf_dir, "events"))
    return f.groupBy(F.window("ts", "1 hour", "15 minutes")).agg(F.count("*").alias("n"), F.sum("oa.r").alias("s")).select(F.col("window.start").alias("begins"), "n", "s")


@query("x56_session_window", f"WITH {S.EVENTS}, g AS (SELECT *, (lag(ts) OVER w IS NULL OR ts - lag(ts) OVER w >= INTERVAL '30 minutes')::INT AS fresh FROM ef WINDOW w AS (PARTITION BY video_id ORDER BY ts)), s AS (SELECT *, sum(fresh) OVER (PARTITION BY video_id ORDER BY ts) AS k FROM g) SELECT video_id, min(ts) AS begins, count(*) AS n FROM s GROUP BY video_id, k")
def x56(spark, sf_dir):
    f = tables.event_signs(tables.load(spark, sf_dir, "events"))
    return f.groupBy("video_id", F.session_window("ts", "30 minutes")).agg(F.count("*").alias("n")).select("video_id", F.col("session_window.start").alias("begins"), "n")


@query("x63_hashed_sample", f"WITH {LIX} SELECT video_id, shot_no FROM ix WHERE ('0x' || substr(md5(video_id || '/' || shot_no), 1, 6))::BIGINT % 50 = 0")
def x63(spark, sf_dir):
    return _examples(line_index(spark, sf_dir)).select(*KEY)
