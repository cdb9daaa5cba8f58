"""Queries: the variance index, searches, baselines, retrieval workloads."""

from __future__ import annotations

from pyspark.sql import functions as F

from framewise.operators import baselines, cuts, features, measures, relate, scenetree, search
from framewise.plans import fragments as S
from framewise.plans.frames import _PAGE_SG, _RATE_SQL, _sign_sql, reported
from framewise.plans.registry import query
from framewise.sources import tables

INDEX = ("video_id", "shot_no", "start_frame", "end_frame")


def line_index(spark, sf_dir):
    return search.build_index(features.shot_variance(tables.line_frames(spark, sf_dir)), tables.supplier_classes(spark, sf_dir))


def talk_index(spark, sf_dir):
    return search.build_index(features.shot_variance(tables.conversation_frames(spark, sf_dir)))


def _examples(index):
    """Arbitrary shots as queries: chosen by a hash of their number, one in fifty."""
    h = F.conv(F.substring(F.md5(F.concat_ws("/", "video_id", "shot_no")), 1, 6), 16, 10).cast("long")
    return index.where(F.pmod(h, F.lit(50)) == 0)


_EXAMPLE = "('0x' || substr(md5(video_id || '/' || shot_no), 1, 6))::BIGINT % 50 = 0"
LIX = f"{S.LINES}, {S.index('lf')}"
TIX = f"{S.CONVERSATIONS}, {S.index('cf')}"
_GAPS = "abs(x.diff - q.diff) AS dx, abs(x.sd_ba - q.sd_ba) AS dy"
#: Pairs of example and shot within a box; a hair of slack as both engines round roots alike but sums differently.
PAIRS = f"pr AS (SELECT q.video_id AS q_video, q.shot_no AS q_shot, x.video_id, x.shot_no, {_GAPS} FROM ix x JOIN (SELECT * FROM ix WHERE {_EXAMPLE}) q ON NOT (x.video_id = q.video_id AND x.shot_no = q.shot_no))"


@query("s1_index", f"WITH {LIX} SELECT r_name || '/' || n_name AS class, video_id, shot_no, start_frame, end_frame, round(sd_ba, 6) AS sd_ba, round(sd_oa, 6) AS sd_oa, round(diff, 6) AS diff FROM ix JOIN supplier ON s_suppkey = video_id JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey")
def s1(spark, sf_dir):
    return line_index(spark, sf_dir).select("class", *INDEX, *[F.round(c, 6).alias(c) for c in ("sd_ba", "sd_oa", "diff")])


_BOX = "round(sd_ba, 6) AS sd_ba, round(diff, 6) AS diff"


@query("s2_search_box", f"WITH {LIX} SELECT video_id, shot_no, {_BOX} FROM ix WHERE diff BETWEEN 45 AND 47 AND sd_ba BETWEEN 119 AND 121")
def s2(spark, sf_dir):
    return search.search_box(line_index(spark, sf_dir), 120.0**2, 74.0**2).select("video_id", "shot_no", F.round("sd_ba", 6).alias("sd_ba"), F.round("diff", 6).alias("diff"))


_KEYS = ("q_video", "q_shot", "video_id", "shot_no")


@query("s3_search_box_many", f"WITH {LIX}, {PAIRS} SELECT q_video, q_shot, video_id, shot_no FROM pr WHERE dx <= 1 AND dy <= 1")
def s3(spark, sf_dir):
    index = line_index(spark, sf_dir)
    return search.search_box_many(index, search.query_frame(_examples(index))).where(search.not_itself()).select(*_KEYS)


@query("s4_similar_shots", f"WITH {TIX}, {PAIRS} SELECT q_video, q_shot, video_id, shot_no FROM pr WHERE dx <= 1 AND dy <= 1")
def s4(spark, sf_dir):
    index = talk_index(spark, sf_dir)
    return search.similar_shots(index, _examples(index)).select(*_KEYS)


for _metric, _formula in (("l2", "sqrt(dx * dx + dy * dy)"), ("l1", "dx + dy"), ("linf", "greatest(dx, dy)")):

    def _nearest(spark, sf_dir, metric=_metric):
        index = talk_index(spark, sf_dir)
        found = search.nearest_shots(index, search.query_frame(_examples(index)), metric=metric)
        return found.select("q_video", "q_shot", F.col("rank").cast("int").alias("rank"), F.round("distance", 6).alias("distance"))

    query(
        f"s5_nearest_{_metric}",
        f"WITH {TIX}, {PAIRS}, d AS (SELECT *, {_formula} AS d FROM pr), o AS (SELECT *, row_number() OVER (PARTITION BY q_video, q_shot ORDER BY d, video_id, shot_no) AS k FROM d) SELECT q_video, q_shot, k::INT AS rank, round(d, 6) AS distance FROM o WHERE k <= 3",
    )(_nearest)


@query(
    "s6_search_ranked",
    f"WITH {LIX}, {PAIRS}, o AS (SELECT *, sqrt(dx * dx + dy * dy) AS d, row_number() OVER (PARTITION BY q_video, q_shot ORDER BY sqrt(dx * dx + dy * dy), video_id, shot_no) AS k FROM pr WHERE dx <= 1 AND dy <= 1) SELECT q_video, q_shot, k::INT AS rank, round(d, 6) AS distance FROM o WHERE k <= 3",
)
def s6(spark, sf_dir):
    index = line_index(spark, sf_dir)
    return search.search_ranked(index, search.query_frame(_examples(index))).select("q_video", "q_shot", F.col("rank").cast("int").alias("rank"), F.round("distance", 6).alias("distance"))


@query("s7_search_quantized", f"WITH {LIX} SELECT q.video_id AS q_video, q.shot_no AS q_shot, x.video_id, x.shot_no FROM ix x JOIN ix q ON floor(x.diff / 2) = floor(q.diff / 2) AND floor(x.sd_ba / 2) = floor(q.sd_ba / 2) WHERE ('0x' || substr(md5(q.video_id || '/' || q.shot_no), 1, 6))::BIGINT % 50 = 0")
def s7(spark, sf_dir):
    index = line_index(spark, sf_dir)
    return search.search_quantized(index, search.query_frame(_examples(index)), 2.0).select(*_KEYS)


@query(
    "s8_within_class",
    f"""WITH {LIX}, c AS (SELECT s_suppkey AS video_id, n_name FROM supplier JOIN nation ON n_nationkey = s_nationkey), {PAIRS}
    SELECT q_video, q_shot, pr.video_id, shot_no FROM pr JOIN c a ON a.video_id = pr.q_video JOIN c b ON b.video_id = pr.video_id AND a.n_name = b.n_name WHERE dx <= 1 AND dy <= 1""",
)
def s8(spark, sf_dir):
    index = line_index(spark, sf_dir)
    return search.similar_shots(index, _examples(index), same_class=True).select(*_KEYS)


_TREE = f"{S.tree('cf')}, {S.runs('cf')}, {S.NODES}"


@query(
    "s9_suggest_scenes",
    f"""WITH RECURSIVE {TIX}, {_TREE}, {PAIRS}, h AS (SELECT DISTINCT video_id, shot_no AS name_shot FROM pr WHERE dx <= 1 AND dy <= 1)
    SELECT nd.video_id, nd.name_shot, nd.node_id, nd.level, n_shots FROM nd JOIN h ON nd.video_id = h.video_id AND nd.name_shot = h.name_shot JOIN nz ON nz.video_id = nd.video_id AND nz.node_id = nd.node_id
    QUALIFY row_number() OVER (PARTITION BY nd.video_id, nd.name_shot ORDER BY level DESC, nd.node_id DESC) = 1""",
)
def s9(spark, sf_dir):
    frames = tables.conversation_frames(spark, sf_dir)
    index = search.build_index(features.shot_variance(frames))
    return search.suggest_scenes(search.similar_shots(index, _examples(index)), scenetree.scene_nodes(frames))


@query("s10_tolerance_curve", f"WITH {LIX}, {PAIRS} SELECT t::DOUBLE AS tolerance, count(*) AS matches FROM pr, (VALUES (0.25), (0.5), (1.0), (2.0)) g(t) WHERE greatest(dx, dy) <= t GROUP BY 1")
def s10(spark, sf_dir):
    index = line_index(spark, sf_dir)
    return search.tolerance_curve(index, _examples(index))


@query("s11_upserted_index", f"WITH {LIX} SELECT video_id, count(*) AS shots FROM ix JOIN supplier ON s_suppkey = video_id JOIN nation ON n_nationkey = s_nationkey GROUP BY 1")
def s11(spark, sf_dir):
    """An index written by class, one class written again in place: nothing is lost or doubled."""
    from framewise.operators.state import shared_folder

    path = f"{shared_folder(spark)}/index-{spark.sparkContext.applicationId}-{abs(hash(sf_dir))}"
    index = line_index(spark, sf_dir)
    search.write_index(index, path, by_class=True)
    search.upsert_index(index.where(F.col("class").startswith("ASIA")), path)
    return spark.read.parquet(path).groupBy(F.col("video_id").cast("long").alias("video_id")).agg(F.count("*").alias("shots"))


def _strips(spark, sf_dir, flash=True):
    return tables.strip_frames(spark, sf_dir, flash=flash)


_HIST = """
hb AS (SELECT video_id, frame_no, c, b, count(*) AS n FROM (SELECT video_id, frame_no, 0 AS c, unnest(r) // 16 AS b FROM sf UNION ALL SELECT video_id, frame_no, 1, unnest(g) // 16 FROM sf UNION ALL SELECT video_id, frame_no, 2, unnest(b) // 16 FROM sf) GROUP BY ALL),
hg AS (SELECT f.video_id, f.frame_no, coalesce(sum(d), 0) * 100 / 174 AS gap FROM sf f LEFT JOIN (
  SELECT video_id, frame_no, c, b, abs(sum(n)) AS d FROM (SELECT video_id, frame_no, c, b, n FROM hb UNION ALL SELECT video_id, frame_no + 1, c, b, -n FROM hb) GROUP BY ALL) x
  ON x.video_id = f.video_id AND x.frame_no = f.frame_no WHERE f.frame_no > 1 GROUP BY ALL)"""


@query("b1_histogram_gaps", f"WITH {S.strips(True)}, {_HIST} SELECT video_id, frame_no, round(gap, 6) AS gap FROM hg")
def b1_gaps(spark, sf_dir):
    return baselines.histogram_gaps(_strips(spark, sf_dir)).select("video_id", "frame_no", F.round("gap", 6).alias("gap"))


@query(
    "b1_histogram_cuts",
    f"""WITH {S.strips(True)}, {_HIST}, s AS (SELECT *, frame_no - row_number() OVER (PARTITION BY video_id ORDER BY frame_no) AS island FROM hg WHERE gap >= 10 AND gap < 20)
    SELECT video_id, frame_no, 'hard' AS kind FROM hg WHERE gap >= 20 UNION ALL SELECT video_id, min(frame_no)::INT, 'gradual' FROM s GROUP BY video_id, island HAVING sum(gap) >= 40 AND count(*) > 1""",
)
def b1(spark, sf_dir):
    return baselines.histogram_cuts(_strips(spark, sf_dir))


_SOFT = S.gradual("hg", "gap", 10, 20, "sum(gap) >= 40 AND count(*) > 1")
_EDGE_SOFT = S.gradual("er", "ecr", 0.5, 0.6, "count(*) >= 3")


@query("b2_edge_change_cuts", f"WITH {S.strips(True)}, {S.edge_changes()} SELECT video_id, frame_no, 'hard' AS kind FROM er WHERE ecr >= 0.6 UNION ALL SELECT video_id, frame_no, 'gradual' FROM {_EDGE_SOFT}")
def b2(spark, sf_dir):
    return baselines.edge_change_cuts(_strips(spark, sf_dir))


@query("b3_pixel_cuts", f"WITH {S.strips(True)}, {S.verdicts(stages=(2,))} SELECT video_id, frame_no FROM cv_1 WHERE 29 - equal >= 0.5 * 29")
def b3(spark, sf_dir):
    return baselines.pixel_cuts(_strips(spark, sf_dir))


def _idx(spark, sf_dir):
    return relate.sign_lists(tables.conversation_frames(spark, sf_dir))


@query("b4_even_hierarchy", f"WITH {S.CONVERSATIONS}, s AS (SELECT video_id, idx FROM (SELECT DISTINCT video_id, dense_rank() OVER (PARTITION BY video_id ORDER BY shot_no)::INT AS idx FROM cf)) SELECT video_id, idx, 1 AS level, ntile(3) OVER w AS part FROM s WINDOW w AS (PARTITION BY video_id ORDER BY idx) UNION ALL SELECT video_id, idx, 2, ntile(9) OVER w FROM s WINDOW w AS (PARTITION BY video_id ORDER BY idx)")
def b4(spark, sf_dir):
    return baselines.even_hierarchy(_idx(spark, sf_dir), 3, 2)


@query(
    "b5_fixed_four_level",
    f"""WITH RECURSIVE {S.CONVERSATIONS}, {S.links('cf')}, e AS (SELECT video_id, i AS a, j AS b FROM rel UNION SELECT video_id, j, i FROM rel),
    reach AS (SELECT video_id, idx, idx AS to_idx FROM ls UNION SELECT r.video_id, r.idx, e.b FROM reach r JOIN e ON r.video_id = e.video_id AND r.to_idx = e.a),
    s AS (SELECT l.video_id, l.idx, sum((r.i IS NULL)::INT) OVER (PARTITION BY l.video_id ORDER BY l.idx)::INT AS scene FROM ls l LEFT JOIN rel r ON r.video_id = l.video_id AND r.i = l.idx AND r.j = l.idx - 1)
    SELECT s.video_id, s.idx, any_value(scene) AS scene, min(to_idx)::INT AS group_no FROM s JOIN reach r ON r.video_id = s.video_id AND r.idx = s.idx GROUP BY 1, 2""",
)
def b5(spark, sf_dir):
    return baselines.fixed_four_level(_idx(spark, sf_dir))


@query("b6_manual_hierarchy", f"WITH {LIX} SELECT r_name AS unit, n_name AS sequence, s_name AS scene, video_id, shot_no FROM ix JOIN supplier ON s_suppkey = video_id JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey")
def b6(spark, sf_dir):
    mapping = tables.supplier_classes(spark, sf_dir).select("video_id", F.col("r_name").alias("unit"), F.col("n_name").alias("sequence"), F.col("s_name").alias("scene"))
    return baselines.manual_hierarchy(features.shot_variance(tables.line_frames(spark, sf_dir)), mapping)


@query("b7_model_hierarchy", "SELECT conv_id AS video_id, row_number() OVER w::INT AS idx, greatest(1, sum((role = 'user')::INT) OVER w)::INT AS scene FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)")
def b7(spark, sf_dir):
    """A dialogue model: every turn of the user opens a scene."""
    from pyspark.sql import Window

    turns = tables.load(spark, sf_dir, "conversations").select(
        F.col("conv_id").alias("video_id"), F.row_number().over(Window.partitionBy("conv_id").orderBy("turn")).alias("idx"), "role"
    )
    return baselines.model_hierarchy(turns, F.col("role") == "user")


@query("b8_adjacent_scenes", f"WITH {S.CONVERSATIONS}, {S.links('cf')} SELECT l.video_id, l.idx, sum((r.i IS NULL)::INT) OVER (PARTITION BY l.video_id ORDER BY l.idx)::INT AS scene FROM ls l LEFT JOIN rel r ON r.video_id = l.video_id AND r.i = l.idx AND r.j = l.idx - 1")
def b8(spark, sf_dir):
    return baselines.adjacent_scenes(_idx(spark, sf_dir))


@query("b9_skim", f"WITH {S.CONVERSATIONS} SELECT video_id, frame_no, br FROM cf WHERE (frame_no - 1) % 5 = 0")
def b9(spark, sf_dir):
    return baselines.skim(tables.conversation_frames(spark, sf_dir)).select("video_id", "frame_no", F.col("ba.r").alias("br"))


@query(
    "b10_keyword_search",
    r"""WITH d AS (SELECT DISTINCT doc_id, unnest(list_filter(regexp_split_to_array(lower(coalesce(text, '')), '\s+'), lambda w: w <> '')) AS w FROM documents),
    q AS (SELECT DISTINCT item_id AS query_id, unnest(list_filter(regexp_split_to_array(lower(coalesce(text, '')), '\s+'), lambda w: w <> '')) AS w FROM benchmark)
    SELECT query_id, doc_id, count(*) AS hits FROM d JOIN q USING (w) GROUP BY ALL""",
)
def b10(spark, sf_dir):
    terms = tables.load(spark, sf_dir, "benchmark").select(F.col("item_id").alias("query_id"), "text")
    return baselines.keyword_search(tables.load(spark, sf_dir, "documents"), terms)


def _hash_ok(v, s):
    return F.pmod(F.conv(F.substring(F.md5(F.concat_ws("/", v, s)), 1, 6), 16, 10).cast("long"), F.lit(50)) == 0


_KEYFRAME = """k AS (SELECT q.video_id AS q_video, q.shot_no AS q_shot, x.video_id, x.shot_no, greatest(abs(x.r - q.r), abs(x.g - q.g), abs(x.b - q.b)) AS gap FROM m x JOIN m q
    ON NOT (x.video_id = q.video_id AND x.shot_no = q.shot_no) WHERE ('0x' || substr(md5(q.video_id || '/' || q.shot_no), 1, 6))::BIGINT % 50 = 0)
    SELECT q_video, q_shot, video_id, shot_no, gap, row_number() OVER w::INT AS rank FROM k WINDOW w AS (PARTITION BY q_video, q_shot ORDER BY gap, video_id, shot_no) QUALIFY row_number() OVER w <= 3"""


@query("b11_keyframe_search", f"WITH {S.CONVERSATIONS}, {S.runs('cf')}, m AS (SELECT c.video_id, c.shot_no, br AS r, bg AS g, bb AS b FROM cf c JOIN rp ON rp.video_id = c.video_id AND rp.rep_frame = c.frame_no), {_KEYFRAME}")
def b11(spark, sf_dir):
    frames = tables.conversation_frames(spark, sf_dir)
    rep = scenetree.shot_representative(frames).select("video_id", F.col("rep_frame").alias("frame_no"))
    signs = frames.join(rep, ["video_id", "frame_no"]).select("video_id", "shot_no", F.col("ba").alias("sign"))
    asked = signs.where(_hash_ok("video_id", "shot_no")).select(F.col("video_id").alias("q_video"), F.col("shot_no").alias("q_shot"), F.col("sign").alias("q_sign"))
    return baselines.keyframe_search(signs, asked)


@query("b12_mean_colour_search", f"WITH {S.CONVERSATIONS}, m AS (SELECT video_id, shot_no, (sum(br) // count(*))::INT AS r, (sum(bg) // count(*))::INT AS g, (sum(bb) // count(*))::INT AS b FROM cf GROUP BY ALL), {_KEYFRAME}")
def b12(spark, sf_dir):
    m = features.moments(tables.conversation_frames(spark, sf_dir))
    means = m.select("video_id", "shot_no", F.struct(*[F.floor(F.col(f"s_ba_{c}") / F.col("n")).cast("int").alias(c) for c in "rgb"]).alias("sign"))
    asked = means.where(_hash_ok("video_id", "shot_no")).select(F.col("video_id").alias("q_video"), F.col("shot_no").alias("q_shot"), F.col("sign").alias("q_sign"))
    return baselines.mean_colour_search(means, asked)


@query(
    "b12_histogram_search",
    f"""WITH {S.strips()}, f AS (SELECT * FROM sf QUALIFY row_number() OVER (PARTITION BY video_id, shot_no ORDER BY frame_no) = 1),
    h AS (SELECT video_id, shot_no, c, v // 16 AS b, count(*) AS n FROM (SELECT video_id, shot_no, 0 AS c, unnest(r) AS v FROM f UNION ALL SELECT video_id, shot_no, 1, unnest(g) FROM f UNION ALL SELECT video_id, shot_no, 2, unnest(b) FROM f) GROUP BY ALL),
    q AS (SELECT * FROM h WHERE ('0x' || substr(md5(video_id || '/' || shot_no), 1, 6))::BIGINT % 50 = 0),
    m AS (SELECT q.video_id AS q_video, q.shot_no AS q_shot, h.video_id, h.shot_no, sum(least(q.n, h.n)) AS common FROM q JOIN h ON q.c = h.c AND q.b = h.b GROUP BY ALL),
    p AS (SELECT a.video_id AS q_video, a.shot_no AS q_shot, x.video_id, x.shot_no FROM (SELECT DISTINCT video_id, shot_no FROM q) a JOIN (SELECT DISTINCT video_id, shot_no FROM h) x ON NOT (a.video_id = x.video_id AND a.shot_no = x.shot_no)),
    d AS (SELECT p.*, (174 - 2 * coalesce(common, 0))::INT AS gap FROM p LEFT JOIN m USING (q_video, q_shot, video_id, shot_no))
    SELECT q_video, q_shot, video_id, shot_no, gap, row_number() OVER w::INT AS rank FROM d WINDOW w AS (PARTITION BY q_video, q_shot ORDER BY gap, video_id, shot_no) QUALIFY row_number() OVER w <= 3""",
)
def b12_histogram(spark, sf_dir):
    """First frames of shots by the histogram of their lines."""
    frames = tables.strip_frames(spark, sf_dir)
    firsts = frames.groupBy("video_id", "shot_no").agg(F.min_by("sig", "frame_no").alias("sig"))
    hists = firsts.select("video_id", "shot_no", baselines.histogram(F.col("sig")).alias("h"))
    asked = hists.where(_hash_ok("video_id", "shot_no")).select(F.col("video_id").alias("q_video"), F.col("shot_no").alias("q_shot"), F.col("h").alias("q_h"))
    return baselines.histogram_search(hists, asked)


@query("b13_largest_class", "SELECT lang || '/' || source AS class, count(*) AS n FROM documents GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 1")
def b13(spark, sf_dir):
    return baselines.largest_class(tables.document_classes(spark, sf_dir))


@query("b13_hashed_guess", "SELECT doc_id AS video_id, (('0x' || substr(md5(doc_id::VARCHAR), 1, 8))::BIGINT % 2)::INT AS guess FROM labels")
def b13_hash(spark, sf_dir):
    return baselines.hashed_guess(tables.load(spark, sf_dir, "labels").select(F.col("doc_id").alias("video_id")), 2)


def _methods(frames):
    """Reported cuts of the cascade and three baselines at their defaults."""
    return {
        "cascade": reported(cuts.detect_cuts(frames)),
        "histogram": baselines.histogram_cuts(frames).select("video_id", "frame_no").distinct(),
        "edge change": baselines.edge_change_cuts(frames).select("video_id", "frame_no").distinct(),
        "pixels": baselines.pixel_cuts(frames),
    }


_REPORTED = {
    "cascade": "SELECT video_id, frame_no FROM cv WHERE is_cut",
    "histogram": f"SELECT video_id, frame_no FROM hg WHERE gap >= 20 UNION SELECT video_id, frame_no FROM {_SOFT}",
    "edge change": f"SELECT video_id, frame_no FROM er WHERE ecr >= 0.6 UNION SELECT video_id, frame_no FROM {_EDGE_SOFT}",
    "pixels": "SELECT video_id, frame_no FROM cv_1 WHERE 29 - equal >= 0.5 * 29",
}


def _compared(by: str = "", **options) -> str:
    """Counts and rates of all methods, by a column of the frames if one is named."""
    found = " UNION ALL ".join(f"SELECT '{m}' AS method, * FROM ({q})" for m, q in _REPORTED.items())
    group = f"{by}, " if by else ""
    return f"""WITH {S.strips(**options)}, {S.verdicts()}, {_HIST}, {S.edge_changes()}, found AS ({found}), m AS (SELECT unnest({list(_REPORTED)}) AS method),
    t AS (SELECT video_id, min(frame_no) AS frame_no FROM sf WHERE shot_no > 1 GROUP BY video_id, shot_no),
    c AS (SELECT {group}m.method, count(t.frame_no) AS n_true, count(x.frame_no) AS n_reported, count(x.frame_no) FILTER (t.frame_no IS NOT NULL) AS n_correct
      FROM sf f CROSS JOIN m LEFT JOIN t ON t.video_id = f.video_id AND t.frame_no = f.frame_no LEFT JOIN found x ON x.method = m.method AND x.video_id = f.video_id AND x.frame_no = f.frame_no GROUP BY ALL)
    SELECT {group}method, n_true, n_reported, n_correct, {_RATE_SQL} FROM c"""


@query("w1_methods_compared", _compared(flash=True))
def w1_methods(spark, sf_dir):
    """The cascade and three baselines at their defaults on strips with decoys: recall, precision, F1."""
    frames = _strips(spark, sf_dir)
    truth = tables.truth_cuts(frames)
    out = None
    for name, found in _methods(frames).items():
        row = measures.rates(measures.cut_counts(truth, found)).withColumn("method", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


def _by_column(frames, by):
    """Rates of all methods by a column of the frames: one pass of narrow rows a method."""
    keys = frames.select("video_id", "frame_no", by)
    truth = tables.truth_cuts(frames).withColumn("is_true", F.lit(True))
    out = None
    for name, found in _methods(frames).items():
        rows = keys.join(truth, ["video_id", "frame_no"], "left").join(found.withColumn("is_found", F.lit(True)), ["video_id", "frame_no"], "left")
        sums = rows.groupBy(by).agg(F.count("is_true").alias("n_true"), F.count("is_found").alias("n_reported"), F.count(F.col("is_true") & F.col("is_found")).alias("n_correct"))
        row = measures.with_rates(sums).withColumn("method", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


@query("w2_methods_by_pan", _compared("pan"))
def w2_methods(spark, sf_dir):
    """The cascade beside histogram, edge-change and pixel cuts by how fast the camera pans."""
    return _by_column(_strips(spark, sf_dir, flash=False), "pan")


_FOUND = " UNION ALL ".join(f"SELECT '{m}' AS method, * FROM ({q})" for m, q in _REPORTED.items())


@query(
    "w2_methods_on_dissolves",
    f"""WITH {S.strips(fade=True)}, {S.verdicts()}, {_HIST}, {S.edge_changes()}, found AS ({_FOUND}),
    u AS (SELECT m.method, f.video_id, coalesce(change, -f.frame_no) AS unit, bool_or(change IS NOT NULL) AS t, bool_or(x.frame_no IS NOT NULL) AS r
      FROM sf f CROSS JOIN (SELECT unnest({list(_REPORTED)}) AS method) m LEFT JOIN found x ON x.method = m.method AND x.video_id = f.video_id AND x.frame_no = f.frame_no GROUP BY ALL),
    c AS (SELECT method, count(*) FILTER (t) AS n_true, count(*) FILTER (r) AS n_reported, count(*) FILTER (t AND r) AS n_correct FROM u GROUP BY 1)
    SELECT method, n_true, n_reported, n_correct, {_RATE_SQL} FROM c""",
)
def w2_dissolves(spark, sf_dir):
    """All methods where every other transition is gradual: a transition counts once, found if any of its frames is reported."""
    frames = tables.strip_frames(spark, sf_dir, fade=True)
    unit = F.coalesce("change", -F.col("frame_no"))
    keys = frames.select("video_id", "frame_no", unit.alias("unit"), F.col("change").isNotNull().alias("is_true"))
    out = None
    for name, found in _methods(frames).items():
        units = keys.join(found.withColumn("hit", F.lit(True)), ["video_id", "frame_no"], "left").groupBy("video_id", "unit").agg(F.max("is_true").alias("t"), F.count("hit").alias("hits"))
        real, hit = F.col("t").cast("long"), (F.col("hits") > 0).cast("long")
        sums = units.agg(F.sum(real).alias("n_true"), F.sum(hit).alias("n_reported"), F.sum(real * hit).alias("n_correct"))
        row = measures.with_rates(sums).withColumn("method", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


# Index rows of two clips (clip, shot, first and last frame, deviation of background, of object, difference).
CLIPS = (
    (1, 1, 1, 19, 20.49, 18.05, 2.45), (1, 2, 20, 50, 24.03, 11.59, 12.44), (1, 3, 51, 59, 30.11, 16.07, 14.04), (1, 4, 60, 98, 22.90, 25.73, -2.82), (1, 5, 99, 116, 16.59, 21.78, -5.19),
    (1, 6, 117, 153, 34.23, 17.81, 16.42), (1, 7, 154, 172, 18.67, 19.37, -0.70), (1, 8, 173, 199, 25.59, 38.01, -12.41), (1, 9, 200, 205, 13.10, 13.97, -0.88), (1, 10, 206, 237, 8.88, 13.31, -4.43),
    (2, 1, 1, 8, 4.40, 0.89, 3.52), (2, 2, 9, 14, 2.65, 21.73, -19.09), (2, 3, 15, 22, 5.30, 6.54, -1.24), (2, 4, 23, 33, 11.42, 5.84, 5.58), (2, 5, 34, 73, 7.57, 20.89, -13.32),
    (2, 6, 74, 89, 11.24, 8.31, 2.93), (2, 7, 90, 96, 2.81, 35.07, -32.26), (2, 8, 97, 103, 11.24, 7.54, 3.69), (2, 9, 104, 116, 1.88, 17.23, -15.35), (2, 10, 117, 118, 8.01, 7.16, 0.84),
)
_CLIPS = f"ix(video_id, shot_no, start_frame, end_frame, sd_ba, sd_oa, diff) AS (SELECT c1::BIGINT, c2, c3, c4, c5::DOUBLE, c6::DOUBLE, c7::DOUBLE FROM (VALUES {', '.join(map(str, CLIPS))}) v(c1, c2, c3, c4, c5, c6, c7))"


def _clips(spark):
    rows = spark.createDataFrame([("all", *r) for r in CLIPS], "class string, video_id long, shot_no int, start_frame int, end_frame int, sd_ba double, sd_oa double, diff double")
    return rows


@query("w9_clip_examples", f"WITH {LIX} SELECT q.video_id AS q_video, q.shot_no AS q_shot, x.video_id, x.shot_no FROM ix x JOIN ix q ON x.video_id // 2 = q.video_id // 2 AND abs(x.diff - q.diff) <= 1.0 AND abs(x.sd_ba - q.sd_ba) <= 1.0 AND NOT (x.video_id = q.video_id AND x.shot_no = q.shot_no)")
def w9(spark, sf_dir):
    """Suppliers as clips, two by two: every shot of two clips as an example, searched in both clips."""
    index = search.build_index(features.shot_variance(tables.line_frames(spark, sf_dir)))
    index = index.withColumn("class", F.floor(F.col("video_id") / 2).cast("string"))
    return search.similar_shots(index, index, same_class=True).select("q_video", "q_shot", "video_id", "shot_no")


@query(
    "w9_clip_nearest",
    f"""WITH {_CLIPS}, d AS (SELECT q.video_id AS q_video, q.shot_no AS q_shot, x.video_id, x.shot_no, sqrt((x.diff - q.diff) ** 2 + (x.sd_ba - q.sd_ba) ** 2) AS distance FROM ix x JOIN ix q ON x.video_id <> q.video_id)
    SELECT q_video, q_shot, row_number() OVER w::INT AS rank, video_id, shot_no, round(distance, 6) AS distance FROM d WINDOW w AS (PARTITION BY q_video, q_shot ORDER BY distance, video_id, shot_no) QUALIFY row_number() OVER w <= 3""",
)
def w9_nearest(spark, sf_dir):
    """For every shot of one clip the three nearest of the other."""
    index = _clips(spark)
    parts = [search.nearest_shots(index.where(F.col("video_id") != v), search.query_frame(index.where(F.col("video_id") == v))) for v in (1, 2)]
    return parts[0].unionByName(parts[1]).withColumn("distance", F.round("distance", 6))


@query("m5_histogram_sensitivity", f"WITH {S.strips(True)}, {_HIST}, t AS (SELECT video_id, min(frame_no) AS frame_no FROM sf WHERE shot_no > 1 GROUP BY video_id, shot_no) SELECT th::INT AS threshold, (SELECT count(*) FROM t) AS n_true, count(*) FILTER (gap >= th) AS n_reported, count(*) FILTER (gap >= th AND t.frame_no IS NOT NULL) AS n_correct FROM hg LEFT JOIN t ON t.video_id = hg.video_id AND t.frame_no = hg.frame_no, range(5, 100, 5) g(th) GROUP BY 1")
def m5_hist(spark, sf_dir):
    """Accuracy of hard histogram cuts over its threshold: the sensitivity that the cascade is meant to avoid."""
    frames = _strips(spark, sf_dir)
    gaps = baselines.histogram_gaps(frames)
    truth = tables.truth_cuts(frames).withColumn("is_true", F.lit(True))
    grid = spark.range(5, 100, 5).select(F.col("id").cast("int").alias("threshold"))
    rows = gaps.join(truth, ["video_id", "frame_no"], "left").join(grid)
    hit, real = F.col("gap") >= F.col("threshold"), F.coalesce("is_true", F.lit(False))
    return rows.groupBy("threshold").agg(
        F.sum(real.cast("long")).alias("n_true"), F.sum(hit.cast("long")).alias("n_reported"), F.sum((hit & real).cast("long")).alias("n_correct")
    )


@query("m6_same_label_share")
def m6(spark, sf_dir):
    """Retrieval judged by document labels, which carry no colour: expected near the floor of b13."""
    from framewise.operators.state import checkpointed

    frames = tables.document_frames(spark, sf_dir)
    # written once: it is searched, and the examples are its rows
    index = checkpointed(search.build_index(features.shot_variance(frames)))
    found = search.nearest_shots(index, search.query_frame(_examples(index)))
    labels = tables.load(spark, sf_dir, "labels").select(F.col("doc_id").alias("video_id"), F.col("quality").alias("class"))
    return measures.same_class_share(found, labels)


@query("m8_index_rows_per_query", f"WITH {LIX}, {PAIRS} SELECT q_video, q_shot, count(*) FILTER (dx <= 1 AND dy <= 1) AS matches, count(*) + 1 AS shots FROM pr GROUP BY ALL")
def m8(spark, sf_dir):
    index = line_index(spark, sf_dir)
    asked = search.query_frame(_examples(index))
    found = search.search_box_many(index, asked).where(search.not_itself()).groupBy("q_video", "q_shot").agg(F.count("*").alias("n"))
    total = index.agg(F.count("*").alias("shots"))
    return asked.join(found, ["q_video", "q_shot"], "left").join(total).select("q_video", "q_shot", F.coalesce("n", F.lit(0)).cast("long").alias("matches"), "shots")


@query("m9_compression", f"WITH {S.strips()}, n AS (SELECT count(*) AS f, count(DISTINCT video_id * 10 + shot_no) AS s FROM sf) SELECT f * 57600 AS pixels, f * 759 AS signatures, f * 6 AS signs, s * 60 AS index_bytes FROM n")
def m9(spark, sf_dir):
    """Bytes of the same frames as 120 x 160 pixels, as 253-pixel lines, as two signs, as index rows."""
    n = tables.strip_frames(spark, sf_dir).agg(F.count("*").alias("f"), F.countDistinct("video_id", "shot_no").alias("s"))
    return n.select((F.col("f") * 57600).alias("pixels"), (F.col("f") * 759).alias("signatures"), (F.col("f") * 6).alias("signs"), (F.col("s") * 60).alias("index_bytes"))


@query("w8_benchmark_queries", f"""WITH {S.DOCUMENTS}, {S.index('df')}, {S._word_frames('bf', 'SELECT item_id AS video_id, 1 AS shot_no, text FROM benchmark')},
    q AS (SELECT video_id, sqrt(coalesce(var_samp(br), 0) + coalesce(var_samp(bg), 0) + coalesce(var_samp(bb), 0)) AS b, sqrt(coalesce(var_samp(fr), 0) + coalesce(var_samp(fg), 0) + coalesce(var_samp(fb), 0)) AS o FROM bf GROUP BY 1)
    SELECT q.video_id AS item_id, x.video_id, x.shot_no FROM ix x JOIN q ON abs(x.diff - (q.b - q.o)) <= 1 AND abs(x.sd_ba - q.b) <= 1""")
def w8(spark, sf_dir):
    """Benchmark passages as outside examples against all lines of all documents."""
    index = search.build_index(features.shot_variance(tables.document_frames(spark, sf_dir)))
    outside = tables.word_frames(tables.load(spark, sf_dir, "benchmark"), F.col("item_id"), F.lit(1), F.col("text"))
    asked = search.query_frame(search.build_index(features.shot_variance(outside)))
    return search.search_box_many(index, asked).select(F.col("q_video").alias("item_id"), "video_id", "shot_no")


@query("w10_within_document_class", f"""WITH {S.DOCUMENTS}, {S.index('df')}, c AS (SELECT doc_id AS video_id, lang || '/' || source AS class FROM documents), x AS (SELECT ix.*, class FROM ix JOIN c ON c.video_id = ix.video_id)
    SELECT q.class, count(*) AS matches FROM x JOIN (SELECT * FROM x WHERE {_EXAMPLE}) q ON x.class = q.class AND abs(x.diff - q.diff) <= 1 AND abs(x.sd_ba - q.sd_ba) <= 1 AND NOT (x.video_id = q.video_id AND x.shot_no = q.shot_no) GROUP BY 1""")
def w10(spark, sf_dir):
    index = search.build_index(features.shot_variance(tables.document_frames(spark, sf_dir)), tables.document_classes(spark, sf_dir))
    return search.similar_shots(index, _examples(index), same_class=True).groupBy("class").agg(F.count("*").alias("matches"))


_PAGE_SHOTS = "sn AS (SELECT f.*, (sum(coalesce(c.is_cut, false)::INT) OVER (PARTITION BY f.video_id ORDER BY f.frame_no) + 1)::INT AS shot_no FROM sf f LEFT JOIN cv c ON f.video_id = c.video_id AND f.frame_no = c.frame_no)"


@query(
    "w11_pages_end_to_end",
    f"WITH {_PAGE_SG}, sf AS (SELECT *, {_sign_sql(61)} FROM sg), {S.verdicts(length=61)}, {_PAGE_SHOTS}, {S.index('sn')} SELECT video_id, shot_no, start_frame, end_frame, round(sd_ba, 6) AS sd_ba, round(sd_oa, 6) AS sd_oa, round(diff, 6) AS diff FROM ix",
)
def w11(spark, sf_dir):
    """Pages as pixel grids to index rows: reduction, cuts, variances."""
    from framewise.functions import pyramid

    frames = pyramid.reduce_frames(tables.page_grids(spark, sf_dir), 24, 32, engine="arrow")
    index = search.build_index(features.shot_variance(cuts.segment(frames, engine="arrow")))
    return index.select(*INDEX, *[F.round(c, 6).alias(c) for c in ("sd_ba", "sd_oa", "diff")])


@query("w12_line_variances", f"WITH {LIX} SELECT count(*) AS shots, sum(n_frames)::BIGINT AS frames, round(avg(sd_ba), 6) AS mean_ba, round(avg(sd_oa), 6) AS mean_oa FROM ix")
def w12(spark, sf_dir):
    shots = features.shot_variance(tables.line_frames(spark, sf_dir))
    return shots.agg(F.count("*").alias("shots"), F.sum("n_frames").alias("frames"), F.round(F.avg(F.sqrt("var_ba")), 6).alias("mean_ba"), F.round(F.avg(F.sqrt("var_oa")), 6).alias("mean_oa"))
