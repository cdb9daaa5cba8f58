"""Queries: geometry, pyramid, cuts."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from framewise.functions import geometry, pyramid
from framewise.operators import cuts, features, measures
from framewise.plans import fragments as S
from framewise.plans.registry import query
from framewise.sources import tables


def ba():
    return [F.col(f"ba.{c}").alias(f"b{c}") for c in "rgb"]


def oa():
    return [F.col(f"oa.{c}").alias(f"f{c}") for c in "rgb"]


#: Numbers and formats of the parts: an index of the size set, a length, rows and columns.
_PART_J, _PART_N = "1 + p_size % 15", "1 + floor(p_retailprice * 10)::BIGINT % 400"
_PART_ROWS, _PART_COLS = "8 + 8 * (p_size % 15)", "8 + 8 * (floor(p_retailprice)::BIGINT % 20)"
_NEAREST = "(SELECT s FROM (SELECT (2 ** (j + 1) - 3)::INT AS s FROM range(1, 12) t(j)) ORDER BY abs(s - {0}), s DESC LIMIT 1)"


def part_numbers(spark, sf_dir):
    """Every part with j, n, rows and cols."""
    price = F.floor("p_retailprice")
    return tables.load(spark, sf_dir, "part").select(
        F.col("p_partkey").cast("long").alias("p_partkey"), (1 + F.col("p_size") % 15).cast("int").alias("j"), (1 + F.floor(F.col("p_retailprice") * 10) % 400).cast("int").alias("n"),
        (8 + 8 * (F.col("p_size") % 15)).cast("int").alias("rows"), (8 + 8 * (price % 20)).cast("int").alias("cols"),
    )


@query("g1_size_set", f"SELECT p_partkey, j::INT AS j, (1 + coalesce((SELECT sum(2 ** i) FROM range(2, 16) t(i) WHERE i <= j), 0))::INT AS size FROM (SELECT p_partkey, {_PART_J} AS j FROM part)")
def g1(spark, sf_dir):
    """The size of every part's index in the size set."""
    return part_numbers(spark, sf_dir).select("p_partkey", "j", geometry.size_at_col(F.col("j").cast("long")).alias("size"))


@query("g2_nearest_size", f"SELECT p_partkey, n::INT AS n, {_NEAREST.format('n')} AS size FROM (SELECT p_partkey, {_PART_N} AS n FROM part)")
def g2(spark, sf_dir):
    """The size nearest to every part's length."""
    return part_numbers(spark, sf_dir).select("p_partkey", "n", geometry.nearest_size_col(F.col("n").cast("long")).alias("size"))


def _estimates(more: int = 0) -> str:
    return f"""e AS (SELECT p_partkey, r::INT AS rows, c::INT AS cols, w::INT AS w, (c - 2 * w)::INT AS b, (r - w)::INT AS h, (c + 2 * (r - w))::INT AS l
    FROM (SELECT p_partkey, r, c, greatest(1, c // 10) AS w FROM (SELECT p_partkey, {more} + {_PART_ROWS} AS r, {_PART_COLS} AS c FROM part)))"""


@query("g3_estimates", f"WITH {_estimates()} SELECT p_partkey, rows, cols, w, b, h, l FROM e")
def g3(spark, sf_dir):
    """Widths and heights of the areas of every part's format."""
    e = geometry.estimate_cols(F.col("rows"), F.col("cols"))
    return part_numbers(spark, sf_dir).select("p_partkey", "rows", "cols", e.alias("e")).select("p_partkey", "rows", "cols", "e.w", "e.b", "e.h", F.col("e.L").alias("l"))


@query("g4_layouts", f"WITH {_estimates(16)} SELECT p_partkey, rows, cols, {', '.join(f'{_NEAREST.format(c)} AS {c}' for c in ('w', 'l', 'h', 'b'))} FROM e")
def g4(spark, sf_dir):
    """The layout of every part's format, 16 rows higher so that an object is left: its estimates at the nearest sizes."""
    e = geometry.estimate_cols(F.col("rows"), F.col("cols"))
    sizes = [geometry.nearest_size_col(F.col(f"e.{c}").cast("long")).alias(c.lower()) for c in ("w", "L", "h", "b")]
    higher = part_numbers(spark, sf_dir).withColumn("rows", F.col("rows") + 16)
    return higher.select("p_partkey", "rows", "cols", e.alias("e")).select("p_partkey", "rows", "cols", *sizes)


_PLACES = """u AS (SELECT line, place, least(2, ((2 * line + 1) * 3) // 10) AS d, least(73, ((2 * place + 1) * 74) // 122) AS u FROM range(0, 5) a(line), range(0, 61) b(place)),
    pl AS (SELECT 'band' AS area, line, place, CASE WHEN u < 21 THEN (23 - u) * 32 + d WHEN u < 53 THEN d * 32 + u - 21 ELSE (u - 50) * 32 + 31 - d END AS position FROM u UNION ALL
    SELECT 'object', line, place, (3 + least(20, ((2 * line + 1) * 21) // 58)) * 32 + 3 + least(25, ((2 * place + 1) * 26) // 58) FROM range(0, 29) a(line), range(0, 29) b(place))"""


def _grid(table: str = "documents", key: str = "doc_id", text: str = "text", area: int = 108) -> str:
    """px: video_id, frame_no and code points of the whole text, the last frame padded."""
    whole = f"coalesce({text}, '')"
    return f"""
t AS (SELECT {key} AS video_id, rpad({whole}, (greatest(1, (length({whole}) + {area - 1}) // {area}) * {area})::INT, ' ') AS t FROM {table}),
f AS (SELECT video_id, k::INT AS frame_no, substr(t, ((k - 1) * {area} + 1)::INT, {area}) AS t FROM (SELECT video_id, t, unnest(range(1, length(t) // {area} + 1)) AS k FROM t)),
px AS (SELECT video_id, frame_no, list_transform(string_split(t, ''), lambda c: unicode(c)) AS p FROM f)"""


_GRID = _grid()
_PAGES = _grid("pages", "page_id", "html", 768)


@query("g5_band_positions", f"WITH {_PLACES}, {_PAGES}, v AS (SELECT i - 1 AS position, sum(p[i] % 256)::BIGINT AS red FROM px, range(1, 769) x(i) GROUP BY 1) SELECT area, line::INT AS line, place::INT AS place, pl.position::INT AS position, red FROM pl JOIN v USING (position)")
def g5(spark, sf_dir):
    """Where band and object take their pixels from, with the sum of the red levels there over all frames of all pages."""
    band, area = geometry.band_positions(24, 32), geometry.object_positions(24, 32)
    rows = [("band", k, i, p) for k, line in enumerate(band) for i, p in enumerate(line)] + [("object", k, i, p) for k, line in enumerate(area) for i, p in enumerate(line)]
    places = spark.createDataFrame(rows, "area string, line int, place int, position int")

    def sums(batches):
        total, frames = np.zeros(24 * 32, np.int64), 0
        for batch in batches:
            frames += batch.num_rows
            pixels = batch.column(0).flatten().to_numpy().reshape(batch.num_rows, -1)
            total += (pixels >> 16).sum(axis=0, dtype=np.int64)
        if frames:
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(total), dtype=np.int32)), pa.array(total)], ["position", "red"])

    levels = tables.page_grids(spark, sf_dir).select("pix").mapInArrow(sums, "position int, red long").groupBy("position").agg(F.sum("red").alias("red"))
    return places.join(levels, "position").select("area", "line", "place", "position", "red")


@query("g6_unroll", f"WITH {_GRID} SELECT video_id, frame_no, x[1]::INT AS place, (p[x[2] + 1] % 256)::INT AS r FROM px, (SELECT unnest({[[i, p] for i, p in enumerate(geometry.band_positions(9, 12)[0])]}) AS x)")
def g6(spark, sf_dir):
    """The strip of one-pixel height of small text grids: red levels by place."""
    line = geometry.band_positions(9, 12)[0]
    frames = tables.document_grids(spark, sf_dir)
    strip = F.transform(F.array(*[F.lit(p) for p in line]), lambda p: pyramid.channel(F.get("pix", p), "r"))
    return frames.select("video_id", "frame_no", F.posexplode(strip).alias("place", "r"))


@query(
    "p1_line_step",
    f"""WITH {S.strips()} SELECT video_id, frame_no, list_sum(list_transform(range(1, 14), lambda k: (r[2*k-1] + 5*r[2*k] + 8*r[2*k+1] + 5*r[2*k+2] + r[2*k+3]) * k))::BIGINT AS checksum FROM sf""",
)
def p1(spark, sf_dir):
    """One step on the red line of every strip; the thirteen sums weighted by place."""
    frames = tables.strip_frames(spark, sf_dir)
    step = pyramid.reduce_line(F.transform("sig", lambda p: p["r"]), 29)
    return frames.select("video_id", "frame_no", F.aggregate(F.transform(step, lambda v, k: v * (k + 1)), F.lit(0).cast("long"), lambda a, v: a + v).alias("checksum"))


_STEP = "((l[2*k-1] + 5*l[2*k] + 8*l[2*k+1] + 5*l[2*k+2] + l[2*k+3]) * 2 + 20) // 40"


def _levels(length: int) -> str:
    """Sign of a line, rounded at every step."""
    line, n = "{c}", length
    while n > 1:
        n = (n - 3) // 2
        line = f"list_transform([{line}], lambda l: list_transform(range(1, {n + 1}), lambda k: {_STEP}))[1]"
    return f"{line}[1]"


def _sign_sql(length: int = 29) -> str:
    w, total = pyramid.weights(length)
    return ", ".join(f"((2 * list_sum(list_transform(range(1, {length + 1}), lambda i: {c}[i] * ({w})[i])) + {total}) // {2 * total})::INT AS b{c}" for c in "rgb")


#: Levels of place x of px, a character.
_TEXT_LEVELS = {"r": "p[x + 1] % 256", "g": "(5 * p[x + 1] + 7) % 256", "b": "(11 * p[x + 1] + 3) % 256"}


def _band_sql(rows: int, cols: int, value: dict = _TEXT_LEVELS) -> str:
    band = geometry.band_positions(rows, cols)
    w, total = pyramid.weights(len(band))
    places = [list(x) for x in zip(*band, strict=True)]
    return ", ".join(
        f"list_transform({places}, lambda q: ((2 * list_sum(list_transform(range(1, {len(band) + 1}), lambda k: list_transform(q, lambda x: {value[c]})[k] * ({w})[k])) + {total}) // {2 * total})::INT) AS {c}"
        for c in "rgb"
    )


def _object_sql(rows: int, cols: int, value: dict = _TEXT_LEVELS) -> str:
    positions, w, total = pyramid.object_weights(rows, cols)
    return ", ".join(
        f"((2 * list_sum(list_transform(list_zip(list_transform({positions}, lambda x: {value[c]}), {w}), lambda z: z[1]::BIGINT * z[2])) + {total}) // {2 * total})::INT AS f{c}" for c in "rgb"
    )


_SIGN = _sign_sql()
_SIGNS = f"WITH {_GRID}, sg AS (SELECT video_id, frame_no, {_band_sql(9, 12)}, {_object_sql(9, 12)} FROM px) SELECT video_id, frame_no, {_SIGN}, fr, fg, fb FROM sg"
_PAGE_SG = f"{_PAGES}, sg AS (SELECT video_id, frame_no, {_band_sql(24, 32)}, {_object_sql(24, 32)} FROM px)"


@query("p5_document_signs", _SIGNS)
def p5(spark, sf_dir):
    """Text grids of 9 x 12 characters, pixels to both signs by folded weights."""
    return pyramid.reduce_frames(tables.document_grids(spark, sf_dir), 9, 12, engine="arrow").select("video_id", "frame_no", *ba(), *oa())


@query("p5_document_signs_native", _SIGNS)
def p5_native(spark, sf_dir):
    """The same signs by expressions inside the row."""
    return pyramid.reduce_frames(tables.document_grids(spark, sf_dir), 9, 12).select("video_id", "frame_no", *ba(), *oa())


@query("p2_page_signatures", f"WITH {_PAGE_SG} SELECT video_id, frame_no, place::INT AS place, r[place] AS r, g[place] AS g, b[place] AS b FROM (SELECT *, unnest(range(1, 62)) AS place FROM sg)")
def p2(spark, sf_dir):
    """The column step: bands five pixels wide become lines of 61."""
    done = pyramid.reduce_frames(tables.page_grids(spark, sf_dir), 24, 32, engine="arrow")
    return done.select("video_id", "frame_no", F.posexplode("sig").alias("at", "p")).select("video_id", "frame_no", (F.col("at") + 1).alias("place"), "p.r", "p.g", "p.b")


@query("p7_page_signs_arrow", f"WITH {_PAGE_SG} SELECT video_id, frame_no, {_sign_sql(61)}, fr, fg, fb FROM sg")
def p7(spark, sf_dir):
    """Grids of 24 x 32 characters by the matrix engine."""
    return pyramid.reduce_frames(tables.page_grids(spark, sf_dir), 24, 32, engine="arrow").select("video_id", "frame_no", *ba(), *oa())


@query(
    "p6_round_every_level",
    f"WITH {_PAGE_SG}, e AS (SELECT *, {_sign_sql(61)}, {', '.join(_levels(61).replace('{c}', c) + f' AS l{c}' for c in 'rgb')} FROM sg) SELECT greatest(abs(br - lr), abs(bg - lg), abs(bb - lb))::INT AS gap, count(*) AS frames FROM e GROUP BY 1",
)
def p6(spark, sf_dir):
    """How far signs move if every step rounds: frames by largest difference."""
    frames = tables.page_grids(spark, sf_dir)
    end, each = (pyramid.reduce_frames(frames, 24, 32, engine="arrow", round_at=r) for r in ("end", "level"))
    from framewise.functions.signs import max_gap

    joined = end.alias("a").join(each.alias("b"), ["video_id", "frame_no"])
    return joined.groupBy(max_gap(F.col("a.ba"), F.col("b.ba")).alias("gap")).agg(F.count("*").alias("frames"))


@query("c1_with_previous", f"WITH {S.strips()} SELECT video_id, frame_no, br, bg, bb, lag(br) OVER w AS pbr, lag(bg) OVER w AS pbg, lag(bb) OVER w AS pbb FROM sf WINDOW w AS (PARTITION BY video_id ORDER BY frame_no) QUALIFY lag(br) OVER w IS NOT NULL")
def c1(spark, sf_dir):
    return cuts.with_previous(tables.strip_frames(spark, sf_dir)).select("video_id", "frame_no", *ba(), *[F.col(f"prev_ba.{c}").alias(f"pb{c}") for c in "rgb"])


def _verdicts(**options) -> str:
    return f"WITH {S.strips()}, {S.verdicts(**options)} SELECT video_id, frame_no, is_cut, stage, score FROM cv"


def _columns(df):
    return df.select("video_id", "frame_no", "is_cut", "stage", "score")


@query("c2_stage_sign", _verdicts(stages=(1,)))
def c2(spark, sf_dir):
    return _columns(cuts.single_stage(tables.strip_frames(spark, sf_dir), 1))


@query("c3_stage_aligned", _verdicts(stages=(2,)))
def c3(spark, sf_dir):
    return _columns(cuts.single_stage(tables.strip_frames(spark, sf_dir), 2))


@query("c4_stage_shift", _verdicts(stages=(3,)))
def c4(spark, sf_dir):
    return _columns(cuts.single_stage(tables.strip_frames(spark, sf_dir), 3))


@query("c5_detect_cuts", _verdicts())
def c5(spark, sf_dir):
    return _columns(cuts.detect_cuts(tables.strip_frames(spark, sf_dir)))


@query("c5_detect_cuts_native", _verdicts())
def c5_native(spark, sf_dir):
    return _columns(cuts.detect_cuts(tables.strip_frames(spark, sf_dir), engine="native"))


@query("c6_without_shift", _verdicts(stages=(1, 2)))
def c6(spark, sf_dir):
    """Ablation: the two quick tests alone."""
    return _columns(cuts.detect_cuts(tables.strip_frames(spark, sf_dir), cuts.CutParams(stages=(1, 2))))


@query("c7_stage_profile", f"WITH {S.strips()}, {S.verdicts()} SELECT stage, is_cut, count(*) AS pairs FROM cv GROUP BY ALL")
def c7(spark, sf_dir):
    return cuts.stage_profile(cuts.detect_cuts(tables.strip_frames(spark, sf_dir)))


_SHOTS = "sn AS (SELECT f.video_id, f.frame_no, (sum(coalesce(c.is_cut, false)::INT) OVER (PARTITION BY f.video_id ORDER BY f.frame_no) + 1)::INT AS shot_no FROM sf f LEFT JOIN cv c ON f.video_id = c.video_id AND f.frame_no = c.frame_no)"


@query("c8_shots", f"WITH {S.strips()}, {S.verdicts()}, {_SHOTS} SELECT video_id, shot_no, min(frame_no) AS start_frame, max(frame_no) AS end_frame, count(*) AS n_frames FROM sn GROUP BY ALL")
def c8(spark, sf_dir):
    return cuts.shots_of(cuts.segment(tables.strip_frames(spark, sf_dir), engine="arrow"))


@query("c9_thin", f"WITH {S.strips()} SELECT video_id, frame_no, shot_no FROM sf WHERE (frame_no - 1) % 3 = 0")
def c9(spark, sf_dir):
    return cuts.thin(tables.strip_frames(spark, sf_dir), 3).select("video_id", "frame_no", "shot_no")


@query("c10_detect_cuts_chunked", _verdicts())
def c10(spark, sf_dir):
    return _columns(cuts.detect_cuts_chunked(cuts.chunked(tables.strip_frames(spark, sf_dir), 16)))


def _on(condition: str) -> str:
    """Verdicts on the frames that are left."""
    return f"WITH {S.strips()}, sl AS (SELECT * FROM sf WHERE {condition}), {S.verdicts(frames='sl')} SELECT video_id, frame_no, is_cut, stage, score FROM cv"


@query("c10_chunked_thinned", _on("(frame_no - 1) % 3 = 0"))
def c10_thinned(spark, sf_dir):
    """Every third frame in chunks of four frame numbers: some hold one frame or none."""
    return _columns(cuts.detect_cuts_chunked(cuts.chunked(cuts.thin(tables.strip_frames(spark, sf_dir), 3), 4)))


@query("c10_chunked_gapped", _on("frame_no % 40 < 20 OR video_id % 3 = 0"))
def c10_gapped(spark, sf_dir):
    """Frames missing over more than two whole chunks."""
    left = tables.strip_frames(spark, sf_dir).where("frame_no % 40 < 20 OR video_id % 3 = 0")
    return _columns(cuts.detect_cuts_chunked(cuts.chunked(left, 8)))


def reported(verdicts):
    return verdicts.where("is_cut").select("video_id", "frame_no")


_COUNTS = """
tr AS (SELECT video_id, min(frame_no) AS frame_no FROM sf WHERE shot_no > 1 GROUP BY video_id, shot_no),
ct AS (SELECT video_id, count(*) FILTER (t) AS n_true, count(*) FILTER (r) AS n_reported, count(*) FILTER (t AND r) AS n_correct FROM
  (SELECT coalesce(a.video_id, b.video_id) AS video_id, a.frame_no IS NOT NULL AS t, b.frame_no IS NOT NULL AS r FROM tr a FULL JOIN (SELECT * FROM cv WHERE is_cut) b ON a.video_id = b.video_id AND a.frame_no = b.frame_no) GROUP BY ALL)"""
_RATES = "recall, precision, f1"
_RATE_SQL = "CASE WHEN n_true > 0 THEN n_correct::DOUBLE / n_true END AS recall, CASE WHEN n_reported > 0 THEN n_correct::DOUBLE / n_reported END AS precision, CASE WHEN n_true + n_reported > 0 THEN 2 * n_correct::DOUBLE / (n_true + n_reported) END AS f1"


def _counts(spark, sf_dir, flash=False, params=cuts.CutParams()):
    frames = tables.strip_frames(spark, sf_dir, flash=flash)
    return measures.cut_counts(tables.truth_cuts(frames), reported(cuts.detect_cuts(frames, params)))


@query("m1_m2_recall_precision", f"WITH {S.strips()}, {S.verdicts()}, {_COUNTS} SELECT video_id, n_true, n_reported, n_correct, {_RATE_SQL} FROM ct")
def m12(spark, sf_dir):
    return measures.with_rates(_counts(spark, sf_dir))


@query(
    "m3_by_category",
    f"""WITH {S.strips()}, {S.verdicts()}, {_COUNTS}, g AS (SELECT video_id % 6 AS category, video_id, (2 - grouping(video_id % 6) - grouping(video_id))::INT AS depth, sum(n_true)::BIGINT AS n_true, sum(n_reported)::BIGINT AS n_reported, sum(n_correct)::BIGINT AS n_correct
    FROM ct GROUP BY ROLLUP (video_id % 6, video_id)) SELECT category::BIGINT AS category, video_id, depth, n_true, n_reported, n_correct, {_RATE_SQL} FROM g""",
)
def m3(spark, sf_dir):
    return measures.by_category(_counts(spark, sf_dir), F.col("video_id") % 6)


@query(
    "m3_macro_micro",
    f"""WITH {S.strips(True)}, {S.verdicts()}, {_COUNTS}, r AS (SELECT {_RATE_SQL} FROM ct), s AS (SELECT sum(n_true) AS n_true, sum(n_reported) AS n_reported, sum(n_correct) AS n_correct FROM ct)
    SELECT round(avg(recall), 9) AS macro_recall, round(avg(precision), 9) AS macro_precision, (SELECT n_correct::DOUBLE / n_true FROM s) AS micro_recall, (SELECT n_correct::DOUBLE / n_reported FROM s) AS micro_precision FROM r""",
)
def m3_macro(spark, sf_dir):
    """With decoys: unweighted means beside the rates of the sums."""
    m = measures.macro(_counts(spark, sf_dir, flash=True))
    return m.select(F.round("macro_recall", 9).alias("macro_recall"), F.round("macro_precision", 9).alias("macro_precision"), "micro_recall", "micro_precision")


@query("w1_recall_precision_with_decoys", f"WITH {S.strips(True)}, {S.verdicts()}, {_COUNTS}, g AS (SELECT video_id % 6 AS category, sum(n_true)::BIGINT AS n_true, sum(n_reported)::BIGINT AS n_reported, sum(n_correct)::BIGINT AS n_correct FROM ct GROUP BY 1) SELECT category::BIGINT AS category, n_true, n_reported, n_correct, {_RATE_SQL} FROM g")
def w1(spark, sf_dir):
    return measures.rates(_counts(spark, sf_dir, flash=True).withColumn("category", F.col("video_id") % 6), "category")


@query(
    "w2_stages_by_pan",
    f"WITH {S.strips()}, {S.verdicts()} SELECT f.pan, stage, is_cut, count(*) AS pairs FROM cv JOIN sf f ON f.video_id = cv.video_id AND f.frame_no = cv.frame_no GROUP BY ALL",
)
def w2(spark, sf_dir):
    """Which stage decides, by how fast the camera pans: shifting is what stage 3 must survive."""
    frames = tables.strip_frames(spark, sf_dir)
    verdict = cuts.detect_cuts(frames)
    return verdict.join(frames.select("video_id", "frame_no", "pan"), ["video_id", "frame_no"]).groupBy("pan", "stage", "is_cut").agg(F.count("*").alias("pairs"))


def _every(spark, sf_dir, every):
    """Cuts on every n-th frame; a true cut lies at the first kept frame of its shot."""
    thinned = cuts.thin(tables.strip_frames(spark, sf_dir), every)
    return measures.rates(measures.cut_counts(tables.truth_cuts(thinned), reported(cuts.detect_cuts(thinned)))).select(F.lit(every).alias("every"), "n_true", "n_reported", "n_correct", "recall", "precision", "f1")


def _rates_of(name: str, frames: str, reported: str) -> str:
    """name: n_true, n_reported, n_correct of ``reported`` (video_id, frame_no) on ``frames``."""
    return f"""{name} AS (SELECT count(*) FILTER (t) AS n_true, count(*) FILTER (r) AS n_reported, count(*) FILTER (t AND r) AS n_correct FROM
  (SELECT a.frame_no IS NOT NULL AS t, b.frame_no IS NOT NULL AS r FROM (SELECT video_id, min(frame_no) AS frame_no FROM {frames} WHERE shot_no > 1 GROUP BY video_id, shot_no) a
   FULL JOIN ({reported}) b ON a.video_id = b.video_id AND a.frame_no = b.frame_no))"""


_THINNED = ", ".join(
    f"s{n} AS (SELECT * FROM sf WHERE (frame_no - 1) % {n} = 0), {S.verdicts(frames=f's{n}', name=f'v{n}')}, {_rates_of(f'r{n}', f's{n}', f'SELECT video_id, frame_no FROM v{n} WHERE is_cut')}"
    for n in (1, 2, 3, 5)
)


@query("w3_thinning", f"WITH {S.strips()}, {_THINNED} " + " UNION ALL ".join(f"SELECT {n}::INT AS every, n_true, n_reported, n_correct, {_RATE_SQL} FROM r{n}" for n in (1, 2, 3, 5)))
def w3(spark, sf_dir):
    """Recall and precision by thinning: 1, 2, 3, 5."""
    parts = [_every(spark, sf_dir, n) for n in (1, 2, 3, 5)]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


@query(
    "m5_sensitivity",
    f"""WITH {S.strips()}, {S.verdicts(stages=(2, 3))}, g AS (SELECT video_id, frame_no, greatest(abs(br - pbr), abs(bg - pbg), abs(bb - pbb)) AS gap FROM cv_1),
    t AS (SELECT video_id, min(frame_no) AS frame_no FROM sf WHERE shot_no > 1 GROUP BY video_id, shot_no),
    x AS (SELECT th AS sign_tol, count(t.frame_no) AS n_true, count(*) FILTER (is_cut AND gap * 100 >= th * 256) AS n_reported, count(t.frame_no) FILTER (is_cut AND gap * 100 >= th * 256) AS n_correct
      FROM cv JOIN g ON g.video_id = cv.video_id AND g.frame_no = cv.frame_no LEFT JOIN t ON t.video_id = cv.video_id AND t.frame_no = cv.frame_no, range(0, 11) y(th) GROUP BY 1)
    SELECT sign_tol, n_true, n_reported, n_correct, {_RATE_SQL} FROM x""",
)
def m5(spark, sf_dir):
    """Recall and precision over a grid of sign tolerances, in one pass over the pairs: the grid multiplies narrow rows."""
    frames = tables.strip_frames(spark, sf_dir)
    from framewise.functions.signs import max_gap

    full = cuts.judge(cuts.with_previous(frames), cuts.CutParams(stages=(2, 3)))
    gaps = cuts.with_previous(frames).select("video_id", "frame_no", max_gap(F.col("prev_ba"), F.col("ba")).alias("gap"))
    grid = spark.range(0, 11).select(F.col("id").alias("sign_tol"))
    truth = tables.truth_cuts(frames).withColumn("is_true", F.lit(True))
    rows = full.join(gaps, ["video_id", "frame_no"]).join(truth, ["video_id", "frame_no"], "left").join(grid)
    cut = F.col("is_cut") & (F.col("gap") * 100 >= F.col("sign_tol") * 256)
    sums = rows.groupBy("sign_tol").agg(
        F.sum(F.coalesce("is_true", F.lit(False)).cast("long")).alias("n_true"), F.sum(cut.cast("long")).alias("n_reported"),
        F.sum((cut & F.coalesce("is_true", F.lit(False))).cast("long")).alias("n_correct"),
    )
    return measures.with_rates(sums)


_W4 = _grid("pages", "page_id", "html", 19200)


@query("w4_frame_format", f"WITH {_W4}, sg AS (SELECT video_id, frame_no, {_band_sql(120, 160)}, {_object_sql(120, 160)} FROM px) SELECT video_id, frame_no, len(r)::INT AS length, {_sign_sql(253)}, fr, fg, fb FROM sg")
def w4(spark, sf_dir):
    """Pages as frames of 120 x 160 pixels through the whole reduction: the line of 253 pixels and both signs."""
    done = pyramid.reduce_frames(tables.page_grids(spark, sf_dir, 120, 160), 120, 160, engine="arrow")
    return done.select("video_id", "frame_no", F.size("sig").alias("length"), *ba(), *oa())


@query("w4_feed_cuts")
def w4_feed(spark, sf_dir):
    """Whole frames of 120 x 160 pixels from pixels to cuts and variances: shots found, with deviations."""
    frames = pyramid.reduce_frames(tables.picture_frames(spark, sf_dir), 120, 160, engine="arrow")
    return features.shot_variance(cuts.segment(frames, engine="arrow")).select(
        "video_id", "shot_no", "start_frame", "end_frame", F.round("var_ba", 6).alias("var_ba"), F.round("var_oa", 6).alias("var_oa")
    )


@query("w4_feed_accuracy")
def w4_accuracy(spark, sf_dir):
    """Recall and precision of the cuts on the same frames against the planted shots."""
    pictures = tables.picture_frames(spark, sf_dir)
    found = reported(cuts.detect_cuts(pyramid.reduce_frames(pictures, 120, 160, engine="arrow")))
    return measures.rates(measures.cut_counts(tables.truth_cuts(tables.strip_frames(spark, sf_dir)), found)).select("n_true", "n_reported", "n_correct", "recall", "precision")
