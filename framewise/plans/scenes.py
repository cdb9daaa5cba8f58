"""Queries: features, relations, scene trees."""

from __future__ import annotations

from pyspark.sql import functions as F

from framewise.operators import baselines, cuts, features, measures, relate, scenetree
from framewise.operators.scenetree import TreeParams
from framewise.plans import fragments as S
from framewise.plans.registry import query
from framewise.sources import tables

BOTH = TreeParams(look_back="include_adjacent")


@query(
    "f1_sign_means",
    f"WITH {S.CONVERSATIONS} SELECT video_id, shot_no, " + ", ".join(f"sum({s}{c})::DOUBLE / count(*) AS mean_{a}_{c}" for a, s in (("ba", "b"), ("oa", "f")) for c in "rgb") + " FROM cf GROUP BY ALL",
)
def f1(spark, sf_dir):
    return features.sign_means(tables.conversation_frames(spark, sf_dir))


def _rounded(df, *names):
    return df.withColumns({n: F.round(n, 6) for n in names})


_VAR = "SELECT video_id, shot_no, start_frame, end_frame, n_frames, round(var_ba, 6) AS var_ba, round(var_oa, 6) AS var_oa FROM ix_v"


@query("f2_f3_variance_conversations", f"WITH {S.CONVERSATIONS}, {S.index('cf')} {_VAR}")
def f23(spark, sf_dir):
    return _rounded(features.shot_variance(tables.conversation_frames(spark, sf_dir)), "var_ba", "var_oa")


@query("f2_f3_variance_documents", f"WITH {S.DOCUMENTS}, {S.index('df')} {_VAR}")
def f23_documents(spark, sf_dir):
    return _rounded(features.shot_variance(tables.document_frames(spark, sf_dir)), "var_ba", "var_oa")


@query("f2_f3_variance_lines", f"WITH {S.LINES}, {S.index('lf')} {_VAR}")
def f23_lines(spark, sf_dir):
    return _rounded(features.shot_variance(tables.line_frames(spark, sf_dir)), "var_ba", "var_oa")


_V = lambda c: f"coalesce(var_samp({c}), 0)"


@query(
    "f4_channel_combinations",
    f"""WITH {S.CONVERSATIONS} SELECT video_id, shot_no, round({_V('br')} + {_V('bg')} + {_V('bb')}, 6) AS by_sum, round(({_V('br')} + {_V('bg')} + {_V('bb')}) / 3, 6) AS by_mean,
    round((299 * {_V('br')} + 587 * {_V('bg')} + 114 * {_V('bb')}) / 1000, 6) AS by_luma, round(greatest({_V('br')}, {_V('bg')}, {_V('bb')}), 6) AS by_max FROM cf GROUP BY ALL""",
)
def f4(spark, sf_dir):
    m = features.moments(tables.conversation_frames(spark, sf_dir))
    return m.select("video_id", "shot_no", *[F.round(features.variance("ba", k), 6).alias(f"by_{k}") for k in ("sum", "mean", "luma", "max")])


@query(
    "f5_motion_class",
    f"""WITH {S.EVENTS}, s AS (SELECT *, month(ts)::INT AS shot_no FROM ef), {S.index('s')} SELECT video_id, shot_no,
    CASE WHEN var_ba = 0 AND var_oa = 0 THEN 'still' WHEN var_ba = 0 THEN 'fixed background' WHEN var_oa = 0 THEN 'fixed object' ELSE 'both move' END AS motion FROM ix_v""",
)
def f5(spark, sf_dir):
    frames = tables.event_frames(spark, sf_dir).withColumn("shot_no", F.month("ts"))
    return features.motion_class(features.shot_variance(frames)).select("video_id", "shot_no", "motion")


@query(
    "f6_shot_table",
    f"""WITH {S.CONVERSATIONS}, {S.index('cf')} SELECT i.video_id, i.shot_no, i.start_frame, i.end_frame, round(var_ba, 6) AS var_ba, round(var_oa, 6) AS var_oa, t.signs FROM ix_v i JOIN
    (SELECT video_id, shot_no, string_agg(br || ' ' || bg || ' ' || bb, ',' ORDER BY frame_no) AS signs FROM cf GROUP BY ALL) t ON i.video_id = t.video_id AND i.shot_no = t.shot_no""",
)
def f6(spark, sf_dir):
    t = features.shot_table(tables.conversation_frames(spark, sf_dir))
    text = F.array_join(F.transform("signs_ba", lambda s: F.concat_ws(" ", s["r"], s["g"], s["b"])), ",")
    return _rounded(t.select("video_id", "shot_no", "start_frame", "end_frame", "var_ba", "var_oa", text.alias("signs")), "var_ba", "var_oa")


@query("f7_merged_moments", f"WITH {S.CONVERSATIONS}, {S.index('cf')} {_VAR}")
def f7(spark, sf_dir):
    """Moments per chunk of seven frames, merged: the same variances."""
    frames = tables.conversation_frames(spark, sf_dir).withColumn("chunk", F.floor(F.col("frame_no") / 7))
    parts = features.moments(frames, ("video_id", "shot_no", "chunk"))
    return _rounded(features.variances(features.merge_moments(parts)), "var_ba", "var_oa")


@query(
    "r1_sign_gap",
    f"WITH {S.EVENTS} SELECT video_id, frame_no, greatest(abs(fr - lag(fr) OVER w), abs(fg - lag(fg) OVER w), 0) * 100 / 256 AS gap FROM ef WINDOW w AS (PARTITION BY video_id ORDER BY frame_no) QUALIFY lag(fr) OVER w IS NOT NULL",
)
def r1(spark, sf_dir):
    from framewise.functions.signs import sign_gap

    frames = tables.event_frames(spark, sf_dir).withColumn("before", F.lag("oa").over(cuts.by_frame())).where(F.col("before").isNotNull())
    return frames.select("video_id", "frame_no", sign_gap(F.col("oa"), F.col("before")).alias("gap"))


def _lists(spark, sf_dir):
    return relate.sign_lists(tables.conversation_frames(spark, sf_dir))


@query("r2_related_diagonal", f"WITH {S.CONVERSATIONS}, {S.links('cf')} SELECT video_id, i, j FROM rel")
def r2(spark, sf_dir):
    return relate.related_pairs(_lists(spark, sf_dir))


@query(
    "r3_related_exhaustive",
    f"""WITH {S.CONVERSATIONS}, {S.links('cf')}, x AS (SELECT video_id, idx, unnest(br) AS r, unnest(bg) AS g, unnest(bb) AS b FROM ls)
    SELECT DISTINCT a.video_id, a.idx AS i, b.idx AS j FROM x a JOIN x b ON a.video_id = b.video_id AND b.idx < a.idx AND abs(a.r - b.r) <= 25 AND abs(a.g - b.g) <= 25 AND abs(a.b - b.b) <= 25""",
)
def r3(spark, sf_dir):
    return relate.related_pairs(_lists(spark, sf_dir), walk="exhaustive")


@query("r4_related_symmetric", f"WITH {S.CONVERSATIONS}, {S.links('cf', symmetric=True)} SELECT video_id, i, j FROM rel")
def r4(spark, sf_dir):
    return relate.related_pairs(_lists(spark, sf_dir), symmetric=True)


@query(
    "r5_relation_steps",
    f"""WITH {S.CONVERSATIONS}, {S.links('cf')} SELECT a.video_id, a.idx AS i, b.idx AS j, coalesce(list_min(list_filter(range(0, len(a.br)), lambda t:
    greatest(abs(a.br[t + 1] - b.br[t % len(b.br) + 1]), abs(a.bg[t + 1] - b.bg[t % len(b.br) + 1]), abs(a.bb[t + 1] - b.bb[t % len(b.br) + 1])) * 100 < 2560)) + 1, len(a.br))::INT AS steps
    FROM ls a JOIN ls b ON a.video_id = b.video_id AND b.idx < a.idx""",
)
def r5(spark, sf_dir):
    pairs = relate._pairs(_lists(spark, sf_dir), 1)
    return pairs.select("video_id", "i", "j", relate.relation_steps(F.col("a"), F.col("b")).alias("steps"))


for _back, _near in (("skip_adjacent", 2), ("include_adjacent", 1)):
    for _method in ("fold", "join"):

        def _link(spark, sf_dir, back=_back, method=_method):
            return relate.latest_link(_lists(spark, sf_dir), back, method=method)

        query(f"r6_latest_link_{_back}_{_method}", f"WITH {S.CONVERSATIONS}, {S.links('cf', _near)} SELECT video_id, idx, link FROM lk")(_link)


@query(
    "r7_relation_groups",
    f"""WITH RECURSIVE {S.CONVERSATIONS}, {S.links('cf')}, e AS (SELECT video_id, i AS a, j AS b FROM rel UNION SELECT video_id, j, i FROM rel),
    reach AS (SELECT video_id, idx, idx AS to_idx FROM ls UNION SELECT r.video_id, r.idx, e.b FROM reach r JOIN e ON r.video_id = e.video_id AND r.to_idx = e.a)
    SELECT video_id, idx, min(to_idx)::INT AS label FROM reach GROUP BY ALL""",
)
def r7(spark, sf_dir):
    return relate.relation_groups(_lists(spark, sf_dir))


@query("t1_leaves", f"WITH {S.CONVERSATIONS}, {S.links('cf')} SELECT video_id, idx, shot_no, len(br)::INT AS n_frames FROM ls")
def t1(spark, sf_dir):
    return _lists(spark, sf_dir).select("video_id", "idx", "shot_no", F.size("signs").alias("n_frames"))


def _text(paths):
    return paths.select("video_id", "idx", F.array_join(F.col("path").cast("array<string>"), ">").alias("path"))


_PATH = "SELECT video_id, idx, array_to_string(path, '>') AS path FROM tp"


@query("t2_t6_tree_skip_adjacent", f"WITH RECURSIVE {S.CONVERSATIONS}, {S.tree('cf')} {_PATH}")
def t26(spark, sf_dir):
    return _text(scenetree.scene_paths(tables.conversation_frames(spark, sf_dir)))


@query("t2_t6_tree_include_adjacent", f"WITH RECURSIVE {S.CONVERSATIONS}, {S.tree('cf', 1)} {_PATH}")
def t26_include(spark, sf_dir):
    return _text(scenetree.scene_paths(tables.conversation_frames(spark, sf_dir), BOTH))


@query("t2_t6_tree_documents", f"WITH RECURSIVE {S.DOCUMENTS}, {S.tree('df')} {_PATH}")
def t26_documents(spark, sf_dir):
    """Lines of documents as shots: up to a hundred of them."""
    return _text(scenetree.scene_paths(tables.document_frames(spark, sf_dir)))


@query("t7_tree_absorb_between", f"WITH RECURSIVE {S.CONVERSATIONS}, {S.tree('cf', absorb=True)} {_PATH}")
def t7_absorb(spark, sf_dir):
    return _text(scenetree.scene_paths(tables.conversation_frames(spark, sf_dir), TreeParams(absorb_between=True)))


@query("t7_tree_collapsed_root", f"WITH RECURSIVE {S.CONVERSATIONS}, {S.tree('cf', collapse=True)} {_PATH}")
def t7_collapse(spark, sf_dir):
    return _text(scenetree.scene_paths(tables.conversation_frames(spark, sf_dir), TreeParams(collapse_unary_root=True)))


@query("t8_representative_run", f"WITH {S.CONVERSATIONS}, {S.runs('cf')} SELECT video_id, idx, shot_no, rep_frame, strength FROM rp")
def t8(spark, sf_dir):
    return scenetree.shot_representative(tables.conversation_frames(spark, sf_dir))


@query(
    "t8_representative_count",
    f"""WITH {S.CONVERSATIONS}, c AS (SELECT video_id, shot_no, min(frame_no) AS rep_frame, count(*) AS strength FROM cf GROUP BY video_id, shot_no, br, bg, bb)
    SELECT video_id, dense_rank() OVER (PARTITION BY video_id ORDER BY shot_no)::INT AS idx, shot_no, rep_frame, strength FROM c QUALIFY row_number() OVER (PARTITION BY video_id, shot_no ORDER BY strength DESC, rep_frame) = 1""",
)
def t8_count(spark, sf_dir):
    return scenetree.shot_representative(tables.conversation_frames(spark, sf_dir), "count")


_TREE = f"WITH RECURSIVE {S.CONVERSATIONS}, {S.tree('cf')}, {S.runs('cf')}, {S.NODES}"


@query(
    "t9_t10_scene_nodes",
    f"{_TREE} SELECT nd.video_id, nd.node_id, parent_id, level, name_shot, rep_frame, first_shot, last_shot, n_shots FROM nd JOIN nz ON nd.video_id = nz.video_id AND nd.node_id = nz.node_id",
)
def t9(spark, sf_dir):
    return scenetree.scene_nodes(tables.conversation_frames(spark, sf_dir))


@query("t10_level_by_height", f"{_TREE} SELECT video_id, node_id::INT AS node_id, max(level)::INT AS level FROM st GROUP BY ALL")
def t10(spark, sf_dir):
    return scenetree.scene_nodes(tables.conversation_frames(spark, sf_dir), TreeParams(level_rule="height")).select("video_id", "node_id", "level")


@query(
    "t11_representatives_sqrt",
    f"""{_TREE} SELECT s.video_id, s.node_id::INT AS node_id, rank::INT AS rank, idx, rep_frame FROM (
    SELECT st.video_id, st.node_id, st.idx, rn.frame_no AS rep_frame, row_number() OVER (PARTITION BY st.video_id, st.node_id ORDER BY rn.strength DESC, st.idx, rn.frame_no) AS rank
    FROM st JOIN rp ON st.video_id = rp.video_id AND st.idx = rp.idx JOIN rn ON rn.video_id = rp.video_id AND rn.shot_no = rp.shot_no) s
    JOIN nz ON nz.video_id = s.video_id AND nz.node_id = s.node_id WHERE rank <= ceil(sqrt(n_shots))""",
)
def t11(spark, sf_dir):
    frames = tables.conversation_frames(spark, sf_dir)
    return scenetree.representatives(scenetree.scene_paths(frames), frames, "sqrt")


@query(
    "t12_tree_edges",
    f"WITH RECURSIVE {S.CONVERSATIONS}, {S.tree('cf')} SELECT DISTINCT video_id, path[k]::INT AS child, path[k + 1]::INT AS parent FROM (SELECT video_id, path, unnest(range(1, len(path))) AS k FROM tp)",
)
def t12_edges(spark, sf_dir):
    return scenetree.tree_edges(scenetree.scene_paths(tables.conversation_frames(spark, sf_dir)))


@query(
    "t12_tree_closure",
    f"""WITH RECURSIVE {S.CONVERSATIONS}, {S.tree('cf')}, e AS (SELECT DISTINCT video_id, path[k]::INT AS child, path[k + 1]::INT AS parent FROM (SELECT video_id, path, unnest(range(1, len(path))) AS k FROM tp)),
    c AS (SELECT video_id, child AS descendant, parent AS ancestor, 1 AS distance FROM e UNION ALL SELECT c.video_id, c.descendant, e.parent, c.distance + 1 FROM c JOIN e ON c.video_id = e.video_id AND c.ancestor = e.child)
    SELECT DISTINCT video_id, descendant, ancestor, distance::INT AS distance FROM c""",
)
def t12_closure(spark, sf_dir):
    return scenetree.tree_closure(scenetree.scene_paths(tables.conversation_frames(spark, sf_dir)))


@query(
    "t12_tree_stats",
    f"""WITH RECURSIVE {S.CONVERSATIONS}, {S.tree('cf')}, e AS (SELECT DISTINCT video_id, path[k] AS child, path[k + 1] AS parent FROM (SELECT video_id, path, unnest(range(1, len(path))) AS k FROM tp)),
    s AS (SELECT video_id, count(DISTINCT parent) AS inner_nodes, count(*) AS edges FROM e GROUP BY 1)
    SELECT t.video_id, count(*) AS n_shots, any_value(inner_nodes) AS inner, max(len(path) - 1)::INT AS height, any_value(edges)::DOUBLE / any_value(inner_nodes) AS fan_out FROM tp t JOIN s ON t.video_id = s.video_id GROUP BY 1""",
)
def t12_stats(spark, sf_dir):
    return scenetree.tree_stats(scenetree.scene_paths(tables.conversation_frames(spark, sf_dir)))


@query("t13_children", f"{_TREE}, root AS (SELECT video_id, max(node_id) AS root FROM nd GROUP BY 1) SELECT nd.video_id, nd.node_id, level, name_shot FROM nd JOIN root ON root.video_id = nd.video_id AND parent_id = root")
def t13_children(spark, sf_dir):
    """The first step of browsing: what hangs on the root of each video."""
    nodes = scenetree.scene_nodes(tables.conversation_frames(spark, sf_dir))
    roots = nodes.where(F.col("parent_id").isNull()).select(F.col("video_id").alias("v"), F.col("node_id").alias("root"))
    return nodes.join(roots, (F.col("video_id") == F.col("v")) & (F.col("parent_id") == F.col("root"))).select("video_id", "node_id", "level", "name_shot")


@query("t13_story_level_1", f"{_TREE} SELECT nd.video_id, nd.node_id, name_shot, rep_frame FROM nd WHERE level = 1")
def t13_level(spark, sf_dir):
    return scenetree.level(scenetree.scene_nodes(tables.conversation_frames(spark, sf_dir)), 1).select("video_id", "node_id", "name_shot", "rep_frame")


@query("t13_drill", f"WITH RECURSIVE {S.CONVERSATIONS}, {S.tree('cf')} SELECT video_id, idx, (k - 1)::INT AS depth, p[k]::INT AS node_id FROM (SELECT video_id, idx, list_reverse(path) AS p, unnest(range(1, len(path) + 1)) AS k FROM tp)")
def t13_drill(spark, sf_dir):
    """Every shot's way down from the root."""
    return scenetree.drill(scenetree.scene_paths(tables.conversation_frames(spark, sf_dir)))


@query(
    "t14_tree_cost",
    f"""WITH {S.CONVERSATIONS}, {S.links('cf')} SELECT a.video_id, count(*) AS tests, sum(coalesce(list_min(list_filter(range(0, len(a.br)), lambda t:
    greatest(abs(a.br[t + 1] - b.br[t % len(b.br) + 1]), abs(a.bg[t + 1] - b.bg[t % len(b.br) + 1]), abs(a.bb[t + 1] - b.bb[t % len(b.br) + 1])) * 100 < 2560)) + 1, len(a.br)))::BIGINT AS comparisons
    FROM ls a JOIN lk k ON a.video_id = k.video_id AND a.idx = k.idx JOIN ls b ON a.video_id = b.video_id AND b.idx <= a.idx - 2 AND b.idx >= coalesce(k.link, 1) GROUP BY 1""",
)
def t14(spark, sf_dir):
    lists = _lists(spark, sf_dir)
    return scenetree.tree_cost(lists, relate.latest_link(lists))


@query("w5_dialogue_heights", f"WITH RECURSIVE {S.CONVERSATIONS}, {S.tree('cf')} SELECT height::INT AS height, count(*) AS videos FROM (SELECT video_id, max(len(path) - 1) AS height FROM tp GROUP BY 1) GROUP BY 1")
def w5(spark, sf_dir):
    stats = scenetree.tree_stats(scenetree.scene_paths(tables.conversation_frames(spark, sf_dir)))
    return stats.groupBy("height").agg(F.count("*").alias("videos"))


def _ten(spark, sf_dir):
    """The ten-shot example with its planted groups."""
    return tables.strip_frames(spark, sf_dir, pattern="fig5")


@query("w6_ten_shots", f"WITH RECURSIVE {S.strips(pattern='fig5')}, {S.tree('sf', 1)} {_PATH}")
def w6(spark, sf_dir):
    return _text(scenetree.scene_paths(_ten(spark, sf_dir), BOTH))


@query("w7_heights_by_language", f"""WITH RECURSIVE {S.DOCUMENTS}, {S.tree('df')}, h AS (SELECT video_id, max(len(path) - 1)::INT AS height, count(*) AS n_shots FROM tp GROUP BY 1)
    SELECT d.lang, count(*) AS videos, max(height) AS tallest, round(avg(height), 6) AS mean_height FROM h JOIN documents d ON d.doc_id = h.video_id GROUP BY 1""")
def w7(spark, sf_dir):
    paths = scenetree.scene_paths(tables.document_frames(spark, sf_dir))
    heights = paths.groupBy("video_id").agg(F.max(F.size("path") - 1).alias("height"))
    docs = tables.load(spark, sf_dir, "documents").select(F.col("doc_id").alias("video_id"), "lang")
    return heights.join(docs, "video_id").groupBy("lang").agg(
        F.count("*").alias("videos"), F.max("height").alias("tallest"), F.round(F.avg("height"), 6).alias("mean_height")
    )


@query(
    "m7_joined_below_root",
    f"""WITH RECURSIVE {S.strips(pattern='fig5')}, {S.tree('sf', 1)}, g(idx, label) AS (VALUES {', '.join(f'({i + 1}, {b})' for i, b in enumerate(tables.TEN_SHOTS))}),
    v AS (SELECT DISTINCT video_id FROM sf), e AS (SELECT video_id, idx, label, ntile(3) OVER w AS a, 100 + ntile(9) OVER w AS b FROM v, g WINDOW w AS (PARTITION BY video_id ORDER BY idx)),
    p AS (SELECT 'scene tree' AS method, tp.video_id, tp.idx, label, path[2:-2] AS inner_nodes FROM tp JOIN g ON g.idx = tp.idx UNION ALL SELECT 'equal parts', video_id, idx, label, [a::INT, b::INT] FROM e)
    SELECT x.method, count(*) AS pairs, sum(list_has_any(x.inner_nodes, y.inner_nodes)::INT)::BIGINT AS joined FROM p x JOIN p y ON x.method = y.method AND x.video_id = y.video_id AND x.label = y.label AND x.idx < y.idx GROUP BY 1""",
)
def m7(spark, sf_dir):
    """Tree quality on planted groups: pairs of one background that meet below the root, ours against equal parts by time."""
    frames = _ten(spark, sf_dir)
    labels = spark.createDataFrame([(i + 1, b) for i, b in enumerate(tables.TEN_SHOTS)], "idx int, label int")
    groups = frames.select("video_id").distinct().join(labels).select("video_id", "idx", "label")
    ours = measures.joined_below_root(scenetree.scene_paths(frames, BOTH), groups).withColumn("method", F.lit("scene tree"))
    even = baselines.even_hierarchy(groups, 3, 2)
    paths = even.groupBy("video_id", "idx").agg(F.array_sort(F.collect_list(F.struct((-F.col("level")).alias("l"), F.col("part") + 100 * F.col("level")))).alias("p"))
    paths = paths.select("video_id", "idx", F.concat(F.array("idx"), F.transform("p", lambda x: x.getField("col2")), F.array(F.lit(9999))).alias("path"))
    return ours.unionByName(measures.joined_below_root(paths, groups).withColumn("method", F.lit("equal parts")))
