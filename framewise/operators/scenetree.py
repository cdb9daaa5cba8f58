"""The browsing tree of a video: growth, naming, browsing.

The tree is held as one path a shot, from the shot up to the root. Growth is a fold
over the links of a video, a single expression on one row a video; all else is one
explode and one aggregate over the paths.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from framewise.operators import relate


@dataclass(frozen=True)
class TreeParams:
    tol: float = relate.TOLERANCE
    walk: str = "diagonal"
    symmetric: bool = False
    look_back: str = "skip_adjacent"
    absorb_between: bool = False
    collapse_unary_root: bool = False
    repetition: str = "run"
    level_rule: str = "named_child"


def _fold(n: Column, links: Column, params: TreeParams) -> Column:
    """links: array of (idx, link) in order. Paths of all shots, root included."""

    def step(state: Column, x: Column) -> Column:
        paths, fresh, i, j = state["paths"], state["fresh"], x["idx"], x["link"]
        p, q = F.get(paths, i - 2), F.get(paths, j - 1)
        own = F.array(i)
        parentless = (F.size(p) == 1) & (F.size(q) == 1)
        up_p, up_q = F.slice(p, 2, F.size(p)), F.slice(q, 2, F.size(q))
        shared = F.filter(up_p, lambda v: F.array_contains(up_q, v))
        top_p, top_q = F.element_at(p, -1), F.element_at(q, -1)

        def put(all_paths: Column, path: Column) -> Column:
            return F.transform(all_paths, lambda old, k: F.when(k == i - 1, path).otherwise(old))

        joined = F.concat(own, F.slice(up_p, F.array_position(up_p, F.get(shared, 0)).cast("int"), F.size(up_p)))
        between = F.transform(F.slice(paths, j, i - j), lambda path: F.element_at(path, -1))

        def merged() -> Column:
            tops = between if params.absorb_between else F.array(top_p, top_q)
            return F.transform(
                put(paths, F.array(i, top_p)),
                lambda path: F.when(F.array_contains(tops, F.element_at(path, -1)), F.concat(path, F.array(fresh))).otherwise(path),
            )

        under_new = F.transform(
            put(paths, own), lambda path, k: F.when((k >= j - 1) & (k <= i - 1), F.concat(path, F.array(fresh))).otherwise(path)
        )
        following = (
            F.when(j.isNull(), put(paths, F.array(i, fresh)))
            .when(parentless, under_new)
            .when(F.size(shared) > 0, put(paths, joined))
            .otherwise(merged())
        )
        grows = j.isNull() | parentless | (F.size(shared) == 0)
        return F.struct(following.alias("paths"), F.when(grows, fresh + 1).otherwise(fresh).alias("fresh"))

    def crown(state: Column) -> Column:
        tops = F.array_distinct(F.transform(state["paths"], lambda path: F.element_at(path, -1)))
        rooted = F.transform(state["paths"], lambda path: F.concat(path, F.array(state["fresh"])))
        if params.collapse_unary_root:
            return F.when((F.size(tops) == 1) & (F.get(tops, 0) > n), state["paths"]).otherwise(rooted)
        return rooted

    start = F.struct(F.transform(F.sequence(F.lit(1), n), lambda k: F.array(k)).alias("paths"), (n + 1).alias("fresh"))
    return F.aggregate(links, start, step, crown)


def grow_tree(sizes: DataFrame, links: DataFrame, params: TreeParams = TreeParams()) -> DataFrame:
    """sizes: video_id, n (shots). links: video_id, idx, link. Returns video_id, idx, path.

    Node numbers: shots 1..n, then new nodes in the order they are made, the root last.
    """
    lists = links.groupBy("video_id").agg(F.array_sort(F.collect_list(F.struct("idx", "link"))).alias("links"))
    rows = sizes.join(lists, "video_id", "left").select(
        "video_id", F.col("n").cast("int").alias("n"), F.coalesce("links", F.array().cast("array<struct<idx:int,link:int>>")).alias("links")
    )
    return rows.select("video_id", F.posexplode(_fold(F.col("n"), F.col("links"), params)).alias("at", "path")).select(
        "video_id", (F.col("at") + 1).alias("idx"), "path"
    )


def scene_paths(frames: DataFrame, params: TreeParams = TreeParams(), method: str = "fold") -> DataFrame:
    """From frames (video_id, shot_no, frame_no, ba) to video_id, idx, path."""
    lists = relate.sign_lists(frames)
    links = relate.latest_link(lists, params.look_back, params.tol, params.walk, params.symmetric, method)
    return grow_tree(lists.groupBy("video_id").agg(F.max("idx").alias("n")), links, params)


def shot_runs(frames: DataFrame) -> DataFrame:
    """Runs of equal background signs inside a shot: video_id, idx, shot_no, ba, start_frame, length."""
    by_shot = Window.partitionBy("video_id", "shot_no").orderBy("frame_no")
    by_sign = Window.partitionBy("video_id", "shot_no", "ba").orderBy("frame_no")
    island = F.row_number().over(by_shot) - F.row_number().over(by_sign)
    runs = frames.withColumn("_island", island).groupBy("video_id", "shot_no", "ba", "_island").agg(
        F.min("frame_no").alias("start_frame"), F.count("*").alias("length")
    )
    return runs.drop("_island").withColumn("idx", F.dense_rank().over(Window.partitionBy("video_id").orderBy("shot_no")))


def repetitions(frames: DataFrame, repetition: str = "run") -> DataFrame:
    """Candidates for representatives: first frame and strength of each run, or of each sign."""
    runs = shot_runs(frames)
    if repetition == "run":
        return runs.select("video_id", "idx", "shot_no", F.col("start_frame").alias("frame_no"), F.col("length").alias("strength"))
    return runs.groupBy("video_id", "idx", "shot_no", "ba").agg(F.min("start_frame").alias("frame_no"), F.sum("length").alias("strength")).drop("ba")


def shot_representative(frames: DataFrame, repetition: str = "run") -> DataFrame:
    """video_id, idx, shot_no, rep_frame, strength: the most repeated frame, the earliest of equals."""
    return repetitions(frames, repetition).groupBy("video_id", "idx", "shot_no").agg(
        F.max_by("frame_no", F.struct("strength", -F.col("frame_no"))).alias("rep_frame"), F.max("strength").alias("strength")
    )


def name_nodes(paths: DataFrame, representatives: DataFrame, level_rule: str = "named_child") -> DataFrame:
    """scene nodes: video_id, node_id, parent_id, level, name_shot, rep_frame, first_shot, last_shot, n_shots.

    A node is named by the shot with the strongest repetition below it, the earliest of
    equals. Its level is its place on that shot's path, or the height of its subtree.
    """
    steps = paths.join(representatives.select("video_id", "idx", "rep_frame", "strength"), ["video_id", "idx"]).select(
        "video_id", "idx", "rep_frame", "strength", "path", F.posexplode("path").alias("level", "node_id")
    )
    best = F.struct("strength", -F.col("idx"))
    named = steps.groupBy("video_id", "node_id").agg(
        F.max_by(F.struct("idx", "level", "rep_frame"), best).alias("name"),
        F.max("level").alias("height"),
        F.first(F.get("path", F.col("level") + 1)).alias("parent_id"),
        F.min("idx").alias("first_shot"),
        F.max("idx").alias("last_shot"),
        F.count("*").alias("n_shots"),
    )
    level = F.col("name.level") if level_rule == "named_child" else F.col("height")
    return named.select(
        "video_id", "node_id", "parent_id", level.alias("level"), F.col("name.idx").alias("name_shot"), F.col("name.rep_frame").alias("rep_frame"),
        "first_shot", "last_shot", "n_shots",
    )


def scene_nodes(frames: DataFrame, params: TreeParams = TreeParams()) -> DataFrame:
    return name_nodes(scene_paths(frames, params), shot_representative(frames, params.repetition), params.level_rule)


GROWTH = {
    "one": lambda s: F.lit(1),
    "all": lambda s: s,
    "sqrt": lambda s: F.ceil(F.sqrt(s)).cast("int"),
    "log2": lambda s: F.ceil(F.log2(s + 1)).cast("int"),
}


def representatives(paths: DataFrame, frames: DataFrame, growth: str = "sqrt", repetition: str = "run") -> DataFrame:
    """video_id, node_id, rank, idx, rep_frame: the g(s) strongest repetitions of a scene of s shots."""
    steps = paths.select("video_id", "idx", F.explode("path").alias("node_id"))
    sizes = steps.groupBy("video_id", "node_id").agg(F.count("*").alias("s"))
    candidates = steps.join(repetitions(frames, repetition).select("video_id", "idx", "frame_no", "strength"), ["video_id", "idx"])
    order = Window.partitionBy("video_id", "node_id").orderBy(F.desc("strength"), "idx", "frame_no")
    ranked = candidates.withColumn("rank", F.row_number().over(order)).join(sizes, ["video_id", "node_id"])
    return ranked.where(F.col("rank") <= GROWTH[growth](F.col("s"))).select("video_id", "node_id", "rank", "idx", F.col("frame_no").alias("rep_frame"))


def tree_edges(paths: DataFrame) -> DataFrame:
    """Distinct (child, parent) of each video."""
    return paths.select("video_id", F.explode(F.transform(F.sequence(F.lit(1), F.size("path") - 1), lambda k: F.struct(
        F.get("path", k - 1).alias("child"), F.get("path", k).alias("parent")))).alias("e")).select("video_id", "e.*").distinct()


def tree_closure(paths: DataFrame) -> DataFrame:
    """Distinct (ancestor, descendant, distance), distance 1 and up."""
    pair = F.flatten(F.transform("path", lambda low, a: F.transform(F.slice("path", a + 2, F.size("path")), lambda up, d: F.struct(
        low.alias("descendant"), up.alias("ancestor"), (d + 1).alias("distance")))))
    return paths.select("video_id", F.explode(pair).alias("x")).select("video_id", "x.*").distinct()


def tree_stats(paths: DataFrame) -> DataFrame:
    """Per video: shots, inner nodes, height, mean fan-out."""
    heights = paths.groupBy("video_id").agg(F.count("*").alias("n_shots"), F.max(F.size("path") - 1).alias("height"))
    edges = tree_edges(paths).groupBy("video_id").agg(F.countDistinct("parent").alias("inner"), F.count("*").alias("edges"))
    return heights.join(edges, "video_id").select("video_id", "n_shots", "inner", "height", (F.col("edges") / F.col("inner")).alias("fan_out"))


def children(nodes: DataFrame, video_id: int, node_id: int) -> DataFrame:
    return nodes.where((F.col("video_id") == video_id) & (F.col("parent_id") == node_id)).orderBy("first_shot", "node_id")


def level(nodes: DataFrame, k: int) -> DataFrame:
    """All nodes of a level, in the order of their first shots: the story at that detail."""
    return nodes.where(F.col("level") == k).orderBy("video_id", "first_shot", "node_id")


def drill(paths: DataFrame, video_id: int | None = None, idx: int | None = None) -> DataFrame:
    """From the root down to a shot (default: to every shot of every video): video_id, idx, depth, node_id."""
    for column, value in (("video_id", video_id), ("idx", idx)):
        paths = paths if value is None else paths.where(F.col(column) == value)
    return paths.select("video_id", "idx", F.posexplode(F.reverse("path")).alias("depth", "node_id"))


def tree_cost(lists: DataFrame, links: DataFrame, look_back: str = "skip_adjacent", tol: float = relate.TOLERANCE) -> DataFrame:
    """Per video: relation tests made going back to the link, and sign comparisons in them."""
    nearest = {"skip_adjacent": 2, "include_adjacent": 1}[look_back]
    a = lists.select("video_id", F.col("idx").alias("i"), F.col("signs").alias("a"))
    b = lists.select("video_id", F.col("idx").alias("j"), F.col("signs").alias("b"))
    made = (
        a.join(links.withColumnRenamed("idx", "i"), ["video_id", "i"]).join(b, "video_id")
        .where((F.col("j") <= F.col("i") - nearest) & (F.col("j") >= F.coalesce("link", F.lit(1))))
    )
    return made.groupBy("video_id").agg(
        F.count("*").alias("tests"), F.sum(relate.relation_steps(F.col("a"), F.col("b"), tol)).alias("comparisons")
    )
