"""Which shots of a video share a background: the relation, the latest related earlier shot, groups."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from framewise.functions.signs import closer

TOLERANCE = 10.0


def sign_lists(frames: DataFrame) -> DataFrame:
    """video_id, idx (1..n without gaps), shot_no, signs: the background signs in frame order."""
    lists = frames.groupBy("video_id", "shot_no").agg(F.array_sort(F.collect_list(F.struct("frame_no", "ba"))).alias("_f"))
    order = Window.partitionBy("video_id").orderBy("shot_no")
    return lists.select(
        "video_id", F.row_number().over(order).alias("idx"), "shot_no", F.transform("_f", lambda x: x["ba"]).alias("signs")
    )


def related(a: Column, b: Column, tol: float = TOLERANCE, walk: str = "diagonal", symmetric: bool = False) -> Column:
    """Whether shot ``a`` comes close to shot ``b``.

    ``diagonal``: frame t of a meets frame t of b, b repeated as often as needed, so the
    tail of a longer b is not seen; ``symmetric`` asks both ways. ``exhaustive``: any two.
    """

    def one(x: Column, y: Column) -> Column:
        if walk == "diagonal":
            return F.exists(F.sequence(F.lit(0), F.size(x) - 1), lambda t: closer(F.get(x, t), F.get(y, F.pmod(t, F.size(y))), tol))
        if walk == "exhaustive":
            return F.exists(x, lambda p: F.exists(y, lambda q: closer(p, q, tol)))
        raise ValueError(f"unknown walk {walk!r}")

    return one(a, b) | one(b, a) if symmetric else one(a, b)


def relation_steps(a: Column, b: Column, tol: float = TOLERANCE) -> Column:
    """Comparisons the diagonal walk makes: up to the first hit, or all of a."""
    hits = F.filter(F.sequence(F.lit(0), F.size(a) - 1), lambda t: closer(F.get(a, t), F.get(b, F.pmod(t, F.size(b))), tol))
    return F.coalesce(F.array_min(hits) + 1, F.size(a))


def _pairs(lists: DataFrame, nearest: int) -> DataFrame:
    a = lists.select("video_id", F.col("idx").alias("i"), F.col("signs").alias("a"))
    b = lists.select("video_id", F.col("idx").alias("j"), F.col("signs").alias("b"))
    return a.join(b, "video_id").where(F.col("j") <= F.col("i") - nearest)


def related_pairs(lists: DataFrame, tol: float = TOLERANCE, walk: str = "diagonal", symmetric: bool = False) -> DataFrame:
    """All related pairs i > j of a video, neighbours included. Short videos only: it tests every pair."""
    return _pairs(lists, 1).where(related(F.col("a"), F.col("b"), tol, walk, symmetric)).select("video_id", "i", "j")


def latest_link(
    lists: DataFrame, look_back: str = "skip_adjacent", tol: float = TOLERANCE, walk: str = "diagonal", symmetric: bool = False, method: str = "fold"
) -> DataFrame:
    """video_id, idx, link: for each shot from the third on, the latest earlier shot it relates to, or null.

    ``join`` tests all pairs and keeps the largest; ``fold`` has one row a video and
    stops at the first hit going back, as CASE does not evaluate what it does not need.
    """
    nearest = {"skip_adjacent": 2, "include_adjacent": 1}[look_back]
    if method == "join":
        hits = _pairs(lists, nearest).where(related(F.col("a"), F.col("b"), tol, walk, symmetric)).groupBy("video_id", "i").agg(F.max("j").alias("link"))
        return (
            lists.where("idx > 2").select("video_id", "idx")
            .join(hits.withColumnRenamed("i", "idx"), ["video_id", "idx"], "left")
        )
    rows = lists.groupBy("video_id").agg(F.array_sort(F.collect_list(F.struct("idx", "signs"))).alias("s")).where(F.size("s") > 2)
    signs = lambda k: F.get("s", k - 1)["signs"]

    def last_before(i: Column) -> Column:
        return F.aggregate(
            F.reverse(F.sequence(F.lit(1), i - nearest)),
            F.lit(None).cast("int"),
            lambda acc, j: F.when(acc.isNotNull(), acc).when(related(signs(i), signs(j), tol, walk, symmetric), j),
        )

    return rows.select(
        "video_id", F.explode(F.transform(F.sequence(F.lit(3), F.size("s")), lambda i: F.struct(i.alias("idx"), last_before(i).alias("link")))).alias("x")
    ).select("video_id", "x.*")


def relation_groups(lists: DataFrame, tol: float = TOLERANCE, walk: str = "diagonal") -> DataFrame:
    """video_id, idx, label: the smallest shot reachable over related pairs, in a fold per video."""
    edges = related_pairs(lists, tol, walk).groupBy("video_id").agg(F.array_sort(F.collect_list(F.struct("i", "j"))).alias("e"))
    sizes = lists.groupBy("video_id").agg(F.max("idx").alias("n")).join(edges, "video_id", "left")

    def absorb(labels: Column, e: Column) -> Column:
        x, y = F.get(labels, e["i"] - 1), F.get(labels, e["j"] - 1)
        return F.transform(labels, lambda v: F.when(v == F.greatest(x, y), F.least(x, y)).otherwise(v))

    labels = F.aggregate(F.coalesce("e", F.array().cast("array<struct<i:int,j:int>>")), F.sequence(F.lit(1), F.col("n")), absorb)
    return sizes.select("video_id", F.posexplode(labels).alias("at", "label")).select("video_id", (F.col("at") + 1).alias("idx"), "label")
