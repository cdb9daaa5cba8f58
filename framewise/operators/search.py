"""The variance index and the searches on it: boxes, quantised cells, nearest shots, scenes to start from."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

ALPHA = BETA = 1.0
NEAREST = 3
#: Rows of a query table up to which it may be broadcast.
MAX_BROADCAST_QUERIES = 100_000
#: Pairs of query point and shot up to which a lateral search takes no rings.
DIRECT_PAIRS = 1_000_000


def build_index(shots: DataFrame, classes: DataFrame | None = None) -> DataFrame:
    """class, video_id, shot_no, start_frame, end_frame, sd_ba, sd_oa, diff from shots with variances.

    ``classes``: video_id, class; a video of several classes has a row in each.
    """
    base = shots if classes is None else shots.join(classes.select("video_id", "class"), "video_id", "left")
    name = F.lit("all") if classes is None else F.coalesce("class", F.lit("unclassified"))
    ba, oa = F.sqrt("var_ba"), F.sqrt("var_oa")
    return base.select(
        name.alias("class"), "video_id", "shot_no", "start_frame", "end_frame", ba.alias("sd_ba"), oa.alias("sd_oa"), (ba - oa).alias("diff")
    )


def write_index(index: DataFrame, path: str, files: int = 8, by_class: bool = False) -> None:
    """Range-partitioned and sorted on (diff, sd_ba), so that a box reads few row groups.

    Partition by class only where classes are large; else sort by class first.
    """
    keys = ["diff", "sd_ba"] if by_class else ["class", "diff", "sd_ba"]
    writer = index.repartitionByRange(files, *keys).sortWithinPartitions(*keys).write.mode("overwrite")
    (writer.partitionBy("class") if by_class else writer).parquet(path)


def upsert_index(index: DataFrame, path: str) -> None:
    """Replaces the classes that ``index`` holds, leaves the others (dynamic partition overwrite)."""
    index.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("class").parquet(path)


def search_box(index: DataFrame, var_ba: float, var_oa: float, alpha: float = ALPHA, beta: float = BETA, within: str | None = None) -> DataFrame:
    """Shots inside the box around the query, bounds included; both ranges and the class reach the scan."""
    sd, diff = var_ba**0.5, var_ba**0.5 - var_oa**0.5
    found = index.where(F.col("diff").between(diff - alpha, diff + alpha) & F.col("sd_ba").between(sd - beta, sd + beta))
    # follows from both bounds; helps where files are clustered on sd_oa
    found = found.where(F.col("sd_oa").between(sd - diff - alpha - beta, sd - diff + alpha + beta))
    return found if within is None else found.where(F.col("class") == within)


def query_frame(shots: DataFrame, alpha: float = ALPHA, beta: float = BETA) -> DataFrame:
    """query columns of index rows: q_class, q_video, q_shot, q_diff, q_sd, alpha, beta."""
    return shots.select(
        F.col("class").alias("q_class"), F.col("video_id").alias("q_video"), F.col("shot_no").alias("q_shot"),
        F.col("diff").alias("q_diff"), F.col("sd_ba").alias("q_sd"), F.lit(float(alpha)).alias("alpha"), F.lit(float(beta)).alias("beta"),
    )


def _cell(value: Column, width: Column | float) -> Column:
    return F.floor(value / width).cast("long")


def inside(prefix: str = "") -> Column:
    return F.col("diff").between(F.col("q_diff") - F.col("alpha"), F.col("q_diff") + F.col("alpha")) & F.col("sd_ba").between(
        F.col("q_sd") - F.col("beta"), F.col("q_sd") + F.col("beta")
    )


def search_box_many(
    index: DataFrame, queries: DataFrame, alpha: float = ALPHA, beta: float = BETA, same_class: bool = False, n_queries: int | None = None
) -> DataFrame:
    """All (query, shot) matches, a shot matching itself included.

    Cells as wide as the tolerances turn the range join into an equi join: a query asks
    the 3 x 3 cells around its own. The queries are broadcast only if the caller states
    a number within MAX_BROADCAST_QUERIES; otherwise the join shuffles by cell.
    """
    # a hair wider than the box, so that rounding at a border loses nothing
    wide_a, wide_b = max(alpha, 1e-9) * (1 + 1e-9), max(beta, 1e-9) * (1 + 1e-9)
    around = F.array(*[F.lit(d) for d in (-1, 0, 1)])
    asked = (
        queries.withColumn("_da", F.explode(around)).withColumn("_db", F.explode(around))
        .withColumn("_x", _cell(F.col("q_diff"), wide_a) + F.col("_da")).withColumn("_y", _cell(F.col("q_sd"), wide_b) + F.col("_db"))
        .drop("_da", "_db")
    )
    if n_queries is not None and n_queries <= MAX_BROADCAST_QUERIES:
        asked = F.broadcast(asked)
    filed = index.withColumn("_x", _cell(F.col("diff"), wide_a)).withColumn("_y", _cell(F.col("sd_ba"), wide_b))
    if not same_class:
        return filed.join(asked, ["_x", "_y"]).where(inside()).drop("_x", "_y")
    found = filed.withColumn("_c", F.col("class")).join(asked.withColumn("_c", F.col("q_class")), ["_c", "_x", "_y"])
    return found.where(inside()).drop("_c", "_x", "_y")


def search_plain(index: DataFrame, queries: DataFrame) -> DataFrame:
    """The same by comparing every query with every row: for tests and tiny query tables only."""
    return index.join(F.broadcast(queries), inside())


def not_itself() -> Column:
    return ~((F.col("q_video") == F.col("video_id")) & (F.col("q_shot") == F.col("shot_no")))


def similar_shots(index: DataFrame, examples: DataFrame, alpha: float = ALPHA, beta: float = BETA, same_class: bool = False) -> DataFrame:
    """Query by example: rows of the index as queries, themselves left out."""
    return search_box_many(index, query_frame(examples, alpha, beta), alpha, beta, same_class).where(not_itself())


def distance(metric: str = "l2") -> Column:
    x, y = F.abs(F.col("diff") - F.col("q_diff")), F.abs(F.col("sd_ba") - F.col("q_sd"))
    return {"l2": F.sqrt(x * x + y * y), "l1": x + y, "linf": F.greatest(x, y)}[metric]


def _top(found: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("q_video", "q_shot").orderBy("distance", "video_id", "shot_no")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def nearest_shots(index: DataFrame, queries: DataFrame, k: int = NEAREST, metric: str = "l2", radius: float = 1.0, growth: float = 2.0, rounds: int = 40) -> DataFrame:
    """The k nearest shots of each query, itself left out; ties by video and shot.

    Shots with equal values lie on one point and queries with equal values ask once. At a
    point the first few shots serve: k, and as many as a query may have to leave out.
    Rings: a box around every point asked for by cells, narrow where points are many; a
    point is settled when its last neighbour lies within the radius, all others try again
    with a wider box. In the end every query has its true neighbours, or all shots there are.
    """
    from framewise.operators.state import checkpointed

    shots = checkpointed(index.select("video_id", "shot_no", "diff", "sd_ba"))
    asking = checkpointed(queries.select("q_video", "q_shot", "q_diff", "q_sd"))
    nameless = F.col("video_id").isNull() | F.col("shot_no").isNull()
    own = shots.groupBy("video_id", "shot_no").agg(F.count("*").alias("n"), F.count_if(nameless).alias("nameless"))
    left_out = own.agg((F.max("n") + F.sum("nameless")).alias("n")).first()["n"] or 0
    place = Window.partitionBy("diff", "sd_ba").orderBy("video_id", "shot_no")
    kept = checkpointed(shots.withColumn("_k", F.row_number().over(place)).where(F.col("_k") <= k + left_out).drop("_k"))
    points = kept.select("diff", "sd_ba").distinct()
    seen = points.agg(F.count("*").alias("n"), ((F.max("diff") - F.min("diff")) * (F.max("sd_ba") - F.min("sd_ba"))).alias("area")).first()
    need = min(k + left_out, kept.count())
    if seen["n"] and seen["area"] and seen["area"] > 0:
        radius = min(radius, max((seen["area"] * need / seen["n"]) ** 0.5, radius * growth**-12))
    named = F.col("q_video").isNotNull() & F.col("q_shot").isNotNull() & (F.col("q_diff") - F.col("q_sd")).isNotNull()
    waiting, settled = checkpointed(asking.where(named).select("q_diff", "q_sd").distinct()), None
    nearest = Window.partitionBy("q_diff", "q_sd").orderBy("distance", "video_id", "shot_no")
    for _ in range(rounds):
        asked = waiting.withColumn("alpha", F.lit(radius)).withColumn("beta", F.lit(radius))
        found = search_box_many(kept, asked, radius, radius).withColumn("distance", distance(metric))
        found = found.withColumn("rank", F.row_number().over(nearest)).where(F.col("rank") <= need)
        found = checkpointed(found.select("q_diff", "q_sd", "rank", "video_id", "shot_no", "distance"))
        complete = found.where((F.col("rank") == need) & (F.col("distance") <= radius)).select("q_diff", "q_sd")
        here = found.join(complete, ["q_diff", "q_sd"], "left_semi")
        settled = here if settled is None else settled.union(here)
        waiting = checkpointed(waiting.join(complete, ["q_diff", "q_sd"], "left_anti"))
        if waiting.isEmpty():
            break
        radius *= growth
    columns = ("q_video", "q_shot", "rank", "video_id", "shot_no", "distance")
    done = _top(asking.where(named).join(settled.drop("rank"), ["q_diff", "q_sd"]).where(not_itself()), k).select(*columns)
    # what is so far out that boxes stay empty, or has no values: compared with every shot, a few queries by now
    open_queries = asking.where(~named).unionByName(asking.where(named).join(waiting, ["q_diff", "q_sd"], "left_semi"))
    if open_queries.isEmpty():
        return done
    return done.union(_top(shots.join(open_queries).where(not_itself()).withColumn("distance", distance(metric)), k).select(*columns))


def _lateral(points: DataFrame, shots: DataFrame, need: int, radius: float | None = None) -> DataFrame:
    """For every point its ``need`` nearest shots by one lateral subquery: within the box of ``radius``, or of all shots.

    The subquery makes the point's nine cells itself and meets the shots filed there by an equi join. Were the cells
    of the point compared in a condition, Spark would pair all points with all shots first.
    """
    found, where = "{shots}", ""
    if radius is not None:
        # a hair wider than the box, so that rounding at a border loses nothing
        width = radius * (1 + 1e-6)
        shots = shots.withColumn("_x", _cell(F.col("diff"), width)).withColumn("_y", _cell(F.col("sd_ba"), width))
        found = f"""(SELECT floor(q_diff / {width!r}D) + a AS _x, floor(q_sd / {width!r}D) + b AS _y
            FROM VALUES (-1), (0), (1) AS da(a), VALUES (-1), (0), (1) AS db(b)) JOIN {{shots}} USING (_x, _y)"""
        where = f"WHERE abs(diff - q_diff) <= {radius!r}D AND abs(sd_ba - q_sd) <= {radius!r}D"
    return points.sparkSession.sql(
        f"""SELECT q_diff, q_sd, d, video_id, shot_no FROM {{points}}, LATERAL (
        SELECT sqrt(pow(diff - q_diff, 2) + pow(sd_ba - q_sd, 2)) AS d, video_id, shot_no FROM {found} {where} ORDER BY d, video_id, shot_no LIMIT {need})""",
        points=points, shots=shots,
    )


def _first_radius(shots: DataFrame, points: DataFrame, pairs: int, growth: float) -> float:
    """The widest power of ``growth`` as width of cells in which points and shots meet in at most ``pairs`` pairs."""
    both = shots.select("diff", "sd_ba", F.lit(1).alias("n"), F.lit(0).alias("q")).unionAll(points.select("q_diff", "q_sd", F.lit(0), F.lit(1)))
    low, high = -20, 10
    while low < high:
        middle = (low + high + 1) // 2
        cells = [_cell(F.col(c), growth**middle).alias(c) for c in ("diff", "sd_ba")]
        met = both.groupBy(*cells).agg((F.sum("n") * F.sum("q")).alias("m")).agg(F.sum("m").alias("m")).first()["m"]
        low, high = (middle, high) if met <= pairs else (low, middle - 1)
    return growth**low


def nearest_lateral(index: DataFrame, queries: DataFrame, k: int = NEAREST, growth: float = 2.0, rounds: int = 40, direct: int = DIRECT_PAIRS) -> DataFrame:
    """The k nearest shots of each query by lateral subqueries, itself left out: q_video, q_shot, d, video_id, shot_no.

    As in ``nearest_shots`` a point asks once, in rings, and the first few shots at a point serve. The first box is the
    widest in which a query meets a few shots on average, so that a crowded middle is asked narrowly however far the
    others lie. Points left are compared with all shots once that makes at most ``direct`` pairs.
    """
    from framewise.operators.state import checkpointed

    spark = index.sparkSession
    shots = checkpointed(index.select("video_id", "shot_no", "diff", "sd_ba"))
    asking = checkpointed(queries.select("q_video", "q_shot", "q_diff", "q_sd"))
    # a query leaves out itself, and what may be itself: its video or its shot without the other half of the name
    own = shots.groupBy("video_id", "shot_no").agg(F.count("*").alias("n"))
    nameless = F.count_if(F.col("video_id").isNull() | F.col("shot_no").isNull()) > 0
    left_out = own.agg((F.max("n") * F.when(nameless, 4).otherwise(1)).alias("n")).first()["n"] or 0
    place = Window.partitionBy("diff", "sd_ba").orderBy("video_id", "shot_no")
    kept = checkpointed(shots.withColumn("_k", F.row_number().over(place)).where(F.col("_k") <= k + left_out).drop("_k"))
    n_kept = kept.count()
    need = min(k + left_out, n_kept)
    named = F.col("q_video").isNotNull() & F.col("q_shot").isNotNull() & (F.col("q_diff") - F.col("q_sd")).isNotNull()
    waiting, settled = checkpointed(asking.where(named).select("q_diff", "q_sd").distinct()), []
    asked = waiting.count()
    radius = _first_radius(kept, waiting, 4 * need * asked, growth) if asked * n_kept > direct else None
    for _ in range(rounds):
        if waiting.count() * n_kept <= direct:
            break
        found = checkpointed(_lateral(waiting, kept, need, radius))
        complete = found.groupBy("q_diff", "q_sd").agg(F.count("*").alias("n"), F.max("d").alias("d")).where((F.col("n") == need) & (F.col("d") <= radius))
        settled.append(found.join(complete.select("q_diff", "q_sd"), ["q_diff", "q_sd"], "left_semi"))
        waiting = checkpointed(waiting.join(complete, ["q_diff", "q_sd"], "left_anti"))
        radius *= growth
    if not waiting.isEmpty() or not settled:
        settled.append(checkpointed(_lateral(waiting, kept, need)))
    near = reduce(DataFrame.unionAll, settled)
    best = """SELECT q_video, q_shot, d, video_id, shot_no FROM {asking}, LATERAL (
        SELECT d, video_id, shot_no FROM %s WHERE NOT (video_id = q_video AND shot_no = q_shot) ORDER BY d, video_id, shot_no LIMIT {k})"""
    at_point = "(SELECT q_diff AS p_diff, q_sd AS p_sd) JOIN {near} USING (p_diff, p_sd)"
    near = near.withColumnsRenamed({"q_diff": "p_diff", "q_sd": "p_sd"})
    done = spark.sql(best % at_point, asking=asking.where(named), near=near, k=k)
    # without a name or values: compared with every shot
    rest = asking.where(~named)
    if rest.isEmpty():
        return done
    every = "(SELECT sqrt(pow(diff - q_diff, 2) + pow(sd_ba - q_sd, 2)) AS d, video_id, shot_no FROM {shots})"
    return done.unionAll(spark.sql(best % every, asking=rest, shots=shots, k=k))


def search_ranked(index: DataFrame, queries: DataFrame, k: int = NEAREST, metric: str = "l2", alpha: float = ALPHA, beta: float = BETA) -> DataFrame:
    """The k nearest among the matches of the box."""
    found = search_box_many(index, queries, alpha, beta).where(not_itself()).withColumn("distance", distance(metric))
    return _top(found, k).select("q_video", "q_shot", "rank", "video_id", "shot_no", "distance")


def search_quantized(index: DataFrame, queries: DataFrame, step: float = 1.0) -> DataFrame:
    """Matching on quantised values instead of tolerances: equality of cells."""
    filed = index.withColumn("_x", _cell(F.col("diff"), step)).withColumn("_y", _cell(F.col("sd_ba"), step))
    asked = queries.withColumn("_x", _cell(F.col("q_diff"), step)).withColumn("_y", _cell(F.col("q_sd"), step))
    return filed.join(asked, ["_x", "_y"]).drop("_x", "_y")


def suggest_scenes(matches: DataFrame, nodes: DataFrame) -> DataFrame:
    """For each matched shot the largest scene named by it: where to start browsing.

    ``matches``: video_id, shot_no (number in order, as the tree has it).
    """
    wanted = matches.select("video_id", F.col("shot_no").alias("name_shot")).distinct()
    return nodes.join(wanted, ["video_id", "name_shot"]).groupBy("video_id", "name_shot").agg(
        F.max_by(F.struct("node_id", "level", "n_shots"), F.struct("level", "node_id")).alias("s")
    ).select("video_id", "name_shot", "s.node_id", "s.level", "s.n_shots")


def tolerance_curve(index: DataFrame, examples: DataFrame, grid: tuple[float, ...] = (0.25, 0.5, 1.0, 2.0)) -> DataFrame:
    """Matches by tolerance (alpha = beta): one search at the widest, counted per grid value."""
    widest = max(grid)
    found = search_box_many(index, query_frame(examples, widest, widest), widest, widest).where(not_itself())
    gap = F.greatest(F.abs(F.col("diff") - F.col("q_diff")), F.abs(F.col("sd_ba") - F.col("q_sd")))
    counted = found.select(gap.alias("gap")).select(F.explode(F.filter(F.array(*[F.lit(g) for g in grid]), lambda g: F.col("gap") <= g)).alias("tolerance"))
    return counted.groupBy("tolerance").agg(F.count("*").alias("matches"))
