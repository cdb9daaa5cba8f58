"""Connected components of an edge table, by alternating star contractions.

Each round joins and aggregates on node ids only; the state is an edge table written
to the shared folder. Nothing about single nodes reaches the driver: it sees one
checksum a round.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from framewise.llm.common import materialize, release


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """``edges``: two columns of ids of one sortable type, a and b. Returns node, component
    for every node that occurs, component being the smallest id of its component.

    Large-star: every node tells its larger neighbours the smallest id it knows;
    small-star: the same among smaller ones. Edges (larger, smaller) converge to stars
    around the smallest ids in O(log^2 n) rounds.
    """
    a, b = edges.columns[:2]
    pairs = edges.select(
        F.greatest(a, b).alias("u"), F.least(a, b).alias("v")
    ).where("u <> v").distinct()
    current = materialize(pairs, "edges")
    state = None
    for _ in range(max_rounds):
        both = current.select("u", "v").union(current.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        # small-star: edges point from larger to smaller already
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        joined = large.join(least, "u")
        small = joined.select(F.col("v").alias("u"), F.col("m").alias("v")).union(joined.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        following = materialize(small, "edges")
        release(current)
        current = following
        seen = current.agg(F.count("*").alias("n"), F.sum(F.hash("u", "v").cast("long")).alias("h")).first()
        if state == (seen["n"], seen["h"]):
            break
        state = (seen["n"], seen["h"])
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    stars = current.groupBy("u").agg(F.min("v").alias("component")).select(F.col("u").alias("node"), "component")
    centres = current.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    return stars.union(centres)


def local_forest(a, b):
    """Edges (positions) -> edges of a spanning forest: each node but the smallest of its
    component, with that smallest. Vectorised minimum label passing with pointer jumps."""
    import numpy as np

    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[x], label[y])
        before = label.copy()
        np.minimum.at(label, label[x], low)
        np.minimum.at(label, label[y], low)
        np.minimum.at(label, x, low)
        np.minimum.at(label, y, low)
        while True:
            jumped = label[label]
            if np.array_equal(jumped, label):
                break
            label = jumped
        if np.array_equal(before, label):
            break
    rest = label != np.arange(len(nodes))
    return nodes[rest], nodes[label[rest]]


