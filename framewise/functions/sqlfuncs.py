"""The methods from SQL: scalar functions as SQL expressions, an aggregate, a table function."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

FUNCTIONS = {
    "nearest_size": "(n BIGINT) RETURNS BIGINT RETURN shiftleft(CAST(1 AS BIGINT), length(bin((n + 3) div 3)) + 1) - 3",
    "sign_gap": (
        "(a STRUCT<r: INT, g: INT, b: INT>, b STRUCT<r: INT, g: INT, b: INT>) RETURNS DOUBLE "
        "RETURN greatest(abs(a.r - b.r), abs(a.g - b.g), abs(a.b - b.b)) * 100 / 256D"
    ),
}


class SceneTree:
    """Table function: the paths of a video from its links, given as 'idx:link' pairs (link 0: none)."""

    def eval(self, n: int, links: str) -> Iterator[tuple]:
        paths = {k: [k] for k in range(1, n + 1)}
        fresh = n + 1
        for item in filter(None, links.split(",")):
            i, j = map(int, item.split(":"))
            p, q = paths[i - 1], paths.get(j)
            if q is None:
                paths[i], fresh = [i, fresh], fresh + 1
                continue
            shared = [v for v in p[1:] if v in q[1:]]
            if len(p) == len(q) == 1:
                for k in range(j, i + 1):
                    paths[k] = [*paths[k], fresh]
                fresh += 1
            elif shared:
                paths[i] = [i, *p[p.index(shared[0]) :]]
            else:
                tops = {p[-1], q[-1]}
                paths[i] = [i, p[-1]]
                paths = {k: [*v, fresh] if v[-1] in tops else v for k, v in paths.items()}
                fresh += 1
        for k, path in paths.items():
            yield k, [*path, fresh]


def longest_run(signs: pd.Series) -> int:
    """Longest run of equal values, for use as an aggregate over an ordered column."""
    if not len(signs):
        return 0
    fresh = (signs != signs.shift()).cumsum()
    return int(fresh.value_counts().max())


def register(spark: SparkSession) -> None:
    """Session-wide: SQL functions nearest_size, sign_gap; aggregate longest_run; table function scene_tree."""
    for name, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")
    spark.udf.register("longest_run", F.pandas_udf(longest_run, "int"))
    spark.udtf.register("scene_tree", F.udtf(SceneTree, returnType="idx int, path array<int>"))
