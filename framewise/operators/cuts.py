"""Cut detection by tracking the background: a cascade of three tests on neighbouring frames.

The cheap tests end with "same shot"; only pairs that fail both are shifted against
each other, as matrices of matches in Arrow batches (``engine="arrow"``) or inside the
row (``engine="native"``). One exchange by video serves the pairing, the running shot
number and the aggregates that follow.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from framewise.functions.signs import closer, max_gap


@dataclass(frozen=True)
class CutParams:
    """Thresholds, set on planted strips (see README)."""

    sign_tol: float = 1.0  # percent, stage 1
    pix_tol: float = 10.0  # percent, for pixels to match
    sig_min: float = 0.9  # share of matching positions, stage 2
    run_min: float = 0.4  # longest run over strip length, stage 3
    stages: tuple[int, ...] = (1, 2, 3)
    sign_reject: float | None = None  # percent: a sign gap from here on is a cut at once


def by_frame():
    """The frames of a video in order."""
    return Window.partitionBy("video_id").orderBy("frame_no")


def thin(frames: DataFrame, every: int = 10, phase: int = 0) -> DataFrame:
    """Every ``every``-th frame by number: a filter that reaches the scan."""
    return frames.where(F.pmod(F.col("frame_no") - 1, F.lit(every)) == phase)


def with_previous(frames: DataFrame) -> DataFrame:
    """Adds prev_no, prev_sig and prev_ba of the frame before; the first frame of a video is left out."""
    paired = frames.withColumns(
        {"prev_no": F.lag("frame_no").over(by_frame()), "prev_sig": F.lag("sig").over(by_frame()), "prev_ba": F.lag("ba").over(by_frame())}
    )
    return paired.where(F.col("prev_no").isNotNull())


def matching(a: Column, b: Column, pix_tol: float) -> Column:
    """Number of positions at which two signatures match."""
    return F.size(F.filter(F.zip_with(a, b, lambda x, y: closer(x, y, pix_tol)), lambda same: same))


def shift_score(a: Column, b: Column, length: Column, pix_tol: float) -> Column:
    """Longest run of matching pixels over all shifts of one signature along the other."""

    def at(shift: Column) -> Column:
        begin, end = F.greatest(F.lit(0), -shift), F.least(length - 1, length - 1 - shift)
        walk = F.aggregate(
            F.sequence(begin, end),
            F.struct(F.lit(0).alias("run"), F.lit(0).alias("best")),
            lambda acc, i: F.struct(
                F.when(closer(F.get(a, i), F.get(b, i + shift), pix_tol), acc["run"] + 1).otherwise(0).alias("run"),
                F.when(closer(F.get(a, i), F.get(b, i + shift), pix_tol), F.greatest(acc["best"], acc["run"] + 1)).otherwise(acc["best"]).alias("best"),
            ),
            lambda acc: acc["best"],
        )
        return walk

    return F.array_max(F.transform(F.sequence(1 - length, length - 1), at))


def _run_length(a: Column, b: Column, length: Column, where: Column, params: CutParams, engine: str) -> Column:
    """Stage 3's score where ``where`` holds, null elsewhere."""
    if engine == "native":
        return F.when(where, shift_score(a, b, length, params.pix_tol))
    # settled pairs pass null signatures: CASE does not keep a Python function from running
    return _arrow_score(params.pix_tol)(F.when(where, a), F.when(where, b))


def judge(pairs: DataFrame, params: CutParams = CutParams(), engine: str = "arrow") -> DataFrame:
    """Verdict on pairs: is_cut, stage that decided, score (matching positions at stage 2, run at stage 3)."""
    a, b = F.col("prev_sig"), F.col("sig")
    length = F.size("sig")
    one = closer(F.col("prev_ba"), F.col("ba"), params.sign_tol) if 1 in params.stages else F.lit(False)
    rejected = max_gap(F.col("prev_ba"), F.col("ba")) * 100 >= F.lit(params.sign_reject) * 256 if params.sign_reject is not None else F.lit(False)
    marked = pairs.withColumn("_one", one).withColumn("_rejected", ~F.col("_one") & rejected)
    settled = F.col("_one") | F.col("_rejected")
    equal = F.when(~settled, matching(a, b, params.pix_tol)) if 2 in params.stages else F.lit(None).cast("int")
    marked = marked.withColumn("_equal", equal)
    two = F.coalesce(F.col("_equal") >= F.lit(params.sig_min) * length, F.lit(False))
    last = max(params.stages)
    run = _run_length(a, b, length, ~settled & ~two, params, engine) if 3 in params.stages else F.lit(None).cast("int")
    marked = marked.withColumn("_run", run)
    three = F.coalesce(F.col("_run") >= F.lit(params.run_min) * length, F.lit(False))
    return marked.select(
        "video_id",
        "frame_no",
        "prev_no",
        (~F.col("_one") & ~two & ~three).alias("is_cut"),
        F.when(F.col("_one") | F.col("_rejected"), 1).when(two, 2).otherwise(last).alias("stage"),
        F.coalesce("_run", "_equal", F.lit(0)).alias("score"),
    )


#: Cells of match matrices held at once.
CELLS = 1 << 22


def longest_runs(a: np.ndarray, b: np.ndarray, pix_tol: float) -> np.ndarray:
    """Longest diagonal run of matches of each pair: ``a`` n x L x 3 against ``b`` n x M x 3, all pairs at once."""
    best = np.zeros(len(a), np.int32)
    run = np.zeros((len(a), b.shape[1] + 1), np.int16)
    limit = pix_tol * 256
    for i in range(a.shape[1]):  # a row of all match matrices; runs go on from the row above, one place left
        gap = np.abs(b - a[:, i, None]).max(axis=2)
        run[:, 1:] = np.where(gap * 100 < limit, run[:, :-1] + 1, 0)
        np.maximum(best, run.max(axis=1), out=best)
    return best


def pixels_of(lists: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Arrow lists of r, g, b structs: flat n x 3 levels, where each list begins, and its length (0 for null)."""
    levels = lists.flatten()
    flat = np.stack([levels.field(c).to_numpy(zero_copy_only=False).astype(np.int16) for c in range(3)], axis=1) if len(levels) else np.zeros((0, 3), np.int16)
    sizes = lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
    return flat, np.cumsum(sizes) - sizes, sizes


def _arrow_score(pix_tol: float):
    """The same score as an Arrow function, pairs of equal lengths in one block."""

    @F.arrow_udf("int")
    def score(a: pa.Array, b: pa.Array) -> pa.Array:
        (x, x0, m), (y, y0, n) = pixels_of(a), pixels_of(b)
        known = a.is_valid().to_numpy(zero_copy_only=False) & b.is_valid().to_numpy(zero_copy_only=False)
        out = np.zeros(len(a), np.int32)
        for p, q in np.unique(np.stack([m[known], n[known]]), axis=1).T.tolist():
            rows = np.flatnonzero(known & (m == p) & (n == q))
            at = max(1, CELLS // max(1, p * q))
            for k in range(0, len(rows) if p and q else 0, at):
                pick = rows[k : k + at]
                out[pick] = longest_runs(x[x0[pick, None] + np.arange(p)], y[y0[pick, None] + np.arange(q)], pix_tol)
        return pa.array(out, pa.int32(), mask=~known)

    return score


def detect_cuts(frames: DataFrame, params: CutParams = CutParams(), engine: str = "arrow") -> DataFrame:
    """frames (video_id, frame_no, sig, ba) to one verdict a pair of neighbours."""
    return judge(with_previous(frames), params, engine)


def single_stage(frames: DataFrame, stage: int, params: CutParams = CutParams()) -> DataFrame:
    """Ablation: one test alone decides."""
    return detect_cuts(frames, replace(params, stages=(stage,)))


def stage_profile(verdicts: DataFrame) -> DataFrame:
    """How many pairs each stage settles, and how."""
    return verdicts.groupBy("stage", "is_cut").agg(F.count("*").alias("pairs"))


def number_shots(frames: DataFrame, verdicts: DataFrame) -> DataFrame:
    """frames with shot_no from 1: one more than the cuts up to the frame."""
    cuts = verdicts.where("is_cut").select("video_id", "frame_no", F.lit(1).alias("_cut"))
    return (
        frames.join(cuts, ["video_id", "frame_no"], "left")
        .withColumn("shot_no", (F.coalesce(F.sum("_cut").over(by_frame()), F.lit(0)) + 1).cast("int"))
        .drop("_cut")
    )


def segment(frames: DataFrame, params: CutParams = CutParams(), engine: str = "native") -> DataFrame:
    """frames with shot_no, in one pass: pairing, verdict and running number share the exchange by video.

    ``engine="arrow"`` is the faster where many pairs reach the third test or lines are long.
    Spark forgets the partitioning behind a Python function, so the running number then has an
    exchange of its own, without the signatures where nothing later asks for them.
    """
    paired = frames.withColumns(
        {"prev_no": F.lag("frame_no").over(by_frame()), "prev_sig": F.lag("sig").over(by_frame()), "prev_ba": F.lag("ba").over(by_frame())}
    )
    a, b, length = F.col("prev_sig"), F.col("sig"), F.size("sig")
    settled = F.when(F.col("prev_no").isNull(), False)
    if 1 in params.stages:
        settled = settled.when(closer(F.col("prev_ba"), F.col("ba"), params.sign_tol), False)
    if params.sign_reject is not None:
        settled = settled.when(max_gap(F.col("prev_ba"), F.col("ba")) * 100 >= F.lit(params.sign_reject) * 256, True)
    if 2 in params.stages:
        settled = settled.when(matching(a, b, params.pix_tol) >= F.lit(params.sig_min) * length, False)
    # null: open after the quick tests
    marked = paired.withColumn("_cut", settled)
    if 3 in params.stages:
        run = _run_length(a, b, length, F.col("_cut").isNull(), params, engine)
        marked = marked.withColumn("_run", run).withColumn("_cut", F.coalesce("_cut", F.col("_run") < F.lit(params.run_min) * length)).drop("_run")
    marked = marked.withColumn("_cut", F.coalesce("_cut", F.lit(True)).cast("int")).drop("prev_no", "prev_sig", "prev_ba")
    return marked.withColumn("shot_no", (F.sum("_cut").over(by_frame()) + 1).cast("int")).drop("_cut")


def shots_of(numbered: DataFrame) -> DataFrame:
    """video_id, shot_no, start_frame, end_frame, n_frames."""
    return numbered.groupBy("video_id", "shot_no").agg(
        F.min("frame_no").alias("start_frame"), F.max("frame_no").alias("end_frame"), F.count("*").alias("n_frames")
    )


def chunked(frames: DataFrame, size: int = 256) -> DataFrame:
    """The 100 TB layout: a row a chunk of ``size`` frame numbers, with the frame before it repeated (the halo).

    The halo is the last frame the video has before the chunk, whatever numbers are
    missing in between, so thinned and gapped sequences keep all their pairs. Built once
    at ingest, with one exchange by video; detection on it moves no signature.
    """
    chunk = F.floor((F.col("frame_no") - 1) / size).cast("int")
    marked = frames.select("video_id", "frame_no", "sig", "ba", chunk.alias("_own")).withColumn("_next", F.lead("_own").over(by_frame()))
    places = F.when(F.col("_next") > F.col("_own"), F.array("_own", "_next")).otherwise(F.array("_own"))
    placed = marked.select("video_id", F.explode(places).alias("chunk"), "frame_no", "sig", "ba")
    return placed.groupBy("video_id", "chunk").agg(F.array_sort(F.collect_list(F.struct("frame_no", "sig", "ba"))).alias("run"))


def detect_cuts_chunked(chunks: DataFrame, params: CutParams = CutParams(), engine: str = "arrow") -> DataFrame:
    """Verdicts from chunks alone, no exchange: neighbours are neighbours inside the run."""
    pairs = chunks.select("video_id", F.posexplode("run").alias("at", "now"), "run").where("at > 0").select(
        "video_id", F.col("now.frame_no").alias("frame_no"), F.col("now.sig").alias("sig"), F.col("now.ba").alias("ba"),
        F.get("run", F.col("at") - 1).alias("before"),
    )
    return judge(
        pairs.select("video_id", "frame_no", "sig", "ba", F.col("before.frame_no").alias("prev_no"), F.col("before.sig").alias("prev_sig"), F.col("before.ba").alias("prev_ba")),
        params, engine,
    )
