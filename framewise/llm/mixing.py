"""Mixing sources to target weights by capped water-filling. DataFrame functions only.

A source's target is ``min(cap, level * weight)``. The water level at which the
targets add up to the wanted total is found in closed form: sources sorted by
``cap / weight`` are the order in which clamping happens, so running sums over
that order (one row a source) replace the rounds of clamp and redistribute.

Sampling: a source with target ``t`` and size ``s`` is repeated ``floor(t / s)``
times whole; the rest, ``t - floor(t / s) * s`` words, is a fractional repetition:
the documents at the front of a seeded order, the last of them cut to the words
still wanted. Running sums go over hash buckets first, then inside a bucket, so no
task ever holds a whole source.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from framewise.llm.common import SPACE, WORD, materialize, packed, unpacked, word_count

#: Weights by rank of the source in code-point order, repeated as often as needed.
WEIGHTS = (5.0, 2.0, 1.0)


def water_fill(sources: DataFrame, budget: Column, max_epochs: float = 2.0) -> DataFrame:
    """``sources``: columns source, weight, source_size (one row a source). Adds ``target``.

    ``budget``: column with the words to share, the same in every row. If all caps
    together are below it, every source is clamped. Size-0 sources get 0.
    """
    order = Window.orderBy("_turn", F.col("source").asc_nulls_last())
    everyone = order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    filled = (
        sources.withColumn("_cap", F.lit(float(max_epochs)) * F.col("source_size"))
        .withColumn("_budget", budget.cast("double"))
        .withColumn("_turn", F.col("_cap") / F.col("weight"))
        .withColumn("_clamped", F.coalesce(F.sum("_cap").over(before), F.lit(0.0)))
        .withColumn("_heavy", F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
        .withColumn("_weights", F.sum("weight").over(everyone))
        # level if every source before this one, and none from here on, is clamped
        .withColumn("_level", (F.col("_budget") - F.col("_clamped")) / (F.col("_weights") - F.col("_heavy")))
        .withColumn("_water", F.max(F.when(F.col("_level") <= F.col("_turn"), F.col("_level"))).over(everyone))
    )
    target = F.when(
        F.col("_water").isNull() | (F.col("_turn") <= F.col("_water")), F.col("_cap")
    ).otherwise(F.col("_water") * F.col("weight"))
    return filled.withColumn("target", target).drop(
        "_cap", "_budget", "_turn", "_clamped", "_heavy", "_weights", "_level", "_water"
    )


def source_targets(
    sized: DataFrame, share: float = 1.5, max_epochs: float = 2.0, weights: tuple = WEIGHTS
) -> DataFrame:
    """One row a source: source, source_size, weight, target. ``sized`` has source and size."""
    sums = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    everyone = Window.partitionBy()
    rank = F.row_number().over(by_name) - 1
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (rank % len(weights) + 1).cast("int"))
    ranked = sums.withColumn("weight", weight).withColumn(
        "_total", F.lit(float(share)) * F.sum("source_size").over(everyone)
    )
    return water_fill(ranked, F.col("_total"), max_epochs).drop("_total")


def seeded_order(seed: int) -> Column:
    """32 hex digits that order documents the same way in every run and engine."""
    return F.md5(F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("null")), F.lit(f"/{seed}")))


def mix(
    documents: DataFrame,
    share: float = 1.5,
    max_epochs: float = 2.0,
    weights: tuple = WEIGHTS,
    seed: int = 17,
    bucket_digits: int = 3,
) -> DataFrame:
    """Columns doc_id, source, size, source_size, target, taken, whole, part for every row.

    ``whole`` repetitions of the document plus its first ``part`` words are in the
    mix; ``taken = whole * size + part``. Null text has size 0 and is never taken;
    null sources form a source of their own, last in order. Rows with one doc_id are
    ordered by size, so equal rows are exchangeable. ``16 ** bucket_digits`` hash
    buckets a source bound a window partition to that fraction of the source.
    """
    # texts are read once: words are counted here and only here
    sized = materialize(
        documents.select("doc_id", "source", word_count(F.col("text")).alias("size"), seeded_order(seed).alias("_order")), "sizes"
    )
    targets = source_targets(sized, share, max_epochs, weights).withColumn(
        "_whole", F.when(F.col("source_size") > 0, F.floor(F.round("target") / F.col("source_size"))).otherwise(0).cast("long")
    ).withColumn("_rest", (F.round("target") - F.col("_whole") * F.col("source_size")).cast("long"))
    sized = sized.withColumn("_bucket", F.substring("_order", 1, bucket_digits))
    per_bucket = sized.groupBy("source", "_bucket").agg(F.sum("size").alias("_sum"))
    over_buckets = Window.partitionBy("source").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    fronts = per_bucket.withColumn("_front", F.coalesce(F.sum("_sum").over(over_buckets), F.lit(0)))
    plan = fronts.alias("f").join(targets.alias("t"), F.col("f.source").eqNullSafe(F.col("t.source"))).select(
        "f.source", "_bucket", "_front", "source_size", "target", "_whole", "_rest"
    )
    inside = (
        Window.partitionBy("source", "_bucket").orderBy("_order", "size").rowsBetween(Window.unboundedPreceding, -1)
    )
    running = sized.withColumn("_inside", F.coalesce(F.sum("size").over(inside), F.lit(0)))
    joined = running.alias("d").join(
        plan.alias("p"), F.col("d.source").eqNullSafe(F.col("p.source")) & (F.col("d._bucket") == F.col("p._bucket"))
    )
    left = F.col("_rest") - F.col("_front") - F.col("_inside")
    part = F.greatest(F.lit(0), F.least(F.col("size"), left)).cast("long")
    return joined.select(
        "doc_id",
        F.col("d.source").alias("source"),
        "size",
        "source_size",
        "target",
        (F.col("_whole") * F.col("size") + part).alias("taken"),
        (F.col("_whole") + (part == F.col("size")).cast("long") * (F.col("size") > 0).cast("long")).alias("whole"),
        F.when(part < F.col("size"), part).otherwise(F.lit(0)).cast("long").alias("part"),
    )


def first_words(text: Column, n: Column) -> Column:
    """The front of ``text`` that holds its first ``n`` words, spacing kept."""
    starts = F.length(
        F.array_join(F.slice(F.split(text, WORD, -1), F.lit(1), n.cast("int")), "")
    ) + F.length(F.array_join(F.slice(F.filter(F.split(text, SPACE + "+", -1), lambda w: w != ""), F.lit(1), n.cast("int")), ""))
    return F.substring(text, F.lit(1), starts)


def mixed_documents(documents: DataFrame, **options) -> DataFrame:
    """The mix itself: every document as often as it is taken, columns as in ``documents``.

    A fractional repetition is a row whose text ends after the words taken; its
    n_chars, where there is such a column, follows.
    """
    chosen = mix(documents, **options).select(
        F.col("doc_id").alias("_id"), F.col("size").alias("_of"), F.col("whole").alias("_n"), F.col("part").alias("_part")
    ).where((F.col("_n") > 0) | (F.col("_part") > 0))
    # rows that share id and size are exchangeable: each gets what the best of them gets
    chosen = chosen.groupBy("_id", "_of").agg(F.max("_n").alias("_n"), F.max("_part").alias("_part"))
    rows = documents.select(packed(documents).alias("row"), F.col("doc_id").alias("_doc"), word_count(F.col("text")).alias("_size"))
    joined = rows.join(chosen.hint("merge"), F.col("_doc").eqNullSafe(F.col("_id")) & (F.col("_size") == F.col("_of")))
    repeats = F.concat(
        F.array_repeat(F.lit(0), F.col("_n").cast("int")),
        F.when(F.col("_part") > 0, F.array(F.lit(1))).otherwise(F.array().cast("array<int>")),
    )
    cut = F.col("_cut") == 1
    copies = joined.select("row", "_part", F.explode(repeats).alias("_cut"))
    copies = copies.select("row", "_cut", F.when(cut, first_words(F.col("row.text"), F.col("_part"))).otherwise(F.col("row.text")).alias("text"))
    instead = {"text": F.col("text")}
    kinds = dict(documents.dtypes)
    if "n_chars" in kinds:
        instead["n_chars"] = F.when(cut, F.length("text").cast(kinds["n_chars"])).otherwise(F.col("row.n_chars"))
    return copies.select(*unpacked("row", documents.columns, **instead))


ORACLE = r"""
WITH sized AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
         md5(coalesce(doc_id::VARCHAR, 'null') || '/17') AS k
  FROM documents
), sums AS (
  SELECT source, sum(size)::DOUBLE AS s FROM sized GROUP BY source
), ranked AS (
  SELECT source, s, 2 * s AS cap,
         [5.0, 2.0, 1.0][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT]::DOUBLE AS w
  FROM sums
), filled AS (
  SELECT *, (1.5 * (SELECT sum(s) FROM sums)
             - coalesce(sum(cap) OVER (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
         / ((SELECT sum(w) FROM ranked)
             - coalesce(sum(w) OVER (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) AS lev
  FROM ranked
), leveled AS (
  SELECT *, (SELECT max(lev) FROM filled WHERE lev <= cap / w) AS water FROM filled
), targets AS (
  SELECT source, s, CASE WHEN water IS NULL OR cap / w <= water THEN cap ELSE water * w END AS target FROM leveled
), parts AS (
  SELECT *, CASE WHEN s > 0 THEN floor(round(target) / s) ELSE 0 END AS whole FROM targets
), run AS (
  SELECT d.doc_id, d.size, p.s, p.target, p.whole, round(p.target) - p.whole * p.s AS rest,
         coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY d.k, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS front
  FROM sized d JOIN parts p ON d.source IS NOT DISTINCT FROM p.source
)
SELECT doc_id, size, s::BIGINT AS source_size, target,
       (whole * size + greatest(0, least(size, rest - front)))::BIGINT AS taken
FROM run
"""


def op6_mixing(spark, sf_dir):
    from framewise.llm.common import read_table

    documents = read_table(spark, sf_dir, "documents")
    return mix(documents).select("doc_id", "size", "source_size", "target", "taken")
