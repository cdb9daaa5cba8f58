"""Quality rules with adaptive thresholds. DataFrame functions only.

Fixed base rules first; then fences learned from the corpus. Mergeable quantile
sketches (percentile_approx: partial sketches per task, merged per group) of every
measure give the 10th, 50th and 90th percentile of each source in each language, of
each language and of the whole corpus; a group of any size costs one bounded buffer.

* Centre: the group's median, shrunk towards its language's and that towards the
  corpus's, with the weight of ``PRIOR`` rows: small groups are judged by their parents.
* Spread: distance of the outer percentile from the median, shrunk alike. It counts only
  up to the larger of the parent's spread and of the group's own on the other side: a
  source that differs is wide on both sides, one that holds junk on one side only, and
  junk may not widen the fence it is to be caught by. Nor does a source's spread fall
  below its language's: one filled with copies of a text has none of its own.
* Fence: ``REACH`` spreads from the centre. No fence has a constant of its own.
* Measures that are shares of counted events (symbols, lines, repeated windows) cannot be
  told apart below the noise of counting: a document is out only where its count exceeds
  what the fence allows by ``NOISE`` standard deviations of a Poisson count.

The fences are joined back and decide.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from framewise.llm.common import WORD, materialize, release

#: Measures with a fence on both sides.
TWO_SIDED = ("mean_word_chars", "log_line_words")
#: Shares with a fence above: count, what it is a share of, and how much of the count one event makes
#: (a window of three words found twice covers six).
COUNTED = {"symbol_share": ("n_symbols", "n_words", 1), "dup_line_share": ("n_dup_lines", "n_lines", 1), "repeat_share": ("n_repeat_words", "n_words", 6)}
MEASURES = (*TWO_SIDED, *COUNTED)
#: Where the tail falls off exponentially, ln(0.5 / 0.0001) / ln(0.5 / 0.1): one document in ten thousand lies beyond.
REACH = 5.3
#: Rows that the parent's values count for.
PRIOR = 100
NOISE = 3.0
ACCURACY = 10000


def packed_windows(words: Column, size: Column) -> tuple[Column, Column]:
    """Each 3-word window as one long, hash above and position below, and the position's bits.

    Sorted as primitives, neighbours that agree above are candidates for a window the
    text has twice. The bits given up for the position can only add candidates; the
    full hash settles those.
    """
    bits = F.length(F.bin(size)).cast("int")

    def trigram(i: Column) -> Column:
        return F.xxhash64(F.get(words, i), F.get(words, i + 1), F.get(words, i + 2))

    packed = F.when(
        size >= 3,
        F.transform(F.sequence(F.lit(0), (size - 3).cast("int")), lambda i: F.call_function("shiftleft", trigram(i), bits).bitwiseOR(i.cast("long"))),
    ).otherwise(F.array().cast("array<bigint>"))
    return packed, bits


def base_measures(documents: DataFrame) -> DataFrame:
    """doc_id, lang, source, n_words, word_chars, n_symbols, n_lines, n_dup_lines, n_repeat_words.

    Null texts have no words and no lines. Every count covers the whole text.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    split = documents.select(
        "doc_id",
        "lang",
        "source",
        F.regexp_extract_all(text, F.lit(WORD), F.lit(0)).alias("_words"),
        F.length(F.regexp_replace(text, r"[^#*$%&|<>]+", "")).cast("long").alias("n_symbols"),
        F.filter(F.split(text, "\n", -1), lambda line: line.rlike(WORD)).alias("_lines"),
    )
    sized = split.select(
        "*",
        F.size("_words").cast("long").alias("n_words"),
        F.length(F.array_join("_words", "")).cast("long").alias("word_chars"),
        F.size("_lines").cast("long").alias("n_lines"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
    ).drop("_lines")
    packed, bits = packed_windows(F.col("_words"), F.col("n_words"))
    sized = sized.select("*", F.sort_array(packed).alias("_packed"), bits.alias("_bits"))

    def high(x: Column) -> Column:
        return F.call_function("shiftright", x, F.col("_bits"))

    near = F.filter(
        "_packed",
        lambda x, k: (high(F.get("_packed", k - 1)) == high(x)) | (high(F.get("_packed", k + 1)) == high(x)),
    )
    mask = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("_bits")) - 1
    candidates = sized.select(
        "*", F.when(F.size(F.array_distinct(F.transform("_packed", lambda x: high(x)))) < F.size("_packed"), near).otherwise(F.array().cast("array<bigint>")).alias("_near")
    ).drop("_packed")
    hashed = candidates.select(
        "*",
        F.sort_array(
            F.transform(
                "_near",
                lambda x: F.struct(
                    F.xxhash64(
                        F.get("_words", x.bitwiseAND(mask).cast("int")),
                        F.get("_words", x.bitwiseAND(mask).cast("int") + 1),
                        F.get("_words", x.bitwiseAND(mask).cast("int") + 2),
                    ).alias("h"),
                    x.bitwiseAND(mask).cast("int").alias("at"),
                ),
            )
        ).alias("_pairs"),
    ).drop("_words", "_near", "_bits")
    twice = F.filter(
        "_pairs",
        lambda x, k: (F.get("_pairs", k - 1)["h"] == x["h"]) | (F.get("_pairs", k + 1)["h"] == x["h"]),
    )
    covered = F.size(
        F.array_distinct(F.flatten(F.transform(twice, lambda x: F.array(x["at"], x["at"] + 1, x["at"] + 2))))
    )
    return hashed.select("*", covered.cast("long").alias("n_repeat_words")).drop("_pairs")


def with_shares(measures: DataFrame) -> DataFrame:
    words, lines = F.greatest(F.col("n_words"), F.lit(1)), F.greatest(F.col("n_lines"), F.lit(1))
    return measures.select(
        "*",
        (F.col("word_chars") / words).alias("mean_word_chars"),
        F.log(words / lines).alias("log_line_words"),
        (F.col("n_symbols") / words).alias("symbol_share"),
        (F.col("n_dup_lines") / lines).alias("dup_line_share"),
        (F.col("n_repeat_words") / words).alias("repeat_share"),
        ((F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))).alias("base_failed"),
    )


def adaptive_fences(shares: DataFrame, reach: float = REACH, prior: int = PRIOR) -> DataFrame:
    """One row per (lang, source): low_m and high_m of each measure, from rows that pass the base rules.

    Groups, languages and the corpus are sketched in one pass over narrow rows.
    """
    sketches = materialize(
        shares.where(~F.col("base_failed")).select("lang", "source", *MEASURES)
        .groupingSets([["lang", "source"], ["lang"], []], "lang", "source")
        .agg(F.grouping_id().alias("_level"), F.count("*").alias("_n"), *[F.percentile_approx(m, [0.1, 0.5, 0.9], ACCURACY).alias(m) for m in MEASURES]),
        "sketches",
    )

    def values(level: int, name: str) -> DataFrame:
        """centre, spread below and above of each measure as found at a level."""
        found = [F.struct(F.col(m)[1].alias("mid"), (F.col(m)[1] - F.col(m)[0]).alias("down"), (F.col(m)[2] - F.col(m)[1]).alias("up")).alias(f"{name}_{m}") for m in MEASURES]
        keys = {0: ["lang", "source"], 1: [F.col("lang").alias("_lang")], 3: []}[level]
        return sketches.where(F.col("_level") == level).select(*keys, (F.col("_n") / (F.col("_n") + F.lit(prior))).alias(f"{name}_w"), *found)

    # one row for the whole corpus, one a language: both go to the few rows of the groups
    nested = values(0, "own").join(values(1, "lang"), F.col("lang").eqNullSafe(F.col("_lang"))).join(F.broadcast(values(3, "all")))

    def shrunk(own: Column, w: Column, parent: Column, floor: bool) -> Column:
        def spread(side: str, other: str) -> Column:
            mean = w * own[side] + (1 - w) * parent[side]
            return F.greatest(parent[side], F.least(mean, own[other])) if floor else F.least(mean, F.greatest(own[other], parent[side]))

        mid = w * own["mid"] + (1 - w) * parent["mid"]
        return F.struct(mid.alias("mid"), spread("down", "up").alias("down"), spread("up", "down").alias("up"))

    parents = nested.select("*", *[shrunk(F.col(f"lang_{m}"), F.col("lang_w"), F.col(f"all_{m}"), False).alias(f"parent_{m}") for m in MEASURES])
    groups = parents.select("lang", "source", *[shrunk(F.col(f"own_{m}"), F.col("own_w"), F.col(f"parent_{m}"), True).alias(m) for m in MEASURES])
    fences = materialize(
        groups.select(
            "lang", "source",
            *[(F.col(m)["mid"] - F.lit(reach) * F.col(m)["down"]).alias(f"low_{m}") for m in TWO_SIDED],
            *[(F.col(m)["mid"] + F.lit(reach) * F.col(m)["up"]).alias(f"high_{m}") for m in MEASURES],
        ),
        "fences",
    )
    release(sketches)
    return fences


def quality(documents: DataFrame, reach: float = REACH, prior: int = PRIOR, noise: float = NOISE) -> DataFrame:
    """All measures, base_failed and kept for every row of ``documents``.

    Needs doc_id, text, lang, source; null lang or source form groups of their own. Null
    and empty texts fail the base rules. Repeated rows are judged alike.
    """
    shares = materialize(with_shares(base_measures(documents)), "quality")
    limits = adaptive_fences(shares, reach, prior)
    joined = shares.alias("d").join(
        limits.alias("f"),
        F.col("d.lang").eqNullSafe(F.col("f.lang")) & F.col("d.source").eqNullSafe(F.col("f.source")),
        "left",
    )
    fine = ~F.col("base_failed")
    for m in TWO_SIDED:
        fine &= F.col(m).between(F.col(f"low_{m}"), F.col(f"high_{m}"))
    for m, (count, whole, unit) in COUNTED.items():
        allowed = F.col(f"high_{m}") * F.col(whole) / F.lit(float(unit))
        fine &= F.col(count) / F.lit(float(unit)) <= allowed + F.lit(noise) * F.sqrt(allowed + 1)
    # only a group in which every row fails the base rules has no fences
    return joined.select("d.*", F.coalesce(fine, F.lit(False)).alias("kept"))


def op3_quality_rules(spark, sf_dir):
    from framewise.llm.common import read_table

    return quality(read_table(spark, sf_dir, "documents")).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"
    )


ORACLE = r"""
WITH t AS (SELECT doc_id, lang, source, coalesce(text, '') AS text FROM documents),
w AS (SELECT *, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS words,
             list_filter(string_split(text, chr(10)), lambda l: regexp_matches(l, '[^\x20\x09-\x0D]')) AS lines FROM t),
p AS (SELECT doc_id, unnest(words) AS word, generate_subscripts(words, 1) AS i FROM w),
g AS (SELECT doc_id, i, word, lead(word, 1) OVER x AS w2, lead(word, 2) OVER x AS w3
      FROM p WINDOW x AS (PARTITION BY doc_id ORDER BY i)),
c AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, word, w2, w3) AS n FROM g WHERE w3 IS NOT NULL),
r AS (SELECT doc_id, count(DISTINCT i + k) AS n_repeat_words FROM c, (VALUES (0), (1), (2)) v(k) WHERE n > 1 GROUP BY doc_id),
m AS (SELECT w.doc_id, lang, source, len(words)::BIGINT AS n_words, len(array_to_string(words, ''))::BIGINT AS word_chars,
             len(regexp_replace(text, '[^#*$%&|<>]+', '', 'g'))::BIGINT AS n_symbols, len(lines) AS n_lines,
             (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words
      FROM w LEFT JOIN r ON w.doc_id = r.doc_id),
s AS (SELECT *, word_chars::DOUBLE / greatest(n_words, 1) AS m1, ln(greatest(n_words, 1)::DOUBLE / greatest(n_lines, 1)) AS m2,
             n_symbols::DOUBLE / greatest(n_words, 1) AS m3, n_dup_lines::DOUBLE / greatest(n_lines, 1) AS m4, n_repeat_words::DOUBLE / greatest(n_words, 1) AS m5,
             n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM m),
u AS (SELECT lang, source, base_failed, unnest([1, 2, 3, 4, 5]) AS k, unnest([m1, m2, m3, m4, m5]) AS v FROM s WHERE NOT base_failed),
q AS (SELECT lang, source, k, grouping(lang) + grouping(source) AS level, count(*)::DOUBLE / (count(*) + 100) AS w, quantile_disc(v, 0.5) AS mid,
             quantile_disc(v, 0.5) - quantile_disc(v, 0.1) AS down, quantile_disc(v, 0.9) - quantile_disc(v, 0.5) AS up
      FROM u GROUP BY GROUPING SETS ((k, lang, source), (k, lang), (k))),
a AS (SELECT l.lang, l.k, l.w * l.mid + (1 - l.w) * c.mid AS mid, least(l.w * l.down + (1 - l.w) * c.down, greatest(l.up, c.down)) AS down,
             least(l.w * l.up + (1 - l.w) * c.up, greatest(l.down, c.up)) AS up
      FROM q l JOIN q c ON l.k = c.k WHERE l.level = 1 AND c.level = 2),
b AS (SELECT o.lang, o.source, o.k, o.w * o.mid + (1 - o.w) * a.mid AS mid, greatest(a.down, least(o.w * o.down + (1 - o.w) * a.down, o.up)) AS down,
             greatest(a.up, least(o.w * o.up + (1 - o.w) * a.up, o.down)) AS up
      FROM q o JOIN a ON o.k = a.k AND o.lang IS NOT DISTINCT FROM a.lang WHERE o.level = 0),
f AS (SELECT lang, source, mid - 5.3::DOUBLE * down AS low, mid + 5.3::DOUBLE * up AS high, k FROM b),
x AS (SELECT doc_id, bool_and(CASE WHEN f.k = 1 THEN m1 BETWEEN low AND high WHEN f.k = 2 THEN m2 BETWEEN low AND high
          WHEN f.k = 3 THEN n_symbols <= high * n_words + 3 * sqrt(high * n_words + 1)
          WHEN f.k = 4 THEN n_dup_lines <= high * n_lines + 3 * sqrt(high * n_lines + 1)
          ELSE n_repeat_words / 6.0::DOUBLE <= high * n_words / 6 + 3 * sqrt(high * n_words / 6 + 1) END) AS inside
      FROM s JOIN f ON s.lang IS NOT DISTINCT FROM f.lang AND s.source IS NOT DISTINCT FROM f.source GROUP BY doc_id)
SELECT s.doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND coalesce(inside, false) AS kept
FROM s LEFT JOIN x ON s.doc_id = x.doc_id
"""
