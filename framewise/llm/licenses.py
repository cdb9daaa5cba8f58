"""License scan: MinHash bands over windows of text, then exact shingle containment.

DataFrame functions only; every step works inside a row, so nothing is shuffled.

Words are runs of ASCII letters and digits, lower-cased; a shingle is five of them. A
text is cut into windows of ``WINDOW`` shingles that overlap by half; a template is cut
into windows at every position, which costs little as templates are few. A stretch of
WINDOW + WINDOW / 2 - 1 matching shingles then holds a text window that equals some
template window, and near-equal windows collide in at least one of ``BANDS`` bands with
the probability of ``collision_probability``. Templates of fewer than ``SHORT`` shingles
have windows of one shingle, for which a band is the shingle itself: they are found for
certain if any shingle occurs.

Candidates are verified exactly: the share of the template's shingles that the text has.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from framewise.llm.license_texts import TEMPLATES

SHINGLE = 5
WINDOW = 8
BANDS = 4
SHORT = 2 * WINDOW - 1
CONTAINMENT = 0.8
#: Serialised bytes of all templates up to which they travel inside the plan.
MAX_TEMPLATE_BYTES = 4_000_000
#: One permutation a band: xor with a constant orders the hashes anew.
_PERMUTATIONS = (0x5BF03635F0C1C8D5, 0x1D8AF066A3E2B7C1, 0x2545F4914F6CDD1D, 0x7FB5D329728EA185)


def collision_probability(similarity: float, bands: int = BANDS, rows: int = 1) -> float:
    """Chance that two windows of this Jaccard similarity agree in at least one band."""
    return 1 - (1 - similarity**rows) ** bands


def tokens(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit("[a-z0-9]+"), F.lit(0))


def shingle_hashes(words: Column) -> Column:
    """Hash of every run of five words, in order; none for shorter texts."""
    return F.when(
        F.size(words) >= SHINGLE,
        F.transform(F.sequence(F.lit(0), F.size(words) - SHINGLE), lambda i: F.xxhash64(*[F.get(words, i + k) for k in range(SHINGLE)])),
    ).otherwise(F.array().cast("array<bigint>"))


def permuted(hashes: Column) -> list[Column]:
    """The hashes in the order of each band: one permutation a band."""

    def one(p: int) -> Column:
        return F.transform(hashes, lambda h: h.bitwiseXOR(F.lit(p)))

    return [one(p) for p in _PERMUTATIONS[:BANDS]]


def window_minima(mixed: Column, step: int = WINDOW // 2) -> Column:
    """The minimum of each window that starts at a multiple of ``step``; one more window
    ends with the text, so none of it is left out."""
    last = F.greatest(F.size(mixed) - WINDOW, F.lit(0))
    starts = F.concat(F.sequence(F.lit(0), last, F.lit(step)), F.array(last))
    return F.transform(starts, lambda i: F.array_min(F.slice(mixed, i + 1, F.lit(WINDOW))))


def template_table(spark: SparkSession, templates: dict[str, str] = TEMPLATES) -> list[tuple[str, list[int], list[list[int]]]]:
    """(license_id, distinct shingle hashes, minima per band) of each template, hashed by Spark
    itself so that both sides agree. Bounded by the templates given, and checked."""
    size = sum(len(t.encode()) for t in templates.values())
    if size > MAX_TEMPLATE_BYTES:
        raise ValueError(f"{size} bytes of templates; at most {MAX_TEMPLATE_BYTES} can travel in the plan")
    rows = spark.createDataFrame(list(templates.items()), "license_id string, text string")
    found = rows.select("license_id", shingle_hashes(tokens(F.col("text"))).alias("h")).collect()
    table = []
    for row in sorted(found):
        hashes = list(row["h"])
        bands = [
            sorted({min(h ^ p for h in hashes[i : i + WINDOW]) for i in range(len(hashes) - WINDOW + 1)}) if len(hashes) >= SHORT else []
            for p in _PERMUTATIONS[:BANDS]
        ]
        table.append((row["license_id"], sorted(set(hashes)), bands))
    return table


def _literal(values: list[int]) -> Column:
    return F.array(*[F.lit(v) for v in values]).cast("array<bigint>") if values else F.array().cast("array<bigint>")


def scan_licenses(
    documents: DataFrame, templates: dict[str, str] = TEMPLATES, containment: float = CONTAINMENT, keep: tuple[str, ...] = ("doc_id",)
) -> DataFrame:
    """One row a (document, template) match: the columns ``keep``, license_id, n_shingles
    (distinct ones of the template), n_found, containment (>= the threshold), first_word
    (position of the first word of the first matching shingle).

    Null, empty and short texts match nothing; repeated rows give repeated matches.
    Templates of fewer than five words are rejected.
    """
    short = [k for k, t in templates.items() if len(re.findall("[a-z0-9]+", t.lower())) < SHINGLE]
    if short:
        raise ValueError(f"templates of fewer than {SHINGLE} words: {short}")
    table = template_table(documents.sparkSession, templates)
    singles = _literal(sorted({h for _, hashes, bands in table if not bands[0] for h in hashes}))
    minima = [_literal(sorted({m for _, _, bands in table for m in bands[b]})) for b in range(BANDS)]
    hashed = documents.select(*keep, tokens(F.col("text")).alias("_words")).select(*keep, shingle_hashes(F.col("_words")).alias("_h"))
    # no filter stands above these steps before the explode: pushed below, it would
    # evaluate every step once more, and those inside lambdas once an element
    h = F.col("_h")
    mixed = hashed.select("*", *[m.alias(f"_m{b}") for b, m in enumerate(permuted(h))])
    banded = mixed.select(*keep, "_h", *[window_minima(F.col(f"_m{b}")).alias(f"_b{b}") for b in range(BANDS)])
    hits = banded.select(
        *keep,
        "_h",
        F.array_intersect(singles, h).alias("_s"),
        *[F.array_intersect(minima[b], F.col(f"_b{b}")).alias(f"_c{b}") for b in range(BANDS)],
    )
    # candidates: templates whose band values were hit
    candidates = F.array(
        *[
            F.when(
                F.arrays_overlap(F.col("_s"), _literal(hashes))
                if not template_bands[0]
                else F.greatest(*[F.arrays_overlap(F.col(f"_c{b}"), _literal(template_bands[b])) for b in range(BANDS)]),
                F.struct(F.lit(name).alias("license_id"), _literal(hashes).alias("_t")),
            )
            for name, hashes, template_bands in table
        ]
    )
    pairs = hits.select(*keep, "_h", F.explode(F.array_compact(candidates)).alias("_x")).select(*keep, "_h", "_x.*")
    common = pairs.select(*keep, "license_id", "_t", "_h", F.array_intersect("_t", "_h").alias("_f"))
    sized = common.select(
        *keep,
        "license_id",
        F.size("_t").cast("long").alias("n_shingles"),
        F.size("_f").cast("long").alias("n_found"),
        F.array_min(F.transform("_f", lambda x: F.array_position(F.col("_h"), x))).alias("first_word"),
    )
    return sized.withColumn("containment", F.col("n_found") / F.col("n_shingles")).where(F.col("containment") >= containment).select(
        *keep, "license_id", "n_shingles", "n_found", "containment", (F.col("first_word") - 1).cast("long").alias("first_word")
    )


def op1_license_scan(spark, sf_dir):
    from framewise.llm.common import read_table

    return scan_licenses(read_table(spark, sf_dir, "documents"))


def _oracle() -> str:
    quote = lambda s: "'" + s.replace("'", "''") + "'"
    values = ", ".join(f"({quote(k)}, {quote(v)})" for k, v in TEMPLATES.items())
    return rf"""
WITH t(license_id, text) AS (VALUES {values}),
tw AS (SELECT license_id, regexp_extract_all(lower(text), '[a-z0-9]+') AS w FROM t),
ts AS (SELECT DISTINCT license_id, unnest(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) AS s FROM tw),
n AS (SELECT license_id, count(*) AS n FROM ts GROUP BY 1),
dw AS (SELECT doc_id, regexp_extract_all(lower(coalesce(text, '')), '[a-z0-9]+') AS w FROM documents),
dp AS (SELECT doc_id, w, unnest(range(1, len(w) - 3)) AS i FROM dw WHERE len(w) >= 5),
dsh AS (SELECT doc_id, i, array_to_string(w[i:i + 4], ' ') AS s FROM dp WHERE array_to_string(w[i:i + 4], ' ') IN (SELECT s FROM ts)),
m AS (SELECT doc_id, license_id, count(DISTINCT s) AS f, min(i) - 1 AS first FROM dsh JOIN ts USING (s) GROUP BY 1, 2)
SELECT doc_id, license_id, n AS n_shingles, f AS n_found, f::DOUBLE / n AS containment, first AS first_word
FROM m JOIN n USING (license_id) WHERE f::DOUBLE / n >= 0.8
"""


ORACLE = _oracle()
