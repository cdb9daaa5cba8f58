"""A training corpus from ``documents``, stage by stage.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; it is written as
Parquet and reread as the next stage's docs. All but the last return the columns of
documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from framewise.llm import langid, lines, mixing, neartexts, packing
from framewise.llm.common import WORD, materialize


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no language is found go: null texts, texts without a letter, and
    texts whose margin is below all that the labelled sample shows for their size."""
    free = "_" * (1 + max(map(len, docs.columns)))  # a name no column has
    model, least = langid.train_with_bounds(docs)
    found = langid.identify(docs, model, names=(free, free + "_"), least=least)
    return found.where(F.col(free) != langid.UNKNOWN).select(*[F.col(f"`{c}`") for c in docs.columns])


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines of recurring templates go from all texts but the first. A document
    that has no word left goes as well."""
    return lines.dedup_lines(docs).where(F.col("text").rlike(WORD))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group stays, the one with the smallest doc_id.
    Candidates are texts whose SimHash fingerprints differ in at most 4 bits, found as op9 finds
    them, and those that agree in a fingerprint of a part; near is then a Jaccard similarity of
    5-word shingles of at least 0.8."""
    return neartexts.one_of_each_group(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix of sources: a row for each repetition of a document."""
    return mixing.mixed_documents(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of at most 2048 tokens with their place in a sequence; a document that the
    mix repeats has its pieces once for each repetition."""
    return packing.pack(packing.token_pieces(docs))


STAGES = [
    ("language ID", language),
    ("line dedup", line_dedup),
    ("SimHash near-dedup", near_dedup),
    ("mixing to target weights", mix),
    ("best-fit packing", pack),
]

#: SQL can express neither the kernels nor the packing; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), "stage-" + name.replace(" ", "-").lower())
    return STAGES[-1][1](spark, docs, sf_dir)
