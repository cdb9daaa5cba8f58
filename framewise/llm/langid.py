"""Language identification with string kernels.

Kernel: blended spectrum of presence. A text is the set of its character n-grams,
n = 1..3; the kernel of two texts is the size of the intersection over the geometric
mean of the set sizes. n-grams are hashed into ``BUCKETS`` buckets, so a set is a
bitmap of fixed size whatever the length of the text.

Model: Nystroem approximation with landmark texts and one-versus-rest kernel ridge
regression. Landmark bitmaps times dual weights fold into one matrix, buckets by
languages; scoring a batch is one matrix product.

Only the fit works on a sample: ``PER_LANGUAGE`` labelled rows of each language at
most, chosen by hash; every language found among the labels is fitted, with a landmark
at least. Every row is scored on its whole text. The model holds 128 KB a language.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from framewise.llm.common import slices

BUCKETS = 1 << 15
ORDERS = (1, 2, 3)
#: Bounds of the fit: labelled rows of a language; landmarks, or one a language where that is more.
PER_LANGUAGE = 300
LANDMARKS = 300
RIDGE = 1e-3
SPACE = 1 << 40
UNKNOWN = "und"
#: Characters and texts handled at once.
CHUNK_CHARS, CHUNK_TEXTS = 1_000_000, 64

#: Texts are judged beside others of about as many n-grams: from so many on, each.
SIZES = (0, 64, 256, 1024)

_MULTIPLIERS = (0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D)


def _letters() -> np.ndarray:
    """Code points of the basic plane: letters stay, all else becomes a space."""
    table = np.arange(1 << 16, dtype=np.uint32)
    other = np.array([not chr(i).isalpha() for i in range(1 << 16)])
    table[other] = 32
    return table


_LETTERS = _letters()


def _codes(text: str) -> np.ndarray:
    codes = np.frombuffer(f" {text.lower()} ".encode("utf-32-le", "surrogatepass"), np.uint32)
    return _LETTERS[codes] if not len(codes) or codes.max() < (1 << 16) else np.where(codes < (1 << 16), _LETTERS[codes & 0xFFFF], codes)


def _buckets(codes: np.ndarray, order: int) -> np.ndarray:
    """Bucket of the n-gram that starts at each position but the last ``order - 1``."""
    size = max(0, len(codes) - order + 1)
    h = np.full(size, order * 0x27D4EB2F & 0xFFFFFFFF, np.uint32)
    for k in range(order):
        h ^= codes[k : k + size] * np.uint32(_MULTIPLIERS[k % 3])
        h = (h << np.uint32(13) | h >> np.uint32(19)) * np.uint32(5) + np.uint32(0xE6546B64)
    h ^= h >> np.uint32(15)
    h *= np.uint32(0x85EBCA6B)
    return h >> np.uint32(32 - BUCKETS.bit_length() + 1)


def presence(texts: list[str]) -> np.ndarray:
    """Boolean matrix, texts by buckets. Whole texts, in slices where they are long."""
    flags = np.zeros((len(texts), BUCKETS), bool)
    at, held, owners, size = 0, [], [], 0

    def mark() -> None:
        codes = np.concatenate(held)
        owner = np.repeat(np.array(owners), [len(c) for c in held])
        for order in ORDERS:
            bucket = _buckets(codes, order)
            inside = owner[: len(bucket)] == owner[order - 1 :]
            flags[owner[: len(bucket)][inside], bucket[inside]] = True

    while at < len(texts):
        codes = _codes(texts[at])
        for start in range(0, len(codes), CHUNK_CHARS):
            part = codes[start : start + CHUNK_CHARS + max(ORDERS) - 1]
            held.append(part)
            owners.append(at)
            size += len(part)
            if size > CHUNK_CHARS:
                mark()
                held, owners, size = [], [], 0
        at += 1
    if held:
        mark()
    return flags


@dataclass
class LanguageModel:
    languages: list[str]
    weights: np.ndarray  # buckets by languages

    def scores(self, flags: np.ndarray) -> np.ndarray:
        size = np.sqrt(np.maximum(flags.sum(axis=1, dtype=np.int32), 1))
        return flags.astype(np.float32) @ self.weights / size[:, None]


def fit(packed: np.ndarray, labels: list[str], landmarks: int = LANDMARKS, ridge: float = RIDGE) -> LanguageModel:
    """Kernel ridge regression, one language against the rest, on Nystroem landmarks.

    ``packed``: bitmaps of presence(), eight buckets a byte, one row a label. Kernel
    rows are made block by block; only the landmarks are held as floats.
    """
    languages = sorted(set(labels))
    if not languages:
        return LanguageModel([], np.zeros((BUCKETS, 0), np.float32))

    def unit(rows: np.ndarray) -> np.ndarray:
        x = np.unpackbits(rows, axis=1).astype(np.float32)
        return x / np.sqrt(np.maximum(x.sum(axis=1), 1))[:, None]

    # landmarks: evenly from rows sorted by language, so that each language has its share, and the first row of each
    order = np.array(sorted(range(len(labels)), key=lambda i: (labels[i], i)))
    first = [k for k in range(len(order)) if not k or labels[order[k]] != labels[order[k - 1]]]
    chosen = order[np.union1d(np.linspace(0, len(order) - 1, min(landmarks, len(order))).astype(int), first)]
    marks = unit(packed[chosen])
    to_marks = np.concatenate([unit(packed[k : k + CHUNK_TEXTS]) @ marks.T for k in range(0, len(packed), CHUNK_TEXTS)]).astype(np.float64)
    wanted = np.where(np.array(labels)[:, None] == np.array(languages)[None, :], 1.0, -1.0)
    system = to_marks.T @ to_marks + ridge * len(labels) * to_marks[chosen] + 1e-8 * len(labels) * np.eye(len(chosen))
    dual = np.linalg.solve(system, to_marks.T @ wanted)
    return LanguageModel(languages, (marks.T @ dual.astype(np.float32)).astype(np.float32))


def least_margins(packed: np.ndarray, labels: list[str]) -> np.ndarray:
    """For each of ``SIZES`` the winning margin below which a text is in no language of the model.

    Margins of labelled rows, each scored by a model of the other half of the rows, show how
    low a text of a known language gets; texts in an unknown one score about 0 or less. The
    bound is half the lowest margin of rows of at least that size, or twice it where it is
    negative, so that known rows stay. Without rows of a size the bound of the size below holds.
    """
    names, half = np.array(labels, object), np.arange(len(labels)) % 2
    margins, sizes = np.full(len(labels), -np.inf), np.zeros(len(labels), np.int64)
    for part in (0, 1):
        model, at = fit(packed[half != part], names[half != part].tolist()), np.flatnonzero(half == part)
        for k in range(0, len(at), CHUNK_TEXTS):
            flags = np.unpackbits(packed[at[k : k + CHUNK_TEXTS]], axis=1).astype(bool)
            sizes[at[k : k + CHUNK_TEXTS]] = flags.sum(axis=1)
            if model.languages:
                margins[at[k : k + CHUNK_TEXTS]] = model.scores(flags).max(axis=1)
    out = np.full(len(SIZES), -np.inf)
    for i, least in enumerate(SIZES):
        there = margins[sizes >= least]
        low = there.min() if len(there) else out[i - 1] if i else -np.inf
        out[i] = low if not len(there) else low / 2 if low > 0 else 2 * low
    return out


def training_sample(documents: DataFrame, per_language: int = PER_LANGUAGE) -> tuple[np.ndarray, list[str]]:
    """Packed bitmaps and labels of at most ``per_language`` rows of each language, null texts and labels left out.

    Ids are chosen from the narrow columns, by shares of the hash space and then by rank, and rows of these ids, which may
    share one, by rank again; texts become bitmaps of fixed size on the executors, so what reaches the driver is bounded
    by rows, not by text lengths.
    """
    labelled = documents.where(F.col("lang").isNotNull()).select("doc_id", "lang", F.xxhash64("doc_id").alias("_h"))
    counts = labelled.groupBy("lang").agg(F.approx_count_distinct("doc_id").alias("n")).collect()
    if not counts:
        return np.zeros((0, BUCKETS // 8), np.uint8), []
    # a share of the hash space that holds about three times the ids wanted; then exactly the first ones
    share = F.create_map(*[x for r in counts for x in (F.lit(r["lang"]), F.lit(int(SPACE * min(1.0, (3 * per_language + 50) / max(1, r["n"])))))])
    few = labelled.where(F.pmod("_h", F.lit(SPACE)) < F.try_element_at(share, F.col("lang"))).distinct()
    rank = F.row_number().over(Window.partitionBy("lang").orderBy("_h", "doc_id"))
    ids = few.withColumn("_n", rank).where(F.col("_n") <= per_language).select("doc_id").distinct()
    rows = documents.where(F.col("lang").isNotNull() & F.col("text").isNotNull()).join(F.broadcast(ids), "doc_id", "left_semi")
    again = F.row_number().over(Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id", F.xxhash64("text")))
    rows = rows.select("doc_id", "lang", "text").withColumn("_n", again).where(F.col("_n") <= per_language)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            texts = batch.column(1).to_pylist()
            for k in range(0, len(texts), CHUNK_TEXTS):
                bits = np.packbits(presence(texts[k : k + CHUNK_TEXTS]), axis=1)
                yield pa.RecordBatch.from_arrays([batch.column(0)[k : k + CHUNK_TEXTS].cast(pa.string()), pa.array([b.tobytes() for b in bits])], ["lang", "bits"])

    found = rows.select(F.col("lang").cast("string").alias("lang"), F.col("text").cast("string").alias("text")).mapInArrow(run, "lang string, bits binary").toArrow()
    pairs = sorted(zip(found["lang"].to_pylist(), found["bits"].to_pylist(), strict=True))
    if not pairs:
        return np.zeros((0, BUCKETS // 8), np.uint8), []
    return np.frombuffer(b"".join(b for _, b in pairs), np.uint8).reshape(len(pairs), -1), [lang for lang, _ in pairs]


def identify(
    documents: DataFrame, model: LanguageModel, keep: list[str] | None = None, names: tuple[str, str] = ("lang_pred", "score"),
    least: np.ndarray | None = None,
) -> DataFrame:
    """The columns ``keep`` (default: all of documents) with the language found and its
    score, under ``names``; columns of these names in ``documents`` are replaced.

    ``und`` and score 0 where text is null or has no letter, or the model knows no
    language. The score is the winning margin, from [-1, 1] clipped and moved to [0, 1].
    With ``least``, from least_margins(), also where the margin is too low for the text's size.
    """
    keep = [c for c in (documents.columns if keep is None else keep) if c not in names]
    # columns go by position, so that no name of theirs meets one of ours; the text goes once
    sent = keep if "text" in keep else [*keep, "text"]
    at = sent.index("text")
    inner = documents.select(*[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(sent)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import re

        letter = re.compile(r"[^\W\d_]")  # also numbers such as a half, which isalpha() tells apart
        for batch in slices(batches):
            texts = batch.column(at).to_pylist()
            found, scores = np.full(len(texts), UNKNOWN, object), np.zeros(len(texts))
            if model.languages:
                some = [i for i, t in enumerate(texts) if t is not None and any(m.group().isalpha() for m in letter.finditer(t))]
                for k in range(0, len(some), CHUNK_TEXTS):
                    rows = some[k : k + CHUNK_TEXTS]
                    flags = presence([texts[i] for i in rows])
                    margins = model.scores(flags).astype(np.float64)
                    if least is not None:
                        bound = least[np.searchsorted(SIZES, flags.sum(axis=1), "right") - 1]
                        known = margins.max(axis=1) >= bound
                        rows, margins = [i for i, k in zip(rows, known, strict=True) if k], margins[known]
                    best = margins.argmax(axis=1)
                    found[rows] = np.array(model.languages, object)[best]
                    scores[rows] = np.clip((margins[np.arange(len(rows)), best] + 1) / 2, 0, 1)
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[: len(keep)], pa.array(found, pa.string()), pa.array(scores)],
                [*(f"c{i}" for i in range(len(keep))), "lang_pred", "score"],
            )

    kinds = dict(inner.dtypes)
    schema = ", ".join(f"c{i} {kinds[f'c{i}']}" for i in range(len(keep))) + ("," * bool(keep)) + " lang_pred string, score double"
    out = inner.mapInArrow(run, schema)
    return out.select(*[F.col(f"c{i}").alias(c) for i, c in enumerate(keep)], F.col("lang_pred").alias(names[0]), F.col("score").alias(names[1]))


def held_out() -> Column:
    return F.crc32(F.col("doc_id").cast("string")) % 3 == 1


def not_held_out(documents: DataFrame) -> DataFrame:
    return documents.where(~F.coalesce(held_out(), F.lit(False)))


def train(documents: DataFrame, **options) -> LanguageModel:
    """Fits on rows that are not held out; lang, source and doc_id serve to choose and label rows only."""
    return fit(*training_sample(not_held_out(documents), **options))


def train_with_bounds(documents: DataFrame, **options) -> tuple[LanguageModel, np.ndarray]:
    """train() and the least_margins() of the same sample."""
    sample = training_sample(not_held_out(documents), **options)
    return fit(*sample), least_margins(*sample)


def op2_language_id(spark, sf_dir):
    from framewise.llm.common import read_table

    documents = read_table(spark, sf_dir, "documents")
    found = identify(documents.select("doc_id", "text"), train(documents), keep=["doc_id"])
    return found.select("doc_id", F.coalesce(held_out(), F.lit(False)).alias("held_out"), "lang_pred", "score")
