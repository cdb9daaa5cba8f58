"""Best-fit packing of tokenised documents after Martello-Toth dominance reduction.

Two facts keep this distributed. A packing depends only on the lengths, and lengths
are at most the capacity: the driver plans on a histogram of at most ``capacity``
numbers, whatever the corpus size. And the plan is a short list of runs: "the pieces
of length L with ranks a..b go to sequences s, s+1, ... at offset o". Executors rank
the pieces of a length by two-level counting and look their run up.

Reduction, on the histogram, before best fit:

* a piece that fills the capacity, or that not even the smallest piece fits beside,
  is a sequence of its own;
* two pieces that fill the capacity exactly dominate every set holding either;
* the largest piece, if at most one more piece fits beside it, takes the largest that does;
* if at most two more fit, it takes the largest single piece where no two that fit are
  longer together, or that piece and the largest beside both, where no pair that fits has
  a longer second piece.

Each of these sets can be fixed for good: some best packing contains it. Where three
pieces fit beside the largest no set of three is sure to dominate, and reduction ends.
The rest is packed best-fit decreasing, all pieces of a length at once.
"""

from __future__ import annotations

import json
import re
import zlib
from array import array
from bisect import bisect_left, insort
from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from framewise.llm.common import materialize, slices

CAPACITY = 2048
#: Distinct pieces whose ids a worker keeps, and their characters; beyond either the less used half is dropped.
CACHE_WORDS, CACHE_CHARS = 200_000, 4_000_000
BATCH_CHARS = 250_000
#: Pieces of one length that are ranked together.
SLICE = 2_000

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def vocabulary_path(name: str = "word_bpe_49k.json") -> str:
    from framewise import _tokenizer_assets

    return _tokenizer_assets.path(name)


#: White space, lower-case letters and digits of Latin-1, as the vocabulary's pre-tokeniser sees them.
_S, _L, _N = r"\t-\r \x85\xa0", r"a-z\xaa\xb5\xba\xdf-\xf6\xf8-\xff", r"0-9\xb2\xb3\xb9\xbc-\xbe"
#: Bytes as the vocabulary writes them: those without a visible Latin-1 character are letters from U+0100 on.
_SEEN = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
_BYTES = {b: 0x100 + k for k, b in enumerate(b for b in range(0x100) if b not in _SEEN)}
_PIECE = re.compile(rf"[{_L}]+|'(?:s|t|re|ve|m|ll|d)|[{_N}]|[^{_S}{_L}{_N}]+")
#: What a vocabulary file must say for its pieces to be those of _PIECE. Fixed values.
_NORMALIZER = [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "}, {"type": "Lowercase"}]
_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
_ENCODERS: dict[str, WordEncoder] = {}


def splits_as_here(path: str) -> bool:
    """Whether the vocabulary's normaliser and pre-tokeniser are the ones _PIECE renders; others encode whole texts."""
    with open(path, encoding="utf-8") as file:
        found = json.load(file)
    normalizer, splitter = found.get("normalizer") or {}, found.get("pre_tokenizer") or {}
    first, *rest = splitter.get("pretokenizers") or [{}]
    return (
        normalizer.get("normalizers") == _NORMALIZER and first.get("pattern") == {"Regex": _SPLIT} and first.get("behavior") == "Removed" and first.get("invert") is True
        and [(x.get("type"), x.get("add_prefix_space"), x.get("use_regex")) for x in rest] == [("ByteLevel", False, False)]
        and all(x["content"].startswith("<|") for x in found.get("added_tokens", ()))
    )


class WordEncoder(dict):
    """Ids of whole texts, piece by piece: a table from piece to its place in ``flat``.

    In Latin-1 texts the vocabulary's normaliser only lowers letters, and its
    pre-tokeniser cuts along one regular expression; the ids of a text are those of
    its pieces in order. Pieces seen before come from the table, new ones from the
    tokenizer's model. Other texts, texts that may hold a special token, and all texts under a
    vocabulary that splits otherwise go to the tokenizer whole.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        super().__init__()
        self.tokenizer = Tokenizer.from_file(path)
        self.by_piece = splits_as_here(path)
        self.flat, self.ends = array("I"), array("q", [0])
        self.uses, self.chars = np.zeros(0, np.int64), 0
        self.fresh: list[str] = []

    def __missing__(self, piece: str) -> int:
        """Enters a new piece; its ids follow with ``learn``."""
        self[piece] = place = len(self)
        self.fresh.append(piece)
        return place

    def learn(self) -> None:
        """Ids of the new pieces, from the vocabulary's model: each is one word of its pre-tokeniser."""
        tokenize = self.tokenizer.model.tokenize
        for piece in self.fresh:
            plain = piece.isascii() and piece.isprintable()
            word = piece if plain else piece.encode().decode("latin-1").translate(_BYTES)
            self.flat.extend([token.id for token in tokenize(word)])
            self.ends.append(len(self.flat))
            self.chars += len(piece)
        self.fresh.clear()

    def shrink(self) -> None:
        """Keeps the most used pieces, up to half of what the table may hold; older uses count half."""
        # places are given in the order of entry, which a dict keeps
        known = list(self)
        sizes = np.fromiter(map(len, known), np.int64, len(known))
        order = np.argsort(-self.uses, kind="stable")[: CACHE_WORDS // 2]
        kept = np.sort(order[np.cumsum(sizes[order]) <= CACHE_CHARS // 2])
        ends, flat = np.frombuffer(self.ends, np.int64), np.frombuffer(self.flat, np.uint32)
        parts = [flat[ends[k] : ends[k + 1]] for k in kept.tolist()]
        self.clear()
        self.update((known[k], place) for place, k in enumerate(kept.tolist()))
        self.flat = array("I", np.concatenate(parts).tobytes() if parts else b"")
        self.ends = array("q", np.cumsum([0, *map(len, parts)]).tobytes())
        self.uses, self.chars = self.uses[kept] // 2, int(sizes[kept].sum())

    @classmethod
    def of(cls, path: str) -> WordEncoder:
        """One table a worker process, kept from task to task."""
        if path not in _ENCODERS:
            _ENCODERS[path] = cls(path)
        return _ENCODERS[path]

    @staticmethod
    def simple(text: str) -> bool:
        if "<|" in text:
            return False
        if text.isascii():
            return True
        try:
            text.encode("latin-1")
        except UnicodeEncodeError:
            return False
        return True

    def encode(self, texts: list[str], closing: int) -> Iterator[np.ndarray]:
        """Ids of each text, then ``closing``."""
        if len(self) > CACHE_WORDS or self.chars > CACHE_CHARS:
            self.shrink()
        pieces = [_PIECE.findall(t.lower()) if self.by_piece and self.simple(t) else None for t in texts]
        at = np.fromiter(map(self.__getitem__, chain.from_iterable(p or () for p in pieces)), np.int64)
        self.learn()
        ends, flat = np.frombuffer(self.ends, np.int64), np.frombuffer(self.flat, np.uint32) if self.flat else np.zeros(0, np.uint32)
        begins, lengths = ends[at], ends[at + 1] - ends[at]
        uses = np.bincount(at, minlength=len(self))
        uses[: len(self.uses)] += self.uses
        self.uses = uses
        stops = np.cumsum(lengths)
        ids = flat[np.arange(stops[-1] if len(stops) else 0) + np.repeat(begins - (stops - lengths), lengths)]
        del ends, flat  # views of the tables, which grow
        stops = np.concatenate([[0], stops])
        done = 0
        for text, found in zip(texts, pieces, strict=True):
            if found is None:
                part = np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, np.uint32)
            else:
                part = ids[stops[done] : stops[done + len(found)]]
                done += len(found)
            yield np.append(part, np.uint32(closing))


def token_pieces(
    documents: DataFrame, capacity: int = CAPACITY, vocabulary: str | None = None, closing: int = 0, with_ids: bool = False
) -> DataFrame:
    """One row a piece: doc_id, piece, start, length, ids_crc32 and, if asked for, ids.

    Null text counts as empty: one piece that is only the closing id. Texts longer
    than the capacity are cut into full pieces and a rest; others stay whole.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = WordEncoder.of(vocabulary or vocabulary_path())

        def flush(ids: list, texts: list[str]) -> pa.RecordBatch:
            rows: list[list] = [[], [], [], [], []]
            tokens = []
            for doc_id, found in zip(ids, encoder.encode(texts, closing), strict=True):
                for k, start in enumerate(range(0, len(found), capacity)):
                    part = found[start : start + capacity]
                    for column, value in zip(rows, (doc_id, k, start, len(part), zlib.crc32(part.astype("<u4").tobytes())), strict=True):
                        column.append(value)
                    if with_ids:
                        tokens.append(part.astype(np.int32))
            arrays = [pa.array(c, t) for c, t in zip(rows, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)]
            names = ["doc_id", "piece", "start", "length", "ids_crc32"]
            if with_ids:
                arrays.append(pa.array(tokens, pa.list_(pa.int32())))
                names.append("ids")
            return pa.RecordBatch.from_arrays(arrays, names)

        ids: list = []
        texts: list[str] = []
        held = 0
        for part in slices(batches):
            for doc_id, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                ids.append(doc_id)
                texts.append(text or "")
                held += len(texts[-1])
                if held > BATCH_CHARS:
                    yield flush(ids, texts)
                    ids, texts, held = [], [], 0
        if ids:
            yield flush(ids, texts)

    schema = PIECES + (", ids array<int>" if with_ids else "")
    return documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, schema)


# --- the plan, on the driver, over a histogram of at most ``capacity`` lengths ---


@dataclass
class Plan:
    """Runs of equal pieces: rank ``first + i`` of ``length`` goes to ``sequence + i`` at ``offset``."""

    capacity: int
    runs: list[tuple[int, int, int, int, int]] = field(default_factory=list)  # length, first, count, sequence, offset
    sequences: int = 0
    reduced: int = 0
    _next: dict[int, int] = field(default_factory=dict)

    def place(self, length: int, count: int, sequence: int, offset: int) -> None:
        first = self._next.get(length, 0)
        self.runs.append((length, first, count, sequence, offset))
        self._next[length] = first + count

    def open(self, count: int) -> int:
        self.sequences += count
        return self.sequences - count


def least_pieces(left: dict[int, int], order: list[int], n: int, beside: int) -> list[int]:
    """The n smallest pieces besides one of length ``beside``."""
    out: list[int] = []
    for length in order:
        out += [length] * min(n, left[length] - (length == beside))
        if len(out) >= n:
            break
    return out[:n]


def fix_of_three(left: dict[int, int], order: list[int], capacity: int, fix) -> bool:
    """The largest piece where one or two more fit beside it: fixes a dominating set, if there is one."""
    length = order[-1]
    room = capacity - length
    have = {k: left[k] - (k == length) for k in order if k <= room and left[k] > (k == length)}
    fitting = sorted(have)
    best = fitting[-1]

    def partner(a: int, most: int) -> int:
        """The longest piece up to ``most`` besides one of length a; 0 if there is none."""
        at = bisect_left(fitting, most + 1) - 1
        if at >= 0 and fitting[at] == a and have[a] < 2:
            at -= 1
        return fitting[at] if at >= 0 else 0

    pairs = [(a, b) for a in fitting if (b := partner(a, min(a, room - a)))]  # a >= b, b the longest beside a
    if max(a + b for a, b in pairs) <= best if pairs else True:
        chosen = (length, best)
    else:
        second = partner(best, room - best)
        if not second or max(b for _, b in pairs) > second:
            return False
        chosen = (length, best, second)
    # as many at once as leave the smallest pieces, and with them what was shown, as they are
    need = {k: chosen.count(k) for k in chosen}
    fix(chosen, max(1, min((left[k] - 3) // c for k, c in need.items())))
    return True


def reduce_dominated(left: dict[int, int], plan: Plan) -> None:
    """Fixes dominating sets and takes their pieces out of ``left`` (length -> count)."""
    capacity = plan.capacity

    def fix(lengths: tuple[int, ...], count: int) -> None:
        sequence, offset = plan.open(count), 0
        for length in lengths:
            plan.place(length, count, sequence, offset)
            left[length] -= count
            if not left[length]:
                del left[length]
            offset += length
        plan.reduced += count

    for length in sorted(left, reverse=True):  # exact pairs: each length has one partner only
        partner = capacity - length
        if length == capacity:
            fix((length,), left[length])
        elif length > partner and partner in left:
            fix((length, partner), min(left[length], left[partner]))
        elif length == partner and left[length] > 1:
            fix((length, length), 1) if left[length] < 4 else None
            if left.get(length, 0) > 1:
                half = left[length] // 2
                sequence = plan.open(half)
                plan.place(length, half, sequence, 0)
                plan.place(length, half, sequence, length)
                left[length] -= 2 * half
                plan.reduced += half
                if not left[length]:
                    del left[length]
    order = sorted(left)
    while order:
        length = order[-1]
        room = capacity - length
        others = left[length] - 1
        smallest = order[0]
        if smallest > room or smallest == length and others < 1:
            fix((length,), left[length])
            order.pop()
            continue
        # how many of the smallest fit beside it?
        small = least_pieces(left, order, 3, length)
        if len(small) > 2 and sum(small) <= room:
            break
        if len(small) > 1 and small[0] + small[1] <= room:
            if not fix_of_three(left, order, capacity, fix):
                break
            order = sorted(left)
            continue
        at = bisect_left(order, room + 1) - 1
        best = order[at - (order[at] == length and others < 1)]
        if best == length:
            fix_pairs = left[length] // 2
            sequence = plan.open(fix_pairs)
            plan.place(length, fix_pairs, sequence, 0)
            plan.place(length, fix_pairs, sequence, length)
            plan.reduced += fix_pairs
            left[length] -= 2 * fix_pairs
            if not left[length]:
                del left[length]
        else:
            # taking out the smallest length changes what "second" means: stop there
            count = min(left[length], left[best])
            if best == smallest:
                count = min(count, max(1, left[best] - 2))
            fix((length, best), count)
        order = sorted(left)


def best_fit(left: dict[int, int], plan: Plan) -> None:
    """Best-fit decreasing, all pieces of a length at once.

    Open sequences are kept as groups of equal content: room -> [(sequence, count)].
    """
    capacity = plan.capacity
    groups: dict[int, list[tuple[int, int]]] = {}
    rooms: list[int] = []

    def keep(room: int, sequence: int, count: int) -> None:
        if room and count:
            if room not in groups:
                groups[room] = []
                insort(rooms, room)
            groups[room].append((sequence, count))

    for length in sorted(left, reverse=True):
        count = left[length]
        while count:
            at = bisect_left(rooms, length)
            if at < len(rooms):
                room = rooms[at]
                sequence, held = groups[room].pop()
                if not groups[room]:
                    del groups[room]
                    rooms.pop(at)
            else:
                room = capacity
                held = max(1, -(-count // (capacity // length)))
                sequence = plan.open(held)
            each = room // length
            full = min(held, count // each)
            for k in range(each):
                if full:
                    plan.place(length, full, sequence, capacity - room + k * length)
            keep(room - each * length, sequence, full)
            count -= full * each
            if full < held and count < each:  # what is left goes into one more of them
                for k in range(count):
                    plan.place(length, 1, sequence + full, capacity - room + k * length)
                if count:
                    keep(room - count * length, sequence + full, 1)
                    full += 1
                count = 0
            keep(room, sequence + full, held - full)


def plan_packing(histogram: dict[int, int], capacity: int = CAPACITY) -> Plan:
    plan = Plan(capacity)
    left = {k: v for k, v in histogram.items() if v}
    reduce_dominated(left, plan)
    best_fit(left, plan)
    return plan


def pack(pieces: DataFrame, capacity: int = CAPACITY, slice_rows: int = SLICE) -> DataFrame:
    """Adds sequence_id and offset to ``pieces`` (doc_id, piece, length, ...).

    What reaches the driver is the histogram, at most ``capacity`` rows; the plan
    that goes back is at most a few runs a length and room, both bounded by the
    capacity alone. Pieces of a length are ranked in slices of about ``slice_rows``, as
    many as the length has pieces for. Equal rows are packed once each, in any order; a
    null doc_id is a document like any other. No pieces, no sequences.
    """
    kept = materialize(pieces, "pieces")
    histogram = {int(r["length"]): int(r["n"]) for r in kept.groupBy("length").agg(F.count("*").alias("n")).collect()}
    plan = plan_packing(histogram, capacity)
    spark = pieces.sparkSession
    # at most ``capacity`` rows
    slices_of = spark.createDataFrame([(k, -(-n // slice_rows)) for k, n in histogram.items()], "length long, _slices long")
    salted = kept.join(F.broadcast(slices_of), "length").withColumn("_salt", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.col("_slices")).cast("int")).drop("_slices")
    counts = materialize(salted.groupBy("length", "_salt").agg(F.count("*").alias("_n")), "piece-counts")
    # sums over slices in two levels: a length of very many pieces has very many slices
    coarse = F.floor(F.col("_salt") / 1024)
    blocks = counts.groupBy("length", coarse.alias("_block")).agg(F.sum("_n").alias("_n"))
    before = lambda *keys: Window.partitionBy(*keys[:-1]).orderBy(keys[-1]).rowsBetween(Window.unboundedPreceding, -1)
    blocks = blocks.select("length", "_block", F.coalesce(F.sum("_n").over(before("length", "_block")), F.lit(0)).alias("_behind"))
    inner = counts.withColumn("_block", coarse).withColumn("_front", F.coalesce(F.sum("_n").over(before("length", "_block", "_salt")), F.lit(0)))
    fronts = materialize(inner.join(blocks, ["length", "_block"]).select("length", "_salt", (F.col("_front") + F.col("_behind")).alias("_front")), "fronts")
    inside = Window.partitionBy("length", "_salt").orderBy("doc_id", "piece")
    ranked = (
        salted.withColumn("_row", F.row_number().over(inside) - 1)
        .join(fronts, ["length", "_salt"])
        .withColumn("_rank", (F.col("_front") + F.col("_row")).cast("long"))
        .drop("_front", "_row", "_salt")
    )
    runs = np.array(sorted(plan.runs), np.int64).reshape(-1, 5)
    keys = runs[:, 0] << 48 | runs[:, 1]  # length, first rank: ascending
    columns = kept.columns

    def look_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length = batch.column("length").to_numpy(zero_copy_only=False)
            rank = batch.column("_rank").to_numpy(zero_copy_only=False)
            run = np.searchsorted(keys, length << 48 | rank, side="right") - 1
            sequence = runs[run, 3] + rank - runs[run, 1] if len(run) else rank
            offset = runs[run, 4] if len(run) else rank
            yield pa.RecordBatch.from_arrays(
                [batch.column(c) for c in columns] + [pa.array(sequence, pa.int64()), pa.array(offset, pa.int64())],
                [*columns, "sequence_id", "offset"],
            )

    schema = ", ".join(f"`{c}` {t}" for c, t in kept.dtypes) + ", sequence_id long, offset long"
    return ranked.mapInArrow(look_up, schema)


def op10_best_fit_packing(spark, sf_dir):
    from framewise.llm.common import read_table

    return pack(token_pieces(read_table(spark, sf_dir, "documents")))
