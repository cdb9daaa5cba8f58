"""Removal of long byte strings that occur twice, by bucket-pointer refinement.

Every byte covered by a ``LENGTH``-byte string that also starts anywhere else goes.
Sorting all suffixes of the corpus would move each position many times; a sample of
positions does, if equal strings are sampled alike:

1. Anchors. Every string of LENGTH bytes holds its smallest ``GRAM``-gram (by hash, first
   one on ties), at the same offset wherever the string occurs. Only these positions,
   two in LENGTH - GRAM + 2, are filed, in the bucket of their gram.
2. Buckets of one position hold nothing that is repeated and vanish.
3. An anchor decides on the strings that reach over it, all inside the bytes from
   LENGTH - GRAM before to LENGTH after it, its context. Contexts that occur twice in
   full settle all their strings at once; one of each stays for comparison.
4. The other buckets are refined: positions of the contexts get the bucket of their
   gram, then repeatedly the bucket of the pair (own bucket, bucket at the offset just
   covered), which doubles the depth from GRAM to LENGTH. Positions alone in a bucket
   drop out at every depth. Large buckets, a passage in very many documents, are dealt
   out by their strings instead and counted by aggregation, with no task holding one.

Texts are UTF-8 bytes; no string crosses documents.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from framewise.llm.common import materialize, release

LENGTH, GRAM = 400, 100
#: Distinct contexts of a bucket that one task takes whole.
HOT = 4096
#: Bytes hashed at once; positions inside must fit POSITION_BITS.
CHUNK, POSITION_BITS = 1 << 19, 21
#: Contexts refined at once; a task's memory grows with them.
ROWS = 512


class RollingHash:
    """Hashes of all substrings from prefix sums modulo 2^64."""

    def __init__(self, seed: int, size: int):
        rng = np.random.default_rng(seed)
        self.table = rng.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        base = int(rng.integers(1, 1 << 61)) * 8 + 5
        self.base, self.inverse = base, pow(base, -1, 1 << 64)
        self._grow(size)

    def _grow(self, size: int) -> None:
        def powers(b: int) -> np.ndarray:
            out = np.full(size + 1, b, np.uint64)
            out[0] = 1
            return np.multiply.accumulate(out)

        self.up, self.down = powers(self.base), powers(self.inverse)

    def prefix(self, data: np.ndarray) -> np.ndarray:
        if len(data) > len(self.up) - 1:
            self._grow(2 * len(data))
        out = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(self.table[data] * self.up[: len(data)], out=out[1:])
        return out

    def of(self, prefix: np.ndarray, begin, end) -> np.ndarray:
        h = (prefix[end] - prefix[begin]) * self.down[begin]
        return mix(h)

    def grams(self, prefix: np.ndarray, size: int) -> np.ndarray:
        n = max(0, len(prefix) - size)
        return mix((prefix[size:] - prefix[:n]) * self.down[:n])


def mix(h: np.ndarray) -> np.ndarray:
    h = h ^ h >> np.uint64(31)
    h = h * np.uint64(0x9E3779B97F4A7C15)
    return h ^ h >> np.uint64(29)


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum of every window of ``w``; from running minima inside blocks of ``w``."""
    n = len(x)
    blocks = -(-n // w)
    padded = np.full(blocks * w, np.iinfo(x.dtype).max, x.dtype)
    padded[:n] = x
    padded = padded.reshape(blocks, w)
    front = np.minimum.accumulate(padded, axis=1).reshape(-1)
    back = np.minimum.accumulate(padded[:, ::-1], axis=1)[:, ::-1].reshape(-1)
    return np.minimum(back[: n - w + 1], front[w - 1 : n])


def pieces_of(text: bytes, length: int, gram: int, chunk: int) -> Iterator[tuple[int, int, int, bytes]]:
    """(first start, past the last start, offset of the bytes in the text, bytes), at most
    chunk + 3 * length bytes each; every start of the text is in one piece."""
    reach = length - gram
    for at in range(0, max(1, len(text) - length + 1), chunk):
        stop = min(at + chunk, len(text) - length + 1)
        lo, hi = max(0, at - reach), min(len(text), stop - 1 + reach + length)
        yield at, stop, lo, text[lo:hi]


def find_anchors(texts: list[bytes], hashes: tuple[RollingHash, RollingHash], length: int = LENGTH, gram: int = GRAM, chunk: int = CHUNK):
    """Columns row, p, l, r, a, c of the anchors of ``texts``: row of the text, position,
    bytes of context before and from the position on, gram hash, context hash."""
    first, second = hashes
    reach = length - gram
    out: list[tuple] = []
    held: list[tuple] = []
    size = 0

    def flush() -> None:
        data = np.frombuffer(b"".join(h[4] for h in held), np.uint8)
        sizes = np.array([len(h[4]) for h in held])
        begins = np.cumsum(sizes) - sizes
        sums = first.prefix(data)
        grams = first.grams(sums, gram)
        mask = np.uint64((1 << POSITION_BITS) - 1)
        keys = grams & ~mask | np.arange(len(grams), dtype=np.uint64)
        lowest = sliding_min(keys, reach + 1)
        wanted = np.zeros(len(lowest) + 1, np.int64)
        for (_, start, stop, offset, _), begin in zip(held, begins, strict=True):
            wanted[begin + start - offset] += 1
            wanted[begin + stop - offset] -= 1
        found = np.unique((lowest[np.cumsum(wanted[:-1]) > 0] & mask).astype(np.int64))
        piece = np.searchsorted(begins, found, side="right") - 1
        row = np.array([h[0] for h in held])[piece]
        p = found - begins[piece] + np.array([h[3] for h in held])[piece]
        total = np.array([len(texts[h[0]]) for h in held])[piece]
        before, after = np.minimum(p, reach), np.minimum(total - p, length)
        other = second.prefix(data)
        context = second.of(other, found - before, found + after)
        context = mix(context + (before * 1024 + after).astype(np.uint64))
        out.append((row, p, before, after, grams[found].view(np.int64), context.view(np.int64)))

    for k, text in enumerate(texts):
        if len(text) < length:
            continue
        for start, stop, offset, data in pieces_of(text, length, gram, chunk):
            held.append((k, start, stop, offset, data))
            size += len(data)
            if size > chunk:
                flush()
                held, size = [], 0
    if held:
        flush()
    if not out:
        return tuple(np.zeros(0, np.int64) for _ in range(6))
    columns = [np.concatenate(c) for c in zip(*out, strict=True)]
    # neighbouring slices of one long text may both file an anchor
    _, once = np.unique(np.stack(columns[:2]), axis=1, return_index=True) if len(columns[0]) else (None, np.zeros(0, np.int64))
    return tuple(c[once] for c in columns)


def refine(contexts: list[bytes], before: np.ndarray, gram_hash: RollingHash, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray]:
    """(context, start inside it) of every string of ``length`` bytes that another context
    of the same gram has at the same distance from its anchor.

    ``length`` must be ``gram`` times a power of two.
    """
    data = np.frombuffer(b"".join(contexts), np.uint8)
    sizes = np.array([len(c) for c in contexts])
    begins = np.cumsum(sizes) - sizes
    counts = np.maximum(sizes - length + 1, 0)
    # narrow whole numbers: a bucket of several thousand contexts is refined at once
    owner = np.repeat(np.arange(len(contexts), dtype=np.int32), counts)
    start = np.arange(len(owner), dtype=np.int32) - np.repeat((np.cumsum(counts) - counts).astype(np.int32), counts)
    where = begins.astype(np.int32)[owner] + start
    # depth GRAM: initial buckets
    grams = gram_hash.grams(gram_hash.prefix(data), gram)
    offsets = np.arange(0, length, gram)
    used = np.zeros(len(grams), bool)
    for off in offsets:
        used[where + off] = True
    positions = np.flatnonzero(used)
    bucket = np.full(len(data), -1, np.int32)
    _, ids, many = np.unique(grams[positions], return_inverse=True, return_counts=True)
    bucket[positions] = np.where(many[ids] > 1, ids, -1)
    del grams, used, positions, ids
    alive = np.ones(len(where), bool)
    for off in offsets:
        alive &= bucket[where + off] >= 0
    depth = gram
    while depth < length:
        owner, start, where = owner[alive], start[alive], where[alive]
        # every offset whose bucket at the doubled depth is still needed
        steps = np.arange(0, length, 2 * depth)
        at = np.unique(np.concatenate([where + s for s in steps])) if len(where) else where
        pair = bucket[at].astype(np.int64) << 32 | bucket[at + depth]
        _, ids, many = np.unique(pair, return_inverse=True, return_counts=True)
        following = np.full(len(data), -1, np.int32)
        following[at] = np.where(many[ids] > 1, ids, -1)
        bucket, depth = following, 2 * depth
        alive = np.ones(len(where), bool)
        for s in steps:
            alive &= bucket[where + s] >= 0
    owner, start, where = owner[alive], start[alive], where[alive]
    # one text may lie in two contexts: only strings at one distance from their anchors are different places
    key = bucket[where].astype(np.int64) * 1024 + (before[owner] - start)
    _, ids, many = np.unique(key, return_inverse=True, return_counts=True)
    twice = many[ids] > 1
    return owner[twice].astype(np.int64), start[twice].astype(np.int64)


def _hashes(size: int) -> tuple[RollingHash, RollingHash]:
    key = size
    if key not in _MADE:
        _MADE[key] = (RollingHash(101, size), RollingHash(202, size))
    return _MADE[key]


_MADE: dict[int, tuple[RollingHash, RollingHash]] = {}


def runs(owner: np.ndarray, start: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Consecutive starts (sorted by owner, start) -> owner, begin, end of what they cover."""
    if not len(owner):
        return owner, start, start
    new = np.concatenate([[True], (owner[1:] != owner[:-1]) | (start[1:] != start[:-1] + 1)])
    head = np.flatnonzero(new)
    tail = np.append(head[1:], len(owner)) - 1
    return owner[head], start[head], start[tail] + length


def merge_spans(begins: np.ndarray, ends: np.ndarray) -> list[tuple[int, int]]:
    """Maximal runs covered by the intervals; touching ones are one."""
    if not len(begins):
        return []
    order = np.argsort(begins, kind="stable")
    begins, reach = begins[order], np.maximum.accumulate(ends[order])
    new = np.concatenate([[True], begins[1:] > reach[:-1]])
    head = np.flatnonzero(new)
    return list(zip(begins[head].tolist(), reach[np.append(head[1:], len(begins)) - 1].tolist(), strict=True))


def whole_groups(batches: Iterator[pa.RecordBatch], key: str, rows: int) -> Iterator[pa.RecordBatch]:
    """Batches sorted by ``key`` dealt anew: no value of it is in two, and each ends with the
    value that brings it to ``rows``. Only the open one is held."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        if sum(b.num_rows for b in held) < rows:
            continue
        table = pa.Table.from_batches(held).combine_chunks().to_batches()[0]
        a = table.column(key).to_numpy()
        edges = np.flatnonzero(a[1:] != a[:-1]) + 1
        lo = 0
        while lo < len(a):
            after = edges[np.searchsorted(edges, min(lo + rows, len(a))) :]
            if not len(after):
                break
            yield table.slice(lo, int(after[0]) - lo)
            lo = int(after[0])
        # the last value may go on in the next batch
        held = [table.slice(lo)] if lo < len(a) else []
    if held:
        yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]


def repeated_intervals(documents: DataFrame, length: int = LENGTH, gram: int = GRAM, hot: int = HOT) -> DataFrame:
    """doc_id, text_key, b, e: byte intervals whose union is what is covered by repeated strings.

    ``documents`` needs doc_id and text; text_key is xxhash64 of the text, so rows that
    share a doc_id keep apart. ``length`` must be ``gram`` times a power of two.
    """
    if length % gram or (length // gram) & (length // gram - 1):
        raise ValueError("length must be gram times a power of two")
    spark = documents.sparkSession
    kind = dict(documents.dtypes)["doc_id"]
    keyed = documents.where(F.col("text").isNotNull()).select("doc_id", F.xxhash64("text").alias("text_key"), F.col("text").cast("binary").alias("bytes"))

    def file(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = _hashes(2 * CHUNK)
        for batch in batches:
            for part in (batch.slice(k, 512) for k in range(0, batch.num_rows, 512)):
                row, p, before, after, a, c = find_anchors(part.column(2).to_pylist(), hashes, length, gram)
                ids, keys = part.column(0).take(pa.array(row)), part.column(1).take(pa.array(row))
                yield pa.RecordBatch.from_arrays(
                    [ids, keys, pa.array(p.astype(np.int32)), pa.array(before.astype(np.int16)), pa.array(after.astype(np.int16)), pa.array(a), pa.array(c)],
                    ["doc_id", "text_key", "p", "l", "r", "a", "c"],
                )

    anchors = materialize(keyed.mapInArrow(file, f"doc_id {kind}, text_key long, p int, l short, r short, a long, c long"), "anchors")
    # Counts of a key are written before they are joined: a join of two plain exchanges can split a
    # hot key's rows, one on top of an aggregate cannot.
    shared = materialize(anchors.groupBy("a").agg(F.count("*").alias("n")).where("n > 1").select("a"), "shared")
    kept = materialize(anchors.join(shared.hint("merge"), "a"), "shared-anchors")
    release(anchors, shared)
    contexts = materialize(
        kept.groupBy("a", "c").agg(F.count("*").alias("n"), F.min(F.struct("doc_id", "text_key", "p", "l", "r")).alias("one")), "contexts"
    )
    whole = kept.join(contexts.where("n > 1").select("a", "c").hint("merge"), ["a", "c"]).select(
        "doc_id", "text_key", (F.col("p") - F.col("l")).alias("b"), (F.col("p") + F.col("r")).alias("e")
    )
    several = materialize(contexts.groupBy("a").agg(F.count("*").alias("m")).where("m > 1"), "several")
    open_rows = contexts.join(several.hint("merge"), "a").select(
        "one.*", "a", (F.col("n") == 1).alias("asks"), (F.col("m") > hot).alias("hot")
    )
    per_text = open_rows.groupBy("doc_id", "text_key").agg(F.collect_list(F.struct("p", "l", "r", "a", "asks", "hot")).alias("cuts"))
    with_bytes = keyed.join(
        per_text.select(F.col("doc_id").alias("_id"), F.col("text_key").alias("_key"), "cuts"),
        F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("text_key") == F.col("_key")),
    ).dropDuplicates(["doc_id", "text_key"]).select("doc_id", "text_key", F.explode("cuts").alias("x"), "bytes")
    cut = with_bytes.select(
        "doc_id", "text_key", "x.p", "x.l", "x.a", "x.asks", "x.hot",
        F.substring("bytes", F.col("x.p") - F.col("x.l") + 1, (F.col("x.l") + F.col("x.r")).cast("int")).alias("context"),
    )
    cut = materialize(cut, "cuts")
    release(several)

    def settle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows come sorted by bucket: as many whole buckets at once as ROWS allows, then the next."""
        gram_hash = _hashes(2 * CHUNK)[0]
        for part in whole_groups(batches, "a", ROWS):
            before, p = part.column("l").to_numpy().astype(np.int64), part.column("p").to_numpy().astype(np.int64)
            owner, start = refine(part.column("context").to_pylist(), before, gram_hash, length, gram)
            asks = part.column("asks").to_numpy(zero_copy_only=False)
            owner, start = owner[asks[owner]], start[asks[owner]]
            owner, begin, end = runs(owner, start, length)
            shift = (p - before)[owner]
            at = pa.array(owner)
            ids, keys = (part.column(c).take(at) for c in ("doc_id", "text_key"))
            yield pa.RecordBatch.from_arrays([ids, keys, pa.array((begin + shift).astype(np.int32)), pa.array((end + shift).astype(np.int32))], ["doc_id", "text_key", "b", "e"])

    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    schema = f"doc_id {kind}, text_key long, b int, e int"
    cool = cut.where(~F.col("hot")).repartition(n, "a").sortWithinPartitions("a").mapInArrow(settle, schema)

    def strings(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first, second = _hashes(2 * CHUNK)
        for batch in batches:
            for k in range(0, batch.num_rows, 256):
                part = batch.slice(k, 256)
                context = part.column("context").to_pylist()
                data = np.frombuffer(b"".join(context), np.uint8)
                sizes = np.array([len(c) for c in context])
                counts = np.maximum(sizes - length + 1, 0)
                owner = np.repeat(np.arange(len(context)), counts)
                start = np.arange(len(owner)) - np.repeat(np.cumsum(counts) - counts, counts)
                where = (np.cumsum(sizes) - sizes)[owner] + start
                before = part.column("l").to_numpy().astype(np.int64)
                shift = part.column("p").to_numpy() - before
                at = pa.array(owner)
                h1 = first.of(first.prefix(data), where, where + length)
                h2 = mix(second.of(second.prefix(data), where, where + length) + (before[owner] - start).astype(np.uint64))
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id").take(at), part.column("text_key").take(at), pa.array((start + shift[owner]).astype(np.int32)), part.column("asks").take(at), pa.array(h1.view(np.int64)), pa.array(h2.view(np.int64))],
                    ["doc_id", "text_key", "b", "asks", "h1", "h2"],
                )

    dealt = cut.where("hot").mapInArrow(strings, f"doc_id {kind}, text_key long, b int, asks boolean, h1 long, h2 long")
    twice = materialize(dealt.groupBy("h1", "h2").agg(F.count("*").alias("n")).where("n > 1").select("h1", "h2"), "strings")
    warm = dealt.where("asks").join(twice.hint("merge"), ["h1", "h2"]).select("doc_id", "text_key", "b", (F.col("b") + length).alias("e"))
    return whole.union(cool).union(warm)


def without_repeats(documents: DataFrame, length: int = LENGTH, gram: int = GRAM, hot: int = HOT) -> DataFrame:
    """doc_id, n_bytes, spans (array of begin, end in bytes), kept (bytes left) for every row.

    Null texts count as empty; texts shorter than ``length`` keep everything. Equal rows
    repeat each other.
    """
    kind = dict(documents.dtypes)["doc_id"]
    found = repeated_intervals(documents, length, gram, hot).groupBy(F.col("doc_id").alias("_id"), F.col("text_key").alias("_key")).agg(
        F.collect_list("b").alias("begins"), F.collect_list("e").alias("ends")
    )
    keyed = documents.select("doc_id", F.xxhash64("text").alias("text_key"), F.coalesce(F.col("text").cast("binary"), F.lit(b"")).alias("bytes"))
    joined = keyed.join(
        found, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("text_key") == F.col("_key")), "left"
    ).select("doc_id", "bytes", "begins", "ends")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in (batch.slice(k, 512) for k in range(0, batch.num_rows, 512)):
                spans, kept, sizes = [], [], []
                for data, begins, ends in zip(*(part.column(c).to_pylist() for c in ("bytes", "begins", "ends")), strict=True):
                    merged = merge_spans(np.array(begins or (), np.int64), np.array(ends or (), np.int64))
                    edges = [0, *(x for span in merged for x in span), len(data)]
                    spans.append([{"b": b, "e": e} for b, e in merged])
                    kept.append(b"".join(data[edges[i] : edges[i + 1]] for i in range(0, len(edges), 2)))
                    sizes.append(len(data))
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array(sizes, pa.int64()), pa.array(spans, pa.list_(pa.struct([("b", pa.int64()), ("e", pa.int64())]))), pa.array(kept, pa.binary())],
                    ["doc_id", "n_bytes", "spans", "kept"],
                )

    return joined.mapInArrow(cut, f"doc_id {kind}, n_bytes long, spans array<struct<b: long, e: long>>, kept binary")


def op5_suffix_dedup(spark, sf_dir):
    """The digest asked for; then what is left: its size and, as text, its bytes (U+FFFD for a character cut apart)."""
    from framewise.llm.common import read_table

    found = without_repeats(read_table(spark, sf_dir, "documents"))
    removed = F.aggregate("spans", F.lit(0).cast("long"), lambda acc, s: acc + s["e"] - s["b"])
    return found.select(
        "doc_id", "n_bytes", removed.alias("n_removed"), F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"),
        F.octet_length("kept").cast("long").alias("kept_bytes"), F.make_valid_utf8(F.col("kept").cast("string")).alias("kept_text"),
    )
