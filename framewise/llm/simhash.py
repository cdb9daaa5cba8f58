"""SimHash near-duplicates through vantage-point trees over fingerprints.

Pairs of fingerprints within radius r are found exactly:

* Shards. The 64 bits are cut into blocks so that two fingerprints within r agree on
  some choice of them. The value of chosen blocks is the vantage of a shard and the
  fingerprints at distance zero under that mask are its members: the coarsest ball,
  beyond which the triangle bound leaves nothing to look up. One forest a choice.
  Split by distance over all 64 bits from the start, random fingerprints (distances
  32 +- 4) would overlap most boundaries at r = 4 and every query visit most shards.
* Hot shards. A shard above ``SHARD`` members gets another split, by Hamming distance
  to its smallest member: each distance is a sub-shard, and a fingerprint also visits
  the sub-shards up to r further out, whose balls its own ball may overlap.
* Trees. Inside a shard, or many small shards at once, a vantage-point tree splits at
  the median distance; whoever lies within r of the boundary visits both sides.
  Leaves are compared pair by pair.

Only links of a spanning forest leave a task, so a group of thousands of near copies
does not become millions of pairs.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from framewise.llm.common import materialize, packed, slices, unpacked
from framewise.llm.components import connected_components, local_forest

RADIUS = 4
SHINGLE = 4
#: Members of a shard that one task takes whole; hotter shards are split by distance.
SHARD = 200_000
LEAF = 48
TRIES = 6
#: Fingerprints that one task holds, on average.
TASK_ROWS = 500_000


def shingle_hashes(text: str | None, size: int = SHINGLE) -> np.ndarray:
    """Hash of every shingle in order; a text of fewer words is one shingle, a wordless one has none."""
    import xxhash

    words = (text or "").encode().lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    line = b" ".join(words)
    if len(words) < size:
        return np.array([xxhash.xxh64_intdigest(line, 42)], np.uint64)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    begins = np.concatenate([[0], ends[:-1] + 1])[: len(words) - size + 1].tolist()
    digest = xxhash.xxh64_intdigest
    return np.array([digest(line[i:j], 42) for i, j in zip(begins, ends[size - 1 :].tolist(), strict=True)], np.uint64)


def fingerprint(text: str | None, size: int = SHINGLE) -> int:
    """Unsigned 64-bit fingerprint of one text."""
    return majority(shingle_hashes(text, size))


def majority(hashes: np.ndarray) -> int:
    """Bits set in more than half of the hashes."""
    counts = np.zeros(64, np.int64)
    for k in range(0, len(hashes), 1 << 16):
        part = hashes[k : k + (1 << 16)].astype("<u8").view(np.uint8).reshape(-1, 8)
        counts += np.unpackbits(part, axis=1, bitorder="little").sum(axis=0, dtype=np.int32)
    bits = np.packbits(2 * counts > len(hashes), bitorder="little")
    return int(bits.view("<u8")[0])


def fingerprints(documents: DataFrame, size: int = SHINGLE) -> DataFrame:
    """doc_id and fp (signed long) of every row. Null or wordless text: 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            found = np.array([fingerprint(t, size) for t in batch.column(1).to_pylist()], np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found.view(np.int64))], ["doc_id", "fp"])

    kind = dict(documents.dtypes)["doc_id"]
    source = documents.select("doc_id", F.col("text").cast("string").alias("text"))
    return source.mapInArrow(run, f"doc_id {kind}, fp long")


# --- exact pairs inside a task ---


def _leaf_links(fps, node, home, rows, radius):
    """Compares, inside each node, every visitor and member with the members after it."""
    order = np.lexsort((~home, node))  # members first
    node, rows, home = node[order], rows[order], home[order]
    starts = np.flatnonzero(np.concatenate([[True], node[1:] != node[:-1]]))
    sizes = np.diff(np.append(starts, len(node)))
    members = np.add.reduceat(home.astype(np.int64), starts) if len(starts) else np.zeros(0, np.int64)
    place = np.arange(len(node)) - np.repeat(starts, sizes)
    first, many = np.repeat(starts, sizes), np.repeat(members, sizes)
    found_a, found_b = [], []
    for k in range(int(members.max(initial=0))):  # the k-th member of every node, against all after it
        pick = np.flatnonzero((many > k) & (place > k))
        if not len(pick):
            continue
        x, y = rows[first[pick] + k], rows[pick]
        near = np.bitwise_count(fps[x] ^ fps[y]) <= radius
        found_a.append(x[near])
        found_b.append(y[near])
    if not found_a:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    return np.concatenate(found_a), np.concatenate(found_b)


def vantage_links(fps: np.ndarray, group: np.ndarray, radius: int = RADIUS, leaf: int = LEAF):
    """Positions (a, b) of a spanning forest of all pairs within ``radius`` that share a group.

    One vantage-point tree a group, all grown level by level together. A node's
    vantage is one of its members, another one at every level; members at most the
    median away go inside. Rows within the radius of the boundary also go to the other
    side, as visitors. A node that no vantage of ``TRIES`` levels divides is a leaf.
    """
    node = np.unique(group, return_inverse=True)[1].astype(np.int64)
    rows = np.arange(len(fps))
    home = np.ones(len(fps), bool)
    failed = np.zeros(len(fps), np.int8)
    links: list[tuple[np.ndarray, np.ndarray]] = []
    level = 0
    while len(rows):
        order = np.lexsort((rows, ~home, node))  # members first
        node, rows, home, failed = node[order], rows[order], home[order], failed[order]
        starts = np.flatnonzero(np.concatenate([[True], node[1:] != node[:-1]]))
        sizes = np.diff(np.append(starts, len(node)))
        members = np.add.reduceat(home.astype(np.int64), starts)
        vantage = fps[rows[starts + level % members]]
        distance = np.bitwise_count(fps[rows] ^ np.repeat(vantage, sizes)).astype(np.int64)
        by_distance = np.lexsort((distance, ~home, node))
        cut = distance[by_distance][starts + (members - 1) // 2]
        far = np.maximum.reduceat(np.where(home, distance, -1), starts)
        stuck = np.repeat(far <= cut, sizes)
        done = np.repeat(members <= leaf, sizes) | (stuck & (failed >= TRIES))
        if done.any():
            links.append(_leaf_links(fps, node[done], home[done], rows[done], radius))
        again, go = ~done & stuck, ~done & ~stuck
        edge = np.repeat(cut, sizes)
        inside = distance <= edge
        left, right = go & (distance - radius <= edge), go & (distance + radius > edge)
        node, rows, home, failed = (
            np.concatenate([3 * node[left], 3 * node[right] + 1, 3 * node[again] + 2]),
            np.concatenate([rows[left], rows[right], rows[again]]),
            np.concatenate([inside[left], ~inside[right], home[again]]) & np.concatenate([home[left], home[right], home[again]]),
            np.concatenate([np.zeros(left.sum() + right.sum(), np.int8), failed[again] + 1]),
        )
        if len(node):  # visitors alone find nothing; and node numbers stay small
            node = np.unique(node, return_inverse=True)[1]
            keep = (np.bincount(node, weights=home) > 0)[node]
            node, rows, home, failed = node[keep], rows[keep], home[keep], failed[keep]
        level += 1
    if not links:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    a, b = (np.concatenate(x) for x in zip(*links, strict=True))
    return local_forest(a, b) if len(a) else (a, b)


# --- shards ---


def shard_masks(n: int, radius: int = RADIUS, aim: int = 4096) -> list[int]:
    """Bit masks, one a forest: fingerprints within ``radius`` agree under at least one.

    The bits are cut into m blocks; at most ``radius`` of them differ, so some choice of
    m - radius blocks agrees. More blocks make shards smaller and forests more; the
    first m is taken whose shards hold ``aim`` of ``n`` evenly spread fingerprints at most.
    """
    for m in range(radius + 1, radius + 5):
        edges = [64 * k // m for k in range(m + 1)]
        blocks = [(1 << hi) - (1 << lo) for lo, hi in zip(edges, edges[1:], strict=False)]
        if n >> (64 // m * (m - radius)) <= aim:
            break
    return [sum(c) for c in combinations(blocks, m - radius)]


def near_links(distinct: DataFrame, radius: int = RADIUS, shard: int = SHARD, leaf: int = LEAF, aim: int = 4096) -> DataFrame:
    """``distinct``: one row a fingerprint, column fp. Returns fp_a, fp_b, links within
    ``radius`` whose components equal those of all such links."""
    spark = distinct.sparkSession
    count = distinct.count()
    masks = shard_masks(count, radius, aim)
    balls = [
        F.struct(F.lit(k).alias("forest"), F.col("fp").bitwiseAND(F.lit(m - (m >> 63 << 64))).alias("ball"))
        for k, m in enumerate(masks)
    ]
    placed = distinct.select("fp", F.explode(F.array(*balls)).alias("b")).select("fp", "b.*")
    hot = placed.groupBy("forest", "ball").agg(F.count("*").alias("n"), F.min("fp").alias("vantage")).where(F.col("n") > shard)
    marked = placed.join(hot, ["forest", "ball"], "left")
    away = F.bit_count(F.col("fp").bitwiseXOR(F.col("vantage"))).cast("int")
    # cool shards: part 0; hot ones: a part a distance, visited by those up to ``radius`` closer in
    parts = F.when(F.col("vantage").isNull(), F.array(F.lit(0))).otherwise(F.sequence(away, away + radius))
    spread = marked.select("fp", "forest", "ball", F.explode(parts).alias("part"))
    # a task holds its part: as many parts as the rows ask for, whatever the session's setting
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-count * len(masks) // TASK_ROWS))
    dealt = spread.repartition(n, "forest", "ball", "part")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        table = pa.Table.from_batches(held)
        fps, ball, forest, part = (table.column(c).to_numpy().astype(np.int64).view(np.uint64) for c in ("fp", "ball", "forest", "part"))
        # shards that share a key by chance are searched as one, which finds no less
        key = ball * np.uint64(0x9E3779B97F4A7C15) ^ (forest * np.uint64(128) + part) * np.uint64(0xC2B2AE3D27D4EB4F)
        a, b = vantage_links(fps, key, radius, leaf)
        yield pa.RecordBatch.from_arrays([pa.array(fps[a].view(np.int64)), pa.array(fps[b].view(np.int64))], ["fp_a", "fp_b"])

    return dealt.mapInArrow(run, "fp_a long, fp_b long").where("fp_a <> fp_b")


def near_duplicates(documents: DataFrame, radius: int = RADIUS, size: int = SHINGLE, shard: int = SHARD) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id for every row of ``documents``.

    component_id is the smallest doc_id whose fingerprint can be reached by links of
    at most ``radius`` differing bits. Wordless and null texts share fingerprint 0 and
    are linked like any other. A null doc_id counts only where all of a component are null.
    """
    marked = materialize(fingerprints(documents, size), "fingerprints")
    # per fingerprint, not per document, from here on
    distinct = materialize(marked.groupBy("fp").agg(F.min("doc_id").alias("first")), "distinct-fingerprints")
    links = near_links(distinct.select("fp"), radius, shard)
    components = connected_components(links)
    grouped = distinct.join(components.withColumnRenamed("node", "fp"), "fp", "left").select(
        "fp", "first", F.coalesce("component", "fp").alias("component")
    )
    lowest = grouped.groupBy("component").agg(F.min("first").alias("component_id"))
    of_print = grouped.select("fp", "component").join(lowest, "component").select("fp", "component_id")
    return marked.join(of_print, "fp").select(
        "doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id"
    )


def one_of_each_group(documents: DataFrame, **options) -> DataFrame:
    """The document with the smallest doc_id of every group; of rows that repeat it, text
    included, one. Columns as in ``documents``.

    Rows without a doc_id stay only where their whole group has none, one a fingerprint.
    """
    found = materialize(near_duplicates(documents, **options), "groups")
    rows = documents.select(packed(documents).alias("row"), F.col("doc_id").alias("_doc"), F.xxhash64("text").alias("_text"))
    firsts = found.where(F.col("doc_id") == F.col("component_id")).select(F.col("doc_id").alias("_kept")).distinct()
    # one exchange of the rows, by _doc, serves the join and the repeated rows
    named = rows.join(firsts.hint("merge"), F.col("_doc") == F.col("_kept"), "left_semi").dropDuplicates(["_doc", "_text"])
    nameless = found.where(F.col("doc_id").isNull() & F.col("component_id").isNull()).select("fingerprint").distinct()
    prints = (
        fingerprints(documents.where(F.col("doc_id").isNull()).select(F.xxhash64("text").alias("doc_id"), "text"), options.get("size", SHINGLE))
        .select(F.col("doc_id").alias("_text"), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"))
        .join(nameless, "fingerprint").groupBy("fingerprint").agg(F.min("_text").alias("_kept"))
    )
    rest = rows.where(F.col("_doc").isNull()).join(prints, F.col("_text") == F.col("_kept"), "left_semi").dropDuplicates(["_text"])
    return named.select("row").union(rest.select("row")).select(*unpacked("row", documents.columns))


def op9_simhash_near_dedup(spark, sf_dir):
    from framewise.llm.common import read_table

    return near_duplicates(read_table(spark, sf_dir, "documents"))
