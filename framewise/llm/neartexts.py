"""Near-duplicate texts by SimHash fingerprints and by the Jaccard similarity of their word shingles.

Candidates come first from the SimHash fingerprints of op9: texts whose fingerprints differ in
few bits, found through its shards and vantage-point trees, as a spanning forest. Pairs of
similarity 0.8 whose fingerprints lie further apart, or that the forest joins by others only, follow.

Further candidates come from SimHash fingerprints of parts: each of ``PARTS`` parts draws ``DRAWN``
shingles of a text by smallest hash, and texts that agree in one part fingerprint are
candidates. Two texts of similarity s agree in a part with probability s ** DRAWN, so at 0.8
a pair is missed with probability (1 - 0.8 ** 5) ** 20 = 0.0004. In a crowded bucket every text
is paired with the bucket's middle, the text nearest to the majority of the fingerprints.

Every link is a pair whose shingle sets were compared whole. First the forest's, each text's nearest
candidate and its best connected one; then all candidates that still lie in different
groups, so that a pair left out could not have joined anything. Last, the texts of crowded
buckets that still hold several groups: all their pairs of the similarity wanted are found
by prefix filtering. With shingles ordered from rare to common, two such texts share one
among their first few, so only those are joined on, and only across groups.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from framewise.llm import simhash
from framewise.llm.common import materialize, packed, slices, unpacked
from framewise.llm.components import connected_components
from framewise.llm.simhash import majority, shingle_hashes

SHINGLE = 5
SIMILARITY = 0.8
PARTS, DRAWN = 20, 5
#: Buckets of up to ``SMALL`` texts give all their pairs; larger ones first those with their middle.
SMALL = 8

_DRAWS = np.random.default_rng(5).integers(0, 2**63, PARTS * DRAWN, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_SALTS = np.random.default_rng(6).integers(0, 2**63, PARTS, dtype=np.uint64)


def shingle_set(text: str | None, size: int = SHINGLE) -> np.ndarray:
    """Sorted distinct hashes of the shingles; a text shorter than one has itself, a wordless one nothing."""
    return np.unique(shingle_hashes(text, size))


def part_prints(shingles: np.ndarray) -> np.ndarray:
    """Fingerprints of the parts, each told apart from the same value in another part."""
    low = np.full(PARTS * DRAWN, np.iinfo(np.uint64).max)
    for k in range(0, len(shingles), 4096):
        block = shingles[k : k + 4096]
        low = np.minimum(low, np.array([(block * g).min() for g in _DRAWS]))
    bits = np.unpackbits(low.astype("<u8").view(np.uint8).reshape(PARTS, DRAWN, 8), axis=2, bitorder="little")
    prints = np.packbits(2 * bits.sum(axis=1) > DRAWN, axis=1, bitorder="little").view("<u8")[:, 0]
    return (prints ^ _SALTS) * np.uint64(0x9E3779B97F4A7C15)


def _keyed(documents: DataFrame, *more) -> DataFrame:
    return documents.select(F.xxhash64("doc_id", "text").alias("row_key"), F.col("text").cast("string").alias("text"), *more)


def signatures(documents: DataFrame, size: int = SHINGLE) -> DataFrame:
    """row_key, doc_id, node (hash of the shingle set), n (its size), fp, parts and print, the fingerprint of op9, of every row."""
    import xxhash

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            nodes, sizes, fps, parts, prints = [], [], [], [], []
            for text in batch.column(1).to_pylist():
                hashes = shingle_hashes(text, size)
                found = np.unique(hashes)
                nodes.append(xxhash.xxh64_intdigest(found.astype("<u8").tobytes(), 7))
                sizes.append(len(found))
                fps.append(majority(hashes))
                parts.append(part_prints(found))
                prints.append(simhash.fingerprint(text))
            flat = np.concatenate(parts).view(np.int64)
            offsets = pa.array(np.arange(0, len(flat) + 1, PARTS, dtype=np.int32))
            signed = [pa.array(np.array(x, np.uint64).view(np.int64)) for x in (nodes, fps, prints)]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(2), signed[0], pa.array(sizes, pa.int32()), signed[1], pa.ListArray.from_arrays(offsets, pa.array(flat)), signed[2]],
                ["row_key", "doc_id", "node", "n", "fp", "parts", "print"],
            )

    kind = dict(documents.dtypes)["doc_id"]
    return _keyed(documents, "doc_id").mapInArrow(run, f"row_key long, doc_id {kind}, node long, n int, fp long, parts array<long>, print long")


def print_links(prints: DataFrame, radius: int = simhash.RADIUS) -> DataFrame:
    """``prints``: print and node of every row. Returns pairs of nodes, a < b, with the components of all
    pairs of texts whose fingerprints differ in at most ``radius`` bits, equal ones included."""
    placed = materialize(prints.distinct(), "prints")
    firsts = materialize(placed.groupBy("print").agg(F.min("node").alias("rep")), "print-nodes")
    near = materialize(simhash.near_links(firsts.select(F.col("print").alias("fp")), radius), "near-prints")
    same = placed.join(firsts.hint("merge"), "print").where("node <> rep").select(F.col("node").alias("a"), F.col("rep").alias("b"))
    of = lambda fp, name: firsts.select(F.col("print").alias(fp), F.col("rep").alias(name)).hint("merge")
    across = near.join(of("fp_a", "a"), "fp_a").join(of("fp_b", "b"), "fp_b").where("a <> b").select("a", "b")
    ordered = same.union(across).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    return materialize(ordered.distinct(), "print-links")


def _fits(a: Column, b: Column, similarity: float) -> Column:
    """Whether sets of these sizes can be similar enough."""
    return F.least(a, b) >= similarity * F.greatest(a, b) - 1e-9


def shared_parts(nodes: DataFrame) -> DataFrame:
    """part, node, fp, n and m, the number of texts in the bucket, of every bucket of two and more."""
    placed = nodes.where("n > 0").select("node", "fp", "n", F.explode("parts").alias("part"))
    sizes = materialize(placed.groupBy("part").agg(F.count("*").alias("m")).where("m > 1"), "part-sizes")
    return materialize(placed.join(sizes.hint("merge"), "part"), "shared-parts")


def middles(crowded: DataFrame) -> DataFrame:
    """part and hub, the text (node, fp, n) nearest to the majority of its bucket's fingerprints."""
    counts = [F.sum(F.shiftrightunsigned("fp", k).bitwiseAND(F.lit(1))).alias(f"b{k}") for k in range(64)]
    bit = lambda k: F.when(2 * F.col(f"b{k}") > F.col("m"), F.lit((1 << k) - (1 << 64 if k == 63 else 0))).otherwise(F.lit(0).cast("long"))
    centres = crowded.groupBy("part").agg(F.count("*").alias("m"), *counts).select("part", reduce(Column.bitwiseOR, map(bit, range(64))).alias("centre"))
    # written before it is grouped by the key it was joined on, so that a hot bucket's join can be split
    away = crowded.join(materialize(centres, "centres").hint("merge"), "part").select(
        "part", F.struct(F.bit_count(F.col("fp").bitwiseXOR(F.col("centre"))).alias("away"), "node", "fp", "n").alias("hub")
    )
    return materialize(materialize(away, "away").groupBy("part").agg(F.min("hub").alias("hub")), "middles")


def candidates(shared: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """a, b (nodes, a < b) and bits, the distance of their fingerprints."""
    whole = shared.where(F.col("m") <= SMALL).groupBy("part").agg(F.collect_list(F.struct("node", "fp", "n")).alias("g"))
    small = whole.select("g", F.explode("g").alias("x")).select("x", F.explode("g").alias("y")).where("x.node < y.node")
    crowded = shared.where(F.col("m") > SMALL)
    starred = crowded.join(middles(crowded).hint("merge"), "part").select(F.struct("node", "fp", "n").alias("x"), F.col("hub").dropFields("away").alias("y"))
    pairs = small.unionByName(starred).where((F.col("x.node") != F.col("y.node")) & _fits(F.col("x.n"), F.col("y.n"), similarity))
    return pairs.select(
        F.least("x.node", "y.node").alias("a"), F.greatest("x.node", "y.node").alias("b"), F.bit_count(F.col("x.fp").bitwiseXOR(F.col("y.fp"))).alias("bits")
    ).distinct()


def prefix_pairs(sets: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """``sets``: node, component, shingles. Returns a, b: with all pairs of the similarity
    wanted whose components differ.

    Sets of x and y shingles, x <= y, that are similar enough share c = s (x + y) / (1 + s)
    of them; the first shared one, in any common order, has at least c - 1 after it in both.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 64):
            for node, component, data in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                found = np.frombuffer(data, "<i8")
                for k in range(0, len(found), 1 << 16):
                    block = found[k : k + (1 << 16)]
                    same = [pa.array(np.full(len(block), v, np.int64)) for v in (node, component, len(found))]
                    yield pa.RecordBatch.from_arrays([*same, pa.array(block)], ["node", "component", "n", "shingle"])

    rows = materialize(sets.select("node", "component", "shingles").mapInArrow(run, "node long, component long, n long, shingle long"), "shingles")
    often = materialize(rows.groupBy("shingle").agg(F.count("*").alias("texts")), "shingle-texts")
    place = F.row_number().over(Window.partitionBy("node").orderBy("texts", "shingle"))
    overlap = lambda share: F.ceil(share * F.col("n") - 1e-6)
    keys = materialize(
        rows.join(often.hint("merge"), "shingle").withColumn("place", place)
        .where((F.col("place") <= F.col("n") + 1 - overlap(similarity)) & (F.col("texts") > 1)).drop("texts"), "prefixes",
    )
    # a shingle's texts of its commonest component meet the others only, never each other
    of_component = keys.groupBy("shingle", "component").agg(F.count("*").alias("many"))
    mixed = of_component.groupBy("shingle").agg(F.max(F.struct("many", "component"))["component"].alias("main"), F.count("*").alias("components")).where("components > 1")
    keyed = materialize(keys.join(materialize(mixed.drop("components"), "mixed-shingles").hint("merge"), "shingle"), "keyed")
    ranks = lambda main, rest: F.explode(F.when(F.col("component") == F.col("main"), F.array(*map(F.lit, main))).otherwise(F.array(*map(F.lit, rest)))).alias("side")
    both = 2 * similarity / (1 + similarity)
    x = keyed.where(F.col("place") <= F.col("n") + 1 - overlap(both)).select("shingle", F.struct("n", "node").alias("x"), F.col("component").alias("cx"), F.col("place").alias("px"), ranks([0], [1, 2]))
    y = keyed.select("shingle", F.struct("n", "node").alias("y"), F.col("component").alias("cy"), F.col("place").alias("py"), ranks([1], [0, 2]))
    least = F.ceil(both / 2 * (F.col("x.n") + F.col("y.n")) - 1e-6)
    met = x.join(y.hint("merge"), ["shingle", "side"]).where(
        (F.col("x") < F.col("y")) & (F.col("cx") != F.col("cy")) & _fits(F.col("x.n"), F.col("y.n"), similarity)
        & (F.col("px") <= F.col("x.n") + 1 - least) & (F.col("py") <= F.col("y.n") + 1 - least)
    )
    return met.select(F.least("x.node", "y.node").alias("a"), F.greatest("x.node", "y.node").alias("b")).distinct()


def shingle_sets(documents: DataFrame, wanted: DataFrame, size: int = SHINGLE) -> DataFrame:
    """node and its shingle set as bytes; ``wanted``: row_key and node."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 64):
            data = [shingle_set(t, size).astype("<u8").tobytes() for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(data, pa.binary())], ["node", "shingles"])

    rows = _keyed(documents).join(wanted, "row_key").select("node", "text")
    return rows.mapInArrow(run, "node long, shingles binary").dropDuplicates(["node"])


def verified(pairs: DataFrame, sets: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """The pairs a, b whose whole shingle sets have the similarity wanted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 64):
            good = []
            for x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                x, y = np.frombuffer(x, "<u8"), np.frombuffer(y, "<u8")
                shared = len(x) + len(y) - len(np.union1d(x, y))
                good.append(shared >= similarity * (len(x) + len(y) - shared) - 1e-9)
            yield batch.select(["a", "b"]).filter(pa.array(good, pa.bool_()))

    of_a = sets.select(F.col("node").alias("a"), F.col("shingles").alias("x")).hint("merge")
    of_b = sets.select(F.col("node").alias("b"), F.col("shingles").alias("y")).hint("merge")
    return pairs.join(of_a, "a").join(of_b, "b").select("a", "b", "x", "y").mapInArrow(run, "a long, b long")


def near_links(documents: DataFrame, nodes: DataFrame, near_prints: DataFrame, size: int = SHINGLE, similarity: float = SIMILARITY) -> DataFrame:
    """a, b: verified pairs of nodes, with the components of all pairs that are similar enough and share a
    bucket; ``near_prints``: pairs a < b by fingerprint, verified with the first."""
    shared = shared_parts(nodes)
    crowded = shared.where(F.col("m") > SMALL).select("part", "node")
    pairs = materialize(candidates(shared, similarity), "candidates")
    both = pairs.select(F.col("a").alias("x"), F.col("b").alias("y"), "bits").union(pairs.select(F.col("b").alias("x"), F.col("a").alias("y"), "bits"))
    degrees = materialize(both.groupBy("x").agg(F.count("*").alias("degree")), "degrees")
    needed = degrees.select(F.col("x").alias("node")).union(crowded.select("node")).union(near_prints.select("a")).union(near_prints.select("b")).distinct()
    wanted = nodes.select("node", F.col("first.row_key").alias("row_key")).join(needed, "node", "left_semi")
    sets = materialize(shingle_sets(documents, wanted, size), "shingle-sets")
    best = both.join(degrees.select(F.col("x").alias("y"), "degree"), "y").groupBy("x").agg(
        F.min(F.struct("bits", "y"))["y"].alias("near"), F.max(F.struct("degree", "y"))["y"].alias("hub")
    )
    chosen = best.select("x", F.explode(F.array("near", "hub")).alias("y")).select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))
    chosen = materialize(chosen.union(near_prints).distinct(), "chosen")
    links = materialize(verified(chosen, sets, similarity), "links")
    groups = materialize(connected_components(links), "first-groups")
    of = lambda c: groups.select(F.col("node").alias(c), F.col("component").alias(f"group_{c}")).hint("merge")
    apart = (
        pairs.select("a", "b").join(chosen, ["a", "b"], "left_anti").join(of("a"), "a", "left").join(of("b"), "b", "left")
        .where(F.coalesce("group_a", "a") != F.coalesce("group_b", "b")).select("a", "b")
    )
    links = links.union(materialize(verified(materialize(apart, "apart"), sets, similarity), "more-links"))
    # crowded buckets gave pairs with their middle only; those of a single group need no others
    placed = crowded.join(groups.hint("merge"), "node", "left").withColumn("component", F.coalesce("component", "node"))
    placed = materialize(placed, "crowded-groups")
    mixed = placed.groupBy("part").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low <> high").select("part")
    open_nodes = placed.join(materialize(mixed, "mixed-parts").hint("merge"), "part", "left_semi").select("node", "component").distinct()
    rest = materialize(prefix_pairs(sets.join(materialize(open_nodes, "open-nodes"), "node"), similarity), "prefix-pairs")
    return links.union(materialize(verified(rest, sets, similarity), "last-links"))


def one_of_each_group(documents: DataFrame, size: int = SHINGLE, similarity: float = SIMILARITY) -> DataFrame:
    """The row with the smallest doc_id of every group of near-duplicate texts; of equal
    rows one. Columns as in ``documents``. A row without a doc_id stays only where its
    whole group has none. Texts with the same shingles, wordless ones too, are one group.
    """
    marked = materialize(signatures(documents, size), "signatures")
    nodes = materialize(
        marked.groupBy("node").agg(
            F.min(F.struct(F.col("doc_id").isNull().alias("nameless"), "doc_id", "row_key")).alias("first"),
            F.first("n").alias("n"), F.first("fp").alias("fp"), F.first("parts").alias("parts"),
        ), "nodes",
    )
    near = print_links(marked.select("print", "node"))
    components = connected_components(near_links(documents, nodes, near, size, similarity))
    keepers = nodes.select("node", "first").join(components, "node", "left").groupBy(F.coalesce("component", "node").alias("component")).agg(F.min("first").alias("first"))
    kept = materialize(keepers.select(F.col("first.row_key").alias("_kept")), "keepers")
    rows = documents.select(packed(documents).alias("row"), F.xxhash64("doc_id", "text").alias("_key"))
    named = rows.join(kept.hint("merge"), F.col("_key") == F.col("_kept"), "left_semi").dropDuplicates(["_key"])
    return named.select(*unpacked("row", documents.columns))
