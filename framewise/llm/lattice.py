"""Near-duplicate embeddings by lattice hashing.

Several tables, each with its own random projection to eight dimensions, scaled and
decoded to the nearest point of the E8 lattice: the cell. A vector is filed in its own
cell and also looks into the neighbouring cells whose lattice points come next nearest
to its projection. Vectors that meet in a cell are compared by exact cosine.

Cells are compared as matrices, in blocks; a pair that meets in several tables counts
in the first only, which both codes tell without any exchange. A task reads its cells in
order and holds a few thousand rows of them at once; it sends link counts and spanning
forests, never its pairs, and equal vectors travel once, with their number.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from framewise.llm.common import materialize
from framewise.llm.components import connected_components, local_forest

TABLES, PROBES = 6, 4
#: Length of a unit vector in lattice units; larger means finer cells, fewer candidates and less recall.
#: At 2.0, 6 tables and 4 probes: 0.98 of pairs at cosine 0.9 meet, 0.9998 at 0.95, 0.015 of random pairs.
SCALE = 2.0
#: Coordinates are whole multiples of 1 / GRID, so projections are exact sums however rows are batched.
GRID = 1 << 20
THRESHOLD = 0.9
SEED = 29
#: Members of a cell compared as one block; larger cells are split into blocks.
BLOCK = 2048
#: Rows of cells that one task reads, on average, and that it holds at once.
TASK_ROWS, ROWS = 100_000, 8192
#: Rows that look into a block at once, and pairs whose first meeting is looked up at once.
LOOKERS, PAIRS = 512, 1 << 17


def minimal_vectors() -> np.ndarray:
    """The 240 shortest vectors of E8: (+-1, +-1, 0^6) and (+-1/2)^8 with evenly many minus signs."""
    out = []
    for i in range(8):
        for j in range(i):
            for a in (1.0, -1.0):
                for b in (1.0, -1.0):
                    v = np.zeros(8)
                    v[i], v[j] = a, b
                    out.append(v)
    for signs in range(256):
        bits = np.array([signs >> k & 1 for k in range(8)])
        if bits.sum() % 2 == 0:
            out.append(0.5 - bits)
    return np.array(out)


_SHORTEST = minimal_vectors()


def _nearest_d8(x: np.ndarray) -> np.ndarray:
    """Nearest points with integer coordinates of even sum."""
    r = np.rint(x)
    odd = np.flatnonzero(r.sum(axis=1) % 2 != 0)
    if len(odd):
        gap = x[odd] - r[odd]
        worst = np.abs(gap).argmax(axis=1)
        r[odd, worst] += np.where(gap[np.arange(len(odd)), worst] >= 0, 1, -1)
    return r


def nearest_e8(x: np.ndarray) -> np.ndarray:
    """Nearest lattice point of each row: the better of the two cosets of D8."""
    whole, half = _nearest_d8(x), _nearest_d8(x - 0.5) + 0.5
    return np.where((((x - whole) ** 2).sum(axis=1) <= ((x - half) ** 2).sum(axis=1))[:, None], whole, half)


def projections(dims: int, tables: int = TABLES, scale: float = SCALE, seed: int = SEED) -> np.ndarray:
    """tables x dims x 8, orthonormal columns scaled so that lengths are kept on average, times ``scale``."""
    rng = np.random.default_rng([seed, dims])
    out = []
    for _ in range(tables):
        g = rng.standard_normal((max(dims, 8), 8))
        q = np.linalg.qr(g)[0][:dims]
        out.append(q * np.sqrt(max(dims, 8) / 8) * scale)
    return np.rint(np.array(out) * GRID) / GRID


def codes(unit: np.ndarray, planes: np.ndarray, probes: int = PROBES) -> np.ndarray:
    """rows x tables x (1 + probes) hashes of cells: the own cell, then the neighbours looked into."""
    weights = np.array([pow(0x9E3779B97F4A7C15, k, 1 << 64) for k in range(1, 9)], np.uint64)
    out = np.empty((len(unit), len(planes), 1 + probes), np.uint64)
    unit = np.rint(unit * GRID) / GRID
    for t, plane in enumerate(planes):
        x = unit @ plane
        cell = nearest_e8(x)
        reach = (x - cell) @ _SHORTEST.T  # the larger, the nearer is cell + v
        near = np.argsort(-reach, axis=1, kind="stable")[:, :probes]
        points = np.concatenate([cell[:, None, :], cell[:, None, :] + _SHORTEST[near]], axis=1)
        doubled = np.rint(points * 2).astype(np.int64).view(np.uint64)
        h = (doubled * weights).sum(axis=2, dtype=np.uint64)
        h ^= h >> np.uint64(29)
        h *= np.uint64(0xBF58476D1CE4E5B9)
        out[:, t] = (h ^ h >> np.uint64(32)) + np.uint64(t)
    return out.view(np.int64)


def units(vectors: np.ndarray) -> np.ndarray:
    """Rows at length 1; scaled by their largest component first, so that no square runs over or under."""
    scaled = vectors / np.abs(vectors).max(axis=1, keepdims=True)
    return scaled / np.linalg.norm(scaled, axis=1, keepdims=True)


def _valid(vector: Column) -> Column:
    bad = F.exists(vector, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return vector.isNotNull() & (F.size(vector) > 0) & ~F.coalesce(bad, F.lit(True)) & F.exists(vector, lambda x: x != 0)


def lattice_links(distinct: DataFrame, threshold: float = THRESHOLD, tables: int = TABLES, probes: int = PROBES, scale: float = SCALE, block: int = BLOCK) -> DataFrame:
    """``distinct``: node (long, unique), n (copies), v (array of float or double). Returns rows
    (a, b, weight): b null for "a has weight links more", else a link of the spanning forest."""
    spark = distinct.sparkSession

    def file(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in (batch.slice(k, 1024) for k in range(0, batch.num_rows, 1024)):
                rows = part.column("v").to_pylist()
                for dims in sorted({len(v) for v in rows}):
                    pick = [i for i, v in enumerate(rows) if len(v) == dims]
                    vectors = np.array([rows[i] for i in pick], np.float64)
                    cells = codes(units(vectors), projections(dims, tables, scale=scale), probes)
                    nodes, ns = (np.array([part.column(c)[i].as_py() for i in pick], np.int64) for c in ("node", "n"))
                    each = tables * (1 + probes)
                    yield pa.RecordBatch.from_arrays(
                        [
                            pa.array(cells.reshape(-1)),
                            pa.array(np.full(len(pick) * each, dims, np.int32)),
                            pa.array(np.tile(np.repeat(np.arange(tables, dtype=np.int32), 1 + probes), len(pick))),
                            pa.array(np.tile(np.arange(1 + probes) == 0, len(pick) * tables)),
                            pa.array(np.repeat(nodes, each)),
                            pa.array(np.repeat(ns, each)),
                        ],
                        ["cell", "dims", "tab", "member", "node", "n"],
                    )

    filed = materialize(distinct.mapInArrow(file, "cell long, dims int, tab int, member boolean, node long, n long"), "cells")
    sizes = filed.groupBy("dims", "tab", "cell").agg(F.sum(F.col("member").cast("long")).alias("m"), F.count("*").alias("rows"))
    # a cell nobody else looks into needs no vector at all
    sizes = materialize(sizes.where("rows > 1 AND m > 0").withColumn("blocks", F.ceil(F.col("m") / block).cast("int")), "cell-sizes")
    met = filed.join(sizes.select("dims", "tab", "cell", "blocks").hint("merge"), ["dims", "tab", "cell"])
    own = F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int")
    # members sit in one block of their cell and look into all of them; probers only look
    met = met.withColumn("own", F.when(F.col("member"), own)).withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    met = met.select("dims", "tab", "cell", "block", F.coalesce(F.col("own") == F.col("block"), F.lit(False)).alias("sits"), "node", "n")
    with_vectors = met.join(distinct.select("node", "v"), "node")
    # a task holds its part: as many parts as the rows ask for, whatever the session's setting
    total = sizes.agg(F.sum(F.col("rows") * F.col("blocks"))).first()[0] or 0
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-int(total) // TASK_ROWS))
    key = ["dims", "tab", "cell", "block"]
    dealt = with_vectors.repartition(n, *key).sortWithinPartitions(*key, F.desc("sits"))

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, again in whole_blocks(batches, key):
            looks = np.arange(table.num_rows) >= again
            all_dims = table.column("dims").to_numpy()
            for dims in np.unique(all_dims):
                here = all_dims == dims
                yield links_of(table.filter(pa.array(here)), looks[here], int(dims))

    def links_of(part: pa.RecordBatch, looks: np.ndarray, dims: int) -> pa.RecordBatch:
        nodes, ns, tabs, cells, blocks = (part.column(c).to_numpy() for c in ("node", "n", "tab", "cell", "block"))
        sits = part.column("sits").to_numpy(zero_copy_only=False)
        keys, where, who = np.unique(nodes, return_index=True, return_inverse=True)
        vectors = units(part.column("v").flatten().to_numpy().reshape(-1, dims)[where].astype(np.float64))
        copies = ns[where]
        planes = projections(dims, tables, scale=scale)
        known = np.zeros((len(keys), tables, 1 + probes), np.int64)  # codes, of vectors with a link only
        coded = np.zeros(len(keys), bool)
        counts = np.zeros(len(keys), np.int64)
        found_a, found_b, waiting = [], [], 0

        def settle(x: np.ndarray, y: np.ndarray, table_no: int) -> tuple[np.ndarray, np.ndarray]:
            fresh = np.unique(np.concatenate([x, y]))
            fresh = fresh[~coded[fresh]]
            known[fresh] = codes(vectors[fresh], planes, probes)
            coded[fresh] = True
            # the pair counts here only if no earlier table has it, and here once
            first = first_meeting(known, x, y) == table_no
            x, y = x[first], y[first]
            # where y looks into x's own cell too, the pair is found from both sides
            mutual = (known[y, table_no] == known[x, table_no, :1]).any(axis=1)
            once = ~mutual | (x < y)
            x, y = x[once], y[once]
            np.add.at(counts, x, copies[y])
            np.add.at(counts, y, copies[x])
            return x, y

        edges = np.flatnonzero(np.concatenate([[True], (tabs[1:] != tabs[:-1]) | (cells[1:] != cells[:-1]) | (blocks[1:] != blocks[:-1])]))
        for lo, hi in zip(edges, np.append(edges[1:], len(who)), strict=True):
            m = int(sits[lo:hi].sum())
            if not m or hi - lo < 2:
                continue
            members, table_no = who[lo : lo + m], int(tabs[lo])
            asking = who[lo:hi][looks[lo:hi]]
            for at in range(0, len(asking), LOOKERS):
                lookers = asking[at : at + LOOKERS]
                x, y = np.nonzero(vectors[lookers] @ vectors[members].T >= threshold)
                x, y = lookers[x], members[y]
                off = x != y
                x, y = x[off], y[off]
                for k in range(0, len(x), PAIRS):
                    a, b = settle(x[k : k + PAIRS], y[k : k + PAIRS], table_no)
                    found_a.append(a)
                    found_b.append(b)
                    waiting += len(a)
                    if waiting > 2 * PAIRS:
                        a, b = local_forest(np.concatenate(found_a), np.concatenate(found_b))
                        found_a, found_b, waiting = [a], [b], 0
        some = np.flatnonzero(counts)
        a, b = (np.concatenate(found_a), np.concatenate(found_b)) if found_a else (np.zeros(0, int), np.zeros(0, int))
        if len(a):
            a, b = local_forest(a, b)
        return pa.RecordBatch.from_arrays(
            [
                pa.array(np.concatenate([keys[some], keys[a]]), pa.int64()),
                pa.array(np.concatenate([np.zeros(len(some), np.int64), keys[b]]), pa.int64(), mask=np.arange(len(some) + len(b)) < len(some)),
                pa.array(np.concatenate([counts[some], np.zeros(len(a), np.int64)]), pa.int64()),
            ],
            ["a", "b", "weight"],
        )

    return dealt.mapInArrow(compare, "a long, b long, weight long")


def whole_blocks(batches: Iterator[pa.RecordBatch], key: list[str], rows: int | None = None) -> Iterator[tuple[pa.RecordBatch, int]]:
    """Batches sorted by ``key``, members (``sits``) first, dealt anew in about ``rows`` rows, and
    how many rows at the front were there before: the members of a block that goes on, which
    those that look into it still need. All members of a block come together."""
    rows = rows or ROWS
    held: pa.RecordBatch | None = None
    again = 0

    def joined(parts: list[pa.RecordBatch]) -> pa.RecordBatch:
        return pa.Table.from_batches(parts).combine_chunks().to_batches()[0]

    for batch in batches:
        if not batch.num_rows:
            continue
        held = batch if held is None else joined([held, batch])
        while held.num_rows - again > rows:
            columns = [held.column(c).to_numpy() for c in key]
            new = np.concatenate([[True], np.any([c[1:] != c[:-1] for c in columns], axis=0)])
            sits = held.column("sits").to_numpy(zero_copy_only=False)
            # a cut is in place before a new block and among those that only look
            cuts = np.flatnonzero(new | ~sits)
            cuts = cuts[cuts >= again + rows]
            if not len(cuts):
                break  # the members go on: more of them first
            cut = int(cuts[0])
            yield held.slice(0, cut), again
            rest = held.slice(cut)
            if new[cut]:
                held, again = rest, 0
                continue
            start = int(np.flatnonzero(new[:cut])[-1])
            members = held.slice(start, int(sits[start:cut].sum()))
            again = members.num_rows
            held = joined([members, rest]) if again else rest
    if held is not None and held.num_rows > again:
        yield held, again


def first_meeting(known: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """The first table in which x's cells hold y's own cell or the other way round."""
    out = np.full(len(x), known.shape[1])
    for t in reversed(range(known.shape[1])):
        meet = (known[x, t] == known[y, t, :1]).any(axis=1) | (known[y, t] == known[x, t, :1]).any(axis=1)
        out[meet] = t
    return out


def near_duplicate_vectors(embeddings: DataFrame, threshold: float = THRESHOLD, **options) -> DataFrame:
    """vec_id, n_links, component_id, kept for every row (columns vec_id, embedding).

    Vectors that are null, empty, zero or hold null or non-finite components link with
    nothing. Equal vectors link with each other. Vectors of different sizes do not meet.
    Every row is a vector of its own, also where rows share a vec_id or have none: n_links
    counts rows. component_id is the smallest vec_id of the component, null only if all of
    its vec_ids are; kept compares the two, nulls being equal.
    """
    kind = dict(embeddings.dtypes)["embedding"]
    vector = F.col("embedding") if kind in ("array<float>", "array<double>") else F.col("embedding").cast("array<double>")
    rows = embeddings.select(F.col("vec_id").cast("long").alias("vec_id"), vector.alias("v"))
    keyed = rows.withColumn("v", F.when(_valid(F.col("v")), F.col("v")))
    # the key of equal vectors; the vector itself goes along once a key
    keyed = materialize(keyed.withColumn("key", F.when(F.col("v").isNotNull(), F.sha2(F.array_join(F.col("v").cast("array<string>"), ","), 256))), "vectors")
    # numbered as it is written, so that the numbers stay: nodes are vectors, not vec_ids
    distinct = keyed.where(F.col("key").isNotNull()).groupBy("key").agg(F.min("vec_id").alias("low"), F.count("*").alias("n"), F.first("v").alias("v"))
    distinct = materialize(distinct.withColumn("node", F.monotonically_increasing_id()), "distinct-vectors")
    links = materialize(lattice_links(distinct.select("node", "n", "v"), threshold, **options), "links")
    counts = links.where(F.col("b").isNull()).groupBy(F.col("a").alias("node")).agg(F.sum("weight").alias("more"))
    components = connected_components(links.where(F.col("b").isNotNull()).select("a", "b"))
    of_node = materialize(
        distinct.select("key", "node", "low", "n").join(counts, "node", "left").join(components, "node", "left")
        .select("key", "low", (F.col("n") - 1 + F.coalesce("more", F.lit(0))).alias("n_links"), F.coalesce("component", "node").alias("component")), "vector-components",
    )
    lowest = of_node.groupBy("component").agg(F.min("low").alias("component_id"))
    of_key = materialize(of_node.join(lowest, "component").select("key", "n_links", "component_id"), "vector-results")
    found = keyed.select("vec_id", "key").join(of_key.hint("merge"), "key", "left")
    component = F.when(F.col("key").isNull(), F.col("vec_id")).otherwise(F.col("component_id"))
    return found.select(
        "vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.col("vec_id").eqNullSafe(component).alias("kept")
    )


def op7_embedding_near_dedup(spark, sf_dir):
    from framewise.llm.common import read_table

    return near_duplicate_vectors(read_table(spark, sf_dir, "embeddings"))
