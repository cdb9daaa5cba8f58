"""The pipeline's stages in order, on given and on hostile rows."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from framewise.llm import neartexts, simhash
from framewise.llm.common import materialize
from tests.llm.test_operators import docs, empty, prose, rows  # noqa: F401  fixtures


def through(spark, table, folder):
    seen = [table]
    for name, stage in corpus_pipeline.STAGES:
        seen.append(materialize(stage(spark, seen[-1], folder), "test-stage"))
    return seen


def test_stages_take_effect(spark, small):
    table = spark.read.parquet(f"{small}/documents.parquet")
    seen = through(spark, table, small)
    assert [s.columns for s in seen[1:-1]] == [table.columns] * 4
    counts = [s.count() for s in seen]
    assert counts[1] <= counts[0] and counts[3] < counts[2]
    pieces = seen[-1].toPandas()
    ends = pieces.sort_values(["sequence_id", "offset"])
    assert (ends.groupby("sequence_id")["length"].sum() <= 2048).all()
    run = corpus_pipeline.run(spark, small)
    key = ["doc_id", "piece", "start", "length", "ids_crc32"]
    assert sorted(map(tuple, run.select(*key).toPandas().values.tolist())) == sorted(map(tuple, pieces[key].values.tolist()))


@pytest.mark.parametrize("which", ["docs", "empty"])
def test_stages_stand_odd_rows(spark, small, which, request):
    table = request.getfixturevalue(which)
    seen = through(spark, table, small)
    assert [s.columns for s in seen[1:-1]] == [table.columns] * 4
    if which == "docs":
        kept = {r.doc_id for r in seen[1].select("doc_id").collect()}
        assert not kept & {23, 24, 25, 26} and {0, 20, 27, 28, None} <= kept
        assert {r.doc_id for r in seen[3].select("doc_id").collect()} >= {0, 1, 27}
    else:
        assert seen[-1].count() == 0


def test_near_dedup_reaches_similarity_of_four_fifths(spark):
    """Copies at a Jaccard similarity of 5-word shingles of just over 0.8 go, however far their fingerprints are apart."""
    rng = random.Random(4)
    table, far = [], 0
    for i in range(60):
        tokens = prose(rng, 300, 5000).split()
        other = tokens.copy()
        for k in rng.sample(range(4, 300, 8), 6):  # six words of 300, 30 of 296 shingles: 266 / 326
            other[k] = f"changed{i}x{k}"
        table += [(2 * i, " ".join(tokens)), (2 * i + 1, " ".join(other))]
        a, b = (set(zip(*[t[k:] for k in range(5)], strict=False)) for t in (tokens, other))
        assert 0.8 <= len(a & b) / len(a | b) < 0.83
        far += (simhash.fingerprint(table[-1][1]) ^ simhash.fingerprint(table[-2][1])).bit_count() > 4
    loose = table[0][1].split()
    for k in range(2, 300, 20):  # below: stays
        loose[k] = f"loose{k}"
    table.append((1000, " ".join(loose)))
    kept = {r.doc_id for r in corpus_pipeline.near_dedup(spark, spark.createDataFrame(table, "doc_id long, text string"), "").collect()}
    assert far > 30 and kept == {2 * i for i in range(60)} | {1000}


def test_crowded_bucket_gives_the_middle(spark):
    """A group of copies of one text, each changed elsewhere, holds together by that text."""
    rng = np.random.default_rng(1)
    middle = int(rng.integers(-(2**63), 2**63))
    fps = [middle] + [middle ^ sum((1 << int(k)) - (1 << 64 if k == 63 else 0) for k in rng.choice(64, 7, False)) for _ in range(400)]
    shared = spark.createDataFrame([(1, i, fp, 100, len(fps)) for i, fp in enumerate(fps)], "part long, node long, fp long, n int, m long")
    assert {(r.a, r.b) for r in neartexts.candidates(shared).collect()} == {(0, i) for i in range(1, 401)}


def components(n, pairs):
    at = list(range(n))
    for a, b in pairs:
        low, high = sorted((at[a], at[b]))
        at = [low if x == high else x for x in at]
    return at


@pytest.mark.parametrize("small", [1, 8])
def test_crowded_buckets_of_several_groups_lose_no_link(spark, monkeypatch, small):
    """Texts around common passages, some of them copies with changes: groups as brute force over all pairs has them,
    also where every bucket counts as crowded, so that only the middles and the prefixes are left to find links."""
    monkeypatch.setattr(neartexts, "SMALL", small)
    rng = random.Random(11)
    passage = prose(rng, 150, 5000).split()
    texts = []
    for i in range(40):
        base = passage + prose(rng, rng.choice([18, 25, 40, 120]), 5000).split() if i % 4 else prose(rng, 120, 5000).split()
        for _ in range(rng.choice([1, 2, 6])):
            other = base.copy()
            for k in rng.sample(range(len(other)), rng.choice([0, 1, 2, 3, 4])):
                other[k] = prose(rng, 1, 5000)
            texts.append(other)
    sets = [set(zip(*[t[k:] for k in range(5)], strict=False)) for t in texts]
    near = [(i, j) for i in range(len(sets)) for j in range(i) if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])]
    assert len(near) > 60
    table = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "doc_id long, text string")
    kept = {r.doc_id for r in corpus_pipeline.near_dedup(spark, table, "").collect()}
    assert kept == set(components(len(texts), near))


def test_prefixes_find_every_pair(spark):
    """All pairs of 0.8 and above across components, from sets that share much."""
    rng = random.Random(12)
    sets = []
    for _ in range(60):
        base = rng.sample(range(400), rng.choice([1, 3, 9, 40, 90]))
        sets += [sorted(set(base) ^ set(rng.sample(range(400), rng.choice([0, 1, 2, 8])))) for _ in range(4)]
    sets = [x for x in sets if x]
    rows = [(i, i // 3, np.array(x, "<i8").tobytes()) for i, x in enumerate(sets)]
    got = {(r.a, r.b) for r in neartexts.prefix_pairs(spark.createDataFrame(rows, "node long, component long, shingles binary")).collect()}
    alike = lambda x, y: len(set(x) & set(y)) / len(set(x) | set(y)) >= 0.8
    want = {(i, j) for j in range(len(sets)) for i in range(j) if i // 3 != j // 3 and alike(sets[i], sets[j])}
    assert len(want) > 40 and want <= got


def lines_left(spark, texts):
    table = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    return {r.doc_id: r.text.split("\n") for r in corpus_pipeline.line_dedup(spark, table, "").collect()}


def test_line_dedup_finds_every_template(spark):
    """A second family under the same leading tokens, and one whose field is the first word."""
    rng = random.Random(7)
    name = lambda i: "".join(rng.choice("abcdefghij") for _ in range(8)) + "xyzuvwklmnop"[i]
    texts = []
    for i in range(12):
        texts.append("\n".join([
            "read more on our site about the weather in town",
            f"read more on the page of {name(i)} or call us",
            f"{name(i)} wrote this story for our readers at home",
            f"own {' '.join(name(i) for _ in range(9))}",
        ]))
    left = lines_left(spark, [*texts, texts[0]])
    assert left[0] == texts[0].split("\n") == left[12] and all(left[i] == texts[i].split("\n")[3:] for i in range(1, 12))


def test_line_dedup_asks_fewer_texts_of_longer_lines(spark):
    rng = random.Random(8)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(9))
    shared = {n: " ".join(word() for _ in range(n)) for n in (6, 10, 30, 60)}
    enough = {6: 5, 10: 4, 30: 3, 60: 2}
    for fewer in (0, 1):
        texts = ["\n".join([word(), *(shared[n] for n in shared if i < enough[n] - fewer)]) for i in range(5)]
        left = lines_left(spark, texts)
        for i in range(5):
            assert left[i] == (texts[i].split("\n") if fewer or not i else texts[i].split("\n")[:1])


def test_language_stage_rejects_what_the_model_never_learned(spark):
    """Foreign scripts and noise go; documents of the learned languages stay."""
    table = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rng = random.Random(3)
    noise = " ".join("".join(rng.choice("bcdfghjklmnpqrstvwxz") for _ in range(rng.randint(2, 9))) for _ in range(300))
    odd = [
        "Это простой текст на русском языке о погоде и о городе, где мы живём. " * 20, noise,
        "".join(chr(0x4E00 + rng.randrange(3000)) for _ in range(2000)),
    ]
    extra = spark.createDataFrame([(10**7 + i, t) for i, t in enumerate(odd)], "doc_id long, text string")
    kept = {r.doc_id for r in corpus_pipeline.language(spark, table.unionByName(extra, allowMissingColumns=True), "").select("doc_id").collect()}
    known = {r.doc_id for r in table.where(F.col("text").rlike(r"\p{L}") & (F.col("n_chars") > 40)).select("doc_id").collect()}
    assert max(kept) < 10**7 and len(known - kept) <= 0.002 * len(known)


def test_near_dedup_finds_near_fingerprints(spark, monkeypatch):
    """Texts with near SimHash fingerprints are candidates by themselves, whatever the parts say."""
    rng = random.Random(3)
    texts = []
    for _ in range(3):
        base = prose_of(rng, 900)
        texts += [base, [*base[:-1], "other"], [*base[:450], "new", *base[451:]]]
    table = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "doc_id long, text string")
    assert {r.component_id for r in simhash.near_duplicates(table).collect()} == {0, 3, 6}
    whole = neartexts.candidates
    monkeypatch.setattr(neartexts, "candidates", lambda *a, **k: whole(*a, **k).limit(0))
    assert {r.doc_id for r in corpus_pipeline.near_dedup(spark, table, "").collect()} == {0, 3, 6}


def prose_of(rng, n):
    return ["".join(rng.choice("abcdefghij") for _ in range(7)) for _ in range(n)]
