"""The ten operators against brute force, on hostile rows, and on empty tables."""

import hashlib
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from framewise.llm import langid, lattice, licenses, lines, mixing, packing, quality, simhash, suffixes, warc

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
ODD = ", ".join(f"`{c}` string" for c in ("_row", "row", "size", "_size", "_n", "_part", "_dropped", "_lines", "fp", "key", "line", "lang_pred", "score", "_text", "a", "word"))
WORDS = re.compile(r"[^\x20\x09-\x0D]+")


def prose(rng, n, vocabulary=400):
    return " ".join(f"{rng.choice('abcdefgh')}{rng.randrange(vocabulary)}" for _ in range(n))


@pytest.fixture(scope="module")
def rows():
    """Hostile documents: nulls everywhere, empty, wordless and very long texts, copies, near copies, repeated rows."""
    rng = random.Random(5)
    base = [prose(rng, rng.randint(60, 200)) for _ in range(12)]
    out = []
    for i, t in enumerate(base):
        out.append((i, t, ["en", "de", None][i % 3], ["s1", "s2", None][i % 3], len(t)))
    long_text = prose(rng, 30_000)
    out += [
        (20, base[0], "en", "s1", None), (21, base[0], "en", "s1", None), (22, base[1] + " one more", "de", "s2", 5),
        (23, None, "en", "s1", None), (24, "", "en", None, 0), (25, " \n\t ", None, None, 4), (26, "12 34 !!", "en", "s1", 8),
        (27, long_text, "en", "s3", len(long_text)), (28, "short", "en", "s1", 5), (28, "short", "en", "s1", 5),
        (None, base[2], "en", "s1", 1), (30, "Released under the MIT License.\nfoo 12 bar x", "en", "s1", 1),
    ]
    out += [(40 + i, f"Posted by user {i} at noon today\n{prose(rng, 30)}", "en", "s1", 1) for i in range(8)]
    return out


@pytest.fixture(scope="module")
def docs(spark, rows):
    """The same rows with extra columns whose names operators might use themselves."""
    df = spark.createDataFrame(rows, SCHEMA)
    for c in [x.split("`")[1] for x in ODD.split(", ")]:
        df = df.withColumn(c, F.lit("x"))
    return df.repartition(5)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA + ", " + ODD)


def spark_rows(like, texts):
    return like.sparkSession.createDataFrame(list(enumerate(texts)), "doc_id long, text string")


def words(t):
    return WORDS.findall(t or "")


# 1


def test_licenses(docs, empty, rows):
    found = {(r.doc_id, r.license_id): r for r in licenses.scan_licenses(docs).collect()}
    assert set(found) == {(30, "mit-line")}
    assert found[30, "mit-line"].first_word == 0 and found[30, "mit-line"].containment == 1
    assert licenses.scan_licenses(empty).count() == 0
    assert licenses.collision_probability(0.8) > 0.99


def test_licenses_find_long_templates_with_edits(spark):
    rng = random.Random(1)
    cases, want = [], set()
    for i, (name, text) in enumerate(sorted(licenses.TEMPLATES.items())):
        tokens = text.split()
        if len(tokens) > 40:
            tokens[len(tokens) // 3] = "changed"
        cases.append((i, prose(rng, 50) + " " + " ".join(tokens) + " " + prose(rng, 50)))
        mine = {m for m, t in licenses.TEMPLATES.items() if contained(t, cases[-1][1]) >= 0.8}
        want |= {(i, m) for m in mine}
    got = {(r.doc_id, r.license_id) for r in licenses.scan_licenses(spark.createDataFrame(cases, "doc_id int, text string")).collect()}
    assert got == want and len(want) >= len(cases)


def contained(template, text):
    grams = lambda s: {tuple(w[i : i + 5]) for w in [re.findall("[a-z0-9]+", s.lower())] for i in range(len(w) - 4)}
    return len(grams(template) & grams(text)) / len(grams(template))


# 2


def test_language(spark, small, docs, empty):
    table = spark.read.parquet(f"{small}/documents.parquet")
    model = langid.train(table)
    found = langid.identify(table, model)
    held = found.where(langid.held_out()).select((F.col("lang") == F.col("lang_pred")).alias("ok"), "score").collect()
    assert np.mean([r.ok for r in held]) > 0.97 and all(0 <= r.score <= 1 for r in held)
    odd = {r.doc_id: r for r in langid.identify(docs, model).collect()}
    assert {odd[i].lang_pred for i in (23, 24, 25, 26)} == {"und"} and odd[23].score == 0
    assert odd[27].lang_pred != "und"
    assert langid.identify(empty, model).count() == 0
    signs = spark_rows(docs, ["½ ² 12", "½a"])
    assert [r.lang_pred == "und" for r in langid.identify(signs, model).orderBy("doc_id").collect()] == [True, False]
    untrained = langid.train(empty)
    assert {r.lang_pred for r in langid.identify(docs, untrained).collect()} == {"und"}


def test_model_is_kernel_ridge_regression():
    """With every text a landmark the weights score like the exact dual solution on sets of n-grams."""
    rng = random.Random(21)
    sounds = {"xa": "abcd", "yb": "defg", "zc": "hijk", "rare": "lmno"}
    label = [k for k in sounds for _ in range(1 if k == "rare" else 18)]
    texts = [" ".join("".join(rng.choice(sounds[k]) for _ in range(rng.randint(2, 7))) for _ in range(rng.randint(5, 40))) for k in label]
    flags = langid.presence(texts)
    for t, row in zip(texts, flags, strict=True):
        grams = {f" {t} "[i : i + n] for n in (1, 2, 3) for i in range(len(t) + 3 - n)}
        assert len(grams) - 3 <= row.sum() <= len(grams)  # buckets are shared now and then
    sizes = flags.sum(axis=1)
    kernel = (flags.astype(int) @ flags.T.astype(int)) / np.sqrt(np.outer(sizes, sizes))
    names = sorted(sounds)
    wanted = np.where(np.array(label)[:, None] == np.array(names)[None], 1.0, -1.0)
    exact = kernel @ np.linalg.solve(kernel + 1e-2 * len(texts) * np.eye(len(texts)), wanted)
    model = langid.fit(np.packbits(flags, axis=1), label, landmarks=len(texts), ridge=1e-2)
    assert model.languages == names and np.abs(model.scores(flags) - exact).max() < 1e-3
    few = langid.fit(np.packbits(flags, axis=1), label, landmarks=2)
    assert few.languages == names and (few.scores(flags).argmax(axis=1) == exact.argmax(axis=1)).mean() > 0.9


def test_training_sample_is_bounded_by_rows(spark):
    rows = [(7, f"text number {'abcdefghij'[i % 10]}", "en", "s", 1) for i in range(500)] + [(i, "un deux trois", "fr", "s", 1) for i in range(8, 12)]
    rows += [(1000 + i, f"word {i}", f"lang{i}", "s", 1) for i in range(40)]
    bits, labels = langid.training_sample(spark.createDataFrame(rows, SCHEMA).repartition(7), per_language=5)
    assert len(bits) == len(labels) and labels.count("en") == 5 and labels.count("fr") == 4 and len(set(labels)) == 42


def test_presence_is_the_same_in_slices(monkeypatch):
    rng = random.Random(2)
    texts = [prose(rng, 500), "", "é" * 40, "x"]
    whole = langid.presence(texts)
    monkeypatch.setattr(langid, "CHUNK_CHARS", 64)
    assert (langid.presence(texts) == whole).all()


# 3


def test_quality_counts(docs, empty, rows):
    got = {(r.doc_id, r.n_words): r for r in quality.quality(docs).collect()}
    assert len(quality.quality(docs).collect()) == len(rows)
    for doc_id, text, *_ in rows:
        w = words(text)
        windows = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
        covered = {i + k for i, g in enumerate(windows) if windows.count(g) > 1 for k in range(3)} if len(w) < 1000 else None
        lines_ = [x for x in (text or "").split("\n") if words(x)]
        r = got[doc_id, len(w)]
        assert r.word_chars == sum(map(len, w)) and r.n_dup_lines == len(lines_) - len(set(lines_))
        assert r.n_symbols == len(re.findall(r"[#*$%&|<>]", text or ""))
        if covered is not None:
            assert r.n_repeat_words == len(covered)
        assert not (r.base_failed and r.kept) and r.base_failed == (len(w) < 50 or 100 * r.n_repeat_words > 50 * len(w))
    assert quality.quality(empty).count() == 0


def test_quality_of_repeats(spark):
    text = "a b c a b c x y z " + " ".join(f"w{i}" for i in range(60)) + " a b c"
    r = quality.quality(spark.createDataFrame([(1, text, "en", "s")], "doc_id int, text string, lang string, source string")).first()
    assert r.n_repeat_words == 9


def measured(spark, rows):
    """Shares of given (lang, source, word length, symbols) in texts of 100 words on 4 lines."""
    base = [(i, lang, source, 100, 100 * size, symbols, 4, 0, 0) for i, (lang, source, size, symbols) in enumerate(rows)]
    names = "doc_id long, lang string, source string, n_words long, word_chars long, n_symbols long, n_lines long, n_dup_lines long, n_repeat_words long"
    return quality.with_shares(spark.createDataFrame(base, names))


def test_fences_follow_the_group_and_not_its_junk(spark):
    """A source of its own kind has its own fences; a small one its parent's; junk does not widen a fence."""
    rng = random.Random(6)
    plain = [("en", "plain", rng.choice([5, 5, 5, 6, 4]), 0) for _ in range(800)]
    code = [("en", "code", rng.choice([7, 8, 9]), rng.randint(30, 70)) for _ in range(400)]
    limits = {r.source: r for r in quality.adaptive_fences(measured(spark, plain + code)).collect()}
    assert limits["code"].high_symbol_share > 0.7 and limits["code"].low_mean_word_chars > 2 and limits["code"].high_mean_word_chars > 9
    assert limits["plain"].high_mean_word_chars < limits["code"].high_mean_word_chars
    only = [("en", f"s{i % 3}", 5, 0) for i in range(900)] + [("en", "bad", 5, 0) for _ in range(60)] + [("en", "bad", 5, 250) for _ in range(30)] + [("en", "tiny", 5, 200), ("en", "tiny", 5, 0)]
    limits = {r.source: r for r in quality.adaptive_fences(measured(spark, only)).collect()}
    assert limits["bad"].high_symbol_share == 0 and limits["tiny"].high_symbol_share == 0
    copies = [("en", "plain", rng.choice([4, 5, 6]), 0) for _ in range(300)] + [("en", "copies", 5, 0) for _ in range(150)] + [("en", "copies", 6, 0) for _ in range(5)]
    limits = {r.source: r for r in quality.adaptive_fences(measured(spark, copies)).collect()}
    assert limits["copies"].high_mean_word_chars > 6 and limits["copies"].low_mean_word_chars < 4


def test_quality_judges_every_group(spark):
    """Junk of a source with one document goes; clean documents of it stay."""
    rng = random.Random(8)
    clean = [(i, prose(rng, rng.randint(80, 120)), "en", f"s{i % 4}", 1) for i in range(200)]
    junk = [(1000, " ".join(f"w{k}###" for k in range(100)), "en", "rare", 1), (1001, prose(rng, 100), "en", "rarer", 1)]
    kept = {r.doc_id: r.kept for r in quality.quality(spark.createDataFrame(clean + junk, SCHEMA)).collect()}
    assert not kept.pop(1000) and all(kept.values())


# 4


def test_warc_round_trip(spark, empty):
    same = "<p>" + "x" * 200 + "</p>"
    pages = [(1, "u1", same), (2, "u2", "tiny"), (3, "u\r\n3", same), (4, None, None), (5, "u5", "tiny"), (6, "ü", "é" * 500_000), (7, "u7", same), (None, "n", same), (8, "u8", ""), (1, "u1", same)]
    df = spark.createDataFrame(pages, "page_id long, url string, html string").withColumn("payload_digest", F.lit("clash")).repartition(3)
    index, folder = warc.archive_pages(df, frame_bytes=1000, bundle_bytes=2000)
    read = warc.read_records(index.orderBy(F.rand(3)), folder, payloads=True).collect()
    assert len(read) == len(pages)
    for r in read:
        html = next(h for p, _, h in pages if p == r.page_id) or ""
        data = html.encode()
        assert r.payload_bytes == len(data) and r.payload_digest == hashlib.sha256(data).hexdigest()
        assert (r.record_type, r.refers_to) == (("revisit", 1) if r.page_id in (3, 7) else ("response", None))
        assert bytes(r.payload) == (data if r.record_type == "response" else b"")
    index, folder = warc.archive_pages(spark.createDataFrame([], "page_id long, url string, html string"))
    assert warc.read_records(index, folder).count() == 0


def test_warc_bundles_follow_the_format(spark, tmp_path):
    """Read as any reader would: frame after frame, record after record, with the headers the format asks for."""
    import zstandard

    same = "x" * 300
    pages = [(1, "http://a/", same), (2, "http://b/", same), (2, "http://b/", "other " * 50), (None, None, None), (3, "http://c/", same)]
    df = spark.createDataFrame(pages, "page_id long, url string, html string").repartition(2)
    warc.archive_pages(df, folder=f"file://{tmp_path}/w", frame_bytes=400)
    ids, kinds, bodies = [], [], 0
    for bundle in sorted((tmp_path / "w").glob("*.zst")):
        data = zstandard.ZstdDecompressor().stream_reader(bundle.read_bytes(), read_across_frames=True).read()
        records = []
        while data:
            head, _, rest = data.partition(b"\r\n\r\n")
            version, *fields = head.decode().split("\r\n")
            headers = dict(x.split(": ", 1) for x in fields)
            size = int(headers["Content-Length"])
            assert version == "WARC/1.1" and {"WARC-Record-ID", "WARC-Date", "WARC-Type", "Content-Length"} <= set(headers)
            assert re.fullmatch(r"\d{4}-\d\d-\d\dT\d\d:\d\d:\d\dZ", headers["WARC-Date"]) and re.fullmatch(r"<urn:uuid:[0-9a-f-]{36}>", headers["WARC-Record-ID"])
            assert rest[size : size + 4] == b"\r\n\r\n"
            records.append(headers)
            bodies += size
            data = rest[size + 4 :]
        assert records[0]["WARC-Type"] == "warcinfo" and records[0]["WARC-Filename"] == bundle.name
        assert all(r["WARC-Refers-To-Target-URI"] == "http://a/" and r["X-Refers-To-Page"] == "1" and "WARC-Profile" in r for r in records if r["WARC-Type"] == "revisit")
        ids += [r["WARC-Record-ID"] for r in records]
        kinds += [r["WARC-Type"] for r in records[1:]]
    assert len(set(ids)) == len(ids) and sorted(kinds) == ["response"] * 3 + ["revisit"] * 2


# 5


def covered_bytes(texts, length):
    seen = {}
    for i, t in enumerate(texts):
        for s in range(len(t) - length + 1):
            seen.setdefault(t[s : s + length], []).append((i, s))
    marks = [np.zeros(len(t), bool) for t in texts]
    for places in seen.values():
        if len(places) > 1:
            for i, s in places:
                marks[i][s : s + length] = True
    return marks


@pytest.mark.parametrize("hot", [4096, 2])
def test_suffix_dedup(spark, hot):
    rng = random.Random(hot)
    pool = ["".join(rng.choice("abc") for _ in range(rng.randint(5, 60))) for _ in range(10)]
    texts = ["".join(rng.choice(pool) if rng.random() < 0.6 else "".join(rng.choice("abcdé") for _ in range(rng.randint(1, 30))) for _ in range(rng.randint(0, 8))) for _ in range(40)]
    texts += ["a" * 150, "ab" * 60, None, "", texts[0]]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("text_key", F.lit("clash")).withColumn("b", F.lit(1))
    data = [(t or "").encode() for t in texts]
    marks = covered_bytes(data, 32)
    for r in suffixes.without_repeats(df, 32, 8, hot).collect():
        m = marks[r.doc_id]
        assert r.n_bytes == len(m) and bytes(r.kept) == np.frombuffer(data[r.doc_id], np.uint8)[~m].tobytes()
        assert sum(s.e - s.b for s in r.spans) == m.sum() and len(r.spans) == (np.diff(np.concatenate([[0], m.astype(int), [0]])) == 1).sum()


def test_suffix_dedup_on_odd_rows(docs, empty, rows):
    got = suffixes.without_repeats(docs).collect()
    assert len(got) == len(rows) and suffixes.without_repeats(empty).count() == 0
    gone = {r.doc_id for r in got if r.n_bytes and not r.kept}
    assert {20, 21} <= gone


def test_passages_in_two_documents_go_from_the_length_asked_for(spark, tmp_path):
    """Over 50 words each: the query's contract leaves 399 bytes and takes 400; the operator told 256 takes both."""
    rng = random.Random(12)
    sizes, texts = (300, 399, 400, 450), []
    for size in sizes:
        passage = "".join(f"{rng.randrange(10**4):04} " for _ in range(size // 5 + 1))[: size - 1] + "."
        assert len(WORDS.findall(passage)) > 50
        # no byte beside the passage is shared, and characters are fewer than bytes
        texts += [f"é {prose(rng, 90)} <{passage}> {prose(rng, 90)}", f"ü {prose(rng, 90)} ({passage}) {prose(rng, 90)}"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    df.write.parquet(f"{tmp_path}/documents.parquet")
    for r in suffixes.op5_suffix_dedup(spark, str(tmp_path)).collect():
        size = sizes[r.doc_id // 2]
        assert r.n_removed == (size if size >= 400 else 0) and r.n_bytes == len(texts[r.doc_id].encode())
        assert r.kept_bytes == r.n_bytes - r.n_removed and (r.kept_text == texts[r.doc_id]) == (size < 400)
    shorter = suffixes.without_repeats(df, 256, 64).collect()
    assert all([s.e - s.b for s in r.spans] == [sizes[r.doc_id // 2]] for r in shorter) and len(shorter) == len(texts)


def test_groups_stay_whole_across_batches():
    import pyarrow as pa

    rng = np.random.default_rng(4)
    keys = np.sort(rng.integers(0, 40, 900))
    edges = sorted({0, 900, *rng.integers(0, 900, 30).tolist()})
    batches = [pa.RecordBatch.from_arrays([pa.array(keys[i:j])], ["a"]) for i, j in zip(edges, edges[1:], strict=False)]
    for rows in (1, 50, 2000):
        parts = [b.column(0).to_numpy() for b in suffixes.whole_groups(iter(batches), "a", rows)]
        assert np.array_equal(np.concatenate(parts), keys)
        assert all(x[-1] < y[0] for x, y in zip(parts, parts[1:], strict=False)) and all(len(x) >= rows for x in parts[:-1])


def test_anchors_do_not_depend_on_slices():
    rng = random.Random(9)
    text = "".join(rng.choice("abcdef ") for _ in range(30_000)).encode()
    hashes = (suffixes.RollingHash(1, 1 << 16), suffixes.RollingHash(2, 1 << 16))
    whole = suffixes.find_anchors([text], hashes, chunk=1 << 17)
    sliced = suffixes.find_anchors([text], hashes, chunk=2000)
    assert all(np.array_equal(x, y) for x, y in zip(whole, sliced, strict=True))


# 6


def test_mixing(docs, empty, rows):
    got = mixing.mix(docs).collect()
    assert len(got) == len(rows) and mixing.mix(empty).count() == 0
    sizes, targets, taken = {}, {}, {}
    for r in got:
        sizes[r.source] = sizes.get(r.source, 0) + r.size
        taken[r.source] = taken.get(r.source, 0) + r.taken
        targets[r.source] = r.target
        assert 0 <= r.taken <= 2 * r.size
    total = 1.5 * sum(sizes.values())
    want = fill({s: (w, 2 * sizes[s]) for s, w in zip(sorted(sizes, key=lambda s: (s is None, s or "")), [5, 2, 1, 5, 2, 1], strict=False)}, total)
    for s in sizes:
        assert targets[s] == pytest.approx(want[s]) and abs(taken[s] - targets[s]) <= 1 and targets[s] <= 2 * sizes[s]
    assert sorted(map(repr, mixing.mix(docs).collect())) == sorted(map(repr, got))
    mixed = mixing.mixed_documents(docs)
    assert mixed.columns == docs.columns and mixing.mixed_documents(empty).count() == 0
    # the two equal rows of document 28 are one word each: no more than that apart
    assert abs(sum(len(words(r.text)) for r in mixed.collect()) - sum(taken.values())) <= 2


def fill(sources, total):
    """Clamp and redistribute until nothing is above its cap."""
    fixed = {}
    while True:
        free = {s: w for s, (w, _) in sources.items() if s not in fixed}
        left = total - sum(fixed.values())
        over = [s for s, w in free.items() if left * w / sum(free.values()) > sources[s][1]]
        if not over:
            return fixed | {s: left * w / sum(free.values()) for s, w in free.items()}
        fixed |= {s: sources[s][1] for s in over}


# 7


@pytest.mark.parametrize("block", [2048, 3])
def test_lattice(spark, block):
    rng = np.random.default_rng(1)
    base = rng.standard_normal((15, 32))
    vectors = [(i, [float(x) for x in base[i % 15] + 0.06 * rng.standard_normal(32)]) for i in range(150)]
    vectors += [(200, None), (201, [0.0] * 32), (202, [None] + [1.0] * 31), (203, [float("nan")] * 32), (204, []), (205, [1.0] * 32), (206, [1.0] * 32), (207, [2.0] * 32), (208, [1.0] * 5), (209, [float("inf")] + [1.0] * 31)]
    df = spark.createDataFrame(vectors, "vec_id long, embedding array<double>").withColumn("key", F.lit("clash")).withColumn("n", F.lit(1))
    got = {r.vec_id: r for r in lattice.near_duplicate_vectors(df, block=block).collect()}
    good = [(i, np.array(v)) for i, v in vectors if v and None not in v and np.isfinite(v).all() and any(v)]
    near = {i: {j for j, w in good if j != i and len(v) == len(w) and v @ w / np.linalg.norm(v) / np.linalg.norm(w) >= 0.9} for i, v in good}
    wanted = sum(map(len, near.values()))
    assert sum(r.n_links for r in got.values()) >= 0.97 * wanted
    for i in (200, 201, 202, 203, 204, 208, 209):
        assert got[i].n_links == 0 and got[i].component_id == i and got[i].kept
    assert got[207].n_links == 2 and got[207].component_id == 205
    assert all(got[i].n_links <= len(near.get(i, ())) for i in got)
    assert lattice.near_duplicate_vectors(df.where("vec_id < 0")).count() == 0


def brute_vectors(rows):
    """(vec_id, n_links, component_id, kept) of every row, sorted."""
    good = [i for i, (_, v) in enumerate(rows) if v and None not in v and np.isfinite(v).all() and any(v)]
    unit = {}
    for i in good:
        w = np.array(rows[i][1]) / np.abs(rows[i][1]).max()
        unit[i] = w / np.linalg.norm(w)
    pairs = [(i, j) for i in good for j in good if j < i and len(unit[i]) == len(unit[j]) and unit[i] @ unit[j] >= 0.9]
    label = component_of(len(rows), pairs)
    least = {}
    for (vec_id, _), k in zip(rows, label, strict=True):
        if vec_id is not None:
            least[k] = min(least.get(k, vec_id), vec_id)
    links = [sum(i in p for p in pairs) for i in range(len(rows))]
    return sorted((repr(v), n, repr(least.get(k)), v == least.get(k)) for (v, _), n, k in zip(rows, links, label, strict=True))


def test_lattice_tells_rows_apart_by_vector(spark):
    """Shared, null and clashing vec_ids, and vectors whose squares run over or under."""
    rows = [(5, [1.0, 0.0]), (5, [0.0, 1.0]), (6, [1.0, 0.01]), (7, [0.01, 1.0]), (None, [1.0, 0.005]), (None, [-1.0, 0.0]), (None, None), (8, None), (8, None)]
    rows += [(20, [1e300, 1e300, 0.0]), (21, [1e-320, 1.1e-320, 0.0]), (22, [1e308, 1e308, 1e300]), (22, [1e308, 1e308, 1e300]), (23, [5e-324, 0.0, 0.0]), (None, [0.0, 0.0, -1e308])]
    got = lattice.near_duplicate_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3)).collect()
    assert sorted((repr(r.vec_id), r.n_links, repr(r.component_id), r.kept) for r in got) == brute_vectors(rows)


def test_lattice_holds_few_rows_of_a_crowded_cell():
    """Every row meets every member of its block once, whatever is held at once."""
    rng = np.random.default_rng(4)
    rows = [(1, t, c, 0, k < m, 1000 * c + k) for t in range(2) for c, (m, n) in enumerate([(3, 500), (0, 40), (1, 1), (120, 130), (5, 9)]) for k in range(n)]
    columns = list(zip(*rows, strict=True))
    whole = pa.RecordBatch.from_arrays([*(pa.array(columns[k], pa.int64()) for k in range(4)), pa.array(columns[4]), pa.array(columns[5], pa.int64())], ["dims", "tab", "cell", "block", "sits", "node"])
    cuts = [0, *sorted(rng.integers(0, len(rows), 12)), len(rows)]
    wanted = sorted((t, c, b, y) for _, t, c, _, _, b in rows for _, u, d, _, s, y in rows if s and (t, c) == (u, d))
    met, most = [], 0
    for part, again in lattice.whole_blocks((whole.slice(a, b - a) for a, b in zip(cuts, cuts[1:], strict=False)), ["dims", "tab", "cell", "block"], 32):
        most = max(most, part.num_rows)
        held = part.to_pylist()
        met += [(x["tab"], x["cell"], x["node"], y["node"]) for x in held[again:] for y in held if y["sits"] and (x["tab"], x["cell"]) == (y["tab"], y["cell"])]
    assert sorted(met) == wanted and most <= 32 + 2 * 120


def test_refining_a_slice_takes_little_memory():
    import tracemalloc

    rng = np.random.default_rng(8)
    same = rng.integers(97, 123, 700).astype(np.uint8).tobytes()
    gram_hash = suffixes.RollingHash(101, 1 << 20)
    tracemalloc.start()
    owner, _ = suffixes.refine([same] * suffixes.ROWS, np.full(suffixes.ROWS, 300), gram_hash)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert len(owner) == 301 * suffixes.ROWS and peak < 64 << 20


def test_lattice_recall_close_to_the_threshold(spark):
    """Planted pairs at cosine 0.90 to 0.93: at least 0.95 are found, and nothing below 0.9."""
    rng = np.random.default_rng(11)
    a = lattice.units(rng.standard_normal((1500, 64)))
    side = rng.standard_normal((1500, 64))
    side = lattice.units(side - (side * a).sum(axis=1, keepdims=True) * a)
    cosine = rng.uniform(0.9, 0.93, 1500)[:, None]
    b = cosine * a + np.sqrt(1 - cosine**2) * side
    table = [(i, v.tolist()) for i, v in enumerate(np.concatenate([a, b]))]
    got = {r.vec_id: r for r in lattice.near_duplicate_vectors(spark.createDataFrame(table, "vec_id long, embedding array<double>")).collect()}
    everything = lattice.units(np.concatenate([a, b]))
    true = (everything @ everything.T >= 0.9).sum() - len(everything)
    found = sum(r.n_links for r in got.values())
    print(f"recall {found / true:.4f} of {true} links")
    assert 0.95 * true <= found <= true and all(r.component_id in (i, i % 1500) for i, r in got.items())


def test_e8_is_nearest():
    rng = np.random.default_rng(2)
    x = rng.standard_normal((300, 8)) * 2
    found = lattice.nearest_e8(x)
    assert np.allclose(found * 2 % 1, 0) and np.all(((found % 1 == 0).all(1)) | ((found % 1 == 0.5).all(1))) and np.allclose(found.sum(1) % 2, 0)
    gap = ((x - found) ** 2).sum(1)
    assert all((((x - found - v) ** 2).sum(1) >= gap - 1e-9).all() for v in lattice.minimal_vectors())
    assert len(lattice.minimal_vectors()) == 240 and np.allclose((lattice.minimal_vectors() ** 2).sum(1), 2)


# 8


def test_line_dedup(docs, empty):
    out = lines.dedup_lines(docs)
    assert out.columns == docs.columns and out.count() == docs.count() and lines.dedup_lines(empty).count() == 0
    texts = {r.doc_id: r.text for r in out.collect()}
    assert texts[40].startswith("Posted by user 0") and all("Posted by" not in texts[i] for i in range(41, 48))
    assert texts[23] is None and texts[24] == "" and texts[20] == texts[21]


def test_line_dedup_generalises_words(spark):
    names = ["anna", "ben", "carl", "dora", "emil", "fay"]
    table = [(i, f"welcome back to our site dear {n} we hope you like it here a lot\n{' '.join('abcdefghij'[i] * k for k in range(3, 9))}") for i, n in enumerate(names)]
    out = {r.doc_id: r.text for r in lines.dedup_lines(spark.createDataFrame(table, "doc_id long, text string")).collect()}
    assert out[0] == table[0][1] and all(out[i] == table[i][1].split("\n")[1] for i in range(1, 6))


def test_line_dedup_keeps_every_family_of_a_leaf(spark):
    """Three families with equal token counts and leading tokens; one with two fields; one of four tokens; one with its field in front."""
    rng = random.Random(12)
    name = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(9))
    texts = []
    for _ in range(10):
        texts.append("\n".join([
            f"read more about the weather in town by {name()} today",
            f"read more about the games in {name()} with our team",
            f"read more about {name()} and all the other things here",
            f"one {name()} three four five six seven eight nine {name()} eleven twelve thirteen fourteen fifteen sixteen",
            f"call {name()} right now",
            f"{name()} has written this for the readers of our page",
            " ".join(name() for _ in range(10)),
        ]))
    out = {r.doc_id: r.text.split("\n") for r in lines.dedup_lines(spark_rows(spark.range(1), texts)).collect()}
    assert out[0] == texts[0].split("\n") and all(out[i] == texts[i].split("\n")[6:] for i in range(1, 10))


def slow_line_dedup(table):
    """The same rule pair by pair: every two shapes of one token count are compared place by place."""
    from itertools import combinations

    occurrences, shape_texts = [], {}
    for doc_id, text in table:
        for k, line in enumerate((text or "").split("\n")):
            tokens = tuple("<*>" if re.search("[0-9]", w) else w for w in words(line))
            if tokens:
                occurrences.append((doc_id, text, k, tokens))
                shape_texts.setdefault(tokens, {}).setdefault(text, []).append(doc_id)

    def cut(t):
        m = min(len(t), 8)
        return [t[j * len(t) // m : (j + 1) * len(t) // m] for j in range(m)]

    def leaf(a, b):
        g, h = cut(a), cut(b)
        half = len(g) // 2
        return a[:3] == b[:3] or a[-3:] == b[-3:] or g[:half] == h[:half] or g[half:] == h[half:]

    shapes = sorted(shape_texts)
    near = {}
    for a, b in combinations(shapes, 2):
        if len(a) == len(b) >= 4 and leaf(a, b):
            near.setdefault(a, set()).add(b)
            near.setdefault(b, set()).add(a)
    families = [[a] for a in shapes]
    for n in {len(a) for a in near}:
        some = [a for a in near if len(a) == n]
        m = min(n, 8)
        for gap in [{i} for i in range(m)] + ([set(p) for p in combinations(range(8), 2)] if m == 8 else []):
            groups = {}
            for a in some:
                groups.setdefault(tuple(x for i, x in enumerate(cut(a)) if i not in gap), []).append(a)
            families += [g for g in groups.values() if len(g) > 1]
    wide, stays = set(), set()
    for family in families:
        texts = {}
        for a in family:
            for text, ids in shape_texts[a].items():
                texts[text] = min([*ids, *([texts[text]] if text in texts else [])])
        n = len(family[0])
        if len(texts) >= (2 if n > 50 else 3 if n >= 20 else 4 if n >= 8 else 5):
            keeper = min(texts, key=texts.get)
            wide |= set(family)
            stays |= {(a, keeper) for a in family}
    gone = {}
    for doc_id, text, k, tokens in occurrences:
        if tokens in wide and (tokens, text) not in stays:
            gone.setdefault(doc_id, set()).add(k)
    return {d: None if t is None else "\n".join(x for k, x in enumerate(t.split("\n")) if k not in gone.get(d, ())) for d, t in table}


def test_line_dedup_equals_slow_rule(spark):
    rng = random.Random(13)
    word = lambda: rng.choice(["red", "green", "blue", "sun", "moon", "star", "7", "x9"])
    bases = [[word() for _ in range(rng.choice([2, 4, 5, 8, 9, 16, 24, 60]))] for _ in range(25)]
    table = []
    for i in range(60):
        own = []
        for _ in range(rng.randint(0, 6)):
            tokens = list(rng.choice(bases))
            for _ in range(rng.choice([0, 1, 1, 2, 3])):
                tokens[rng.randrange(len(tokens))] = word()
            own.append(("  " if rng.random() < 0.1 else " ").join(tokens))
        table.append((i, None if i == 7 else "\n".join(own)))
    table += [(100, table[0][1]), (101, table[1][1])]
    got = {r.doc_id: r.text for r in lines.dedup_lines(spark.createDataFrame(table, "doc_id long, text string")).collect()}
    want = slow_line_dedup(table)
    assert got == want and sum(got[i] != t for i, t in table) > 20


# 9


def component_of(n, pairs):
    label = list(range(n))
    changed = True
    while changed:
        changed = False
        for a, b in pairs:
            low = min(label[a], label[b])
            if (label[a], label[b]) != (low, low):
                label[a] = label[b] = low
                changed = True
    return label


def test_vantage_trees_are_exact():
    rng = np.random.default_rng(3)
    for trial in range(15):
        n = int(rng.integers(1, 250))
        fps = rng.integers(0, 2**64, max(1, n // 6), dtype=np.uint64)[rng.integers(0, max(1, n // 6), n)]
        for _ in range(trial % 6):
            fps = fps ^ (np.uint64(1) << rng.integers(0, 64, n).astype(np.uint64))
        fps = np.unique(fps)
        d = np.bitwise_count(fps[:, None] ^ fps[None])
        want = component_of(len(fps), np.argwhere(np.triu(d <= 4, 1)).tolist())
        a, b = simhash.vantage_links(fps, np.zeros(len(fps), np.uint64), leaf=int(rng.integers(2, 20)))
        assert component_of(len(fps), list(zip(a.tolist(), b.tolist(), strict=True))) == want


@pytest.mark.parametrize("shard", [200_000, 2])
def test_simhash(docs, empty, rows, shard):
    import xxhash

    def slow(text):
        low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
        w = words(low)
        if not w:
            return 0
        hs = [xxhash.xxh64(" ".join(w[i : i + 4]).encode(), seed=42).intdigest() for i in range(max(1, len(w) - 3))]
        return sum(1 << k for k in range(64) if 2 * sum(h >> k & 1 for h in hs) > len(hs))

    got = simhash.near_duplicates(docs, shard=shard).collect()
    fps = [slow(t) for _, t, *_ in rows]
    pairs = [(i, j) for i in range(len(rows)) for j in range(i) if (fps[i] ^ fps[j]).bit_count() <= 4]
    label = component_of(len(rows), pairs)
    least = {}
    for (doc_id, *_), k in zip(rows, label, strict=True):
        if doc_id is not None:
            least[k] = min(least.get(k, doc_id), doc_id)
    want = sorted((repr(d), f"{f:016x}", least.get(k)) for (d, *_), f, k in zip(rows, fps, label, strict=True))
    assert sorted((repr(r.doc_id), r.fingerprint, r.component_id) for r in got) == want
    assert simhash.near_duplicates(empty).count() == 0


def test_one_of_each_group(docs, empty):
    kept = simhash.one_of_each_group(docs)
    ids = [r.doc_id for r in kept.select("doc_id").collect()]
    assert kept.columns == docs.columns and ids.count(28) == 1 and 0 in ids and 20 not in ids and 21 not in ids
    assert simhash.one_of_each_group(empty).count() == 0


# 10


def test_packing_round_trip(docs, empty, rows):
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(packing.vocabulary_path())
    got = packing.pack(packing.token_pieces(docs)).collect()
    by_doc = {}
    for r in got:
        by_doc.setdefault(r.doc_id, []).append(r)
    for doc_id, text, *_ in rows:
        ids = np.array(tokenizer.encode(text or "", add_special_tokens=False).ids + [0], "<u4")
        want = [(k, s, len(ids[s : s + 2048]), zlib.crc32(ids[s : s + 2048].tobytes())) for k, s in enumerate(range(0, len(ids), 2048))]
        mine = sorted({(r.piece, r.start, r.length, r.ids_crc32) for r in by_doc[doc_id]})
        assert mine == want
    check_sequences([(r.sequence_id, r.offset, r.length) for r in got], 2048)
    assert packing.pack(packing.token_pieces(empty)).count() == 0


def check_sequences(placed, capacity):
    ends = {}
    for s, o, n in sorted(placed):
        assert o == ends.get(s, 0)
        ends[s] = o + n
        assert ends[s] <= capacity
    return len(ends)


def test_plans_are_valid_and_tight():
    for seed in range(200):
        rng = random.Random(seed)
        capacity = rng.choice([10, 20, 50, 2048])
        histogram = {}
        for _ in range(rng.randint(1, 200)):
            k = rng.randint(1, capacity)
            histogram[k] = histogram.get(k, 0) + rng.choice([1, 1, 2, 5])
        plan = packing.plan_packing(dict(histogram), capacity)
        ranks = {}
        for length, first, count, *_ in sorted(plan.runs):
            assert first == ranks.get(length, 0)
            ranks[length] = first + count
        assert ranks == histogram
        placed = [(s + i, o, n) for n, _, c, s, o in plan.runs for i in range(c)]
        assert check_sequences(placed, capacity) == plan.sequences
        assert plan.sequences <= optimal_bound(histogram, capacity) * 1.23 + 1


def fewest(pieces, capacity):
    """Exact number of sequences, by trying every place for every piece."""
    best = [len(pieces)]

    def place(i, rooms):
        if len(rooms) >= best[0]:
            return
        if i == len(pieces):
            best[0] = len(rooms)
            return
        for room in sorted({r for r in rooms if r >= pieces[i]}):
            k = rooms.index(room)
            place(i + 1, rooms[:k] + [room - pieces[i]] + rooms[k + 1 :])
        place(i + 1, [*rooms, capacity - pieces[i]])

    pieces = sorted(pieces, reverse=True)
    if pieces:
        place(0, [])
    return best[0]


def test_reduction_loses_nothing():
    """What is fixed and the best packing of the rest make a best packing of all; sets of three are among them."""
    three = 0
    for seed in range(1500):
        rng = random.Random(seed)
        capacity = rng.choice([10, 20, 60])
        pieces = [rng.randint(max(1, capacity // rng.choice([3, 4, 6])), rng.choice([capacity // 2, capacity])) for _ in range(rng.randint(1, 9))]
        left = {k: pieces.count(k) for k in pieces}
        plan = packing.Plan(capacity)
        packing.reduce_dominated(left, plan)
        rest = [k for k, n in left.items() for _ in range(n)]
        assert plan.reduced + fewest(rest, capacity) == fewest(pieces, capacity), (seed, pieces)
        at = {}
        for n, _, c, s, _ in plan.runs:
            for i in range(c):
                at.setdefault(s + i, []).append(n)
        three += sum(len(x) == 3 for x in at.values())
    assert three > 50


def test_plans_of_small_instances_are_best():
    worse = 0
    for seed in range(400):
        rng = random.Random(seed)
        pieces = [rng.randint(1, 20) for _ in range(rng.randint(1, 10))]
        found, best = packing.plan_packing({k: pieces.count(k) for k in pieces}, 20).sequences, fewest(pieces, 20)
        assert best <= found <= best + 1
        worse += found > best
    assert worse <= 8


def test_other_vocabularies_encode_whole_texts():
    from tokenizers import Tokenizer

    path = packing.vocabulary_path("byte_bpe_50k.json")
    encoder, tokenizer = packing.WordEncoder(path), Tokenizer.from_file(path)
    assert packing.WordEncoder(packing.vocabulary_path()).by_piece and not encoder.by_piece
    for text in ("Hello  World, it's 12 o'clock\n\nNow", "ÀÉ ß", ""):
        assert next(encoder.encode([text], 0)).tolist() == [*tokenizer.encode(text, add_special_tokens=False).ids, 0]


def optimal_bound(histogram, capacity):
    big = sum(n for k, n in histogram.items() if 2 * k > capacity)
    return max(big, -(-sum(k * n for k, n in histogram.items()) // capacity))


def test_encoder_equals_tokenizer():
    encoder = packing.WordEncoder(packing.vocabulary_path())
    rng = random.Random(1)
    letters = [chr(i) for i in range(256)] + ["'s", "'re", "<|endoftext|>", "<|", "É", "ß", " ", "\n", "Σ", "İ", "中", "12", "½"]
    for _ in range(1500):
        text = "".join(rng.choice(letters) for _ in range(rng.randint(0, 40)))
        want = encoder.tokenizer.encode(text, add_special_tokens=False).ids
        assert next(encoder.encode([text], 0)).tolist() == [*want, 0]


def test_packing_table_of_pieces_is_bounded_in_characters_and_ids_stay():
    """The table kept every long piece up to 600,000 of them; the common word stays through each clearing."""
    from random import Random

    draw = Random(5)
    encoder = packing.WordEncoder(packing.vocabulary_path())
    for _ in range(8):
        texts = [f"the {''.join(draw.choices('abcdefgh', k=1000))} 12²3 the" for _ in range(800)]
        for text, found in zip(texts, encoder.encode(texts, 0), strict=True):
            if text is texts[0]:
                assert found[:-1].tolist() == encoder.tokenizer.encode(text, add_special_tokens=False).ids
    assert sum(map(len, encoder)) <= packing.CACHE_CHARS + 800 * 1000 + 10
    assert encoder.uses.argmax() == encoder["the"] and len(encoder.ends) == len(encoder) + 1


def test_a_piece_is_looked_up_once_and_learned_on_its_own():
    """New pieces went through two sets and the whole tokenizer, which cost op10 its budget."""
    encoder = packing.WordEncoder(packing.vocabulary_path())
    whole = encoder.tokenizer

    class ModelOnly:
        model = whole.model

        def encode(self, *_, **__):
            raise AssertionError("a Latin-1 text went to the whole tokenizer")

    encoder.tokenizer = ModelOnly()
    every = "".join(map(chr, range(256)))
    texts = [every, " ".join(every), "naïve ÀÉß it's 12²½ \x00\x7f\x80\xad a\xa0b", "the the unheardofword"]
    for text, found in zip(texts, encoder.encode(texts, 0), strict=True):
        assert found[:-1].tolist() == whole.encode(text, add_special_tokens=False).ids
    assert not encoder.fresh and len(encoder.ends) == len(encoder) + 1
