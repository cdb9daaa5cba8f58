"""Examples with known results, properties and plans of the frame methods."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from framewise.functions import geometry, pyramid
from framewise.operators import baselines, cuts, features, measures, relate, scenetree, search
from framewise.operators.scenetree import TreeParams
from framewise.sources import tables

SIGN = "struct<r:int,g:int,b:int>"


def test_sizes():
    want = {1: (1, 2), 5: (3, 8), 13: (9, 20), 29: (21, 44), 61: (45, 92), 125: (93, 188), 253: (189, 380)}
    for size, (lo, hi) in want.items():
        assert {geometry.nearest_size(n) for n in range(lo, hi + 1)} == {size}
    assert geometry.nearest_size(16) == 13 and geometry.nearest_size(16, "ceiling") == 29


def test_layouts():
    e, x = geometry.estimate(120, 160), geometry.layout(120, 160)
    assert (e.w, e.L, e.h, e.b) == (16, 368, 104, 128) and (x.w, x.L, x.h, x.b) == (13, 253, 125, 125)
    for rows, cols, want in ((9, 12, (1, 29, 5, 13)), (24, 32, (5, 61, 29, 29))):
        x = geometry.layout(rows, cols)
        assert (x.w, x.L, x.h, x.b) == want
    assert geometry.estimate(20, 7).w == 1


@pytest.mark.parametrize("fit", ["nearest", "crop"])
def test_positions_stay_apart(fit):
    band = {p for line in geometry.band_positions(24, 32, fit) for p in line}
    area = {p for line in geometry.object_positions(24, 32, fit) for p in line}
    assert not band & area and max(band | area) < 24 * 32 and min(band | area) >= 0


def test_weights():
    w, total = pyramid.weights(29)
    assert w[:15] == [1, 5, 13, 30, 54, 90, 139, 215, 302, 395, 487, 570, 643, 695, 722] and w == w[::-1] and sum(w) == total == 8000
    with pytest.raises(ValueError):
        pyramid.weights(30)


def frame_table(spark, rows, cols, n=4, seed=1):
    rng = random.Random(seed)
    data = [(1, k, [rng.randrange(1 << 24) for _ in range(rows * cols)]) for k in range(n)] + [(1, 98, [(7 << 16) + (8 << 8) + 9] * rows * cols), (1, 99, None)]
    return spark.createDataFrame(data, "video_id long, frame_no int, pix array<int>")


@pytest.mark.parametrize("kernel", [(1, 5, 8, 5, 1), (1, 4, 6, 4, 1), (1, 1, 1, 1, 1)])
def test_engines_agree(spark, kernel):
    frames = frame_table(spark, 24, 32)
    a, b = (pyramid.reduce_frames(frames, 24, 32, engine=e, kernel=kernel).orderBy("frame_no").collect() for e in ("native", "arrow"))
    assert a == b and len(a) == 5  # the frame without pixels is gone
    assert tuple(a[-1].ba) == tuple(a[-1].oa) == (7, 8, 9)
    level = pyramid.reduce_frames(frames, 24, 32, engine="arrow", kernel=kernel, round_at="level").orderBy("frame_no").collect()
    assert all(abs(x.ba[k] - y.ba[k]) <= 3 for x, y in zip(a, level, strict=True) for k in range(3))


def strips(spark, lines):
    """lines: list of lists of grey levels, one video."""
    data = [(1, i + 1, [(v, v, v) for v in line], (sum(line) // len(line),) * 3, (0, 0, 0)) for i, line in enumerate(lines)]
    return spark.createDataFrame(data, f"video_id long, frame_no int, sig array<{SIGN}>, ba {SIGN}, oa {SIGN}")


def longest_common_run(a, b, tol=25):
    best = 0
    table = np.zeros((len(a) + 1, len(b) + 1), int)
    for i, x in enumerate(a):
        for j, y in enumerate(b):
            if abs(x - y) <= tol:
                table[i + 1, j + 1] = table[i, j] + 1
                best = max(best, table[i + 1, j + 1])
    return best


def test_shift_score(spark):
    rng = random.Random(4)
    base = [rng.randrange(256) for _ in range(29)]
    lines = [base, base[3:] + [rng.randrange(256) for _ in range(3)], [rng.randrange(256) for _ in range(29)], [9] * 29, [9] * 29]
    for engine in ("native", "arrow"):
        got = cuts.detect_cuts(strips(spark, lines), cuts.CutParams(stages=(3,)), engine).orderBy("frame_no").collect()
        assert [r.score for r in got] == [longest_common_run(a, b) for a, b in zip(lines, lines[1:], strict=False)]
        assert [r.is_cut for r in got] == [False, True, True, False]


def test_gap_bounds(spark):
    """25 levels pass a tolerance of ten percent, 26 do not."""
    got = cuts.detect_cuts(strips(spark, [[100] * 29, [125] * 29, [151] * 29]), cuts.CutParams(sign_tol=10, stages=(1,))).orderBy("frame_no").collect()
    assert [r.is_cut for r in got] == [False, True]


def test_sign_reject(spark):
    got = cuts.detect_cuts(strips(spark, [[0] * 29, [200] * 29]), cuts.CutParams(sign_reject=50)).first()
    assert got.is_cut and got.stage == 1


def test_partitions_do_not_matter(spark, small):
    frames = tables.strip_frames(spark, small)
    want = sorted(map(tuple, cuts.detect_cuts(frames).collect()))
    for n in (1, 4, 17):
        assert sorted(map(tuple, cuts.detect_cuts(frames.repartition(n)).collect())) == want
    shots = cuts.shots_of(cuts.segment(frames))
    n_cuts = sum(r[3] for r in want)
    assert shots.count() == n_cuts + frames.select("video_id").distinct().count()
    assert shots.agg(F.sum("n_frames")).first()[0] == frames.count()


def test_representative(spark):
    signs = [(219, 152, 142)] * 6 + [(226, 164, 172)] * 2 + [(213, 149, 134)] * 4 + [(200, 137, 123)] * 2 + [(228, 160, 149)] * 6
    frames = spark.createDataFrame([(5, 5, i + 1, s) for i, s in enumerate(signs)], f"video_id long, shot_no int, frame_no int, ba {SIGN}")
    for rule in ("run", "count"):
        r = scenetree.shot_representative(frames, rule).first()
        assert (r.rep_frame, r.strength) == (1, 6)


def paths_of(spark, labels, params):
    """Paths for shots that relate exactly if their labels are equal."""
    nearest = {"skip_adjacent": 2, "include_adjacent": 1}[params.look_back]
    links = []
    for i in range(3, len(labels) + 1):
        hits = [j for j in range(1, i - nearest + 1) if labels[j - 1] == labels[i - 1]]
        links.append((1, i, max(hits) if hits else None))
    sizes = spark.createDataFrame([(1, len(labels))], "video_id long, n int")
    table = spark.createDataFrame(links, "video_id long, idx int, link int")
    return {r.idx: list(r.path) for r in scenetree.grow_tree(sizes, table, params).collect()}


def children_of(paths):
    out = {}
    for path in paths.values():
        for low, up in zip(path, path[1:], strict=False):
            out.setdefault(up, set()).add(low)
    return out


def test_ten_shot_tree(spark):
    include = children_of(paths_of(spark, "ABABCACDDD", TreeParams(look_back="include_adjacent")))
    assert include == {11: {1, 2, 3, 4}, 12: {5, 6, 7}, 13: {11, 12}, 14: {8, 9, 10}, 15: {13, 14}}
    skip = children_of(paths_of(spark, "ABABCACDDD", TreeParams()))
    assert skip == {11: {1, 2, 3, 4}, 12: {5, 6, 7}, 13: {11, 12}, 14: {8}, 15: {9, 10}, 16: {14, 15}, 17: {13, 16}}


def test_tree_that_is_not_contiguous(spark):
    got = paths_of(spark, "ABABCDCEFEA", TreeParams())
    want = {**{k: [k, 12, 19, 20] for k in range(1, 5)}, 5: [5, 13, 15, 20], 6: [6, 14, 15, 20], 7: [7, 14, 15, 20], 8: [8, 16, 18, 19, 20], 9: [9, 17, 18, 19, 20], 10: [10, 17, 18, 19, 20], 11: [11, 18, 19, 20]}
    assert got == want


def test_small_trees(spark):
    assert paths_of(spark, "A", TreeParams()) == {1: [1, 2]} and paths_of(spark, "AB", TreeParams()) == {1: [1, 3], 2: [2, 3]}


class Pointers:
    """The same growth with parent pointers, plain and slow."""

    def __init__(self, labels, nearest):
        n = len(labels)
        self.parent, self.fresh = {}, n + 1
        for i in range(3, n + 1):
            hits = [j for j in range(1, i - nearest + 1) if labels[j - 1] == labels[i - 1]]
            if not hits:
                self.parent[i] = self.new()
                continue
            j = max(hits)
            up_p, up_q = self.chain(i - 1)[1:], self.chain(j)[1:]
            shared = [v for v in up_p if v in up_q]
            if not up_p and not up_q:
                node = self.new()
                for k in range(j, i + 1):
                    self.parent[k] = node
            elif shared:
                self.parent[i] = shared[0]
            else:
                a, b = self.chain(i - 1)[-1], self.chain(j)[-1]
                self.parent[i] = a
                node = self.new()
                self.parent[a] = self.parent[b] = node
        root = self.new()
        for k in [*range(1, n + 1), *range(n + 1, root)]:
            self.parent.setdefault(k, root)

    def new(self):
        self.fresh += 1
        return self.fresh - 1

    def chain(self, k):
        out = [k]
        while out[-1] in self.parent:
            out.append(self.parent[out[-1]])
        return out


def test_trees_equal_pointer_trees(spark):
    rng = random.Random(7)
    sizes, links, want = [], {"skip_adjacent": [], "include_adjacent": []}, {}
    for v in range(150):
        labels = [rng.randrange(rng.randint(1, 8)) for _ in range(rng.randint(1, 18))]
        sizes.append((v, len(labels)))
        for back, nearest in (("skip_adjacent", 2), ("include_adjacent", 1)):
            tree = Pointers(labels, nearest)
            for k in range(1, len(labels) + 1):
                want[back, v, k] = tree.chain(k)
            for i in range(3, len(labels) + 1):
                hits = [j for j in range(1, i - nearest + 1) if labels[j - 1] == labels[i - 1]]
                links[back].append((v, i, max(hits) if hits else None))
    table = spark.createDataFrame(sizes, "video_id long, n int")
    for back, rows in links.items():
        got = scenetree.grow_tree(table, spark.createDataFrame(rows, "video_id long, idx int, link int"), TreeParams(look_back=back)).collect()
        assert all(list(r.path) == want[back, r.video_id, r.idx] for r in got) and len(got) == sum(n for _, n in sizes)


def test_names_and_levels(spark, small):
    frames = tables.conversation_frames(spark, small)
    paths, nodes = scenetree.scene_paths(frames), {(r.video_id, r.node_id): r for r in scenetree.scene_nodes(frames).collect()}
    for r in paths.collect():
        assert nodes[r.video_id, r.path[-1]].parent_id is None
        for low, up in zip(r.path, r.path[1:], strict=False):
            assert nodes[r.video_id, low].parent_id == up
        for k, node in enumerate(r.path):
            if nodes[r.video_id, node].name_shot == r.idx:
                assert nodes[r.video_id, node].level == k


def test_relation_wraps(spark):
    one, many = [(0, 0, 0)], [(200, 200, 200)] * 49 + [(5, 5, 5)]
    df = spark.createDataFrame([(one, many)], f"a array<{SIGN}>, b array<{SIGN}>")
    r = df.select(relate.related(F.col("a"), F.col("b")).alias("ab"), relate.related(F.col("b"), F.col("a")).alias("ba"), relate.related(F.col("a"), F.col("b"), symmetric=True).alias("s"), relate.related(F.col("a"), F.col("b"), walk="exhaustive").alias("x"), relate.relation_steps(F.col("b"), F.col("a")).alias("n")).first()
    assert (r.ab, r.ba, r.s, r.x, r.n) == (False, True, True, True, 50)


def test_variance_rules(spark):
    rows = [(1, 1, 1, (9, 9, 9)), (1, 2, 2, (5, 5, 5)), (1, 2, 3, (5, 5, 5)), (1, 3, 4, (1, 2, 3)), (1, 3, 5, (4, 8, 3))]
    frames = spark.createDataFrame([(*r, r[3]) for r in rows], f"video_id long, shot_no int, frame_no int, ba {SIGN}, oa {SIGN}")
    got = {r.shot_no: r.var_ba for r in features.shot_variance(frames).collect()}
    assert got == {1: 0.0, 2: 0.0, 3: pytest.approx(4.5 + 18)}
    assert {r.motion for r in features.motion_class(features.shot_variance(frames)).collect()} == {"still", "both move"}


# Index rows of two clips (shot, deviation of background, of object, difference).
S_ROWS = [(1, 20.49, 18.05, 2.45), (2, 24.03, 11.59, 12.44), (3, 30.11, 16.07, 14.04), (4, 22.90, 25.73, -2.82), (5, 16.59, 21.78, -5.19), (6, 34.23, 17.81, 16.42), (7, 18.67, 19.37, -0.70), (8, 25.59, 38.01, -12.41), (9, 13.10, 13.97, -0.88), (10, 8.88, 13.31, -4.43)]
W_ROWS = [(1, 4.40, 0.89, 3.52), (2, 2.65, 21.73, -19.09), (3, 5.30, 6.54, -1.24), (4, 11.42, 5.84, 5.58), (5, 7.57, 20.89, -13.32), (6, 11.24, 8.31, 2.93), (7, 2.81, 35.07, -32.26), (8, 11.24, 7.54, 3.69), (9, 1.88, 17.23, -15.35), (10, 8.01, 7.16, 0.84)]


def test_index_examples(spark):
    rows = [("all", v, k, 0, 0, a, b, d) for v, t in ((1, S_ROWS), (2, W_ROWS)) for k, a, b, d in t]
    index = spark.createDataFrame(rows, "class string, video_id long, shot_no int, start_frame int, end_frame int, sd_ba double, sd_oa double, diff double")
    assert all(abs(a - b - d) <= 0.011 for *_, a, b, d in rows)
    found = {(r.q_video, r.q_shot, r.video_id, r.shot_no) for r in search.similar_shots(index, index).collect()}
    assert found == {(2, 6, 2, 8), (2, 8, 2, 6)}
    ask = spark.createDataFrame([("all", 99, 0, -0.78, 23.55, 1.0, 1.0)], "q_class string, q_video long, q_shot int, q_diff double, q_sd double, alpha double, beta double")
    clip = index.where("video_id = 1")
    near = sorted((r.rank, r.shot_no, round(r.distance, 2)) for r in search.nearest_shots(clip, ask, k=2).collect())
    assert near == [(1, 4, 2.14), (2, 1, 4.45)]
    assert search.search_box_many(clip, ask).count() == 0
    far = spark.createDataFrame([("all", 99, 0, 900.0, 900.0, 1.0, 1.0)], ask.schema)
    assert {r.rank for r in search.nearest_shots(index, far, k=30).collect()} == set(range(1, 21))


def test_box_grows_with_tolerance(spark, small):
    from framewise.plans.retrieval import line_index

    index = line_index(spark, small)
    sets = [{(r.q_video, r.q_shot, r.video_id, r.shot_no) for r in search.similar_shots(index, index, a, a).collect()} for a in (0.0, 1.0, 2.0)]
    assert sets[0] <= sets[1] <= sets[2]


def test_cut_matching_with_tolerance(spark):
    t = spark.createDataFrame([(1, 10), (1, 20), (1, 30)], "video_id long, frame_no int")
    r = spark.createDataFrame([(1, 11), (1, 12), (1, 29), (1, 50)], "video_id long, frame_no int")
    got = measures.cut_counts(t, r, 2).first()
    assert (got.n_true, got.n_reported, got.n_correct) == (3, 4, 2)
    assert measures.cut_counts(t, r).first().n_correct == 0


def test_moments_merge(spark, small):
    f = tables.conversation_frames(spark, small)
    whole = features.moments(f).orderBy("video_id", "shot_no").collect()
    for n in (2, 5):
        parts = features.moments(f.withColumn("chunk", F.col("frame_no") % n), ("video_id", "shot_no", "chunk"))
        assert features.merge_moments(parts).select(*features.moments(f).columns).orderBy("video_id", "shot_no").collect() == whole


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_one_exchange_from_frames_to_variances(spark, tmp_path, small):
    """Stored signatures to shots and variances: pairing, verdict, running number and moments share the exchange by video."""
    tables.strip_frames(spark, small).select("video_id", "frame_no", "sig", "ba", "oa").write.parquet(str(tmp_path / "sig"))
    plan = plan_of(features.shot_variance(cuts.segment(spark.read.parquet(str(tmp_path / "sig")))))
    assert plan.count("Exchange") == 1 and "Python" not in plan and "Arrow" not in plan


def test_pixels_end_before_the_exchange(spark, tmp_path):
    frame_table(spark, 9, 12).write.parquet(str(tmp_path / "pix"))
    reduced = pyramid.reduce_frames(spark.read.parquet(str(tmp_path / "pix")), 9, 12)
    plan = plan_of(cuts.segment(reduced))
    above, _, below = plan.partition("Exchange")
    assert "pix" not in above and "pix" in below


def test_box_reaches_the_scan(spark, tmp_path, small):
    from framewise.plans.retrieval import line_index

    spark.conf.set("spark.sql.maxMetadataStringLength", "2000")
    search.write_index(line_index(spark, small), str(tmp_path / "ix"), by_class=True)
    plan = plan_of(search.search_box(spark.read.parquet(str(tmp_path / "ix")), 100.0, 100.0, within="ASIA/CHINA"))
    assert "GreaterThanOrEqual(diff" in plan and "LessThanOrEqual(sd_ba" in plan and "PartitionFilters: [isnotnull(class" in plan


def test_baselines_run_on_flat_frames(spark):
    flat = strips(spark, [[5] * 29] * 4)
    assert baselines.histogram_cuts(flat).count() == baselines.edge_change_cuts(flat).count() == baselines.pixel_cuts(flat).count() == 0


def test_stream_in_several_batches(spark, small):
    """One file a trigger, ten-minute watermark: the shots of the batch."""
    from framewise.streaming import live

    feed = live.replay(spark, small, files=3, per_trigger=1)
    got = live.run_to_table(live.shots_of_stream(feed)).where("video_id >= 0")
    want = live.shots_of_batch(live.flat_signs(tables.load(spark, small, "events")))
    columns = ["video_id", "shot_no", "n_frames", "s_r", "q_r"]
    assert sorted(map(tuple, got.select(*columns).collect())) == sorted(map(tuple, want.select(*columns).collect()))


def test_nearest_shots_of_many_equal_ones(spark, monkeypatch):
    """Equal shots and equal queries meet once, not in all their pairs; the neighbours are those of all pairs."""
    shots = [(1, k, 5.0, 7.0) for k in range(300)] + [(2, k, 5.0 + k / 8, 7.0) for k in range(40)] + [(3, 1, 900.0, -900.0)]
    rows = [("all", v, s, 1, 2, y, 0.0, x) for v, s, x, y in shots]
    index = spark.createDataFrame(rows, "class string, video_id long, shot_no int, start_frame int, end_frame int, sd_ba double, sd_oa double, diff double")
    pairs, whole = [], search.search_box_many
    monkeypatch.setattr(search, "search_box_many", lambda *a, **k: (pairs.append(whole(*a, **k)), pairs[-1])[1])
    got = {}
    for r in search.nearest_shots(index, search.query_frame(index)).collect():
        got.setdefault((r.q_video, r.q_shot), []).append((r.distance, r.video_id, r.shot_no))
    assert sum(p.count() for p in pairs) < 10_000
    for v, s, x, y in shots:
        best = sorted((float(np.hypot(x - a, y - b)), w, t) for w, t, a, b in shots if (w, t) != (v, s))[:3]
        assert sorted(got[v, s]) == best


def test_lateral_search_meets_few_pairs(spark, monkeypatch):
    """A point's lateral subquery meets the shots of its cells only; the neighbours are those of all pairs."""
    draw = random.Random(5)
    shots = [(1, k, 5.0, 7.0) for k in range(300)] + [(2, k, draw.gauss(5, 1), draw.gauss(7, 1)) for k in range(600)] + [(3, 1, 900.0, -900.0), (3, 2, -0.0, 0.0)]
    rows = [("all", v, s, 1, 2, y, 0.0, x) for v, s, x, y in shots]
    index = spark.createDataFrame(rows, "class string, video_id long, shot_no int, start_frame int, end_frame int, sd_ba double, sd_oa double, diff double")
    plans, whole = [], search._lateral
    monkeypatch.setattr(search, "_lateral", lambda *a: (plans.append(whole(*a)), plans[-1])[1])
    got = {}
    for r in search.nearest_lateral(index, search.query_frame(index), direct=2_000).collect():
        got.setdefault((r.q_video, r.q_shot), []).append((r.d, r.video_id, r.shot_no))
    for v, s, x, y in shots:
        best = sorted((float(np.hypot(x - a, y - b)), w, t) for w, t, a, b in shots if (w, t) != (v, s))[:3]
        assert [t[1:] for t in sorted(got[v, s])] == [t[1:] for t in best] and np.allclose([t[0] for t in sorted(got[v, s])], [t[0] for t in best], atol=1e-12)
    texts = [p._jdf.queryExecution().optimizedPlan().toString() for p in plans]
    assert len(texts) > 2 and all("_x#" in t and "_y#" in t for t in texts[:-1])
    assert sum(1 for t in texts if "_x#" not in t) <= 1


def test_lateral_search_starts_narrow_where_shots_crowd(spark, monkeypatch):
    """Half of the shots in one spot, half far apart: the first box suits the spot."""
    draw = random.Random(6)
    places = [(draw.gauss(0, 0.01), draw.gauss(0, 0.01)) for _ in range(1000)] + [(draw.uniform(-500, 500), draw.uniform(-500, 500)) for _ in range(1000)]
    rows = [("all", 1, s, 1, 2, y, 0.0, x) for s, (x, y) in enumerate(places)]
    index = spark.createDataFrame(rows, "class string, video_id long, shot_no int, start_frame int, end_frame int, sd_ba double, sd_oa double, diff double")
    radii, whole = [], search._lateral
    monkeypatch.setattr(search, "_lateral", lambda *a: (radii.append(a[3] if len(a) > 3 else None), whole(*a))[1])
    got = {}
    for r in search.nearest_lateral(index, search.query_frame(index.where("shot_no % 50 = 0")), direct=8_000).collect():
        got.setdefault(r.q_shot, []).append(r.d)
    assert radii[0] < 0.01
    for s in range(0, len(places), 50):
        best = sorted(float(np.hypot(places[s][0] - x, places[s][1] - y)) for t, (x, y) in enumerate(places) if t != s)[:3]
        assert np.allclose(sorted(got[s]), best, atol=1e-12)


def test_lateral_search_without_names_or_values(spark):
    """Queries and shots without a name or a value get what the lateral join with all shots gives."""
    rows = [("all", v, s, 1, 2, y, 0.0, x) for v, s, x, y in [(None, 1, 0.0, 0.0), (1, None, 0.0, 0.0), (None, None, 0.0, 0.0), (1, 1, 0.0, 0.0), (1, 2, 0.5, 0.0), (2, 1, 1.0, 0.0), (2, 2, 2.0, 2.0), (2, 3, 4.0, 4.0)]]
    index = spark.createDataFrame(rows, "class string, video_id long, shot_no int, start_frame int, end_frame int, sd_ba double, sd_oa double, diff double")
    asked = search.query_frame(index).unionByName(spark.createDataFrame([("all", 9, 9, None, 1.0, 1.0, 1.0)], search.query_frame(index).schema))
    plain = """SELECT q_video, q_shot, d, video_id, shot_no FROM {asked}, LATERAL (SELECT sqrt(pow(diff - q_diff, 2) + pow(sd_ba - q_sd, 2)) AS d, video_id, shot_no
        FROM {index} WHERE NOT (video_id = q_video AND shot_no = q_shot) ORDER BY d, video_id, shot_no LIMIT 3)"""
    want = sorted(map(str, spark.sql(plain, asked=asked, index=index).collect()))
    for direct in (0, 1_000_000):
        assert sorted(map(str, search.nearest_lateral(index, asked, direct=direct).collect())) == want


def test_lateral_query_never_pairs_all_shots(spark):
    """x15 ends with an equi join of queries and the shots near their points."""
    from framewise.plans import QUERIES

    plan = QUERIES["x15_lateral_join"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan and "row_number()" in plan
