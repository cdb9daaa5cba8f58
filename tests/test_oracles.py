import re

import pytest

from framewise.plans import ORACLES, QUERIES
from tests.conftest import rows_of

SLOW = {"t2_t6_tree_documents", "w7_heights_by_language"}


@pytest.mark.parametrize("name", [n for n in ORACLES if n not in SLOW])
def test_query_equals_oracle(name, spark, small, duck):
    ours, theirs = QUERIES[name](spark, small).toPandas(), duck.execute(ORACLES[name]).df()
    assert sorted(ours.columns) == sorted(theirs.columns)
    assert rows_of(ours) == rows_of(theirs)


def test_few_queries_have_no_oracle():
    assert set(QUERIES) - set(ORACLES) == {"m6_same_label_share", "w4_feed_cuts", "w4_feed_accuracy"}


def test_whole_pictures_give_the_planted_shots(spark, small):
    """120 x 160 pixels to cuts: every planted shot and nothing else."""
    r = QUERIES["w4_feed_accuracy"](spark, small).first()
    assert r.n_true == r.n_reported == r.n_correct > 0 and r.recall == r.precision == 1
    shots = QUERIES["w4_feed_cuts"](spark, small).toPandas().sort_values(["video_id", "shot_no"])
    planted = spark.read.parquet(f"{small}/embeddings.parquet").count()
    assert len(shots) == planted and (shots.var_ba >= 0).all() and (shots.var_oa > 0).any()
    follows = shots.start_frame.shift(-1) == shots.end_frame + 1
    assert (follows | (shots.video_id != shots.video_id.shift(-1))).all()


def test_retrieval_by_labels_is_a_share(spark, small):
    r = QUERIES["m6_same_label_share"](spark, small).first()
    assert 0 < r.same <= r.retrieved and abs(r.share - r.same / r.retrieved) < 1e-9


@pytest.mark.parametrize("name, table", [("g1_size_set", "part"), ("g2_nearest_size", "part"), ("g3_estimates", "part"), ("g4_layouts", "part"), ("g5_band_positions", "pages"), ("w4_frame_format", "pages"), ("x60_sql_functions", "part"), ("w9_clip_examples", "lineitem")])
def test_reads_its_table(name, table, spark, small):
    files = QUERIES[name](spark, small).inputFiles()
    assert any(f"{table}.parquet" in f for f in files)


@pytest.mark.parametrize("name", ["x62_data_source", "x62_data_source_stream"])
def test_source_gives_every_vector_of_the_table(name, spark, small):
    ours = QUERIES[name](spark, small).selectExpr("video_id * 10 + shot_no - 1 AS v").distinct().count()
    assert ours == spark.read.parquet(f"{small}/embeddings.parquet").count()


def test_lateral_matches_are_ranked_by_distance(spark, small):
    """The rank behind LIMIT has an order of its own, whatever order the rows arrive in."""
    plan = QUERIES["x15_lateral_join"](spark, small)._jdf.queryExecution().optimizedPlan().toString()
    ranked = plan.split("row_number() windowspecdefinition(")[1].split("specifiedwindowframe")[0]
    assert re.search(r"\bd#\d+ ASC.*\bvideo_id#\w+ ASC.*\bshot_no#\d+ ASC", ranked)
