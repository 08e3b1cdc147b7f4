"""Measures over all candidates pass them once."""

import hashlib

import pytest

from placegraph import workloads
from placegraph.operators import candidates as cands
from placegraph.operators import experiments, metrics
from placegraph.sources import placelayer as layer


def plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


def test_quality_passes_the_candidates_once(spark, sf):
    df = workloads.w05_quality(spark, sf)
    assert plan(df).count("FlatMapGroupsInArrow") == 1
    pairs = spark.createDataFrame([(1, 9), (2, 9), (3, 9)], "head bigint, tail bigint")
    truth = spark.createDataFrame([(1, "part_of", 9), (2, "part_of", 9), (2, "serves", 9), (5, "serves", 9)], "head bigint, relation string, tail bigint")
    places = spark.createDataFrame([(1, 0), (2, 0), (3, 0), (5, 0), (9, 1)], "place_id bigint, is_anchor int")
    assert tuple(cands.candidate_quality(pairs, truth, places).first()) == (3, 4, 4, 0.75, 0.75)
    assert tuple(cands.candidate_quality(pairs.limit(0), truth, places).first()) == (0, 4, 4, 0.0, 0.0)


@pytest.mark.parametrize("n", [1, 7, 5000])
def test_split_ranks_only_where_a_cut_goes_through(spark, n):
    rows = [(k, k * 3, None if k % 3 == 0 else "a") for k in range(n)]
    df = spark.createDataFrame(rows, "head bigint, tail bigint, relation string")
    got = experiments.stratified_split(df)
    want = set()
    for relation in (None, "a"):
        some = sorted((r for r in rows if r[2] == relation), key=lambda r: (hashlib.md5(f"1/{r[0]}/{r[1]}".encode()).hexdigest(), r[0]))
        for k, r in enumerate(some):
            at = (2 * k + 1) / (2 * len(some))
            want.add((*r, "train" if at < 0.5 else "valid" if at < 0.7 else "test"))
    assert sorted(map(tuple, got.collect()), key=str) == sorted(want, key=str)
    # one branch takes the split of the bucket
    assert "Union" in plan(got) and plan(got).count("Window") == 1


def test_split_of_candidates_reads_them_back(spark, sf):
    assert "FlatMapGroupsInArrow" not in plan(workloads.w08_split(spark, sf))


def test_confusion_and_prf_score_once_and_join_no_candidates_again(spark, sf):
    for query in (workloads.o26_confusion, workloads.o27_prf):
        assert plan(query(spark, sf)).count("FlatMapGroupsInArrow") == 1


def test_scored_prf_is_that_of_the_edges(spark):
    said = spark.createDataFrame([(1, 9, "part_of"), (2, 9, "unknown"), (3, 9, "serves"), (4, 9, "serves")], "head bigint, tail bigint, predicted string")
    truth = spark.createDataFrame([(1, "part_of", 9), (2, "serves", 9), (3, "part_of", 9), (3, "serves", 9), (7, "serves", 9)], "head bigint, relation string, tail bigint")
    edges = said.where("predicted <> 'unknown'").select("head", said["predicted"].alias("relation"), "tail")
    want = metrics.per_relation_prf(edges, truth.join(said.select("head", "tail"), ["head", "tail"], "left_semi"))
    assert sorted(map(tuple, metrics.scored_prf(said, truth).collect())) == sorted(map(tuple, want.collect()))


def test_tail_ranking_sorts_no_scores(spark):
    scored = spark.createDataFrame([(1, t, "serves", p) for t, p in ((10, 0.5), (11, 0.9), (12, 0.5), (13, 0.5))], "head bigint, tail bigint, relation string, prob double")
    truth = spark.createDataFrame([(1, "serves", 12), (1, "serves", 11)], "head bigint, relation string, tail bigint")
    got = metrics.tail_ranking(scored, truth)
    assert "Window" not in plan(got)
    assert tuple(got.first()) == ("serves", 2, round((1 + 1 / 3) / 2, 6), 0.5, 1.0)
