import pytest
from pyspark.sql import functions as F

from placegraph import workloads
from placegraph.operators import candidates as cands
from placegraph.operators import experiments, metrics, refine
from placegraph.plans import checks
from placegraph.sources import placelayer as layer

EDGE = "head bigint, relation string, tail bigint, prob double"


def edges(spark, rows):
    return spark.createDataFrame(rows, EDGE)


def triples(df):
    return {(r["head"], r["relation"], r["tail"]) for r in df.collect()}


@pytest.fixture()
def anchors(spark):
    return spark.createDataFrame([(100,), (200,)], "place_id bigint")


def test_place_layer_counts(spark, sf):
    got = cands.spatial_filter(layer.places(spark, sf)).groupBy("kind").agg(F.count(F.lit(1)).alias("n"), F.sum(F.round("dist_m", 3)).alias("s")).collect()
    by = {r["kind"]: r for r in got}
    assert by["near"]["n"] == 200 and by["name"]["n"] == 130
    assert by["near"]["s"] == pytest.approx(56_807.348, abs=1e-3)


def test_candidates_invariants(spark, sf):
    p = layer.places(spark, sf)
    c = cands.spatial_filter(p)
    assert c.where("head = tail").count() == 0
    assert c.groupBy("head", "tail").count().where("count > 1").count() == 0
    assert c.join(p.where("is_anchor = 1").select(F.col("place_id").alias("head")), "head").count() == 0
    few = cands.spatial_filter(p, cands.CandidateConfig(d_th=300.0, sim_percent=80))
    assert few.join(c, ["head", "tail"], "left_anti").count() == 0


def test_name_tiles_do_not_change_the_pairs(spark, sf):
    p = layer.places(spark, sf)
    near = cands.near_anchor_pairs(p.where("is_anchor = 0"), p.where("is_anchor = 1"))
    one, many = cands.similar_name_pairs(near, p), cands.similar_name_pairs(near, p, tile=3)
    assert set(map(tuple, one.collect())) == set(map(tuple, many.collect()))


def test_no_all_pairs_plan(spark):
    one = lambda i: spark.createDataFrame([(i, 0.0, 0.0)], "place_id bigint, lat double, lon double")
    assert not checks.has_all_pairs(cands.near_anchor_pairs(one(1), one(2)))
    assert checks.has_all_pairs(cands.near_anchor_pairs_bruteforce(one(1), one(2)))


def test_five_row_database(spark):
    rows = [(1, "hall of ships", 1.0, 103.0, 1), (2, "corner kitchen", 1.0001, 103.0, 0), (3, "cornr kitchen", 1.0, 103.0001, 0), (4, "hall of ships garage", 1.0004, 103.0, 0), (5, "blue bar", 1.3, 103.0, 0)]
    p = spark.createDataFrame(rows, "place_id bigint, name string, lat double, lon double, is_anchor int")
    got = {(r["head"], r["tail"], r["kind"]) for r in cands.spatial_filter(p).collect()}
    assert got == {(2, 1, "near"), (3, 1, "near"), (4, 1, "near"), (3, 2, "name")}


def test_extension(spark):
    e = edges(spark, [(1, "same_as", 2, 0.9), (2, "part_of", 100, 0.5)])
    got = refine.extend(e)
    assert triples(got) - triples(e) == {(1, "part_of", 100)}
    assert got.where("origin = 'extended'").first()["prob"] == pytest.approx(0.45)
    assert triples(refine.extend(got)) == triples(got)
    assert refine.extend(e, combine="min").where("origin = 'extended'").first()["prob"] == 0.5


def test_extension_closure_reaches_further(spark):
    e = edges(spark, [(1, "same_as", 2, 0.9), (2, "same_as", 3, 0.9), (3, "part_of", 100, 0.5)])
    assert (1, "part_of", 100) not in triples(refine.extend(e))
    assert (1, "part_of", 100) in triples(refine.extend(e, closure=True))


def test_repair(spark, anchors):
    e = edges(spark, [(1, "part_of", 100, 0.6), (1, "part_of", 200, 0.8), (2, "same_as", 100, 0.55), (2, "part_of", 200, 0.9), (3, "serves", 100, 0.1)])
    left = {(1, "part_of", 200), (2, "part_of", 200), (3, "serves", 100)}
    assert triples(refine.repair(e, anchors)) == left
    assert triples(refine.repair(e, anchors, resolution="greedy")) == left
    assert triples(refine.repair(refine.repair(e, anchors), anchors)) == left
    overlap = spark.createDataFrame([(100, 200)], "a1 bigint, a2 bigint")
    assert (1, "part_of", 100) in triples(refine.repair(e, anchors, overlap=overlap))
    assert triples(refine.repair(e, anchors, rules=("two_containers",))) == left | {(2, "same_as", 100)}


def test_greedy_keeps_more_in_a_chain(spark, anchors):
    # 3 over 2 over 1: the middle one goes, so what only it contradicts may stay
    e = edges(spark, [(7, "part_of", 100, 0.5), (8, "part_of", 200, 0.95), (7, "same_as", 200, 0.7), (7, "part_of", 200, 0.9)])
    assert triples(refine.repair(e, anchors, resolution="greedy")) >= triples(refine.repair(e, anchors))


def test_measures(spark):
    rows = [("part_of", "part_of"), ("unknown", "unknown"), ("serves", "unknown"), ("unknown", "serves")]
    df = spark.createDataFrame(rows, "relation string, predicted string")
    m = metrics.relation_prf(df).first()
    assert (m["precision"], m["recall"], m["f1"]) == (0.5, 0.5, 0.5)
    more = df.unionByName(spark.createDataFrame([("unknown", "unknown")] * 5, df.schema))
    assert metrics.relation_prf(more).first() == m
    assert metrics.relation_prf(df.withColumn("predicted", F.lit("unknown"))).first()["recall"] == 0
    assert metrics.two_sided_p(2.228, 10) == pytest.approx(0.05, abs=1e-3)
    assert metrics.two_sided_p(0.0, 5) == 1.0


def test_split_and_sampling(spark, sf):
    rows = experiments.labelled(cands.spatial_filter(layer.places(spark, sf)), layer.truth(spark, sf))
    split = experiments.stratified_split(rows)
    assert split.count() == rows.count()
    for r in split.groupBy("relation").pivot("split", ["train", "valid", "test"]).count().na.fill(0).collect():
        n = r["train"] + r["valid"] + r["test"]
        assert abs(r["train"] - n / 2) <= 1 and abs(r["valid"] - n / 5) <= 1
    p = layer.places(spark, sf).select("place_id", "is_anchor")
    got = dict(experiments.sample_negatives(p, "is_anchor", 3).groupBy("is_anchor").count().collect())
    assert got == {1: 10, 0: 30}
    wrong = experiments.corrupt_relation(layer.truth(spark, sf), 2, ["part_of", "same_as", "serves"])
    assert wrong.where("label = 0").count() == 2 * wrong.where("label = 1").count()


def test_ranks_by_digest_are_exact(spark):
    """Equal to one sort of the whole class; null classes are a class."""
    from pyspark.sql import Window

    df = spark.range(3000).select((F.col("id") % 50).alias("head"), F.col("id").alias("tail"), F.when(F.col("id") % 3 > 0, (F.col("id") % 3).cast("string")).alias("relation"))
    order = Window.partitionBy("relation").orderBy(experiments._draw(1, "head", "tail"), "head", "tail")
    want = {(r["tail"], r["r"]) for r in df.withColumn("r", F.row_number().over(order)).collect()}
    assert {(r["tail"], r["_r"]) for r in experiments.digest_ranked(df, "relation", 1, ("head", "tail")).collect()} == want


def test_overlap_by_size_classes_equals_all_pairs(spark, sf):
    p = layer.places(spark, sf)
    e = layer.truth(spark, sf).where("relation = 'part_of'")
    got = {tuple(r) for r in refine.estimated_overlap(e, p).collect()}
    assert all(a < b for a, b in got)
    wide = p.withColumn("lat", F.when(F.col("is_anchor") == 0, F.col("lat") + F.when(F.col("place_id") % 40 == 1, 1.0).otherwise(0.0)).otherwise(F.col("lat")))
    assert refine.estimated_overlap(e, wide).count() >= len(got)


def test_tail_ranking(spark):
    scored = spark.createDataFrame([(1, 5, "r", 0.9), (1, 6, "r", 0.4), (1, 7, "r", 0.4), (2, 5, "r", 0.1)], "head bigint, tail bigint, relation string, prob double")
    truth = spark.createDataFrame([(1, "r", 7), (2, "r", 5)], "head bigint, relation string, tail bigint")
    got = metrics.tail_ranking(scored, truth).first()
    assert (got["n"], got["mrr"], got["hits1"], got["hits3"]) == (2, round((1 / 3 + 1) / 2, 6), 0.5, 1.0)


def test_pushdown(spark, sf):
    name = workloads.w28_graph_degrees(spark, sf)
    assert checks.read_columns(name) == [{"l_partkey", "l_suppkey"}]
    plan = spark.read.parquet(f"{sf}/lineitem.parquet").where("l_quantity > 49").select("l_orderkey")
    assert checks.pushed_filters(plan) and checks.read_columns(plan) == [{"l_orderkey", "l_quantity"}]


def test_empty_edges(spark, anchors):
    assert refine.refine(edges(spark, []), anchors).count() == 0


@pytest.mark.parametrize("name", ["w14_extend_all", "w14_extend_closure", "w15_refine_all", "w15_greedy"])
def test_refined_graph_holds_every_region(spark, name):
    d = "/root/testdata/sf0.01"
    region = layer.places(spark, d).select(F.col("place_id").alias("head"), "region")
    got = workloads.QUERIES[name](spark, d).join(region, "head")
    assert {r["region"] for r in got.select("region").distinct().collect()} == {0, 1, 2, 3, 4}
