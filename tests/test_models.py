import numpy as np
import pytest

from pyspark.sql import functions as F

from placegraph import workloads
from placegraph.functions import text
from placegraph.models import autodiff, fixed, nets, tokens, train
from placegraph.operators import anchors, explain
from placegraph.sources import placelayer as layer

RNG = np.random.default_rng(3)
VECTORS = RNG.normal(0, 1, (50, 16))


def batch(n=3):
    ids = lambda w: np.where(RNG.random((n, w)) < 0.8, RNG.integers(0, 50, (n, w)), -1)
    return {"head": ids(4), "tail": ids(4), "geo_h": ids(3), "geo_t": ids(3), "near": ids(3), "delta": RNG.random(n), "head_at": np.array([0, -1, 2][:n]), "tail_at": np.array([1, 3, -1][:n]), "head_named": np.array([1, 4, 2][:n]), "tail_named": np.array([2, 0, 4][:n]), "head_tile": np.array([0, 5, -1][:n]), "tail_tile": np.array([3, 0, 2][:n])}


@pytest.mark.parametrize("kind", [*nets.KINDS, "dot", "no_interaction_no_geo"])
def test_gradients(kind):
    net = nets.make(kind, VECTORS, width=5, d_geo=3, hidden=4, n_places=5)
    b, y = batch(), np.array([0, 3, 1])
    _, g = net.gradients(b, y)
    for name in list(net.p)[-4:]:
        at = tuple(0 for _ in net.p[name].shape)
        keep, eps = net.p[name][at], 1e-6
        net.p[name][at] = keep + eps
        up, _ = net.gradients(b, y)
        net.p[name][at] = keep - eps
        down, _ = net.gradients(b, y)
        net.p[name][at] = keep
        assert g[name][at] == pytest.approx((up - down) / (2 * eps), rel=1e-3, abs=1e-6)


def test_attention_sums_to_one_and_needs_a_nonlinearity():
    b = batch()
    far = {**b, "delta": 1 - b["delta"]}
    for act, moves in (("tanh", True), ("identity", False)):
        net = nets.make("full", VECTORS, width=5, activation=act)
        w, mask = net.attention(b)
        assert np.allclose(w.sum(1), 1) and (w[~mask] < 1e-9).all()
        assert np.allclose(w, net.attention(far)[0]) != moves
    dot = nets.make("dot", VECTORS, width=5)
    assert not np.allclose(dot.attention(b)[0], dot.attention(far)[0])


def test_unseen_places_get_the_mean_vector():
    net = nets.make("translation", VECTORS, width=5, n_places=4)
    t = net.tensors()
    assert np.allclose(net.vector(t, "x", np.array([-1])).value, net.p["x"].mean(0))


def test_training_lowers_the_loss(spark):
    rows = [(i, 100 + i % 3, "part_of" if i % 2 else "unknown", [i % 7, 40 + i % 2], [1], [2], [3], [4], 0.1 + 0.8 * (1 - i % 2)) for i in range(40)]
    df = spark.createDataFrame(rows, "head bigint, tail bigint, relation string, head_ids array<int>, tail_ids array<int>, geo_h array<int>, geo_t array<int>, near array<int>, delta double")
    net = nets.make("full", VECTORS, width=6)
    net, log = train.fit(df, df, net, train.TrainConfig(epochs=2, steps=4, rate=0.05, partitions=2))
    assert log[-1]["loss"] < log[0]["loss"]
    assert train.predict(df, net, net.index).count() == 40
    got = explain.surrogate(net, tokens.batch_of(df.limit(1).toPandas()), 16)
    assert np.isfinite(got).all()


def test_local_steps_reach_a_lower_loss_than_whole_steps(spark):
    rows = [(i, 100 + i % 3, "part_of" if i % 2 else "unknown", [i % 7, 40 + i % 2], [1], [2], [3], [4], 0.1 + 0.8 * (1 - i % 2)) for i in range(40)]
    df = spark.createDataFrame(rows, "head bigint, tail bigint, relation string, head_ids array<int>, tail_ids array<int>, geo_h array<int>, geo_t array<int>, near array<int>, delta double")
    last = {}
    for b in (0, 4):
        net, log = train.fit(df, df, nets.make("full", VECTORS, width=6), train.TrainConfig(epochs=1, steps=3, rate=0.02, partitions=2, batch=b))
        last[b] = log[-1]["loss"]
    assert last[4] < last[0]
    empty = train.local_steps(df.where("false").withColumn("label", F.lit(0)), net, net.index, np.zeros((3, 2)), 0, 0.1, train.TrainConfig(batch=4))
    assert empty[1] == 0 and (empty[3] == 0).all()


def test_the_support_prompt_holds_the_other_attributes():
    net = nets.make("prompted", VECTORS, width=5)
    b = {"head": np.array([[1, 2, 3], [4, 5, -1]]), "tail": np.array([[6, 7], [8, -1]]), "head_named": np.array([2, 1]), "tail_named": np.array([2, 1])}
    head, words, tail, more_h, more_t = (ids.tolist() for _, ids in net.parts(b, "serves"))
    assert head == [[1, 2], [4, -1]] and tail == [[6, 7], [8, -1]] and len(words[0]) == 3
    assert more_h == [[-1, 3], [5, -1]] and more_t == [[-1], [-1]]


def test_tile_gaps(spark):
    from placegraph.operators import tiles

    places = spark.createDataFrame([(1, 10.0, 20.0), (2, 10.001, 20.001), (3, 11.0, 20.0), (4, None, 20.0)], "place_id bigint, lat double, lon double")
    vectors = spark.createDataFrame([(i, [float(i), 1.0]) for i in range(97)], "bucket bigint, vector array<double>")
    at = {r["place_id"]: r["tile"] for r in tiles.tile_buckets(places, 97).collect()}
    pairs = spark.createDataFrame([(1, 2), (1, 3), (3, 4), (4, 9)], "head bigint, tail bigint")
    got = {(r["head"], r["tail"]): r["gap"] for r in tiles.tile_gaps(pairs, places, vectors, 97).collect()}
    assert got == {(1, 2): [0.0, 0.0], (1, 3): [float(at[1] - at[3]), 0.0], (3, 4): None, (4, 9): None} and at[4] is None


def test_geohash_precision_is_tuned_on_the_validation_split(spark):
    from placegraph.sources import placelayer as layer

    places = layer.places(spark, "/root/testdata/sf0.001")
    labelled = workloads._labelled(spark, "/root/testdata/sf0.001")
    got = train.tune_geohash(labelled, places, VECTORS, (6, 8), train.TrainConfig(epochs=1, steps=1, batch=16), width=6)
    assert {r["precision"] for r in got} == {6, 8} and got[0]["f1"] >= got[1]["f1"]


@pytest.mark.parametrize("extractor", ["attention", "recurrent", "mean", "ngrams"])
def test_anchor_nets_learn(extractor):
    import pandas as pd

    data = pd.DataFrame({"ids": [[i % 5, 10 + i % 2] for i in range(40)], "is_anchor": [i % 2 for i in range(40)]})
    net = anchors.fit(data, anchors.AnchorNet(VECTORS, extractor, 8), epochs=40)
    assert ((net.predict(tokens.padded(data["ids"])) >= 0.5) == (data.is_anchor == 1)).mean() > 0.9


def test_weighted_loss():
    logits = autodiff.Tensor(np.array([[0.0, 0.0], [0.0, 0.0]]))
    assert autodiff.cross_entropy(logits, np.array([0, 1]), np.array([1.0, 3.0])).value == pytest.approx(4 * np.log(2))


def test_pairs_are_read_whole(spark, sf):
    places, pairs = layer.places(spark, sf), workloads._candidates(spark, sf).select("head", "tail")
    rows = tokens.pair_features(pairs, places, 64)
    n = places.select("place_id", (F.size(text.words(F.concat_ws(" ", "name", "category", "address"))) + 3).alias("n"))
    got = rows.join(n.toDF("head", "nh"), "head").join(n.toDF("tail", "nt"), "tail")
    assert got.where("size(head_ids) <> nh OR size(tail_ids) <> nt").count() == 0 and got.where("nh > 14").count() > 0
    read = workloads.pair_inputs(spark, sf, workloads._candidates(spark, sf).select("head", "tail", "dist_m"), whole=True)
    got = read.join(n.toDF("head", "nh"), "head").join(n.toDF("tail", "nt"), "tail")
    assert got.count() == pairs.count() and got.where("size(H) <> nh - 3 OR size(T) <> nt - 3 OR size(P) <> nh + nt - 4").count() == 0
    said = workloads.w26_pair_tokens(spark, sf, workloads.PAIR)
    assert said.where("NOT endswith(tokens, '[SEP]')").count() == 0


def test_padding_does_not_move_a_pair(spark):
    vectors = np.random.default_rng(1).normal(0, 1, (30, 6))
    net = nets.make("full", vectors, seed=1)
    batch = {"head": np.array([[1, 2, 3]]), "tail": np.array([[4, 5]]), "geo_h": np.array([[1]]), "geo_t": np.array([[2]]), "near": np.full((1, 8), -1), "delta": np.array([0.5]), "head_at": np.array([-1]), "tail_at": np.array([-1])}
    wide = batch | {"head": np.array([[1, 2, 3, *[-1] * 60]]), "tail": np.array([[4, 5, *[-1] * 50]])}
    assert np.allclose(net.predict(batch), net.predict(wide))


def test_ngram_features_and_grid(spark, sf):
    import pandas as pd

    from placegraph.sources import placelayer as layer

    p = layer.places(spark, sf)
    f = anchors.featurize_ngrams(p).select("ids", "is_anchor").toPandas()
    assert f.ids.map(len).min() > 5 and f.ids.map(max).max() < anchors.NGRAM_BUCKETS
    ids = anchors.featurize(p, len(VECTORS)).select("place_id", "ids", "is_anchor")
    valid = ids.toPandas()
    found = anchors.grid_search(ids, pd.DataFrame(valid), VECTORS, ks=(1, 3), alphas=(1.0, 2.0), extractor="mean")
    assert len(found) == 4 and found[0]["f1"] >= found[-1]["f1"] and {r["k"] for r in found} == {1, 3}


@pytest.fixture(scope="module")
def some_pairs(spark):
    return workloads.cut(workloads._candidates(spark, "/root/testdata/sf0.01").where("head % 7 = 0"))


@pytest.mark.parametrize("model", fixed.MODELS)
def test_no_fixed_model_is_constant(spark, some_pairs, model):
    d, pairs = "/root/testdata/sf0.01", some_pairs
    said = workloads.fixed_scores(spark, d, model, pairs=pairs).groupBy("predicted").count().collect()
    assert len(said) >= 3


def test_flagship_has_edges(spark, sf):
    got = workloads.flagship(spark, sf)
    assert got.count() > 0 and len({r["relation"] for r in got.select("relation").distinct().collect()}) > 1
