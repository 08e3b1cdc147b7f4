import duckdb
import numpy as np
import pyarrow as pa
import pytest

from placegraph import workloads
from placegraph.functions.dialect import DuckSql
from placegraph.models import fixed, paired


@pytest.mark.parametrize("model", list(paired.SCORED))
def test_pairs_of_places_give_the_scores_of_the_sql_form(model):
    rng, w, n = np.random.default_rng(2), fixed.WIDTH, 60
    vectors = rng.uniform(-1, 1, (50, w))
    ids = lambda lo, hi: [rng.integers(0, 50, rng.integers(lo, hi)).tolist() for _ in range(12)]
    places = {"id": list(range(12)), "ids": ids(1, 8), "letter_ids": ids(8, 9), "N": rng.uniform(-1, 1, (12, w)).tolist()}
    i, j, delta = rng.integers(0, 12, n), rng.integers(0, 12, n), rng.random(n)
    words = {r: rng.uniform(-1, 1, (2, w)).tolist() for r in fixed.RELATIONS}
    said = lambda x, at: [[vectors[t].tolist() for t in places[x][k]] for k in at]
    mean = lambda at: [vectors[places["ids"][k]].mean(axis=0).tolist() for k in at]
    t = pa.table({"k": list(range(n)), "delta": delta, "H": said("ids", i), "T": said("ids", j), "GH": said("letter_ids", i), "GT": said("letter_ids", j), "MH": mean(i), "MT": mean(j), "N": [places["N"][k] for k in i]})  # noqa: F841
    d = DuckSql()
    s = fixed.Scores(d, {x: x for x in ("H", "T", "MH", "MT", "GH", "GT", "P", "S", "G", "N", "delta")}, words)
    marks = [d.array([d.vector(fixed.bias(k, w))]) for k in (1, 2)]
    p = d.concat(d.concat(marks[0], "H"), d.concat(marks[1], "T"))
    sql = f"with a as (select *, {p} as P from t), b as (select *, {s.attended('P')} as S, {s.distance()} as G from a) select {d.softmax(s.logits(model))} from b order by k"
    want = np.array([r[0] for r in duckdb.connect().sql(sql).fetchall()])
    side = paired.opener(np.arange(50), vectors)(pa.table(places))
    got = paired.probabilities(model, side, side, i, j, delta, words)
    assert np.abs(got - want).max() < 1e-11
    # few pairs of many places are scored without tables by word
    got = np.concatenate([paired.probabilities(model, side, side, i[k : k + 1], j[k : k + 1], delta[k : k + 1], words) for k in range(n)])
    assert np.abs(got - want).max() < 1e-11


def test_a_pair_over_the_room_is_cut_on_both_sides():
    rng = np.random.default_rng(3)
    vectors = rng.uniform(-1, 1, (30, fixed.WIDTH))
    place = lambda *lists: paired.opener(np.arange(30), vectors)(pa.table({"id": list(range(len(lists))), "ids": [list(x) for x in lists]}))
    long, short = rng.integers(0, 30, 100).tolist(), rng.integers(0, 30, 40).tolist()
    one = np.zeros(1, int)
    for head, tail, h, t in ((long, short, 85, 40), (short, long, 40, 85), (long, long, 62, 63)):
        got = paired.probabilities("full", place(head), place(tail), one, one, np.ones(1), None, 125)
        want = paired.probabilities("full", place(head[:h]), place(tail[:t]), one, one, np.ones(1))
        assert np.abs(got - want).max() < 1e-12


@pytest.mark.parametrize(("model", "whole"), [("full", False), ("full", True), ("concat_geo", False), ("complex_text", True), ("pair_geohash", False)])
def test_candidates_are_scored_where_they_arise(spark, sf, model, whole):
    pairs = workloads._candidates(spark, sf)
    want = workloads.fixed_scores(spark, sf, model, pairs=pairs, whole=whole)
    got = workloads.fixed_scores(spark, sf, model, whole=whole)
    key = lambda df: {(r["head"], r["tail"]): (r["predicted"], r["prob"]) for r in df.collect()}
    a, b = key(want), key(got)
    assert a.keys() == b.keys() and got.count() == len(b)
    assert all(a[k][0] == b[k][0] and abs(a[k][1] - b[k][1]) < 2e-6 for k in a)
    # no table of pairs is joined or shuffled
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert "dist_m" not in plan


@pytest.mark.parametrize("model", ["full", "dot"])
def test_places_of_many_words_are_scored_in_parts_by_tables(monkeypatch, model):
    rng = np.random.default_rng(4)
    vectors = rng.uniform(-1, 1, (300, fixed.WIDTH))
    ids = [rng.integers(0, 300, rng.integers(1, 9)).tolist() for _ in range(60)]
    side = paired.opener(np.arange(300), vectors)(pa.table({"id": list(range(60)), "ids": ids}))
    i, j = (x.ravel() for x in np.meshgrid(np.arange(60), np.arange(60)))
    delta = rng.random(len(i))
    want = np.concatenate([paired.probabilities(model, side, side, i[k : k + 1], j[k : k + 1], delta[k : k + 1]) for k in range(0, len(i), 7)])
    made, half = [], paired._half

    def seen(own, other, pairs, onto):
        made.append(((fixed.WIDTH + 1) * len(np.unique(own.tokens)) * len(other.tokens), pairs * own.tokens.shape[1] >= len(np.unique(own.tokens)) * len(other.tokens)))
        return half(own, other, pairs, onto)

    monkeypatch.setattr(paired, "_half", seen)
    monkeypatch.setattr(paired, "TABLE", 30000)
    got = paired.probabilities(model, side, side, i, j, delta)
    assert np.abs(got[::7] - want).max() < 1e-11
    assert len(made) > 2 and all(n <= 30000 and enough for n, enough in made)
