import random

import pytest

from placegraph.operators import candidates as cands
from placegraph.operators import names
from placegraph.sources import placelayer as layer


def edits(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a):
        new = [i + 1]
        for j, y in enumerate(b):
            new.append(min(row[j] + (x != y), row[j + 1] + 1, new[-1] + 1))
        row = new
    return row[-1]


@pytest.mark.parametrize(("letters", "most", "n"), [("ab ", 9, 60), ("abcé漢", 140, 30), ("ab", 66, 60)])
def test_similar_is_the_edit_distance(letters, most, n):
    rng = random.Random(most)
    made = lambda: sorted({"".join(rng.choice(letters) for _ in range(rng.randint(0, most))) for _ in range(n)}, key=lambda s: (-len(s), s))
    a, b = made(), made()
    for percent in (40, 60):
        got = sorted(r for i, j, e, _ in names.similar(names.Names(a, None), names.Names(b, None), False, percent) for r in zip(i.tolist(), j.tolist(), e.tolist()))
        longest = lambda x, y: max(len(x), len(y))
        assert got == sorted((i, j, edits(x, y)) for i, x in enumerate(a) for j, y in enumerate(b) if 100 * (longest(x, y) - edits(x, y)) >= percent * longest(x, y))


def rows(spark):
    """Members and anchors on both sides of the antimeridian and around a pole."""
    rng = random.Random(5)
    spots = [(rng.choice((-0.02, 0.0, 0.02)) + base, lon + rng.choice((-0.01, 0.01)) * k) for base, lon in ((0.0, 179.995), (89.97, 20.0), (40.0, 5.0)) for k in range(8)]
    said = ["corner kitchen", "cornr kitchen", "blue bar", "blue  bar", "", None, "bar blue", "hall"]
    data = []
    for k, (lat, lon) in enumerate(spots):
        lon = lon - 360.0 if lon > 180 else lon
        data += [(1000 + k, None, lat, lon, 1)] + [(10 * k + x, rng.choice(said), lat + rng.uniform(-0.008, 0.008), lon, 0) for x in range(6)]
    return spark.createDataFrame(data, "place_id bigint, name string, lat double, lon double, is_anchor int")


@pytest.mark.parametrize("metric", ["haversine", "euclidean"])
@pytest.mark.parametrize("sim", ["edit", "jaccard"])
def test_around_anchors_gives_the_pairs_of_the_near_table(spark, metric, sim):
    p = rows(spark)
    m, a = p.where("is_anchor = 0"), p.where("is_anchor = 1")
    near = cands.near_anchor_pairs(m, a, 1500.0, metric)
    want = sorted(map(tuple, cands.similar_name_pairs(near, p, sim).collect()))
    for tile in (16384, 24):
        got = names.around_anchors(m, a, 1500.0, metric, sim, tile=tile)
        assert sorted(map(tuple, got.select("head", "tail", "anchor").collect())) == want
    assert len(want) > 20


def test_counts_and_candidates_without_a_join_under_each_anchor(spark, sf):
    p = layer.places(spark, sf)
    m, a = p.where("is_anchor = 0"), p.where("is_anchor = 1")
    counted = names.around_anchors(m, a, 1500.0, "haversine", sim_percent=40, counted=True).collect()
    near = cands.near_anchor_pairs(m, a)
    for s in (40, 60):
        assert sum(r["n"] for r in counted if r["reached"] >= s) == cands.similar_name_pairs(near, p, sim_percent=s).count()
    plan = cands.spatial_filter(p)._jdf.queryExecution().optimizedPlan().toString()
    assert "levenshtein" not in plan and "array_intersect" not in plan
