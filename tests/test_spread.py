"""Work on short tables goes to all cores."""

import random

import numpy as np
import pytest

from placegraph import workloads
from placegraph.models import paired
from placegraph.operators import names, search


def plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


def test_words_of_places_are_not_left_to_the_task_that_reads_them(spark, sf):
    said = plan(workloads.token_places(spark, sf, 100, whole=True, letters=True)).splitlines()
    at = next(k for k, line in enumerate(said) if "Repartition" in line)
    assert any("md5" in line for line in said[:at]) and not any("sha" in line or "md5" in line for line in said[at:])


def test_letters_in_common_are_counted_by_occurrence():
    rng = random.Random(3)
    said = ["", "aab", "abab", "é" * 5, "漢字" * 3, *("".join(chr(rng.randrange(97, 97 + 600)) for _ in range(rng.randint(0, 40))) for _ in range(60))]
    a, b = names.Names(said, None), names.Names(said[::-1], None)
    (x, r), (y, s) = names._common([a, b])
    common = names._shared(x, y) + np.minimum(r[:, None], s[None, :])
    for i, p in enumerate(a.names):
        for j, q in enumerate(b.names):
            true = sum(min(p.count(c), q.count(c)) for c in set(p))
            # never less than the truth, and the same where every letter has a bit
            assert common[i, j] >= true and (r[i] or s[j] or common[i, j] == true)


@pytest.mark.parametrize("k", [1, 3])
def test_means_of_the_nearest_places(spark, k):
    rng = random.Random(7)
    spots = [(i, min(90.0, lat + rng.uniform(-0.004, 0.004)), lon + rng.uniform(-0.004, 0.004), [rng.randint(0, 24)]) for i, (lat, lon) in enumerate(((0.0, 179.999), (89.998, 20.0), (-40.0, 5.0)) * 20)]
    spots = [(i, lat, lon - 360 if lon > 180 else lon, ids) for i, lat, lon, ids in spots]
    vectors = np.random.default_rng(1).uniform(-1, 1, (20, 8))
    df = spark.createDataFrame(spots, "place_id bigint, lat double, lon double, ids array<int>")
    got = {r["head"]: r["N"] for r in search.nearest_means(df, 300.0, k, paired.opener(np.arange(20), vectors)).collect()}
    want = {}
    for i, lat, lon, _ in spots:
        gaps = [(names.metres("haversine", *(np.array(v) for v in (lat, lon, y, x))), j, ids[0]) for j, y, x, ids in spots if j != i]
        near = sorted((np.floor(g * 1000 + 0.5), j, w) for g, j, w in gaps if g <= 300.0)[:k]
        if any(w < 20 for *_, w in near):  # words without a vector count as none
            want[i] = np.mean([vectors[w] for *_, w in near if w < 20], axis=0)
    assert got.keys() == want.keys() and len(want) > 20
    assert all(np.abs(np.array(got[i]) - want[i]).max() < 1e-12 for i in want)
