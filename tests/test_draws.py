"""What is drawn makes no row for a run."""

import hashlib
import random

import numpy as np
import pyarrow as pa
import pytest

from placegraph import workloads
from placegraph.functions import digest
from placegraph.models.nets import RELATIONS
from placegraph.operators import experiments, metrics


def plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


@pytest.mark.parametrize(("low", "high"), [(0, 0), (1, 35), (20, 60)])
def test_draws_are_those_of_md5(low, high):
    rng = random.Random(low)
    texts = [bytes(rng.randrange(256) for _ in range(rng.randint(low, high))) for _ in range(50)]
    ends, some = digest.Ends(texts), np.array([3, 40])
    for start in (b"", b"r/full/0/", b"r/content_masking/9/", b"x" * 56):
        want = [int(hashlib.md5(start + x).hexdigest()[:7], 16) for x in texts]
        assert digest.draws(start, ends).tolist() == want
        assert digest.draws(start, ends, some).tolist() == [want[k] for k in some]


def test_runs_are_counted_without_a_row_for_each(spark, sf):
    models = ("full", "content_masking")
    want = metrics.relation_prf(workloads.stored_predictions(spark, sf, models), by=["model", "region", "run"])
    got = workloads.w09_runs(spark, sf, models)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    assert "MapInArrow" in plan(got) and "md5" not in plan(got)
    none = spark.createDataFrame([], "head bigint, tail bigint, relation string, region int")
    assert workloads.drawn_counts(none, models, 2).count() == 0


def test_pairs_are_labelled_where_they_arise(spark, sf):
    want = workloads.labelled_in(spark, sf, (0, 1, 3))
    got = workloads.labelled_where_they_arise(spark, sf, (0, 1, 3))
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())) != []
    # no table of pairs is joined: what follows the groups is a projection at most
    assert "FlatMapGroupsInArrow" in plan(workloads.w09_runs(spark, sf, ("full",))).split("Join")[0]


def test_a_pair_has_a_row_for_each_true_edge():
    place = lambda ids, region, to, code: pa.table({"id": ids, "region": pa.array(region, pa.int32()), "to": pa.array(to, pa.list_(pa.int64())), "code": pa.array(code, pa.list_(pa.int32()))})
    heads = place([7, 3, 9], [0, 4, None], [[20, 10, 20, 99], None, [10]], [[1, 0, 4, 2], None, [1]])
    tails = place([20, 10], [0, 0], [None, None], [None, None])
    i, j = np.array([1, 0, 0, 2, 0]), np.array([0, 0, 1, 1, 1])
    rows = lambda regions: [r for b in experiments.labeller(RELATIONS, regions)(heads, tails, i, j, i * 1.0) for r in zip(*b.to_pydict().values())]
    seven = [(7, 20, RELATIONS[0], 0), (7, 20, RELATIONS[3], 0), (7, 10, None, 0), (7, 10, None, 0)]
    assert rows((0, 1)) == seven
    assert rows(None) == [(3, 20, "unknown", 4), *seven[:3], (9, 10, RELATIONS[0], None), seven[3]]
    assert rows((2,)) == []
