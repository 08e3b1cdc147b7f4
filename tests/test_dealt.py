"""Pairs of cells are dealt to all cores."""

import numpy as np

from placegraph.operators import names
from placegraph.sources import placelayer as layer


def plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


def test_candidates_are_dealt_to_all_cores(spark, sf):
    p = layer.places(spark, sf)
    m, a = p.where("is_anchor = 0"), p.where("is_anchor = 1")
    said = plan(names.around_anchors(m, a, 1500.0, "haversine")).splitlines()
    at = next(k for k, line in enumerate(said) if "FlatMapGroupsInArrow" in line)
    assert any("RepartitionByExpression [x" in line for line in said[at : at + 4])


def test_the_least_shared_anchor_of_many():
    held = np.zeros((3, 700), bool)
    held[0, [10, 300, 699]] = held[1, [300, 699]] = held[2, 699] = True
    bits, one = names._bits(held), np.array([0, 1, 2, 0])
    assert names._least(bits, one, bits, np.array([1, 2, 0, 0])).tolist() == [300, 699, 699, 10]
