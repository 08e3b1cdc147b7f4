import numpy as np
import pytest
from pyspark.sql import functions as F

from placegraph.functions import geo, text
from placegraph.operators import candidates as cands


def points(spark, rows):
    return spark.createDataFrame(rows, "place_id bigint, lat double, lon double")


@pytest.mark.parametrize("radius", [1.0, 300.0, 50_000.0])
@pytest.mark.parametrize("factor", [1.0, 2.0])
def test_cell_join_equals_brute_force(spark, radius, factor):
    rng = np.random.default_rng(int(radius))
    spots = [(0.0, 0.0), (89.999, 10.0), (-90.0, 5.0), (10.0, 179.9999), (10.0, -179.9999), (51.5, -0.1), (90.0, 0.0)]
    rows = []
    for lat, lon in spots:
        for _ in range(12):
            far = radius / 111_195 * rng.uniform(0, 1.6)
            turn = rng.uniform(0, 2 * np.pi)
            a = float(np.clip(lat + far * np.cos(turn), -90, 90))
            b = lon + far * np.sin(turn) / max(np.cos(np.radians(min(abs(a), 89.99))), 1e-4)
            rows.append((len(rows), a, float((b + 180) % 360 - 180)))
    members, anchors = points(spark, rows), points(spark, [(10_000 + i, a, b) for i, a, b in rows])
    got = cands.near_anchor_pairs(members, anchors, radius, factor=factor).select("head", "tail")
    want = cands.near_anchor_pairs_bruteforce(members, anchors, radius).select("head", "tail")
    assert got.count() == got.distinct().count()
    assert set(map(tuple, got.collect())) == set(map(tuple, want.collect()))


def test_bad_coordinates_and_empty_tables(spark):
    members = points(spark, [(1, None, 0.0), (2, 95.0, 0.0), (3, 0.0, 0.0)])
    anchors = points(spark, [(9, 0.0, 0.0)])
    assert [tuple(r) for r in cands.near_anchor_pairs(members, anchors, 10).collect()] == [(3, 9, 0.0)]
    assert cands.near_anchor_pairs(members.limit(0), anchors, 10).count() == 0


def test_table_function_agrees_with_columns(spark):
    for lat, lon in [(0.0, 0.0), (60.0, 179.99), (-89.99, 3.0)]:
        row = spark.range(1).select(geo.Grid(1500.0).cover(F.lit(lat), F.lit(lon)).alias("c")).first()["c"]
        assert sorted(row) == sorted(geo.cells_of_circle(lat, lon, 1500.0))


def test_haversine_and_euclid(spark):
    d = lambda *p: spark.range(1).select(geo.haversine_m(*(F.lit(x) for x in p))).first()[0]
    assert d(1.0, 2.0, 1.0, 2.0) == 0
    assert d(1.0, 2.0, 3.0, 4.0) == pytest.approx(d(3.0, 4.0, 1.0, 2.0))
    assert d(0.0, 0.0, 0.0, 180.0) == pytest.approx(np.pi * geo.EARTH_M)
    flat = spark.range(1).select(geo.euclidean(F.lit(1.0), F.lit(2.0), F.lit(1.001), F.lit(2.001), "equirect_m")).first()[0]
    assert flat == pytest.approx(d(1.0, 2.0, 1.001, 2.001), rel=1e-3)


def test_geohash_known_values_and_prefix(spark):
    h = lambda p: spark.range(1).select(geo.geohash(F.lit(57.64911), F.lit(10.40744), p)).first()[0]
    assert h(8) == "u4pruydq"
    assert all(h(8).startswith(h(p)) for p in range(1, 9))


def test_polygon(spark):
    square = F.array(*(F.struct(F.lit(x).alias("x"), F.lit(y).alias("y")) for x, y in ((0.0, 0.0), (2.0, 0.0), (2.0, 2.0), (0.0, 2.0))))
    row = spark.range(1).select(geo.point_in_polygon(F.lit(1.0), F.lit(1.0), square).alias("a"), geo.point_in_polygon(F.lit(3.0), F.lit(1.0), square).alias("b")).first()
    assert (row.a, row.b) == (True, False)


def test_similarities_and_serialisation(spark):
    df = spark.createDataFrame([("green tea", "gren tea", None), ("", "", ""), ("abc", "xyz", "q")], "a string, b string, c string")
    got = df.select(text.edit_similarity(F.col("a"), F.col("b")).alias("e"), text.edits_within("a", "b", 60).alias("w"), text.jaccard(F.col("a"), F.col("b")).alias("j"), text.serialize_place({"name": F.col("a"), "address": F.col("c")}).alias("s")).collect()
    assert got[0].e == pytest.approx(1 - 1 / 9) and got[0].w and got[0].j == pytest.approx(1 / 3)
    assert got[0].s == "COL name VAL green tea"
    assert got[1].e == 1.0 and got[1].j == 1.0 and got[1].s == ""
    assert got[2].e == 0 and not got[2].w


def test_pair_tokens_and_pieces(spark):
    df = spark.createDataFrame([(["a"] * 10, ["b"] * 2)], "h array<string>, t array<string>")
    cut = df.select(text.pair_tokens(F.col("h"), F.col("t"), 8).alias("x"), text.pair_tokens(F.col("h"), F.col("t"), 8, True).alias("y")).first()
    assert len(cut.x) == 8 and "b" not in cut.x
    assert cut.y.count("b") == 2 and cut.y.count("a") == 3
    pieces = spark.createDataFrame([("parking zz",), (None,)], "s string").select(text.subword_tokens(F.col("s"), ["park", "##ing", "z"]).alias("p")).collect()
    assert pieces[0].p == ["park", "##ing", "[UNK]"] and pieces[1].p == []
