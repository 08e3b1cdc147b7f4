from pyspark.sql import functions as F

from placegraph.functions import registered
from placegraph.operators import candidates as cands
from placegraph.sources import io
from placegraph.sources import placelayer as layer
from placegraph.streaming import incremental


def replay(spark, stream, name, mode="append"):
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def test_matcher_equals_batch(spark, sf, tmp_path):
    p = layer.places(spark, sf).select("place_id", "lat", "lon", "is_anchor")
    p.where("is_anchor = 0").write.parquet(str(tmp_path / "in"))
    anchors = p.where("is_anchor = 1")
    stream = incremental.arrivals(spark, str(tmp_path / "in"), p.schema)
    got = replay(spark, incremental.match(stream, anchors).select(F.col("place_id").alias("head"), "tail"), "matched")
    want = cands.near_anchor_pairs(p.where("is_anchor = 0"), anchors).select("head", "tail")
    assert set(map(tuple, got.collect())) == set(map(tuple, want.collect()))


def test_repair_keeps_the_best_container(spark, tmp_path):
    rows = [(1, 100, 0.6), (1, 200, 0.8), (2, 100, 0.3)]
    df = spark.createDataFrame(rows, "head bigint, tail bigint, prob double")
    df.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(df.schema).parquet(str(tmp_path / "in"))
    got = replay(spark, incremental.best_container(stream), "best", "update")
    assert set(map(tuple, got.collect())) == set(map(tuple, incremental.best_container_batch(df).collect()))


def test_windows_and_repeats(spark, tmp_path):
    df = spark.sql("select * from values (1, 9, timestamp'2024-01-01 00:05:00'), (1, 9, timestamp'2024-01-01 00:05:00'), (2, 9, timestamp'2024-01-01 01:05:00'), (3, 9, timestamp'2024-01-01 09:00:00') as t(place_id, tail, ts)")
    df.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(df.schema).parquet(str(tmp_path / "in"))
    once = incremental.once(stream, ["place_id", "ts"])
    assert replay(spark, once, "once").count() == 3
    n = replay(spark, incremental.pairs_per_window(stream), "hourly").collect()
    assert sum(r["n"] for r in n) in (3, 4)


def test_similar_names_of_two_streams(spark, tmp_path):
    rows = [(1, 9, "corner bakery north", "2024-01-01 00:05:00"), (2, 9, "corner bakery nort", "2024-01-01 00:25:00"), (3, 9, "tool shop", "2024-01-01 00:25:00"), (4, 8, "corner bakery north", "2024-01-01 00:25:00"), (5, 9, "corner bakery north", "2024-01-01 05:00:00")]
    df = spark.createDataFrame(rows, "place_id bigint, anchor bigint, name string, ts string").withColumn("ts", F.to_timestamp("ts"))
    df.write.parquet(str(tmp_path / "in"))
    one, two = (spark.readStream.schema(df.schema).parquet(str(tmp_path / "in")) for _ in range(2))
    got = replay(spark, incremental.similar_names(one, two), "similar").collect()
    assert [tuple(r) for r in got] == [(2, 1, 9)]


def test_late_rows_are_counted(spark, tmp_path):
    """Rows of a later file that are older than the watermark of the files before."""
    path = str(tmp_path / "in")
    q = None
    for k, hours in enumerate(([1, 9], [9, 10], [1, 2, 10])):
        df = spark.createDataFrame([(k * 10 + i, 7, f"2024-01-01 {h:02d}:00:00") for i, h in enumerate(hours)], "place_id bigint, tail bigint, ts string").withColumn("ts", F.to_timestamp("ts"))
        df.coalesce(1).write.mode("append").parquet(path)
        stream = spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)
        q = incremental.pairs_per_window(stream).writeStream.format("noop").outputMode("update").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
        q.awaitTermination()
    assert incremental.late_rows(q) == 2


def test_readers_and_sinks(spark, tmp_path):
    (tmp_path / "p.csv").write_text("id,title,x,y,note\n1,Tea,1.0,2.0,a\n2,Bad,abc,2.0,b\n3,Far,95,0,c\n")
    got = io.read_places(spark, str(tmp_path / "p.csv"), "csv", {"place_id": "id", "name": "title", "lat": "x", "lon": "y"}, header=True)
    rows = {r["place_id"]: r for r in got.collect()}
    assert rows[1]["is_valid"] and rows[1]["attrs"] == {"note": "a"}
    assert not rows[2]["is_valid"] and not rows[3]["is_valid"]
    edges = spark.createDataFrame([(1, "part_of", 9, 0.5)], "head bigint, relation string, tail bigint, prob double")
    io.write_edges(edges, str(tmp_path / "e"))
    assert spark.read.parquet(str(tmp_path / "e")).where("relation = 'part_of'").count() == 1
    io.write_triples(edges, str(tmp_path / "t"))
    assert spark.read.text(str(tmp_path / "t")).first()[0] == "<place/1> <relation/part_of> <place/9> ."


def test_paged_source(spark, tmp_path):
    import json

    (tmp_path / "0.json").write_text(json.dumps({"results": [{"id": 1, "name": "a", "lat": 1.0, "lon": 2.0}]}))
    spark.dataSource.register(io.PagedPlaces)
    got = spark.read.format("paged_places").option("pages", str(tmp_path / "0.json")).load()
    assert got.select("place_id", "name").first() == (1, "a")


def test_sql_functions(spark):
    registered.register(spark)
    row = spark.sql("select pg_haversine(0.0, 0.0, 0.0, 1.0) d, pg_edit_sim('abc', 'abd') s").first()
    assert abs(row["d"] - 111_194.9) < 1 and abs(row["s"] - 2 / 3) < 1e-9
    assert spark.sql("select count(*) from pg_cells_of_circle(0.0D, 0.0D, 1500.0D)").first()[0] >= 4
