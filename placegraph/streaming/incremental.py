"""Streaming candidates, windows, de-duplication and repair."""

from __future__ import annotations

import json

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from placegraph.functions import geo, text


def arrivals(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    """Parquet folder as a stream of place arrivals."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def match(stream: DataFrame, anchors: DataFrame, d_th: float = 1500.0) -> DataFrame:
    """Pair each arriving place (place_id, lat, lon, ...) with the static anchors near it.

    Stateless: the anchors are covered by cells once, the stream side has one cell a row.
    """
    grid = geo.Grid(d_th)
    a = anchors.select(F.col("place_id").alias("tail"), F.col("lat").alias("a_lat"), F.col("lon").alias("a_lon"))
    a = a.withColumn("cell", F.explode(grid.cover(F.col("a_lat"), F.col("a_lon"))))
    s = stream.withColumn("cell", grid.cell(F.col("lat"), F.col("lon")))
    dist = geo.haversine_m(F.col("lat"), F.col("lon"), F.col("a_lat"), F.col("a_lon"))
    return s.join(a, "cell").withColumn("dist_m", dist).where(F.col("dist_m") <= d_th).drop("cell", "a_lat", "a_lon")


def similar_names(left: DataFrame, right: DataFrame, horizon: str = "1 hour", sim_percent: int = 60) -> DataFrame:
    """Stream-stream join: arrivals of one anchor within ``horizon`` with similar names.
    Both sides have ``ts, place_id, anchor, name``; watermarks bound the state."""
    a = left.withWatermark("ts", horizon).select(F.col("ts").alias("ts_a"), F.col("place_id").alias("id_a"), F.col("anchor").alias("anchor_a"), F.col("name").alias("name_a"))
    b = right.withWatermark("ts", horizon).select(F.col("ts").alias("ts_b"), F.col("place_id").alias("id_b"), F.col("anchor").alias("anchor_b"), F.col("name").alias("name_b"))
    near = F.expr(f"anchor_a = anchor_b and id_a > id_b and ts_b between ts_a - interval {horizon} and ts_a + interval {horizon}")
    return a.join(b, near).where(text.edits_within("name_a", "name_b", sim_percent)).select(F.col("id_a").alias("head"), F.col("id_b").alias("tail"), F.col("anchor_a").alias("anchor"))


def pairs_per_window(matched: DataFrame, late: str = "2 hours", *spec: str) -> DataFrame:
    """New pairs of each anchor per tumbling or sliding window; later rows are dropped."""
    w = F.window("ts", *(spec or ("1 hour",)))
    return matched.withWatermark("ts", late).groupBy(w.alias("w"), "tail").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "tail", "n")


def late_rows(query) -> int:
    """Rows that a streaming query's stateful operators have dropped as later than the watermark."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for op in dict(json.loads(p.json) if hasattr(p, "json") else p)["stateOperators"])


def visits(matched: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """Session windows of a place at an anchor."""
    w = F.session_window("ts", gap)
    return matched.withWatermark("ts", late).groupBy(w.alias("w"), "place_id", "tail").agg(F.count(F.lit(1)).alias("n")).select("place_id", "tail", F.col("w.start").alias("start"), "n")


def once(stream: DataFrame, key: list[str], late: str = "2 hours") -> DataFrame:
    """Arrivals without repeats within the watermark."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(key)


def best_container(predictions: DataFrame) -> DataFrame:
    """Incremental repair: per member the most probable container so far, emitted on change.
    ``predictions``: head bigint, tail bigint, prob double."""

    def update(key, batches, state):
        best = state.get if state.exists else None
        changed = False
        for pdf in batches:
            for tail, prob in zip(pdf["tail"], pdf["prob"], strict=True):
                if best is None or prob > best[1] or (prob == best[1] and tail < best[0]):
                    best, changed = (int(tail), float(prob)), True
        state.update(best)
        if changed:
            yield pd.DataFrame({"head": [key[0]], "tail": [best[0]], "prob": [best[1]]})

    return predictions.groupBy("head").applyInPandasWithState(update, "head bigint, tail bigint, prob double", "tail bigint, prob double", "update", "NoTimeout")


def best_container_batch(predictions: DataFrame) -> DataFrame:
    order = Window.partitionBy("head").orderBy(F.col("prob").desc(), "tail")
    return predictions.withColumn("r", F.row_number().over(order)).where("r = 1").select("head", "tail", "prob")
