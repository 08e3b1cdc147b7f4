"""Token buckets and padded batches."""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from placegraph.functions import geo, text
from placegraph.operators.tiles import tile_buckets


def bucket(token: str, n: int) -> int:
    return int(hashlib.md5(token.encode()).hexdigest()[:7], 16) % n


def bucket_ids(words: Column, n: int) -> Column:
    return F.transform(words, lambda w: text.md5_bucket(w, n).cast("int"))


def pair_features(pairs: DataFrame, places: DataFrame, n_buckets: int, d_th: float = 1500.0, max_len: int = 128, geohash: int = 8, neighbours: int = 4, radius: float = 150.0, metric: str = "haversine", clip: bool = True, n_tiles: int = 1024, tile_deg: float = 0.01) -> DataFrame:
    """``pairs`` (head, tail, and whatever else) with the columns that the nets read.

    Tokens are attached by two joins on the place id, after the candidates are known, so
    the distance join itself moves only narrow rows. A pair and its three markers take at
    most ``max_len`` tokens; a short side leaves its room to the other.
    """
    said = F.concat(*(F.concat(F.array(F.lit(n)), text.words(F.col(n))) for n in ("name", "category", "address")))
    letters = F.filter(F.split(geo.geohash(F.col("lat"), F.col("lon"), geohash), ""), lambda c: c != "")
    around = neighbour_words(places, radius, neighbours)
    named = F.size(text.words(F.col("name"))) + 1
    places_on = places.join(around, "place_id", "left").join(tile_buckets(places, n_tiles, tile_deg), "place_id", "left")
    rows = places_on.select(
        "place_id", "lat", "lon",
        F.slice(bucket_ids(said, n_buckets), 1, max_len - 3).alias("ids"),
        bucket_ids(F.transform(letters, lambda c: F.concat(F.lit("geohash "), c)), n_buckets).alias("geo"),
        F.coalesce(bucket_ids(F.col("around"), n_buckets), F.array().cast("array<int>")).alias("near"),
        named.alias("named"), F.coalesce("tile", F.lit(-1)).alias("tile"),
    )
    h = rows.toDF("head", "h_lat", "h_lon", "head_ids", "geo_h", "near_h", "head_named", "head_tile")
    t = rows.toDF("tail", "t_lat", "t_lon", "tail_ids", "geo_t", "near_t", "tail_named", "tail_tile")
    dist = geo.METRICS[metric](F.col("h_lat"), F.col("h_lon"), F.col("t_lat"), F.col("t_lon"))
    scale = d_th / geo.DEGREE_M if metric == "euclidean_degrees" else d_th
    delta = dist / scale
    joined = pairs.join(h, "head").join(t, "tail")
    head_ids, tail_ids = text.shared_room(F.col("head_ids"), F.col("tail_ids"), max_len - 3)
    joined = joined.withColumns({"head_ids": head_ids, "tail_ids": tail_ids})
    return joined.withColumn("delta", F.least(delta, F.lit(1.0)) if clip else delta).withColumn("near", F.concat("near_h", "near_t")).drop("h_lat", "h_lon", "t_lat", "t_lon", "near_h", "near_t")


def neighbour_words(places: DataFrame, radius: float, k: int) -> DataFrame:
    """Category words of the ``k`` nearest places within ``radius`` metres."""
    from placegraph.operators.candidates import near_anchor_pairs

    pairs = near_anchor_pairs(places, places, radius)
    nearest = pairs.withColumn("r", F.row_number().over(Window.partitionBy("head").orderBy("dist_m", "tail"))).where(F.col("r") <= k)
    said = nearest.join(places.select(F.col("place_id").alias("tail"), F.coalesce("category", F.lit("none")).alias("said")), "tail")
    return said.groupBy(F.col("head").alias("place_id")).agg(F.transform(F.array_sort(F.collect_list(F.struct("r", "said"))), lambda x: x["said"]).alias("around"))


def padded(lists, width: int | None = None) -> np.ndarray:
    lists = [np.asarray(x if x is not None else [], dtype=np.int64) for x in lists]
    width = width or max([1, *(len(x) for x in lists)])
    out = np.full((len(lists), width), -1, dtype=np.int64)
    for i, x in enumerate(lists):
        out[i, : min(len(x), width)] = x[:width]
    return out


def batch_of(pdf, index: dict[int, int] | None = None) -> dict:
    index = index or {}

    def column(name: str, missing: int) -> np.ndarray:
        return pdf[name].to_numpy(dtype=np.int64) if name in pdf else np.full(len(pdf), missing)

    return {
        "head": padded(pdf["head_ids"]),
        "tail": padded(pdf["tail_ids"]),
        "geo_h": padded(pdf["geo_h"]),
        "geo_t": padded(pdf["geo_t"]),
        "near": padded(pdf["near"], 8),
        "delta": pdf["delta"].to_numpy(dtype=float),
        "head_named": column("head_named", 1 << 30),
        "tail_named": column("tail_named", 1 << 30),
        "head_tile": column("head_tile", -1),
        "tail_tile": column("tail_tile", -1),
        "head_at": np.array([index.get(x, -1) for x in pdf["head"]], dtype=np.int64),
        "tail_at": np.array([index.get(x, -1) for x in pdf["tail"]], dtype=np.int64),
    }
