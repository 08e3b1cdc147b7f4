"""Position as the vector of a fixed grid tile; a distance as a difference of tile vectors."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placegraph.functions import geo, text


def tile_buckets(places: DataFrame, n_buckets: int, cell_deg: float = 0.01) -> DataFrame:
    """``place_id`` and the bucket of its tile; a place without position has none."""
    tile = geo.tile_id(F.col("lat"), F.col("lon"), cell_deg)
    key = F.concat(tile["row"].cast("string"), F.lit("/"), tile["col"].cast("string"))
    return places.select("place_id", text.md5_bucket(key, n_buckets).cast("int").alias("tile"))


def tile_gaps(pairs: DataFrame, places: DataFrame, vectors: DataFrame, n_buckets: int, cell_deg: float = 0.01) -> DataFrame:
    """``pairs`` (head, tail, ...) with ``gap``: the tile vector of the head minus the tail's.

    ``vectors`` holds one row a bucket (bucket, vector); buckets are few whatever the number
    of places. Only ids and buckets are joined by place. Pairs without a gap get null.
    """
    at = tile_buckets(places, n_buckets, cell_deg)
    head, tail = at.toDF("head", "head_tile"), at.toDF("tail", "tail_tile")
    hv, tv = vectors.select(F.col("bucket").alias("head_tile"), F.col("vector").alias("hv")), vectors.select(F.col("bucket").alias("tail_tile"), F.col("vector").alias("tv"))
    both = pairs.join(head, "head", "left").join(tail, "tail", "left").join(hv, "head_tile", "left").join(tv, "tail_tile", "left")
    gap = F.zip_with("hv", "tv", lambda a, b: a - b)
    return both.select(*pairs.columns, gap.alias("gap"))
