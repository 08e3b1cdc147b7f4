"""Searches on the finished graph, and the proximity search it is compared with."""

from __future__ import annotations

from collections.abc import Iterator
from math import cos, pi, radians

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from placegraph.functions import geo
from placegraph.operators.names import metres


def anchors_with(edges: DataFrame, places: DataFrame, kind: str, member_category: str, relation: str) -> DataFrame:
    """Anchors of a kind that have a member of a category by a relation, and how many."""
    a = places.where((F.col("is_anchor") == 1) & (F.col("category") == kind)).select(F.col("place_id").alias("tail"), F.col("name").alias("anchor_name"))
    m = places.where(F.col("category") == member_category).select(F.col("place_id").alias("head"))
    found = edges.where(F.col("relation") == relation).join(a, "tail").join(m, "head", "left_semi")
    return found.groupBy(F.col("tail").alias("anchor"), "anchor_name").agg(F.countDistinct("head").alias("members"))


def nearby(places: DataFrame, lat: float, lon: float, radius_m: float, k: int) -> DataFrame:
    """The ``k`` nearest places within a radius: a box that reaches the scan, then the distance."""
    up = radius_m / geo.DEGREE_M * 1.001
    along = up / max(cos(radians(min(abs(lat) + up, 89.9))), 1e-6)
    box = places.where(F.col("lat").between(lat - up, lat + up) & F.col("lon").between(lon - along, lon + along))
    near = box.withColumn("dist_m", geo.haversine_m(F.col("lat"), F.col("lon"), F.lit(lat), F.lit(lon))).where(F.col("dist_m") <= radius_m)
    top = near.orderBy(F.round("dist_m", 3), "place_id").limit(k)
    return top.select("place_id", "dist_m", F.row_number().over(Window.orderBy(F.round("dist_m", 3), "place_id")).alias("rank"))


def knn_anchors(near: DataFrame, k: int) -> DataFrame:
    """The ``k`` nearest anchors of each member, from near pairs."""
    order = Window.partitionBy("head").orderBy(F.round("dist_m", 3), "tail")
    return near.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def nearest_means(places: DataFrame, radius_m: float, k: int, opened) -> DataFrame:
    """``head, N``, the mean of the mean vectors of the ``k`` nearest other places in a radius;
    ties to the smaller id. A place has one cell and is shown to each cell that its circle
    touches, so all neighbours of a place meet it in its own cell and no pair is shuffled."""
    grid = geo.Grid(radius_m, 4.0)
    lat, lon = F.col("lat"), F.col("lon")
    rows = places.where(lat.between(-90, 90) & lon.between(-180, 180)).select(F.col("place_id").alias("id"), "lat", "lon", "ids", grid.cell(lat, lon).alias("own"), F.explode(grid.cover(lat, lon)).alias("cell"))
    sc = rows.sparkSession.sparkContext
    n = max(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), 8 * sc.defaultParallelism)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group = pa.Table.from_batches(list(batches)).sort_by("id")
        ids, y, x, own, cell = (group.column(c).to_numpy() for c in ("id", "lat", "lon", "own", "cell"))
        mine = np.flatnonzero(own == cell)
        if not len(mine):
            return
        p = opened(group)
        known = p.size > 0
        means = np.zeros((len(ids), p.vectors.shape[1]))
        some = p.take(np.flatnonzero(known))
        means[known] = some.mean()
        spot = np.stack([np.cos(np.radians(y)) * np.cos(np.radians(x)), np.cos(np.radians(y)) * np.sin(np.radians(x)), np.sin(np.radians(y))], 1)
        most = (1 - cos(min(radius_m / geo.EARTH_M, pi))) * 1.001 + 1e-14
        step = max(1, (1 << 20) // len(ids))
        for lo in range(0, len(mine), step):
            at = mine[lo : lo + step]
            # the product has about sixteen digits of one: it leaves few, and they are measured
            i, j = np.nonzero(1 - spot[at] @ spot.T <= most)
            gap = metres("haversine", y[at[i]], x[at[i]], y[j], x[j])
            good = (gap <= radius_m) & (ids[at[i]] != ids[j])
            i, j, gap = i[good], j[good], np.floor(gap[good] * 1000 + 0.5)
            order = np.lexsort((gap, i))  # the first of equals is that of the smaller id
            i, j = i[order], j[order]
            rank = np.arange(len(i)) - np.searchsorted(i, i)
            total, n = np.zeros((len(at), means.shape[1])), np.zeros(len(at))
            for r in range(k):
                some = (rank == r) & known[j]
                total[i[some]] += means[j[some]]
                n[i[some]] += 1
            found = n > 0
            if found.any():
                flat = (total[found] / n[found][:, None]).ravel()
                offsets = pa.array(np.arange(0, len(flat) + 1, means.shape[1], dtype=np.int32))
                yield pa.RecordBatch.from_arrays([pa.array(ids[at][found]), pa.ListArray.from_arrays(offsets, pa.array(flat))], names=["head", "N"])

    run.__annotations__ = {"batches": Iterator[pa.RecordBatch], "return": Iterator[pa.RecordBatch]}
    return rows.repartition(n, "cell").groupBy("cell").applyInArrow(run, "head bigint, N array<double>")
