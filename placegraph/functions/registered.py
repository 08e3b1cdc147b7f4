"""Functions for SQL users: names starting with ``pg_``."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from placegraph.functions.geo import cells_of_circle


def register(spark: SparkSession) -> None:
    """SQL functions stay inside the engine; the table and aggregate functions are Python."""
    hav = "12742000.0D * asin(sqrt(least(1.0D, pow(sin((radians(lat2) - radians(lat1)) / 2), 2) + cos(radians(lat1)) * cos(radians(lat2)) * pow(sin((radians(lon2) - radians(lon1)) / 2), 2))))"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION pg_haversine(lat1 DOUBLE, lon1 DOUBLE, lat2 DOUBLE, lon2 DOUBLE) RETURNS DOUBLE RETURN {hav}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION pg_edit_sim(a STRING, b STRING) RETURNS DOUBLE RETURN CASE WHEN greatest(length(a), length(b)) = 0 THEN 1.0D ELSE 1.0D - levenshtein(a, b) / greatest(length(a), length(b)) END")
    spark.udtf.register("pg_cells_of_circle", F.udtf(_Cells, returnType="cell: bigint"))
    spark.udf.register("pg_mean_vector", F.pandas_udf(_mean_vector, "array<double>"))


class _Cells:
    def eval(self, lat: float, lon: float, radius_m: float):
        for c in cells_of_circle(lat, lon, radius_m):
            yield (c,)


def _mean_vector(v: pd.Series) -> list:
    return np.mean(np.stack(v.to_numpy()), 0).tolist()
