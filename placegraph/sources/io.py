"""Readers that map foreign tables to places, sinks for edges, and a paged source."""

from __future__ import annotations

import json

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def read_places(spark: SparkSession, path: str, fmt: str, mapping: dict[str, str], schema: str | None = None, **options) -> DataFrame:
    """Foreign file of places as ``place_id, name, address, category, lat, lon, attrs``.

    Permissive: rows that do not parse, or whose coordinates are missing or out of range,
    are told apart by ``is_valid`` and not dropped.
    """
    reader = spark.read.format(fmt).options(**options)
    df = (reader.schema(schema) if schema else reader).load(path)
    return to_places(df, mapping)


def read_jdbc(spark: SparkSession, url: str, table: str, column: str, low: int, high: int, partitions: int, mapping: dict[str, str], **options) -> DataFrame:
    """Places of a database, read in ``partitions`` ranges of a numeric column (its driver
    is not shipped here)."""
    reader = spark.read.format("jdbc").options(url=url, dbtable=table, partitionColumn=column, lowerBound=low, upperBound=high, numPartitions=partitions, **options)
    return to_places(reader.load(), mapping)


def to_places(df: DataFrame, mapping: dict[str, str]) -> DataFrame:
    """``mapping``: our column to theirs; all other columns go to ``attrs``."""
    used = set(mapping.values())
    rest = [c for c in df.columns if c not in used]
    wanted = lambda n: F.col(f"`{mapping[n]}`") if n in mapping else F.lit(None)
    number = lambda n: wanted(n).try_cast("double")
    attrs = F.map_filter(F.create_map(*(x for c in rest for x in (F.lit(c), F.col(f"`{c}`").cast("string")))), lambda k, v: v.isNotNull()) if rest else F.create_map().cast("map<string,string>")
    address = F.concat_ws(" ", wanted("address").cast("string"), wanted("zip").cast("string"))
    out = df.select(
        wanted("place_id").try_cast("bigint").alias("place_id"), wanted("name").cast("string").alias("name"),
        F.when(address != "", address).alias("address"), wanted("category").cast("string").alias("category"),
        number("lat").alias("lat"), number("lon").alias("lon"), attrs.alias("attrs"),
    )
    return out.withColumn("category_list", F.split("category", ";")).withColumn("is_valid", valid(F.col("lat"), F.col("lon")) & F.col("place_id").isNotNull())


def valid(lat: Column, lon: Column) -> Column:
    return F.coalesce(lat.between(-90, 90) & lon.between(-180, 180), F.lit(False))


def write_edges(edges: DataFrame, path: str) -> None:
    """Edges by relation, near edges of a head in one file."""
    edges.repartition("relation", "head").sortWithinPartitions("head").write.mode("overwrite").partitionBy("relation").parquet(path)


def write_triples(edges: DataFrame, path: str) -> None:
    line = F.concat(F.lit("<place/"), F.col("head").cast("string"), F.lit("> <relation/"), F.col("relation"), F.lit("> <place/"), F.col("tail").cast("string"), F.lit("> ."))
    edges.select(line.alias("value")).write.mode("overwrite").text(path)


class _Page(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _PagedReader(DataSourceReader):
    def __init__(self, options):
        self.paths = sorted(p for p in options.get("pages", "").split(",") if p)

    def partitions(self):
        return [_Page(p) for p in self.paths]

    def read(self, partition):
        with open(partition.path) as page:
            for r in json.load(page)["results"]:
                yield (r.get("id"), r.get("name"), r.get("lat"), r.get("lon"), json.dumps(r))


class PagedPlaces(DataSource):
    """Pages of a place service stored as JSON files, one partition a page. The paths must
    be readable where the tasks run. Register with ``spark.dataSource.register``."""

    @classmethod
    def name(cls):
        return "paged_places"

    def schema(self):
        return "place_id bigint, name string, lat double, lon double, raw string"

    def reader(self, schema):
        return _PagedReader(self.options)
