"""Place layers derived from the given tables, with planted relation truth.

Suppliers become anchors and parts become members of a home anchor; distance, direction,
name and attributes follow from keys alone, so any engine derives the same layer.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from placegraph.functions import text

ANCHOR_BASE, CUSTOMER_BASE = 1_000_000_000, 2_000_000_000
# Anchor kinds, their radii in metres, and member categories.
KINDS = ["fuel stop", "mall", "museum", "campus", "airport"]
RADII = [60, 120, 240, 400, 700]
SHOPS = {"STANDARD": "convenience", "ECONOMY": "cafe", "MEDIUM": "bakery", "PROMO": "bookshop", "LARGE": "pharmacy", "SMALL": "restaurant"}
EAST = [1.0, 0.7071, 0.0, -0.7071, -1.0, -0.7071, 0.0, 0.7071]
NORTH = [0.0, 0.7071, 1.0, 0.7071, 0.0, -0.7071, -1.0, -0.7071]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def pick(values: list, index: Column) -> Column:
    out = F.lit(values[-1])
    for i, v in enumerate(values[:-1]):
        out = F.when(index == i, F.lit(v)).otherwise(out)
    return out


def anchors(spark: SparkSession, sf_dir: str) -> DataFrame:
    nation = table(spark, sf_dir, "nation").select("n_nationkey", "n_name", "n_regionkey")
    s = F.col("s_suppkey")
    kind = s % 5
    rows = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey"))
    word = pick(KINDS, kind)
    name = F.when(s % 10 == 9, F.concat_ws(" ", "n_name", s.cast("string"))).otherwise(F.concat_ws(" ", F.col("n_name"), word, s.cast("string")))
    return rows.select(
        (s + ANCHOR_BASE).alias("place_id"),
        F.lit("supplier").alias("source"),
        F.col("n_regionkey").alias("region"),
        F.col("n_nationkey").alias("city"),
        name.alias("name"),
        F.lit(None).cast("string").alias("address"),
        word.alias("category"),
        (12.0 * F.col("n_regionkey") - 24.0 + ((7919 * s) % 601 - 300) * F.lit(0.0001)).alias("lat"),
        (7.0 * F.col("n_nationkey") - 84.0 + ((104729 * s) % 601 - 300) * F.lit(0.0001)).alias("lon"),
        F.lit(1).alias("is_anchor"),
        s.alias("key"),
        pick(RADII, kind).cast("double").alias("radius"),
    )


def planted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Members with the quantities from which their place and truth follow."""
    spots = anchors(spark, sf_dir).select(F.col("key").alias("home"), "region", "city", F.col("name").alias("home_name"), F.col("lat").alias("home_lat"), F.col("lon").alias("home_lon"), "radius")
    n = F.broadcast(spots.agg(F.count(F.lit(1)).alias("n_anchors")))
    p = F.col("p_partkey")
    parts = table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_type", "p_brand").crossJoin(n)
    parts = parts.withColumn("home", p % F.col("n_anchors")).withColumn("q", F.floor(p / F.col("n_anchors")).cast("bigint"))
    parts = parts.withColumn("role", F.col("q") % 10).withColumn("hq", F.when(F.col("role") == 7, F.col("q") - 7).otherwise(F.col("q")))
    parts = parts.withColumn("u", (31 * F.col("home") + 17 * F.col("hq")) % 97).withColumn("turn", (13 * F.col("home") + 29 * F.col("hq")) % 8)
    base = parts.select(F.col("p_partkey").alias("_twin_of"), F.concat_ws(" ", "p_name", F.lower("p_type"), F.regexp_replace("p_brand", "Brand#", "")).alias("_twin_name"))
    rows = parts.join(spots, "home").withColumn("twin_of", F.when(F.col("role") == 7, p - 7 * F.col("n_anchors")))
    rows = rows.join(base, F.col("twin_of") == F.col("_twin_of"), "left")
    u, r, role = F.col("u"), F.col("radius"), F.col("role")
    dist = F.when(role.isin(5, 6), r * (100 + u % 60) / 100).when(role.isin(8, 9), F.least(F.lit(1400.0), r * (70 + 3 * u) / 100 + 40)).otherwise(r * (10 + u % 85) / 100)
    rows = rows.withColumn("dist", dist)
    lat = F.col("home_lat") + F.col("dist") * pick(NORTH, F.col("turn")) / 111195.0 + F.when(role == 7, F.lit(0.00003)).otherwise(F.lit(0.0))
    lon = F.col("home_lon") + F.col("dist") * pick(EAST, F.col("turn")) / 111195.0 / F.cos(F.radians("home_lat"))
    own = F.concat_ws(" ", "p_name", F.lower("p_type"), F.regexp_replace("p_brand", "Brand#", ""))
    twin = F.regexp_replace(F.regexp_replace("_twin_name", "r", ""), " ", "  ")
    name = F.when(role == 7, twin).when(role.isin(5, 6) & (p % 2 == 0), F.concat_ws(" ", own, F.col("home_name"))).otherwise(own)
    shop = pick(list(SHOPS.values()), F.array_position(F.array(*(F.lit(k) for k in SHOPS)), F.col("p_type")) - 1)
    category = F.when(p % 500 == 7, F.lit(None)).when(role.isin(5, 6), F.when(p % 11 == 0, "kiosk").when(p % 2 == 0, "parking").otherwise("taxi stand")).when(role.isin(8, 9) & (p % 4 == 0), "parking").otherwise(shop)
    street = F.concat(F.lit("street "), (F.col("home") % 17).cast("string"), F.lit(" no "), (p % 83).cast("string"))
    named = (role == 7) | (role.isin(0, 1, 2, 3, 4) & (u % 2 == 0))
    address = F.when(p % 3 == 0, F.lit(None)).when(named, F.concat_ws(" ", street, F.col("home_name"))).otherwise(street)
    return rows.select(p.alias("place_id"), "region", "city", name.alias("name"), address.alias("address"), category.alias("category"), lat.alias("lat"), lon.alias("lon"), "home", "role", "twin_of", "dist")


def members(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = planted(spark, sf_dir)
    return rows.select("place_id", F.lit("part").alias("source"), "region", "city", "name", "address", "category", "lat", "lon", F.lit(0).alias("is_anchor"))


PLACE_COLUMNS = ["place_id", "source", "region", "city", "name", "address", "category", "lat", "lon", "is_anchor"]


def places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Anchors and members in one table, with their attributes also as a map."""
    both = anchors(spark, sf_dir).select(PLACE_COLUMNS).unionByName(members(spark, sf_dir))
    return both.withColumn("attrs", F.map_filter(F.create_map(F.lit("address"), "address", F.lit("category"), "category", F.lit("name"), "name"), lambda k, v: v.isNotNull()))


def truth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Planted ``head, relation, tail``."""
    rows = planted(spark, sf_dir)
    home = F.col("home") + ANCHOR_BASE
    inside = rows.where(F.col("role").isin(0, 1, 2, 3, 4, 7)).select(F.col("place_id").alias("head"), F.lit("part_of").alias("relation"), home.alias("tail"))
    serving = rows.where(F.col("role").isin(5, 6)).select(F.col("place_id").alias("head"), F.lit("serves").alias("relation"), home.alias("tail"))
    twins = rows.where("role = 7").select(F.col("place_id").alias("head"), F.lit("same_as").alias("relation"), F.col("twin_of").alias("tail"))
    return inside.unionByName(serving).unionByName(twins)


def customer_places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Second source with other attributes: a dense cloud around each city centre."""
    nation = table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    vectors = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    n = F.broadcast(vectors.agg(F.count(F.lit(1)).alias("n_vectors")))
    rows = table(spark, sf_dir, "customer").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey")).crossJoin(n)
    rows = rows.join(vectors, F.col("vec_id") == F.col("c_custkey") % F.col("n_vectors"))
    spread = lambda i: F.get("embedding", i).cast("double") * F.lit(0.15)
    return rows.select(
        (F.col("c_custkey") + CUSTOMER_BASE).alias("place_id"),
        F.lit("customer").alias("source"),
        F.col("n_regionkey").alias("region"),
        F.col("n_nationkey").alias("city"),
        F.col("c_name").alias("name"),
        F.lit(None).cast("string").alias("address"),
        F.lit(None).cast("string").alias("category"),
        (12.0 * F.col("n_regionkey") - 24.0 + spread(0)).alias("lat"),
        (7.0 * F.col("n_nationkey") - 84.0 + spread(1)).alias("lon"),
        F.lit(0).alias("is_anchor"),
        F.create_map(F.lit("name"), "c_name", F.lit("segment"), "c_mktsegment", F.lit("balance"), F.format_string("%.2f", "c_acctbal")).alias("attrs"),
    )


def page_places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Text-only places of web pages: title, language, host and path."""
    html = F.col("html")
    title = F.regexp_extract(html, "<title>([^<]*)</title>", 1)
    language = F.regexp_extract(html, '<html lang="([a-z]*)"', 1)
    rows = table(spark, sf_dir, "pages")
    return rows.select("page_id", title.alias("title"), language.alias("language"), F.regexp_extract("url", "^https?://([^/?#]+)", 1).alias("host"), F.regexp_extract("url", "^https?://[^/?#]+([^?#]*)", 1).alias("path"))


def document_places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Text-only places of documents: first line, source, and a digest for equality."""
    rows = table(spark, sf_dir, "documents")
    return rows.select("doc_id", F.regexp_extract("text", "^([^\\n]*)", 1).alias("name"), F.col("source").alias("category"), "lang", F.md5(F.col("text").cast("binary")).alias("digest"))


def word_vectors(spark: SparkSession, sf_dir: str, width: int = 64) -> DataFrame:
    """Frozen word vectors: token buckets are rows of ``embeddings``."""
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("bucket"), F.transform(F.slice("embedding", 1, width), lambda x: x.cast("double")).alias("vector"))


__all__ = ["anchors", "customer_places", "document_places", "members", "page_places", "pick", "places", "planted", "table", "text", "truth", "word_vectors"]
