"""Relational operators around the methods, on the place layer and the given tables.

``QUERIES`` and ``ORACLES`` have one entry for each operator of the inventory.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from placegraph.functions import geo, text
from placegraph.operators import candidates as cands
from placegraph.operators import search
from placegraph.oracles import q
from placegraph.sources import placelayer as layer


def _near(spark, d) -> DataFrame:
    p = layer.places(spark, d)
    return cands.near_anchor_pairs(p.where("is_anchor = 0"), p.where("is_anchor = 1")).withColumn("dist_m", F.round("dist_m", 3))


def _t(spark, d, name):
    return layer.table(spark, d, name)


def o01(spark, d):
    return layer.places(spark, d).select("place_id", F.upper("name").alias("name"), F.coalesce("address", F.lit("none")).alias("address"), F.expr("category <=> null").alias("no_category"))


def o02(spark, d):
    return layer.places(spark, d).where(F.col("lat").between(-13, 1) & F.col("lon").between(-60, 40)).select("place_id", "region")


def o03(spark, d):
    return layer.places(spark, d).groupBy("is_anchor").agg(F.count_if(F.col("address").isNull()).alias("no_address"), F.count_if(F.col("category").isNull()).alias("no_category"))


def o08(spark, d):
    p = layer.places(spark, d)
    a = p.where("is_anchor = 1").select(F.col("place_id").alias("tail"), F.col("name").alias("anchor_name"))
    m = p.select(F.col("place_id").alias("head"), F.coalesce("address", F.lit("")).alias("address"))
    rows = _near(spark, d).join(m, "head").join(a, "tail")
    return rows.select("head", "tail", (F.instr(F.lower("address"), F.lower("anchor_name")) > 0).alias("mentions"))


def o10(spark, d):
    kinds = F.broadcast(_t(spark, d, "region"))
    return layer.places(spark, d).join(kinds, F.col("region") == F.col("r_regionkey")).groupBy("r_name").agg(F.count(F.lit(1)).alias("n"))


def o11(spark, d):
    o, c = _t(spark, d, "orders"), _t(spark, d, "customer")
    return o.hint("merge").join(c, o.o_custkey == c.c_custkey).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(F.col("o_totalprice").cast("decimal(18,2)")), 2).cast("double").alias("total"))


def o12(spark, d):
    near = _near(spark, d)
    return layer.places(spark, d).where("is_anchor = 0").join(near.withColumnRenamed("head", "place_id"), "place_id", "left_semi").select("place_id")


def o13(spark, d):
    same = layer.truth(spark, d).where("relation = 'same_as'").select(F.col("head").alias("place_id"))
    return layer.places(spark, d).where("is_anchor = 0").join(same, "place_id", "left_anti").select("place_id")


def o14(spark, d):
    """As-of join without a native operator: both sides in one ordered stream per key."""
    e = _t(spark, d, "events").select(F.col("user_id").alias("k"), F.col("ts"), "event_id", F.lit(None).cast("double").alias("seen"))
    o = _t(spark, d, "events").where("event_type = 'purchase'").select(F.col("user_id").alias("k"), F.col("ts"), F.lit(None).cast("bigint").alias("event_id"), F.col("value").alias("seen"))
    order = Window.partitionBy("k").orderBy("ts", F.col("event_id").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, 0)
    rows = e.unionByName(o).withColumn("latest", F.last("seen", ignorenulls=True).over(order))
    return rows.where("event_id is not null").select("event_id", "latest")


def o15(spark, d):
    """Interval join: equal hour buckets, the second side in its own and the next bucket."""
    e = _t(spark, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), "event_type")
    span = 3_600_000_000
    a = e.where("event_type = 'click'").select(F.col("event_id").alias("a"), "user_id", F.col("us").alias("ua"), F.floor(F.col("us") / span).alias("b"))
    b = e.where("event_type = 'view'").select(F.col("event_id").alias("v"), "user_id", F.col("us").alias("uv"), F.explode(F.array(F.floor(F.col("us") / span), F.floor(F.col("us") / span) - 1)).alias("b"))
    return a.join(b, ["user_id", "b"]).where((F.col("uv") >= F.col("ua")) & (F.col("uv") < F.col("ua") + span)).select("a", "v")


def o16(spark, d):
    return search.knn_anchors(_near(spark, d), 3).select("head", "tail", "rank")


def o20(spark, d):
    return _near(spark, d).groupBy("tail").agg(F.count(F.lit(1)).alias("n"), F.round(F.min("dist_m"), 3).alias("nearest"))


def o21(spark, d):
    return _near(spark, d).groupBy("head").agg(F.min_by("tail", F.struct("dist_m", "tail")).alias("best"))


def o22(spark, d):
    return _near(spark, d).agg(F.countDistinct("head").alias("members"), F.countDistinct("tail").alias("anchors"))


def o22_approx(spark, d):
    """Whether the sketches come within five percent of the exact count."""
    one = _near(spark, d).agg(F.countDistinct("head").alias("n"), F.approx_count_distinct("head", 0.01).alias("a"), F.expr("hll_sketch_estimate(hll_sketch_agg(head))").alias("h"))
    close = lambda c: F.abs(F.col(c) - F.col("n")) <= 0.05 * F.col("n")
    return one.select(close("a").alias("approx_close"), close("h").alias("hll_close"))


def _grouped(how):
    def run(spark, d):
        p = layer.places(spark, d)
        kind = F.coalesce("category", F.lit("none")).alias("category")
        p = p.select("region", kind)
        return getattr(p, how)("region", "category").agg(F.count(F.lit(1)).alias("n"))

    return run


def o25(spark, d):
    p = layer.places(spark, d).select("region", "is_anchor")
    return p.groupingSets([["region"], ["is_anchor"], []], "region", "is_anchor").agg(F.count(F.lit(1)).alias("n"))


def o28(spark, d):
    return _near(spark, d).groupBy("tail").agg(F.round(F.percentile("dist_m", F.lit(0.5)), 3).alias("median"), F.round(F.percentile("dist_m", F.lit(0.9)), 3).alias("p90"))


def o28_approx(spark, d):
    """Whether the sketches' medians lie between the exact 48 and 52 percent quantiles."""
    q = F.percentile("dist_m", F.array(F.lit(0.48), F.lit(0.52)))
    one = _near(spark, d).agg(q.alias("q"), F.percentile_approx("dist_m", 0.5, 1000).alias("a"), F.expr("kll_sketch_get_quantile_double(kll_sketch_agg_double(dist_m), 0.5D)").alias("k"))
    close = lambda c: F.col(c).between(F.col("q")[0], F.col("q")[1])
    return one.select(close("a").alias("approx_close"), close("k").alias("kll_close"))


def o30(spark, d):
    w = Window.partitionBy("tail").orderBy("dist_m", "head")
    return _near(spark, d).select("head", "tail", F.row_number().over(w).alias("rn"), F.rank().over(Window.partitionBy("tail").orderBy("dist_m")).alias("rk"), F.dense_rank().over(Window.partitionBy("tail").orderBy("dist_m")).alias("dr"), F.ntile(4).over(w).alias("quarter"), F.round(F.percent_rank().over(Window.partitionBy("tail").orderBy("dist_m")), 6).alias("pr"))


def o31(spark, d):
    w = Window.partitionBy("tail").orderBy("dist_m", "head")
    gap = F.col("dist_m") - F.lag("dist_m").over(w)
    return _near(spark, d).select("head", "tail", F.round(gap, 3).alias("gap"), F.lead("head").over(w).alias("after"), F.first("head").over(w).alias("first"))


def o32(spark, d):
    hit = layer.truth(spark, d).where("relation <> 'same_as'").select("head", "tail", F.lit(1).alias("hit"))
    w = Window.partitionBy("tail").orderBy("dist_m", "head").rowsBetween(Window.unboundedPreceding, 0)
    return _near(spark, d).join(hit, ["head", "tail"], "left").select("head", "tail", F.sum(F.coalesce("hit", F.lit(0))).over(w).alias("hits"))


def o33(spark, d):
    rows = _near(spark, d).withColumn("mm", F.round(F.col("dist_m") * 1000).cast("bigint"))
    w = Window.partitionBy("tail").orderBy("mm").rangeBetween(-50_000, 50_000)
    return rows.select("head", "tail", F.count(F.lit(1)).over(w).alias("within_50m"))


def o34(spark, d):
    return _near(spark, d).orderBy("dist_m", "head", "tail").limit(25).select("head", "tail", "dist_m")


def o35(spark, d):
    w = Window.partitionBy("tail").orderBy(F.col("dist_m").desc(), "head")
    return _near(spark, d).withColumn("r", F.row_number().over(w)).where("r <= 3").select("head", "tail", "r")


def o36(spark, d):
    return _near(spark, d).select("head", "tail").intersect(layer.truth(spark, d).select("head", "tail"))


def o37(spark, d):
    return layer.truth(spark, d).select("head", "tail").exceptAll(_near(spark, d).select("head", "tail"))


def o38(spark, d):
    both = layer.places(spark, d).select("place_id", "source", "address").unionByName(layer.customer_places(spark, d).select("place_id", "source"), allowMissingColumns=True)
    return both.groupBy("source").agg(F.count(F.lit(1)).alias("n"), F.count("address").alias("with_address"))


def o40(spark, d):
    return layer.places(spark, d).select("place_id", text.normalize(F.col("name")).alias("name"))


def o41(spark, d):
    return layer.places(spark, d).select("place_id", F.array_join(text.qgrams(F.col("name")), "|").alias("grams"))


def o42(spark, d):
    return layer.places(spark, d).groupBy(text.md5_bucket(F.col("name"), 64).alias("bucket")).agg(F.count(F.lit(1)).alias("n"))


def o43(spark, d):
    return _near(spark, d).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("dist_m"), 3).alias("metres"))


def o44(spark, d):
    p = layer.places(spark, d).select("place_id", "lat", "lon")
    rows = _near(spark, d).join(p.toDF("head", "mlat", "mlon"), "head").join(p.toDF("tail", "alat", "alon"), "tail")
    return rows.select("head", "tail", F.round(geo.bearing(F.col("alat"), F.col("alon"), F.col("mlat"), F.col("mlon")), 3).alias("bearing"))


def o45(spark, d):
    t = geo.tile_id(F.col("lat"), F.col("lon"), 0.01)
    return layer.places(spark, d).select("place_id", t["row"].alias("tile_row"), t["col"].alias("tile_col"))


def o46(spark, d):
    o = _t(spark, d, "orders")
    return o.groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month")).agg(F.count(F.lit(1)).alias("n"), F.max(F.datediff(F.lit("2002-01-01").cast("date"), F.col("o_orderdate").cast("date"))).alias("oldest"))


def o47(spark, d):
    v = layer.word_vectors(spark, d, 8)
    norm = F.sqrt(F.aggregate("vector", F.lit(0.0), lambda s, x: s + x * x))
    return v.select("bucket", F.round(norm, 6).alias("norm"), F.round(F.array_max("vector"), 6).alias("top"), F.size(F.filter("vector", lambda x: x > 0)).alias("positive"))


def o48(spark, d):
    e = layer.places(spark, d).select("place_id", F.explode("attrs").alias("key", "value"))
    return e.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("value").alias("distinct_values"))


def o49(spark, d):
    k = F.from_json("props", "k int")["k"]
    return _t(spark, d, "events").select("event_type", k.alias("k"), F.get_json_object("props", "$.k").cast("int").alias("k2")).where("k = k2").groupBy("event_type").agg(F.sum("k").alias("k"), F.count(F.lit(1)).alias("n"))


def o50(spark, d):
    """Web pages as places: title, language and host from mark-up."""
    return layer.page_places(spark, d).groupBy("language").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("host").alias("hosts"))


def _windowed(*spec):
    def run(spark, d):
        rows = _t(spark, d, "events").select(F.window("ts", *spec).alias("w"), "event_type", "value")
        return rows.groupBy("w", "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.date_format("w.start", "yyyy-MM-dd HH:mm").alias("start"), "event_type", "n")

    return run


def s05(spark, d):
    rows = _t(spark, d, "events").groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return rows.select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


QUERIES = {
    "o01_project_places": o01, "o02_filter_bbox": o02, "o03_null_coverage": o03, "o08_address_mention": o08,
    "o10_join_broadcast": o10, "o11_join_smj": o11, "o12_semi": o12, "o13_anti": o13, "o14_asof": o14, "o15_interval": o15, "o16_knn_anchors": o16,
    "o20_pairs_per_anchor": o20, "o21_best_relation": o21, "o22_distinct": o22, "o22_approx": o22_approx, "o23_rollup": _grouped("rollup"), "o24_cube": _grouped("cube"), "o25_grouping_sets": o25, "o28_quantiles": o28, "o28_approx": o28_approx,
    "o30_rank_anchors": o30, "o31_lag_gap": o31, "o32_cum_recall": o32, "o33_range_frame": o33, "o34_topk": o34, "o35_topk_per_anchor": o35,
    "o36_intersect": o36, "o37_except": o37, "o38_union_sources": o38,
    "o40_normalize": o40, "o41_qgrams": o41, "o42_md5_bucket": o42, "o43_haversine": o43, "o44_bearing": o44, "o45_cell_id": o45, "o46_dates": o46, "o47_vec_ops": o47, "o48_map_attrs": o48, "o49_json_props": o49, "o50_page_places": o50,
    "s03_tumbling": _windowed("1 hour"), "s04_sliding": _windowed("6 hours", "1 hour"), "s05_session": s05,
}

_N = "(SELECT head, tail, round(dist_m, 3) AS dist_m FROM near)"
_W = "PARTITION BY tail ORDER BY dist_m, head"

ORACLES = {
    "o01_project_places": q("SELECT place_id, upper(name) AS name, coalesce(address, 'none') AS address, category IS NULL AS no_category FROM place"),
    "o02_filter_bbox": q("SELECT place_id, region FROM place WHERE lat BETWEEN -13 AND 1 AND lon BETWEEN -60 AND 40"),
    "o03_null_coverage": q("SELECT is_anchor, count(*) FILTER (WHERE address IS NULL) AS no_address, count(*) FILTER (WHERE category IS NULL) AS no_category FROM place GROUP BY 1"),
    "o08_address_mention": q("SELECT head, tail, contains(lower(coalesce(m.address, '')), lower(a.name)) AS mentions FROM near JOIN member m ON m.place_id = head JOIN anchor a ON a.place_id = tail"),
    "o10_join_broadcast": q("SELECT r_name, count(*) AS n FROM place JOIN region r ON r_regionkey = place.region GROUP BY 1"),
    "o11_join_smj": "SELECT c_mktsegment, count(*) AS n, sum(o_totalprice::DECIMAL(18,2))::DOUBLE AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1",
    "o12_semi": q("SELECT place_id FROM member WHERE place_id IN (SELECT head FROM near)"),
    "o13_anti": q("SELECT place_id FROM member WHERE place_id NOT IN (SELECT head FROM truth WHERE relation = 'same_as')"),
    "o14_asof": "SELECT e.event_id, p.value AS latest FROM events e ASOF LEFT JOIN (SELECT user_id, ts, value FROM events WHERE event_type = 'purchase') p ON e.user_id = p.user_id AND e.ts >= p.ts",
    "o15_interval": "SELECT a.event_id AS a, v.event_id AS v FROM events a JOIN events v ON a.user_id = v.user_id AND a.event_type = 'click' AND v.event_type = 'view' AND epoch_us(v.ts) >= epoch_us(a.ts) AND epoch_us(v.ts) < epoch_us(a.ts) + 3600000000",
    "o16_knn_anchors": q(f"SELECT head, tail, rank::INT AS rank FROM (SELECT head, tail, row_number() OVER (PARTITION BY head ORDER BY dist_m, tail) AS rank FROM {_N}) WHERE rank <= 3"),
    "o20_pairs_per_anchor": q(f"SELECT tail, count(*) AS n, min(dist_m) AS nearest FROM {_N} GROUP BY 1"),
    "o21_best_relation": q(f"SELECT head, arg_min(tail, (dist_m, tail)) AS best FROM {_N} GROUP BY 1"),
    "o22_distinct": q("SELECT count(DISTINCT head) AS members, count(DISTINCT tail) AS anchors FROM near"),
    "o23_rollup": q("SELECT region, category, count(*) AS n FROM (SELECT region, coalesce(category, 'none') AS category FROM place) GROUP BY ROLLUP (region, category)"),
    "o24_cube": q("SELECT region, category, count(*) AS n FROM (SELECT region, coalesce(category, 'none') AS category FROM place) GROUP BY CUBE (region, category)"),
    "o25_grouping_sets": q("SELECT region, is_anchor, count(*) AS n FROM place GROUP BY GROUPING SETS ((region), (is_anchor), ())"),
    "o22_approx": "SELECT true AS approx_close, true AS hll_close",
    "o28_approx": "SELECT true AS approx_close, true AS kll_close",
    "o28_quantiles": q(f"SELECT tail, round(quantile_cont(dist_m, 0.5), 3) AS median, round(quantile_cont(dist_m, 0.9), 3) AS p90 FROM {_N} GROUP BY 1"),
    "o30_rank_anchors": q(f"SELECT head, tail, (row_number() OVER ({_W}))::INT AS rn, (rank() OVER (PARTITION BY tail ORDER BY dist_m))::INT AS rk, (dense_rank() OVER (PARTITION BY tail ORDER BY dist_m))::INT AS dr, (ntile(4) OVER ({_W}))::INT AS quarter, round(percent_rank() OVER (PARTITION BY tail ORDER BY dist_m), 6) AS pr FROM {_N}"),
    "o31_lag_gap": q(f"SELECT head, tail, round(dist_m - lag(dist_m) OVER ({_W}), 3) AS gap, lead(head) OVER ({_W}) AS after, first(head) OVER ({_W}) AS first FROM {_N}"),
    "o32_cum_recall": q(f"SELECT n.head, n.tail, (sum(CASE WHEN t.head IS NULL THEN 0 ELSE 1 END) OVER (PARTITION BY n.tail ORDER BY dist_m, n.head ROWS UNBOUNDED PRECEDING))::BIGINT AS hits FROM {_N} n LEFT JOIN (SELECT * FROM truth WHERE relation <> 'same_as') t ON t.head = n.head AND t.tail = n.tail"),
    "o33_range_frame": q(f"SELECT head, tail, count(*) OVER (PARTITION BY tail ORDER BY mm RANGE BETWEEN 50000 PRECEDING AND 50000 FOLLOWING) AS within_50m FROM (SELECT head, tail, round(dist_m * 1000)::BIGINT AS mm FROM {_N})"),
    "o34_topk": q(f"SELECT head, tail, dist_m FROM {_N} ORDER BY dist_m, head, tail LIMIT 25"),
    "o35_topk_per_anchor": q(f"SELECT head, tail, r::INT AS r FROM (SELECT head, tail, row_number() OVER (PARTITION BY tail ORDER BY dist_m DESC, head) AS r FROM {_N}) WHERE r <= 3"),
    "o36_intersect": q("SELECT head, tail FROM near INTERSECT SELECT head, tail FROM truth"),
    "o37_except": q("SELECT head, tail FROM truth EXCEPT ALL SELECT head, tail FROM near"),
    "o38_union_sources": q("SELECT source, count(*) AS n, count(address) AS with_address FROM (SELECT CASE WHEN is_anchor = 1 THEN 'supplier' ELSE 'part' END AS source, address FROM place UNION ALL SELECT 'customer', NULL FROM customer) GROUP BY 1"),
    "o40_normalize": q("SELECT place_id, trim(regexp_replace(regexp_replace(lower(name), '[^a-z0-9 ]', ' ', 'g'), ' +', ' ', 'g')) AS name FROM place"),
    "o41_qgrams": q("SELECT place_id, string_agg(g, '|' ORDER BY i) AS grams FROM (SELECT place_id, g, min(i) AS i FROM (SELECT place_id, unnest(range(1, length(name) - 1)) AS i, substr(name, i::INT, 3) AS g FROM place) GROUP BY 1, 2) GROUP BY 1"),
    "o42_md5_bucket": q("SELECT CAST('0x' || substr(md5(name), 1, 7) AS BIGINT) % 64 AS bucket, count(*) AS n FROM place GROUP BY 1"),
    "o43_haversine": q(f"SELECT count(*) AS n, round(sum(dist_m), 3) AS metres FROM {_N}"),
    "o44_bearing": q("SELECT head, tail, round(b - 360.0 * floor(b / 360.0), 3) AS bearing FROM (SELECT head, tail, degrees(atan2(sin(radians(m.lon - a.lon)) * cos(radians(m.lat)), cos(radians(a.lat)) * sin(radians(m.lat)) - sin(radians(a.lat)) * cos(radians(m.lat)) * cos(radians(m.lon - a.lon)))) + 360.0 AS b FROM near JOIN member m ON m.place_id = head JOIN anchor a ON a.place_id = tail)"),
    "o45_cell_id": q("SELECT place_id, floor((lat + 90.0) / 0.01::DOUBLE)::BIGINT AS tile_row, floor((lon + 180.0) / 0.01::DOUBLE)::BIGINT AS tile_col FROM place"),
    "o46_dates": "SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m') AS month, count(*) AS n, max(date_diff('day', o_orderdate::DATE, DATE '2002-01-01'))::INT AS oldest FROM orders GROUP BY 1",
    "o47_vec_ops": q("SELECT bucket, round(sqrt(list_dot_product(vector, vector)), 6) AS norm, round(list_max(vector), 6) AS top, len(list_filter(vector, lambda x: x > 0))::INT AS positive FROM vec"),
    "o48_map_attrs": q("SELECT key, count(*) AS n, count(DISTINCT value) AS distinct_values FROM (SELECT 'name' AS key, name AS value FROM place UNION ALL SELECT 'address', address FROM place UNION ALL SELECT 'category', category FROM place) WHERE value IS NOT NULL GROUP BY 1"),
    "o49_json_props": "SELECT event_type, sum(json_extract(props, '$.k')::INT)::BIGINT AS k, count(*) AS n FROM events GROUP BY 1",
    "o50_page_places": "SELECT regexp_extract(html, '<html lang=\"([a-z]*)\"', 1) AS language, count(*) AS n, count(DISTINCT regexp_extract(url, '^https?://([^/?#]+)', 1)) AS hosts FROM pages GROUP BY 1",
    "s03_tumbling": "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2",
    "s04_sliding": "SELECT strftime(date_trunc('hour', ts) - to_hours(h), '%Y-%m-%d %H:%M') AS start, event_type, count(*) AS n FROM events, (SELECT unnest(range(0, 6))::INT AS h) GROUP BY 1, 2",
    "s05_session": "SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s",
}
