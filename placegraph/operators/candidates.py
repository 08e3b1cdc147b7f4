"""Candidate selection: members near anchors, and similar names around one anchor."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from placegraph.functions import geo, text
from placegraph.operators import names
from placegraph.operators.graph import cut, spread


@dataclass(frozen=True)
class CandidateConfig:
    d_th: float = 1500.0
    metric: str = "haversine"
    sim: str = "edit"
    sim_percent: int = 60
    factor: float = 1.0
    anchor_heads: bool = False
    tile: int = 16384


def near_anchor_pairs(members: DataFrame, anchors: DataFrame, d_th: float = 1500.0, metric: str = "haversine", factor: float = 1.0) -> DataFrame:
    """``head, tail, dist_m`` of members within ``d_th`` of an anchor.

    A member has one cell and an anchor is repeated for each cell its circle touches, so
    the theta join becomes an equi-join on the cell and each pair arises once. Only ids
    and coordinates are shuffled.
    """
    metres = metric in ("haversine", "euclidean")
    # a plane differs from the sphere by less than two percent at the distances in question;
    # within so many degrees is within so many times the metres of a degree
    reach = d_th * 1.02 if metric == "euclidean" else d_th if metres else d_th * geo.DEGREE_M * 1.02
    grid = geo.Grid(reach, factor)
    m = members.select(F.col("place_id").alias("head"), F.col("lat").alias("m_lat"), F.col("lon").alias("m_lon"))
    a = anchors.select(F.col("place_id").alias("tail"), F.col("lat").alias("a_lat"), F.col("lon").alias("a_lon"))
    usable = lambda df, x: df.where(F.col(f"{x}_lat").between(-90, 90) & F.col(f"{x}_lon").between(-180, 180))
    m = usable(m, "m").withColumn("cell", grid.cell(F.col("m_lat"), F.col("m_lon")))
    wide = grid.cover(F.col("a_lat"), F.col("a_lon"))
    a = usable(a, "a").withColumn("cell", F.explode(wide))
    dist = geo.METRICS[metric](F.col("m_lat"), F.col("m_lon"), F.col("a_lat"), F.col("a_lon"))
    box = F.abs(F.col("m_lat") - F.col("a_lat")) <= reach / geo.EARTH_M * 57.29577951308233 * (1 + geo.SLACK)
    joined = m.join(a, "cell").where(box).withColumn("dist_m", dist)
    return joined.where((F.col("dist_m") <= d_th) & (F.col("head") != F.col("tail"))).select("head", "tail", "dist_m")


def near_anchor_pairs_bruteforce(members: DataFrame, anchors: DataFrame, d_th: float = 1500.0, metric: str = "haversine") -> DataFrame:
    """Every member against every anchor; a reference for small inputs only."""
    m = members.select(F.col("place_id").alias("head"), F.col("lat").alias("m_lat"), F.col("lon").alias("m_lon"))
    a = anchors.select(F.col("place_id").alias("tail"), F.col("lat").alias("a_lat"), F.col("lon").alias("a_lon"))
    dist = geo.METRICS[metric](F.col("m_lat"), F.col("m_lon"), F.col("a_lat"), F.col("a_lon"))
    return m.crossJoin(a).withColumn("dist_m", dist).where((F.col("dist_m") <= d_th) & (F.col("head") != F.col("tail"))).select("head", "tail", "dist_m")


def _similar(sim: str, percent: int) -> Column:
    if sim == "edit":
        shorter, longer = F.least(F.length("name_a"), F.length("name_b")), F.greatest(F.length("name_a"), F.length("name_b"))
        # names whose lengths differ too much cannot reach the threshold
        return (100 * shorter >= percent * longer) & text.edits_within("name_a", "name_b", percent)
    unit = {"jaccard": "word", "jaccard_qgram": "qgram"}[sim]
    return text.jaccard(F.col("name_a"), F.col("name_b"), unit) * 100 >= percent - 1e-9


def similar_name_pairs(near: DataFrame, places: DataFrame, sim: str = "edit", sim_percent: int = 60, tile: int = 4096) -> DataFrame:
    """``head, tail, anchor`` of members of one anchor with similar names; head is the larger id.

    Members of an anchor are dealt to tiles of at most ``tile`` and compared tile by tile,
    so a very large anchor is spread over tasks. A pair that shares several anchors is
    compared and reported under the least of them only, so each pair arises once. This is
    the form for a given table of near pairs; from coordinates ``names.around_anchors``
    gives the same pairs without joining a pair under each of its anchors.
    """
    named = places.select(F.col("place_id").alias("head"), "name")
    named = named.join(near.groupBy("head").agg(F.collect_set("tail").alias("around")), "head")
    sized = near.groupBy("tail").agg(F.ceil(F.count(F.lit(1)) / tile).cast("int").alias("tiles"))
    rows = near.select("head", "tail").join(named, "head").join(sized, "tail").withColumn("mine", F.pmod(F.col("head"), F.col("tiles")).cast("int"))
    keep = [F.col("tail").alias("anchor"), "head", "name", "around"]
    left = rows.select(*keep, F.col("mine").alias("i"), F.explode(F.expr("sequence(mine, tiles - 1)")).alias("j"))
    right = rows.select(*keep, F.explode(F.expr("sequence(0, mine)")).alias("i"), F.col("mine").alias("j"))
    a = left.withColumnsRenamed({"head": "id_a", "name": "name_a", "around": "around_a"})
    b = right.withColumnsRenamed({"head": "id_b", "name": "name_b", "around": "around_b"})
    once = ((F.col("i") < F.col("j")) & (F.col("id_a") != F.col("id_b"))) | ((F.col("i") == F.col("j")) & (F.col("id_a") > F.col("id_b")))
    least = F.array_min(F.array_intersect("around_a", "around_b")) == F.col("anchor")
    joined = a.join(b, ["anchor", "i", "j"]).where(once & least & _similar(sim, sim_percent))
    return joined.select(F.greatest("id_a", "id_b").alias("head"), F.least("id_a", "id_b").alias("tail"), "anchor")


def spatial_filter(places: DataFrame, cfg: CandidateConfig = CandidateConfig()) -> DataFrame:
    """All candidate pairs: ``head, tail, kind, anchor, dist_m``.

    ``places`` has ``is_anchor``. Anchors are no heads unless ``anchor_heads`` is set.
    """
    # read several times below: written once; near pairs, far more, are not
    places = cut(spread(places.select("place_id", "name", "lat", "lon", "is_anchor"), "place_id"))
    anchors = places.where("is_anchor = 1")
    members = places if cfg.anchor_heads else places.where("is_anchor = 0")
    near = near_anchor_pairs(members, anchors, cfg.d_th, cfg.metric, cfg.factor)
    dist = geo.METRICS[cfg.metric](F.col("h_lat"), F.col("h_lon"), F.col("t_lat"), F.col("t_lon"))
    similar = names.around_anchors(members, anchors, cfg.d_th, cfg.metric, cfg.sim, cfg.sim_percent, cfg.tile)
    similar = similar.select("head", "tail", F.lit("name").alias("kind"), "anchor", dist.alias("dist_m"))
    return near.select("head", "tail", F.lit("near").alias("kind"), F.col("tail").alias("anchor"), "dist_m").unionByName(similar)


def tune_thresholds(truth: DataFrame, places: DataFrame, target_recall: float = 1.0) -> DataFrame:
    """Least distance and largest name similarity that keep ``target_recall`` of the truth."""
    spots = places.select("place_id", "lat", "lon", "name")
    h, t = spots.toDF("head", "h_lat", "h_lon", "h_name"), spots.toDF("tail", "t_lat", "t_lon", "t_name")
    rows = truth.join(h, "head").join(t, "tail")
    dist = geo.haversine_m(F.col("h_lat"), F.col("h_lon"), F.col("t_lat"), F.col("t_lon"))
    to_anchor = F.when(F.col("relation") != "same_as", dist)
    sim = F.when(F.col("relation") == "same_as", text.edit_similarity(F.col("h_name"), F.col("t_name")))
    return rows.agg(F.percentile(to_anchor, target_recall).alias("d_th"), F.percentile(sim, 1 - target_recall).alias("sim_th"))


def candidate_quality(candidates: DataFrame, truth: DataFrame, places: DataFrame) -> DataFrame:
    """Pairs scored, pairs without the filter, and the share of truth pairs kept. The candidates
    are passed once: those without a true relation are counted together."""
    truth = cut(truth.select("head", "tail"))
    true = truth.groupBy("head", "tail").agg(F.count(F.lit(1)).alias("times"))
    pair = F.when(F.col("times").isNotNull(), F.struct("head", "tail")).alias("pair")
    counted = candidates.select("head", "tail").join(true, ["head", "tail"], "left").groupBy(pair).agg(F.count(F.lit(1)).alias("n"), F.max("times").alias("times"))
    found = counted.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n_candidates"), F.coalesce(F.sum("times"), F.lit(0)).alias("kept"))
    n = places.agg(F.count_if(F.col("is_anchor") == 1).alias("n_anchors"), F.count_if(F.col("is_anchor") == 0).alias("n_members"))
    all_truth = truth.agg(F.count(F.lit(1)).alias("n_truth"))
    one = found.crossJoin(all_truth).crossJoin(n)  # three one-row tables
    return one.select("n_candidates", (F.col("n_anchors") * F.col("n_members")).alias("n_anchor_member"), "n_truth", F.round(F.col("kept") / F.col("n_truth"), 6).alias("recall"), F.round(F.col("n_candidates") / (F.col("n_anchors") * F.col("n_members")), 6).alias("reduction"))
