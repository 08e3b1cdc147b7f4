"""Extension and repair of predicted edges ``head, relation, tail, prob``.

Both work on any edge table, whichever model it came from. Edges of ``unknown`` take no
part. ``same_as`` is read in both directions.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from placegraph.operators.graph import components, cut

EDGE = ["head", "relation", "tail", "prob", "origin"]


def _edges(edges: DataFrame) -> DataFrame:
    origin = F.col("origin") if "origin" in edges.columns else F.lit("model")
    return edges.where("relation <> 'unknown'").select("head", "relation", "tail", "prob", origin.alias("origin"))


def extend(edges: DataFrame, propagate: tuple[str, ...] = ("part_of",), closure: bool = False, combine: str = "product") -> DataFrame:
    """Add x r a for x same_as y and y r a where it is absent, for r in ``propagate``.

    The probability is the product (or the least) of the two premises, the best over all
    derivations. With ``closure`` equality reaches through whole components, and the
    premise for equality is the weakest edge of the component.
    """
    edges = _edges(edges)
    same = edges.where("relation = 'same_as'").select("head", "tail", "prob")
    if closure:
        comp = components(same.select(F.col("head").alias("a"), F.col("tail").alias("b")))
        weakest = same.join(comp.toDF("head", "component"), "head").groupBy("component").agg(F.min("prob").alias("p_same"))
        comp = comp.join(weakest, "component")
        # through the component, never pair by pair: a node that lacks an edge takes it with
        # the best premise of its component, which cannot be its own
        held = edges.where(F.col("relation").isin(*propagate)).select(F.col("head").alias("node"), "relation", "tail", "prob")
        kept = held.join(comp, "node").groupBy("component", "relation", "tail").agg(F.max("prob").alias("best"))
        prob = F.col("p_same") * F.col("best") if combine == "product" else F.least(F.col("p_same"), F.col("best"))
        derived = comp.join(kept, "component").where("node <> tail").select(F.col("node").alias("head"), "relation", "tail", prob.alias("prob"))
        new = derived.join(edges, ["head", "relation", "tail"], "left_anti").withColumn("origin", F.lit("extended"))
        return edges.unionByName(new.select(EDGE))
    else:
        twins = same.select(F.col("head").alias("x"), F.col("tail").alias("y"), F.col("prob").alias("p_same")).unionByName(same.select(F.col("tail").alias("x"), F.col("head").alias("y"), F.col("prob").alias("p_same")))
    held = edges.where(F.col("relation").isin(*propagate)).select(F.col("head").alias("y"), "relation", "tail", "prob")
    prob = F.col("p_same") * F.col("prob") if combine == "product" else F.least("p_same", "prob")
    derived = twins.join(held, "y").where("x <> tail").groupBy(F.col("x").alias("head"), "relation", "tail").agg(F.max(prob).alias("prob"))
    new = derived.join(edges, ["head", "relation", "tail"], "left_anti").withColumn("origin", F.lit("extended"))
    return edges.unionByName(new.select(EDGE))


def _overlapping(edges: DataFrame, overlap: DataFrame | None) -> DataFrame | None:
    if overlap is None:
        return None
    return overlap.select("a1", "a2").unionByName(overlap.select(F.col("a2").alias("a1"), F.col("a1").alias("a2"))).distinct()


def estimated_overlap(edges: DataFrame, places: DataFrame, quantile: float = 0.9) -> DataFrame:
    """Anchor pairs whose estimated extents meet: the extent is a quantile of the distances
    of the members predicted inside. Found by the cell join, not by all pairs."""
    from placegraph.functions import geo
    from placegraph.operators.candidates import near_anchor_pairs

    spots = places.select("place_id", "lat", "lon")
    inside = edges.where("relation = 'part_of'").join(spots.toDF("head", "h_lat", "h_lon"), "head").join(spots.toDF("tail", "t_lat", "t_lon"), "tail")
    dist = geo.haversine_m(F.col("h_lat"), F.col("h_lon"), F.col("t_lat"), F.col("t_lon"))
    extent = inside.groupBy("tail").agg(F.percentile_approx(dist, quantile, 1000).alias("extent"))
    # by size classes, doubling from one to the next: one wide anchor must not set the grid of all
    sized = places.join(extent.select(F.col("tail").alias("place_id"), "extent"), "place_id").withColumn("class", F.ceil(F.log2(F.greatest("extent", F.lit(50.0)))).cast("int"))
    classes = sorted(r["class"] for r in sized.select("class").distinct().collect())  # the logarithm of the extents: a few
    pairs = None
    for c in classes:
        small, large = sized.where(F.col("class") <= c), sized.where(F.col("class") == c)
        one = near_anchor_pairs(small, large, float(2 ** (c + 1)))
        pairs = one if pairs is None else pairs.unionByName(one)
    if pairs is None:
        return spots.select(F.col("place_id").alias("a1"), F.col("place_id").alias("a2")).limit(0)
    met = pairs.join(extent.toDF("head", "e1"), "head").join(extent.toDF("tail", "e2"), "tail").where("dist_m < e1 + e2")
    return met.select(F.least("head", "tail").alias("a1"), F.greatest("head", "tail").alias("a2")).distinct()


def repair(edges: DataFrame, anchors: DataFrame, rules: tuple[str, ...] = ("two_containers", "anchor_equality"), overlap: DataFrame | None = None, resolution: str = "simultaneous", drop_anchor_equality: bool = False) -> DataFrame:
    """Delete the less probable of two edges that contradict each other.

    ``two_containers``: one head inside two anchors that do not overlap. ``anchor_equality``:
    an anchor that equals a member, against other statements on that member. Simultaneous:
    an edge goes if any more probable edge contradicts it. Greedy: from the most probable
    edge down, an edge goes only if one that stays contradicts it. Ties: the smaller tail
    stays. ``anchors`` has ``place_id``.
    """
    edges = _edges(edges)
    if drop_anchor_equality and "anchor_equality" in rules:
        edges = edges.join(_anchor_equalities(edges, anchors).select("head", "relation", "tail"), ["head", "relation", "tail"], "left_anti")
    if resolution == "simultaneous" and rules == ("two_containers",) and overlap is None:
        # all anchors disjoint: one pass, the best container of each head stays
        best = Window.partitionBy("head").orderBy(F.col("prob").desc(), "tail")
        inside = edges.where("relation = 'part_of'").withColumn("r", F.row_number().over(best)).where("r = 1").drop("r")
        return edges.where("relation <> 'part_of'").unionByName(inside)
    pairs = conflicts(edges, anchors, rules, overlap)
    key = ["head", "relation", "tail"]
    if resolution == "simultaneous":
        beaten = pairs.select(*(F.col(f"l_{c}").alias(c) for c in key)).distinct()
        return edges.join(beaten, key, "left_anti")
    kept, open_ = edges.limit(0), edges
    while True:
        # edges beaten by no open edge stay; what they beat goes; repeat on the rest
        beaten = pairs.select(*(F.col(f"l_{c}").alias(c) for c in key)).distinct()
        safe = open_.join(beaten, key, "left_anti")
        gone = pairs.join(safe.toDF(*(f"w_{c}" for c in EDGE)), [f"w_{c}" for c in key], "left_semi").select(*(F.col(f"l_{c}").alias(c) for c in key)).distinct()
        kept = cut(kept.unionByName(safe))
        open_ = cut(open_.join(safe.select(key), key, "left_anti").join(gone, key, "left_anti"))
        if open_.isEmpty():
            return kept
        left = open_.select(key)
        pairs = cut(pairs.join(left.toDF(*(f"l_{c}" for c in key)), [f"l_{c}" for c in key], "left_semi").join(left.toDF(*(f"w_{c}" for c in key)), [f"w_{c}" for c in key], "left_semi"))


def _anchor_equalities(edges: DataFrame, anchors: DataFrame) -> DataFrame:
    """Equality edges with an anchor on exactly one side, as ``head, relation, tail, prob, member``."""
    same = edges.where("relation = 'same_as'").select("head", "relation", "tail", "prob")
    ids = anchors.select("place_id")
    head, tail = ids.select(F.col("place_id").alias("head"), F.lit(True).alias("ah")), ids.select(F.col("place_id").alias("tail"), F.lit(True).alias("at"))
    marked = same.join(head, "head", "left").join(tail, "tail", "left").where(F.coalesce("ah", F.lit(False)) != F.coalesce("at", F.lit(False)))
    return marked.select("head", "relation", "tail", "prob", F.when(F.col("ah"), F.col("tail")).otherwise(F.col("head")).alias("member"))


def conflicts(edges: DataFrame, anchors: DataFrame, rules: tuple[str, ...], overlap: DataFrame | None = None) -> DataFrame:
    """Contradicting edges as winner ``w_*`` and loser ``l_*``."""
    edges = _edges(edges)
    key = ["head", "relation", "tail", "prob"]
    parts = []
    if "two_containers" in rules:
        inside = edges.where("relation = 'part_of'").select(*key, F.col("head").alias("member"))
        parts.append((inside, inside))
    if "anchor_equality" in rules:
        equal = _anchor_equalities(edges, anchors)
        inside = edges.where("relation = 'part_of'").select(*key, F.col("head").alias("member"))
        same = edges.where("relation = 'same_as'").select(*key)
        about = same.select(*key, F.col("head").alias("member")).unionByName(same.select(*key, F.col("tail").alias("member")))
        parts += [(equal, inside.unionByName(about)), (inside.unionByName(about), equal)]
    found = None
    for left, right in parts:
        w = left.toDF(*(f"w_{c}" for c in key), "member")
        loser = right.toDF(*(f"l_{c}" for c in key), "member")
        better = F.expr("w_prob > l_prob or (w_prob = l_prob and (w_tail < l_tail or (w_tail = l_tail and (w_relation < l_relation or (w_relation = l_relation and w_head < l_head)))))")
        pairs = w.join(loser, "member").where(better).drop("member")
        found = pairs if found is None else found.unionByName(pairs)
    both = _overlapping(edges, overlap)
    if both is not None:
        met = both.toDF("w_tail", "l_tail").withColumn("w_relation", F.lit("part_of")).withColumn("l_relation", F.lit("part_of"))
        found = found.join(met, ["w_tail", "l_tail", "w_relation", "l_relation"], "left_anti")
    return found.select(*(f"w_{c}" for c in key), *(f"l_{c}" for c in key)).distinct()


def refine(edges: DataFrame, anchors: DataFrame, **options) -> DataFrame:
    """Extension, then repair (extension may itself make contradictions)."""
    ours = {k: options.pop(k) for k in ("propagate", "closure", "combine") if k in options}
    return repair(extend(edges, **ours), anchors, **options)
