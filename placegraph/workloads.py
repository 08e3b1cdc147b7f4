"""Experiment workloads on the given tables; each is one key of ``QUERIES``.

Functions take ``(spark, sf_dir)`` and return a DataFrame. Rounded outputs: metres to three
decimals, probabilities to six.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from placegraph.functions import digest, geo, text
from placegraph.functions.dialect import SparkSql
from placegraph.models import fixed, paired, vectorized
from placegraph.models.nets import RELATIONS
from placegraph.operators import candidates as cands
from placegraph.operators import experiments, metrics, names, refine, search
from placegraph.operators.graph import cut, spread
from placegraph.sources import placelayer as layer

CITIES = (0, 1, 2, 3)
#: Tokens of a serialised pair, markers included.
PAIR = 128
#: Share of right answers, in thousandths, of the stored predictions by model.
STORED = {"translation": 300, "dual_role": 340, "complex_text": 620, "content_masking": 660, "triple_binary": 800, "pair_multiclass": 820, "prompted": 790, "siamese": 780, "pair_geohash": 840, "concat_geo": 870, "full": 900}
RUNS = 10


def _m(c: Column, name: str = "dist_m") -> Column:
    return F.round(c, 3).alias(name)


def _candidates(spark, d, **options) -> DataFrame:
    return cands.spatial_filter(layer.places(spark, d), cands.CandidateConfig(**options))


def _labelled(spark, d) -> DataFrame:
    return experiments.labelled(_candidates(spark, d), layer.truth(spark, d))


# -- candidates ---------------------------------------------------------------


def w01_dataset_stats(spark, d):
    return metrics.dataset_stats(layer.places(spark, d))


def w01_triples(spark, d):
    split = experiments.stratified_split(layer.truth(spark, d))
    region = layer.places(spark, d).select(F.col("place_id").alias("head"), "region")
    grouped = split.join(region, "head").groupingSets([["region", "relation", "split"], ["region", "relation"], ["relation"], []], "region", "relation", "split")
    return grouped.agg(F.count(F.lit(1)).alias("n"))


def w02_negative_sample(spark, d, k=5):
    return experiments.sample_negatives(layer.places(spark, d).select("place_id", "is_anchor"), "is_anchor", k)


def w02_k_sweep(spark, d):
    toxic = layer.table(spark, d, "labels").select(F.col("doc_id").alias("place_id"), F.col("toxic").alias("is_anchor"))
    out = None
    for k in (1, 3, 5, 7, 10):
        one = experiments.sample_negatives(toxic, "is_anchor", k).agg(F.count_if(F.col("is_anchor") == 1).alias("positives"), F.count_if(F.col("is_anchor") == 0).alias("negatives")).withColumn("k", F.lit(k))
        out = one if out is None else out.unionByName(one)
    return out


def w05_near_pairs(spark, d):
    rows = _candidates(spark, d).where("kind = 'near'")
    return rows.select("head", "tail", _m(F.col("dist_m")))


def w05_similar_names(spark, d):
    return _candidates(spark, d).where("kind = 'name'").select("head", "tail", "anchor")


def w05_candidates(spark, d):
    return _candidates(spark, d).select("head", "tail", "kind", _m(F.col("dist_m")))


def w05_quality(spark, d):
    return cands.candidate_quality(_candidates(spark, d), layer.truth(spark, d), layer.places(spark, d))


def w06_thresholds(spark, d):
    got = cands.tune_thresholds(layer.truth(spark, d), layer.places(spark, d))
    return got.select(F.round("d_th", 3).alias("d_th"), F.round("sim_th", 6).alias("sim_th"))


def w06_dth_curve(spark, d):
    near = _candidates(spark, d, d_th=2000.0).where("kind = 'near'")
    truth = layer.truth(spark, d).where("relation <> 'same_as'").select("head", "tail", F.lit(1).alias("hit"))
    steps = F.explode(F.array(*(F.lit(x) for x in (50, 100, 250, 500, 1000, 1500, 2000)))).alias("d_th")
    rows = near.join(truth, ["head", "tail"], "left").select("dist_m", "hit", steps).where("dist_m <= d_th")
    return rows.groupBy("d_th").agg(F.count(F.lit(1)).alias("pairs"), F.count("hit").alias("truth_pairs"))


def w06_simth_curve(spark, d):
    p = cut(layer.places(spark, d).select("place_id", "name", "lat", "lon", "is_anchor"))
    m, a = p.where("is_anchor = 0"), p.where("is_anchor = 1")
    steps = F.explode(F.array(*(F.lit(x) for x in (40, 50, 60, 70, 80)))).alias("sim_percent")
    reached = names.around_anchors(m, a, 1500.0, "haversine", sim_percent=40, counted=True)
    pairs = reached.groupBy("reached").agg(F.sum("n").alias("n")).select("n", "reached", steps).groupBy("sim_percent").agg(F.sum(F.when(F.col("reached") >= F.col("sim_percent"), F.col("n")).otherwise(0)).alias("pairs"))
    # planted pairs are few: each is looked up among the near pairs of both its ends
    near = cands.near_anchor_pairs(m, a).select("head", F.col("tail").alias("anchor"))
    truth = layer.truth(spark, d).where("relation = 'same_as' and head > tail").select("head", "tail")
    shared = truth.join(near, "head").join(near.withColumnRenamed("head", "tail"), ["tail", "anchor"], "left_semi").select("head", "tail").distinct()
    n = p.select("place_id", "name")
    said = shared.join(n.toDF("head", "name_a"), "head").join(n.toDF("tail", "name_b"), "tail").select("name_a", "name_b", steps)
    longest = F.greatest(F.length("name_a"), F.length("name_b"))
    hit = 100 * (longest - F.levenshtein("name_a", "name_b")) >= F.col("sim_percent") * longest
    found = said.groupBy("sim_percent").agg(F.count_if(hit).alias("hits"))
    every = spark.createDataFrame([(x,) for x in (40, 50, 60, 70, 80)], "sim_percent int")
    rows = every.join(pairs, "sim_percent", "left").join(found, "sim_percent", "left")
    return rows.select(F.coalesce("pairs", F.lit(0)).cast("bigint").alias("pairs"), F.coalesce("hits", F.lit(0)).cast("bigint").alias("truth_pairs"), "sim_percent")


def w07_metric_diff(spark, d):
    p = layer.places(spark, d)
    m, a = p.where("is_anchor = 0"), p.where("is_anchor = 1")
    x = cands.near_anchor_pairs(m, a).select("head", "tail", F.lit(1).alias("h"))
    y = cands.near_anchor_pairs(m, a, metric="euclidean").select("head", "tail", F.lit(1).alias("e"))
    z = cands.near_anchor_pairs(m, a, d_th=1500 / geo.DEGREE_M, metric="euclidean_degrees").select("head", "tail", F.lit(1).alias("g"))
    both = x.join(y, ["head", "tail"], "full_outer").join(z, ["head", "tail"], "full_outer")
    return both.groupBy(F.col("h").isNotNull().alias("haversine"), F.col("e").isNotNull().alias("plane"), F.col("g").isNotNull().alias("degrees")).agg(F.count(F.lit(1)).alias("n"))


def w07_similarity_diff(spark, d):
    p = cut(layer.places(spark, d).select("place_id", "name", "lat", "lon", "is_anchor"))
    m, a = p.where("is_anchor = 0"), p.where("is_anchor = 1")
    x = names.around_anchors(m, a, 1500.0, "haversine").select("head", "tail", F.lit(1).alias("e"))
    y = names.around_anchors(m, a, 1500.0, "haversine", sim="jaccard").select("head", "tail", F.lit(1).alias("j"))
    return x.join(y, ["head", "tail"], "full_outer").groupBy(F.col("e").isNotNull().alias("edit"), F.col("j").isNotNull().alias("jaccard")).agg(F.count(F.lit(1)).alias("n"))


def _split(spark, d) -> DataFrame:
    # a split passes its rows three times, their digests included: the pairs are written once
    rows = experiments.labelled(_candidates(spark, d).select("head", "tail"), cut(layer.truth(spark, d)))
    return experiments.stratified_split(cut(rows.select("head", "tail", "relation")))


def w08_split(spark, d):
    return _split(spark, d).select("head", "tail", "relation", "split")


def w08_split_ratio(spark, d):
    return _split(spark, d).groupBy("relation", "split").agg(F.count(F.lit(1)).alias("n"))


def w08_corrupted(spark, d, n=3):
    return experiments.corrupt_relation(layer.truth(spark, d), n, RELATIONS)


# -- fixed-weight scoring -------------------------------------------------------


def place_vectors(spark, d, whole=False) -> DataFrame:
    """``place_id, toks, mean, letters`` with the frozen vectors of a place's words: of name,
    category and address if ``whole``, else the first few of name and category; ``ids`` and
    ``letter_ids`` are the buckets of the same words."""
    p = layer.places(spark, d)
    vectors = layer.word_vectors(spark, d, fixed.WIDTH)
    n = F.broadcast(vectors.agg(F.count(F.lit(1)).alias("n_buckets")))
    v = vectors  # Spark broadcasts it below its own size threshold
    fields, side = (("name", "category", "address"), PAIR - 3) if whole else (("name", "category"), fixed.SIDE)
    said = F.slice(F.concat(*(text.words(F.col(c)) for c in fields)), 1, side)

    def looked_up(words: Column, name: str, ids: str) -> DataFrame:
        each = p.select("place_id", F.posexplode(words).alias("pos", "word")).crossJoin(n)
        each = each.withColumn("bucket", text.md5_bucket(F.col("word"), F.col("n_buckets"))).join(v, "bucket")
        found = each.groupBy("place_id").agg(F.array_sort(F.collect_list(F.struct("pos", "bucket", "vector"))).alias("found"))
        return found.select("place_id", F.transform("found", lambda x: x["vector"]).alias(name), F.transform("found", lambda x: x["bucket"]).alias(ids))

    letters = F.transform(F.filter(F.split(geo.geohash(F.col("lat"), F.col("lon")), ""), lambda c: c != ""), lambda c: F.concat(F.lit("geohash "), c))
    toks = looked_up(said, "toks", "ids").withColumn("mean", F.expr(SparkSql().mean("toks", fixed.WIDTH)))
    return toks.join(looked_up(letters, "letters", "letter_ids"), "place_id")


def around(spark, d, radius=300.0, k=3) -> DataFrame:
    """Nearest other members of each member."""
    m = layer.places(spark, d).where("is_anchor = 0")
    pairs = cands.near_anchor_pairs(m, m, radius)
    order = Window.partitionBy("head").orderBy(F.round("dist_m", 3), "tail")
    return pairs.withColumn("r", F.row_number().over(order)).where(F.col("r") <= k).select("head", "tail", "r")


def neighbour_means(spark, d, vectors: DataFrame) -> DataFrame:
    """``head, N``, the mean of the mean vectors of the nearest members."""
    means = vectors.select(F.col("place_id").alias("tail"), "mean")
    near = around(spark, d).join(means, "tail").groupBy("head").agg(F.transform(F.array_sort(F.collect_list(F.struct("r", "mean"))), lambda x: x["mean"]).alias("near"))
    return near.select("head", F.expr(SparkSql().mean("near", fixed.WIDTH)).alias("N"))


def pair_inputs(spark, d, pairs: DataFrame, neighbours: bool = False, whole: bool = False) -> DataFrame:
    vectors = place_vectors(spark, d, whole)
    h = vectors.select(F.col("place_id").alias("head"), F.col("toks").alias("H"), F.col("mean").alias("MH"), F.col("letters").alias("GH"))
    t = vectors.select(F.col("place_id").alias("tail"), F.col("toks").alias("T"), F.col("mean").alias("MT"), F.col("letters").alias("GT"))
    rows = pairs.join(h, "head").join(t, "tail").withColumn("delta", F.least(F.col("dist_m") / 1500.0, F.lit(1.0)))
    if whole:
        head, tail = text.shared_room(F.col("H"), F.col("T"), PAIR - 3)
        rows = rows.withColumns({"H": head, "T": tail})
    s = SparkSql()
    marks = [s.array([s.vector(fixed.bias(k, fixed.WIDTH))]) for k in (1, 2)]
    rows = rows.withColumn("P", F.expr(f"concat({marks[0]}, H, {marks[1]}, T)"))
    if not neighbours:
        return rows
    return rows.join(neighbour_means(spark, d, vectors), "head", "left").withColumn("N", F.coalesce("N", F.expr(s.vector([0.0] * fixed.WIDTH))))


def pair_buckets(spark, d, pairs: DataFrame, wanted: list[str], whole: bool = False) -> DataFrame:
    """``head, tail, delta`` and the ``wanted`` inputs, token sequences as bucket numbers. The
    places' columns are written once; a pair carries no vectors of words."""
    both = {"H": "ids", "T": "ids", "MH": "mean", "MT": "mean", "GH": "letter_ids", "GT": "letter_ids"}
    places = cut(place_vectors(spark, d, whole).select("place_id", *sorted({both[c] for c in wanted if c in both})))
    side = lambda key, names: places.select(F.col("place_id").alias(key), *(F.col(both[c]).alias(c) for c in names if c in wanted))
    rows = pairs.join(side("head", ("H", "MH", "GH")), "head").join(side("tail", ("T", "MT", "GT")), "tail")
    rows = rows.withColumn("delta", F.least(F.col("dist_m") / 1500.0, F.lit(1.0)))
    if whole and "H" in wanted:
        head, tail = text.shared_room(F.col("H"), F.col("T"), PAIR - 3)
        rows = rows.withColumns({"H": head, "T": tail})
    if "N" in wanted:
        rows = rows.join(neighbour_means(spark, d, place_vectors(spark, d, whole)), "head", "left")
        rows = rows.withColumn("N", F.coalesce("N", F.expr(SparkSql().vector([0.0] * fixed.WIDTH))))
    return rows.select("head", "tail", "delta", *wanted)


COLUMNS = {c: c for c in ("H", "T", "MH", "MT", "GH", "GT", "P", "S", "G", "N", "delta")}


def word_table(spark, d) -> dict[str, list[list[float]]]:
    """Vectors of the words that describe the relations: a dozen rows."""
    from placegraph.models.tokens import bucket

    vectors = layer.word_vectors(spark, d, fixed.WIDTH)
    n = vectors.count()
    wanted = {r: [bucket(w, n) for w in ws] for r, ws in fixed.relation_words().items()}
    rows = {x["bucket"]: list(x["vector"]) for x in vectors.where(F.col("bucket").isin(sorted({b for bs in wanted.values() for b in bs}))).collect()}
    return {r: [rows[b] for b in bs] for r, bs in wanted.items()}


def token_places(spark, d, n_buckets: int, whole=False, letters=False) -> DataFrame:
    """Places with the bucket numbers of the words that ``place_vectors`` reads."""
    fields, side = (("name", "category", "address"), PAIR - 3) if whole else (("name", "category"), fixed.SIDE)
    said = F.slice(F.concat(*(text.words(F.col(c)) for c in fields)), 1, side)
    bucket = lambda w: text.md5_bucket(w, n_buckets).cast("int")
    spelt = F.transform(F.filter(F.split(geo.geohash(F.col("lat"), F.col("lon")), ""), lambda c: c != ""), lambda c: bucket(F.concat(F.lit("geohash "), c)))
    p = layer.places(spark, d).select("place_id", "name", "category", "address", "lat", "lon", "is_anchor")
    return spread(p, "place_id").select("place_id", "name", "lat", "lon", "is_anchor", F.transform(said, bucket).alias("ids"), *([spelt.alias("letter_ids")] if letters else []))


def scored_pairs(spark, d, model, metric, buckets, values, words, whole, every) -> DataFrame:
    """Scores of all candidates, by the group in which a pair arises."""
    cfg = cands.CandidateConfig(metric=metric)
    carried = paired.CARRIED.get(model, ("ids",))
    opened = paired.opener(buckets, values)
    places = cut(token_places(spark, d, len(buckets), whole, "letter_ids" in carried))
    if "N" in carried:
        m = places.where("is_anchor = 0")
        near = search.nearest_means(m, 300.0, 3, opened)
        places = cut(places.join(near, places["place_id"] == near["head"], "left").drop("head"))
    m, a = places.where("is_anchor = 0"), places.where("is_anchor = 1")
    scored = paired.scorer(model, words, whole, every, 1500.0)
    return names.scored_candidates(m, a, cfg.d_th, metric, cfg.sim_percent, carried, opened, scored, paired.EVERY if every else paired.BEST, cfg.tile)


def fixed_scores(spark, d, model="full", metric="haversine", pairs=None, whole=False, every=False) -> DataFrame:
    """``head, tail, predicted, prob`` of a model with formula-given weights, or a row for
    ``every`` relation."""
    needs_words = model in ("content_masking", "triple_binary", "prompted", "siamese")
    vocabulary = layer.word_vectors(spark, d, fixed.WIDTH).toArrow()  # bounded, as the word vectors are frozen
    buckets, values = vocabulary.column("bucket").to_numpy(), np.array(vocabulary.column("vector").to_pylist(), float).reshape(-1, fixed.WIDTH)
    words = word_table(spark, d) if needs_words else None
    said = F.array(*(F.lit(r) for r in RELATIONS))
    if pairs is None and model in paired.SCORED:
        rows = scored_pairs(spark, d, model, metric, buckets, values, words, whole, every)
        if not every:
            return rows.select("head", "tail", F.element_at(said, F.col("relation")).alias("predicted"), F.round("prob", 6).alias("prob"))
    else:
        pairs = _candidates(spark, d, metric=metric) if pairs is None else pairs
        rows = pair_buckets(spark, d, pairs.select("head", "tail", "dist_m"), vectorized.columns(model), whole)
        rows = rows.mapInArrow(vectorized.scorer(model, buckets, values, words), "head bigint, tail bigint, prob array<double>")
    best = F.array_max("prob")
    if every:
        return rows.select("head", "tail", F.explode(F.arrays_zip(said.alias("relation"), "prob")).alias("x")).select("head", "tail", F.col("x.relation").alias("relation"), F.round("x.prob", 6).alias("prob"))
    return rows.select("head", "tail", F.element_at(said, F.array_position("prob", best).cast("int")).alias("predicted"), F.round(best, 6).alias("prob"))


def m20a_tail_ranking(spark, d):
    """Rank of the true tail among the candidate tails of a head, by relation."""
    truth = cut(layer.truth(spark, d))
    asked = truth.groupBy("head").agg(F.collect_set("relation").alias("asked"))
    # heads without a true tail and relations that they are not asked for have no part in a rank
    scored = fixed_scores(spark, d, every=True).join(asked, "head").where(F.array_contains("asked", F.col("relation"))).drop("asked")
    return metrics.tail_ranking(cut(scored), truth)


def o26_confusion(spark, d):
    said = fixed_scores(spark, d).select("head", "tail", "predicted")
    return metrics.confusion(experiments.labelled(said, cut(layer.truth(spark, d))), RELATIONS)


def o27_prf(spark, d):
    said = fixed_scores(spark, d).select("head", "tail", "predicted")
    return metrics.scored_prf(said, cut(layer.truth(spark, d)))


def w12_presets(spark, d):
    """Multiplications of each encoder preset over all candidate pairs: layers of attention
    (three projections, scores and mixing) after the projection of 64-wide word vectors."""
    from placegraph.models.nets import PRESETS

    size = layer.places(spark, d).select("place_id", F.size(text.words(F.concat_ws(" ", "name", "category", "address"))).cast("bigint").alias("n"))
    pairs = _candidates(spark, d).select("head", "tail").join(size.toDF("head", "nh"), "head").join(size.toDF("tail", "nt"), "tail")
    lengths = pairs.groupBy(F.least(F.col("nh") + F.col("nt") + 3, F.lit(PAIR)).alias("n")).agg(F.count(F.lit(1)).alias("k"))  # at most PAIR rows
    kinds = F.array(*(F.struct(F.lit(p).alias("preset"), F.lit(c["layers"]).alias("layers"), F.lit(c["width"]).alias("width")) for p, c in PRESETS.items()))
    rows = lengths.select("n", "k", F.explode(kinds).alias("p")).select("n", "k", "p.*")
    work = F.expr("k * (layers * (3 * n * width * width + 2 * n * n * width) + n * 64 * width)")
    return rows.groupBy("preset").agg(F.sum("k").alias("pairs"), F.sum(work).alias("multiply_adds"))


def w23_address_masking(spark, d):
    """Pairs whose head still names its anchor while more and more addresses are left out."""
    p = layer.places(spark, d)
    h = p.select(F.col("place_id").alias("head"), F.concat(text.words(F.col("name")), text.words(F.col("category"))).alias("own"), text.words(F.col("address")).alias("street"), text.md5_bucket(F.concat(F.lit("mask/"), F.col("place_id").cast("string")), 100).alias("draw"))
    t = p.select(F.col("place_id").alias("tail"), F.array_distinct(text.words(F.col("name"))).alias("wanted"))
    rows = _labelled(spark, d).where("kind = 'near'").select("head", "tail", "relation").join(h, "head").join(t, "tail")
    rows = rows.withColumn("masked", F.explode(F.array(*(F.lit(x) for x in (0, 20, 40, 60, 80, 100)))))
    said = F.when(F.col("draw") < F.col("masked"), F.col("own")).otherwise(F.concat("own", "street"))
    return rows.groupBy("relation", "masked").agg(F.count(F.lit(1)).alias("pairs"), F.count_if(F.size(F.array_except("wanted", said)) == 0).alias("named"))


def w16_attention_weights(spark, d, kind="additive"):
    """Token weights of the pairs of one fuel stop: what the distance makes of the words."""
    pairs = _candidates(spark, d).where(F.col("tail") == layer.ANCHOR_BASE).select("head", "tail", "dist_m")
    s = SparkSql()
    scores = fixed.Scores(s, COLUMNS)
    rows = pair_inputs(spark, d, pairs).withColumn("S", F.expr(scores.attended("P"))).withColumn("G", F.expr(scores.distance()))
    rows = rows.withColumn("w", F.expr(scores.attention(kind)))
    return rows.select("head", "tail", F.posexplode("w").alias("pos", "w")).select("head", "tail", "pos", F.round("w", 6).alias("weight"))


def w03_anchor_scores_fixed(spark, d):
    """P(anchor) of every place from the mean vector of its words."""
    s = SparkSql()
    scores = fixed.Scores(s, {})
    rows = place_vectors(spark, d).withColumn("z", F.expr(scores.head("mean", fixed.WIDTH, 101, 1)))
    return rows.select("place_id", F.round(F.expr(s.sigmoid1(s.get("z", 0))), 6).alias("prob"))


# -- measures on stored predictions ---------------------------------------------


def _draw(label: str, *columns: str) -> Column:
    return text.md5_bucket(F.concat_ws("/", F.lit(label), *(F.col(c).cast("string") for c in columns)), 1000)


def labelled_in(spark, d, regions) -> DataFrame:
    """``head, tail, relation, region`` of the candidates."""
    region = layer.places(spark, d).select(F.col("place_id").alias("head"), "region")
    rows = _labelled(spark, d).select("head", "tail", "relation").join(region, "head")
    return rows if regions is None else rows.where(F.col("region").isin(*regions))


def stored_predictions(spark, d, models=tuple(STORED), runs=RUNS, regions=CITIES) -> DataFrame:
    """Synthetic predictions of each model and run that are right at a known rate, by digest;
    of every region if ``regions`` is null."""
    rows = labelled_in(spark, d, regions)
    grid = spark.createDataFrame([(m, r, STORED[m]) for m in models for r in range(runs)], "model string, run int, right int")
    rows = rows.crossJoin(F.broadcast(grid))  # a literal grid of models and runs
    other = F.element_at(F.array(*(F.lit(r) for r in RELATIONS)), (_draw("o", "model", "run", "head", "tail") % 4 + 1).cast("int"))
    return rows.withColumn("predicted", F.when(_draw("r", "model", "run", "head", "tail") < F.col("right"), F.col("relation")).otherwise(other))


def drawn_counts(rows: DataFrame, models, runs: int) -> DataFrame:
    """Numbers of rows right and said by model, run and region, in parts, of what
    ``stored_predictions`` says of ``head, tail, relation, region``: no row is made for a run."""
    grid = [(m, r, STORED[m]) for m in models for r in range(runs)]
    unknown, region = RELATIONS.index("unknown"), rows.schema["region"].dataType.simpleString()

    def filled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
        """Tables of ``digest.TEXTS`` rows, the last of less; Spark's batches have fewer."""
        held, n = [], 0
        for batch in batches:
            held.append(batch)
            n += batch.num_rows
            while n >= digest.TEXTS:
                whole = pa.Table.from_batches(held)
                yield whole.slice(0, digest.TEXTS).combine_chunks()
                held, n = whole.slice(digest.TEXTS).to_batches(), n - digest.TEXTS
        if n:
            yield pa.Table.from_batches(held).combine_chunks()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict = {}
        for whole in filled(batches):
            for batch in whole.to_batches():
                said = pc.binary_join_element_wise(batch.column("head").cast(pa.string()), batch.column("tail").cast(pa.string()), "/")
                ends = digest.Ends([x.encode() for x in said.to_pylist()])
                true = pc.fill_null(pc.index_in(batch.column("relation"), pa.array(RELATIONS)), -1).to_numpy(zero_copy_only=False)
                places, at = np.unique(batch.column("region").to_numpy(zero_copy_only=False), return_inverse=True)
                times = lambda some: np.bincount(at[some], minlength=len(places))  # noqa: B023, E731
                known = true != unknown
                n_true = times(known)
                for k, (model, number, right) in enumerate(grid):
                    kept = digest.draws(f"r/{model}/{number}/".encode(), ends) % 1000 < right
                    wrong = np.flatnonzero(~kept)
                    other = digest.draws(f"o/{model}/{number}/".encode(), ends, wrong) % 1000 % len(RELATIONS)
                    tp = n_pred = times(kept & known)
                    tp = tp + times(wrong[(other == true[wrong]) & (other != unknown)])
                    n_pred = n_pred + times(wrong[other != unknown])
                    for r, counts in zip(places.tolist(), zip(tp.tolist(), n_pred.tolist(), n_true.tolist())):
                        total[k, r] = tuple(map(sum, zip(total.get((k, r), (0, 0, 0)), counts)))
        found = [(grid[k][0], r, grid[k][1], *counts) for (k, r), counts in total.items()]
        columns = list(zip(*found)) if found else [[]] * 6
        kinds = [pa.string(), {"bigint": pa.int64(), "int": pa.int32()}[region], pa.int32(), pa.int64(), pa.int64(), pa.int64()]
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds)], names=["model", "region", "run", "tp", "n_pred", "n_true"])

    return rows.mapInArrow(run, f"model string, region {region}, run int, tp bigint, n_pred bigint, n_true bigint")


def labelled_where_they_arise(spark, d, regions) -> DataFrame:
    """``labelled_in``, by the cells in which pairs arise: a place brings its region and, as a
    head, its true edges along, so no table of pairs is joined or shuffled."""
    known = F.coalesce(F.array_position(F.array(*(F.lit(r) for r in RELATIONS)), F.coalesce("relation", F.lit("unknown"))), F.lit(0)).cast("int")
    said = layer.truth(spark, d).where("tail is not null").select(F.col("head").alias("place_id"), "tail", known.alias("code"))
    said = said.groupBy("place_id").agg(F.collect_list("tail").alias("to"), F.collect_list("code").alias("code"))
    p = spread(layer.places(spark, d).select("place_id", "name", "lat", "lon", "is_anchor", "region"), "place_id")
    places = cut(p.join(said, "place_id", "left"))
    region = places.schema["region"].dataType.simpleString()
    cfg = cands.CandidateConfig()
    labels = experiments.labeller(RELATIONS, regions)
    m, a = places.where("is_anchor = 0"), places.where("is_anchor = 1")
    return names.scored_candidates(m, a, cfg.d_th, cfg.metric, cfg.sim_percent, ("region", "to", "code"), lambda rows: rows, labels, f"head bigint, tail bigint, relation string, region {region}", cfg.tile)


def w09_runs(spark, d, models=tuple(STORED)):
    counts = drawn_counts(labelled_where_they_arise(spark, d, CITIES), models, RUNS)
    return metrics.counted_prf(counts, ["model", "region", "run"])


def w09_summary(spark, d):
    return metrics.runs_summary(w09_runs(spark, d), ["model", "region"])


def w09_gain(spark, d):
    return metrics.gain_over_best(w09_summary(spark, d), "full", ["region"])


def w10_ttest(spark, d):
    return metrics.welch_t(w09_runs(spark, d, ("full", "concat_geo")), "full", "concat_geo")


def w11_delta(spark, d):
    s = metrics.runs_summary(w09_runs(spark, d, ("full", "concat_geo", "pair_multiclass")), ["model", "region"])
    base = s.where("model = 'full'").select("region", F.col("mean").alias("base"))
    return s.join(base, "region").select("model", "region", F.round(100 * (F.col("mean") - F.col("base")), 6).alias("delta"))


def stored_edges(spark, d, model="full", regions=CITIES) -> DataFrame:
    one = stored_predictions(spark, d, (model,), 1, regions)
    prob = ((_draw("p", "model", "head", "tail") % 500 + 500) / 1000.0).alias("prob")
    # read several times by what follows: written once to the shared checkpoint folder
    return cut(one.where("predicted <> 'unknown'").select("head", F.col("predicted").alias("relation"), "tail", prob))


def _anchor_ids(spark, d):
    return layer.anchors(spark, d).select("place_id")


def w13_per_relation(spark, d):
    """F1 by relation of two models, as predicted, extended, and extended and repaired."""
    region = layer.places(spark, d).select(F.col("place_id").alias("head"), "region")
    truth = layer.truth(spark, d).join(region.where(F.col("region").isin(*CITIES)), "head", "left_semi")
    truth, out = cut(truth), None
    for model in ("concat_geo", "full"):
        edges = stored_edges(spark, d, model)
        more = cut(refine.extend(edges))
        for step, e in (("base", edges), ("extended", more), ("repaired", refine.repair(more, _anchor_ids(spark, d)))):
            one = metrics.per_relation_prf(e, truth).select(F.lit(model).alias("model"), F.lit(step).alias("step"), "relation", "f1")
            out = one if out is None else out.unionByName(one)
    return out


def w03_anchor_prf(spark, d):
    rows = layer.places(spark, d).select("place_id", "region", "is_anchor")
    said = F.when(_draw("a", "place_id") < 940, F.col("is_anchor")).otherwise(1 - F.col("is_anchor"))
    return metrics.binary_prf(rows.withColumn("said", said), "is_anchor", "said", ["region"])


def w04_weighted_bce(spark, d):
    rows = layer.places(spark, d).select("is_anchor", ((_draw("b", "place_id") + 0.5) / 1000.0).alias("p"))
    out = None
    for alpha, beta in ((1, 1), (2, 1), (5, 1)):
        one = metrics.weighted_bce(rows, "is_anchor", "p", alpha, beta).withColumn("alpha", F.lit(alpha)).withColumn("beta", F.lit(beta))
        out = one if out is None else out.unionByName(one)
    return out


def w13_confusion(spark, d):
    return metrics.confusion(stored_predictions(spark, d, ("full",), 1), RELATIONS)


# -- refinement -----------------------------------------------------------------


def _edge_rows(e: DataFrame) -> DataFrame:
    return e.select("head", "relation", "tail", F.round("prob", 6).alias("prob"), "origin")


def w14_extend(spark, d, regions=CITIES):
    return _edge_rows(refine.extend(stored_edges(spark, d, regions=regions)))


def w14_extend_closure(spark, d):
    return refine.extend(stored_edges(spark, d, regions=None), closure=True).select("head", "relation", "tail", "origin")


def w15_repair_containers(spark, d, regions=CITIES):
    return _edge_rows(refine.repair(stored_edges(spark, d, regions=regions), _anchor_ids(spark, d), rules=("two_containers",)))


def w15_repair_anchor(spark, d, regions=CITIES):
    return _edge_rows(refine.repair(_with_anchor_equalities(spark, d, regions), _anchor_ids(spark, d), rules=("anchor_equality",)))


def _with_anchor_equalities(spark, d, regions=CITIES):
    """Stored edges with planted equalities of an anchor and one of its members."""
    edges = stored_edges(spark, d, regions=regions)
    wrong = edges.where((F.col("relation") == "part_of") & (_draw("e", "head", "tail") < 50))
    prob = ((_draw("f", "head", "tail") % 500 + 500) / 1000.0).alias("prob")
    return edges.unionByName(wrong.select(F.col("tail").alias("head"), F.lit("same_as").alias("relation"), F.col("head").alias("tail"), prob))


def w15_refine(spark, d, regions=CITIES):
    return _edge_rows(refine.refine(stored_edges(spark, d, regions=regions), _anchor_ids(spark, d)))


def w15_greedy(spark, d):
    return _edge_rows(refine.repair(stored_edges(spark, d, regions=None), _anchor_ids(spark, d), resolution="greedy"))


def flagship(spark, d) -> DataFrame:
    """Candidates, fixed-weight full model, extension and repair, in one plan."""
    said = fixed_scores(spark, d, whole=True)
    # written before the filter, which would otherwise move the whole forward pass below the scores
    edges = cut(said).where("predicted <> 'unknown'").select("head", F.col("predicted").alias("relation"), "tail", "prob")
    return _edge_rows(refine.refine(edges, _anchor_ids(spark, d)))


# -- efficiency, search, stability -----------------------------------------------


def w18_encoder_work(spark, d):
    """Sequences and squared lengths that each kind of model encodes over the candidates."""
    size = layer.places(spark, d).select("place_id", F.size(text.words(F.concat_ws(" ", "name", "category", "address"))).alias("n"))
    pairs = _candidates(spark, d).select("head", "tail").join(size.toDF("head", "nh"), "head").join(size.toDF("tail", "nt"), "tail")
    length = F.col("nh") + F.col("nt") + 3
    sums = pairs.agg(F.count(F.lit(1)).alias("pairs"), F.sum(length * length).alias("sq"), F.sum((length + 4) * (length + 4)).alias("sq_relation"), F.sum((F.col("nh") + 6) * (F.col("nh") + 6)).alias("sq_head"))
    tails = pairs.select("tail", "nt").distinct().agg(F.count(F.lit(1)).alias("tails"), F.sum((F.col("nt") + 2) * (F.col("nt") + 2)).alias("sq_tail"))
    return sums.crossJoin(tails).selectExpr("stack(3, 'pair', pairs, sq, 'per_relation', 4 * pairs, 4 * sq_relation, 'siamese', 4 * pairs + tails, 4 * sq_head + sq_tail) as (kind, calls, squared_tokens)")


def w19_inside(spark, d, regions=CITIES):
    return search.anchors_with(stored_edges(spark, d, regions=regions), layer.places(spark, d), "museum", "restaurant", "part_of")


def w19_attached(spark, d, regions=CITIES):
    return search.anchors_with(stored_edges(spark, d, regions=regions), layer.places(spark, d), "mall", "parking", "serves")


def w19_nearby(spark, d):
    a = layer.anchors(spark, d).where("key = 2").select("lat", "lon").first()
    return search.nearby(layer.places(spark, d), a["lat"], a["lon"], 800.0, 20).select("place_id", _m(F.col("dist_m")), "rank")


def w21_polygon_recall(spark, d):
    """Share of true members that fall in a square around the anchor, by position noise."""
    rows = layer.planted(spark, d).where("role < 5").select("place_id", "home", "lat", "lon")
    spots = layer.anchors(spark, d).select(F.col("key").alias("home"), F.col("lat").alias("a_lat"), F.col("lon").alias("a_lon"), "radius")
    rows = rows.join(spots, "home").crossJoin(F.broadcast(spark.createDataFrame([(x,) for x in (0, 50, 100, 200)], "noise int")))
    push = lambda label: (_draw(label, "place_id") - 500) / 500.0 * F.col("noise") / 111195.0
    # no planted distance, a whole percentage of the radius, lies on the border
    half = F.col("radius") * 0.8973 / 111195.0
    corners = F.array(*(F.struct((F.col("a_lon") + x * half).alias("x"), (F.col("a_lat") + y * half).alias("y")) for x, y in ((-1.0, -1.0), (1.0, -1.0), (1.0, 1.0), (-1.0, 1.0))))
    inside = geo.point_in_polygon(F.col("lon") + push("x"), F.col("lat") + push("y"), corners)
    return rows.groupBy("noise").agg(F.count(F.lit(1)).alias("members"), F.count_if(inside).alias("inside"))


def w22_dth_stability(spark, d):
    """F1 with and without ``unknown`` as a class while the distance threshold grows."""
    region = layer.places(spark, d).select(F.col("place_id").alias("head"), "region")
    rows = experiments.labelled(_candidates(spark, d, d_th=2000.0), layer.truth(spark, d)).join(region, "head")
    said = F.when(_draw("s", "head", "tail") < 880, F.col("relation")).otherwise(F.element_at(F.array(*(F.lit(r) for r in RELATIONS)), (_draw("t", "head", "tail") % 4 + 1).cast("int")))
    rows = rows.withColumn("predicted", said).withColumn("d_th", F.explode(F.array(*(F.lit(x) for x in (500, 1000, 1500, 2000))))).where("dist_m <= d_th")
    right = (F.col("relation") == F.col("predicted")).cast("int")
    strict = metrics.relation_prf(rows, by=["d_th"]).select("d_th", F.col("f1").alias("f1_strict"))
    loose = rows.groupBy("d_th").agg(F.round(F.avg(right), 6).alias("f1_with_unknown"), F.count(F.lit(1)).alias("pairs"))
    return strict.join(loose, "d_th")


# -- text places, serialisation, geohash, graph ------------------------------------


def w24_doc_same_as(spark, d):
    docs = layer.document_places(spark, d)
    first = docs.groupBy("digest").agg(F.min("doc_id").alias("tail"))
    return docs.join(first, "digest").where("doc_id <> tail").select(F.col("doc_id").alias("head"), F.lit("same_as").alias("relation"), "tail")


def w25_passage_part_of(spark, d, probe=24):
    """Benchmark passages inside documents. A passage is looked up by its first ``probe``
    characters (or by all, if it has fewer: each length is a join of its own) among the
    distinct starts of documents; only ids travel, and texts are fetched for what was found."""
    items = layer.table(spark, d, "benchmark").where("text <> ''").select("item_id", F.col("text").alias("passage"), F.xxhash64(F.substring("text", 1, probe)).alias("start"), F.least(F.length("text"), F.lit(probe)).alias("size"))
    items = cut(items)
    docs = layer.table(spark, d, "documents").select("doc_id", "text")
    sizes = sorted(r["size"] for r in items.select("size").distinct().collect())  # at most ``probe`` values
    found = None
    for n in sizes:
        # by blocks of a text, as a place in a long text is found by counting from its start
        within = f"transform(sequence(1, greatest(length(x) - {n - 1}, 1)), i -> xxhash64(substring(x, i, {n})))"
        starts = F.expr(f"array_distinct(flatten(transform(sequence(0, length(text) div 400), b -> transform(array(substring(text, 400 * b + 1, {399 + n})), x -> {within})[0])))")
        one = docs.select("doc_id", F.explode(starts).alias("start")).join(items.where(F.col("size") == n).select("item_id", "start"), "start").select("doc_id", "item_id")
        found = one if found is None else found.unionByName(one)
    if found is None:
        return docs.select("doc_id", F.lit(0).cast("bigint").alias("item_id")).limit(0)
    hit = cut(found.distinct()).join(docs, "doc_id").join(items.select("item_id", "passage"), "item_id").where(F.col("text").contains(F.col("passage")))
    return hit.select("doc_id", "item_id").distinct()


def w26_serialize(spark, d):
    p = layer.places(spark, d).select("place_id", text.serialize_attributes(F.col("attrs")).alias("said"))
    c = layer.customer_places(spark, d).select("place_id", text.serialize_attributes(F.map_filter("attrs", lambda k, v: k != "balance")).alias("said"))
    return p.unionByName(c)


def w26_pair_tokens(spark, d, max_len=24):
    p = layer.places(spark, d).select("place_id", text.words(F.concat_ws(" ", "name", "category", "address")).alias("w"))
    pairs = _candidates(spark, d).select("head", "tail").join(p.toDF("head", "hw"), "head").join(p.toDF("tail", "tw"), "tail")
    return pairs.select("head", "tail", F.array_join(text.pair_tokens(F.col("hw"), F.col("tw"), max_len), " ").alias("tokens"))


def w26_turn_pairs(spark, d):
    c = layer.table(spark, d, "conversations")
    after = F.lead("text").over(Window.partitionBy("conv_id").orderBy("turn"))
    rows = c.select("conv_id", "turn", F.size(text.words(F.col("text"))).alias("n_head"), F.size(text.words(after)).alias("n_tail"), after.isNotNull().alias("has")).where("has")
    return rows.select("conv_id", "turn", F.least(F.col("n_head") + F.col("n_tail") + 3, F.lit(128)).alias("n_tokens"))


def w27_geohash(spark, d, precision=8):
    return layer.places(spark, d).select("place_id", geo.geohash(F.col("lat"), F.col("lon"), precision).alias("geohash"))


def w27_geohash_groups(spark, d):
    out = None
    for p in range(5, 10):
        one = w27_geohash(spark, d, p).groupBy("geohash").count().agg(F.count(F.lit(1)).alias("cells"), F.max("count").alias("fullest")).withColumn("precision", F.lit(p))
        out = one if out is None else out.unionByName(one)
    return out


def w28_graph_degrees(spark, d):
    edges = layer.table(spark, d, "lineitem").select("l_partkey", "l_suppkey").distinct()
    return edges.groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("degree"))


def w28_translation_scores(spark, d):
    """Plausibility of supply edges under a translation embedding with frozen vectors."""
    edges = layer.table(spark, d, "lineitem").select("l_partkey", "l_suppkey").distinct()
    vectors = layer.word_vectors(spark, d, fixed.WIDTH)
    n = F.broadcast(vectors.agg(F.count(F.lit(1)).alias("n")))
    v = vectors
    rows = edges.crossJoin(n).withColumn("hb", F.col("l_partkey") % F.col("n")).withColumn("tb", (F.col("l_suppkey") * 7 + 3) % F.col("n"))
    rows = rows.join(v.toDF("hb", "MH"), "hb").join(v.toDF("tb", "MT"), "tb")
    s = SparkSql()
    score = s.get(fixed.Scores(s, COLUMNS).translation(), 0)
    return rows.groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(F.expr(score)), 6).alias("score"))


QUERIES = {
    "w01_dataset_stats": w01_dataset_stats,
    "w01_triples": w01_triples,
    "w02_negative_sample_k5": w02_negative_sample,
    "w02_k_sweep": w02_k_sweep,
    "w03_anchor_scores_fixed": w03_anchor_scores_fixed,
    "w03_anchor_prf": w03_anchor_prf,
    "w04_weighted_bce": w04_weighted_bce,
    "w05_near_pairs": w05_near_pairs,
    "w05_similar_names": w05_similar_names,
    "w05_candidates": w05_candidates,
    "w05_quality": w05_quality,
    "w06_thresholds": w06_thresholds,
    "w06_dth_curve": w06_dth_curve,
    "w06_simth_curve": w06_simth_curve,
    "w07_metric_diff": w07_metric_diff,
    "w07_similarity_diff": w07_similarity_diff,
    "w08_split": w08_split,
    "w08_split_ratio": w08_split_ratio,
    "w08_corrupted": w08_corrupted,
    **{f"w09_{m}_scores": partial(fixed_scores, model=m) for m in fixed.MODELS if m not in ("dot", "no_interaction")},
    **{f"w09_{m}_scores_whole": partial(fixed_scores, model=m, whole=True) for m in fixed.MODELS if m not in ("dot", "no_interaction")},
    "w09_runs": w09_runs,
    "w09_summary": w09_summary,
    "w09_gain": w09_gain,
    "w10_ttest": w10_ttest,
    "w11_attn_additive": partial(fixed_scores, model="full"),
    "w11_attn_dot": partial(fixed_scores, model="dot"),
    "w11_euclid": partial(fixed_scores, model="full", metric="euclidean"),
    "w11_no_gt": partial(fixed_scores, model="no_interaction"),
    "w11_no_gt_ge": partial(fixed_scores, model="pair_multiclass"),
    "w11_delta": w11_delta,
    "w13_per_relation": w13_per_relation,
    "w13_confusion": w13_confusion,
    "w14_extend": w14_extend,
    "w14_extend_closure": w14_extend_closure,
    "w15_repair_containers": w15_repair_containers,
    "w15_repair_anchor": w15_repair_anchor,
    "w15_refine": w15_refine,
    "w15_greedy": w15_greedy,
    # the queries above and below with a SQL twin hold the four cities; these hold every region
    **{f"{q.__name__}_all": partial(q, regions=None) for q in (w14_extend, w15_repair_containers, w15_repair_anchor, w15_refine, w19_inside, w19_attached)},
    "m20a_tail_ranking": m20a_tail_ranking,
    "o26_confusion": o26_confusion,
    "o27_prf": o27_prf,
    "w12_presets": w12_presets,
    "w23_address_masking": w23_address_masking,
    "w16_attention_weights": w16_attention_weights,
    "w18_encoder_work": w18_encoder_work,
    "w19_inside": w19_inside,
    "w19_attached": w19_attached,
    "w19_nearby": w19_nearby,
    "w21_polygon_recall": w21_polygon_recall,
    "w22_dth_stability": w22_dth_stability,
    "w24_doc_same_as": w24_doc_same_as,
    "w25_passage_part_of": w25_passage_part_of,
    "w26_serialize": w26_serialize,
    "w26_pair_tokens": w26_pair_tokens,
    "w26_pair_tokens_whole": partial(w26_pair_tokens, max_len=PAIR),
    "w26_turn_pairs": w26_turn_pairs,
    "w27_geohash8": w27_geohash,
    "w27_geohash_groups": w27_geohash_groups,
    "w28_graph_degrees": w28_graph_degrees,
    "w28_translation_scores": w28_translation_scores,
}


def _unwrap(query):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return query(spark, sf_dir)

    return run


QUERIES = {k: _unwrap(q) for k, q in QUERIES.items()}
