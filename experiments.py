"""Trained experiments on the place layer: comparison, ablations, relations, times.

    python experiments.py --sf /root/testdata/sf0.01 --models full no_interaction ... --seeds 1

Prints one JSON line for each model and seed: P, R, F1 on the test split (``unknown`` never
a true positive), F1 after extension and after repair, seconds per epoch and for inference.
"""

from __future__ import annotations

import argparse
import json
import time

import numpy as np
from pyspark.sql import functions as F

from placegraph.functions import text
from placegraph.models import nets, tokens, train
from placegraph.operators import candidates, experiments, metrics, refine
from placegraph.operators.graph import cut
from placegraph.session import local_session
from placegraph.sources import placelayer as layer


def main() -> None:
    args = argparse.ArgumentParser()
    args.add_argument("--sf", default="/root/testdata/sf0.01")
    args.add_argument("--models", nargs="*", default=[*nets.KINDS, "dot", "no_interaction_no_geo"])
    args.add_argument("--seeds", type=int, default=1)
    args.add_argument("--epochs", type=int, default=6)
    args.add_argument("--steps", type=int, default=8)
    args.add_argument("--batch", type=int, default=32, help="rows of a local step; 0: one step of all rows")
    args.add_argument("--rate", type=float, default=0.01)
    args.add_argument("--tune-geohash", type=int, nargs="*", help="precisions to compare on the validation split")
    args.add_argument("--metric", default="haversine")
    args.add_argument("--preset", default="base", choices=list(nets.PRESETS))
    args.add_argument("--mask-address", type=int, default=0, help="percent of addresses left out")
    a = args.parse_args()
    spark = local_session("experiments", partitions=8, memory="8g")
    spark.sparkContext.setLogLevel("ERROR")
    places = layer.places(spark, a.sf)
    if a.mask_address:
        hidden = text.md5_bucket(F.concat(F.lit("mask/"), F.col("place_id").cast("string")), 100) < a.mask_address
        places = places.withColumn("address", F.when(~hidden, F.col("address")))
    # every table that is used again is written once: a step plans anew what it reads
    places, truth = cut(places), cut(layer.truth(spark, a.sf))
    labelled = cut(experiments.labelled(candidates.spatial_filter(places), truth))
    vectors = np.stack([np.array(r["vector"]) for r in layer.word_vectors(spark, a.sf).orderBy("bucket").collect()]) * 3  # the bounded vocabulary
    cfg = train.TrainConfig(epochs=a.epochs, steps=a.steps, batch=a.batch, rate=a.rate)
    if a.tune_geohash:
        print(json.dumps({"geohash": train.tune_geohash(labelled, places, vectors, a.tune_geohash, cfg, **nets.PRESETS[a.preset])}), flush=True)
    rows = cut(tokens.pair_features(labelled, places, len(vectors), metric=a.metric))
    for seed in range(1, a.seeds + 1):
        split = cut(experiments.stratified_split(rows, seed=seed))
        part = {s: split.where(F.col("split") == s) for s in ("train", "valid", "test")}
        learned = split.where("split <> 'test'").select("head", "tail")
        test_truth = part["test"].select("head", "relation", "tail").where("relation <> 'unknown'")
        for name in a.models:
            net = nets.make(name, vectors, **{"seed": seed, **nets.PRESETS[a.preset]})
            fitting = time.time()
            net, log = train.fit(part["train"], part["valid"], net, cfg)
            began = time.time()
            said = train.predict(part["test"], net, net.index, ("head", "tail", "relation"))
            said = cut(said)
            infer = time.time() - began
            m = metrics.relation_prf(said).first()
            edges = said.where("predicted <> 'unknown'").select("head", F.col("predicted").alias("relation"), "tail", "prob")
            out = {"model": name, "seed": seed, "precision": m["precision"], "recall": m["recall"], "f1": m["f1"], "train_s": round(began - fitting, 2), "epoch_s": round(log[-1]["seconds"], 2), "inference_s": round(infer, 2), "encoder_calls": net.encoder_calls()}
            more = cut(refine.extend(edges))
            anchors = places.where("is_anchor = 1").select("place_id")
            for step, e in (("f1_extended", more), ("f1_repaired", refine.repair(more, anchors))):
                # edges that the extension derives for training or validation pairs are not judged
                found = e.join(learned, ["head", "tail"], "left_anti").join(test_truth.withColumn("t", F.lit(1)), ["head", "relation", "tail"], "left").agg(F.count(F.lit(1)).alias("n"), F.count("t").alias("tp")).first()
                out[step] = round(2 * found["tp"] / max(1, found["n"] + test_truth.count()), 6)
            print(json.dumps(out), flush=True)


if __name__ == "__main__":
    main()
