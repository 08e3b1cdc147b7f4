"""Anchor search: a binary classifier over the words of name and category."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placegraph.functions import text
from placegraph.models.autodiff import Tensor, concat, lift
from placegraph.models.tokens import bucket_ids, padded


class AnchorNet:
    """Extractor (recurrent both ways, attention, mean, or hashed n-grams with trained vectors)
    and a one-layer head."""

    def __init__(self, vectors: np.ndarray, extractor: str = "attention", hidden: int = 16, seed: int = 1):
        rng = np.random.default_rng(seed)
        d = vectors.shape[1]
        self.vectors, self.extractor, self.hidden = vectors, extractor, hidden
        m = lambda r, c: rng.normal(0, 1 / np.sqrt(r), (r, c))
        self.p = {"project": m(d, hidden)}
        if extractor == "ngrams":
            self.p = {"table": rng.normal(0, 0.1, (NGRAM_BUCKETS, hidden))}
        if extractor == "recurrent":
            for way in ("f", "b"):
                self.p |= {f"{way}_{g}": m(2 * hidden, hidden) for g in ("in", "keep", "out", "new")}
        if extractor == "attention":
            self.p |= {"q": m(hidden, hidden), "k": m(hidden, hidden), "v": m(hidden, hidden)}
        wide = 2 * hidden if extractor == "recurrent" else hidden
        self.p |= {"w": m(wide, 2), "b": np.zeros((1, 2))}

    def logits(self, t: dict, ids: np.ndarray, drop: np.random.Generator | None = None) -> Tensor:
        """``drop`` leaves out a tenth of the inputs at random, in training."""
        keep = (lambda shape: 1.0) if drop is None else lambda shape: (drop.random(shape) >= DROPOUT) / (1 - DROPOUT)
        if self.extractor == "ngrams":
            # shares of the n-grams of a text, as a row over the buckets
            share = np.zeros((len(ids), NGRAM_BUCKETS))
            row, at = np.nonzero(ids >= 0)
            np.add.at(share, (row, ids[row, at]), 1.0)
            z = lift(share / np.maximum(share.sum(1, keepdims=True), 1) * keep(share.shape)) @ t["table"]
            return z @ t["w"] + t["b"]
        mask = (ids >= 0)[..., None]
        # a word without a vector gets the mean of all vectors
        raw = np.where(mask, self.vectors[np.maximum(ids, 0)], self.vectors.mean(0))
        x = lift(raw * keep(raw.shape)) @ t["project"]
        if self.extractor == "recurrent":
            z = concat([self._run(t, "f", x, mask, range(ids.shape[1])), self._run(t, "b", x, mask, range(ids.shape[1] - 1, -1, -1))])
        else:
            if self.extractor == "attention":
                e = (x @ t["q"]) @ (x @ t["k"]).swap() * (1 / np.sqrt(self.hidden)) + np.where(mask[:, None, :, 0], 0.0, -1e9)
                x = x + (e.softmax() @ (x @ t["v"])).tanh()
            z = (x * mask).sum(1) * (1 / np.maximum(mask.sum(1), 1))
        return z @ t["w"] + t["b"]

    def _run(self, t, way, x, mask, order) -> Tensor:
        rows = x.shape[0]
        h, c = lift(np.zeros((rows, self.hidden))), lift(np.zeros((rows, self.hidden)))
        for i in order:
            both = concat([x[:, i], h])
            keep, write, out = ((both @ t[f"{way}_{g}"]).sigmoid() for g in ("keep", "in", "out"))
            c2 = keep * c + write * (both @ t[f"{way}_new"]).tanh()
            h2 = out * c2.tanh()
            live = mask[:, i].astype(float)
            c, h = c2 * live + c * (1 - live), h2 * live + h * (1 - live)
        return h

    def predict(self, ids: np.ndarray) -> np.ndarray:
        z = self.logits({k: Tensor(v) for k, v in self.p.items()}, ids).value
        return 1 / (1 + np.exp(z[:, 0] - z[:, 1]))


#: Share of inputs left out in training; buckets of the n-gram extractor.
DROPOUT, NGRAM_BUCKETS = 0.1, 2048


def featurize_ngrams(places: DataFrame, sizes: tuple[int, ...] = (3, 4, 5)) -> DataFrame:
    """Buckets of the words of name and category and of their inner n-grams."""
    said = F.transform(F.concat(text.words(F.col("name")), text.words(F.col("category"))), lambda w: F.concat(F.lit("<"), w, F.lit(">")))
    inner = lambda w, n: F.transform(F.sequence(F.lit(1), F.greatest(F.length(w) - (n - 1), F.lit(1))), lambda i: F.substring(w, i, F.lit(n)))
    grams = F.flatten(F.transform(said, lambda w: F.concat(F.array(w), *(inner(w, n) for n in sizes))))
    return places.withColumn("ids", bucket_ids(F.array_distinct(grams), NGRAM_BUCKETS))


def featurize(places: DataFrame, n_buckets: int, max_len: int = 16) -> DataFrame:
    """Name and category only, as token buckets."""
    said = F.concat(text.words(F.col("name")), text.words(F.col("category")))
    return places.withColumn("ids", F.slice(bucket_ids(said, n_buckets), 1, max_len))


def fit(train: pd.DataFrame, net: AnchorNet, alpha: float = 2.0, beta: float = 1.0, epochs: int = 60, rate: float = 0.02) -> AnchorNet:
    """Weighted cross-entropy on the balanced (hence bounded) sample; a missed anchor weighs
    ``alpha``. The sample is k negatives for each anchor, so it fits the driver."""
    from placegraph.models.autodiff import cross_entropy

    ids, y = padded(train["ids"]), train["is_anchor"].to_numpy().astype(int)
    weight = np.where(y == 1, alpha, beta) / len(y)
    m = {k: np.zeros_like(v) for k, v in net.p.items()}
    s = {k: np.zeros_like(v) for k, v in net.p.items()}
    drop = np.random.default_rng(5)
    for step in range(1, epochs + 1):
        t = {k: Tensor(v) for k, v in net.p.items()}
        cross_entropy(net.logits(t, ids, drop), y, weight).backward()
        for k in net.p:
            g = t[k].grad if t[k].grad is not None else np.zeros_like(net.p[k])
            m[k], s[k] = 0.9 * m[k] + 0.1 * g, 0.999 * s[k] + 0.001 * g * g
            net.p[k] = net.p[k] - rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(s[k] / (1 - 0.999**step)) + 1e-8)
    return net


def predict(features: DataFrame, net: AnchorNet, threshold: float = 0.5) -> DataFrame:
    """``place_id, prob, is_anchor`` for every place."""
    shared = features.sparkSession.sparkContext.broadcast(net)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            p = shared.value.predict(padded(pdf["ids"]))
            yield pd.DataFrame({"place_id": pdf["place_id"], "prob": p, "is_anchor": (p >= threshold).astype(np.int32)})

    return features.select("place_id", "ids").mapInPandas(run, "place_id bigint, prob double, is_anchor int")


def grid_search(train: DataFrame, valid: pd.DataFrame, vectors: np.ndarray, ks=(1, 3, 5, 7, 10), alphas=(1.0, 2.0), betas=(1.0,), extractor: str = "attention") -> list[dict]:
    """Validation F1 for every k, alpha and beta, best first."""
    from placegraph.operators.experiments import sample_negatives

    out = []
    for k in ks:
        sample = sample_negatives(train, "is_anchor", k).select("ids", "is_anchor").toPandas()  # (k + 1) rows an anchor
        for alpha in alphas:
            for beta in betas:
                net = fit(sample, AnchorNet(vectors, extractor), alpha, beta)
                said = net.predict(padded(valid["ids"])) >= 0.5
                y = valid["is_anchor"].to_numpy() == 1
                tp = int((said & y).sum())
                out.append({"k": k, "alpha": alpha, "beta": beta, "f1": 2 * tp / max(1, int(said.sum() + y.sum()))})
    return sorted(out, key=lambda r: -r["f1"])
