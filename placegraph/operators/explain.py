"""Why a pair got its relation: attention weights, and a local surrogate over its words."""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from placegraph.models.nets import Net
from placegraph.models.tokens import batch_of


def surrogate(net: Net, batch: dict, n: int = 64, width: float = 0.75, ridge: float = 1.0, seed: int = 1) -> np.ndarray:
    """Relevance of each head and tail token of a one-row batch.

    Words are left out at random, the model scores what remains, and a ridge regression
    weighted by how much was kept gives the effect of each word on the predicted class.
    """
    start = int(hashlib.md5(f"{seed}/{batch['head'].tolist()}".encode()).hexdigest()[:8], 16)
    rng = np.random.default_rng(start)
    words = np.concatenate([batch["head"][0], batch["tail"][0]])
    live = np.flatnonzero(words >= 0)
    keep = rng.random((n, len(live))) < 0.5
    keep[0] = True
    many = {k: np.repeat(v, n, 0) for k, v in batch.items()}
    both = np.repeat(words[None, :], n, 0)
    both[:, live] = np.where(keep, both[:, live], -1)
    h = batch["head"].shape[1]
    many["head"], many["tail"] = both[:, :h], both[:, h:]
    p = net.predict(many)
    y = p[:, p[0].argmax()]
    w = np.exp(-((1 - keep.mean(1)) ** 2) / width**2)
    x = np.concatenate([keep.astype(float), np.ones((n, 1))], 1)
    penalty = ridge * np.eye(x.shape[1])
    penalty[-1, -1] = 0
    out = np.zeros(len(words))
    out[live] = np.linalg.solve(x.T @ (x * w[:, None]) + penalty, x.T @ (w * y))[:-1]
    return out


def token_relevance(pairs: DataFrame, net: Net, n: int = 64) -> DataFrame:
    """The surrogate for many pairs: one group a pair."""
    shared = pairs.sparkSession.sparkContext.broadcast(net)

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        got = surrogate(shared.value, batch_of(pdf.iloc[:1]), n)
        return pd.DataFrame({"head": pdf["head"].iloc[0], "tail": pdf["tail"].iloc[0], "pos": range(len(got)), "relevance": got})

    return pairs.groupBy("head", "tail").applyInPandas(one, "head bigint, tail bigint, pos bigint, relevance double")
