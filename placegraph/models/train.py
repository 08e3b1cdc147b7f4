"""Data-parallel training and distributed inference.

The weights are broadcast. Either each partition returns one summed gradient row, the rows
are added in a tree on the executors, and the driver takes an Adam step (``batch`` = 0); or
each partition takes its own Adam steps over batches of ``batch`` rows and returns its
weights and moments, which are averaged by rows in the same tree. The rate falls linearly.
The epoch with the best validation F1 is kept. The labelled set is a bounded
sample next to the place table; it is cached once in its encoded form.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placegraph.models.nets import Net
from placegraph.models.tokens import batch_of


@dataclass
class TrainConfig:
    epochs: int = 10
    steps: int = 4
    rate: float = 0.02
    rows: int = 512
    partitions: int = 8
    batch: int = 0


def flat(p: dict[str, np.ndarray]) -> np.ndarray:
    return np.concatenate([p[k].ravel() for k in sorted(p)])


def unflat(theta: np.ndarray, like: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    out, at = {}, 0
    for k in sorted(like):
        out[k] = theta[at : at + like[k].size].reshape(like[k].shape)
        at += like[k].size
    return out


def place_index(train: DataFrame) -> dict[int, int]:
    """Places of the (bounded) training set, for the structural models."""
    ids = sorted(r[0] for r in train.select("head").union(train.select("tail")).distinct().collect())
    return {x: i for i, x in enumerate(ids)}


def gradient(rows: DataFrame, net: Net, index: dict[int, int], chunk: int, partitions: int = 8) -> tuple[float, int, np.ndarray]:
    """Loss, rows and summed gradient over ``rows`` (with ``label``)."""
    shared = rows.sparkSession.sparkContext.broadcast((net, index))

    def part(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        model, places = shared.value
        loss, n, total = 0.0, 0, None
        for pdf in batches:
            for at in range(0, len(pdf), chunk):
                some = pdf.iloc[at : at + chunk]
                got, g = model.gradients(batch_of(some, places), some["label"].to_numpy(), some["weight"].to_numpy(dtype=float) if "weight" in some else None)
                loss, n = loss + got, n + len(some)
                total = flat(g) if total is None else total + flat(g)
        if n:
            yield pd.DataFrame({"loss": [loss], "n": [n], "g": [total]})

    got = added(rows.mapInPandas(part, "loss double, n bigint, g array<double>"), partitions)
    shared.unpersist()
    return got if got[1] else (0.0, 0, np.zeros_like(flat(net.p)))


def added(partial: DataFrame, partitions: int) -> tuple[float, int, np.ndarray | None]:
    """Sums of the one row that each partition made."""

    def add(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"loss": [pdf.loss.sum()], "n": [pdf.n.sum()], "g": [np.sum(np.stack(pdf.g.to_numpy()), 0)]})

    # one row a partition: added by groups of up to 32, then on the driver
    tree = partial.groupBy(F.pmod(F.spark_partition_id(), F.lit(max(1, partitions // 32)))).applyInPandas(add, "loss double, n bigint, g array<double>")
    got = tree.collect()
    if not got:
        return 0.0, 0, None
    return sum(r["loss"] for r in got), sum(r["n"] for r in got), np.sum([r["g"] for r in got], axis=0)


def adam(state: np.ndarray, g: np.ndarray, step: int, rate: float) -> np.ndarray:
    """Weights and both moments (rows of ``state``) after one step, counted from 1."""
    theta, m, v = state
    m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
    theta = theta - rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
    return np.stack([theta, m, v])


def local_steps(rows: DataFrame, net: Net, index: dict[int, int], state: np.ndarray, done: int, rate: float, cfg: TrainConfig) -> tuple[float, int, int, np.ndarray]:
    """Loss, rows, steps of one pass, and the averaged state of the partitions."""
    shared = rows.sparkSession.sparkContext.broadcast((net, index, state))

    def part(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        model, places, here = shared.value
        draw, loss, n, step = np.random.default_rng([model.cfg.seed, done]), 0.0, 0, done
        for pdf in batches:
            pdf = pdf.iloc[draw.permutation(len(pdf))]
            for at in range(0, len(pdf), cfg.batch):
                some = pdf.iloc[at : at + cfg.batch]
                model.p = unflat(here[0], model.p)
                got, g = model.gradients(batch_of(some, places), some["label"].to_numpy(), some["weight"].to_numpy(dtype=float) if "weight" in some else None)
                loss, n, step = loss + got, n + len(some), step + 1
                here = adam(here, flat(g) / len(some), step, rate)
        if n:
            yield pd.DataFrame({"loss": [loss], "n": [n], "g": [n * np.append(here.ravel(), step - done)]})

    loss, n, total = added(rows.mapInPandas(part, "loss double, n bigint, g array<double>"), cfg.partitions)
    shared.unpersist()
    if not n:
        return 0.0, 0, 0, state
    return loss, n, max(1, round(total[-1] / n)), (total[:-1] / n).reshape(state.shape)


def predict(pairs: DataFrame, net: Net, index: dict[int, int] | None = None, keep: tuple[str, ...] = ("head", "tail"), chunk: int = 2048) -> DataFrame:
    """``keep`` columns with ``predicted`` and ``prob``; one narrow stage, no shuffle."""
    shared = pairs.sparkSession.sparkContext.broadcast((net, index or {}))
    fields = ", ".join(f"`{c}` {pairs.schema[c].dataType.simpleString()}" for c in keep)

    def part(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        model, places = shared.value
        names = np.array(model.cfg.relations)
        for pdf in batches:
            for at in range(0, len(pdf), chunk):
                some = pdf.iloc[at : at + chunk]
                p = model.predict(batch_of(some, places))
                yield some[list(keep)].assign(predicted=names[p.argmax(1)], prob=p.max(1))

    return pairs.mapInPandas(part, f"{fields}, predicted string, prob double")


def fit(train: DataFrame, valid: DataFrame, net: Net, cfg: TrainConfig = TrainConfig()) -> tuple[Net, list[dict]]:
    """Train in place and return the net at its best validation F1, with a log of epochs."""
    from placegraph.operators.metrics import relation_prf

    index = place_index(train)
    net.cfg.n_places = len(index)
    for name in getattr(net, "tables", ()):
        net.p[name] = np.random.default_rng(net.cfg.seed + 7).normal(0, 0.3, (max(1, len(index)), net.cfg.width))
    relations = F.array(*(F.lit(r) for r in net.cfg.relations))
    label = (F.array_position(relations, F.col("relation")) - 1).cast("int")
    rows = train.withColumn("label", label).repartition(cfg.partitions, "head", "tail").cache()
    theta = flat(net.p)
    state = np.stack([theta, np.zeros_like(theta), np.zeros_like(theta)])
    best, log, taken, step, total = (-1.0, theta), [], 0, 0, cfg.epochs * cfg.steps
    for epoch in range(cfg.epochs):
        began, loss, n = time.time(), 0.0, 0
        for _ in range(cfg.steps):
            rate = cfg.rate * (1 - step / total)
            step += 1
            if cfg.batch:
                loss, n, more, state = local_steps(rows, net, index, state, taken, rate, cfg)
                taken += more
            else:
                loss, n, g = gradient(rows, net, index, cfg.rows, cfg.partitions)
                state = adam(state, g / max(n, 1), step, rate)
            net.p = unflat(state[0], net.p)
        said = predict(valid, net, index, ("head", "tail", "relation"))
        f1 = relation_prf(said).first()["f1"]
        log.append({"epoch": epoch, "loss": loss / max(n, 1), "valid_f1": f1, "seconds": time.time() - began})
        if f1 > best[0]:
            best = (f1, state[0])
    rows.unpersist()
    net.p = unflat(best[1], net.p)
    net.index = index
    return net, log


def tune_geohash(labelled: DataFrame, places: DataFrame, vectors: np.ndarray, precisions=(5, 6, 7, 8, 9), cfg: TrainConfig = TrainConfig(), seed: int = 1, **options) -> list[dict]:
    """Best validation F1 of the geohash-text model for each precision, the best first."""
    from placegraph.models import nets, tokens
    from placegraph.operators.experiments import stratified_split
    from placegraph.operators.graph import cut

    out = []
    for p in precisions:
        rows = cut(stratified_split(tokens.pair_features(labelled, places, len(vectors), geohash=p), seed=seed))
        part = {s: rows.where(F.col("split") == s) for s in ("train", "valid")}
        _, log = fit(part["train"], part["valid"], nets.make("pair_geohash", vectors, seed=seed, **options), cfg)
        out.append({"precision": p, "f1": max(e["valid_f1"] for e in log)})
    return sorted(out, key=lambda r: (-r["f1"], r["precision"]))


def save(net: Net, path: str, spark) -> None:
    """Parameters as rows ``name, at, value``."""
    rows = [(k, i, float(x)) for k, a in net.p.items() for i, x in enumerate(a.ravel())]
    spark.createDataFrame(rows, "name string, at bigint, value double").write.mode("overwrite").parquet(path)


def load(net: Net, path: str, spark) -> Net:
    for r in spark.read.parquet(path).groupBy("name").agg(F.array_sort(F.collect_list(F.struct("at", "value"))).alias("v")).collect():
        net.p[r["name"]] = np.array([x["value"] for x in r["v"]]).reshape(net.p[r["name"]].shape)
    return net
