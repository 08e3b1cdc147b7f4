"""Accuracy and cost measures as aggregations."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from placegraph.operators.graph import cut

def _prf(tp: Column, predicted: Column, true: Column) -> list[Column]:
    p = F.when(predicted > 0, tp / predicted).otherwise(0.0)
    r = F.when(true > 0, tp / true).otherwise(0.0)
    f = F.when(tp > 0, 2.0 * tp / (predicted + true)).otherwise(0.0)
    return [F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(f, 6).alias("f1")]


def binary_prf(df: DataFrame, y: str, yhat: str, by: list[str] = ()) -> DataFrame:
    """Precision, recall and F1 of class 1."""
    tp, pred, true = F.count_if((F.col(y) == 1) & (F.col(yhat) == 1)), F.count_if(F.col(yhat) == 1), F.count_if(F.col(y) == 1)
    counted = df.groupBy(*by).agg(tp.alias("tp"), pred.alias("n_pred"), true.alias("n_true"))
    return counted.select(*by, *_prf(F.col("tp"), F.col("n_pred"), F.col("n_true")))


def relation_prf(df: DataFrame, truth: str = "relation", predicted: str = "predicted", by: list[str] = ()) -> DataFrame:
    """Micro precision, recall and F1; ``unknown`` is never a true positive."""
    t, p = F.col(truth), F.col(predicted)
    counted = df.groupBy(*by).agg(F.count_if((t == p) & (t != "unknown")).alias("tp"), F.count_if(p != "unknown").alias("n_pred"), F.count_if(t != "unknown").alias("n_true"))
    return counted_prf(counted, by)


def counted_prf(counts: DataFrame, by: list[str]) -> DataFrame:
    """The same from numbers of rows ``tp, n_pred, n_true``, which may come in parts."""
    summed = counts.groupBy(*by).agg(*(F.sum(c).alias(c) for c in ("tp", "n_pred", "n_true")))
    return summed.select(*by, *_prf(F.col("tp"), F.col("n_pred"), F.col("n_true")))


def per_relation_prf(predicted: DataFrame, truth: DataFrame) -> DataFrame:
    """One-vs-rest measures of edge tables ``head, relation, tail``."""
    key = ["head", "relation", "tail"]
    p = predicted.select(*key, F.lit(1).alias("p")).where("relation <> 'unknown'").distinct()
    t = truth.select(*key, F.lit(1).alias("t")).where("relation <> 'unknown'").distinct()
    both = p.join(t, key, "full_outer")
    counted = both.groupBy("relation").agg(F.count_if(F.col("p").isNotNull() & F.col("t").isNotNull()).alias("tp"), F.count("p").alias("n_pred"), F.count("t").alias("n_true"))
    return counted.select("relation", *_prf(F.col("tp"), F.col("n_pred"), F.col("n_true")))


def scored_prf(said: DataFrame, truth: DataFrame) -> DataFrame:
    """``per_relation_prf`` of ``head, tail, predicted``, each pair once, on the true edges among
    these pairs. The pairs are passed once: rows are counted by what is true and predicted."""
    true = truth.groupBy("head", "tail").agg(F.collect_set("relation").alias("true"))
    counted = said.join(true, ["head", "tail"], "left").groupBy("predicted", F.array_sort(F.coalesce("true", F.array().cast("array<string>"))).alias("true")).agg(F.count(F.lit(1)).alias("n"))
    each = F.explode(F.array_union(F.array("predicted"), "true")).alias("relation")
    rows = counted.select("*", each).where("relation <> 'unknown'")
    times = lambda c: F.sum(F.when(c, F.col("n")).otherwise(0))
    p, t = F.col("predicted") == F.col("relation"), F.array_contains("true", F.col("relation"))
    summed = rows.groupBy("relation").agg(times(p & t).alias("tp"), times(p).alias("n_pred"), times(t).alias("n_true"))
    return summed.select("relation", *_prf(F.col("tp"), F.col("n_pred"), F.col("n_true")))


def runs_summary(runs: DataFrame, by: list[str], value: str = "f1") -> DataFrame:
    return runs.groupBy(*by).agg(F.count(F.lit(1)).alias("runs"), F.round(F.avg(value), 8).alias("mean"), F.round(F.coalesce(F.stddev_samp(value), F.lit(0.0)), 6).alias("sd"))


def gain_over_best(summary: DataFrame, ours: str, by: list[str] = ()) -> DataFrame:
    """Points by which ``ours`` leads the best other model."""
    return summary.groupBy(*by).agg(F.round(100 * (F.max(F.when(F.col("model") == ours, F.col("mean"))) - F.max(F.when(F.col("model") != ours, F.col("mean")))), 6).alias("gain"))


def weighted_bce(df: DataFrame, y: str, p: str, alpha: float, beta: float) -> DataFrame:
    """Cross-entropy in which a missed positive weighs ``alpha`` and a false one ``beta``."""
    safe = F.least(F.greatest(F.col(p), F.lit(1e-12)), F.lit(1 - 1e-12))
    loss = F.when(F.col(y) == 1, -alpha * F.ln(safe)).otherwise(-beta * F.ln(1 - safe))
    return df.agg(F.round(F.avg(loss), 6).alias("loss"))


def welch_t(runs: DataFrame, a: str, b: str, value: str = "f1") -> DataFrame:
    """Welch's t and its degrees of freedom between the runs of two models."""

    def moments(name: str) -> DataFrame:
        return runs.where(F.col("model") == name).agg(F.count(F.lit(1)).alias("n"), F.avg(value).alias("m"), F.var_samp(value).alias("v"))

    x, y = moments(a).toDF("n1", "m1", "v1"), moments(b).toDF("n2", "m2", "v2")
    e1, e2 = F.col("v1") / F.col("n1"), F.col("v2") / F.col("n2")
    t = (F.col("m1") - F.col("m2")) / F.sqrt(e1 + e2)
    dof = (e1 + e2) * (e1 + e2) / (e1 * e1 / (F.col("n1") - 1) + e2 * e2 / (F.col("n2") - 1))
    return x.crossJoin(y).select(F.round(t, 6).alias("t"), F.round(dof, 6).alias("dof"))


def two_sided_p(t: float, dof: float) -> float:
    """Two-sided p-value of Student's t by the continued fraction of the incomplete beta."""
    from math import exp, lgamma, log

    x, a, b = dof / (dof + t * t), dof / 2, 0.5
    if x >= 1:
        return 1.0
    if x <= 0:
        return 0.0

    def fraction(a: float, b: float, x: float) -> float:
        tiny, c = 1e-300, 1.0
        d = 1 / max(abs(1 - (a + b) * x / (a + 1)), tiny)
        out = d
        for m in range(1, 300):
            for step in (m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))):
                d = 1 / (1 + step * d or tiny)
                c = 1 + step / c or tiny
                out *= d * c
            if abs(d * c - 1) < 1e-14:
                break
        return out

    front = exp(lgamma(a + b) - lgamma(a) - lgamma(b) + a * log(x) + b * log(1 - x))
    if x < (a + 1) / (a + b + 2):
        return front * fraction(a, b, x) / a
    return 1 - front * fraction(b, a, 1 - x) / b


def confusion(df: DataFrame, relations: list[str], truth: str = "relation", predicted: str = "predicted") -> DataFrame:
    counted = df.groupBy(F.col(truth).alias("relation")).pivot(predicted, relations).agg(F.count(F.lit(1)))
    return counted.na.fill(0, relations)


def dataset_stats(places: DataFrame) -> DataFrame:
    """Places, anchors and attribute coverage of each region and overall."""
    share = lambda c: F.round(100 * F.count(c) / F.count(F.lit(1)), 4)
    return places.groupBy("region").agg(
        F.count(F.lit(1)).alias("places"),
        F.count_if(F.col("is_anchor") == 1).alias("anchors"),
        share("category").alias("category_pct"),
        share("address").alias("address_pct"),
    )



def tail_ranking(scored: DataFrame, truth: DataFrame) -> DataFrame:
    """Mean reciprocal rank and hits of the true tails among the tails scored for a head and
    relation; rows ``head, tail, relation, prob``, each once. Ties: the smaller tail comes first.
    The tails ahead of a true one are counted, so no scores are sorted; ``scored`` is read twice."""
    true = scored.join(truth.select("head", "relation", "tail").distinct(), ["head", "relation", "tail"], "left_semi")
    true = cut(true.select("head", "relation", F.col("tail").alias("said"), F.col("prob").alias("p")))
    ahead = (F.col("prob") > F.col("p")) | ((F.col("prob") == F.col("p")) & (F.col("tail") <= F.col("said")))
    ranked = scored.join(true, ["head", "relation"]).groupBy("head", "relation", "said").agg(F.count_if(ahead).alias("r"))
    share = lambda c: F.round(F.avg(c), 6)
    return ranked.groupBy("relation").agg(F.count(F.lit(1)).alias("n"), share(1.0 / F.col("r")).alias("mrr"), share((F.col("r") <= 1).cast("int")).alias("hits1"), share((F.col("r") <= 3).cast("int")).alias("hits3"))
