"""Whether to return the top account: features of the score distribution, thresholds and a learned decision."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

CONFIDENCE = ["type_e", "type_a", "type_s", "top1", "mean_score", "sd_score", "gap", "eccentricity"]


def confidence_features(scores: DataFrame) -> DataFrame:
    """One row for each query with candidates: top account, its name type, and eight features.

    A single candidate has gap and eccentricity 0; so has a distribution without spread the eccentricity.
    """
    first, second = F.col("rank") == 1, F.col("rank") == 2
    own = scores.groupBy("query_id").agg(
        F.max(F.when(first, F.col("account_id"))).alias("top_account_id"),
        F.max(F.when(first, F.col("name_type"))).alias("name_type"),
        F.max("score").alias("top1"),
        F.avg("score").alias("mean_score"),
        F.stddev_pop("score").alias("sd_score"),
        F.max(F.when(second, F.col("score"))).alias("top2"),
    )
    gap = F.coalesce(F.col("top1") - F.col("top2"), F.lit(0.0))
    # a spread below the rounding of scores is none
    ecc = F.when(F.col("sd_score") > 1e-9, gap / F.col("sd_score")).otherwise(F.lit(0.0))
    kinds = [(F.col("name_type") == i).cast("double").alias(c) for i, c in enumerate(CONFIDENCE[:3])]
    return own.select("query_id", "top_account_id", *kinds, "top1", "mean_score", "sd_score", gap.alias("gap"), ecc.alias("eccentricity"))


def confidence_of_classes(scores: DataFrame) -> DataFrame:
    """``confidence_features`` from rows that stand for ``n`` candidates of equal features (``ranking.alike``, with ``score``)."""
    top = F.max(F.struct("score", "indegree", (-F.col("low_id")).alias("low"), "name_type")).alias("top")
    own = scores.groupBy("query_id").agg(top, F.sum("n").alias("total"), (F.sum(F.col("score") * F.col("n")) / F.sum("n")).alias("mean_score"))
    best = F.col("score") == F.col("top.score")
    off = F.col("score") - F.col("mean_score")
    own = scores.join(own, "query_id").groupBy("query_id").agg(
        F.first("top").alias("top"), F.first("mean_score").alias("mean_score"), F.sqrt(F.sum(off * off * F.col("n")) / F.first("total")).alias("sd_score"),
        F.sum(F.when(best, F.col("n"))).alias("n_best"), F.max(F.when(~best, F.col("score"))).alias("next"),
    )
    # with several best ones the second is as good as the first
    gap = F.when(F.col("n_best") > 1, F.lit(0.0)).otherwise(F.coalesce(F.col("top.score") - F.col("next"), F.lit(0.0)))
    ecc = F.when(F.col("sd_score") > 1e-9, gap / F.col("sd_score")).otherwise(F.lit(0.0))
    kinds = [(F.col("top.name_type") == i).cast("double").alias(c) for i, c in enumerate(CONFIDENCE[:3])]
    return own.select("query_id", (-F.col("top.low")).alias("top_account_id"), *kinds, F.col("top.score").alias("top1"), "mean_score", "sd_score", gap.alias("gap"), ecc.alias("eccentricity"))


@dataclass(frozen=True)
class Classifier:
    weights: dict[str, float]
    bias: float
    scale: dict[str, tuple[float, float]]

    def column(self):
        """The decision value as a column expression."""
        total = F.lit(self.bias)
        for c, w in self.weights.items():
            mean, sd = self.scale[c]
            total = total + F.lit(w) * (F.col(c) - F.lit(mean)) / F.lit(sd)
        return F.round(total, 9)


def fit_classifier(x: np.ndarray, y: np.ndarray, c: float = 1.0) -> tuple[np.ndarray, float]:
    """Linear SVM with a regularised bias: the ranking solver on rows times their sign."""
    from identity_link.operators.ranking import smoothed_newton

    rows = np.column_stack([x, np.ones(len(x))]) * np.where(y > 0, 1.0, -1.0)[:, None]
    w, _ = smoothed_newton(rows, c)
    return w[:-1], float(w[-1])


def labelled(conf: DataFrame, truth: DataFrame, label: str = "nonempty") -> DataFrame:
    """Confidence features with target ``y``: whether the query has an account (or, as a variant, whether the top one is right).

    Queries without candidates are left out: nothing can be returned for them.
    """
    rows = conf.join(truth.select("query_id", F.col("account_id").alias("true_id")), "query_id")
    right = F.coalesce(F.col("top_account_id") == F.col("true_id"), F.lit(False))
    y = {"nonempty": F.col("true_id").isNotNull(), "top1_correct": right}[label]
    return rows.withColumn("y", y.cast("int"))


def fit_confidence(conf: DataFrame, truth: DataFrame, c: float = 1.0, label: str = "nonempty", columns: list[str] = CONFIDENCE, most: int = 1_000_000) -> Classifier:
    """Fits on the labelled queries, ``most`` at the utmost (they are labelled by hand); features are scaled to unit spread."""
    rows = labelled(conf, truth, label).select("query_id", *columns, "y").limit(most + 1).toArrow().sort_by("query_id")
    if rows.num_rows > most:
        raise ValueError(f"more than {most} labelled queries")
    x = np.column_stack([rows[k].to_numpy().astype(float) for k in columns])
    mean, sd = x.mean(axis=0), x.std(axis=0)
    sd = np.where(sd > 1e-12, sd, 1.0)
    w, b = fit_classifier((x - mean) / sd, rows["y"].to_numpy(), c)
    return Classifier(dict(zip(columns, map(float, w), strict=True)), b, {k: (float(m), float(s)) for k, m, s in zip(columns, mean, sd, strict=True)})


def decide(conf: DataFrame, value, theta: float | None) -> DataFrame:
    """(query_id, account_id or null, confidence, returned): the top account where the value exceeds theta (None: always)."""
    value = F.col(value) if isinstance(value, str) else value
    rows = conf.withColumn("confidence", value)
    back = F.lit(True) if theta is None else F.col("confidence") > theta
    return rows.select("query_id", F.when(back, F.col("top_account_id")).alias("account_id"), "confidence", back.alias("returned"))


def decide_always(conf: DataFrame) -> DataFrame:
    return decide(conf, F.col("top1"), None)


def threshold_table(rows: DataFrame, value: str, by: list[str] | None = None) -> DataFrame:
    """For every distinct value as threshold (return above it) and one below all: f1 and accuracy, by one window pass.

    ``rows``: one row for each query with ``value`` (null: no candidate), ``right`` (top account is the true one), ``nonempty``.
    """
    by = by or []
    total = rows.groupBy(*by).agg(F.count_if("nonempty").alias("n_nonempty"), F.count(F.lit(1)).alias("n"))
    steps = rows.where(F.col(value).isNotNull()).groupBy(*by, F.col(value).alias("v")).agg(F.count(F.lit(1)).alias("k"), F.count_if("right").alias("tp"), F.count_if(~F.col("nonempty")).alias("empty"))
    bottom = steps.groupBy(*by).agg((F.min("v") - 1).alias("v")).withColumns({"k": F.lit(0), "tp": F.lit(0), "empty": F.lit(0)})
    above = W.partitionBy(*by).orderBy(F.desc("v")).rowsBetween(W.unboundedPreceding, -1)
    sums = steps.unionByName(bottom).select(*by, F.col("v").alias("theta"), *(F.coalesce(F.sum(c).over(above), F.lit(0)).alias(c) for c in ("k", "tp", "empty")))
    sums = sums.join(total, by) if by else sums.crossJoin(F.broadcast(total))
    f1 = F.when(F.col("k") + F.col("n_nonempty") > 0, 2.0 * F.col("tp") / (F.col("k") + F.col("n_nonempty"))).otherwise(0.0)
    accuracy = (F.col("tp") + (F.col("n") - F.col("n_nonempty") - F.col("empty"))) / F.col("n")
    return sums.select(*by, "theta", f1.alias("f1"), accuracy.alias("accuracy"))


def fit_threshold(rows: DataFrame, value: str, by: list[str] | None = None, objective: str = "f1") -> DataFrame:
    """The threshold of best objective (the largest one on ties), for each group of ``by``."""
    table = threshold_table(rows, value, by)
    best = F.max(F.struct(F.round(objective, 12).alias("best"), "theta")).alias("top")
    return table.groupBy(*(by or [])).agg(best).select(*(by or []), F.col("top.theta").alias("theta"), F.col("top.best").alias(objective))
