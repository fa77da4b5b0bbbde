"""Measures of selection, ranking and decision, folds and cross-validation."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from identity_link.functions.sql import share
from identity_link.operators import confidence as conf

KS = (1, 5, 10, 20)


def ranks_of_truth(ranking: DataFrame, truth: DataFrame, by: list[str] | None = None) -> DataFrame:
    """(query_id, rank or null) for each non-empty query; ``by``: columns of both sides that tell several rankings apart."""
    by = by or []
    true = truth.where(F.col("account_id").isNotNull()).select("query_id", "account_id", *by)
    return true.join(ranking.select("query_id", "account_id", "rank", *by), ["query_id", "account_id", *by], "left").select("query_id", "rank", *by)


def ranking_metrics(ranking: DataFrame, truth: DataFrame, ks: tuple[int, ...] = KS, by: list[str] | None = None) -> DataFrame:
    """p_at_1, r_at_k, r_at_all, mrr, n (for each group of ``by``); an absent truth counts 0."""
    r = F.col("rank")
    cols = {f"r_at_{k}": F.avg(F.coalesce((r <= k).cast("double"), F.lit(0.0))) for k in ks}
    cols |= {"r_at_all": F.avg(r.isNotNull().cast("double")), "mrr": F.avg(F.coalesce(1 / r, F.lit(0.0))), "p_at_1": F.avg(F.coalesce((r == 1).cast("double"), F.lit(0.0)))}
    return ranks_of_truth(ranking, truth, by).groupBy(*(by or [])).agg(*(c.alias(k) for k, c in cols.items()), F.count(F.lit(1)).alias("n"))


def assign_folds(truth: DataFrame, k: int = 5) -> DataFrame:
    """(query_id, account_id, fold): k parts of sizes that differ by one at most, in the order of a hash. Labelled rows only."""
    w = W.orderBy(F.md5(F.col("query_id").cast("string")), "query_id")
    return truth.select("query_id", "account_id", (F.ntile(k).over(w) - 1).alias("fold"))


def decision_metrics(decisions: DataFrame, truth: DataFrame, by: list[str] | None = None) -> DataFrame:
    """f1, precision, recall, accuracy of decisions over the truth's queries; a query without a decision row counts as refused."""
    by = by or []
    rows = truth.select("query_id", F.col("account_id").alias("true_id"), *by).join(decisions.select("query_id", F.col("account_id").alias("got")), "query_id", "left")
    right = F.coalesce(F.col("got") == F.col("true_id"), F.lit(False))
    refused_empty = F.col("got").isNull() & F.col("true_id").isNull()
    sums = rows.groupBy(*by).agg(F.count_if(right).alias("tp"), F.count_if(F.col("got").isNotNull()).alias("ret"), F.count_if(F.col("true_id").isNotNull()).alias("nonempty"), F.count_if(right | refused_empty).alias("ok"), F.count(F.lit(1)).alias("n"))
    p, r = share(F.col("tp").cast("double"), F.col("ret")), share(F.col("tp").cast("double"), F.col("nonempty"))
    f1 = F.when(F.col("ret") + F.col("nonempty") > 0, 2.0 * F.col("tp") / (F.col("ret") + F.col("nonempty"))).otherwise(0.0)
    return sums.select(*by, f1.alias("f1"), p.alias("precision"), r.alias("recall"), share(F.col("ok").cast("double"), F.col("n")).alias("accuracy"))


def top_rows(features: DataFrame, folds: DataFrame) -> DataFrame:
    """Each labelled query with its confidence features (null without candidates), ``right`` and ``nonempty``."""
    rows = folds.select("query_id", F.col("account_id").alias("true_id"), "fold").join(features, "query_id", "left")
    return rows.withColumns({"right": F.coalesce(F.col("top_account_id") == F.col("true_id"), F.lit(False)), "nonempty": F.col("true_id").isNotNull()})


def training_folds(rows: DataFrame, k: int = 5) -> DataFrame:
    """Each row once for every fold it trains for (``test_fold``)."""
    return rows.select("*", F.explode(F.array(*map(F.lit, range(k)))).alias("test_fold")).where(F.col("test_fold") != F.col("fold"))


def thresholds_by_fold(rows: DataFrame, value: str = "top1", objective: str = "f1", k: int = 5) -> DataFrame:
    """(test_fold, theta, objective): tuned on the other folds."""
    return conf.fit_threshold(training_folds(rows, k), value, ["test_fold"], objective)


def threshold_spread(by_fold: DataFrame) -> DataFrame:
    return by_fold.agg(F.min("theta").alias("least"), F.max("theta").alias("most"), F.stddev_pop("theta").alias("sd"), F.count_distinct("theta").alias("n_distinct"))


def cross_validate(spark: SparkSession, features: DataFrame, truth: DataFrame, c: float = 1.0, k: int = 5, label: str = "nonempty") -> DataFrame:
    """(method, f1, precision, recall, accuracy): means over folds of the four decision schemes."""
    folds = assign_folds(truth, k).persist()
    rows = top_rows(features, folds).persist()
    try:
        parts = []
        theta = {r["test_fold"]: r["theta"] for r in thresholds_by_fold(rows, "top1", "f1", k).collect()}
        for f in range(k):
            test = rows.where(F.col("fold") == f)
            train = rows.where((F.col("fold") != f) & F.col("top_account_id").isNotNull())
            use = conf.fit_confidence(train.drop("true_id", "right", "nonempty", "fold"), folds, c, label)
            valued = rows.where(F.col("fold") != f).withColumn("value", use.column())
            again = conf.fit_threshold(valued, "value").first()
            found = test.where(F.col("top_account_id").isNotNull())
            own = folds.where(F.col("fold") == f)
            for method, got in (
                ("always", conf.decide_always(found)),
                ("relevance", conf.decide(found, "top1", theta.get(f, float("inf")))),
                ("learned", conf.decide(found, use.column(), 0.0)),
                ("learned_f1", conf.decide(found, use.column(), again["theta"] if again else 0.0)),
            ):
                parts.append(decision_metrics(got, own).withColumns({"method": F.lit(method), "fold": F.lit(f)}))
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        means = out.groupBy("method").agg(*(F.avg(m).alias(m) for m in ("f1", "precision", "recall", "accuracy"))).collect()
        return spark.createDataFrame(means, "method string, f1 double, precision double, recall double, accuracy double")
    finally:
        rows.unpersist(), folds.unpersist()


def failure_breakdown(naive: DataFrame, truth: DataFrame) -> DataFrame:
    """(case, n, share): full-name matching right, wrong (an impostor), account under another name, no account."""
    rows = truth.select("query_id", F.col("account_id").alias("true_id")).join(naive, "query_id", "left")
    case = F.when(F.col("true_id").isNull(), "no_account").when(F.col("account_id").isNull(), "other_name").when(F.col("account_id") == F.col("true_id"), "right").otherwise("wrong")
    counts = rows.groupBy(case.alias("case")).agg(F.count(F.lit(1)).alias("n"))
    return counts.select("case", "n", (F.col("n") / F.sum("n").over(W.partitionBy())).alias("share"))
