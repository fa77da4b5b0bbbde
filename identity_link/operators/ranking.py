"""Ranking: popularity baselines, the pairwise max-margin learner and the linear scorer."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from identity_link.operators.candidates import training_top
from identity_link.operators.features import FEATURES
from identity_link.operators.relational import few
from identity_link.sources.tables import shared_folder

#: Training pairs held in memory at most; more stay in a table.
MOST_COLLECTED = 1_000_000


@dataclass(frozen=True)
class RankModel:
    weights: dict[str, float]
    c: float
    solver: str


def rank_by_popularity(cands: DataFrame, popularity: DataFrame, kind: int) -> DataFrame:
    """Baselines: candidates of a type or stricter in the order of followers, then of ids."""
    w = W.partitionBy("query_id").orderBy(F.desc("indegree"), "account_id")
    return cands.where(F.col("name_type") <= kind).join(popularity, "account_id").select("query_id", "account_id", "indegree", F.row_number().over(w).alias("rank"))


def rank_all_kinds(cands: DataFrame, popularity: DataFrame) -> DataFrame:
    """The three baselines at once, told apart by ``kind`` (0 exact, 1 all words, 2 some word): each candidate counts for its kind and the wider ones."""
    kinds = F.filter(F.array(*map(F.lit, range(3))), lambda k: k >= F.col("name_type"))
    w = W.partitionBy("kind", "query_id").orderBy(F.desc("indegree"), "account_id")
    rows = cands.join(popularity, "account_id").withColumn("kind", F.explode(kinds))
    return rows.select("kind", "query_id", "account_id", "indegree", F.row_number().over(w).alias("rank"))


def naive_full_name(exact: DataFrame) -> DataFrame:
    """Full-name matching as plain tools do it: of the accounts with just this name the one with the lowest id."""
    return exact.groupBy("query_id").agg(F.min("account_id").alias("account_id"), F.count(F.lit(1)).alias("n_same_name"))


def cut_training(features: DataFrame, truth: DataFrame, k: int | None = 20, keep_positive: bool = True) -> DataFrame:
    """Training candidates: the k with most followers, plus the true one (or no such query without it)."""
    known = truth.where(F.col("account_id").isNotNull()).select("query_id", F.col("account_id").alias("true_id"))
    rows = features.join(known, "query_id").withColumn("is_match", F.col("account_id") == F.col("true_id")).drop("true_id")
    if k is None:
        return rows
    w = W.partitionBy("query_id").orderBy(F.desc("indegree"), "account_id")
    # a plain bound on the number is kept by each task before the exchange, too; the true ones come beside it
    top = rows.withColumn("nth", F.row_number().over(w)).where(F.col("nth") <= k).drop("nth")
    return top.where(~F.col("is_match")).unionByName(rows.where("is_match")) if keep_positive else top


def alike(features: DataFrame, truth: DataFrame, columns: list[str] = FEATURES) -> DataFrame:
    """Candidates of a query that are equal in all features, as one row: query_id, name_type, indegree, the features, is_match, n, n_below and low_id.

    The true candidate has a row of its own. ``n_below``: how many ids are below that of the true one, so that ties stay decidable; ``low_id``: the lowest id.
    """
    known = few(truth.where(F.col("account_id").isNotNull()).select("query_id", F.col("account_id").alias("true_id")))
    is_match = F.coalesce(F.col("account_id") == F.col("true_id"), F.lit(False)).alias("is_match")
    below = F.count_if(F.col("account_id") < F.col("true_id")).alias("n_below")
    rows = features.join(known, "query_id", "left")
    return rows.groupBy("query_id", "name_type", "indegree", *columns, is_match).agg(F.count(F.lit(1)).alias("n"), below, F.min("account_id").alias("low_id"))


def class_pairs(classes: DataFrame, truth: DataFrame, columns: list[str] = FEATURES) -> DataFrame:
    """``ranking_pairs`` of all candidates over rows of ``alike``: equal pairs once, with their number ``n``."""
    rows = classes.join(truth.where(F.col("account_id").isNotNull()).select("query_id"), "query_id")
    pos = rows.where("is_match").select("query_id", *(F.col(c).alias(f"pos_{c}") for c in columns))
    return pos.join(rows.where(~F.col("is_match")), "query_id").select("query_id", "n", *((F.col(f"pos_{c}") - F.col(c)).alias(c) for c in columns))


def rank_of_match(classes: DataFrame, order: list[str] | None = None) -> DataFrame:
    """(query_id, account_id, rank) of each query's true candidate: one more than the candidates before it, by ``order`` from high to low, then by ids."""
    order = order or ["score", "indegree"]
    own = classes.where("is_match").select("query_id", F.col("low_id").alias("account_id"), F.struct(*order).alias("own"))
    key = F.struct(*order)
    before = F.when(key > F.col("own"), F.col("n")).when(key == F.col("own"), F.col("n_below")).otherwise(F.lit(0))
    return own.join(classes, "query_id").groupBy("query_id", "account_id").agg((F.sum(before) + 1).alias("rank"))


def scored(classes: DataFrame, weights: dict[str, float], digits: int = 9) -> DataFrame:
    return classes.withColumn("score", _score(weights, digits))


def ranking_pairs(training: DataFrame, columns: list[str] = FEATURES) -> DataFrame:
    """(query_id, pos_id, neg_id, and the difference of each feature): the true candidate against each other one."""
    pos = training.where("is_match").select("query_id", F.col("account_id").alias("pos_id"), *(F.col(c).alias(f"pos_{c}") for c in columns))
    neg = training.where(~F.col("is_match"))
    return pos.join(neg, "query_id").select("query_id", "pos_id", F.col("account_id").alias("neg_id"), *((F.col(f"pos_{c}") - F.col(c)).alias(c) for c in columns))


def dual_ascent(x: np.ndarray, c: float, sweeps: int = 2000, tolerance: float = 1e-6, seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """min |w|^2/2 + c sum max(0, 1 - w x_i): exact coordinate steps on the dual. Returns w and the multipliers."""
    a, w = np.zeros(len(x)), np.zeros(x.shape[1])
    square = (x * x).sum(axis=1)
    rng = np.random.Generator(np.random.PCG64(seed))
    for _ in range(sweeps):
        worst = 0.0
        for i in rng.permutation(len(x)):
            g = x[i] @ w - 1
            if square[i] == 0:
                a[i] = c  # a pair of equal features always has slack 1
                continue
            new = min(max(a[i] - g / square[i], 0.0), c)
            if new != a[i]:
                worst = max(worst, abs(new - a[i]) * np.sqrt(square[i]))
                w += (new - a[i]) * x[i]
                a[i] = new
        if worst < tolerance:
            break
    return w, a


class _Held:
    """Pair differences in memory, each with the number of pairs it stands for."""

    def __init__(self, x: np.ndarray, m: np.ndarray):
        self.x, self.m = x, m

    def sums(self, w: np.ndarray, width: float) -> np.ndarray:
        return _sums(self.x, self.m, w, width)

    def values(self, w: np.ndarray, step: np.ndarray, sizes: np.ndarray, width: float) -> np.ndarray:
        return _values(self.x, self.m, w, step, sizes, width)


class _Spread:
    """Pair differences in a table, with their number in ``_m``: each question is one pass that returns a few sums."""

    def __init__(self, pairs: DataFrame, columns: list[str]):
        self.pairs, self.columns = pairs.select(*columns, "_m"), columns

    def _ask(self, part: Callable[[np.ndarray, np.ndarray], np.ndarray], n: int) -> np.ndarray:
        columns = self.columns

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total = np.zeros(n)
            for batch in batches:
                total += part(np.column_stack([batch[k].to_numpy(zero_copy_only=False) for k in columns]), batch["_m"].to_numpy(zero_copy_only=False))
            yield pa.RecordBatch.from_arrays([pa.array(range(n), pa.int32()), pa.array(total)], names=["k", "v"])

        got = self.pairs.mapInArrow(run, "k int, v double").groupBy("k").agg(F.sum("v").alias("v")).collect()
        out = np.zeros(n)
        for r in got:
            out[r["k"]] = r["v"]
        return out

    def sums(self, w: np.ndarray, width: float) -> np.ndarray:
        return self._ask(lambda x, m: _sums(x, m, w, width), 3 + len(w) + len(w) ** 2)

    def values(self, w: np.ndarray, step: np.ndarray, sizes: np.ndarray, width: float) -> np.ndarray:
        return self._ask(lambda x, m: _values(x, m, w, step, sizes, width), len(sizes))


def _rounded_hinge(z: np.ndarray, width: float) -> np.ndarray:
    return np.where(z < width, np.maximum(z, 0) ** 2 / (2 * width), z - width / 2)


def _sums(x: np.ndarray, m: np.ndarray, w: np.ndarray, width: float) -> np.ndarray:
    """Rounded hinge, hinge, multipliers (all before c), multipliers times rows, products of the rows in the rounded part."""
    z = 1 - x @ w
    a = m * np.clip(z / width, 0, 1)
    inside = (z > 0) & (z < width)
    bent = x[inside]
    return np.concatenate([[m @ _rounded_hinge(z, width), m @ np.maximum(z, 0), a.sum()], x.T @ a, (bent.T @ (bent * m[inside, None])).ravel()])


def _values(x: np.ndarray, m: np.ndarray, w: np.ndarray, step: np.ndarray, sizes: np.ndarray, width: float) -> np.ndarray:
    z, down = 1 - x @ w, x @ step
    return np.array([m @ _rounded_hinge(z - t * down, width) for t in sizes])


def _newton(rows: _Held | _Spread, d: int, c: float, tolerance: float, widths: int) -> tuple[np.ndarray, tuple[np.ndarray, float]]:
    """The weights, and the weights and width that gave the best multipliers."""
    w, width = np.zeros(d), 1.0
    best, bound = (np.inf, w), (-np.inf, w, width)
    sizes = 0.5 ** np.arange(21)
    for _ in range(widths):
        for _ in range(30):
            s = rows.sums(w, width)
            now = float(w @ w / 2 + c * s[0])
            grad = w - c * s[3 : 3 + d]
            step = -np.linalg.solve(np.eye(d) + c / width * s[3 + d :].reshape(d, d), grad)
            slope = float(grad @ step)
            if -slope <= 1e-13 * max(1.0, now):
                break
            size = 0.0
            for some in (sizes[:1], sizes[1:5], sizes[5:]):
                got = c * rows.values(w, step, some, width)
                fits = [t for t, v in zip(some.tolist(), got.tolist(), strict=True) if v + (w + t * step) @ (w + t * step) / 2 <= now + 1e-4 * t * slope]
                if fits:
                    size = fits[0]
                    break
            if not size:
                break
            w = w + size * step
        s = rows.sums(w, width)
        own = c * s[3 : 3 + d]
        primal, dual = float(w @ w / 2 + c * s[1]), float(c * s[2] - own @ own / 2)
        if dual > bound[0]:
            bound = (dual, w, width)
        if primal < best[0]:
            best = (primal, w)
        if best[0] - bound[0] <= tolerance * max(1.0, best[0]):
            break
        width /= 2
    return best[1], bound[1:]


def smoothed_newton(x: np.ndarray, c: float, tolerance: float = 1e-6, widths: int = 60) -> tuple[np.ndarray, np.ndarray]:
    """The same problem by Newton steps on a hinge rounded over a width that is halved until the duality gap is small.

    At each width the multipliers c min(1, z / width) are feasible for the dual; the best primal and dual solutions met give the gap.
    """
    w, (v, width) = _newton(_Held(x, np.ones(len(x))), x.shape[1], c, tolerance, widths)
    return w, c * np.clip((1 - x @ v) / width, 0, 1)


def objective(w: np.ndarray, x: np.ndarray, c: float) -> float:
    return float(w @ w / 2 + c * np.maximum(0, 1 - x @ w).sum())


def duality_gap(w: np.ndarray, a: np.ndarray, x: np.ndarray, c: float) -> float:
    """Primal less dual value; 0 at the optimum."""
    return objective(w, x, c) - (float(a.sum()) - float((x.T @ a) @ (x.T @ a)) / 2)


def fit_ranker(pairs: DataFrame, c: float = 1.0, solver: str = "newton", columns: list[str] = FEATURES, most_collected: int = MOST_COLLECTED, weight: str | None = None) -> RankModel:
    """Ranking SVM on pair differences; ``weight`` is a column with the number of pairs that a row stands for.

    ``newton``: Newton steps down to a small duality gap, over distinct differences with their numbers. Up to ``most_collected`` of them are held in memory; more stay in a checkpointed table,
    over which the same steps with the same stop run as sums. ``dual`` goes by single coordinates and refuses more pairs than that.
    ``mllib`` is another distributed solver: pairs are mirrored for two classes, without intercept, with a regularisation that makes the objectives equal.
    """
    if solver == "newton":
        number = F.lit(1.0) if weight is None else F.col(weight).cast("double")
        pairs = pairs.groupBy(*columns).agg(F.sum(number).alias("_m"))
        # asked twice if there are too many: the sums are made once
        shared_folder(pairs.sparkSession)
        pairs = pairs.checkpoint()
        rows = pairs.limit(most_collected + 1).toArrow()
        if rows.num_rows > most_collected:
            w, _ = _newton(_Spread(pairs, columns), len(columns), c, 1e-6, 60)
        else:
            x, m = np.zeros((0, len(columns))), np.zeros(0)
            if rows.num_rows:
                x, m = np.column_stack([rows[k].to_numpy() for k in columns]), rows["_m"].to_numpy()
            order = np.lexsort(x.T[::-1])  # the result must not depend on the order of arrival
            w, _ = _newton(_Held(x[order], m[order]), len(columns), c, 1e-6, 60)
    elif weight is not None:
        raise ValueError(f"{solver} takes single pairs")
    elif solver == "dual":
        rows = pairs.select(*columns).limit(most_collected + 1).toArrow()
        if rows.num_rows > most_collected:
            raise ValueError(f"more than {most_collected} pairs: use newton or mllib")
        x = np.column_stack([rows[k].to_numpy() for k in columns]) if rows.num_rows else np.zeros((0, len(columns)))
        w, _ = dual_ascent(x[np.lexsort(x.T[::-1])], c)
    elif solver == "mllib":
        from pyspark.ml.classification import LinearSVC
        from pyspark.ml.functions import array_to_vector

        pairs = pairs.select(*columns)
        n = pairs.count()
        plus = pairs.select(array_to_vector(F.array(*columns)).alias("features"), F.lit(1.0).alias("label"))
        minus = pairs.select(array_to_vector(F.array(*(-F.col(k) for k in columns))).alias("features"), F.lit(0.0).alias("label"))
        svc = LinearSVC(fitIntercept=False, standardization=False, regParam=1.0 / (c * max(1, n)), maxIter=60, tol=1e-6)
        w = svc.fit(plus.unionByName(minus).coalesce(max(1, n // 50_000))).coefficients.toArray()
    else:
        raise ValueError(solver)
    return RankModel(dict(zip(columns, map(float, w), strict=True)), c, solver)


def _score(weights: dict[str, float], digits: int) -> Column:
    return F.round(sum((F.lit(float(w)) * F.col(c) for c, w in weights.items()), F.lit(0.0)), digits)


def score(features: DataFrame, weights: dict[str, float], digits: int = 9) -> DataFrame:
    """(query_id, account_id, name_type, indegree, score, rank): a weighted sum of columns; ties by followers, then ids.

    Scores are rounded, so that ties don't depend on the order of a sum.
    """
    w = W.partitionBy("query_id").orderBy(F.desc("score"), F.desc("indegree"), "account_id")
    rows = features.select("query_id", "account_id", "name_type", "indegree", _score(weights, digits).alias("score"))
    return rows.withColumn("rank", F.row_number().over(w))


def rank_learned(features: DataFrame, truth_train: DataFrame, c: float = 1.0, k: int | None = 20, solver: str = "newton", columns: list[str] = FEATURES) -> tuple[DataFrame, RankModel]:
    """The proposed ranker: fit on the labelled queries, score all candidates."""
    model = fit_ranker(ranking_pairs(cut_training(features, truth_train, k), columns), c, solver, columns)
    return score(features, model.weights), model


def cross_train(features: DataFrame, first: DataFrame, second: DataFrame, **options) -> dict[str, tuple[DataFrame, RankModel]]:
    """Fit on one truth set and rank for the other, both ways."""
    return {"first_to_second": rank_learned(features, first, **options), "second_to_first": rank_learned(features, second, **options)}


def sweep_c(features: DataFrame, truth_train: DataFrame, values: list[float], k: int | None = 20) -> list[tuple[float, RankModel]]:
    pairs = ranking_pairs(cut_training(features, truth_train, k)).persist()
    try:
        return [(c, fit_ranker(pairs, c)) for c in values]
    finally:
        pairs.unpersist()


__all__ = ["RankModel", "alike", "class_pairs", "cross_train", "cut_training", "dual_ascent", "duality_gap", "fit_ranker", "naive_full_name", "objective", "rank_all_kinds", "rank_by_popularity", "rank_learned", "rank_of_match", "ranking_pairs", "score", "scored", "smoothed_newton", "sweep_c", "training_top"]
