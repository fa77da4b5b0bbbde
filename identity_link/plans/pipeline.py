"""From queries and graphs to decisions in one call."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from identity_link.operators import candidates, features, ranking
from identity_link.operators import confidence as conf


@dataclass(frozen=True)
class Models:
    ranker: dict[str, float]
    decider: conf.Classifier | None = None
    theta: float = 0.0


def rank_people(queries: DataFrame, accounts: DataFrame, entities: DataFrame, web_adj: DataFrame, follows: DataFrame, weights: dict[str, float], scope: str = "cooccurring", strategy: str = "anchor_gram") -> DataFrame:
    """Select by some-word containment, drop foreign names, build features, score and rank."""
    pairs = candidates.select_all_kinds(queries, accounts, strategy)
    kept = candidates.exclude_foreign_names(pairs, accounts, entities, web_adj, scope)
    return ranking.score(features.assemble(kept, queries, accounts, web_adj, follows, pairs), weights)


def link_people(queries: DataFrame, accounts: DataFrame, entities: DataFrame, web_adj: DataFrame, follows: DataFrame, models: Models, scope: str = "cooccurring") -> DataFrame:
    """(query_id, account_id or null, confidence, returned) for every query; without candidates: no account."""
    ranked = rank_people(queries, accounts, entities, web_adj, follows, models.ranker, scope)
    found = conf.confidence_features(ranked)
    value = models.decider.column() if models.decider else "top1"
    decided = conf.decide(found, value, models.theta)
    return queries.select("query_id").join(decided, "query_id", "left").fillna({"returned": False})
