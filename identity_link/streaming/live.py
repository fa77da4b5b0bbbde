"""Scoring of accounts as they appear: a stream of accounts against the static queries and graphs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from identity_link.operators import candidates, features, ranking
from identity_link.streaming.follow import run_to_end


def stream_scores(accounts: DataFrame, known: DataFrame, queries: DataFrame, entities: DataFrame, web_adj: DataFrame, follows: DataFrame, weights: dict[str, float], folder: str, scope: str = "cooccurring") -> DataFrame:
    """(query_id, account_id, name_type, indegree, score) of every streamed account that is a candidate.

    ``known`` are the accounts whose names the relation features match, the streamed ones included once they are crawled. Each batch
    writes the rows of its accounts under its number, so a repeated batch replaces them.
    """
    pairs = candidates.select_all_kinds(queries, known)

    def one(batch: DataFrame, number: int) -> None:
        batch.persist()
        try:
            found = candidates.select_all_kinds(queries, batch, "broadcast_vocab")
            kept = candidates.exclude_foreign_names(found, batch, entities, web_adj, scope)
            rows = features.assemble(kept, queries, batch, web_adj, follows, pairs)
            ranking.score(rows, weights).drop("rank").write.mode("overwrite").parquet(f"{folder}/scores/batch={number}")
        finally:
            batch.unpersist()

    run_to_end(accounts, folder, one)
    return accounts.sparkSession.read.parquet(f"{folder}/scores").drop("batch")


def best_so_far(scores: DataFrame) -> DataFrame:
    """The ranking over all accounts streamed so far."""
    w = W.partitionBy("query_id").orderBy(F.desc("score"), F.desc("indegree"), "account_id")
    return scores.withColumn("rank", F.row_number().over(w))
