"""The text and event worlds: documents as a web corpus, pages as front pages, events as a follow feed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def document_terms(documents: DataFrame) -> DataFrame:
    """(page_id, entity_id): all terms of each document, rare and frequent, short and long, as mentions of a co-occurrence graph. A term is a run of letters."""
    words = F.regexp_extract_all(F.lower("text"), F.lit(r"\p{L}+"), F.lit(0))
    return documents.select(F.col("doc_id").alias("page_id"), F.explode(F.array_distinct(words)).alias("entity_id"))


def page_titles_in_documents(accounts: DataFrame, documents: DataFrame, length: int = 30) -> DataFrame:
    """(page_id, doc_id): pages whose whole title begins a document; many to many. A page without a title matches nothing.

    The first ``length`` characters only block the longer titles; shorter titles are joined by their own length.
    """
    p = accounts.where(F.length("display_name") > 0).select("page_id", F.col("display_name").alias("title"), F.length("display_name").alias("n"))
    long = p.where(F.col("n") >= length).withColumn("head", F.left("title", F.lit(length)))
    d = documents.where(F.length("text") >= length).select("doc_id", "text", F.left("text", F.lit(length)).alias("head"))
    found = long.join(d, "head").where(F.startswith("text", "title")).select("page_id", "doc_id")
    short = p.where(F.col("n") < length)
    starts = documents.select("doc_id", F.left("text", F.lit(length - 1)).alias("start")).join(F.broadcast(short.select("n").distinct()), F.length("start") >= F.col("n"))
    heads = starts.select("doc_id", F.left("start", F.col("n")).alias("title"))
    return found.unionByName(short.join(heads, "title").select("page_id", "doc_id"))


def follow_feed(events: DataFrame) -> DataFrame:
    """(event_id, ts, src, dst, op): error is an unfollow, signup is a new account and no edge, the rest are follows."""
    op = F.when(F.col("event_type") == "error", "unfollow").when(F.col("event_type") == "signup", "signup").otherwise("follow")
    return events.select("event_id", "ts", F.col("user_id").alias("src"), F.get_json_object("props", "$.k").cast("long").alias("dst"), op.alias("op"))


def follow_state(feed: DataFrame) -> DataFrame:
    """(src, dst): edges whose latest operation is a follow."""
    last = feed.where(F.col("op") != "signup").groupBy("src", "dst").agg(F.max_by("op", F.struct("ts", "event_id")).alias("op"))
    return last.where(F.col("op") == "follow").select("src", "dst")
