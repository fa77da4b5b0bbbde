"""Builders of the two graphs, the truth sets and samples of neighbourhoods."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from identity_link.operators import cooccurrence


def extract_accounts(pages: DataFrame, spam_hosts: tuple[str, ...] = ()) -> DataFrame:
    """Crawled front pages to page_id, handle (host label), display_name (title), following (link paths), verified (https and no spam host)."""
    url, doc = F.coalesce("url", F.lit("")), F.coalesce("html", F.lit(""))
    host = F.regexp_extract(url, r"^[a-z]+://([^/?#]*)", 1)
    label = F.regexp_extract(host, r"^(?:(?:m|www|blog)\.)?([^.]*)", 1)
    title = F.trim(F.regexp_replace(F.regexp_extract(doc, r"<title>([^<]*)</title>", 1), "&amp;", "&"))
    nav = F.regexp_extract(doc, r"(?s)<nav>(.*?)</nav>", 1)
    following = F.array_distinct(F.regexp_extract_all(nav, F.lit(r'href="/([^"]*)"'), F.lit(1)))
    verified = F.startswith(url, F.lit("https://")) & ~host.isin(*spam_hosts) if spam_hosts else F.startswith(url, F.lit("https://"))
    return pages.select("page_id", label.alias("handle"), title.alias("display_name"), following.alias("following"), verified.alias("verified"))


def build_follows(raw: DataFrame, src: str = "src", dst: str = "dst") -> DataFrame:
    """Directed unweighted edges: distinct, without self references and nulls."""
    edges = raw.select(F.col(src).alias("src"), F.col(dst).alias("dst"))
    return edges.where(F.col("src") != F.col("dst")).distinct()


def build_cooccurrence(mentions: DataFrame, min_weight: int = 1, max_page_size: int | None = None, plan: str = "pairs") -> DataFrame:
    """(a, b, weight) with a < b: on how many pages two entities are both mentioned.

    ``max_page_size`` leaves out pages that mention more entities; it is an approximation and off by default.
    ``plan``: ``pairs`` shuffles each page's pairs, ``blocks`` stores mentions only and counts pairs where two blocks of entities meet, for large pages.
    """
    pairs = mentions.select("page_id", "entity_id")
    if plan != "blocks" or max_page_size is not None:  # blocks take repeated mentions
        pairs = pairs.distinct()
    if max_page_size is not None:
        small = pairs.groupBy("page_id").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") <= max_page_size)
        pairs = pairs.join(small.select("page_id"), "page_id", "left_semi")
    if plan == "blocks":
        edges = cooccurrence.edges_by_blocks(pairs)
    else:
        x, y = pairs.withColumnRenamed("entity_id", "a"), pairs.withColumnRenamed("entity_id", "b")
        edges = x.join(y, "page_id").where("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("weight"))
    return edges.where(F.col("weight") >= min_weight) if min_weight > 1 else edges


def build_link_relation(links: DataFrame) -> DataFrame:
    """The same relation from links between entities: weight is the number of links either way."""
    two = links.where(F.col("src") != F.col("dst")).select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b"))
    return two.groupBy("a", "b").agg(F.count(F.lit(1)).alias("weight"))


def symmetrise(edges: DataFrame) -> DataFrame:
    """Both directions of an undirected relation: entity_id, neighbour_id, weight."""
    out = edges.select(F.col("a").alias("entity_id"), F.col("b").alias("neighbour_id"), "weight")
    return out.unionByName(edges.select(F.col("b").alias("entity_id"), F.col("a").alias("neighbour_id"), "weight"))


def classify_direction(follows: DataFrame, mode: str = "exclusive") -> DataFrame:
    """(account_id, neighbour_id, is_mutual, is_uni): one aggregate over both views, no self join.

    ``is_uni`` by mode: exclusive (exactly one direction), out, in, inclusive (any direction).
    """
    both = follows.select(F.col("src").alias("account_id"), F.col("dst").alias("neighbour_id"), F.lit(True).alias("out"))
    both = both.unionByName(follows.select(F.col("dst").alias("account_id"), F.col("src").alias("neighbour_id"), F.lit(False).alias("out")))
    seen = both.groupBy("account_id", "neighbour_id").agg(F.bool_or("out").alias("o"), F.bool_or(~F.col("out")).alias("i"))
    uni = {"exclusive": F.col("o") != F.col("i"), "out": F.col("o"), "in": F.col("i"), "inclusive": F.col("o") | F.col("i")}[mode]
    return seen.select("account_id", "neighbour_id", (F.col("o") & F.col("i")).alias("is_mutual"), uni.alias("is_uni"))


def popularity(accounts: DataFrame, follows: DataFrame) -> DataFrame:
    """(account_id, indegree), 0 for accounts that nobody follows."""
    counts = follows.groupBy(F.col("dst").alias("account_id")).agg(F.count(F.lit(1)).alias("indegree"))
    return accounts.select("account_id").join(counts, "account_id", "left").select("account_id", F.coalesce("indegree", F.lit(0)).alias("indegree"))


def sample_neighbourhood(web_adj: DataFrame, seeds: DataFrame, max_hops: int = 2, n: int = 627) -> DataFrame:
    """(entity_id, hops): up to n entities one to ``max_hops`` hops from the seeds, without the seeds, in the order of a hash."""
    seeds = seeds.select("entity_id").distinct()
    step, reached = seeds, seeds.withColumn("hops", F.lit(0))
    for hop in range(1, max_hops + 1):
        step = web_adj.join(step, "entity_id", "left_semi").select(F.col("neighbour_id").alias("entity_id")).distinct().join(reached, "entity_id", "left_anti")
        reached = reached.unionByName(step.withColumn("hops", F.lit(hop)))
    found = reached.where(F.col("hops") > 0)
    return found.orderBy(F.md5(F.col("entity_id").cast("string")), "entity_id").limit(n)


def sampled_truth(truth: DataFrame, web_adj: DataFrame, seeds: DataFrame, max_hops: int = 2, n: int = 627) -> DataFrame:
    """(query_id, account_id or null, split, hops): the published set E, names sampled around seeds; verified pairs stay out of it, for training."""
    rest = truth.where(F.col("split") != "V").select("query_id", "account_id")
    found = sample_neighbourhood(web_adj, seeds, max_hops, n).withColumnRenamed("entity_id", "query_id")
    return found.join(rest, "query_id").select("query_id", "account_id", F.lit("E").alias("split"), "hops")


def build_truth(entities: DataFrame) -> DataFrame:
    """(query_id, account_id or null, split): verified pairs V, and E with its non-empty and empty part."""
    third = F.col("entity_id") % 3
    return entities.select(F.col("entity_id").alias("query_id"), F.when(third < 2, F.col("authentic")).alias("account_id"), F.when(third == 0, "V").otherwise("E").alias("split"))
