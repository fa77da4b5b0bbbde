"""Candidate selection by textual containment, with the substring join behind it.

"A word is a substring of a name" is a theta join. It is rewritten to an equi-join: each word is represented by its rarest
character gram (its anchor), each name by all its grams, and pairs that meet are checked by ``contains``. One join with
all words serves the three types, since they nest.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from identity_link.functions import names
from identity_link.operators.relational import spread
from identity_link.sources.tables import shared_folder, stored

GRAM = 3
#: Up to so many distinct words the vocabulary is compared directly; above that by anchors.
SMALL_VOCABULARY = 64


def _grams(text: Column, k: Column | int) -> Column:
    k = F.lit(k) if isinstance(k, int) else k
    starts = F.when(F.length(text) >= k, F.sequence(F.lit(1), F.length(text) - k + 1)).otherwise(F.array().cast("array<int>"))
    return F.array_distinct(F.transform(starts, lambda i: F.substring(text, i, k)))


def query_words(queries: DataFrame, case_sensitive: bool = False) -> DataFrame:
    """(query_id, query_name, n_words, word): one row for each distinct word."""
    named = queries.select("query_id", names.normalise(F.col("name"), case_sensitive).alias("query_name"))
    named = named.withColumn("words", names.word_set(F.col("query_name")))
    return named.select("query_id", "query_name", F.size("words").alias("n_words"), F.explode("words").alias("word"))


def substring_join(words: DataFrame, accounts: DataFrame, strategy: str = "anchor_gram", gram: int = GRAM) -> DataFrame:
    """(word, account_id) for every word that is a substring of an account's ``text``.

    ``anchor_gram``: equi-join on each word's rarest gram. ``broadcast_vocab``: the words, of a
    checked number, against every name. ``nested_loop``: the plain theta join, as a reference for tests.
    """
    words = words.select("word").where(F.length("word") > 0).distinct()
    texts = accounts.select("account_id", "text").where(F.col("text").isNotNull())
    if strategy == "broadcast_vocab":
        listed = [r["word"] for r in words.limit(SMALL_VOCABULARY + 1).collect()]
        if len(listed) > SMALL_VOCABULARY:
            return substring_join(words, accounts, "anchor_gram", gram)
        own = F.array(*map(F.lit, listed)).cast("array<string>")
        return texts.select(F.explode(F.filter(own, lambda w: F.contains("text", w))).alias("word"), "account_id")
    if strategy == "nested_loop":
        return words.join(texts, F.contains("text", "word")).select("word", "account_id")
    if strategy != "anchor_gram":
        raise ValueError(strategy)
    # a word shorter than the gram is its own anchor; names then need grams of its length, too
    size = F.least(F.length("word"), F.lit(gram))
    sizes = sorted(r[0] for r in words.select(size.alias("k")).distinct().collect())  # at most ``gram`` numbers
    if not sizes:
        return words.join(texts, F.lit(False)).select("word", "account_id")
    postings = texts.select("account_id", F.explode(F.concat(*(_grams(F.col("text"), k) for k in sizes))).alias("gram"))
    pieces = words.select("word", F.explode(_grams(F.col("word"), size)).alias("gram"))
    postings = spread(postings.join(pieces.select("gram").distinct(), "gram", "left_semi"), "gram")
    counts = postings.groupBy("gram").agg(F.count(F.lit(1)).alias("n"))
    # grams that no name holds drop out here; a word left with others is still checked below
    anchors = pieces.join(counts, "gram").groupBy("word").agg(F.min(F.struct("n", "gram")).alias("low")).select("word", F.col("low.gram").alias("gram"))
    # one anchor a word and distinct grams a name: no pair comes twice
    return postings.join(anchors, "gram").join(texts, "account_id").where(F.contains("text", "word")).select("word", "account_id")


@dataclass(frozen=True)
class NamePairs:
    """Pairs of queries and distinct names. Types depend on the name alone, so pairs of accounts are made only where they are needed.

    ``pairs``: query_id, first_id, name_type. ``names``: first_id (a name's lowest account), text. ``namesakes``: first_id, account_id.
    """

    pairs: DataFrame
    names: DataFrame
    namesakes: DataFrame

    def rows(self) -> DataFrame:
        """(query_id, account_id, name_type) for every account of a name."""
        return spread(self.pairs, "first_id").join(self.namesakes, "first_id").select("query_id", "account_id", "name_type")

    def stored(self) -> NamePairs:
        shared_folder(self.pairs.sparkSession)
        return NamePairs(self.pairs.checkpoint(), self.names.checkpoint(), stored(self.namesakes))

    def without_foreign(self, entities: DataFrame, web_adj: DataFrame, scope: str) -> NamePairs:
        """``exclude_foreign_names`` over names instead of accounts."""
        bearers = self.names.select(F.col("first_id").alias("account_id"), F.col("text").alias("display_name"))
        kept = exclude_foreign_names(self.pairs.withColumnRenamed("first_id", "account_id"), bearers, entities, web_adj, scope)
        return replace(self, pairs=kept.withColumnRenamed("account_id", "first_id"))


def select_names(queries: DataFrame, accounts: DataFrame, strategy: str = "anchor_gram", case_sensitive: bool = False) -> NamePairs:
    """Every pair of a query and a distinct name of type E (0), A (1) or S (2); one substring join."""
    words = query_words(queries, case_sensitive)
    texts = accounts.select("account_id", names.normalise(F.col("display_name"), case_sensitive).alias("text")).where(F.col("text").isNotNull())
    distinct = texts.groupBy("text").agg(F.min("account_id").alias("account_id"))
    hits = substring_join(words, distinct, strategy)
    pairs = words.join(hits, "word").groupBy("query_id", "account_id").agg(F.count(F.lit(1)).alias("matched"), F.first("n_words").alias("n_words"))
    exact = words.select("query_id", F.col("query_name").alias("text")).distinct().join(distinct, "text").select("query_id", "account_id", F.lit(True).alias("exact"))
    kind = F.when(F.coalesce("exact", F.lit(False)), names.EXACT).when(F.col("matched") == F.col("n_words"), names.ALL).otherwise(names.SOME)
    typed = pairs.join(exact, ["query_id", "account_id"], "left").select("query_id", F.col("account_id").alias("first_id"), kind.cast("int").alias("name_type"))
    named = distinct.select(F.col("account_id").alias("first_id"), "text")
    return NamePairs(typed, named, texts.join(named, "text").select("first_id", "account_id"))


def select_all_kinds(queries: DataFrame, accounts: DataFrame, strategy: str = "anchor_gram", case_sensitive: bool = False) -> DataFrame:
    """(query_id, account_id, name_type) for every pair of type E (0), A (1) or S (2); each distinct name is compared once."""
    return select_names(queries, accounts, strategy, case_sensitive).rows()


def select_exact(queries: DataFrame, accounts: DataFrame, case_sensitive: bool = False) -> DataFrame:
    """E-type alone: an equi-join on the normalised name."""
    q = queries.select("query_id", names.normalise(F.col("name"), case_sensitive).alias("text")).where(F.col("text") != "")
    a = accounts.select("account_id", names.normalise(F.col("display_name"), case_sensitive).alias("text"))
    return q.join(a, "text").select("query_id", "account_id", F.lit(names.EXACT).alias("name_type"))


def select_candidates(queries: DataFrame, accounts: DataFrame, kind: str = "S", strategy: str = "anchor_gram", case_sensitive: bool = False) -> DataFrame:
    if kind == "E":
        return select_exact(queries, accounts, case_sensitive)
    return select_all_kinds(queries, accounts, strategy, case_sensitive).where(F.col("name_type") <= names.KINDS[kind])


def exclude_foreign_names(cands: DataFrame, accounts: DataFrame, entities: DataFrame, web_adj: DataFrame, scope: str = "cooccurring") -> DataFrame:
    """Drops candidates whose name is that of another entity: of one that co-occurs with the query, or of any (``corpus``)."""
    if scope == "none":
        return cands
    named = cands.join(accounts.select("account_id", names.normalise(F.col("display_name")).alias("text")), "account_id")
    owners = entities.select(F.col("entity_id"), names.normalise(F.col("name")).alias("text"))
    if scope == "corpus":
        foreign = named.where(F.col("name_type") > names.EXACT).join(owners, "text", "left_anti")
    elif scope == "cooccurring":
        near = web_adj.select(F.col("entity_id").alias("query_id"), F.col("neighbour_id").alias("entity_id")).join(owners, "entity_id").select("query_id", "text")
        foreign = named.where(F.col("name_type") > names.EXACT).join(near, ["query_id", "text"], "left_anti")
    else:
        raise ValueError(scope)
    own = named.where(F.col("name_type") == names.EXACT)
    return own.unionByName(foreign).select("query_id", "account_id", "name_type")


def coverage(cands: DataFrame, truth: DataFrame) -> DataFrame:
    """(coverage, n): the share of non-empty queries whose true account is among the candidates."""
    true = truth.where(F.col("account_id").isNotNull()).select("query_id", "account_id")
    hit = true.join(cands.select("query_id", "account_id", F.lit(1).alias("hit")), ["query_id", "account_id"], "left")
    return hit.agg(F.avg(F.coalesce("hit", F.lit(0)).cast("double")).alias("coverage"), F.count(F.lit(1)).alias("n"))


def mean_candidates(cands: DataFrame, queries: DataFrame) -> DataFrame:
    """(mean_candidates, least, most): candidates a query, those without any included."""
    counts = cands.groupBy("query_id").agg(F.count(F.lit(1)).alias("n"))
    per = queries.select("query_id").join(counts, "query_id", "left").select(F.coalesce("n", F.lit(0)).alias("n"))
    return per.agg(F.avg("n").alias("mean_candidates"), F.min("n").alias("least"), F.max("n").alias("most"))


def training_top(cands_with_popularity: DataFrame, k: int) -> DataFrame:
    """The k candidates of each query with most followers."""
    w = W.partitionBy("query_id").orderBy(F.desc("indegree"), "account_id")
    return cands_with_popularity.withColumn("nth", F.row_number().over(w)).where(F.col("nth") <= k).drop("nth")
