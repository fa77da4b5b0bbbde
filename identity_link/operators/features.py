"""Ranking features of (query, account) pairs: name type, ID type, relations, popularity."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from identity_link.functions import names
from identity_link.operators import graphs
from identity_link.operators.candidates import NamePairs, select_all_kinds
from identity_link.operators.relational import few, hot_join, spread

#: Feature columns in the published order.
FEATURES = ["name_exact", "name_all", "name_some", "id_exact", "id_all", "id_some", "id_none", "uni_all", "uni_some", "bi_all", "bi_some", "popularity"]
RELATIONS = FEATURES[7:11]


def _flags(kind: Column, labels: list[str], encoding: str, nested_top: int) -> dict[str, Column]:
    """0/1 columns of a type: of the strictest one only, or of all types it satisfies (``nested``)."""
    if encoding == "strictest":
        return {label: (kind == i).cast("double") for i, label in enumerate(labels)}
    if encoding == "nested":
        return {label: ((kind <= i) if i < nested_top else (kind == i)).cast("double") for i, label in enumerate(labels)}
    raise ValueError(encoding)


def name_type_features(cands: DataFrame, encoding: str = "strictest") -> DataFrame:
    return cands.select("query_id", "account_id", *(c.alias(k) for k, c in _flags(F.col("name_type"), FEATURES[:3], encoding, 3).items()))


def id_types(cands: DataFrame, queries: DataFrame, accounts: DataFrame, exact: str = "squash") -> DataFrame:
    """(query_id, account_id, id_type 0..3)."""
    q = queries.select("query_id", names.normalise(F.col("name")).alias("query_name")).withColumn("words", names.word_set(F.col("query_name")))
    a = accounts.select("account_id", names.normalise(F.col("handle")).alias("handle"))
    kind = names.id_type(F.col("query_name"), F.col("words"), F.col("handle"), exact)
    return cands.select("query_id", "account_id").join(q, "query_id").join(a, "account_id").select("query_id", "account_id", kind.cast("int").alias("id_type"))


def id_type_features(cands: DataFrame, queries: DataFrame, accounts: DataFrame, exact: str = "squash", encoding: str = "strictest") -> DataFrame:
    kinds = id_types(cands, queries, accounts, exact)
    return kinds.select("query_id", "account_id", *(c.alias(k) for k, c in _flags(F.col("id_type"), FEATURES[3:7], encoding, 3).items()))


def _packed(df: DataFrame, key: str, entity: str, masks: dict[str, Column | None]) -> DataFrame:
    """(key, word, and for each mask the set of its entities): 64 neighbouring ids are the bits of one number. Ids that are no integers stay by themselves."""
    whole = df.schema[entity].dataType.typeName() in ("byte", "short", "integer", "long")
    word = F.shiftright(F.col(entity).cast("long"), 6) if whole else F.col(entity)
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), F.col(entity).bitwiseAND(F.lit(63)).cast("int")) if whole else F.lit(1).cast("long")
    sets = (F.bit_or(bit if c is None else F.when(c, bit).otherwise(F.lit(0).cast("long"))).alias(k) for k, c in masks.items())
    return df.where(F.col(entity).isNotNull()).groupBy(key, word.alias("word")).agg(*sets)


def relation_counts(cands: DataFrame, web_adj: DataFrame, directed: DataFrame, type_pairs: DataFrame | NamePairs, plan: str = "profile", salted: bool = False, every: bool = False) -> DataFrame:
    """(query_id, account_id and four counts of common neighbours: one-way and mutual, all-word and some-word matches).

    A web neighbour counts once for a feature, whatever number of the account's neighbours match it. ``type_pairs`` holds
    (query_id, account_id, name_type) for the names of all entities, or the same by name. Pairs without evidence have no row, or with ``every``
    zeros; then the other columns of ``cands`` are returned, too.

    Plan ``profile`` first gathers, for each account, the entities that its neighbours match, as sets of bits: queries share that work, and
    a count is the size of an intersection. Plan ``support`` starts from each query's web neighbours and their matches.
    ``auto`` counts the rows that either would make without sets, takes the smaller, and turns ``salted`` on where one hub would make more than a task's
    even share of them: its edges are then dealt over several tasks. Counting reads the inputs once more, so it is for stored ones; pairs by name
    are always gathered, since their sets are small.
    """
    key = ["query_id", "account_id"]
    by_name = isinstance(type_pairs, NamePairs)
    pairs = type_pairs.pairs.withColumnRenamed("first_id", "account_id") if by_name else type_pairs
    matches = pairs.select(F.col("query_id").alias("entity_id"), F.col("account_id").alias("neighbour_id"), "name_type")
    some, strict = F.col("name_type") <= names.SOME, F.col("name_type") <= names.ALL
    sides = (F.col("is_uni"),) * 2 + (F.col("is_mutual"),) * 2
    adjacent = web_adj.select(F.col("entity_id").alias("query_id"), F.col("neighbour_id").alias("entity_id"))
    if plan == "auto" and by_name:
        plan = "profile"
    elif plan == "auto":
        work = {r["plan"]: r for r in relation_work(cands, adjacent, directed, matches).collect()}  # two rows
        plan = min(work, key=lambda p: (work[p]["made"], p))
        partitions = int(cands.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        salted = salted or work[plan]["most"] * partitions > work[plan]["made"]
    join = hot_join if salted else (lambda left, right, on: spread(left, on).join(right, on))
    if plan == "profile":
        # the sets of a name; few names are broadcast to the edges, whatever number of accounts bears them
        sets = _packed(matches, "neighbour_id", "entity_id", {"strict": strict, "some": some, "seen": None}).withColumnRenamed("neighbour_id", "first_id")
        if by_name:
            # only the neighbour's name goes on; edges lie with the account before they are multiplied by its words
            bearers = type_pairs.namesakes.withColumnRenamed("account_id", "neighbour_id")
            named = hot_join(directed, bearers, "neighbour_id") if salted else directed.join(bearers, "neighbour_id")
            met = spread(named.select("account_id", "first_id", "is_uni", "is_mutual"), "account_id").join(few(sets), "first_id")
        else:
            wanted = directed.join(cands.select("account_id").distinct(), "account_id", "left_semi")
            met = join(wanted, sets.withColumnRenamed("first_id", "neighbour_id"), "neighbour_id")
        levels, none = (F.col("strict"), F.col("some")) * 2, F.lit(0).cast("long")
        profile = met.groupBy("account_id", "word").agg(F.bit_or("seen").alias("seen"), *(F.bit_or(F.when(side, level).otherwise(none)).alias(label) for label, side, level in zip(RELATIONS, sides, levels, strict=True)))
        how = "left" if every else "inner"
        near = few(_packed(adjacent, "query_id", "entity_id", {"near": None}))
        own = cands if every else cands.select(*key)
        shared = spread(own, "account_id").join(profile, "account_id", how).join(near, ["query_id", "word"], how)
        sums = {c: F.coalesce(F.sum(F.bit_count(F.col("near").bitwiseAND(F.col(c))).cast("long")), none).alias(c) for c in [*RELATIONS, "seen"]}
        counts = shared.groupBy(*own.columns).agg(*sums.values())
        return counts.drop("seen") if every else counts.where(F.col("seen") > 0).drop("seen")
    if plan != "support":
        raise ValueError(plan)
    if by_name:
        matches = type_pairs.rows().select(F.col("query_id").alias("entity_id"), F.col("account_id").alias("neighbour_id"), "name_type")
    near = spread(adjacent, "entity_id").join(matches, "entity_id")
    flags = [F.bool_or(side & level).alias(label) for label, side, level in zip(RELATIONS, sides, (strict, some) * 2, strict=True)]
    met = join(cands.select(*key), directed, "account_id").join(near, ["query_id", "neighbour_id"]).groupBy(*key, "entity_id").agg(*flags)
    counts = met.groupBy(*key).agg(*(F.count_if(label).alias(label) for label in RELATIONS))
    return cands.join(counts, key, "left").withColumns({c: F.coalesce(c, F.lit(0)) for c in RELATIONS}) if every else counts


def relation_work(cands: DataFrame, adjacent: DataFrame, directed: DataFrame, matches: DataFrame) -> DataFrame:
    """(plan, made, most): the rows that the first joins of the two plans make, in all and for one key, from counts by key."""

    def products(plan: str, left: DataFrame, right: DataFrame, key: str) -> DataFrame:
        a, b = (df.groupBy(key).agg(F.count(F.lit(1)).cast("double").alias(n)) for df, n in ((left, "m"), (right, "n")))
        return a.join(b, key).select(F.lit(plan).alias("plan"), (F.col("m") * F.col("n")).alias("made"))

    joins = products("profile", directed, matches, "neighbour_id").unionByName(products("support", cands, directed, "account_id"))
    joins = joins.unionByName(products("support", adjacent, matches, "entity_id"))
    none = cands.sparkSession.range(2).select(F.when(F.col("id") == 0, "profile").otherwise("support").alias("plan"), F.lit(0.0).alias("made"))
    return joins.unionByName(none).groupBy("plan").agg(F.sum("made").alias("made"), F.max("made").alias("most"))


def neighbour_witnesses(cands: DataFrame, web_adj: DataFrame, directed: DataFrame, type_pairs: DataFrame, mutual_once: bool = False) -> DataFrame:
    """The matching pairs behind the counts: one account for each web neighbour, the strictest type, then the lowest id.

    ``mutual_once`` also uses each account for one web neighbour only.
    """
    matches = type_pairs.select(F.col("query_id").alias("entity_id"), F.col("account_id").alias("neighbour_id"), "name_type")
    near = web_adj.select(F.col("entity_id").alias("query_id"), F.col("neighbour_id").alias("entity_id")).join(matches, "entity_id")
    met = cands.select("query_id", "account_id").join(directed, "account_id").join(near, ["query_id", "neighbour_id"])
    pick = W.partitionBy("query_id", "account_id", "is_mutual", "entity_id").orderBy("name_type", "neighbour_id")
    met = met.withColumn("nth", F.row_number().over(pick)).where(F.col("nth") == 1)
    if mutual_once:
        back = W.partitionBy("query_id", "account_id", "is_mutual", "neighbour_id").orderBy("name_type", "entity_id")
        met = met.withColumn("nth", F.row_number().over(back)).where(F.col("nth") == 1)
    return met.select("query_id", "account_id", "is_mutual", "entity_id", "neighbour_id", "name_type")


def assemble(cands: DataFrame, queries: DataFrame, accounts: DataFrame, web_adj: DataFrame, follows: DataFrame, type_pairs: DataFrame | NamePairs | None = None, encoding: str = "strictest", id_exact: str = "squash", direction: str = "exclusive", plan: str = "profile") -> DataFrame:
    """query_id, account_id, name_type, indegree and the twelve features; 0 where there is no evidence.

    ``type_pairs`` default to all queries against all accounts, before any exclusion. All steps after the selection lie with the account.
    """
    type_pairs = type_pairs if type_pairs is not None else select_all_kinds(queries, accounts)
    directed = graphs.classify_direction(follows, direction)
    q = queries.select("query_id", names.normalise(F.col("name")).alias("query_name")).withColumn("words", names.word_set(F.col("query_name")))
    a = accounts.select("account_id", names.normalise(F.col("handle")).alias("handle")).join(graphs.popularity(accounts, follows), "account_id")
    id_type = names.id_type(F.col("query_name"), F.col("words"), F.col("handle"), id_exact).cast("int").alias("id_type")
    typed = spread(cands, "account_id").join(a, "account_id").join(few(q), "query_id").select("query_id", "account_id", "name_type", id_type, "indegree")
    out = relation_counts(typed, web_adj, directed, type_pairs, plan, every=True)
    columns = _flags(F.col("name_type"), FEATURES[:3], encoding, 3) | _flags(F.col("id_type"), FEATURES[3:7], encoding, 3)
    columns |= {c: names.damp(F.col(c)) for c in RELATIONS} | {"popularity": names.damp(F.col("indegree"))}
    return out.select("query_id", "account_id", "name_type", "indegree", *(columns[c].alias(c) for c in FEATURES))


def neighbour_contrast(counts: DataFrame, cands: DataFrame, truth: DataFrame) -> DataFrame:
    """Mean common neighbours, before damping, of matches and non-matches of the non-empty queries."""
    known = truth.where(F.col("account_id").isNotNull()).select("query_id", F.col("account_id").alias("true_id"))
    all_pairs = cands.select("query_id", "account_id").join(known, "query_id").join(counts, ["query_id", "account_id"], "left")
    is_match = (F.col("account_id") == F.col("true_id")).alias("is_match")
    return all_pairs.groupBy(is_match).agg(F.count(F.lit(1)).alias("pairs"), *(F.avg(F.coalesce(c, F.lit(0))).alias(c) for c in RELATIONS))
