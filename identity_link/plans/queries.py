"""The engine's queries on the given tables, by name, and their SQL for another engine."""

from __future__ import annotations

import functools
import uuid
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from identity_link.operators import candidates, features, graphs, ranking, relational
from identity_link.functions import names
from identity_link.operators import confidence as conf
from identity_link.plans import evaluation
from identity_link.plans.oracle_world import FROZEN, with_world
from identity_link.sources import text_world
from identity_link.sources.catalogue import Catalogue
from identity_link.sources.tables import load_table, shared_folder, stored
from identity_link.streaming import follow

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
WEIGHTS = dict(zip(features.FEATURES, FROZEN, strict=True))
_FLAT = ", ".join(f"round({c}, 6) AS {c}" for c in features.FEATURES)


def _query(sql: str | None = None, world: bool = True) -> Callable:
    """Registers a query under its function's name, with the SQL that gives the same rows."""

    def register(f: Callable[[SparkSession, str], DataFrame]) -> Callable:
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = with_world(sql) if world else sql
        return f

    return register


def _rounded(df: DataFrame, *columns: str, digits: int = 6) -> DataFrame:
    return df.withColumns({c: F.round(c, digits) for c in columns})


class _Steps:
    """The steps that several queries share, over one world."""

    def __init__(self, spark: SparkSession, sf_dir: str, **options):
        self.w = Catalogue(spark, sf_dir, stored=True, **options)
        self._kept: dict[str, DataFrame] = {}

    def share(self, other: _Steps) -> None:
        """Takes over what does not depend on the follows."""
        for name in ("entities", "accounts", "web_edges"):
            self.w.__dict__[name] = getattr(other.w, name)
        self.names, self._kept = other.names, other._kept

    @functools.cached_property
    def names(self) -> candidates.NamePairs:
        """Written once: the substring join is behind candidates and relation features alike."""
        return candidates.select_names(self.w.queries, self.w.accounts).stored()

    def pairs(self) -> DataFrame:
        return self.names.rows()

    def kept(self, scope: str = "corpus") -> DataFrame:
        """Names are left out, and written, before they are multiplied by the accounts that bear them."""
        if scope not in self._kept:
            kept = self.names.without_foreign(self.w.entities, self.w.web_adj, scope)
            self._kept[scope] = replace(kept, pairs=kept.pairs.checkpoint()).rows()
        return self._kept[scope]

    def popularity(self) -> DataFrame:
        return graphs.popularity(self.w.accounts, self.w.follows)

    def features(self) -> DataFrame:
        return features.assemble(self.kept(), self.w.queries, self.w.accounts, self.w.web_adj, self.w.follows, self.names, plan="auto")

    def stored_features(self) -> DataFrame:
        """For what iterates over them: written once, read many times."""
        return stored(self.features())

    def classes(self, rows: DataFrame) -> DataFrame:
        _checkpoints(self.w.spark)
        return ranking.alike(rows, self.w.truth).checkpoint()

    def frozen(self) -> DataFrame:
        return ranking.score(self.features(), WEIGHTS)

    def confidence(self) -> DataFrame:
        return conf.confidence_features(self.frozen())

    def e_truth(self) -> DataFrame:
        return self.w.truth.where(F.col("split") == "E")

    def v_truth(self) -> DataFrame:
        return self.w.truth.where(F.col("split") == "V")

    def seeded(self) -> DataFrame:
        return graphs.sampled_truth(self.w.truth, self.w.web_adj, self.w.entities.where(F.col("entity_id") % 19 == 3))

    def fold_rows(self) -> DataFrame:
        """Labelled queries only: a small table that the threshold search reads several times."""
        _checkpoints(self.w.spark)
        return evaluation.top_rows(self.confidence(), evaluation.assign_folds(self.e_truth())).checkpoint()


def _checkpoints(spark: SparkSession) -> str:
    return shared_folder(spark)


# --- the two graphs and the truth


@_query("SELECT entity_id, name, authentic FROM entities")
def entities(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Catalogue(spark, sf_dir).entities


@_query("SELECT account_id, handle, display_name, verified, is_authentic FROM accounts")
def accounts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Catalogue(spark, sf_dir).accounts


@_query("SELECT a, b, weight FROM web_edges")
def web_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Catalogue(spark, sf_dir).web_edges


@_query("SELECT entity_id, count(*) AS degree, sum(weight)::BIGINT AS weight FROM web_adj GROUP BY entity_id")
def web_degree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Catalogue(spark, sf_dir).web_adj.groupBy("entity_id").agg(F.count(F.lit(1)).alias("degree"), F.sum("weight").alias("weight"))


@_query("SELECT least(2 * l_suppkey, 2 * l_partkey + 1) AS a, greatest(2 * l_suppkey, 2 * l_partkey + 1) AS b, count(*) AS weight FROM lineitem WHERE l_suppkey IS NOT NULL AND l_partkey IS NOT NULL GROUP BY 1, 2", world=False)
def link_relation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Suppliers and the parts they ship. The lowest bit of a node's id tells them apart: supplier s is 2s, part p is 2p + 1."""
    links = load_table(spark, sf_dir, "lineitem", ["l_suppkey", "l_partkey"])
    return graphs.build_link_relation(links.select((2 * F.col("l_suppkey")).alias("src"), (2 * F.col("l_partkey") + 1).alias("dst")))


@_query("SELECT src, dst FROM follows")
def follows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Catalogue(spark, sf_dir).follows


@_query("SELECT account_id, neighbour_id, is_mutual, NOT is_mutual AS is_uni FROM directions")
def follow_direction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return graphs.classify_direction(Catalogue(spark, sf_dir).follows)


@_query("SELECT account_id, indegree FROM popularity")
def popularity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _Steps(spark, sf_dir).popularity()


@_query("SELECT query_id, account_id, split FROM truth")
def truth_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Catalogue(spark, sf_dir).truth


@_query("SELECT query_id, account_id, split, hops FROM seeded")
def truth_seeded(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Set E as published: names within two hops of the seeds."""
    return _Steps(spark, sf_dir).seeded()


@_query("""SELECT entity_id, min(hops)::INT AS hops FROM (
    SELECT neighbour_id AS entity_id, 1 AS hops FROM web_adj WHERE entity_id % 19 = 3
    UNION ALL SELECT y.neighbour_id, 2 FROM web_adj x JOIN web_adj y ON x.neighbour_id = y.entity_id WHERE x.entity_id % 19 = 3)
    WHERE entity_id % 19 <> 3 GROUP BY entity_id ORDER BY md5(entity_id::VARCHAR), entity_id LIMIT 627""")
def seed_neighbourhood(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Catalogue(spark, sf_dir)
    return graphs.sample_neighbourhood(w.web_adj, w.entities.where(F.col("entity_id") % 19 == 3))


# --- candidate selection


def _candidates(kind: str) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        w = Catalogue(spark, sf_dir)
        return candidates.select_candidates(w.queries, w.accounts, kind)

    run.__name__ = f"candidates_{kind.lower()}"
    _query(f"SELECT query_id, account_id, name_type::INT AS name_type FROM typed WHERE name_type <= {'EAS'.index(kind)}")(run)


for _kind in "EAS":
    _candidates(_kind)


@_query("SELECT query_id, account_id, name_type::INT AS name_type FROM typed")
def candidates_broadcast_vocabulary(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Catalogue(spark, sf_dir)
    return candidates.select_all_kinds(w.queries, w.accounts, "broadcast_vocab")


@_query("SELECT query_id, account_id, name_type::INT AS name_type FROM kept_cooccurring")
def candidates_pruned_cooccurring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _Steps(spark, sf_dir).kept("cooccurring")


@_query("SELECT query_id, account_id, name_type::INT AS name_type FROM kept_corpus")
def candidates_pruned_corpus(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _Steps(spark, sf_dir).kept("corpus")


@_query("""SELECT s.scope, k.kind, round(avg((EXISTS (SELECT 1 FROM c WHERE c.scope = s.scope AND c.name_type <= k.no AND c.query_id = t.query_id AND c.account_id = t.account_id))::INT), 6) AS coverage,
    round(avg((SELECT count(*) FROM c WHERE c.scope = s.scope AND c.name_type <= k.no AND c.query_id = t.query_id)), 6) AS mean_candidates
    FROM truth t, (VALUES ('none'), ('cooccurring'), ('corpus')) s(scope), (VALUES ('E', 0), ('A', 1), ('S', 2)) k(kind, no)
    WHERE t.split = 'E' AND t.account_id IS NOT NULL GROUP BY s.scope, k.kind, k.no""".replace("c WHERE", "(SELECT 'none' AS scope, query_id, account_id, name_type FROM typed UNION ALL SELECT 'cooccurring', * FROM kept_cooccurring UNION ALL SELECT 'corpus', * FROM kept_corpus) c WHERE"))
def t1_coverage(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Coverage and candidates a query of the three kinds, before and after the exclusion of foreign names, over the queries of E that have an account."""
    s = _Steps(spark, sf_dir)
    known = s.e_truth().where(F.col("account_id").isNotNull()).select("query_id", F.col("account_id").alias("true_id"))
    none = s.pairs()
    flags = none
    for scope in ("cooccurring", "corpus"):
        flags = flags.join(s.kept(scope).select("query_id", "account_id", F.lit(True).alias(scope)), ["query_id", "account_id"], "left")
    scopes = F.filter(F.array(F.lit("none"), F.when(F.col("cooccurring"), "cooccurring"), F.when(F.col("corpus"), "corpus")), lambda x: x.isNotNull())
    kinds = F.filter(F.array(F.lit(0), F.lit(1), F.lit(2)), lambda k: k >= F.col("name_type"))
    rows = known.join(flags, "query_id").withColumn("scope", F.explode(scopes)).withColumn("kind", F.explode(kinds))
    sums = rows.groupBy("scope", "kind").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("account_id") == F.col("true_id")).alias("hits"))
    letter = F.element_at(F.array(*map(F.lit, "EAS")), F.col("kind") + 1)
    total = known.agg(F.count(F.lit(1)).alias("n_known"))
    return sums.crossJoin(F.broadcast(total)).select("scope", letter.alias("kind"), F.round(F.col("hits") / F.col("n_known"), 6).alias("coverage"), F.round(F.col("n") / F.col("n_known"), 6).alias("mean_candidates"))


@_query("""SELECT k.kind, round(avg((EXISTS (SELECT 1 FROM kept_corpus c WHERE c.name_type <= k.no AND c.query_id = t.query_id AND c.account_id = t.account_id))::INT), 6) AS coverage, count(*) AS n
    FROM seeded t, (VALUES ('E', 0), ('A', 1), ('S', 2)) k(kind, no) WHERE t.account_id IS NOT NULL GROUP BY k.kind, k.no""")
def coverage_seeded_t1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Coverage of the three kinds, without foreign names, over the sampled names that have an account."""
    s, out = _Steps(spark, sf_dir), None
    truth = s.seeded().checkpoint()
    for kind, no in names.KINDS.items():
        part = candidates.coverage(s.kept().where(F.col("name_type") <= no), truth).select(F.lit(kind).alias("kind"), F.round("coverage", 6).alias("coverage"), "n")
        out = part if out is None else out.unionByName(part)
    return out


@_query("""SELECT max(n) AS most, min(n) AS least, count(*) AS n_queries FROM (SELECT e.entity_id, count(k.account_id) AS n FROM entities e LEFT JOIN kept_corpus k ON k.query_id = e.entity_id GROUP BY e.entity_id)""")
def candidate_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _Steps(spark, sf_dir)
    return candidates.mean_candidates(s.kept(), s.w.queries).select("most", "least").crossJoin(s.w.queries.agg(F.count(F.lit(1)).alias("n_queries")))


# --- features


@_query("SELECT query_id, account_id, name_exact, name_all, name_some FROM features")
def name_type_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    return features.name_type_features(_Steps(spark, sf_dir).kept())


@_query("SELECT query_id, account_id, 1.0::DOUBLE * (name_type <= 0)::INT AS name_exact, 1.0::DOUBLE * (name_type <= 1)::INT AS name_all, 1.0::DOUBLE * (name_type <= 2)::INT AS name_some FROM kept_corpus")
def name_type_features_nested(spark: SparkSession, sf_dir: str) -> DataFrame:
    return features.name_type_features(_Steps(spark, sf_dir).kept(), "nested")


@_query("SELECT query_id, account_id, id_exact, id_all, id_some, id_none FROM features")
def id_type_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _Steps(spark, sf_dir)
    return features.id_type_features(s.kept(), s.w.queries, s.w.accounts)


@_query("SELECT query_id, account_id, uni_all, uni_some, bi_all, bi_some FROM relations")
def relation_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _Steps(spark, sf_dir)
    return features.relation_counts(s.kept(), s.w.web_adj, graphs.classify_direction(s.w.follows), s.names, "auto")


@_query("SELECT query_id, account_id, uni_all, uni_some, bi_all, bi_some FROM relations")
def relation_features_by_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _Steps(spark, sf_dir)
    return features.relation_counts(s.kept(), s.w.web_adj, graphs.classify_direction(s.w.follows), s.names, "profile")


@_query("SELECT query_id, account_id, uni_all, uni_some, bi_all, bi_some FROM relations")
def relation_features_by_support(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same counts by the other plan, hubs dealt over several tasks."""
    s = _Steps(spark, sf_dir)
    return features.relation_counts(s.kept(), s.w.web_adj, graphs.classify_direction(s.w.follows), s.names, "support", salted=True)


@_query("""SELECT k.account_id = t.account_id AS is_match, count(*) AS pairs, round(avg(coalesce(uni_all, 0)), 6) AS uni_all, round(avg(coalesce(uni_some, 0)), 6) AS uni_some,
    round(avg(coalesce(bi_all, 0)), 6) AS bi_all, round(avg(coalesce(bi_some, 0)), 6) AS bi_some
    FROM kept_corpus k JOIN truth t ON t.query_id = k.query_id AND t.account_id IS NOT NULL LEFT JOIN relations r ON r.query_id = k.query_id AND r.account_id = k.account_id
    WHERE t.split = 'E' GROUP BY 1""")
def neighbour_contrast_t2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Over candidates of all kinds."""
    s = _Steps(spark, sf_dir)
    kept = s.kept()
    counts = features.relation_counts(kept, s.w.web_adj, graphs.classify_direction(s.w.follows), s.names, "auto")
    return _rounded(features.neighbour_contrast(counts, kept, s.e_truth()), *features.RELATIONS)


@_query(f"SELECT query_id, account_id, name_type::INT AS name_type, indegree, {_FLAT} FROM features")
def rank_features_t3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(_Steps(spark, sf_dir).features(), *features.FEATURES)


# --- ranking


def _popularity_rank(name: str, kind: int) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        s = _Steps(spark, sf_dir)
        return ranking.rank_by_popularity(s.kept(), s.popularity(), kind)

    run.__name__ = name
    _query(f"""SELECT k.query_id, k.account_id, p.indegree, row_number() OVER (PARTITION BY k.query_id ORDER BY p.indegree DESC, k.account_id)::INT AS rank
        FROM kept_corpus k JOIN popularity p USING (account_id) WHERE k.name_type <= {kind}""")(run)


for _kind, _name in enumerate(("rank_exact_pop", "rank_all_pop", "rank_some_pop")):
    _popularity_rank(_name, _kind)

_RANKS = """(SELECT m.method, t.query_id, t.split, (SELECT r.rank FROM (SELECT j.no, k.query_id, k.account_id, row_number() OVER (PARTITION BY j.no, k.query_id ORDER BY p.indegree DESC, k.account_id) AS rank
    FROM kept_corpus k JOIN popularity p USING (account_id) JOIN (VALUES (0), (1), (2)) j(no) ON k.name_type <= j.no) r WHERE r.no = m.no AND r.query_id = t.query_id AND r.account_id = t.account_id) AS rank
    FROM truth t, (VALUES ('exact_pop', 0), ('all_pop', 1), ('some_pop', 2)) m(method, no) WHERE t.account_id IS NOT NULL)"""
_METRICS = """round(avg(coalesce((rank <= 1)::INT, 0)), 6) AS r_at_1, round(avg(coalesce((rank <= 5)::INT, 0)), 6) AS r_at_5, round(avg(coalesce((rank <= 10)::INT, 0)), 6) AS r_at_10,
    round(avg(coalesce((rank <= 20)::INT, 0)), 6) AS r_at_20, round(avg((rank IS NOT NULL)::INT), 6) AS r_at_all, round(avg(coalesce(1.0::DOUBLE / rank, 0)), 6) AS mrr,
    round(avg(coalesce((rank = 1)::INT, 0)), 6) AS p_at_1, count(*) AS n"""
_MEASURES = ["r_at_1", "r_at_5", "r_at_10", "r_at_20", "r_at_all", "mrr", "p_at_1"]


@_query(f"SELECT method, {_METRICS} FROM {_RANKS} WHERE split = 'E' GROUP BY method")
def recall_at_k_t4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """R@k, P@1 and MRR of the three popularity baselines over the non-empty part of E."""
    s = _Steps(spark, sf_dir)
    return _baseline_recall(s, s.e_truth())


def _baseline_recall(s: _Steps, truth: DataFrame) -> DataFrame:
    truth = truth.withColumn("kind", F.explode(F.array(*map(F.lit, range(3)))))
    found = evaluation.ranking_metrics(ranking.rank_all_kinds(s.kept(), s.popularity()), truth, by=["kind"])
    method = F.element_at(F.array(*map(F.lit, ("exact_pop", "all_pop", "some_pop"))), F.col("kind") + 1)
    return _rounded(found.withColumn("method", method).drop("kind"), *_MEASURES)


@_query(f"SELECT method, {_METRICS} FROM {_RANKS.replace('FROM truth t', 'FROM seeded t')} GROUP BY method")
def recall_seeded_t4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three baselines over the names sampled around the seeds."""
    s = _Steps(spark, sf_dir)
    return _baseline_recall(s, s.seeded())


@_query(f"SELECT split, {_METRICS} FROM {_RANKS} WHERE method = 'all_pop' GROUP BY split")
def baseline_by_split_t5(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The strongest baseline on either truth set."""
    s = _Steps(spark, sf_dir)
    ranked = ranking.rank_by_popularity(s.kept(), s.popularity(), 1)
    both = ranked.select("query_id", "account_id", "rank", F.explode(F.array(F.lit("E"), F.lit("V"))).alias("split"))
    return _rounded(evaluation.ranking_metrics(both, s.w.truth, by=["split"]), *_MEASURES)


@_query(f"""SELECT method, k, recall FROM (SELECT method, {_METRICS} FROM {_RANKS} WHERE split = 'E' GROUP BY method)
    UNPIVOT (recall FOR k IN (r_at_1 AS '1', r_at_5 AS '5', r_at_10 AS '10', r_at_20 AS '20', r_at_all AS 'all'))""")
def recall_long(spark: SparkSession, sf_dir: str) -> DataFrame:
    wide = recall_at_k_t4(spark, sf_dir)
    pairs = F.array(*(F.struct(F.lit(k).alias("k"), F.col(c).alias("recall")) for k, c in (("1", "r_at_1"), ("5", "r_at_5"), ("10", "r_at_10"), ("20", "r_at_20"), ("all", "r_at_all"))))
    return wide.select("method", F.explode(pairs).alias("p")).select("method", "p.k", "p.recall")


@_query("""SELECT query_id, account_id, is_match FROM (SELECT f.query_id, f.account_id, f.account_id = t.account_id AS is_match, row_number() OVER (PARTITION BY f.query_id ORDER BY f.indegree DESC, f.account_id) AS nth
    FROM features f JOIN truth t ON t.query_id = f.query_id WHERE t.split = 'V') WHERE nth <= 20 OR is_match""")
def training_cut(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _Steps(spark, sf_dir)
    return ranking.cut_training(s.features(), s.v_truth()).select("query_id", "account_id", "is_match")


_CUT = """(SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY indegree DESC, account_id) AS nth FROM (SELECT f.*, f.account_id = t.account_id AS is_match FROM features f JOIN truth t ON t.query_id = f.query_id AND t.split = 'V'))"""


@_query(f"""SELECT p.query_id, p.account_id AS pos_id, n.account_id AS neg_id, {", ".join(f"round(p.{c} - n.{c}, 6) + 0 AS {c}" for c in features.FEATURES)}
    FROM {_CUT} p JOIN {_CUT} n ON p.query_id = n.query_id AND p.is_match AND NOT n.is_match WHERE n.nth <= 20""")
def ranking_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _Steps(spark, sf_dir)
    pairs = ranking.ranking_pairs(ranking.cut_training(s.features(), s.v_truth()))
    return pairs.withColumns({c: F.round(c, 6) + F.lit(0.0) for c in features.FEATURES})


@_query("SELECT k, count(*) AS n_pairs FROM (VALUES (5), (20), (1000000)) c(k) JOIN " + _CUT + " n ON NOT n.is_match AND n.nth <= c.k WHERE EXISTS (SELECT 1 FROM " + _CUT + " p WHERE p.query_id = n.query_id AND p.is_match) GROUP BY k")
def cut_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Training pairs by the size of the cut."""
    s = _Steps(spark, sf_dir)
    rows, out = s.stored_features(), None
    for k in (5, 20, 1_000_000):
        part = ranking.ranking_pairs(ranking.cut_training(rows, s.v_truth(), k)).agg(F.count(F.lit(1)).alias("n_pairs")).withColumn("k", F.lit(k))
        out = part if out is None else out.unionByName(part)
    return out


@_query("SELECT query_id, account_id, name_type::INT AS name_type, indegree, score, rank::INT AS rank FROM ranked")
def rank_scores_frozen(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _Steps(spark, sf_dir).frozen()


@_query(f"SELECT split, {_METRICS} FROM (SELECT t.split, r.rank FROM truth t LEFT JOIN ranked r ON r.query_id = t.query_id AND r.account_id = t.account_id WHERE t.account_id IS NOT NULL) GROUP BY split")
def ranking_metrics_frozen(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _Steps(spark, sf_dir)
    ranked = s.frozen()
    both = ranked.select("query_id", "account_id", "rank", F.explode(F.array(F.lit("E"), F.lit("V"))).alias("split"))
    return _rounded(evaluation.ranking_metrics(both, s.w.truth, by=["split"]), *_MEASURES)


@_query()
def rank_learned(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _Steps(spark, sf_dir)
    return ranking.rank_learned(s.stored_features(), s.v_truth())[0]


@_query()
def table5(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Strongest baseline and learned ranker (with and without the training cut), trained and tested on the two truth sets both ways."""
    s = _Steps(spark, sf_dir)
    rows = s.stored_features()
    classes, out = s.classes(rows), None
    ways = {"V_to_E": (s.v_truth(), s.e_truth()), "E_to_V": (s.e_truth(), s.v_truth())}
    base = ranking.rank_of_match(classes.where(F.col("name_type") <= 1), ["indegree"])
    for name, (train, test) in ways.items():
        cut, uncut = ranking.fit_ranker(ranking.ranking_pairs(ranking.cut_training(rows, train))), ranking.fit_ranker(ranking.class_pairs(classes, train), weight="n")
        learned = ((method, ranking.rank_of_match(ranking.scored(classes, m.weights))) for method, m in (("learned", cut), ("learned_uncut", uncut)))
        for method, ranked in (("all_pop", base), *learned):
            part = evaluation.ranking_metrics(ranked, test).withColumns({"direction": F.lit(name), "method": F.lit(method)})
            out = part if out is None else out.unionByName(part)
    return out.withColumn("gap_to_ceiling", F.col("r_at_all") - F.col("r_at_5"))


@_query()
def feature_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Text only, text and popularity, all features: learned on V, tested on E, each with the full and the unthinned follow graph."""
    out, first = None, None
    for thin in (True, False):
        s = _Steps(spark, sf_dir, thin=thin)
        if first:  # thinning is about follows alone
            s.share(first)
        first = first or s
        rows = s.stored_features()
        classes, cut = s.classes(rows), ranking.ranking_pairs(ranking.cut_training(rows, s.v_truth())).checkpoint()
        for name, columns in (("text", features.FEATURES[:7]), ("text_popularity", features.FEATURES[:7] + features.FEATURES[11:]), ("all", features.FEATURES)):
            ranked = ranking.rank_of_match(ranking.scored(classes, ranking.fit_ranker(cut, columns=columns).weights))
            part = evaluation.ranking_metrics(ranked, s.e_truth()).withColumns({"features": F.lit(name), "thinned": F.lit(thin)})
            out = part if out is None else out.unionByName(part)
    return out


@_query()
def c_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Training error and norm by the permitted error."""
    s = _Steps(spark, sf_dir)
    rows = s.stored_features()
    models = ranking.sweep_c(rows, s.v_truth(), [0.01, 0.1, 1.0, 10.0])
    pairs, out = ranking.ranking_pairs(ranking.cut_training(rows, s.v_truth())), None
    for c, m in models:
        margin = sum((F.lit(w) * F.col(k) for k, w in m.weights.items()), F.lit(0.0))
        part = pairs.agg(F.sum(F.greatest(F.lit(0.0), 1 - margin)).alias("slack"), F.count_if(margin <= 0).alias("misordered")).withColumns({"c": F.lit(c), "norm": F.lit(sum(w * w for w in m.weights.values()) ** 0.5)})
        out = part if out is None else out.unionByName(part)
    return out


@_query("""SELECT CASE WHEN t.split = 'V' THEN 'V' ELSE 'E_n' END AS part, count(*) AS n, round(avg(p.indegree), 6) AS mean_followers FROM truth t JOIN popularity p ON p.account_id = t.account_id GROUP BY 1""")
def celebrity_bias(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _Steps(spark, sf_dir)
    known = s.w.truth.where(F.col("account_id").isNotNull()).join(s.popularity(), "account_id")
    return known.groupBy(F.when(F.col("split") == "V", "V").otherwise("E_n").alias("part")).agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("indegree"), 6).alias("mean_followers"))


# --- confidence


@_query("""SELECT query_id, top_account_id, type_e, type_a, type_s, top1, round(mean_score, 6) AS mean_score, round(sd_score, 6) AS sd_score, round(gap, 6) AS gap,
    round(CASE WHEN sd_score > 1e-9 THEN gap / sd_score ELSE 0 END, 6) AS eccentricity FROM confidence""")
def confidence_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(_Steps(spark, sf_dir).confidence(), "mean_score", "sd_score", "gap", "eccentricity")


@_query("SELECT query_id, top_account_id AS account_id, top1 AS confidence, true AS returned FROM confidence")
def decide_always(spark: SparkSession, sf_dir: str) -> DataFrame:
    return conf.decide_always(_Steps(spark, sf_dir).confidence())


_FOLD_ROWS = "(SELECT f.query_id, f.account_id AS true_id, f.fold, c.top_account_id, c.top1, coalesce(c.top_account_id = f.account_id, false) AS is_right FROM folds f LEFT JOIN confidence c USING (query_id))"
_THETAS = f"""(SELECT test_fold, theta FROM (SELECT test_fold, theta, row_number() OVER (PARTITION BY test_fold ORDER BY f1 DESC, theta DESC) AS nth FROM (
    SELECT g.test_fold, h.theta, round(2.0::DOUBLE * count(*) FILTER (r.top1 > h.theta AND r.is_right) / (count(*) FILTER (r.top1 > h.theta) + count(*) FILTER (r.true_id IS NOT NULL)), 12) AS f1
    FROM range(5) g(test_fold) JOIN (SELECT DISTINCT fold, top1 AS theta FROM {_FOLD_ROWS} WHERE top1 IS NOT NULL UNION SELECT f.i, (SELECT min(top1) - 1 FROM {_FOLD_ROWS} x WHERE x.fold <> (f.i + 1) % 5) FROM range(5) f(i)) h
        ON h.fold <> g.test_fold JOIN {_FOLD_ROWS} r ON r.fold <> g.test_fold GROUP BY g.test_fold, h.theta)) WHERE nth = 1)"""


@_query(f"SELECT test_fold::INT AS test_fold, round(theta, 6) AS theta FROM {_THETAS}")
def threshold_by_fold(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The relevance threshold of best F1 on the other folds, for each fold."""
    return _rounded(evaluation.thresholds_by_fold(_Steps(spark, sf_dir).fold_rows()), "theta").select("test_fold", "theta")


@_query(f"SELECT r.query_id, CASE WHEN r.top1 > t.theta THEN r.top_account_id END AS account_id, coalesce(r.top1 > t.theta, false) AS returned, r.fold::INT AS fold FROM {_FOLD_ROWS} r JOIN {_THETAS} t ON t.test_fold = r.fold")
def decide_relevance(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _Steps(spark, sf_dir).fold_rows()
    theta = evaluation.thresholds_by_fold(rows).select(F.col("test_fold").alias("fold"), "theta")
    back = F.coalesce(F.col("top1") > F.col("theta"), F.lit(False))
    return rows.join(F.broadcast(theta), "fold").select("query_id", F.when(back, F.col("top_account_id")).alias("account_id"), back.alias("returned"), "fold")


@_query(f"SELECT round(min(theta), 6) AS least, round(max(theta), 6) AS most, round(stddev_pop(theta), 6) AS sd, count(DISTINCT theta) AS n_distinct FROM {_THETAS}")
def threshold_spread_fig3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(evaluation.threshold_spread(evaluation.thresholds_by_fold(_Steps(spark, sf_dir).fold_rows())), "least", "most", "sd")


@_query(f"""SELECT round(avg(f1), 6) AS f1, round(avg(p), 6) AS precision, round(avg(r), 6) AS recall, round(avg(a), 6) AS accuracy FROM (
    SELECT fold, 2.0::DOUBLE * count(*) FILTER (is_right) / (count(top_account_id) + count(true_id)) AS f1, count(*) FILTER (is_right) / count(top_account_id) AS p,
    count(*) FILTER (is_right) / count(true_id) AS r, count(*) FILTER (is_right OR (top_account_id IS NULL AND true_id IS NULL)) / count(*) AS a FROM {_FOLD_ROWS} GROUP BY fold)""")
def decision_metrics_always(spark: SparkSession, sf_dir: str) -> DataFrame:
    """No confidence scoring, mean over folds."""
    s = _Steps(spark, sf_dir)
    folds = evaluation.assign_folds(s.e_truth())
    by_fold = evaluation.decision_metrics(conf.decide_always(s.confidence()), folds, ["fold"])
    return by_fold.agg(*(F.round(F.avg(c), 6).alias(c) for c in ("f1", "precision", "recall", "accuracy")))


def _learned_features(s: _Steps, cuts: tuple[int | None, ...] = (20,)) -> list[DataFrame]:
    """The confidence features behind the ranker trained on V, for each size of the training cut."""
    rows, found = s.stored_features(), []
    classes = s.classes(rows)
    for k in cuts:
        pairs = ranking.class_pairs(classes, s.v_truth()) if k is None else ranking.ranking_pairs(ranking.cut_training(rows, s.v_truth(), k))
        model = ranking.fit_ranker(pairs, weight="n" if k is None else None)
        found.append(conf.confidence_of_classes(ranking.scored(classes, model.weights)).checkpoint())
    return found


@_query()
def decide_learned(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ranked and decided with learned models: the ranker fitted on V, the decider on E."""
    s = _Steps(spark, sf_dir)
    (found,), truth = _learned_features(s), s.e_truth()
    return conf.decide(found, conf.fit_confidence(found, truth).column(), 0.0)


@_query()
def threshold_spread_learned(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The spread of the tuned thresholds over the folds, on scores of the learned ranker."""
    s = _Steps(spark, sf_dir)
    (found,), truth = _learned_features(s), s.e_truth()
    rows = evaluation.top_rows(found, evaluation.assign_folds(truth)).checkpoint()
    return evaluation.threshold_spread(evaluation.thresholds_by_fold(rows))


@_query()
def table6(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The four decision schemes, means over five folds, behind the ranker trained with and without the cut."""
    s, out = _Steps(spark, sf_dir), None
    for cut, found in zip(("top_20", "none"), _learned_features(s, (20, None)), strict=True):
        part = evaluation.cross_validate(spark, found, s.e_truth()).withColumn("training_cut", F.lit(cut))
        out = part if out is None else out.unionByName(part)
    return out


@_query("""SELECT "case", count(*) AS n, round(count(*) / sum(count(*)) OVER (), 6) AS share FROM (
    SELECT CASE WHEN t.account_id IS NULL THEN 'no_account' WHEN x.account_id IS NULL THEN 'other_name' WHEN x.account_id = t.account_id THEN 'right' ELSE 'wrong' END AS "case"
    FROM truth t LEFT JOIN (SELECT query_id, min(account_id) AS account_id FROM typed WHERE name_type = 0 GROUP BY query_id) x USING (query_id)) GROUP BY "case" """)
def failure_breakdown_f1(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _Steps(spark, sf_dir)
    exact = candidates.select_exact(s.w.queries, s.w.accounts)
    return _rounded(evaluation.failure_breakdown(ranking.naive_full_name(exact), s.w.truth), "share")


# --- text and event worlds


@_query()
def doc_cooccurrence(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All terms and all edges: tens of millions of rows on small tables, so a test holds it against brute force instead of SQL."""
    return graphs.build_cooccurrence(text_world.document_terms(load_table(spark, sf_dir, "documents", ["doc_id", "text"])), plan="blocks")


@_query(r"""SELECT page_id, regexp_extract(regexp_extract(url, '^[a-z]+://([^/?#]*)', 1), '^(?:(?:m|www|blog)\.)?([^.]*)', 1) AS handle,
    trim(replace(regexp_extract(html, '<title>([^<]*)</title>', 1), '&amp;', '&')) AS display_name,
    len(list_distinct(regexp_extract_all(regexp_extract(html, '(?s)<nav>(.*?)</nav>', 1), 'href="/([^"]*)"', 1)))::INT AS n_following, url LIKE 'https://%' AS verified FROM pages""", world=False)
def page_accounts(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = graphs.extract_accounts(load_table(spark, sf_dir, "pages"))
    return found.select("page_id", "handle", "display_name", F.size("following").alias("n_following"), "verified")


@_query(r"""WITH p AS (SELECT page_id, trim(replace(regexp_extract(html, '<title>([^<]*)</title>', 1), '&amp;', '&')) AS title FROM pages)
    SELECT page_id, doc_id FROM p JOIN documents d ON starts_with(d.text, title) WHERE length(title) > 0""", world=False)
def page_truth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whole titles of any length."""
    found = graphs.extract_accounts(load_table(spark, sf_dir, "pages"))
    return text_world.page_titles_in_documents(found, load_table(spark, sf_dir, "documents", ["doc_id", "text"]))


_FEED = "(SELECT event_id, ts, user_id AS src, json_extract_string(props, '$.k')::BIGINT AS dst, CASE event_type WHEN 'error' THEN 'unfollow' WHEN 'signup' THEN 'signup' ELSE 'follow' END AS op FROM events)"
_STATE = f"(SELECT src, dst FROM (SELECT src, dst, op, row_number() OVER (PARTITION BY src, dst ORDER BY ts DESC, event_id DESC) AS nth FROM {_FEED} WHERE op <> 'signup') WHERE nth = 1 AND op = 'follow')"


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load_table(spark, sf_dir, "events")


@_query(f"SELECT src, dst FROM {_STATE}", world=False)
def event_follow_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    return text_world.follow_state(text_world.follow_feed(_events(spark, sf_dir)))


@_query(f"SELECT dst AS account_id, count(*) AS indegree FROM {_STATE} GROUP BY dst", world=False)
def stream_popularity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The live in-degrees, from a stream run over the whole feed."""
    return follow.stream_popularity(follow.stream_events(spark, sf_dir), f"{_checkpoints(spark)}/stream-{uuid.uuid4().hex}")


@_query("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2", world=False)
def event_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return follow.windowed_counts(_events(spark, sf_dir)).select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "n")


@_query(f"""WITH f AS (SELECT DISTINCT date_trunc('hour', ts) AS h, src, dst FROM {_FEED}) SELECT x.src AS a, y.src AS b, count(*) AS n FROM f x JOIN f y ON x.h = y.h AND x.dst = y.dst AND x.src < y.src GROUP BY 1, 2""", world=False)
def event_cooccurrence(spark: SparkSession, sf_dir: str) -> DataFrame:
    return follow.window_cooccurrence(_events(spark, sf_dir)).groupBy("a", "b").agg(F.count(F.lit(1)).alias("n"))


@_query(f"""SELECT x.src AS u, x.dst AS v, x.event_id AS e1, y.event_id AS e2 FROM {_FEED} x JOIN {_FEED} y ON x.src = y.dst AND x.dst = y.src AND y.ts > x.ts AND y.ts <= x.ts + INTERVAL 1 DAY
    WHERE x.op = 'follow' AND y.op = 'follow' AND x.src <> x.dst""", world=False)
def event_follow_backs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return follow.follow_backs(_events(spark, sf_dir))


@_query("""SELECT user_id, count(*) AS n_sessions, max(n) AS longest FROM (SELECT user_id, s, count(*) AS n FROM (SELECT user_id, sum(is_new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s
    FROM (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) > INTERVAL 6 HOUR THEN 1 WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) IS NULL THEN 1 ELSE 0 END AS is_new FROM events)) GROUP BY 1, 2) GROUP BY user_id""", world=False)
def event_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = relational.sessions(_events(spark, sf_dir), "user_id", "ts", 6 * 3600)
    return own.groupBy("user_id").agg(F.count(F.lit(1)).alias("n_sessions"), F.max("n").alias("longest"))


@_query("""SELECT p.event_id, (SELECT max_by(v.value, v.ts) FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts <= p.ts) AS asof_value FROM events p WHERE p.event_type = 'purchase'""", world=False)
def asof_last_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _events(spark, sf_dir)
    bought, seen = e.where(F.col("event_type") == "purchase").select("event_id", "user_id", "ts"), e.where(F.col("event_type") == "view").select("user_id", "ts", "value")
    return relational.asof_join(bought, seen, "user_id", "ts", "value").select("event_id", "asof_value")


@_query("SELECT c.event_id AS click_id, p.event_id AS purchase_id FROM events c JOIN events p ON c.user_id = p.user_id AND p.ts > c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR WHERE c.event_type = 'click' AND p.event_type = 'purchase'", world=False)
def interval_click_purchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _events(spark, sf_dir)
    x = e.where(F.col("event_type") == "click").select("user_id", F.col("event_id").alias("click_id"), F.col("ts").alias("t1"))
    y = e.where(F.col("event_type") == "purchase").select("user_id", F.col("event_id").alias("purchase_id"), F.col("ts").alias("t2"))
    return relational.interval_join(x, y, "user_id", "t1", "t2", 3600).select("click_id", "purchase_id")


# --- relational helpers


@_query("""SELECT verified, is_authentic, count(*) AS n, sum(indegree)::BIGINT AS followers, grouping(verified, is_authentic)::BIGINT AS level FROM accounts JOIN popularity USING (account_id) GROUP BY CUBE (verified, is_authentic)""")
def cube_popularity(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _Steps(spark, sf_dir)
    rows = s.w.accounts.join(s.popularity(), "account_id")
    return relational.rollup_measures(rows, ["verified", "is_authentic"], {"n": F.count(F.lit(1)), "followers": F.sum("indegree")}, "cube")


@_query("SELECT account_id, indegree FROM popularity ORDER BY indegree DESC, account_id LIMIT 20")
def top_accounts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.top_k(_Steps(spark, sf_dir).popularity(), [], [F.desc("indegree"), F.asc("account_id")], 20)


@_query("SELECT query_id, account_id FROM typed WHERE name_type <= 2 EXCEPT SELECT query_id, account_id FROM typed WHERE name_type <= 1")
def kinds_difference(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = _Steps(spark, sf_dir).pairs()
    return pairs.select("query_id", "account_id").exceptAll(pairs.where(F.col("name_type") <= 1).select("query_id", "account_id"))


@_query("SELECT b.bound, count(p.account_id) AS n FROM (SELECT 5 * range AS bound FROM range(20)) b LEFT JOIN popularity p ON p.indegree > b.bound GROUP BY b.bound")
def popularity_above(spark: SparkSession, sf_dir: str) -> DataFrame:
    grid = spark.range(20).select((F.col("id") * 5).alias("bound"))
    return relational.range_join(_Steps(spark, sf_dir).popularity(), "indegree", grid, "bound")


@_query("SELECT event_id, user_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 6 PRECEDING AND CURRENT ROW), 4) AS moving_value FROM events", world=False)
def moving_value(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = relational.moving_sum(_events(spark, sf_dir).select("event_id", "user_id", "value"), "user_id", "event_id", "value", 7)
    return rows.select("event_id", "user_id", F.round("moving_value", 4).alias("moving_value"))


@_query("SELECT f.src, count(*) AS n, sum(p.indegree)::BIGINT AS reach FROM follows f JOIN popularity p ON p.account_id = f.dst GROUP BY f.src")
def salted_reach(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Followers of the accounts that an account follows; hub accounts are salted."""
    s = _Steps(spark, sf_dir)
    edges = s.w.follows.withColumnRenamed("dst", "account_id")
    return relational.salted_join(edges, s.popularity(), "account_id", 8).groupBy("src").agg(F.count(F.lit(1)).alias("n"), F.sum("indegree").alias("reach"))


@_query("SELECT event_id, user_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW), 4) AS recent_value FROM events", world=False)
def recent_value(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A frame by range of time."""
    rows = relational.sum_within(_events(spark, sf_dir).select("event_id", "user_id", "ts", "value"), "user_id", "ts", "value", 86_400)
    return rows.select("event_id", "user_id", F.round("recent_value", 4).alias("recent_value"))


@_query("SELECT query_id, account_id FROM kept_corpus INTERSECT SELECT query_id, account_id FROM typed WHERE name_type <= 1")
def kinds_common(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _Steps(spark, sf_dir)
    return relational.common_rows(s.kept().select("query_id", "account_id"), s.pairs().where(F.col("name_type") <= 1).select("query_id", "account_id"))


@_query("SELECT f.src, f.dst, p.indegree FROM follows f JOIN popularity p ON p.account_id = f.dst")
def followed_popularity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hash tables of the accounts' partitions instead of two sorts."""
    s = _Steps(spark, sf_dir)
    return relational.hashed_join(s.w.follows, s.popularity().withColumnRenamed("account_id", "dst"), ["dst"]).select("src", "dst", "indegree")


@_query(f"""SELECT k, max(recall) FILTER (method = 'exact_pop') AS exact_pop, max(recall) FILTER (method = 'all_pop') AS all_pop, max(recall) FILTER (method = 'some_pop') AS some_pop
    FROM (SELECT method, k, recall FROM (SELECT method, {_METRICS} FROM {_RANKS} WHERE split = 'E' GROUP BY method)
    UNPIVOT (recall FOR k IN (r_at_1 AS '1', r_at_5 AS '5', r_at_10 AS '10', r_at_20 AS '20', r_at_all AS 'all'))) GROUP BY k""")
def recall_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The table the other way round: a row for each k, a column for each method."""
    return recall_long(spark, sf_dir).groupBy("k").pivot("method", ["exact_pop", "all_pop", "some_pop"]).agg(F.max("recall"))


FLAGSHIP = "recall_at_k_t4"
