"""Queries that once did less than the whole job, against brute force on small tables."""

import itertools
import re
from collections import Counter

import numpy as np
import pytest

from identity_link.operators import candidates, cooccurrence, features, graphs, ranking
from identity_link.operators import confidence as conf
from identity_link.plans import evaluation, queries

SF = "/root/testdata/sf0.001"


def table(spark, folder, name, rows, schema):
    spark.createDataFrame(rows, schema).write.parquet(f"{folder}/{name}.parquet")


def test_doc_cooccurrence_keeps_frequent_and_rare_terms(spark, tmp_path):
    docs = [(i, f"Commons everywhere rareword{'abcdefghij'[i % 10]}x short") for i in range(40)] + [(40, "solitary hermits"), (41, None), (42, "")]
    table(spark, tmp_path, "documents", docs, "doc_id long, text string")
    expected = Counter()
    for _, text in docs:
        expected.update(itertools.combinations(sorted(set(re.findall(r"[^\W\d_]{7,}", (text or "").lower()))), 2))
    assert expected["commons", "everywhere"] == 40
    assert expected["hermits", "solitary"] == 1
    got = {(r["a"], r["b"]): r["weight"] for r in queries.doc_cooccurrence(spark, str(tmp_path)).collect()}
    assert got == expected


def test_doc_cooccurrence_keeps_terms_of_any_length(spark, tmp_path):
    """a term is any run of letters; once those under seven letters were left out."""
    docs = [(1, "A cat and a dog"), (2, "The CAT, the été and 7 dogs"), (3, "solitary"), (4, "extraordinary a cat"), (5, None)]
    table(spark, tmp_path, "documents", docs, "doc_id long, text string")
    expected = Counter()
    for _, text in docs:
        expected.update(itertools.combinations(sorted(set(re.findall(r"[^\W\d_]+", (text or "").lower()))), 2))
    assert expected["a", "cat"] == expected["and", "cat"] == 2
    got = {(r["a"], r["b"]): r["weight"] for r in queries.doc_cooccurrence(spark, str(tmp_path)).collect()}
    assert got == expected


@pytest.mark.parametrize("pages", ["long", "string"])
@pytest.mark.parametrize("entities", ["long", "string"])
def test_cooccurrence_by_blocks_equals_that_by_pairs(spark, monkeypatch, pages, entities):
    """blocks of entities meet in pairs; null and repeated mentions, pages of any sign and names of any script."""
    monkeypatch.setattr(cooccurrence, "LEAST_MENTIONS", 40)
    names = ["common", "b\uff5e", "b\U0001f600", "\xe9t\xe9", ""] + [f"t{i}" for i in range(45)]
    rows = [(p, e) for p in range(-20, 20) for e in range(50) if e < 2 or (p * e) % 7 == 1] + [(-1, 0), (None, 3), (5, None), (99, 4)]
    rows = [(None if p is None else str(p) if pages == "string" else p, None if e is None else names[e] if entities == "string" else e - 25) for p, e in rows]
    mentions = spark.createDataFrame(rows, f"page_id {pages}, entity_id {entities}").repartition(3)
    want = Counter()
    for _, own in itertools.groupby(sorted({r for r in rows if None not in r}), key=lambda r: r[0]):
        want.update(itertools.combinations(sorted(e for _, e in own), 2))
    got = graphs.build_cooccurrence(mentions, plan="blocks")
    assert got.rdd.getNumPartitions() > 16
    assert sorted(map(tuple, got.collect())) == sorted((a, b, n) for (a, b), n in want.items()) == sorted(map(tuple, graphs.build_cooccurrence(mentions).collect()))
    options = {"min_weight": 3, "max_page_size": 9}
    assert sorted(map(tuple, graphs.build_cooccurrence(mentions, **options, plan="blocks").collect())) == sorted(map(tuple, graphs.build_cooccurrence(mentions, **options).collect()))
    assert graphs.build_cooccurrence(mentions.where("page_id IS NULL"), plan="blocks").count() == 0


@pytest.mark.parametrize("dense", [0, 8, 10**9])
@pytest.mark.parametrize("batch", [1, 7, 1 << 18])
def test_pairs_are_counted_alike_in_arrays_and_by_sorting(monkeypatch, dense, batch):
    monkeypatch.setattr(cooccurrence, "DENSE", dense)
    monkeypatch.setattr(cooccurrence, "BATCH", batch)
    left, right = ({p: [e for e in range(n) if e == 0 or (p * 5 + e * e) % m == 0] for p in pages} for n, m, pages in ((9, 3, range(-4, 12)), (14, 4, range(2, 17))))
    by_entity = sorted((e, p) for p, own in left.items() for e in own)
    pages = np.array(sorted(left))
    got = cooccurrence._counted(pages, np.bincount([e for e, _ in by_entity]), np.searchsorted(pages, [p for _, p in by_entity]), np.array(sorted(right)), np.array([len(right[p]) for p in sorted(right)]), np.array([e for p in sorted(right) for e in right[p]]), 14)
    want = Counter((a, b) for p in left.keys() & right.keys() for a in left[p] for b in right[p])
    assert sorted((int(a), int(b), int(n)) for part in got for a, b, n in zip(*part, strict=True)) == sorted((a, b, n) for (a, b), n in want.items())


def test_doc_cooccurrence_shuffles_no_pairs(spark):
    """what follows the stored mentions has no exchange, so the disk holds no pairs."""
    plan = queries.doc_cooccurrence(spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" in plan
    assert "Exchange" not in plan


def test_page_truth_compares_whole_titles_of_any_length(spark, tmp_path):
    head = "thirty characters of one title"
    titles = [head + " ends here", head, "short title", "é", "", "no such", head + " ends elsewhere"]
    pages = [(i, "https://a.example/", f"<title>{t}</title>") for i, t in enumerate(titles)] + [(7, None, None)]
    texts = [head + " ends here and goes on", head + " ends", head, "short title", "short titles", "short", "été", "", None]
    table(spark, tmp_path, "pages", pages, "page_id long, url string, html string")
    table(spark, tmp_path, "documents", list(enumerate(texts)), "doc_id long, text string")
    expected = sorted((i, j) for i, t in enumerate(titles) for j, x in enumerate(texts) if t and x and x.startswith(t))
    assert len(head) == 30
    assert sorted(map(tuple, queries.page_truth(spark, str(tmp_path)).collect())) == expected


def test_link_relation_keeps_every_supplier_and_part(spark, tmp_path):
    links = [(1, 1), (1, 1), (26, 1), (1, 26), (51, 76), (None, 3), (3, None)]
    table(spark, tmp_path, "lineitem", links, "l_suppkey long, l_partkey long")
    expected = Counter((min(2 * s, 2 * p + 1), max(2 * s, 2 * p + 1)) for s, p in links if s and p)
    assert {(r["a"], r["b"]): r["weight"] for r in queries.link_relation(spark, str(tmp_path)).collect()} == expected


def test_neighbour_contrast_averages_candidates_of_all_kinds(spark):
    s = queries._Steps(spark, SF)
    truth = {r["query_id"]: r["account_id"] for r in s.e_truth().collect() if r["account_id"] is not None}
    pairs = [(r["query_id"], r["account_id"]) for r in s.kept().collect() if r["query_id"] in truth]
    counts = {(r["query_id"], r["account_id"]): r for r in queries.relation_features(spark, SF).collect()}
    got = {r["is_match"]: r for r in queries.neighbour_contrast_t2(spark, SF).collect()}
    for is_match in (True, False):
        own = [p for p in pairs if (truth[p[0]] == p[1]) == is_match]
        assert got[is_match]["pairs"] == len(own)
        for c in ("uni_all", "uni_some", "bi_all", "bi_some"):
            assert got[is_match][c] == pytest.approx(sum(counts[p][c] for p in own if p in counts) / len(own), abs=1e-6)


def test_support_plan_counts_all_kinds_as_the_profile_plan_does(spark):
    by = [sorted(map(tuple, q(spark, SF).collect())) for q in (queries.relation_features_by_profile, queries.relation_features_by_support, queries.relation_features)]
    assert by[0] == by[1] == by[2]
    assert by[0]


def test_relations_keep_namesakes_together(spark):
    """Names, not accounts, are paired and gathered: a hundred accounts of one name make no more pairs than one (F3)."""
    accounts = spark.createDataFrame([(i, "red bolt" if i < 100 else f"red bolt{i}") for i in range(104)], "account_id long, display_name string")
    queries_ = spark.createDataFrame([(0, "red bolt"), (130, "bolt"), (-7, "blue ring")], "query_id long, name string")
    found = candidates.select_names(queries_, accounts)
    assert found.pairs.count() == 10
    assert sorted(map(tuple, found.rows().collect())) == sorted(map(tuple, candidates.select_all_kinds(queries_, accounts, "nested_loop").collect()))
    web = spark.createDataFrame([(0, 130), (130, 0), (-7, 0), (-7, 130), (0, -7)], "entity_id long, neighbour_id long")
    follows = spark.createDataFrame([(i, (i * 7 + 3) % 104) for i in range(104)] + [(3, 0), (101, 102), (102, 101)], "src long, dst long")
    directed, cands = graphs.classify_direction(follows.where("src <> dst").distinct(), "out"), found.rows().unionByName(spark.createDataFrame([(-7, 5, 2), (-7, 101, 2)], "query_id long, account_id long, name_type int"))
    got = [sorted(map(tuple, features.relation_counts(cands, web, directed, pairs, plan, salted).collect())) for pairs in (found, found.rows()) for plan in ("profile", "support") for salted in (False, True)]
    assert got[0]
    assert all(x == got[0] for x in got)


def _alike_rows(spark):
    """(query_id, account_id, name_type, indegree, a, b) with many equal candidates, and a truth whose ties go by ids."""
    rows = [(q, i, i % 3, i % 4, float(i % 2), float(i * q % 3)) for q in range(1, 7) for i in range(q, 60 + q)] + [(7, 1, 0, 1, 1.0, 0.0), (8, 1, 0, 1, 1.0, 0.0), (8, 2, 0, 1, 1.0, 0.0)]
    rows_ = spark.createDataFrame(rows, "query_id long, account_id long, name_type int, indegree long, a double, b double")
    truth = spark.createDataFrame([(q, 9 * q) for q in range(1, 7)] + [(7, None), (8, 2)], "query_id long, account_id long")
    return rows_, truth


def test_classes_of_equal_candidates_rank_and_train_as_single_ones(spark):
    """equal candidates are one row with their number, at any size of the groups."""
    rows, truth = _alike_rows(spark)
    classes = ranking.alike(rows, truth, ["a", "b"])
    assert classes.count() < rows.count() / 2
    weights = {"a": 0.5, "b": -0.25}
    single = evaluation.ranks_of_truth(ranking.score(rows, weights), truth)
    assert sorted(map(tuple, evaluation.ranks_of_truth(ranking.rank_of_match(ranking.scored(classes, weights)), truth).collect())) == sorted(map(tuple, single.collect()))
    pop = rows.select("account_id", "indegree", "query_id", "name_type")
    base = ranking.rank_by_popularity(pop.drop("indegree"), rows.where("query_id = 8").select("account_id", "indegree"), 1).where("query_id = 8")
    got = ranking.rank_of_match(classes.where("name_type <= 1"), ["indegree"])
    assert got.where("query_id = 8").first()["rank"] == base.where("account_id = 2").first()["rank"] == 2
    pairs = ranking.ranking_pairs(ranking.cut_training(rows, truth, None), ["a", "b"])
    one, many = ranking.fit_ranker(pairs, 1.0, "dual", ["a", "b"]).weights, ranking.class_pairs(classes, truth, ["a", "b"])
    for most in (1000, 2):
        assert ranking.fit_ranker(many, 1.0, columns=["a", "b"], most_collected=most, weight="n").weights == pytest.approx(one, abs=2e-2)
    assert pairs.count() == sum(r["n"] for r in many.collect())


def test_training_cut_keeps_the_true_one_beside_the_top(spark):
    rows, truth = _alike_rows(spark)
    cut = {(r["query_id"], r["account_id"]) for r in ranking.cut_training(rows, truth, 3).collect()}
    data, known = rows.collect(), {r["query_id"]: r["account_id"] for r in truth.collect() if r["account_id"]}
    tops = {(q, r["account_id"]) for q in known for r in sorted((r for r in data if r["query_id"] == q), key=lambda r: (-r["indegree"], r["account_id"]))[:3]}
    assert cut == tops | set(known.items())


def test_confidence_of_classes_equals_that_of_single_candidates(spark):
    """the score distribution is read off numbers of equal candidates."""
    rows, truth = _alike_rows(spark)
    weights = {"a": 0.5, "b": -0.25}
    want = {r["query_id"]: r for r in conf.confidence_features(ranking.score(rows, weights)).collect()}
    got = {r["query_id"]: r for r in conf.confidence_of_classes(ranking.scored(ranking.alike(rows, truth, ["a", "b"]), weights)).collect()}
    assert got.keys() == want.keys()
    for q, r in want.items():
        assert got[q]["top_account_id"] == r["top_account_id"]
        assert [got[q][c] for c in conf.CONFIDENCE] == pytest.approx([r[c] for c in conf.CONFIDENCE], abs=1e-9)


def test_ablation_shares_all_but_the_follows(spark):
    """the world without thinning differs in its follows alone, so names and their pairs are made once."""
    first, second = queries._Steps(spark, SF, thin=True), queries._Steps(spark, SF, thin=False)
    kept = first.kept()
    second.share(first)
    assert second.kept() is kept
    assert second.w.accounts is first.w.accounts
    assert first.w.follows.count() < second.w.follows.count()
