"""Worked examples, invariants and exact baselines of the engine."""

import datetime
import itertools
import random
import time

import numpy as np
import pytest
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from identity_link.functions import names
from identity_link.functions import sql as sqlfuncs
from identity_link.operators import candidates, features, graphs, ranking, relational
from identity_link.operators import confidence as conf
from identity_link.plans import evaluation, explain, pipeline, queries
from identity_link.sources import tables, text_world
from identity_link.streaming import follow, live

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


@pytest.mark.parametrize(
    ("query", "name", "kind"),
    [
        ("ada stone", "Ada Stone", 0),
        ("ada stone", "Stone, Ada", 1),
        ("ada stone", "adastone77", 1),
        ("ada stone", "astone", 2),
        ("ada stone", "ada", 2),
        ("ada stone", "quartz9", 3),
        ("small ring small", "ringsmall", 1),
        ("a+b", "xa+by", 1),
        ("josé", "JOSÉ", 0),
        ("", "x", 3),
        ("ada", None, 3),
    ],
)
def test_containment_types(spark, query, name, kind):
    df = spark.createDataFrame([(query, name)], "q string, n string")
    q, n = names.normalise(F.col("q")), names.normalise(F.col("n"))
    assert df.select(names.containment_type(q, names.word_set(q), n)).first()[0] == kind


def test_id_types(spark):
    df = spark.createDataFrame([("ada stone", "adastone")], "q string, h string")
    q = names.normalise(F.col("q"))
    got = df.select(names.id_type(q, names.word_set(q), F.col("h")), names.id_type(q, names.word_set(q), F.col("h"), "literal")).first()
    assert tuple(got) == (0, 1)


def test_substring_join_strategies_agree(spark):
    r = random.Random(3)
    alphabet = "ab.é+ "
    texts = ["".join(r.choices(alphabet, k=r.randint(0, 9))) for _ in range(150)] + [None, ""]
    words = ["".join(r.choices(alphabet.strip(), k=r.randint(1, 5))) for _ in range(40)]
    a = spark.createDataFrame(list(enumerate(texts)), "account_id long, text string")
    w = spark.createDataFrame([(x,) for x in words], "word string")
    expected = sorted({(x, i) for x in words for i, t in enumerate(texts) if t and x in t})
    for strategy in ("anchor_gram", "broadcast_vocab", "nested_loop"):
        assert sorted(map(tuple, candidates.substring_join(w, a, strategy).collect())) == expected, strategy


def test_no_cartesian_product_in_default_selection(spark):
    q = spark.createDataFrame([(0, "ada stone")], "query_id long, name string")
    a = spark.createDataFrame([(1, "x", "Ada Stone")], "account_id long, handle string, display_name string")
    ops = explain.operators(candidates.select_all_kinds(q, a))
    assert "CartesianProduct" not in explain.physical(candidates.select_all_kinds(q, a))
    assert "BroadcastNestedLoopJoin" not in ops
    assert not any("Python" in o or "Arrow" in o for o in ops)


def test_filters_and_columns_reach_the_scan(spark):
    df = tables.load_table(spark, SF, "orders", ["o_orderkey", "o_orderstatus"]).where(F.col("o_orderstatus") == "F")
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(o_orderstatus), EqualTo(o_orderstatus,F)]" in plan
    assert "ReadSchema: struct<o_orderkey:bigint,o_orderstatus:string>" in plan


def test_foreign_names_go(spark):
    q = spark.createDataFrame([(0, "ada stone")], "query_id long, name string")
    a = spark.createDataFrame([(1, "h", "ada stone"), (2, "h", "ada brook"), (3, "h", "ada hill")], "account_id long, handle string, display_name string")
    e = spark.createDataFrame([(0, "ada stone"), (7, "ada brook"), (8, "ada hill")], "entity_id long, name string")
    web = graphs.symmetrise(spark.createDataFrame([(0, 7, 2)], "a long, b long, weight long"))
    pairs = candidates.select_all_kinds(q, a)
    keep = lambda scope: sorted(r["account_id"] for r in candidates.exclude_foreign_names(pairs, a, e, web, scope).collect())
    assert keep("none") == [1, 2, 3]
    assert keep("cooccurring") == [1, 3]
    assert keep("corpus") == [1]


def test_directions(spark):
    f = graphs.build_follows(spark.createDataFrame([(1, 2), (2, 1), (1, 3), (4, 1), (1, 1), (1, 2)], "src long, dst long"))
    assert f.count() == 4
    own = lambda mode: {(r["neighbour_id"], r["is_mutual"], r["is_uni"]) for r in graphs.classify_direction(f, mode).where("account_id = 1").collect()}
    assert own("exclusive") == {(2, True, False), (3, False, True), (4, False, True)}
    assert own("out") == {(2, True, True), (3, False, True), (4, False, False)}
    assert own("in") == {(2, True, True), (3, False, False), (4, False, True)}
    assert own("inclusive") == {(2, True, True), (3, False, True), (4, False, True)}


def test_one_web_neighbour_counts_once_and_plans_agree(spark):
    cands = spark.createDataFrame([(0, 10, 0)], "query_id long, account_id long, name_type int")
    web = graphs.symmetrise(spark.createDataFrame([(0, 1, 1), (0, 2, 1)], "a long, b long, weight long"))
    directed = graphs.classify_direction(spark.createDataFrame([(10, 21), (10, 22), (10, 23), (23, 10)], "src long, dst long"))
    types = spark.createDataFrame([(1, 21, 2), (1, 22, 1), (1, 23, 2), (2, 23, 0)], "query_id long, account_id long, name_type int")
    for plan in ("profile", "support"):
        got = features.relation_counts(cands, web, directed, types, plan).first()
        assert (got["uni_all"], got["uni_some"], got["bi_all"], got["bi_some"]) == (1, 1, 1, 2)
    seen = features.neighbour_witnesses(cands, web, directed, types)
    assert {(r["is_mutual"], r["entity_id"], r["neighbour_id"]) for r in seen.collect()} == {(False, 1, 22), (True, 1, 23), (True, 2, 23)}
    once = features.neighbour_witnesses(cands, web, directed, types, mutual_once=True)
    assert {(r["is_mutual"], r["entity_id"], r["neighbour_id"]) for r in once.collect()} == {(False, 1, 22), (True, 2, 23)}


def test_namesakes_get_the_same_kinds(spark):
    q = spark.createDataFrame([(0, "ada stone"), (1, "brook")], "query_id long, name string")
    a = spark.createDataFrame([(5, "x", "Ada Stone"), (3, "x", "ada stone"), (4, "x", "stonewall"), (6, "x", None), (7, "x", ""), (8, "x", "stonewall")], "account_id long, handle string, display_name string")
    assert rows(candidates.select_all_kinds(q, a)) == [(0, 3, 0), (0, 4, 2), (0, 5, 0), (0, 8, 2)]


def test_relation_plan_is_chosen_by_counted_rows(spark):
    cands = spark.createDataFrame([(0, 10, 0)], "query_id long, account_id long, name_type int")
    web = graphs.symmetrise(spark.createDataFrame([(0, 1, 1)], "a long, b long, weight long"))
    directed = graphs.classify_direction(spark.createDataFrame([(10, n) for n in range(20, 60)], "src long, dst long"))
    types = spark.createDataFrame([(1, n, 1) for n in range(20, 60)] + [(2, n, 1) for n in range(20, 60)], "query_id long, account_id long, name_type int")
    adjacent = web.select(F.col("entity_id").alias("query_id"), F.col("neighbour_id").alias("entity_id"))
    matches = types.select(F.col("query_id").alias("entity_id"), F.col("account_id").alias("neighbour_id"), "name_type")
    work = {r["plan"]: (r["made"], r["most"]) for r in features.relation_work(cands, adjacent, directed, matches).collect()}
    assert work == {"profile": (80.0, 2.0), "support": (80.0, 40.0)}
    got = [rows(features.relation_counts(cands, web, directed, types, plan, salted)) for plan in ("auto", "profile", "support") for salted in (False, True)]
    assert all(g == [(0, 10, 1, 1, 0, 0)] for g in got)
    assert rows(features.relation_counts(cands.limit(0), web, directed, types, "auto")) == []


def test_hot_join_equals_the_plain_join(spark):
    left = spark.range(400).select(F.when(F.col("id") < 300, 7).otherwise(F.col("id") % 40).alias("k"), F.col("id").alias("x")).unionByName(spark.createDataFrame([(None, 1)], "k long, x long"))
    right = spark.createDataFrame([(7, 1), (7, 2), (3, 3), (99, 4), (None, 5)], "k long, y long")
    got = relational.hot_join(left, right, "k", 4)
    assert rows(got.select("k", "x", "y")) == rows(left.join(right, "k").select("k", "x", "y"))


def test_sampled_truth_leaves_verified_pairs_out(spark):
    truth = spark.createDataFrame([(0, 9, "V"), (1, 8, "E"), (2, None, "E"), (3, 7, "E"), (4, 6, "E")], "query_id long, account_id long, split string")
    web = graphs.symmetrise(spark.createDataFrame([(0, 1, 1), (1, 2, 1), (2, 3, 1), (0, 4, 1)], "a long, b long, weight long"))
    seeds = spark.createDataFrame([(1,)], "entity_id long")
    assert sorted(map(tuple, graphs.sampled_truth(truth, web, seeds).select("query_id", "account_id", "split", "hops").collect())) == [(2, None, "E", 1), (3, 7, "E", 2), (4, 6, "E", 2)]


def test_ranking_metrics_by_hand(spark):
    truth = spark.createDataFrame([(0, 1), (1, 1), (2, 1), (3, 1), (4, None)], "query_id long, account_id long")
    ranked = spark.createDataFrame([(0, 1, 1), (1, 9, 1), (1, 8, 2), (1, 1, 3), (3, 9, 1), (3, 1, 2), (4, 5, 1)], "query_id long, account_id long, rank int")
    m = evaluation.ranking_metrics(ranked, truth).first()
    assert m["p_at_1"] == 0.25
    assert m["r_at_5"] == m["r_at_all"] == 0.75
    assert m["mrr"] == pytest.approx((1 + 1 / 3 + 0 + 1 / 2) / 4)
    assert m["n"] == 4


def test_decision_metrics_by_hand(spark):
    truth = spark.createDataFrame([(0, 1), (1, 1), (2, None), (3, None)], "query_id long, account_id long")
    got = spark.createDataFrame([(0, 1), (1, 2), (2, 5), (3, None)], "query_id long, account_id long")
    m = evaluation.decision_metrics(got, truth).first()
    assert (m["precision"], m["recall"], m["accuracy"]) == (pytest.approx(1 / 3), 0.5, 0.5)
    assert m["f1"] == pytest.approx(0.4)
    none = evaluation.decision_metrics(got.limit(0), truth.where("account_id IS NULL")).first()
    assert (none["precision"], none["recall"], none["f1"], none["accuracy"]) == (0, 0, 0, 1)


def test_solver_reaches_the_optimum():
    r = np.random.default_rng(1)
    x = r.normal(size=(60, 4)) + 0.3
    w, a = ranking.dual_ascent(x, 0.7)
    assert ranking.duality_gap(w, a, x, 0.7) < 1e-4
    v, b = ranking.smoothed_newton(x, 0.7)
    assert ranking.duality_gap(v, b, x, 0.7) < 1e-4
    assert np.allclose(v, w, atol=1e-3)
    assert ranking.smoothed_newton(np.zeros((0, 3)), 1.0)[0].tolist() == [0, 0, 0]
    toy = np.array([[1.0, 0.2], [2.0, -0.1]])
    w, _ = ranking.dual_ascent(toy, 100.0)
    assert (toy @ w >= 1 - 1e-6).all()
    slack = [np.maximum(0, 1 - x @ ranking.dual_ascent(x, c)[0]).sum() for c in (0.01, 0.1, 1.0, 10.0)]
    assert all(b <= a + 1e-6 for a, b in itertools.pairwise(slack))


def test_distributed_solver_agrees(spark):
    r = np.random.default_rng(2)
    x = r.normal(size=(80, 3)) + [0.8, 0.2, 0.0]
    df = spark.createDataFrame([tuple(map(float, v)) for v in x], "a double, b double, c double")
    exact = ranking.fit_ranker(df, 1.0, "dual", ["a", "b", "c"]).weights
    other = ranking.fit_ranker(df, 1.0, "mllib", ["a", "b", "c"]).weights
    one, two = (ranking.objective(np.array(list(w.values())), x, 1.0) for w in (exact, other))
    assert two <= one * 1.02


def test_confidence_features_of_degenerate_sets(spark):
    s = spark.createDataFrame([(0, 1, 0, 3, 2.0, 1), (1, 1, 2, 3, 2.0, 1), (1, 2, 2, 3, 2.0, 2)], "query_id long, account_id long, name_type int, indegree long, score double, rank int")
    got = {r["query_id"]: r for r in conf.confidence_features(s).collect()}
    assert got[0]["gap"] == got[0]["eccentricity"] == got[0]["sd_score"] == 0
    assert got[1]["eccentricity"] == 0
    assert (got[0]["type_e"], got[1]["type_s"]) == (1, 1)


def test_threshold_is_the_best_of_all(spark):
    r = random.Random(5)
    data = [(i, r.choice([None, round(r.random(), 1)]), r.random() < 0.6, r.random() < 0.7) for i in range(60)]
    data = [(i, v, right and v is not None and full, full) for i, v, right, full in data]
    df = spark.createDataFrame(data, "query_id long, v double, right boolean, nonempty boolean")

    def f1(theta):
        back = [x for x in data if x[1] is not None and x[1] > theta]
        d = len(back) + sum(x[3] for x in data)
        return 2 * sum(x[2] for x in back) / d if d else 0

    values = {x[1] for x in data if x[1] is not None}
    best = max(f1(t) for t in values | {min(values) - 1})
    got = conf.fit_threshold(df, "v").first()
    assert got["f1"] == pytest.approx(best)
    assert f1(got["theta"]) == pytest.approx(best)


def test_folds_partition_evenly(spark):
    t = spark.createDataFrame([(i, i) for i in range(23)], "query_id long, account_id long")
    sizes = [r["count"] for r in evaluation.assign_folds(t).groupBy("fold").count().collect()]
    assert sorted(sizes) == [4, 4, 5, 5, 5]


def test_one_call_pipeline(spark):
    q = spark.createDataFrame([(0, "ada stone"), (1, "zzz yyy")], "query_id long, name string")
    a = spark.createDataFrame([(1, "adastone", "Ada Stone"), (2, "x", "ada hill")], "account_id long, handle string, display_name string")
    e = spark.createDataFrame([(0, "ada stone"), (1, "zzz yyy")], "entity_id long, name string")
    web = graphs.symmetrise(spark.createDataFrame([(0, 1, 2)], "a long, b long, weight long"))
    f = spark.createDataFrame([(2, 1)], "src long, dst long")
    out = pipeline.link_people(q, a, e, web, f, pipeline.Models(dict.fromkeys(features.FEATURES, 1.0), theta=0.5))
    assert rows(out.select("query_id", "account_id", "returned")) == [(0, 1, True), (1, None, False)]


def test_sql_functions(spark):
    sqlfuncs.register_sql_functions(spark)
    sqlfuncs.name_grams_table(spark)
    got = spark.sql("SELECT name_type('Ada Stone', 'stone, ada'), id_type('ada stone', 'adastone'), round(damped(1), 4), eccentricity(3, 1, 0), eccentricity(3, 1, 4)").first()
    assert tuple(got) == (1, 0, 0.6931, 0, 0.5)
    assert [r[0] for r in spark.sql("SELECT gram FROM name_grams('abab', 2)").collect()] == ["ab", "ba"]
    df = spark.createDataFrame([(True,), (False,)], "x boolean")
    assert sqlfuncs.right_share(df, "x") == 0.5


def test_sources_and_models(spark, tmp_path):
    (tmp_path / "a.json").write_text('{"account_id": 1, "handle": "h", "display_name": "n", "following": ["x"], "verified": true}\nbroken\n')
    got = tables.read_accounts(spark, str(tmp_path / "a.json")).cache()
    assert got.count() == 2
    assert got.where("_corrupt_record IS NOT NULL").count() == 1
    (tmp_path / "e.tsv").write_text("1\t2\t3\n4\t5\t6\n")
    assert rows(tables.read_edges(spark, str(tmp_path / "e.tsv"))) == [(1, 2, 3), (4, 5, 6)]
    tables.save_model(spark, str(tmp_path / "m"), "rank", {"a": 1.5}, c=2.0)
    assert tables.load_model(spark, str(tmp_path / "m")) == ("rank", {"a": 1.5}, {"c": 2.0})
    staged = tables.write_stage(spark.range(20).withColumnRenamed("id", "k"), "stage_k", "k", 4)
    other = tables.write_stage(spark.range(20).withColumnRenamed("id", "k"), "stage_j", "k", 4)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        assert "Exchange" not in staged.join(other, "k")._jdf.queryExecution().sparkPlan().toString()
        assert staged.join(other, "k").count() == 20
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_relational_helpers(spark):
    left = spark.createDataFrame([(1, 5), (1, 1), (2, 9)], "k long, t long")
    right = spark.createDataFrame([(1, 2, 7.0), (1, 5, 8.0)], "k long, t long, v double")
    assert rows(relational.asof_join(left, right, "k", "t", "v")) == [(1, 1, None), (1, 5, 8.0), (2, 9, None)]
    salted = relational.salted_join(left, spark.createDataFrame([(1, "a")], "k long, z string"), "k", 4)
    assert rows(salted.select("k", "t", "z")) == [(1, 1, "a"), (1, 5, "a")]
    p = relational.profile(spark.range(100), "id").first()
    assert p["n"] == 100


def _stream_source(spark, folder, parts=4):
    """The events in files by time, and a last one whose only event is years later, so that every watermark passes all the others."""
    events = tables.load_table(spark, SF, "events")
    last = events.agg(F.max("ts")).first()[0]
    for i, own in enumerate(events.withColumn("part", F.ntile(parts).over(W.orderBy("ts"))).select("part").distinct().orderBy("part").collect()):
        rows_of = events.withColumn("part", F.ntile(parts).over(W.orderBy("ts"))).where(F.col("part") == own["part"]).drop("part")
        rows_of.coalesce(1).write.mode("append").parquet(str(folder))
    end = spark.createDataFrame([(-1, last.replace(year=last.year + 9), -1, "end", 0.0, '{"k": -1}')], events.schema)
    end.coalesce(1).write.mode("append").parquet(str(folder))
    return events


def test_streams_equal_batches(spark, tmp_path):
    events = _stream_source(spark, tmp_path / "in")
    stream = lambda: follow.stream_events(spark, str(tmp_path / "in"), "*.parquet")
    batch = text_world.follow_state(text_world.follow_feed(events))
    kept = follow.stream_follow_state(stream(), str(tmp_path / "s1")).where("src >= 0")
    assert rows(kept) == rows(batch)
    assert rows(batch)
    for i, f in enumerate((follow.windowed_counts, follow.window_cooccurrence, follow.session_activity, follow.follow_backs)):
        got: list = []
        progress = follow.run_to_end(f(stream(), lateness="1000 days"), str(tmp_path / f"w{i}"), lambda b, _, got=got: got.extend(b.collect()))
        full = rows(f(events))
        got = sorted((tuple(r) for r in got if not {"end", -1} & set(tuple(r))), key=str)
        assert full, f.__name__
        assert got == full, f.__name__
        assert follow.late_rows(progress) == 0


def test_late_rows_are_counted(spark, tmp_path):
    """A batch drops rows behind the watermark that the batch before it started from, so lateness shows two batches after the row that set it."""
    schema = tables.load_table(spark, SF, "events").schema
    day = lambda n: datetime.datetime(2024, 1, n)
    for batch in ([(1, day(1), 1, "view", 1.0, "{}"), (2, day(9), 1, "view", 1.0, "{}")], [(6, day(9), 1, "view", 1.0, "{}")], [(3, day(2), 1, "view", 1.0, "{}"), (4, day(9), 1, "view", 1.0, "{}")], [(5, day(30), 1, "view", 1.0, "{}")]):
        spark.createDataFrame(batch, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        time.sleep(1.1)  # files are taken in the order of their times
    got: list = []
    stream = follow.windowed_counts(follow.stream_events(spark, str(tmp_path / "in"), "*.parquet"), lateness="1 day")
    progress = follow.run_to_end(stream, str(tmp_path / "out"), lambda b, _: got.extend(b.collect()))
    assert sorted(r["n"] for r in got) == [1, 3]
    assert follow.late_rows(progress) == 1


def test_follow_state_outlives_a_restart(spark, tmp_path):
    events = tables.load_table(spark, SF, "events")
    source, folder = tmp_path / "in", str(tmp_path / "state")
    first, second = events.where("event_id % 2 = 0"), events.where("event_id % 2 = 1")
    run = lambda: rows(follow.stream_follow_state(follow.stream_events(spark, str(source), "*.parquet"), folder))
    state = lambda e: rows(text_world.follow_state(text_world.follow_feed(e)))
    first.repartition(3).write.parquet(str(source))
    assert run() == state(first)
    assert run() == state(first)  # nothing new
    second.repartition(2).write.mode("append").parquet(str(source))
    assert run() == state(events)
    assert len(list((tmp_path / "state" / "state").glob("v*"))) == 2


def test_spread_newton_equals_newton_in_memory(spark):
    r = np.random.default_rng(7)
    x = r.normal(size=(300, 4)) + [0.6, 0.2, 0.0, -0.1]
    df = spark.createDataFrame([tuple(map(float, v)) for v in x], "a double, b double, c double, d double").repartition(5)
    held = ranking.fit_ranker(df, 1.0, "newton", list("abcd")).weights
    spread = ranking.fit_ranker(df, 1.0, "newton", list("abcd"), most_collected=50).weights
    assert np.allclose([held[k] for k in "abcd"], [spread[k] for k in "abcd"], atol=1e-6)
    with pytest.raises(ValueError):
        ranking.fit_ranker(df, 1.0, "dual", list("abcd"), most_collected=50)


def test_running_sums_and_joins(spark):
    df = spark.range(1000).select(F.col("id"), (F.col("id") % 7).alias("v"))
    got = relational.running_sum(df.repartition(5), F.asc("id"), "v", "before")
    assert {r["id"]: r["before"] for r in got.collect()} == {i: sum(j % 7 for j in range(i)) for i in range(1000)}
    left, right = spark.createDataFrame([(1, "a"), (2, "b")], "k long, x string"), spark.createDataFrame([(1, "r"), (9, "s")], "k long, y string")
    assert rows(relational.salted_join(left, right, "k", 4, "left").select("k", "x", "y")) == [(1, "a", "r"), (2, "b", None)]
    for how in ("right", "full", "outer"):
        with pytest.raises(ValueError):
            relational.salted_join(left, right, "k", 4, how)
    assert "ShuffledHashJoin" in explain.physical(relational.hashed_join(left, right, ["k"]))
    tied = spark.createDataFrame([(1, 5, 7.0, 1), (1, 5, 3.0, 2)], "k long, t long, v double, n long")
    asked = spark.createDataFrame([(1, 6)], "k long, t long")
    assert relational.asof_join(asked, tied, "k", "t", "v", "n").first()["asof_v"] == 3.0
    assert relational.asof_join(asked, tied, "k", "t", "v").first()["asof_v"] == 7.0


def test_grams_carry_no_texts(spark):
    q = spark.createDataFrame([("ada",), ("stone",)], "word string")
    a = spark.createDataFrame([(1, "ada stone"), (2, "brook")], "account_id long, text string")
    plan = candidates.substring_join(q, a)._jdf.queryExecution().optimizedPlan().toString()
    generate = [line for line in plan.splitlines() if "Generate" in line]
    assert generate
    assert not any("text#" in line.split("[", 2)[-1] and "outer" in line and line.count("text#") > 2 for line in generate)
    assert rows(candidates.substring_join(q.limit(0), a)) == []


@pytest.mark.parametrize("name", ["table5", "table6", "c_sweep"])
def test_learned_tables_behave(spark, name):
    """The learned results: means within bounds, baselines as their own queries give them, errors that fall as more error is punished."""
    got = queries.QUERIES[name](spark, SF).collect()
    if name == "table5":
        base = {r["split"]: r["p_at_1"] for r in queries.baseline_by_split_t5(spark, SF).collect()}
        by = {(r["direction"], r["method"]): r for r in got}
        assert set(by) == {(d, m) for d in ("V_to_E", "E_to_V") for m in ("all_pop", "learned", "learned_uncut")}
        assert by["V_to_E", "all_pop"]["p_at_1"] == pytest.approx(base["E"], abs=1e-6)
        assert by["E_to_V", "all_pop"]["p_at_1"] == pytest.approx(base["V"], abs=1e-6)
        assert all(r["p_at_1"] <= r["mrr"] <= 1 and r["r_at_1"] <= r["r_at_5"] <= r["r_at_all"] for r in got)
    elif name == "table6":
        assert len(got) == 8
        always = queries.decision_metrics_always(spark, SF).first()
        assert 0 < always["f1"] < 1
        assert all(0 <= r[c] <= 1 for r in got for c in ("f1", "precision", "recall", "accuracy"))
        f1 = {(r["training_cut"], r["method"]): r["f1"] for r in got}
        assert all(f1[k, "relevance"] >= f1[k, "always"] for k in ("top_20", "none"))
    else:
        slack = [r["slack"] for r in sorted(got, key=lambda r: r["c"])]
        assert all(b <= a + 1e-6 for a, b in itertools.pairwise(slack))


def test_live_scores_equal_the_batch_ranking(spark, tmp_path):
    known = spark.createDataFrame([(1, "adastone", "Ada Stone"), (2, "x", "ada hill"), (3, "stone9", "stone ada 9"), (4, "bob", "Bob Reed")], "account_id long, handle string, display_name string")
    q = spark.createDataFrame([(0, "ada stone"), (1, "bob reed")], "query_id long, name string")
    e = q.withColumnRenamed("query_id", "entity_id")
    web = graphs.symmetrise(spark.createDataFrame([(0, 1, 2)], "a long, b long, weight long"))
    f = spark.createDataFrame([(2, 1), (4, 3), (3, 4)], "src long, dst long")
    weights = dict(zip(features.FEATURES, range(12, 0, -1), strict=True))
    known.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(known.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    got = live.best_so_far(live.stream_scores(stream, known, q, e, web, f, weights, str(tmp_path / "out")))
    expected = pipeline.rank_people(q, known, e, web, f, weights)
    columns = ["query_id", "account_id", "name_type", "indegree", "score", "rank"]
    assert rows(got.select(columns)) == rows(expected.select(columns))
    assert expected.count() > 2
