"""Golden values on toy tables and invariants of the methods."""

import math

import pytest
from pyspark.sql import functions as F

from specrank.functions.stats import paired_t, sign_flip, t_tail
from specrank.operators import estimate as est
from specrank.operators import evaluate as ev
from specrank.operators import facets as fc
from specrank.operators import index as ix
from specrank.operators import mixture as em
from specrank.operators import prior as pr
from specrank.operators import score as sc

PAIRS = [(1, "colour=red"), (1, "kind=rod"), (2, "colour=red"), (2, "kind=bolt"), (3, "colour=blue"), (3, "kind=rod"), (3, "size=big")]
TEXTS = {1: "bright bright stick the", 2: "bright screw the the", 3: "cool stick the"}


@pytest.fixture(scope="module")
def toy(spark):
    specs = spark.createDataFrame([(e, s.split("=")[0], s.split("=")[1], s) for e, s in PAIRS], "entity_id bigint, attribute string, value string, spec string")
    bag = spark.createDataFrame([(e, w) for e, t in TEXTS.items() for w in t.split()], "entity_id bigint, word string").groupBy("entity_id", "word").agg(F.count("*").cast("double").alias("n"))
    return specs, bag, est.background(bag)


def table(df, *keys):
    return {tuple(r[k] for k in keys) if len(keys) > 1 else r[keys[0]]: r["p"] for r in df.collect()}


def test_rarity_selection(toy):
    p = table(est.rarity_selection(toy[0]), "entity_id", "spec")
    assert p[1, "colour=red"] == pytest.approx(0.5) and p[2, "kind=bolt"] == pytest.approx(2 / 3)
    assert (p[3, "colour=blue"], p[3, "kind=rod"], p[3, "size=big"]) == pytest.approx((0.4, 0.2, 0.4))


def test_first_step_and_trace(toy):
    specs, bag, bg = toy
    frame = em.training_frame(specs, bag, bg)
    sel, voc = em.initial_parameters(frame)
    v = table(voc, "spec", "word")
    assert v["colour=red", "bright"] == pytest.approx(0.375) and v["kind=rod", "stick"] == pytest.approx(0.277778, abs=1e-6)
    assert all(x == pytest.approx(0.5 if e < 3 else 1 / 3) for (e, _), x in table(sel, "entity_id", "spec").items())
    sel, voc, trace = em.fit_mixture(specs, bag, bg, 0.5, 5, 1e-12)
    want = [-14.283836542, -13.872292249, -13.603017985, -13.438556684, -13.340284244, -13.279232521]
    assert [t["loglik"] for t in trace] == pytest.approx(want, abs=1e-6)
    p = table(sel, "entity_id", "spec")
    assert (p[3, "colour=blue"], p[3, "kind=rod"]) == pytest.approx((0.478628, 0.042744), abs=1e-5)
    for df, key in ((sel, "entity_id"), (voc, "spec")):
        assert all(r.s == pytest.approx(1) for r in df.groupBy(key).agg(F.sum("p").alias("s")).collect())


def test_no_prior_weight_is_plain_em(toy, spark):
    specs, bag, bg = toy
    prior = spark.createDataFrame([("colour", "bright", 1.0)], "attribute string, word string, p double")
    a = em.fit_mixture(specs, bag, bg, 0.5, 2, 0.0, prior, 0.0)[1]
    b = em.fit_mixture(specs, bag, bg, 0.5, 2, 0.0)[1]
    assert table(a, "spec", "word") == pytest.approx(table(b, "spec", "word"))
    c = table(em.fit_mixture(specs, bag, bg, 0.5, 2, 0.0, prior, 1e9)[1], "spec", "word")
    assert c["colour=red", "bright"] == pytest.approx(1, abs=1e-6)


def test_cooccurrence_prior(spark):
    s = spark.createDataFrame([("1", "screen bright"), ("2", "size small"), ("3", "screen size big"), ("4", "fast cpu")], "sid string, sentence string")
    a = spark.createDataFrame([("screen size",)], "attribute string")
    i = {r.word: r.i for r in pr.npmi(s, a).collect()}
    assert i == pytest.approx({"screen": 0.413390, "size": 0.413390, "big": 0.5, "bright": 0.0, "small": 0.0}, abs=1e-5)
    assert table(pr.cooccurrence_prior(s, a), "word") == pytest.approx({"screen": 0.311574, "size": 0.311574, "big": 0.376852}, abs=1e-5)


@pytest.mark.parametrize("gain, want", [("exp", 0.950801), ("linear", 0.930451)])
def test_ndcg(spark, gain, want):
    grades = [3, 0, 2, 1, 0]
    r = spark.createDataFrame([(1, i, i) for i in range(1, 6)], "query_id int, entity_id bigint, rank int")
    g = spark.createDataFrame([(1, i + 1, x) for i, x in enumerate(grades)] + [(2, 1, 0)], "query_id int, entity_id bigint, grade int")
    assert [x.ndcg for x in ev.ndcg(r, g, [5], gain).collect()] == pytest.approx([want], abs=1e-6)


def test_index_plus_constant_is_full_score(toy, spark):
    specs, bag, bg = toy
    mix = est.compose(est.even_selection(specs), est.pooled_model(specs, bag))
    q = spark.createDataFrame([(1, "bright", 2), (1, "stick", 1), (2, "cool", 1), (3, "unheard", 1)], "query_id int, word string, qtf int")
    full = {(r.query_id, r.entity_id): r.score for r in sc.score_full(q, specs.select("entity_id").distinct(), mix, bg, 0.5).collect()}
    alpha = {r.query_id: r.alpha for r in ix.query_constant(q, bg).collect()}
    gains = {(r.query_id, r.entity_id): r.score for r in ix.gains(q, ix.build_index(mix, bg, 0.5, 0.0)).collect()}
    assert {k: alpha[k[0]] + gains.get(k, 0.0) for k in full} == pytest.approx(full) and not any(k[0] == 3 for k in full)
    raw = {(r.query_id, r.entity_id): r.score for r in sc.score_unsmoothed(q, mix).collect()}
    assert raw == pytest.approx({k: math.log(r) for k, r in ((k, math.exp(v)) for k, v in raw.items())})


def test_full_score_of_every_query(spark):
    """Every query of the workload with every entity, against the product form word by word."""
    from specrank.plans.queries import QUERIES
    from specrank.plans.world import LAM, World

    sf = "/root/testdata/sf0.001"
    got = {(r.query_id, r.entity_id): r.score for r in QUERIES["score_full"](spark, sf).collect()}
    w = World(spark, sf)
    bg = table(w.bg("full"), "word")
    p = table(w.mixed("rare", "full")[0], "entity_id", "word")
    words = [r for r in w.queries("full").collect() if r.word in bg]
    entities = [r.entity_id for r in w.full.select("entity_id").distinct().collect()]
    want = {(r.query_id, e): 0.0 for r in words for e in entities}
    for r in words:
        for e in entities:
            want[r.query_id, e] += r.qtf * math.log((1 - LAM) * p.get((e, r.word), 0.0) + LAM * bg[r.word])
    assert len({q for q, _ in want}) > 5 and got == pytest.approx(want, abs=2e-6)


def test_backoff_and_mixtures(toy, spark):
    specs, bag, _ = toy
    sel = est.even_selection(specs)
    m = est.pair_marginal(sel)
    assert m.agg(F.sum("p")).first()[0] == pytest.approx(1)
    b = table(est.backoff_selection(specs, m, sel.where("entity_id < 3")), "entity_id", "spec")
    assert set(k[0] for k in b) == {3} and sum(b.values()) == pytest.approx(1)
    assert table(est.mix_models(sel, est.rarity_selection(specs), 1.0, ["entity_id", "spec"]), "entity_id", "spec") == pytest.approx(table(sel, "entity_id", "spec"))


def test_facets_of_an_empty_query_are_the_static_ones(toy, spark):
    specs, bag, bg = toy
    m, voc = est.pair_marginal(est.even_selection(specs)), est.pooled_model(specs, bag)
    static = {r.attribute: r.p for r in fc.facets(m).collect()}
    q = spark.createDataFrame([(1, "the", 0)], "query_id int, word string, qtf int")
    got = {r.attribute: math.exp(r.log_p) for r in fc.query_facets(q, m, voc, bg, normalise=True).collect()}
    assert got == pytest.approx(static) and sum(static.values()) == pytest.approx(1)


def test_aspects_of_raw_scores_rank_as_one_query(toy, spark):
    specs, bag, bg = toy
    post = ix.build_index(est.document_model(bag), bg, 0.5, 0.0)
    a = spark.createDataFrame([(1, 1, "bright", 1), (1, 2, "stick", 1)], "query_id int, aspect_no int, word string, qtf int")
    raw = {r.entity_id: r.score for r in sc.aspect_scores(a, post, "raw").collect()}
    one = {r.entity_id: r.score for r in ix.gains(a.drop("aspect_no"), post).collect()}
    assert {k: 2 * v for k, v in raw.items()} == pytest.approx(one)


def test_significance(spark):
    a = spark.createDataFrame([(i, 0.5 + 0.1 * (i % 3)) for i in range(20)], "q int, v double")
    b = spark.createDataFrame([(i, 0.45 + 0.08 * (i % 2)) for i in range(20)], "q int, v double")
    r = paired_t(a.withColumn("k", F.lit(1)), b.withColumn("k", F.lit(1)), ["q", "k"], "v", ["k"]).first()
    assert r.n == 20 and t_tail(r.t, 19) < 0.001 and t_tail(2.093, 19) == pytest.approx(0.05, abs=1e-3) and t_tail(0.0, 5) == 1.0
    assert sign_flip(a, b, ["q"], "v", 200).first().p < 0.05


def test_empty_lists_count_zero(spark):
    """A model that answers one of two queries gets half the mean of one that answers both."""
    grades = spark.createDataFrame([(1, 10, 4), (2, 20, 4)], "query_id int, entity_id bigint, grade int")
    runs = spark.createDataFrame([("a", 1, 10, 1), ("b", 1, 10, 1), ("b", 2, 20, 1)], "code string, query_id int, entity_id bigint, rank int")
    hard = spark.createDataFrame([(1, False), (2, False)], "query_id int, hard boolean")
    mean = ev.mean_ndcg(ev.ndcg(runs, grades, [5], "exp", ["code", "query_id"]), hard, ["code"])
    assert {r.code: r.ndcg for r in mean.collect()} == {"a": 0.5, "b": 1.0}
    one = ev.ndcg(runs.where("code = 'a'").drop("code"), grades, [5])
    assert {r.query_id: r.ndcg for r in one.collect()} == {1: 1.0, 2: 0.0}


def test_entities_without_rows_keep_a_prior(spark):
    entities = spark.createDataFrame([(1,), (2,), (3,)], "entity_id bigint")
    p = table(est.popularity_prior(entities, spark.createDataFrame([(1,), (1,)], "k int"), "k"), "entity_id")
    assert p == pytest.approx({1: 0.6, 2: 0.2, 3: 0.2})
    scores = spark.createDataFrame([(1, 1, 0.0), (1, 9, 0.0)], "query_id int, entity_id bigint, score double")
    got = {r.entity_id: r.score for r in sc.with_prior(scores, est.popularity_prior(entities, scores.where("false"), "entity_id")).collect()}
    assert got[1] == pytest.approx(math.log(1 / 3)) and got[9] == -math.inf


def test_new_text_teaches_new_words_and_entities(spark, toy):
    specs, bag, bg = toy
    sel, voc, _ = em.fit_mixture(specs, bag.where("entity_id < 3"), bg, 0.5, 2, 0.0)
    new = spark.createDataFrame([(3, "fresh", 3.0), (3, "cool", 1.0)], "entity_id bigint, word string, n double")
    sel2, voc2 = em.continue_fit(specs, new, est.background(bag, new), sel, voc)
    s, v = table(sel2, "entity_id", "spec"), table(voc2, "spec", "word")
    assert v["size=big", "fresh"] > 0.5 and {e for e, _ in s} == {1, 2, 3} and ("kind=bolt", "screw") in v
    for df, key in ((sel2, "entity_id"), (voc2, "spec")):
        assert all(r.s == pytest.approx(1) for r in df.groupBy(key).agg(F.sum("p").alias("s")).collect())


def test_options_without_callers(spark, toy):
    """No background, the product form, a prior over entities in the marginal, models by kind of text."""
    specs, bag, bg = toy
    sel, voc, trace = em.fit_mixture(specs, bag, bg, 0.0, 2, 1e-12)
    assert trace[0]["loglik"] <= trace[1]["loglik"] <= trace[2]["loglik"]
    mix = est.compose(sel, voc)
    q = spark.createDataFrame([(1, "bright", 2), (1, "the", 1)], "query_id int, word string, qtf int")
    m = table(mix, "entity_id", "word")
    assert {r.entity_id: r.p for r in sc.likelihood(q, mix).collect()} == pytest.approx({e: m[e, "bright"] ** 2 * m[e, "the"] for e in (1, 2, 3) if (e, "bright") in m})
    prior = spark.createDataFrame([(1, 1.0), (2, 0.0), (3, 0.0)], "entity_id bigint, p double")
    p = table(est.pair_marginal(est.even_selection(specs), prior), "spec")
    assert p["colour=red"] == p["kind=rod"] == 0.5 and p["kind=bolt"] == 0
    a, b = em.fit_by_kind(specs, {"x": bag, "y": bag}, bg, {"x": 0.25, "y": 0.75}, lam=0.5, max_iter=1, tol=0.0)
    c, d, _ = em.fit_mixture(specs, bag, bg, 0.5, 1, 0.0)
    assert table(a, "entity_id", "spec") == pytest.approx(table(c, "entity_id", "spec")) and table(b, "spec", "word") == pytest.approx(table(d, "spec", "word"))


def test_a_round_reads_its_joins_once(toy):
    """Both sums of a round come from one pass: one window over the responsibilities, not one per sum."""
    specs, bag, bg = toy
    frame = em.training_frame(specs, bag, bg)
    sel, voc = (em.store(x, "test") for x in em.initial_parameters(frame))
    plan = em.expected_counts(em.responsibilities(frame, sel, voc, 0.5))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Expand") == 1


def test_numeric_predicates(spark):
    rows = [(1, "size", "5"), (2, "size", "15"), (3, "size", "big"), (2, "kind", "x"), (1, "kind", "x")]
    specs = spark.createDataFrame(rows, "entity_id bigint, attribute string, value string")
    assert [r.entity_id for r in sc.structured_filter(specs, [("size", ">", 10), ("kind", "x")]).collect()] == [2]
