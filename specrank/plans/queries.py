"""One query per method, variant, baseline, measure, workload and operator, with doubles rounded to six digits."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.stats import paired_t, sign_flip
from ..functions.text import bands, ranked, sentences, tokens
from ..operators import estimate as est
from ..operators import evaluate as ev
from ..operators import facets as fc
from ..operators import index as ix
from ..operators import mixture as em
from ..operators import prior as pr
from ..operators import score as sc
from ..sources import collections as col
from ..sources import tables as tb
from .world import K, LAM, LOG_SPEC_CODES, LOG_TEXT_CODES, MIX, MU, SPEC_CODES, TEXT_CODES, World

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SIGMAS = [1e-1, 1e-2, 1e-3, 1e-4, 1e-5, 1e-6]


def rounded(df: DataFrame) -> DataFrame:
    return df.select(*[(F.round(c, 6) + F.lit(0.0)).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes])


def nudged(df: DataFrame) -> DataFrame:
    """Shares of small whole numbers can end exactly on a half of the sixth digit; both engines add the same trifle."""
    return df.withColumn("p", F.col("p") + 1e-10)


def query(name: str, own: bool = False):
    """own: the query reads the given tables itself, also where another one has stored its result."""

    def add(fn: Callable[[World], DataFrame]):
        QUERIES[name] = lambda spark, sf_dir: rounded(fn(World(spark, sf_dir, own)))
        return fn

    return add


# sources and functions
query("scan_parts")(lambda w: w.table("part").where("p_size > 25").select(F.col("p_partkey").alias("entity_id"), "p_brand", "p_size"))
query("page_specs")(lambda w: tb.page_specs(w.table("pages")))
query("event_props")(lambda w: tb.log_props(w.table("events")).select("event_id", "event_type", "k"))
query("specs_parts")(lambda w: w.full)
query("specs_docs")(lambda w: col.doc_specs(w.spark, w.sf).drop("category"))
query("specs_wide")(lambda w: w.lean.groupBy("entity_id").pivot("attribute", list(col.LEAN)).agg(F.first("value")))
query("size_bands")(lambda w: w.table("part").groupBy(bands(F.col("p_size"), *col.SIZE_BANDS).alias("band")).agg(F.count("*").alias("n")))
query("token_counts")(lambda w: w.table("documents").select("doc_id", F.explode(tokens(F.col("text"))).alias("word")).groupBy("doc_id", "word").agg(F.count("*").alias("n")))
query("sentence_counts")(lambda w: w.table("documents").select("doc_id", F.size(sentences(F.coalesce("text", F.lit("")))).cast("bigint").alias("n")))
query("spec_text")(lambda w: w.lean.select("spec", F.concat_ws(" ", "attribute", "value").alias("text")).distinct())
query("query_words", own=True)(lambda w: w.queries("full"))
query("review_sentences")(lambda w: w.sentences)
query("click_text")(lambda w: col.click_text(w.spark, w.sf))
query("tokens_by_spec")(lambda w: w.lean.select("entity_id", "spec").join(w.bag_text, "entity_id").groupBy("spec").agg(F.sum("n").alias("n")))
query("spec_frequency")(lambda w: est.spec_frequency(w.full))
query("seen_entities")(lambda w: w.lean.select("entity_id").distinct().join(w.bag_text, "entity_id", "left_semi"))
query("unseen_entities")(lambda w: w.lean.select("entity_id").distinct().join(w.bag_text, "entity_id", "left_anti"))
query("spec_cube")(lambda w: w.lean.cube("attribute", "category").agg(F.count("*").alias("n")))


@query("specs_nulls")
def specs_nulls(w: World) -> DataFrame:
    """Parts, each twice, with colours that are null or blank for two keys of three and kinds of small parts alone."""
    words, key = F.split("p_name", " "), F.col("p_partkey") % 3
    colour = F.when(key == 1, " ").when(key == 2, words[0])
    rows = w.table("part").select("p_partkey", colour.alias("colour"), F.when(F.col("p_size") <= 25, words[1]).alias("kind"))
    return col.entity_specs(rows.unionByName(rows), "p_partkey", {"colour": F.col("colour"), "kind": F.col("kind")}).select("entity_id", "spec")


@query("specs_from_map")
def specs_from_map(w: World) -> DataFrame:
    m = w.lean.groupBy("entity_id", "attribute").agg(F.collect_set("value").alias("v")).groupBy("entity_id").agg(F.map_from_entries(F.collect_list(F.struct("attribute", "v"))).alias("specs"))
    return col.specs_from_map(m).select("entity_id", "spec")


@query("packed_specs")
def packed_specs(w: World) -> DataFrame:
    packed = est.rarity_selection(w.lean).groupBy("entity_id").agg(F.sort_array(F.collect_list(F.struct("spec", "p"))).alias("pairs"))
    return packed.select("entity_id", F.size("pairs").cast("bigint").alias("n"), F.col("pairs")[0]["spec"].alias("first_spec"))


@query("range_band_join")
def range_band_join(w: World) -> DataFrame:
    names, edges = col.PRICE_BANDS[1], [float("-inf"), *col.PRICE_BANDS[0], float("inf")]
    table = w.spark.createDataFrame([(n, a, b) for n, a, b in zip(names, edges, edges[1:])], "band string, lo double, hi double")
    return w.table("part").join(F.broadcast(table), F.expr("p_retailprice >= lo and p_retailprice < hi")).groupBy("band").agg(F.count("*").alias("n"))


@query("clicks_after_views")
def clicks_after_views(w: World) -> DataFrame:
    e = tb.log_props(w.table("events"))
    c = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), F.col("ts").alias("click_ts"))
    v = e.where("event_type = 'view'").select("user_id", F.col("event_id").alias("view_id"), F.col("ts").alias("view_ts"))
    return c.join(v, "user_id").where("click_ts >= view_ts and click_ts <= view_ts + interval 30 minutes").select("click_id", "view_id")


@query("asof_view")
def asof_view(w: World) -> DataFrame:
    e = tb.log_props(w.table("events")).where("event_type in ('click', 'view')")
    order = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "view", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    seen = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(order)
    return e.withColumn("view_id", seen).where("event_type = 'click'").select(F.col("event_id").alias("click_id"), "view_id")


def _windows(kind: str):
    def run(w: World) -> DataFrame:
        c = w.table("events").where("event_type = 'click'")
        length = {"tumbling": F.window("ts", "1 hour"), "sliding": F.window("ts", "1 hour", "30 minutes"), "session": F.session_window("ts", "30 minutes")}[kind]
        keys = ["user_id"] if kind == "session" else []
        return c.groupBy(*keys, length.alias("w")).agg(F.count("*").alias("n")).select(*keys, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")

    return run


for _kind in ("tumbling", "sliding", "session"):
    query(f"clicks_{_kind}")(_windows(_kind))

# estimation
query("prior_popularity")(lambda w: est.popularity_prior(w.lean, w.table("lineitem"), "l_partkey"))
query("background")(lambda w: w.bg("text"))
query("sel_even")(lambda w: est.even_selection(w.full))
query("sel_rare")(lambda w: est.rarity_selection(w.full))
query("pair_prior")(lambda w: est.pair_prior(w.full))
query("voc_spec_text")(lambda w: est.spec_text_model(w.full))
query("voc_pooled")(lambda w: est.pooled_model(w.lean, w.bag_text))
query("voc_pooled_share")(lambda w: nudged(est.pooled_model(w.lean, w.bag_text, "share")))
query("doc_text_only")(lambda w: est.document_model(w.bag_text))
query("compose_entity_words")(lambda w: est.compose(est.rarity_selection(w.lean), est.spec_text_model(w.lean)))
query("em_init_voc")(lambda w: nudged(em.initial_parameters(w.frame("text"))[1]))
query("em_sel")(lambda w: w.fitted("text")[0])
query("em_voc")(lambda w: w.fitted("text")[1])
query("map_sel")(lambda w: w.fitted("text", MU)[0])
query("map_voc")(lambda w: w.fitted("text", MU)[1])
query("text_loglik")(lambda w: em.text_loglik(w.frame("text"), *w.fitted("text"), LAM))
query("pair_marginal")(lambda w: est.pair_marginal(w.fitted("text")[0]))
query("sel_backoff")(lambda w: est.backoff_selection(w.lean, est.pair_marginal(w.fitted("text")[0]), w.bag_text))
query("mix_selection")(lambda w: est.mix_models(est.even_selection(w.lean), est.rarity_selection(w.lean), MIX, ["entity_id", "spec"]))
query("mix_voc")(lambda w: est.mix_models(w.fitted("text")[1], est.spec_text_model(w.lean), MIX, ["spec", "word"]))
query("mix_document")(lambda w: w.mixed("rare+doc", "lean")[0])
query("attr_occurrence")(lambda w: pr.attribute_occurrence(pr.sentence_words(_sids(w)), w.lean.select("attribute").distinct()))
query("npmi")(lambda w: pr.npmi(_sids(w), w.lean.select("attribute").distinct()))
query("prior_cooccurrence", own=True)(lambda w: w.prior)


def _sids(w: World) -> DataFrame:
    return w.sentences.select(F.concat_ws("_", "entity_id", "sent_no").alias("sid"), "sentence")


def _posterior(kind: str):
    def run(w: World) -> DataFrame:
        r = em.responsibilities(w.frame("text"), *em.initial_parameters(w.frame("text")), LAM)
        if kind == "pair":
            return r.select("entity_id", "word", "spec", "pair_post")
        return r.groupBy("entity_id", "word").agg(F.first("bg_post").alias("bg_post"))

    return run


query("em_pair_posterior")(_posterior("pair"))
query("em_bg_posterior")(_posterior("bg"))

# scoring and search
query("score_unsmoothed")(lambda w: sc.score_unsmoothed(w.queries("full"), w.mixed("rare", "full")[0]))
query("score_full")(lambda w: sc.score_full(w.queries("full"), w.full.select("entity_id").distinct(), w.mixed("rare", "full")[0], w.bg("full"), LAM))
query("index_postings")(lambda w: w.postings("rare", "full"))
query("search_topk", own=True)(lambda w: w.rank("rare", "full"))
query("query_constant")(lambda w: ix.query_constant(w.queries("full"), w.bg("full"), LAM))
query("candidates")(lambda w: ix.candidates(w.queries("full"), w.postings("rare", "full")).groupBy("query_id").agg(F.count("*").alias("n")))
query("rank_ties")(lambda w: _ties(w))
query("structured_filter")(lambda w: sc.structured_filter(w.full, [("size", "giant"), ("price", "premium")]))
query("structured_numeric")(lambda w: sc.structured_filter(_raw_specs(w), [("size", ">=", 20), ("price", "<", 950.0), ("type", w.lean.where("attribute = 'type'").agg(F.min("value")).first()[0])]))
query("mix_scores")(lambda w: ranked(sc.mix_scores(ix.gains(w.queries("full"), w.postings("rare", "full")), ix.gains(w.queries("full"), w.postings("doc", "full")), MIX), ["query_id"], k=K).select("query_id", "rank", "entity_id", "score"))
query("rank_with_prior")(lambda w: ranked(sc.with_prior(ix.gains(w.queries("full"), w.postings("rare", "full")), est.popularity_prior(w.lean, w.table("lineitem"), "l_partkey")), ["query_id"], k=K).select("query_id", "rank", "entity_id", "score"))


def _raw_specs(w: World) -> DataFrame:
    """Sizes and prices as the numbers they are, beside the type."""
    return col.entity_specs(w.table("part"), "p_partkey", {"size": F.col("p_size"), "price": F.col("p_retailprice"), "type": F.col("p_type")})


def _ties(w: World) -> DataFrame:
    r = w.rank("rare", "full").withColumn("s", F.round("score", 6))
    o = Window.partitionBy("query_id").orderBy(F.desc("s"))
    return r.select("query_id", "entity_id", F.rank().over(o).alias("rank"), F.dense_rank().over(o).alias("dense"))


def _ranking(code: str, kind: str):
    return lambda w: w.rank(code, kind)


def _plain(code: str) -> str:
    return code.replace("+", "_").replace("~", "_")


for _code in SPEC_CODES:
    query(f"rank_{_plain(_code)}")(_ranking(_code, "full"))
for _code in TEXT_CODES:
    _name = f"rank_{_plain(_code)}"
    query(_name if _name not in QUERIES else f"{_name}_text")(_ranking(_code, "text"))


def _aspects(norm: str):
    def run(w: World) -> DataFrame:
        a = col.query_words(w.wanted("full"), ("query_id", "aspect_no"))
        return ranked(sc.aspect_scores(a, w.postings("doc", "full"), norm), ["query_id"], k=K).select("query_id", "rank", "entity_id", "score")

    return run


for _norm in ("raw", "per_word", "likelihood"):
    query(f"aspects_{_norm}")(_aspects(_norm))


@query("rank_category_filter")
def rank_category_filter(w: World) -> DataFrame:
    want = w.wanted("log").select("query_id", "category").distinct()
    scores = sc.filter_category(ix.gains(w.queries("log"), w.postings("rare", "lean")), want, w.lean)
    return ranked(scores, ["query_id"], k=K).select("query_id", "rank", "entity_id", "score")


@query("rank_type_as_spec")
def rank_type_as_spec(w: World) -> DataFrame:
    specs = est.type_as_spec(w.lean)
    bg = est.background(est.spec_tokens(specs))
    postings = ix.build_index(est.compose(est.rarity_selection(specs), est.spec_text_model(specs)), bg, LAM)
    return ix.search(w.queries("full"), postings, K).select("query_id", "rank", "entity_id", "score")


# facets and annotation
query("facets_static")(lambda w: fc.facets(est.pair_marginal(w.fitted("text", MU)[0])).where("rank <= 10").select("attribute", "p", "rank"))
query("facets_bottom")(lambda w: fc.facets(est.pair_marginal(w.fitted("text", MU)[0])).where("bottom_rank <= 10").select("attribute", "p", F.col("bottom_rank").alias("rank")))
query("facets_query")(lambda w: fc.query_facets(w.queries("text"), est.pair_marginal(w.fitted("text", MU)[0]), w.fitted("text", MU)[1], w.bg("text"), LAM).select("query_id", "attribute", "log_p", "rank"))
query("annotate_sentences")(lambda w: fc.annotate(w.sentences, *w.fitted("text", MU), w.bg("text"), LAM))
query("annotation_summary")(lambda w: fc.with_attribute(fc.annotate(w.sentences, *w.fitted("text", MU), w.bg("text"), LAM)).groupBy("attribute").agg(F.count("*").alias("n")))


@query("annotation_accuracy")
def annotation_accuracy(w: World) -> DataFrame:
    got = fc.annotate(w.sentences, *w.fitted("text", MU), w.bg("text"), LAM).join(w.sentences, ["entity_id", "sent_no"])
    return got.agg(F.count("*").alias("n"), F.avg((F.col("spec") == F.col("true_spec")).cast("double")).alias("accuracy"))


@query("facet_hits")
def facet_hits(w: World) -> DataFrame:
    """Of queries by number of focuses: how many have a wanted attribute first, or all among the first two."""
    want = w.wanted("text").select("query_id", "attribute").distinct()
    got = QUERIES["facets_query"](w.spark, w.sf).join(want, ["query_id", "attribute"])
    per = got.groupBy("query_id").agg(F.count("*").alias("focuses"), F.min("rank").alias("best"), F.max("rank").alias("worst"))
    return per.groupBy("focuses").agg(F.count("*").alias("n"), F.count_if(F.col("best") == 1).alias("first"), F.count_if(F.col("worst") <= F.greatest("focuses", F.lit(2))).alias("found"))


@query("facet_drift")
def facet_drift(w: World) -> DataFrame:
    """Static facets from the pairs of clicked parts, month by month, and how each one's rank moves."""
    c = tb.log_props(w.table("events")).where("event_type = 'click'").select(F.date_trunc("month", "ts").alias("month"), F.col("k").alias("entity_id"))
    m = c.join(est.rarity_selection(w.lean), "entity_id").transform(fc.with_attribute).groupBy("month", "attribute").agg(F.sum("p").alias("mass"))
    m = ranked(m, ["month"], "mass", "attribute")
    return m.select("month", "attribute", "rank", (F.col("rank") - F.lag("rank").over(Window.partitionBy("attribute").orderBy("month"))).alias("moved"))


# evaluation
def _codes(w: World, codes: list[str], kind: str) -> DataFrame:
    return w.lists(codes, kind)


def _values(w: World, codes: list[str], kind: str, ks: list[int], gain: str = "exp") -> DataFrame:
    return ev.ndcg(_codes(w, codes, kind), w.judged(codes, kind), ks, gain, ["code", "query_id"])


def _table(codes: list[str], kind: str, ks: list[int]):
    return lambda w: ev.mean_ndcg(_values(w, codes, kind, ks), w.wanted(kind), ["code"])


for _k in (5, 10, 20):
    query(f"ndcg_at_{_k}")(lambda w, k=_k: _values(w, SPEC_CODES, "full", [5, 10, 20]).where(F.col("k") == k))
query("ndcg_linear")(lambda w: _values(w, SPEC_CODES, "full", [10], "linear"))
query("mean_ndcg")(lambda w: ev.mean_ndcg(_values(w, SPEC_CODES, "full", [5, 10, 20]), w.wanted("full"), ["code"]).where("k = 10"))
query("table_specs_only")(_table(SPEC_CODES, "full", [5, 10, 20]))
query("table_with_reviews")(_table(TEXT_CODES, "text", [5, 10, 20]))
query("table_log_specs")(lambda w: _log_specs(w))
query("table_log_text")(_table(LOG_TEXT_CODES, "log", [5, 10]))
query("ndcg_rollup")(lambda w: _values(w, SPEC_CODES, "full", [5, 10, 20]).where("k = 10").join(w.wanted("full").select("query_id", "hard").distinct(), "query_id").rollup("code", "hard").agg(F.avg("ndcg").alias("ndcg"), F.count("*").alias("n")))
query("judgment_pool")(lambda w: ev.pool([w.rank(c, "full") for c in SPEC_CODES], K))
query("grades")(lambda w: w.judged(SPEC_CODES, "full"))
query("running_dcg")(lambda w: ev.running_dcg(w.rank("rare", "full"), w.judged(SPEC_CODES, "full")))
query("pool_overlap", own=True)(lambda w: w.rank("rare", "full").select("query_id", "entity_id").intersect(w.rank("doc", "full").select("query_id", "entity_id")))
query("pool_difference")(lambda w: w.rank("rare", "full").select("query_id", "entity_id").exceptAll(w.rank("doc", "full").select("query_id", "entity_id")))
query("sigma_sweep_postings")(lambda w: ix.sigma_sweep(w.mixed("rare", "full")[0], SIGMAS))
query("index_stats")(lambda w: ix.index_stats(w.postings("rare", "full")))


def _log_specs(w: World) -> DataFrame:
    out = None
    for c in LOG_SPEC_CODES:
        r = ix.gains(w.queries("log"), w.postings(c, "lean"))
        r = sc.filter_category(r, w.wanted("log").select("query_id", "category").distinct(), w.lean)
        r = ranked(r, ["query_id"], k=K).select("query_id", "rank", "entity_id", F.lit(c).alias("code"))
        out = r if out is None else out.unionByName(r)
    out = w._memo("rank_log_specs", lambda: out)
    grades = w._memo("judged_log_specs", lambda: col.grades(out.select("query_id", "entity_id").distinct(), w.wanted("log"), w.lean))
    return ev.mean_ndcg(ev.ndcg(out, grades, [5, 10], "exp", ["code", "query_id"]), w.wanted("log"), ["code"])


@query("paired_t")
def paired(w: World) -> DataFrame:
    v = _values(w, SPEC_CODES, "full", [5, 10, 20])
    return paired_t(v.where("code = 'rare+doc'"), v.where("code = 'even'"), ["query_id", "k"], "ndcg", ["k"])


@query("sigma_sweep_accuracy")
def sigma_sweep_accuracy(w: World) -> DataFrame:
    """Rarity selection on full pairs."""
    return _sweep(w, "rare", "full", SPEC_CODES)


@query("sigma_sweep_text")
def sigma_sweep_text(w: World) -> DataFrame:
    """The best attribute model beside the document model, on parts with reviews."""
    return _sweep(w, "emprior~rare", "text", TEXT_CODES).withColumn("code", F.lit("emprior~rare")).unionByName(_sweep(w, "doc", "text", TEXT_CODES).withColumn("code", F.lit("doc")))


def _sweep(w: World, code: str, kind: str, judges: list[str]) -> DataFrame:
    """Mean NDCG at 10 and postings read by the cut's exponent; one index, one more filter per cut."""
    if kind == "text" and w.books:
        best = w.best(f"sweep_{code}", [(code, s) for s in SIGMAS]).withColumn("exponent", -F.col("run") - 1)
        lists, read = best.where("query_id is not null"), best.where("query_id is null").groupBy("exponent").agg(F.sum("entity_id").alias("postings_read")).where("postings_read > 0")
        return _by_cut(w, lists, read, kind, judges)
    base = ix.build_index(w.mixed(code, kind, asked=True)[0], w.bg(kind), LAM, 0.0)
    cuts = F.explode(F.array(*[F.struct(F.lit(-i).alias("exponent"), F.lit(s).alias("sigma")) for i, s in enumerate(SIGMAS, 1)]))
    hits = base.join(F.broadcast(w.queries(kind)), "word").withColumn("c", cuts).where("p > c.sigma")
    s = hits.groupBy(F.col("c.exponent").alias("exponent"), "query_id", "entity_id").agg(F.sum(F.col("qtf") * F.col("gain")).alias("score"), F.count("*").alias("n"))
    s = w._memo(f"sweep_{code}_{kind}", lambda: s)
    return _by_cut(w, s, s.groupBy("exponent").agg(F.sum("n").alias("postings_read")), kind, judges)


def _by_cut(w: World, scores: DataFrame, read: DataFrame, kind: str, judges: list[str]) -> DataFrame:
    values = ev.ndcg(ranked(scores, ["exponent", "query_id"], k=K), w.judged(judges, kind), [10], "exp", ["exponent", "query_id"])
    return values.groupBy("exponent").agg(F.avg("ndcg").alias("ndcg")).join(read, "exponent")


def _significance(codes: list[str], kind: str):
    """Every pair of models, cut and subset: paired t over queries; `all_cuts` asks for |t| >= 2 at every cut of the subset."""

    def run(w: World) -> DataFrame:
        v = w._memo(f"values_{kind}_{len(codes)}", lambda: _values(w, codes, kind, [5, 10, 20])).join(F.broadcast(w.wanted(kind).select("query_id", "hard").distinct()), "query_id")
        v = v.withColumn("subset", F.explode(F.when(F.col("hard"), F.array(F.lit("all"), F.lit("hard"))).otherwise(F.array(F.lit("all")))))
        a, b = v.withColumnRenamed("code", "better"), v.withColumnRenamed("code", "than")
        keys = ["query_id", "k", "subset"]
        x = a.select(*keys, "better", F.col("ndcg").alias("x")).join(b.select(*keys, "than", F.col("ndcg").alias("y")), keys).where("better <> than").withColumn("d", F.col("x") - F.col("y"))
        sd = F.stddev_samp("d")
        t = x.groupBy("better", "than", "subset", "k").agg(F.avg("d").alias("mean_diff"), F.when(sd > 1e-12, F.avg("d") / (sd / F.sqrt(F.count("*")))).alias("t")).where("mean_diff > 1e-9")
        return t.withColumn("all_cuts", F.count_if(F.col("t") >= 2.0).over(Window.partitionBy("better", "than", "subset")) == len(SIGNIFICANT_KS))

    return run


SIGNIFICANT_KS = [5, 10, 20]
query("significance_specs")(_significance(SPEC_CODES, "full"))
query("significance_text")(_significance(TEXT_CODES, "text"))
query("table_log_specs_typed")(_table(LOG_SPEC_CODES, "typed_specs", [5, 10]))
query("table_log_text_typed")(_table(LOG_TEXT_CODES, "typed", [5, 10]))
query("sign_flip")(lambda w: sign_flip(_values(w, SPEC_CODES, "full", [10]).where("code = 'rare+doc'"), _values(w, SPEC_CODES, "full", [10]).where("code = 'even'"), ["query_id", "k"], "ndcg"))


@query("unseen_ndcg")
def unseen_ndcg(w: World) -> DataFrame:
    """Mean NDCG at 10 of the lists and judgments cut to entities without text of their own."""
    seen = w.bag_text.select("entity_id").distinct()
    runs = _codes(w, TEXT_CODES, "text").join(seen, "entity_id", "left_anti").drop("rank")
    runs = ranked(runs, ["code", "query_id"], k=K)
    values = ev.ndcg(runs, w.judged(TEXT_CODES, "text").join(seen, "entity_id", "left_anti"), [10], "exp", ["code", "query_id"])
    return values.groupBy("code").agg(F.count("*").alias("n"), F.avg("ndcg").alias("ndcg"))


@query("postings_read")
def postings_read(w: World) -> DataFrame:
    """Postings that each query reads from the rarity model's index and from the document model's."""
    out = None
    for code in ("rare", "doc"):
        r = w.postings(code, "full").join(F.broadcast(w.queries("full")), "word").groupBy("query_id").agg(F.count("*").alias("n")).withColumn("code", F.lit(code))
        out = r if out is None else out.unionByName(r)
    return out


@query("recovery")
def recovery(w: World) -> DataFrame:
    """Total variation between the planted words of each pair (four, even) and the learned ones, for EM and for MAP."""
    truth = w.lean.select("spec").distinct().select("spec", F.explode(F.array(*[F.lit(str(i)) for i in range(4)])).alias("i"))
    truth = truth.select("spec", col.planted_word(F.col("spec"), F.col("i")).alias("word"), F.lit(-0.25).alias("p"))
    out = None
    for code, mu in (("em", 0.0), ("map", MU)):
        learned = w.fitted("text", mu)[1].select("spec", "word", "p")
        d = learned.unionByName(truth.join(learned.select("spec").distinct(), "spec", "left_semi")).groupBy("spec", "word").agg(F.sum("p").alias("d"))
        r = d.groupBy("spec").agg((F.sum(F.abs("d")) / 2).alias("distance")).withColumn("code", F.lit(code))
        out = r if out is None else out.unionByName(r)
    return out


@query("conv_voc_by_kind")
def conv_voc_by_kind(w: World) -> DataFrame:
    """Words of pairs of conversations, one model for what users say and one for replies, mixed evenly."""
    specs, text = col.conversation_specs(w.spark, w.sf), col.conversation_text(w.spark, w.sf)
    bags = {k: text.where(F.col("kind") == k) for k in ("user", "reply")}
    return em.fit_by_kind(specs, bags, est.background(text), {"user": 0.5, "reply": 0.5}, lam=LAM, max_iter=2, tol=0.0)[1]


@query("collection_stats")
def collection_stats(w: World) -> DataFrame:
    per = w.full.groupBy("entity_id").agg(F.count("*").alias("n"))
    q = w.queries("full").groupBy("query_id").agg(F.sum("qtf").alias("n"))
    seen = w.bag_text.agg(F.count_distinct("entity_id").alias("with_text"))
    return per.agg(F.count("*").alias("entities"), F.avg("n").alias("specs_per_entity")).crossJoin(q.agg(F.count("*").alias("queries"), F.avg("n").alias("words_per_query"))).crossJoin(seen)


# other kinds of entities and the remaining options
query("conv_specs")(lambda w: col.conversation_specs(w.spark, w.sf).select("entity_id", "spec"))
query("conv_tokens")(lambda w: col.conversation_text(w.spark, w.sf))
query("passage_hits")(lambda w: col.passage_hits(w.spark, w.sf))


@query("rank_soft_category")
def rank_soft_category(w: World) -> DataFrame:
    """Other categories than the asked one stay in, at a tenth of the probability."""
    kinds = w.lean.select("category").distinct()
    similarity = kinds.withColumnRenamed("category", "wanted").crossJoin(F.broadcast(kinds)).withColumn("sim", F.when(F.col("wanted") == F.col("category"), 1.0).otherwise(0.1))
    want = w.wanted("log").select("query_id", "category").distinct()
    scores = sc.soft_category(ix.gains(w.queries("log"), w.postings("rare", "lean")), want, w.lean, similarity)
    return ranked(scores, ["query_id"], k=K).select("query_id", "rank", "entity_id", "score")


@query("unseen_share")
def unseen_share(w: World) -> DataFrame:
    """Per model: of the entities it ranks for text queries, how many have no text of their own."""
    seen = w.bag_text.select("entity_id").distinct().withColumn("seen", F.lit(1))
    r = _codes(w, TEXT_CODES, "text").join(seen, "entity_id", "left")
    return r.groupBy("code").agg(F.count("*").alias("n"), F.count_if(F.col("seen").isNull()).alias("unseen"))
