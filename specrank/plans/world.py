"""Collections with everything trained on them, built once per application and input folder."""

from __future__ import annotations

from functools import cached_property, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import tokens
from ..operators import batches as bt
from ..operators import estimate as est
from ..operators import index as ix
from ..operators import mixture as em
from ..operators import prior as pr
from ..operators.score import aspect_scores
from ..functions.text import ranked
from ..sources import collections as col
from ..sources.tables import keep, load, memo, store

LAM = 0.5
SIGMA = 1e-4
MIX = 0.5
MU = 10.0
ROUNDS = 3
K = 20


class World:
    """Lazy tables of one input folder; the costly ones are stored and shared (see `memo`).

    own: nothing that other queries stored is taken over, so that the given tables are read anew.
    """

    def __init__(self, spark: SparkSession, sf_dir: str, own: bool = False):
        self.spark, self.sf = spark, sf_dir
        self._own: dict[str, DataFrame] | None = {} if own else None

    def _memo(self, name: str, build) -> DataFrame:
        if self._own is None:
            return memo(self.spark, self.sf, name, build)
        if name not in self._own:
            self._own[name] = store(build(), name)
        return self._own[name]

    def table(self, name: str) -> DataFrame:
        return load(self.spark, self.sf, name)

    # specifications
    @cached_property
    def full(self) -> DataFrame:
        return self._memo("full", lambda: col.parts(self.spark, self.sf))

    @cached_property
    def lean(self) -> DataFrame:
        return self._memo("lean", lambda: col.parts(self.spark, self.sf, full=False))

    @cached_property
    def bag_full(self) -> DataFrame:
        return self._memo("bag_full", lambda: est.spec_tokens(self.full))

    @cached_property
    def bag_lean(self) -> DataFrame:
        return self._memo("bag_lean", lambda: est.spec_tokens(self.lean))

    # attached texts: reviews
    @cached_property
    def sentences(self) -> DataFrame:
        return self._memo("sentences", lambda: col.review_sentences(self.spark, self.sf, self.lean))

    @cached_property
    def bag_text(self) -> DataFrame:
        words = self.sentences.select("entity_id", F.explode(tokens(F.col("sentence"))).alias("word"))
        return self._memo("bag_text", lambda: words.groupBy("entity_id", "word").agg(F.count("*").alias("n")))

    @cached_property
    def bag_log(self) -> DataFrame:
        return self._memo("bag_log", lambda: col.log_tokens(self.spark, self.sf))

    def pairs(self, full: bool) -> tuple[DataFrame, DataFrame]:
        """Distinct pairs with the entities that have them, and with their words."""
        name, specs = ("full", lambda: self.full) if full else ("lean", lambda: self.lean)
        return self._memo(f"freq_{name}", lambda: est.spec_frequency(specs())), self._memo(f"words_{name}", lambda: est.spec_words(specs()))

    def bag(self, kind: str) -> DataFrame:
        return getattr(self, f"bag_{kind}")  # only the one asked for is built

    def bg(self, kind: str) -> DataFrame:
        """Background: of the full specifications, or of lean ones with their texts."""
        texts = [kind] if kind in ("text", "log") else []
        return self._memo(f"bg_{kind}", lambda: est.background(est.spec_totals(*self.pairs(kind == "full")), *map(self.bag, texts)))

    @cached_property
    def prior(self) -> DataFrame:
        s = self.sentences.select(F.concat_ws("_", "entity_id", "sent_no").alias("sid"), "sentence")
        return self._memo("prior", lambda: pr.cooccurrence_prior(s, self.lean.select("attribute").distinct()))

    def frame(self, kind: str) -> DataFrame:
        return self._memo(f"frame_{kind}", lambda: em.training_frame(self.lean, self.bag(kind), self.bg(kind)))

    def fitted(self, kind: str, mu: float = 0.0) -> tuple[DataFrame, DataFrame]:
        """sel of entities with text and voc after ROUNDS rounds."""
        made: list = []

        def fit(i: int):
            if not made:
                made.extend(em.fit_mixture(self.lean, self.bag(kind), self.bg(kind), LAM, ROUNDS, 0.0, self.prior_of(kind) if mu else None, mu, self.frame(kind))[:2])
            return made[i]

        name = f"{kind}_{'map' if mu else 'em'}"
        return self._memo(f"sel_{name}", lambda: fit(0)), self._memo(f"voc_{name}", lambda: fit(1))

    def prior_of(self, kind: str) -> DataFrame:
        if kind == "text":
            return self.prior
        s = col.click_text(self.spark, self.sf).select(F.concat_ws("_", "entity_id", "form").alias("sid"), F.col("text").alias("sentence"))
        names = self.lean.select("attribute", "value").distinct()
        # logged queries name values, not attributes: a mention of a value counts for its attribute
        return self._memo("prior_log", lambda: pr.cooccurrence_prior(s, names.select(F.col("value").alias("attribute"))).join(names.withColumnRenamed("attribute", "a").withColumnRenamed("value", "attribute"), "attribute").groupBy(F.col("a").alias("attribute"), "word").agg(F.sum("p").alias("w")).transform(_shares))

    def everyone(self, sel: DataFrame) -> DataFrame:
        """sel with the marginal's back-off for entities without text."""
        return sel.unionByName(est.backoff_selection(self.lean, est.pair_marginal(sel), sel))

    def voc(self, learned: DataFrame) -> DataFrame:
        """voc with attribute-value words for pairs that no text covers."""
        own = est.spec_text_model(self.lean)
        return learned.unionByName(own.join(learned.select("spec").distinct(), "spec", "left_anti"))

    # rankings
    def mixed(self, code: str, kind: str, asked: bool = False) -> tuple[DataFrame, float]:
        """entity_id, word, p of a model code over a collection ("full", "text", "log"), and its cut.

        asked: only the rows of words that the collection's queries hold, each as it is among all words.  Every word's
        row depends on no other word's, so vocabularies (normalised over all words) are cut before they meet entities.
        """
        words = F.broadcast(self.queries(kind).select("word").distinct()) if asked else None
        of = lambda df: df.join(words, "word", "left_semi") if asked else df
        part = f"_{kind}" if asked else ""
        kind = "lean" if kind == "typed_specs" else "log" if kind == "typed" else kind
        specs = self.full if kind == "full" else self.lean
        base, *plus = code.split("+")
        model, *tilde = base.split("~")
        if plus or model == "doc":
            whole = lambda: of(est.document_model(*map(self.bag, ["full"] if kind == "full" else ["lean"] if kind == "lean" else ["lean", kind])))
            doc = whole() if not asked else self._memo(f"doc_asked{part}", lambda: bt.documents(self.entity_rows, self.books) if kind == "text" and self.books else whole())
        if model == "doc":
            return doc, 0.0
        if model in ("even", "rare"):
            sel = est.even_selection(specs) if model == "even" else est.rarity_selection(specs)
            voc = est.spec_text_model(specs)
        elif model == "pool":
            learned = self._memo(f"voc_{kind}_pool", lambda: est.pooled_model(specs, self.bag(kind), "share"))
            sel, voc = est.even_selection(specs), self.voc(learned)
        else:
            sel, learned = self.fitted(kind, MU if model == "emprior" else 0.0)
            sel, voc = self.everyone(sel), self.voc(learned)
        if tilde:
            sel = est.mix_models(sel, est.rarity_selection(specs), MIX, ["entity_id", "spec"])
        if asked:  # stored, so that its size is known before it meets the entities' pairs
            voc = self._memo(f"voc_asked_{model}{part}", lambda: of(voc))
        mix = est.compose(sel, voc)
        return (est.mix_models(mix, doc, MIX, ["entity_id", "word"]) if plus else mix), SIGMA

    def postings(self, code: str, kind: str) -> DataFrame:
        kind = "lean" if kind == "typed_specs" else "log" if kind == "typed" else kind

        def build() -> DataFrame:
            mix, sigma = self.mixed(code, kind)
            return ix.build_index(mix, self.bg(kind), LAM, sigma)

        return self._memo(f"index_{code}_{kind}", build)

    def asked(self, code: str, kind: str) -> DataFrame:
        """The postings of the words that the collection's queries hold: all that a ranking reads."""

        def build() -> DataFrame:
            mix, sigma = self.mixed(code, kind, asked=True)
            return ix.build_index(mix, self.bg("lean" if kind == "typed_specs" else "log" if kind == "typed" else kind), LAM, sigma)

        return self._memo(f"asked_{code}_{kind}", build)

    def wanted(self, kind: str) -> DataFrame:
        """query_id, hard, aspect_no, aspect_text, attribute, value, (category)."""
        if kind == "log":
            return self._memo("wanted_log", self._log_wanted)
        if kind in ("typed", "typed_specs"):
            return self._memo("wanted_typed", self._typed_wanted)
        return self._memo(f"wanted_{kind}", lambda: col.targets(self.lean, planted=kind == "text"))

    def _log_wanted(self) -> DataFrame:
        forms = [(0, "colour"), (1, "kind"), (1, "size"), (2, "brand"), (2, "price"), (3, "type"), (3, "colour")]
        f = F.broadcast(self.spark.createDataFrame([(i, a, j) for j, (i, a) in enumerate(forms)], "form int, attribute string, aspect_no int"))
        t = col.log_targets(self.spark, self.sf).join(f, "form").join(self.lean.drop("category"), ["entity_id", "attribute"])
        return t.select("query_id", F.lit(False).alias("hard"), "aspect_no", F.col("value").alias("aspect_text"), "attribute", "value", "spec", "category")

    def _typed_wanted(self) -> DataFrame:
        """The logged queries with their category as one more wanted pair, where they do not ask for it already."""
        w = self.wanted("log")
        c = w.select("query_id", "category").distinct().join(w.where("attribute = 'kind'").select("query_id"), "query_id", "left_anti")
        value = F.col("category")
        more = c.select("query_id", F.lit(False).alias("hard"), F.lit(7).alias("aspect_no"), value.alias("aspect_text"), F.lit("kind").alias("attribute"), value.alias("value"), F.concat(F.lit("kind="), value).alias("spec"), "category")
        return w.unionByName(more)

    def queries(self, kind: str) -> DataFrame:
        return self._memo(f"queries_{kind}", lambda: col.query_words(self.wanted(kind)))

    def rank(self, code: str, kind: str, k: int = K) -> DataFrame:
        """query_id, rank, entity_id, score."""

        def build() -> DataFrame:
            if code == "aspects":
                a = col.query_words(self.wanted(kind), ("query_id", "aspect_no"))
                scores = aspect_scores(a, self.asked("doc", kind))
            else:
                scores = ix.gains(self.queries(kind), self.asked(code, kind))
            if kind == "log":
                cats = self.lean.select("entity_id", "category").distinct()
                want = self.wanted(kind).select("query_id", "category").distinct()
                scores = scores.join(cats, "entity_id").join(F.broadcast(want), ["query_id", "category"]).drop("category")
            return ranked(scores, ["query_id"], k=k).select("query_id", "rank", "entity_id", "score")

        return self._memo(f"rank_{code}_{kind}_{k}", build)

    # several models of the reviews at once, over rows of one entity each
    @cached_property
    def books(self) -> bt.Books | None:
        """None where pairs by words would be too many for one matrix: the joins do the job then."""
        return self._keep("books", lambda: bt.books(*self.pairs(False), self.bag_text, self.bg("text"), self.queries("text")))

    @property
    def entity_rows(self) -> DataFrame:
        return self._memo("entity_rows", lambda: bt.entity_rows(self.lean, self.bag_text, self.books))

    @property
    def models(self) -> tuple:
        """The pooled vocabulary and the two trained models, as `voc` and `fitted` give them."""

        def build() -> tuple:
            prior = self.books.by_attribute(self.prior) * MU
            pooled, (em_, map_) = bt.train(self.entity_rows, self.books, LAM, ROUNDS, [0.0 * prior, prior])
            return pooled, {"em": em_, "emprior": map_}

        return self._keep("models", build)

    def _keep(self, name: str, build):
        return build() if self._own is not None else keep(self.spark, self.sf, name, build)

    def best(self, name: str, runs: list[tuple[str, float]], k: int = K) -> DataFrame:
        """run, query_id, entity_id, score: every task's best for models over reviews and their cuts (`batches.search`)."""
        pooled, models = self.models
        used = {c: m for c, m in models.items() if any(code.split("+")[0].split("~")[0] == c for code, _ in runs)}
        return self._memo(f"best_{name}", lambda: bt.search(self.entity_rows, self.books, pooled, used, runs, LAM, MIX, k))

    def lists(self, codes: list[str], kind: str) -> DataFrame:
        """code, query_id, rank, entity_id, score: the rankings of several models."""
        every = lambda part: [self.rank(c, kind).withColumn("code", F.lit(c)) for c in part]
        if kind != "text" or not self.books:
            return reduce(DataFrame.unionByName, every(codes))
        together = [c for c in codes if c != "aspects"]

        def build() -> DataFrame:
            best = self.best("text_" + "_".join(together), [(c, 0.0 if c == "doc" else SIGMA) for c in together]).where("query_id is not null")
            best = best.withColumn("code", F.element_at(F.array(*map(F.lit, together)), F.col("run") + 1))
            return ranked(best, ["code", "query_id"], k=K).select("query_id", "rank", "entity_id", "score", "code")

        return reduce(DataFrame.unionByName, [self._memo(f"lists_{kind}_{'_'.join(together)}", build), *every([c for c in codes if c == "aspects"])])

    def judged(self, codes: list[str], kind: str) -> DataFrame:
        from ..operators.evaluate import pool

        return self._memo(f"judged_{kind}_{'_'.join(codes)}", lambda: col.grades(pool([self.lists(codes, kind)], K), self.wanted(kind), self.lean if kind != "full" else self.full))


def _shares(df: DataFrame) -> DataFrame:
    from ..functions.text import normalised

    return normalised(df, "attribute", "w").select("attribute", "word", "p")


SPEC_CODES = ["doc", "aspects", "even", "rare", "even+doc", "rare+doc"]
TEXT_CODES = ["doc", "aspects", "pool", "em", "emprior", "pool~rare", "em~rare", "emprior~rare", "pool+doc", "em+doc", "emprior+doc", "pool~rare+doc", "em~rare+doc", "emprior~rare+doc"]
LOG_SPEC_CODES = ["doc", "even", "rare", "even+doc", "rare+doc"]
LOG_TEXT_CODES = ["doc", "pool", "pool~rare", "emprior", "emprior~rare", "emprior~rare+doc"]
