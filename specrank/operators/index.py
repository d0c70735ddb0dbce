"""The inverted index: composed word probabilities above a cut, with the gain each adds to a query's score."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import ranked, tokens


def build_index(mix: DataFrame, bg: DataFrame, lam: float = 0.5, sigma: float = 1e-4) -> DataFrame:
    """word, entity_id, p, gain.  The cut comes before the join, so it also cuts the shuffle by word."""
    kept = mix.where(F.col("p") > sigma)
    gain = F.log1p((1 - lam) * F.col("p") / (lam * F.col("bg")))
    return kept.join(bg.withColumnRenamed("p", "bg"), "word").select("word", "entity_id", "p", gain.alias("gain"))


def parse_queries(queries: DataFrame, bg: DataFrame | None = None) -> DataFrame:
    """query_id, word, qtf of (query_id, text) rows; with a background, words outside it are left out."""
    q = queries.select("query_id", F.explode(tokens(F.col("text"))).alias("word")).groupBy("query_id", "word").agg(F.count("*").alias("qtf"))
    return q if bg is None else q.join(bg.select("word"), "word", "left_semi")


def oov_words(queries: DataFrame, bg: DataFrame) -> DataFrame:
    return parse_queries(queries).join(bg.select("word"), "word", "left_anti").groupBy("query_id").agg(F.sort_array(F.collect_set("word")).alias("words"))


def gains(queries: DataFrame, postings: DataFrame) -> DataFrame:
    """query_id, entity_id, score: only words that a query shares with an entity are read."""
    return postings.join(F.broadcast(queries), "word").groupBy("query_id", "entity_id").agg(F.sum(F.col("qtf") * F.col("gain")).alias("score"))


def search(queries: DataFrame, postings: DataFrame, k: int = 20) -> DataFrame:
    return ranked(gains(queries, postings), ["query_id"], k=k)


def candidates(queries: DataFrame, postings: DataFrame) -> DataFrame:
    return postings.join(F.broadcast(queries.select("query_id", "word")), "word").select("query_id", "entity_id").distinct()


def query_constant(queries: DataFrame, bg: DataFrame, lam: float = 0.5) -> DataFrame:
    """query_id, alpha: what the indexed score leaves out, equal for all entities."""
    return queries.join(bg, "word").groupBy("query_id").agg(F.sum(F.col("qtf") * F.log(lam * F.col("p"))).alias("alpha"))


def sigma_sweep(mix: DataFrame, sigmas: list[float]) -> DataFrame:
    """exponent, postings at each cut 10**exponent, all counted in one pass."""
    exponents = [round(math.log10(s)) for s in sigmas]
    one = mix.agg(*[F.count_if(F.col("p") > s).alias(str(e)) for s, e in zip(sigmas, exponents)])
    return one.select(F.explode(F.array(*[F.struct(F.lit(e).alias("exponent"), F.col(str(e)).alias("postings")) for e in exponents])).alias("x")).select("x.*")


def index_stats(postings: DataFrame) -> DataFrame:
    per = postings.groupBy("word").agg(F.count("*").alias("n"))
    return per.agg(F.count("*").alias("words"), F.sum("n").alias("postings"), F.max("n").alias("longest"))
