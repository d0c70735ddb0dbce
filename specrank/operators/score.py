"""Scores without an index, priors, category handling and the aspect-wise baseline."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .index import build_index, gains, query_constant


def score_unsmoothed(queries: DataFrame, mix: DataFrame) -> DataFrame:
    """Log of the product of word probabilities; entities that lack a query word have no row (their score is -inf)."""
    words = queries.groupBy("query_id").agg(F.count("*").alias("words"))
    hit = F.broadcast(queries).join(mix, "word").groupBy("query_id", "entity_id").agg(F.count("*").alias("found"), F.sum(F.col("qtf") * F.log("p")).alias("score"))
    return hit.join(F.broadcast(words), "query_id").where("found = words").select("query_id", "entity_id", "score")


def score_full(queries: DataFrame, entities: DataFrame, mix: DataFrame, bg: DataFrame, lam: float) -> DataFrame:
    """Smoothed score of every entity for every query: the query's constant, plus gains where words are shared.

    Words and entities are never paired; only the result has a row per query and entity.  Words outside the
    background are dropped.
    """
    gain = gains(queries, build_index(mix, bg, lam, 0.0)).withColumnRenamed("score", "gain")
    every = entities.select("entity_id").crossJoin(F.broadcast(query_constant(queries, bg, lam)))
    score = F.col("alpha") + F.coalesce("gain", F.lit(0.0))
    return every.join(gain, ["query_id", "entity_id"], "left").select("query_id", "entity_id", score.alias("score"))


def likelihood(queries: DataFrame, mix: DataFrame) -> DataFrame:
    """The product form; for tests, it underflows on long queries."""
    return score_unsmoothed(queries, mix).select("query_id", "entity_id", F.exp("score").alias("p"))


def with_prior(scores: DataFrame, prior: DataFrame | None) -> DataFrame:
    """Adds log p(e); no prior means all entities alike, which changes no order.  An entity without a prior stays, at -inf."""
    if prior is None:
        return scores
    known = scores.join(prior.withColumnRenamed("p", "pe"), "entity_id", "left")
    return known.withColumn("score", F.col("score") + F.coalesce(F.log("pe"), F.lit(float("-inf")))).drop("pe")


def filter_category(scores: DataFrame, queries: DataFrame, entities: DataFrame) -> DataFrame:
    """Keeps entities of the query's category; a query without category keeps all."""
    q = F.broadcast(queries.select("query_id", F.col("category").alias("wanted")).distinct())
    kept = scores.join(entities.select("entity_id", "category").distinct(), "entity_id").join(q, "query_id")
    return kept.where("wanted is null or wanted = category").drop("wanted", "category")


def soft_category(scores: DataFrame, queries: DataFrame, entities: DataFrame, similarity: DataFrame) -> DataFrame:
    """Adds the log similarity of the query's and the entity's category, from rows (wanted, category, sim)."""
    q = F.broadcast(queries.select("query_id", F.col("category").alias("wanted")).distinct())
    x = scores.join(entities.select("entity_id", "category").distinct(), "entity_id").join(q, "query_id").join(F.broadcast(similarity), ["wanted", "category"])
    return x.withColumn("score", F.col("score") + F.log("sim")).drop("wanted", "category", "sim")


def mix_scores(a: DataFrame, b: DataFrame, weight: float) -> DataFrame:
    x = a.select("query_id", "entity_id", (F.col("score") * weight).alias("score")).unionByName(b.select("query_id", "entity_id", (F.col("score") * (1 - weight)).alias("score")))
    return x.groupBy("query_id", "entity_id").agg(F.sum("score").alias("score"))


def aspect_scores(aspects: DataFrame, postings: DataFrame, norm: str = "minmax") -> DataFrame:
    """Each aspect scored alone, rescaled, and averaged over all aspects of the query (0 where an aspect is not met).

    aspects: (query_id, aspect_no, word, qtf).  norm: raw, per_word, minmax, likelihood.
    """
    number = aspects.groupBy("query_id").agg(F.count_distinct("aspect_no").alias("aspects"))
    per = F.broadcast(aspects).join(postings, "word").groupBy("query_id", "aspect_no", "entity_id").agg(F.sum(F.col("qtf") * F.col("gain")).alias("s"))
    w = Window.partitionBy("query_id", "aspect_no")
    if norm == "per_word":
        size = aspects.groupBy("query_id", "aspect_no").agg(F.sum("qtf").alias("size"))
        per = per.join(F.broadcast(size), ["query_id", "aspect_no"]).withColumn("s", F.col("s") / F.col("size"))
    elif norm == "minmax":  # an entity without posting scores 0, so 0 is the least
        per = per.withColumn("s", F.col("s") / F.max("s").over(w))
    elif norm == "likelihood":
        per = per.withColumn("s", F.exp("s"))
        per = per.withColumn("s", F.col("s") / F.sum("s").over(w))
    total = per.groupBy("query_id", "entity_id").agg(F.sum("s").alias("s")).join(F.broadcast(number), "query_id")
    return total.select("query_id", "entity_id", (F.col("s") / F.col("aspects")).alias("score"))


def structured_filter(specs: DataFrame, predicates: list[tuple]) -> DataFrame:
    """Entities that meet every predicate: (attribute, value), or (attribute, comparison, number) for values that are numbers."""
    tests, wanted = [], list(dict.fromkeys(predicates))
    for a, *rest in wanted:
        if len(rest) == 1:
            met = F.col("value") == rest[0]
        else:
            number, (how, limit) = F.expr("try_cast(value as double)"), rest
            met = {"<": number < limit, "<=": number <= limit, ">": number > limit, ">=": number >= limit, "=": number == limit}[how]
        tests.append(F.max(((F.col("attribute") == a) & met).cast("int")).alias(f"t{len(tests)}"))
    every = specs.where(F.col("attribute").isin(*[p[0] for p in wanted])).groupBy("entity_id").agg(*tests)
    return every.where(" and ".join(f"t{i} = 1" for i in range(len(tests)))).select("entity_id")
