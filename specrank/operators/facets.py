"""Facets, with and without a query, and annotation of sentences: other uses of the trained distributions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import log_sum_exp, ranked, tokens


def with_attribute(df: DataFrame) -> DataFrame:
    return df.withColumn("attribute", F.substring_index("spec", "=", 1))


def facets(marginal: DataFrame) -> DataFrame:
    """attribute, p, rank and rank from the bottom."""
    a = with_attribute(marginal).groupBy("attribute").agg(F.sum("p").alias("p"))
    best, worst = Window.orderBy(F.round("p", 9).desc(), "attribute"), Window.orderBy(F.round("p", 9), "attribute")
    return a.withColumn("rank", F.row_number().over(best)).withColumn("bottom_rank", F.row_number().over(worst))


def query_facets(queries: DataFrame, marginal: DataFrame, voc: DataFrame, bg: DataFrame, lam: float = 0.5, normalise: bool = False) -> DataFrame:
    """query_id, attribute, log_p, rank.  Each pair starts from the query's background part; only words that the pair
    has add to it, so voc is never paired with the words it lacks."""
    q = queries.join(bg.withColumnRenamed("p", "bg"), "word")
    const = q.groupBy("query_id").agg(F.sum(F.col("qtf") * F.log(lam * F.col("bg"))).alias("const"))
    gain = voc.join(F.broadcast(q), "word").groupBy("query_id", "spec").agg(F.sum(F.col("qtf") * F.log1p((1 - lam) * F.col("p") / (lam * F.col("bg")))).alias("gain"))
    x = marginal.where("p > 0").crossJoin(F.broadcast(const)).join(gain, ["query_id", "spec"], "left")
    x = with_attribute(x).withColumn("l", F.log("p") + F.col("const") + F.coalesce("gain", F.lit(0.0)))
    out = log_sum_exp(x, ["query_id", "attribute"], "l", "log_p")
    if normalise:
        total = log_sum_exp(out, ["query_id"], "log_p", "total")
        out = out.join(F.broadcast(total), "query_id").withColumn("log_p", F.col("log_p") - F.col("total")).drop("total")
    return ranked(out, ["query_id"], "log_p", "attribute")


def annotate(sentences: DataFrame, sel: DataFrame, voc: DataFrame, bg: DataFrame, lam: float = 0.5, k: int = 1) -> DataFrame:
    """entity_id, sent_no, spec, log_p, rank: the best pairs of its own entity for each sentence."""
    words = sentences.select("entity_id", "sent_no", F.explode(tokens(F.col("sentence"))).alias("word")).groupBy("entity_id", "sent_no", "word").agg(F.count("*").alias("n"))
    words = words.join(bg.withColumnRenamed("p", "bg"), "word")
    const = words.groupBy("entity_id", "sent_no").agg(F.sum(F.col("n") * F.log(lam * F.col("bg"))).alias("const"))
    pairs = sel.where("p > 0").withColumnRenamed("p", "ps")
    gain = words.join(pairs.select("entity_id", "spec"), "entity_id").join(voc, ["spec", "word"])
    gain = gain.groupBy("entity_id", "sent_no", "spec").agg(F.sum(F.col("n") * F.log1p((1 - lam) * F.col("p") / (lam * F.col("bg")))).alias("gain"))
    start = sentences.select("entity_id", "sent_no").join(const, ["entity_id", "sent_no"], "left")
    x = start.join(pairs, "entity_id").join(gain, ["entity_id", "sent_no", "spec"], "left")
    x = x.withColumn("log_p", F.log("ps") + F.coalesce("const", F.lit(0.0)) + F.coalesce("gain", F.lit(0.0)))
    return ranked(x, ["entity_id", "sent_no"], "log_p", "spec", k).select("entity_id", "sent_no", "spec", "log_p", "rank")
