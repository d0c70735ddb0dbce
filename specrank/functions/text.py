"""Expressions on text, hashes, bands and distributions; all of them stay inside the JVM."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: A token is a run of letters or digits of the lower-cased text; a sentence ends at . ! ? or a line break.
TOKEN = r"[\p{L}\p{N}]+"
SENTENCE_END = r"[.!?\n]+"


def tokens(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(TOKEN), F.lit(0))


def sentences(text: Column) -> Column:
    return F.filter(F.split(text, SENTENCE_END), lambda s: F.trim(s) != "")


def stable_hash(text: Column) -> Column:
    """First 32 bits of the md5 as a LONG: equal in every engine that has md5."""
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("bigint")


def bands(col: Column, edges: list[float], names: list[str]) -> Column:
    """Name of the half-open band that a number lies in: names[i] below edges[i], the last name from the last edge on."""
    out = None
    for edge, name in zip(edges, names):
        out = F.when(col < edge, name) if out is None else out.when(col < edge, name)
    return F.when(col.isNotNull(), out.otherwise(names[-1]))


def normalised(df: DataFrame, key: str | list[str], weight: str, out: str = "p") -> DataFrame:
    """Adds `out`: the share of `weight` in its key's sum."""
    total = F.sum(weight).over(Window.partitionBy(*([key] if isinstance(key, str) else key)))
    return df.withColumn(out, F.col(weight) / total)


def log_sum_exp(df: DataFrame, keys: list[str], value: str, out: str) -> DataFrame:
    """Per key the log of the summed exponentials, the largest taken out first."""
    top = Window.partitionBy(*keys)
    x = df.withColumn("_top", F.max(value).over(top))
    return x.groupBy(*keys).agg((F.first("_top") + F.log(F.sum(F.exp(F.col(value) - F.col("_top"))))).alias(out))


def ranked(df: DataFrame, by: list[str], score: str = "score", tie: str = "entity_id", k: int | None = None, digits: int = 9) -> DataFrame:
    """Adds `rank` from 1: higher scores first, scores that agree to `digits` digits by `tie`."""
    order = Window.partitionBy(*by).orderBy(F.round(score, digits).desc(), F.col(tie))
    out = df.withColumn("rank", F.row_number().over(order))
    return out if k is None else out.where(F.col("rank") <= k)
