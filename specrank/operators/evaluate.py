"""Accuracy measures of ranked lists."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def gain_of(grade: Column, kind: str) -> Column:
    return F.pow(F.lit(2.0), grade) - 1 if kind == "exp" else grade.cast("double")


def discounted(rank: Column) -> Column:
    return F.log2(rank + 1.0)


def ndcg(ranked: DataFrame, grades: DataFrame, ks: list[int], gain: str = "exp", by: list[str] | None = None) -> DataFrame:
    """by, k, ndcg; queries whose judged entities are all graded 0 are left out, and a query for which a list is empty counts 0.

    ranked: (query_id, entity_id, rank), plus columns in `by` before query_id such as a model's code.
    """
    by = by or ["query_id"]
    dcg = ranked.where(F.col("rank") <= max(ks)).join(grades, ["query_id", "entity_id"], "left")
    part = gain_of(F.coalesce("grade", F.lit(0)), gain) / discounted(F.col("rank"))
    got = dcg.groupBy(*by).agg(*[F.sum(F.when(F.col("rank") <= k, part).otherwise(0.0)).alias(f"d{k}") for k in ks])
    best = grades.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("grade"), "entity_id"))).where(F.col("rank") <= max(ks))
    part = gain_of(F.col("grade"), gain) / discounted(F.col("rank"))
    ideal = best.groupBy("query_id").agg(*[F.sum(F.when(F.col("rank") <= k, part).otherwise(0.0)).alias(f"i{k}") for k in ks])
    x, lists = ideal.where(F.col(f"i{max(ks)}") > 0), [c for c in by if c != "query_id"]
    if lists:
        x = x.crossJoin(ranked.select(*lists).distinct())  # a row per model or cut
    x = x.join(got, by, "left")
    rows = F.explode(F.array(*[F.struct(F.lit(k).alias("k"), (F.coalesce(F.col(f"d{k}"), F.lit(0.0)) / F.col(f"i{k}")).alias("ndcg")) for k in ks]))
    return x.select(*by, rows.alias("r")).select(*by, "r.*")


def mean_ndcg(values: DataFrame, hard: DataFrame, by: list[str]) -> DataFrame:
    """by, k, subset ("all" or "hard"), ndcg."""
    x = values.join(F.broadcast(hard.select("query_id", "hard").distinct()), "query_id")
    every = x.groupBy(*by, "k").agg(F.avg("ndcg").alias("all"), F.avg(F.when(F.col("hard"), F.col("ndcg"))).alias("hard"))
    subsets = F.explode(F.array(*[F.struct(F.lit(s).alias("subset"), F.col(s).alias("ndcg")) for s in ("all", "hard")]))
    return every.select(*by, "k", subsets.alias("r")).select(*by, "k", "r.*").where("ndcg is not null")


def pool(rankings: list[DataFrame], depth: int) -> DataFrame:
    out = None
    for r in rankings:
        r = r.where(F.col("rank") <= depth).select("query_id", "entity_id")
        out = r if out is None else out.unionByName(r)
    return out.distinct()


def running_dcg(ranked: DataFrame, grades: DataFrame) -> DataFrame:
    x = ranked.join(grades, ["query_id", "entity_id"], "left")
    part = gain_of(F.coalesce("grade", F.lit(0)), "exp") / discounted(F.col("rank"))
    w = Window.partitionBy("query_id").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    return x.select("query_id", "rank", F.sum(part).over(w).alias("dcg"))
