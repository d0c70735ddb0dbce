"""Mixing sources to target weights, with DataFrame expressions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import WORD, table

SEED = "mix-1"
MAX_REPEATS = 3.0
CYCLE = 3


def unit_hash(*cols: Column, seed: str = SEED) -> Column:
    """A number in [0, 1) from the md5 of the columns and the seed: equal in every run and engine."""
    text = F.concat_ws(":", *[c.cast("string") for c in cols], F.lit(seed))
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("bigint") / F.lit(float(16**13))


def source_targets(sizes: DataFrame, max_repeats: float = MAX_REPEATS, cycle: int = CYCLE) -> DataFrame:
    """(source, source_size) rows -> source, source_size, weight, target, rate.

    Sources in code-point order, null last, weigh 1..cycle repeating.  The total size is shared by weight;
    no target passes `max_repeats` times its source's size and what is cut is shared again by weight.  Sources
    sorted by cap / weight are capped from the front, so the final share per weight follows from running sums.
    One row per source enters the unpartitioned windows, documents never do: a million sources are some 50 MB there.
    """
    n = F.row_number().over(Window.orderBy(F.col("source").isNull(), F.col("source").cast("binary")))
    w = sizes.withColumn("weight", (F.lit(1) + (n - 1) % cycle).cast("double"))
    w = w.withColumn("cap", F.col("source_size") * F.lit(float(max_repeats)))
    order = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").isNull(), F.col("source").cast("binary"))
    everything = Window.partitionBy()
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    w = (
        w.withColumn("total", F.sum("source_size").over(everything).cast("double"))
        .withColumn("capped_before", F.coalesce(F.sum("cap").over(before), F.lit(0.0)))
        .withColumn("weight_left", F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
    )
    level = (F.col("total") - F.col("capped_before")) / F.col("weight_left")
    # the first source whose cap is not below its share ends the capping; its level holds for all after it
    w = w.withColumn("level", F.when(level * F.col("weight") <= F.col("cap"), level))
    w = w.withColumn("level", F.first("level", ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, 0)))
    target = F.when(F.col("level").isNull(), F.col("cap")).otherwise(F.least(F.col("level") * F.col("weight"), F.col("cap")))
    rate = F.when(F.col("source_size") > 0, F.least(target / F.col("source_size"), F.lit(float(max_repeats)))).otherwise(F.lit(0.0))
    return w.select("source", "source_size", "weight", target.alias("target"), rate.alias("rate"))


def plan_mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: str = SEED) -> DataFrame:
    """`row` (all columns of `docs` as a struct), size, source_size, target, rate and copies; nothing is repeated yet.

    Size is the number of words (null text: 0).  A document is taken floor(rate) times, and once more when the
    hash of its id falls below the fraction of the rate.  Null ids hash as an empty string, repeated rows are
    separate documents that share their draw, an empty table gives an empty result, other columns may have any names.
    """
    size = F.coalesce(F.regexp_count(F.col(f"`{text_col}`").cast("string"), F.lit(WORD)), F.lit(0)).cast("bigint").alias("size")
    source = F.col(f"`{source_col}`").cast("string").alias("source")
    per_source = docs.select(source, size).groupBy("source").agg(F.sum("size").alias("source_size"))
    targets = source_targets(per_source).select(F.col("source").alias("of"), "source_size", "target", "rate")
    sized = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col(f"`{id_col}`").cast("string").alias("id"), source, size)
    whole = F.floor("rate")
    draw = unit_hash(F.coalesce("id", F.lit("")), seed=seed)
    copies = (whole + F.when(draw < F.col("rate") - whole, 1).otherwise(0)).cast("int").alias("copies")
    return sized.join(targets, F.col("source").eqNullSafe(F.col("of")), "left").select("row", "size", "source_size", "target", "rate", copies)


def mix(docs: DataFrame, **names: str) -> DataFrame:
    """The mixed corpus: the columns of `docs`, each row repeated as often as it is taken (0 drops it)."""
    taken = plan_mix(docs, **names).where("copies > 0").select("row", F.explode(F.sequence(F.lit(1), "copies")).alias("copy"))
    return taken.select(*[F.col("row")[c].alias(c) for c in docs.columns])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = plan_mix(table(spark, sf_dir, "documents").select("doc_id", "text", "source"))
    return p.select(F.col("row")["doc_id"].alias("doc_id"), "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))


SQL = rf"""
with d as (
  select doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::bigint as size from documents),
s as (select source, sum(size)::bigint as source_size from d group by source),
w as (select *, (1 + (row_number() over (order by source is null, encode(source)) - 1) % {CYCLE})::double as weight, source_size * {MAX_REPEATS}::double as cap from s),
r as (select *, sum(source_size) over ()::double as total,
        coalesce(sum(cap) over o, 0) as capped_before, sum(weight) over () - coalesce(sum(weight) over o, 0) as weight_left
      from w window o as (order by cap / weight, source is null, encode(source) rows between unbounded preceding and 1 preceding)),
l as (select min(case when (total - capped_before) / weight_left * weight <= cap then cap / weight end) as edge from r),
m as (select first((total - capped_before) / weight_left order by cap / weight, source is null, encode(source)) as level from r, l where cap / weight >= edge),
t as (select source, source_size, case when level is null then cap else least(level * weight, cap) end as target from r left join m on true),
x as (select d.doc_id, d.size, t.source_size, t.target,
        case when t.source_size > 0 then least(t.target / t.source_size, {MAX_REPEATS}::double) else 0 end as rate,
        ('0x' || substr(md5(coalesce(d.doc_id::varchar, '') || ':{SEED}'), 1, 13))::bigint / {float(16**13)!r} as draw
      from d join t on d.source is not distinct from t.source)
select doc_id, size, source_size, target, size * (floor(rate)::bigint + case when draw < rate - floor(rate) then 1 else 0 end) as taken from x
"""
