"""Selection models, vocabularies, backgrounds and their mixtures, none of them iterative.

sel: (entity_id, spec, p), what a fan of an entity talks about.  voc: (spec, word, p), the words for a pair.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import normalised, tokens


def spec_words(specs: DataFrame) -> DataFrame:
    """spec, word, n: tokens of attribute name and value."""
    s = specs.select("spec", "attribute", "value").distinct()
    return s.select("spec", F.explode(tokens(F.concat_ws(" ", "attribute", "value"))).alias("word")).groupBy("spec", "word").agg(F.count("*").alias("n"))


def spec_tokens(specs: DataFrame) -> DataFrame:
    """entity_id, word, n: each entity's pairs read as one document."""
    return specs.select("entity_id", "spec").distinct().join(spec_words(specs), "spec").groupBy("entity_id", "word").agg(F.sum("n").alias("n"))


def spec_totals(frequency: DataFrame, words: DataFrame) -> DataFrame:
    """word, n over all entities: what `spec_tokens` adds up to, from `spec_frequency` and `spec_words`."""
    return frequency.join(words, "spec").select("word", (F.col("n") * F.col("n_entities")).alias("n"))


def background(*bags: DataFrame) -> DataFrame:
    """word, p over one or more bags with columns word and n."""
    every = bags[0].select("word", "n")
    for b in bags[1:]:
        every = every.unionByName(b.select("word", "n"))
    counts = every.groupBy("word").agg(F.sum("n").alias("n"))
    total = counts.agg(F.sum("n").alias("total"))
    return counts.crossJoin(F.broadcast(total)).select("word", (F.col("n") / F.col("total")).alias("p"))


def even_selection(specs: DataFrame) -> DataFrame:
    s = specs.select("entity_id", "spec").distinct()
    return s.withColumn("p", 1.0 / F.count("*").over(Window.partitionBy("entity_id")))


def spec_frequency(specs: DataFrame) -> DataFrame:
    return specs.select("entity_id", "spec").distinct().groupBy("spec").agg(F.count("*").alias("n_entities"))


def rarity_selection(specs: DataFrame) -> DataFrame:
    """Weight of a pair within its entity inversely proportional to the number of entities that have it."""
    s = specs.select("entity_id", "spec").distinct().join(spec_frequency(specs), "spec")
    return normalised(s.withColumn("w", 1.0 / F.col("n_entities")), "entity_id", "w").select("entity_id", "spec", "p")


def pair_prior(specs: DataFrame) -> DataFrame:
    """spec, p_spec, p_entity_given_spec: even over distinct pairs, even over the entities that have the pair."""
    f = spec_frequency(specs)
    n = f.agg(F.count("*").alias("n"))
    return f.crossJoin(F.broadcast(n)).select("spec", (1.0 / F.col("n")).alias("p_spec"), (1.0 / F.col("n_entities")).alias("p_entity_given_spec"))


def spec_text_model(specs: DataFrame) -> DataFrame:
    return normalised(spec_words(specs), "spec", "n").select("spec", "word", "p")


def pooled_model(specs: DataFrame, bag: DataFrame, weighting: str = "pooled") -> DataFrame:
    """voc of each pair from all text of its entities; "share" weighs an entity's words by 1 / its number of pairs."""
    s = specs.select("entity_id", "spec").distinct()
    if weighting == "share":
        s = s.withColumn("w", 1.0 / F.count("*").over(Window.partitionBy("entity_id")))
    else:
        s = s.withColumn("w", F.lit(1.0))
    counts = s.join(bag, "entity_id").groupBy("spec", "word").agg(F.sum(F.col("n") * F.col("w")).alias("n"))
    return normalised(counts, "spec", "n").select("spec", "word", "p")


def document_model(*bags: DataFrame) -> DataFrame:
    """entity_id, word, p of each entity's own words."""
    every = bags[0].select("entity_id", "word", "n")
    for b in bags[1:]:
        every = every.unionByName(b.select("entity_id", "word", "n"))
    counts = every.groupBy("entity_id", "word").agg(F.sum("n").alias("n"))
    return normalised(counts, "entity_id", "n").select("entity_id", "word", "p")


def pair_marginal(sel: DataFrame, prior: DataFrame | None = None) -> DataFrame:
    """spec, p: the mean of sel over its entities, or its mean under a prior (entity_id, p)."""
    if prior is not None:
        e = sel.join(prior.withColumnRenamed("p", "pe"), "entity_id")
        return e.groupBy("spec").agg(F.sum(F.col("p") * F.col("pe")).alias("p"))
    n = sel.agg(F.count_distinct("entity_id").alias("n"))
    return sel.groupBy("spec").agg(F.sum("p").alias("s")).crossJoin(F.broadcast(n)).select("spec", (F.col("s") / F.col("n")).alias("p"))


def backoff_selection(specs: DataFrame, marginal: DataFrame, seen: DataFrame, renormalise: bool = True) -> DataFrame:
    """sel for entities that `seen` (entity_id) lacks: the marginal of their pairs."""
    s = specs.select("entity_id", "spec").distinct().join(seen.select("entity_id").distinct(), "entity_id", "left_anti").join(marginal, "spec")
    if not renormalise:
        return s.select("entity_id", "spec", "p")
    return normalised(s.withColumnRenamed("p", "w"), "entity_id", "w").select("entity_id", "spec", "p")


def mix_models(a: DataFrame, b: DataFrame, weight: float, keys: list[str]) -> DataFrame:
    """weight * a + (1 - weight) * b, by a union and a sum instead of a full outer join."""
    x = a.select(*keys, (F.col("p") * weight).alias("p")).unionByName(b.select(*keys, (F.col("p") * (1 - weight)).alias("p")))
    return x.groupBy(*keys).agg(F.sum("p").alias("p"))


def compose(sel: DataFrame, voc: DataFrame) -> DataFrame:
    """entity_id, word, p: chance of a word under an entity, summed over its pairs."""
    v = voc.withColumnRenamed("p", "pv")
    return sel.join(v, "spec").groupBy("entity_id", "word").agg(F.sum(F.col("p") * F.col("pv")).alias("p"))


def popularity_prior(entities: DataFrame, df: DataFrame, key: str) -> DataFrame:
    """entity_id, p by number of rows plus one, of every entity, those without rows included."""
    rows = df.groupBy(F.col(key).cast("bigint").alias("entity_id")).agg(F.count("*").alias("rows"))
    c = entities.select(F.col("entity_id").cast("bigint").alias("entity_id")).distinct().join(rows, "entity_id", "left")
    c = c.select("entity_id", (F.coalesce("rows", F.lit(0)) + 1).alias("n"))
    return c.crossJoin(F.broadcast(c.agg(F.sum("n").alias("total")))).select("entity_id", (F.col("n") / F.col("total")).alias("p"))


def type_as_spec(specs: DataFrame) -> DataFrame:
    """The category as one more pair of every entity."""
    t = specs.where("category is not null").select("entity_id", "category", F.lit("category").alias("attribute"), F.col("category").alias("value")).distinct()
    return specs.unionByName(t.withColumn("spec", F.concat("attribute", F.lit("="), "value")))
