"""A prior over words per attribute, mined from how sentences mention attribute names."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.text import normalised, tokens


def sentence_words(sentences: DataFrame) -> DataFrame:
    """sid, word: the distinct words of each sentence of (sid, sentence) rows."""
    return sentences.select("sid", F.explode(F.array_distinct(tokens(F.col("sentence")))).alias("word"))


def attribute_occurrence(words: DataFrame, attributes: DataFrame) -> DataFrame:
    """sid, attribute, occ: the share of an attribute name's distinct words that a sentence has."""
    names = attributes.select("attribute", F.array_distinct(tokens(F.col("attribute"))).alias("w"))
    names = names.select("attribute", F.explode("w").alias("word"), (1.0 / F.size("w")).alias("share"))
    return words.join(F.broadcast(names), "word").groupBy("sid", "attribute").agg(F.sum("share").alias("occ"))


def npmi_value(both: Column, word: Column, attribute: Column, n: Column) -> Column:
    """Normalised pointwise mutual information, 1 where everything occurs together everywhere."""
    value = F.log(both * n / (word * attribute)) / -F.log(both / n)
    return F.when(both >= n, 1.0).otherwise(F.least(F.greatest(value, F.lit(-1.0)), F.lit(1.0)))


def npmi(sentences: DataFrame, attributes: DataFrame) -> DataFrame:
    """attribute, word, i; pairs that never share a sentence have no row."""
    words = sentence_words(sentences)
    occ = attribute_occurrence(words, attributes)
    c_word = words.groupBy("word").agg(F.count("*").cast("double").alias("cw"))
    c_attr = occ.groupBy("attribute").agg(F.sum("occ").alias("ca"))
    both = occ.join(words, "sid").groupBy("attribute", "word").agg(F.sum("occ").alias("cwa"))
    n = sentences.agg(F.count("*").cast("double").alias("n"))
    x = both.join(c_word, "word").join(F.broadcast(c_attr), "attribute").crossJoin(F.broadcast(n))
    return x.select("attribute", "word", npmi_value(F.col("cwa"), F.col("cw"), F.col("ca"), F.col("n")).alias("i"))


def cooccurrence_prior(sentences: DataFrame, attributes: DataFrame) -> DataFrame:
    """attribute, word, p: positive values, normalised per attribute."""
    return normalised(npmi(sentences, attributes).where("i > 0"), "attribute", "i").select("attribute", "word", "p")
