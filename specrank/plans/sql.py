"""The SQL surface: trained models as views, text functions, and an interactive search function."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from ..functions.text import SENTENCE_END, TOKEN
from .world import World

#: The interactive function holds its postings in one process; larger indexes are for `search`.
INTERACTIVE_LIMIT = 2_000_000


def register(spark: SparkSession, sf_dir: str, code: str = "rare+doc", kind: str = "full") -> World:
    """Views specs, bg and postings, functions text_tokens and text_sentences."""
    w = World(spark, sf_dir)
    w.full.createOrReplaceTempView("specs")
    w.bg(kind).createOrReplaceTempView("bg")
    w.postings(code, kind).createOrReplaceTempView("postings")
    spark.sql(f"create or replace temporary function text_tokens(t string) returns array<string> return regexp_extract_all(lower(t), r'{TOKEN}', 0)")
    spark.sql(f"create or replace temporary function text_sentences(t string) returns array<string> return filter(split(t, r'{SENTENCE_END}'), s -> trim(s) <> '')")
    return w


def register_search(spark: SparkSession, w: World, code: str = "rare+doc", kind: str = "full") -> None:
    """product_search(query, k): ranks over an index of checked size, shipped with the function."""
    postings = w.postings(code, kind)
    if postings.limit(INTERACTIVE_LIMIT + 1).count() > INTERACTIVE_LIMIT:
        raise ValueError("the index is too large for the interactive function")
    table: dict[str, list[tuple[int, float]]] = {}
    for word, entity, gain in postings.select("word", "entity_id", "gain").toLocalIterator():
        table.setdefault(word, []).append((entity, gain))

    @udtf(returnType="entity_id bigint, score double")
    class ProductSearch:
        def eval(self, query: str, k: int):
            import re
            from collections import defaultdict

            score: dict[int, float] = defaultdict(float)
            for word in re.findall(r"[^\W_]+", query.lower()):
                for entity, gain in table.get(word, ()):
                    score[entity] += gain
            yield from sorted(score.items(), key=lambda x: (-round(x[1], 9), x[0]))[:k]

    spark.udtf.register("product_search", ProductSearch)
