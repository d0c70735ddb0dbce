"""The collections on which the experiments run: specifications, attached texts, queries and judgments."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.text import bands, stable_hash, tokens
from .tables import load, log_props

SIZE_BANDS = ([11, 21, 31, 41], ["tiny", "compact", "regular", "wide", "giant"])
PRICE_BANDS = ([920.0, 940.0, 960.0, 980.0], ["bargain", "low", "middle", "upper", "premium"])
LENGTH_BANDS = ([500, 3000], ["short", "middle", "long"])
LEAN = ("colour", "kind", "brand", "type", "size", "price")
#: Attribute of a planted sentence by its hash modulo 13: upper bounds of half-open ranges.
PLANTED = ((4, "price"), (7, "size"), (9, "type"), (11, "colour"), (12, "kind"), (13, "brand"))


def entity_specs(df: DataFrame, key: str, attributes: dict[str, Column], category: Column | None = None) -> DataFrame:
    """entity_id, category, attribute, value, spec from a wide table; null and blank values give no pair, repeats one."""
    cat = (category if category is not None else F.lit(None)).cast("string")
    wide = df.select(F.col(key).cast("bigint").alias("entity_id"), cat.alias("category"), *[v.cast("string").alias(f"v{i}") for i, v in enumerate(attributes.values())])
    wide = wide.repartition("entity_id")  # the one exchange, of rows that are not exploded yet
    pairs = F.explode(F.array(*[F.struct(F.lit(a).alias("attribute"), F.col(f"v{i}").alias("value")) for i, a in enumerate(attributes)]))
    return with_key(wide.select("entity_id", "category", pairs.alias("s")).select("entity_id", "category", "s.*")).distinct()


def with_key(pairs: DataFrame) -> DataFrame:
    return pairs.where("value is not null and trim(value) <> ''").withColumn("spec", F.concat("attribute", F.lit("="), "value"))


def specs_from_map(df: DataFrame, key: str = "entity_id", column: str = "specs") -> DataFrame:
    """Pairs of a MAP<STRING, ARRAY<STRING>> column."""
    a = df.select(F.col(key).cast("bigint").alias("entity_id"), F.lit(None).cast("string").alias("category"), F.explode(column).alias("attribute", "values"))
    return with_key(a.select("entity_id", "category", "attribute", F.explode("values").alias("value"))).distinct()


def parts(spark: SparkSession, sf_dir: str, full: bool = True) -> DataFrame:
    """Pairs of parts: six attributes with one value each and, in the full profile, the nations and regions that supply them."""
    part = load(spark, sf_dir, "part")
    words = F.split("p_name", " ")
    lean = entity_specs(
        part,
        "p_partkey",
        {"colour": words[0], "kind": words[1], "brand": F.col("p_brand"), "type": F.col("p_type"), "size": bands(F.col("p_size"), *SIZE_BANDS), "price": bands(F.col("p_retailprice"), *PRICE_BANDS)},
        words[1],
    )
    if not full:
        return lean
    places = (
        load(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey").distinct()
        .join(load(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").alias("n_nationkey")), "l_suppkey")
        .join(load(spark, sf_dir, "nation"), "n_nationkey")
        .join(load(spark, sf_dir, "region").withColumnRenamed("r_regionkey", "n_regionkey"), "n_regionkey")
    )
    kinds = part.select(F.col("p_partkey").alias("l_partkey"), words[1].alias("kind"))
    where = entity_specs(places.join(kinds, "l_partkey"), "l_partkey", {"nation": F.col("n_name"), "region": F.col("r_name")}, F.col("kind"))
    return lean.unionByName(where)


def review_sentences(spark: SparkSession, sf_dir: str, lean: DataFrame | None = None) -> DataFrame:
    """entity_id, sent_no, sentence, true_spec: reviews planted for parts whose key ends in 0, 1 or 2.

    lean: the stored lean pairs of the same parts, if there are any already."""
    lean = parts(spark, sf_dir, full=False) if lean is None else lean
    common = (
        load(spark, sf_dir, "documents").where("lang = 'en'").select(F.explode(tokens(F.col("text"))).alias("word")).groupBy("word").count()
        .orderBy(F.desc("count"), "word").limit(200)
    )
    common = common.select(F.row_number().over(Window.orderBy(F.desc("count"), "word")).alias("r"), "word").agg(F.transform(F.array_sort(F.collect_list(F.struct("r", "word"))), lambda x: x["word"]).alias("common"))
    key = F.col("entity_id").cast("string")
    seen = load(spark, sf_dir, "part").where("p_partkey % 10 < 3").select(F.col("p_partkey").cast("bigint").alias("entity_id")).repartition("entity_id")
    s = seen.select("entity_id", F.explode(F.sequence(F.lit(0), F.lit(4))).alias("sent_no")).where(F.col("sent_no") < 2 + stable_hash(F.concat(F.lit("n"), key)) % 4)
    pick = stable_hash(F.concat(key, F.lit("s"), F.col("sent_no").cast("string"))) % 13
    s = s.withColumn("attribute", bands(pick, [e for e, _ in PLANTED[:-1]], [a for _, a in PLANTED]))
    s = s.join(lean.select("entity_id", "attribute", "spec"), ["entity_id", "attribute"]).crossJoin(F.broadcast(common))
    base = F.concat(key, F.lit("_"), F.col("sent_no").cast("string"))
    slots = []
    for j in range(6):
        draw = lambda letter, base=base, j=j: stable_hash(F.concat(base, F.lit(f"{letter}{j}")))
        planted = planted_word(F.col("spec"), (draw("l") % 4).cast("string"))
        slots.append(F.when(draw("p") % 10 < 4, planted).otherwise(F.get("common", (draw("b") % F.size("common")).cast("int"))))
    slots.append(F.when(F.col("sent_no") % 3 == 0, F.col("attribute")))
    return s.select("entity_id", "sent_no", F.concat_ws(" ", *slots).alias("sentence"), F.col("spec").alias("true_spec"))


def planted_word(spec: Column, number: Column) -> Column:
    return F.concat(F.lit("v"), F.substring(F.md5(F.concat(spec, number).cast("binary")), 1, 6))


def doc_specs(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = load(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars").join(load(spark, sf_dir, "labels"), "doc_id", "left")
    return entity_specs(d, "doc_id", {"lang": F.col("lang"), "source": F.col("source"), "length": bands(F.col("n_chars"), *LENGTH_BANDS), "quality": F.col("quality"), "toxic": F.col("toxic")})


def click_text(spark: SparkSession, sf_dir: str, min_clicks: int = 3) -> DataFrame:
    """entity_id, text, clicks: queries of clicked parts, kept from `min_clicks` clicks on."""
    clicks = log_props(load(spark, sf_dir, "events")).where("event_type = 'click' and k is not null")
    c = clicks.select(F.col("k").alias("entity_id"), (F.col("user_id") % 4).cast("int").alias("form"))
    counted = c.groupBy("entity_id", "form").agg(F.count("*").alias("clicks")).where(F.col("clicks") >= min_clicks)
    return counted.join(query_forms(spark, sf_dir), ["entity_id", "form"]).select("entity_id", "form", "text", "clicks")


def query_forms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """entity_id, form, text, category, aspects: four ways to ask for a part."""
    part = load(spark, sf_dir, "part")
    w = F.split("p_name", " ")
    size, price = bands(F.col("p_size"), *SIZE_BANDS), bands(F.col("p_retailprice"), *PRICE_BANDS)
    forms = [(w[0], None), (w[1], size), (F.col("p_brand"), price), (F.col("p_type"), w[0])]
    texts = F.explode(F.array(*[F.struct(F.lit(i).alias("form"), F.concat_ws(" ", a, *([b] if b is not None else [])).alias("text")) for i, (a, b) in enumerate(forms)]))
    return part.select(F.col("p_partkey").cast("bigint").alias("entity_id"), w[1].alias("category"), texts.alias("f")).select("entity_id", "category", "f.*")


def log_tokens(spark: SparkSession, sf_dir: str, min_clicks: int = 3) -> DataFrame:
    """entity_id, word, n of the clicked queries, each repeated by its clicks."""
    t = click_text(spark, sf_dir, min_clicks).select("entity_id", "clicks", F.explode(tokens(F.col("text"))).alias("word"))
    return t.groupBy("entity_id", "word").agg(F.sum("clicks").alias("n"))


def log_targets(spark: SparkSession, sf_dir: str, k: int = 425) -> DataFrame:
    """query_id, entity_id, text, category of queries drawn in md5 order from (part, form)."""
    f = query_forms(spark, sf_dir).withColumn("h", F.md5(F.concat_ws("|", F.col("entity_id").cast("string"), F.col("form").cast("string")).cast("binary")))
    top = f.orderBy("h").limit(k)
    return top.select(F.row_number().over(Window.orderBy("h")).alias("query_id"), "entity_id", "form", "text", "category")


def targets(specs: DataFrame, planted: bool) -> DataFrame:
    """query_id, hard, aspect_no, aspect_text, attribute, value, spec of 20 easy and 20 hard queries over lean pairs.

    Easy queries ask for one pair each, in md5 order; hard query k joins the first 2 + k % 2 of them with distinct
    attributes in an order of its own.  Texts are a planted word of the pair or the last token of its value.
    """
    words = planted_word(F.col("spec"), F.lit("0")) if planted else F.element_at(tokens(F.col("value")), -1)
    pairs = specs.where(F.col("attribute").isin(*LEAN)).select("attribute", "value", "spec").distinct()
    order = Window.orderBy(stable_hash(F.concat(F.lit("q"), "spec")), "spec")
    easy = pairs.orderBy(stable_hash(F.concat(F.lit("q"), "spec")), "spec").limit(20).withColumn("query_id", F.row_number().over(order)).withColumn("aspect_text", words)
    hard = easy.drop("query_id").crossJoin(F.broadcast(easy.sparkSession.range(1, 21).select(F.col("id").cast("int").alias("k"))))
    h = stable_hash(F.concat(F.col("k").cast("string"), F.lit("h"), "spec"))
    hard = hard.withColumn("one", F.row_number().over(Window.partitionBy("k", "attribute").orderBy(h, "spec"))).where("one = 1")
    hard = hard.withColumn("aspect_no", F.row_number().over(Window.partitionBy("k").orderBy(h, "spec"))).where("aspect_no <= 2 + k % 2")
    cols = ["query_id", "hard", "aspect_no", "aspect_text", "attribute", "value", "spec"]
    return easy.withColumn("hard", F.lit(False)).withColumn("aspect_no", F.lit(1)).select(*cols).unionByName(hard.withColumn("query_id", F.col("k") + 20).withColumn("hard", F.lit(True)).select(*cols))


def query_words(aspects: DataFrame, by: tuple[str, ...] = ("query_id",), text: str = "aspect_text") -> DataFrame:
    """Bag of words of each query (or of each of its aspects)."""
    return aspects.select(*by, F.explode(tokens(F.col(text))).alias("word")).groupBy(*by, "word").agg(F.count("*").alias("qtf"))


def grades(pool: DataFrame, wanted: DataFrame, specs: DataFrame) -> DataFrame:
    """query_id, entity_id, grade 0..4: the share of a query's pairs that the entity has, a neighbouring band counting half."""
    order = {"size": SIZE_BANDS[1], "price": PRICE_BANDS[1]}
    place = lambda value: F.coalesce(*[F.when(F.col("attribute") == a, F.array_position(F.array(*map(F.lit, names)), F.col(value))) for a, names in order.items()])
    have = specs.select("entity_id", "attribute", F.col("value").alias("has"))
    want = wanted.select("query_id", "aspect_no", "attribute", "value")
    near = pool.select("query_id", "entity_id").distinct().join(F.broadcast(want), "query_id").join(have, ["entity_id", "attribute"], "left")
    credit = F.when(F.col("value") == F.col("has"), 1.0).when(F.abs(place("value") - place("has")) == 1, 0.5).otherwise(0.0)
    best = near.withColumn("credit", credit).groupBy("query_id", "entity_id", "aspect_no").agg(F.max("credit").alias("credit"))
    return best.groupBy("query_id", "entity_id").agg(F.floor(4 * F.sum("credit") / F.count("*")).cast("int").alias("grade"))


def conversation_specs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of conversations: a band of their number of turns and whether a system turn opens them."""
    c = load(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.count("*").alias("turns"), F.max((F.col("role") == "system").cast("int")).alias("system"))
    return entity_specs(c, "conv_id", {"turns": bands(F.col("turns"), [4, 7], ["few", "some", "many"]), "system": F.when(F.col("system") == 1, "yes").otherwise("no")})


def conversation_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """entity_id, kind, word, n: what users say and what they are answered, as two kinds of text."""
    t = load(spark, sf_dir, "conversations").where("role in ('user', 'assistant')")
    words = t.select(F.col("conv_id").alias("entity_id"), F.when(F.col("role") == "user", "user").otherwise("reply").alias("kind"), F.explode(tokens(F.col("text"))).alias("word"))
    return words.groupBy("entity_id", "kind", "word").agg(F.count("*").alias("n"))


def passage_hits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """item_id, doc_id: documents that hold a benchmark passage character for character.

    They meet by the passage's longest inner word (its first and last may be parts of longer words in a document) and
    are then compared; passages without inner words are looked for in every document.
    """
    inner = lambda t: F.split(t, r"\s")
    words = inner(F.col("text"))
    longest = F.array_max(F.transform(F.slice(words, 2, F.greatest(F.size(words) - 2, F.lit(0))), lambda x: F.struct(F.length(x).alias("n"), x.alias("word"))))
    b = load(spark, sf_dir, "benchmark").where("text is not null").select("item_id", F.col("text").alias("passage"), longest["word"].alias("word"))
    d = load(spark, sf_dir, "documents").select("doc_id", "text").where("text is not null")
    met = d.select("doc_id", "text", F.explode(F.array_distinct(inner(F.col("text")))).alias("word")).join(b, "word").where("contains(text, passage)")
    short = d.join(b.where("word is null"), F.expr("contains(text, passage)"))
    return met.select("item_id", "doc_id").unionByName(short.select("item_id", "doc_id"))
