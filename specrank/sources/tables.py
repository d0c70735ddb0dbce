"""Reading and storing: the given tables, other catalogue feeds, crawled pages, JSON logs, trained models."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_MEMO: dict[tuple, DataFrame] = {}
_KEPT: dict[tuple, object] = {}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_any(spark: SparkSession, path: str, fmt: str, schema: str | None = None, **options: str) -> DataFrame:
    """Catalogue feeds in any format Spark reads (csv, json, orc, text, jdbc); an explicit schema instead of inference."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors see; a temporary one only where none is named and all run on this machine (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if spark.sparkContext.master.split("[")[0] != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        named = f"file://{tempfile.mkdtemp(prefix='specrank-')}"
        spark.sparkContext.setCheckpointDir(named)
    return named.rstrip("/")


def store(df: DataFrame, name: str) -> DataFrame:
    """Writes a table to the shared folder and reads it back: cuts lineage, survives lost executors."""
    path = f"{shared_dir(df.sparkSession)}/specrank/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def memo(spark: SparkSession, sf_dir: str, name: str, build) -> DataFrame:
    """One stored table per application, input folder and name: queries share trained models through it.

    Input folders are taken not to change while an application runs; `forget` drops what was stored.
    """
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _MEMO:
        _MEMO[key] = store(build(), name)
    return _MEMO[key]


def keep(spark: SparkSession, sf_dir: str, name: str, build):
    """One small value of the driver per application, input folder and name, beside the tables of `memo`."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _KEPT:
        _KEPT[key] = build()
    return _KEPT[key]


def forget(sf_dir: str | None = None) -> None:
    """Forgets stored tables, of one input folder or of all, so that they are built again."""
    for made in (_MEMO, _KEPT):
        for key in [k for k in made if sf_dir in (None, k[1])]:
            del made[key]


def save_model(df: DataFrame, path: str, version: str) -> None:
    """Appends one version of a model table; readers prune by `model_version`."""
    df.withColumn("model_version", F.lit(version)).write.mode("append").partitionBy("model_version").parquet(path)


def load_model(spark: SparkSession, path: str, version: str) -> DataFrame:
    return spark.read.parquet(path).where(F.col("model_version") == version).drop("model_version")


def save_index(postings: DataFrame, table: str, buckets: int) -> None:
    """Postings bucketed by word and sorted by gain: a literal word reads one bucket (auto-bucketed scan off)."""
    postings.write.mode("overwrite").bucketBy(buckets, "word").sortBy("word", "gain").saveAsTable(table)


def log_props(events: DataFrame) -> DataFrame:
    """event_id, ts, user_id, event_type, k: the entity number in an event's JSON properties."""
    return events.select("event_id", "ts", "user_id", "event_type", F.expr("try_cast(get_json_object(props, '$.k') as bigint)").alias("k"))


def page_text(html: Column) -> dict[str, Column]:
    """Title and body of a page by expressions: comments, scripts, styles and tags give way to blanks."""
    bare = F.regexp_replace(html, r"(?is)<!--.*?-->|<(script|style)\b.*?</(script|style)>", " ")
    return {"title": F.regexp_extract(html, r"(?is)<title[^>]*>(.*?)</title>", 1), "body": F.trim(F.regexp_replace(F.regexp_replace(bare, r"(?s)<[^>]*>", " "), r"\s+", " "))}


def page_specs(pages: DataFrame) -> DataFrame:
    """Pairs of crawled pages: scheme, last part of the host, whether the address carries parameters."""
    host = F.regexp_extract("url", r"^[a-z]+://([^/?#:]*)", 1)
    pairs = F.explode(
        F.array(
            *[
                F.struct(F.lit(a).alias("attribute"), v.alias("value"))
                for a, v in (
                    ("scheme", F.regexp_extract("url", r"^([a-z]+)://", 1)),
                    ("suffix", F.regexp_extract(host, r"([^.]*)$", 1)),
                    ("tracked", F.when(F.instr("url", "?") > 0, "yes").otherwise("no")),
                )
            ]
        )
    )
    return pages.select(F.col("page_id").alias("entity_id"), pairs.alias("s")).select("entity_id", "s.*").where("value <> ''")
