"""Session helpers shared by the operators of this folder."""

from __future__ import annotations

import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: A word: a run of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"
#: Arrow batches handed to Python hold at most this many bytes, so a worker's memory does not follow text length.
BATCH_BYTES = 4 << 20
#: Links that `forest` holds before it passes their spanning stars on.
FOREST_ROWS = 500_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def prepare(spark: SparkSession) -> None:
    """Bounds the size of Arrow batches (a run-time setting) and makes sure that a shared folder is named."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "10000")
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))
    shared_dir(spark)


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors see: `spark.checkpoint.dir`; one of our own only where that is unset (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        named = f"file://{tempfile.mkdtemp(prefix='shared-')}"
        spark.sparkContext.setCheckpointDir(named)
    return named


def keep(df: DataFrame, label: str) -> DataFrame:
    """Writes `df` once as a table in the shared folder and reads it back: lineage ends here and no lost executor matters."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/llm-work/{label}-{uuid.uuid4().hex}"
    schema = df.schema
    df.write.option("compression", "zstd").parquet(path)
    del df
    release(spark)
    return spark.read.schema(schema).parquet(path)


def release(spark: SparkSession) -> None:
    """Lets Spark delete shuffle files that no live plan needs; otherwise they stay until the driver's next collection."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def map_arrow(df: DataFrame, fn: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str | T.StructType) -> DataFrame:
    prepare(df.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from fn(batches)
        finally:
            trim()

    return df.mapInArrow(run, schema)


def trim() -> None:
    """Gives freed memory back to the system, so that an idle worker does not hold what its last task needed."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # not glibc
        return


def stars(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(smallest id, other id) for every id that links (a, b) tie to a smaller one: the same components, as stars."""
    ids, ends = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = ends[: len(a)], ends[len(a) :]
    root = np.arange(len(ids))
    while True:
        low = np.minimum(root[x], root[y])
        new = root.copy()
        np.minimum.at(new, root[x], low)
        np.minimum.at(new, root[y], low)
        while not np.array_equal(new, new[new]):
            new = new[new]
        if np.array_equal(new, root):
            break
        root = new
    other = root != np.arange(len(ids))
    return ids[root[other]], ids[other]


def forest(links: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A task's links (a, b) as spanning stars of up to FOREST_ROWS of them at a time: fewer rows, shorter chains."""
    held, rows = [], 0

    def flush() -> pa.RecordBatch:
        a, b = (np.concatenate([h.column(c).to_numpy() for h in held] or [np.zeros(0, np.int64)]) for c in ("a", "b"))
        return pa.RecordBatch.from_arrays([pa.array(c) for c in stars(a, b)], ["a", "b"])

    for link in links:
        held.append(link)
        rows += link.num_rows
        if rows >= FOREST_ROWS:
            yield flush()
            held, rows = [], 0
    yield flush()


def connected(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """Smallest node that each node of `edges` can reach, as (node, component_id).

    Alternating star contraction: every round first hangs each node's larger neighbours under its smallest
    neighbour, then its smaller neighbours likewise; the number of rounds grows with the logarithm of the longest
    chain.  Minima are partial aggregates, but the join that follows brings a hub's rows (two numbers for each
    neighbour) to one task, which spills and streams them.  Rounds are cut by tables in the shared folder.  Nodes
    without edges do not appear.
    """
    fingerprint = lambda e: e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    e = edges.select(F.col(a).alias("u"), F.col(b).alias("v")).where("u is not null and v is not null and u <> v")
    e = keep(e.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "edges")
    # links that are stars already settle in one round
    last = fingerprint(e)
    for _ in range(max_rounds):
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        low2 = large.groupBy("u").agg(F.min("v").alias("m"))
        small = (
            large.join(low2, "u").select(F.explode(F.array("u", "v")).alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        )
        e = keep(small, "edges")
        seen = fingerprint(e)
        if seen == last:
            break
        last = seen
    else:
        raise RuntimeError("components did not settle")
    star = e.select(F.col("u").alias("node"), F.col("v").alias("component_id"))
    return star.unionByName(e.select(F.col("v").alias("node"), F.col("v").alias("component_id")).distinct())
