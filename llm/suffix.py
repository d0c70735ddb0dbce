"""Suffix-array deduplication of bytes: every byte covered by a 200-byte string that occurs again is removed."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bytekit import chunks
from .common import keep, map_arrow, table
from .repeats import NO_ID, covered, keyed, repeated_spans, shuffle_parts

LENGTH = 200
#: Bytes of the prefix by which positions are ranked before the first round: as many as a 64-bit rank holds.
START = 8


def mark(docs: DataFrame, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """key, doc, text, spans: the repeated `length`-byte strings of every text (null text: empty), as runs of starts.

    Anchors and window hashes in place of prefix doubling (see `repeats`): runs of windows share the gram of length/2
    bytes with the least hash, runs are compared by hashes of their contents, and only where runs of one anchor
    differ is each window named, by one rolling hash of its `length` bytes.
    """
    return repeated_spans(keyed(docs, id_col, text_col), "byte", length, length // 2)


def double_prefixes(docs: DataFrame, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """key, doc, text, spans as of `mark`, by distributed prefix doubling over all positions.

    A position's rank orders its prefix of `have` bytes, 8 at first.  Each round pairs it with the rank at the offset
    `have` (the last offset is cut so that the prefixes overlap and end at `length`); Spark sorts the pairs by range,
    and a pair's place in that order is the next rank.  Pairs that occur once, and positions whose partner went, are
    dropped, so what is left after the last round are the positions whose `length` bytes occur again.  Between rounds
    the positions of a text are packed in one row; rounds are cut by tables in the shared folder.
    """
    # rows that repeat id and text are rows of their own here
    rows = keep(keyed(docs, id_col, text_col).withColumn("key", F.monotonically_increasing_id()), "rows")
    parts, conf = shuffle_parts(rows), docs.sparkSession.conf
    batch = conf.get("spark.sql.parquet.columnarReaderBatchSize")
    conf.set("spark.sql.parquet.columnarReaderBatchSize", "64")  # a packed row is as wide as 12 times its text

    def first_ranks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for start, stop, data, offsets in chunks(b.column("text")):
                n = np.maximum(np.diff(offsets) - START + 1, 0)
                p = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
                at = p + np.repeat(offsets[:-1], n)
                rank = np.zeros(len(at), np.uint64)
                for k in range(START):
                    rank = (rank << np.uint64(8)) | data[at + k].astype(np.uint64)
                cuts = pa.array(np.append(0, np.cumsum(n)).astype(np.int32))
                packed = pa.ListArray.from_arrays(cuts, pa.array(p.astype(np.int32))), pa.ListArray.from_arrays(cuts, pa.array((rank ^ np.uint64(1 << 63)).view(np.int64)))
                yield pa.RecordBatch.from_arrays([b.column("key").slice(start, stop - start), *packed], ["key", "p", "rank"])

    def pairs(packed: DataFrame, step: int) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for key, ps, ranks in zip(b.column("key"), b.column("p"), b.column("rank")):
                    p, rank = ps.values.to_numpy(), ranks.values.to_numpy()
                    order = np.argsort(p)
                    p, rank = p[order], rank[order]
                    there = np.minimum(np.searchsorted(p, p + step), max(0, len(p) - 1))
                    i = np.flatnonzero(p[there] == p + step)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(i), key.as_py())), pa.array(p[i]), pa.array(rank[i]), pa.array(rank[there[i]])], ["key", "p", "a", "b"])

        return map_arrow(packed, run, "key bigint, p int, a bigint, b bigint")

    packed = keep(map_arrow(rows.select("key", "text"), first_ranks, "key bigint, p array<int>, rank array<bigint>"), "ranks")
    have = START
    while have < length:
        step = min(have, length - have)
        found = pairs(packed, step)
        again = found.groupBy("a", "b").agg(F.count("*").alias("n")).where("n > 1")
        # ids grow with partition and row: over a range sort they are ranks
        names = keep(again.repartitionByRange(parts, "a", "b").sortWithinPartitions("a", "b").select("a", "b", F.monotonically_increasing_id().alias("rank")), "names")
        packed = keep(found.join(names, ["a", "b"]).groupBy("key").agg(F.collect_list("p").alias("p"), F.collect_list("rank").alias("rank")), "ranks")
        have += step
    conf.set("spark.sql.parquet.columnarReaderBatchSize", batch)
    spans = packed.select("key", F.transform("p", lambda p: F.struct(p.alias("p"), F.lit(1).alias("n"))).alias("spans"))
    return rows.join(spans, "key", "left")


def cut(marked: DataFrame, length: int = LENGTH) -> DataFrame:
    """doc, n_bytes, n_removed, n_spans, kept (the bytes left) of `mark`'s rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for doc, text, spans in zip(b.column("doc").to_pylist(), b.column("text"), b.column("spans")):
                raw = (text.as_py() or "").encode("utf-8", "surrogatepass")
                if not spans.is_valid or not len(spans.values):
                    out.append((doc, len(raw), 0, 0, raw))
                    continue
                p, n = (spans.values.field(k).to_numpy().astype(np.int64) for k in ("p", "n"))
                gone = covered(len(raw), p, p + n + length - 1)
                left = np.frombuffer(raw, np.uint8)[~gone].tobytes()
                out.append((doc, len(raw), int(gone.sum()), int(gone[0]) + int((gone[1:] & ~gone[:-1]).sum()), left))
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
            cols = [pa.array(c, t) for c, t in zip(zip(*out), kinds)] if out else [pa.array([], t) for t in kinds]
            yield pa.RecordBatch.from_arrays(cols, ["doc", "n_bytes", "n_removed", "n_spans", "kept"])

    return map_arrow(marked.select("key", "doc", "text", "spans"), run, "doc bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept binary")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _digest(cut(mark(table(spark, sf_dir, "documents").select("doc_id", "text"))))


def doubling_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _digest(cut(double_prefixes(table(spark, sf_dir, "documents").select("doc_id", "text"))))


def _digest(done: DataFrame) -> DataFrame:
    return done.select(F.expr(f"nullif(doc, {NO_ID})").alias("doc_id"), "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


SQL = f"""
with t as (select doc_id, encode(coalesce(text, '')) as b, regexp_extract_all(hex(encode(coalesce(text, ''))), '..') as x from documents),
w as (select doc_id, p, x[p] as x, case when p <= len(x) - {LENGTH - 1} then hash(array_slice(b, p, p + {LENGTH - 1})) end as h
      from (select *, unnest(generate_series(1, len(x)::bigint)) as p from t)),
f as (select doc_id, p, x, count(h) over (partition by h) > 1 as again from w),
g as (select doc_id, p, x, coalesce(p - max(case when again then p end) over (partition by doc_id order by p rows between unbounded preceding and current row) < {LENGTH}, false) as gone from f),
s as (select *, gone and not coalesce(lag(gone) over (partition by doc_id order by p), false) as head from g),
r as (select doc_id, count(*) as n_bytes, count(*) filter (gone) as n_removed, count(*) filter (head) as n_spans, string_agg(x, '' order by p) filter (not gone) as kept from s group by doc_id)
select t.doc_id, coalesce(n_bytes, 0)::bigint as n_bytes, coalesce(n_removed, 0)::bigint as n_removed, coalesce(n_spans, 0)::bigint as n_spans, sha256(unhex(coalesce(kept, ''))) as kept_sha256
from t left join r using (doc_id)
"""
