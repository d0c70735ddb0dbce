"""Which windows of a fixed length occur again elsewhere: the search shared by the two substring operators.

A window is `length` consecutive symbols (bytes or words) of one text.  Comparing every window with every other
would shuffle one row per symbol; instead:

1. Every window has an *anchor*: among its grams of `gram` symbols the one with the least hash, the first on ties.
   Neighbouring windows share anchors, so a text falls into runs of windows, one row each: the anchor's hash, a
   hash of the run's whole content, its place.  Equal windows have equal anchors at equal distances.
2. Runs are counted by (anchor, content) with partial aggregation.  An anchor that occurs once is dropped.  Where
   all runs of an anchor have the same content, their windows share one verdict.
3. Only where an anchor has several contents are windows named one by one, once per distinct content: one array of
   window hashes travels with each.  Anchors with very many contents are cut into parts by the window hashes, so
   that no task gathers a group without bound.
4. Verdicts go back to the runs, and from there to the texts, which are shuffled once, by row key.

Runs are found twice rather than kept: finding them costs a few nanoseconds a byte, keeping them much of a shuffle.

Windows are compared by 64-bit names under an equal 64-bit anchor name.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .bytekit import Rolling, byte_symbols, chunks, mix, sliding_min, word_bounds
from .common import keep, map_arrow

NO_ID = (1 << 63) - 1
EVERYWHERE = -(1 << 62)
#: Contents of one anchor that go to the same part.
PART = 20_000
_GOLD = np.uint64(0x9E3779B97F4A7C15)


def symbols(unit: str, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The symbols of a chunk and the first symbol of each row (rows + 1)."""
    if unit == "byte":
        return byte_symbols(data), offsets
    starts, ends, first = word_bounds(data, offsets)
    return (Rolling(byte_symbols(data)).at(starts, ends) if len(starts) else np.zeros(0, np.uint64)), first


def find_runs(roll: Rolling, first: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, ...]:
    """row, first window, number of windows, anchor name, content name of every run of a chunk."""
    empty = tuple(np.zeros(0, t) for t in (np.int64, np.int64, np.int64, np.uint64, np.uint64))
    if len(roll.prefix) - 1 < length:
        return empty
    g = roll.windows(gram)
    keys = (g & np.uint64(0xFFFFFFFF00000000)) | np.arange(len(g), dtype=np.uint64)
    anchor = (sliding_min(keys, length - gram + 1) & np.uint64(0xFFFFFFFF)).astype(np.int64)
    row = np.repeat(np.arange(len(first) - 1), np.diff(first))
    p = np.flatnonzero(row[: len(anchor)] == row[length - 1 :])
    if not len(p):
        return empty
    a = anchor[p]
    heads = np.flatnonzero(np.r_[True, (a[1:] != a[:-1]) | (p[1:] != p[:-1] + 1)])
    tails = np.append(heads[1:], len(p)) - 1
    p1, p2, at = p[heads], p[tails], a[heads]
    content = mix(roll.at(p1, p2 + length) + (at - p1).astype(np.uint64) * _GOLD)
    return row[p1], p1 - first[row[p1]], p2 - p1 + 1, g[at], content


def keyed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", carry: Column | None = None) -> DataFrame:
    """key, doc, text: rows that repeat id and text share a key (and so their verdict); a null id counts as the largest.

    `carry`, if given, is a further column `carried`.
    """
    doc, text = F.col(f"`{id_col}`").cast("bigint"), F.col(f"`{text_col}`").cast("string")
    more = [] if carry is None else [carry.alias("carried")]
    return docs.select(F.xxhash64(doc, text).alias("key"), F.coalesce(doc, F.lit(NO_ID)).alias("doc"), text.alias("text"), *more)


def _batch_runs(b: pa.RecordBatch, unit: str, length: int, gram: int) -> tuple[np.ndarray, ...]:
    """row, first window, windows, anchor, content of all runs of a batch; content names include the anchor's."""
    found = []
    for start, _, data, offsets in chunks(b.column("text")):
        s, first = symbols(unit, data, offsets)
        row, p, n, anchor, content = find_runs(Rolling(s), first, length, gram)
        found.append((row + start, p, n, anchor, mix(content ^ mix(anchor))))
    if not found:
        return tuple(np.zeros(0, t) for t in (np.int64, np.int64, np.int64, np.uint64, np.uint64))
    return tuple(np.concatenate(x) for x in zip(*found))


def count_runs(rows: DataFrame, unit: str, length: int, gram: int) -> DataFrame:
    """anchor, content, occurs, least, most: each content once per batch of texts, with its least and largest document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            row, _, _, anchor, content = _batch_runs(b, unit, length, gram)
            order = np.argsort(content, kind="stable")
            content, anchor, doc = content[order], anchor[order], b.column("doc").to_numpy()[row[order]]
            heads = np.flatnonzero(np.r_[True, content[1:] != content[:-1]]) if len(content) else np.zeros(0, np.int64)
            least = np.minimum.reduceat(doc, heads) if len(heads) else doc
            most = np.maximum.reduceat(doc, heads) if len(heads) else doc
            cols = (anchor[heads].view(np.int64), content[heads].view(np.int64), np.diff(np.append(heads, len(content))), least, most)
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], ["anchor", "content", "occurs", "least", "most"])

    return map_arrow(rows.select("doc", "text"), run, "anchor bigint, content bigint, occurs bigint, least bigint, most bigint")


def place_runs(rows: DataFrame, unit: str, length: int, gram: int) -> DataFrame:
    """key, content, at: where each run is; `at` holds its first window and, in the low 32 bits, its number of windows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            row, p, n, _, content = _batch_runs(b, unit, length, gram)
            cols = (b.column("key").to_numpy()[row], content.view(np.int64), (p << 32) | n)
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], ["key", "content", "at"])

    return map_arrow(rows.select("key", "text"), run, "key bigint, content bigint, at bigint")


def _name_windows(texts: DataFrame, unit: str, length: int) -> DataFrame:
    """Of each wanted run (column `wanted` of the texts) its window names, cut into parts."""
    names = ["anchor", "part", "content", "occurs", "least", "at", "names"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            wanted = b.column("wanted")
            cuts = np.append(0, np.cumsum(wanted.value_lengths().to_numpy()))
            flat = wanted.flatten()
            f = {k: flat.field(k).to_numpy() for k in ("anchor", "content", "occurs", "least", "p", "n", "parts")}
            for start, stop, data, offsets in chunks(b.column("text")):
                s, first = symbols(unit, data, offsets)
                w = Rolling(s).windows(length)
                i = np.arange(cuts[start], cuts[stop])
                row = np.repeat(np.arange(stop - start), np.diff(cuts[start : stop + 1]))
                p, n, parts = (f[k][i].astype(np.int64) for k in ("p", "n", "parts"))
                run_of = np.repeat(np.arange(len(i)), n)
                at = np.arange(len(run_of)) - np.repeat(np.cumsum(n) - n, n)
                h = w[(first[row] + p)[run_of] + at]
                part = ((h >> np.uint64(20)) % parts[run_of].astype(np.uint64)).astype(np.int64)
                if (parts > 1).any():
                    order = np.lexsort((at, part, run_of))
                    run_of, at, h, part = run_of[order], at[order], h[order], part[order]
                heads = np.flatnonzero(np.r_[True, (run_of[1:] != run_of[:-1]) | (part[1:] != part[:-1])]) if len(run_of) else np.zeros(0, np.int64)
                list_at = pa.array(np.append(heads, len(h)).astype(np.int32))
                src = i[run_of[heads]]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(f["anchor"][src]), pa.array(part[heads].astype(np.int32)), pa.array(f["content"][src]), pa.array(f["occurs"][src]), pa.array(f["least"][src]),
                        pa.ListArray.from_arrays(list_at, pa.array(at.astype(np.int32))), pa.ListArray.from_arrays(list_at, pa.array(h.view(np.int64))),
                    ],
                    names,
                )

    # all columns of the dealt texts are named, so that this exchange is the one that the verdicts come back to
    return map_arrow(texts.select("key", "doc", "text", "wanted"), run, "anchor bigint, part int, content bigint, occurs bigint, least bigint, at array<int>, names array<bigint>")


def _judge(named: DataFrame, mode: str) -> DataFrame:
    """Compares the windows of each (anchor, part): spans of windows that occur again.

    mode "earlier" (`occurs` holds the largest document of a content): the spans name each recurring window once, in a
    content of the first document that has it, which is its bound.
    """
    parts = int(named.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = named.repartition(parts, "anchor", "part").sortWithinPartitions("anchor", "part")

    def judge(t: pa.Table) -> pa.RecordBatch:
        t = t.combine_chunks()
        one = lambda c: pa.concat_arrays(t[c].chunks)
        at, names = one("at"), one("names")
        size = at.value_lengths().to_numpy()
        owner = np.repeat(np.arange(t.num_rows), size)
        at, h = at.flatten().to_numpy(), names.flatten().to_numpy().view(np.uint64)
        anchor = t["anchor"].to_numpy().view(np.uint64)
        _, inverse = np.unique(h ^ mix(anchor)[owner], return_inverse=True)
        m = int(inverse.max()) + 1 if len(inverse) else 0
        if mode == "anywhere":
            seen = np.bincount(inverse, weights=t["occurs"].to_numpy()[owner], minlength=m)[inverse]
            bound = np.where(seen >= 2, np.int64(EVERYWHERE), np.int64(NO_ID))
        else:
            least = np.full(m, NO_ID, np.int64)
            np.minimum.at(least, inverse, t["least"].to_numpy()[owner])
            most = np.zeros(m, np.int64)
            np.maximum.at(most, inverse, t["occurs"].to_numpy()[owner])
            bound = np.where((most > least)[inverse] & (least[inverse] == t["least"].to_numpy()[owner]), least[inverse], np.int64(NO_ID))
        if len(owner):
            heads = np.flatnonzero(np.r_[True, (owner[1:] != owner[:-1]) | (bound[1:] != bound[:-1]) | (at[1:] != at[:-1] + 1)])
        else:
            heads = np.zeros(0, np.int64)
        n = np.diff(np.append(heads, len(owner)))
        use = bound[heads] != NO_ID
        heads, n = heads[use], n[use]
        cols = (t["content"].to_numpy()[owner[heads]], at[heads], n.astype(np.int32), bound[heads])
        return pa.RecordBatch.from_arrays([pa.array(c) for c in cols], ["content", "at", "n", "bound"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for b in batches:
            if not b.num_rows:
                continue
            a, p = b.column("anchor").to_numpy(), b.column("part").to_numpy()
            change = np.flatnonzero((a[1:] != a[:-1]) | (p[1:] != p[:-1])) + 1
            if held:
                last = held[-1]
                if (last.column("anchor")[-1].as_py(), last.column("part")[-1].as_py()) != (a[0], p[0]):
                    yield judge(pa.Table.from_batches(held))
                    held = []
            if len(change):
                cut = int(change[-1])
                yield judge(pa.Table.from_batches([*held, b.slice(0, cut)]))
                held, b = [], b.slice(cut)
            held.append(b)
        if held:
            yield judge(pa.Table.from_batches(held))

    return map_arrow(rows, run, "content bigint, at int, n int, bound bigint")


def shuffle_parts(df: DataFrame) -> int:
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def recurring_runs(rows: DataFrame, unit: str, length: int, gram: int, mode: str) -> DataFrame:
    """key, content, at, anchor, occurs, least, contents, low of the runs of `keyed` rows whose anchor recurs.

    mode "anywhere": the anchor occurs twice or more in all.  mode "earlier": it occurs in several documents; `occurs`
    is then the largest document of the content, `least` its smallest, `low` the smallest of the anchor.
    """
    facts = [F.sum("occurs").alias("occurs")] if mode == "anywhere" else [F.min("least").alias("least"), F.max("most").alias("most")]
    counted = count_runs(rows, unit, length, gram).select("anchor", "content", *(["occurs"] if mode == "anywhere" else ["least", "most"]))
    # dealt by anchor, so that neither the sums by content nor those by anchor need another exchange
    contents = counted.repartition(shuffle_parts(rows), "anchor").groupBy("anchor", "content").agg(*facts)
    anchor = Window.partitionBy("anchor")
    if mode == "anywhere":
        contents = contents.withColumn("least", F.lit(EVERYWHERE)).withColumn("low", F.lit(EVERYWHERE))
        again = F.sum("occurs").over(anchor) > 1
    else:
        contents = contents.withColumn("low", F.min("least").over(anchor)).withColumnRenamed("most", "occurs")
        again = F.col("low") < F.max("occurs").over(anchor)
    contents = contents.withColumn("contents", F.count("*").over(anchor)).withColumn("again", again).where("again")
    contents = keep(contents.select("anchor", "content", "occurs", "least", "contents", "low"), "contents")
    return keep(place_runs(rows, unit, length, gram).join(contents, "content"), "hits")


def place() -> list:
    """First window and number of windows of a run's `at`."""
    return [F.shiftright("at", 32).cast("int").alias("p"), F.col("at").bitwiseAND(0xFFFFFFFF).cast("int").alias("n")]


def window_verdicts(dealt: DataFrame, hits: DataFrame, unit: str, length: int, mode: str) -> DataFrame:
    """content, at, n, bound (see `_judge`) for the contents of anchors that have several."""
    firsts = [F.first(c).alias(c) for c in ("key", "at", "anchor", "occurs", "least", "contents")]
    part = F.ceil(F.col("contents") / PART).cast("int").alias("parts")
    one = hits.where("contents > 1").groupBy("content").agg(*firsts)
    wanted = one.groupBy("key").agg(F.collect_list(F.struct("anchor", "content", "occurs", "least", *place(), part)).alias("wanted"))
    # rows that share a key name the same windows again, which changes neither a minimum nor whether a count is 2 or more
    return _judge(_name_windows(dealt.join(wanted.hint("shuffle_hash"), "key"), unit, length), mode)


def repeated_spans(rows: DataFrame, unit: str, length: int, gram: int) -> DataFrame:
    """key, doc, text, spans of `keyed` rows; spans: array of (p, n), n windows from window p on that occur twice or
    more in all, the same text included.  Texts without spans have null."""
    hits = recurring_runs(rows, unit, length, gram, "anywhere")
    dealt = rows.repartition(shuffle_parts(rows), "key")
    verdicts = window_verdicts(dealt, hits, unit, length, "anywhere")
    alone = hits.where("contents = 1").select("key", *place())
    start = F.shiftright("at", 32).cast("int")
    judged = hits.where("contents > 1").select("key", "content", start.alias("from")).join(verdicts, "content").select("key", (F.col("from") + F.col("at")).alias("p"), "n")
    spans = alone.unionByName(judged).groupBy("key").agg(F.collect_list(F.struct("p", "n")).alias("spans"))
    return dealt.join(spans.hint("shuffle_hash"), "key", "left")


def covered(size: int, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Marks of 0..size-1 that lie in one of the intervals [start, end)."""
    d = np.zeros(size + 1, np.int32)
    np.add.at(d, starts, 1)
    np.add.at(d, ends, -1)
    return np.cumsum(d[:-1]) > 0
