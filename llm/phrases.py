"""Substring deduplication of words with sharded repeated-phrase automata.

1. Passages are confirmed: windows of 50 words that start in several documents are found by anchors and named once, in
   the first document that has them (`repeats`); neighbouring ones make a passage.  The table of passages holds each
   recurring window once, however many copies there are.
2. Passages are dealt to shards by anchor.  A shard's passages are cut into blocks of 25 words, so that every window
   holds a whole block, and compiled into an Aho-Corasick automaton; shards hold a bounded number of words.
3. Every stretch of a document whose anchor recurs is streamed through the automaton of its shard.  Where a block
   occurs, the words around it are compared with the passage, and what agrees over a window or more in a passage
   of an earlier document is covered.  Nothing else marks a word.  Busy shards are copied to several tasks.
4. Covered words are cut from the texts.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .bytekit import chunks, mix, word_bounds
from .common import keep, map_arrow, table
from .repeats import NO_ID, covered, keyed, place, recurring_runs, shuffle_parts, symbols, window_verdicts

LENGTH = 50
GRAM = 12
#: Words of passages in one automaton, about: 100 bytes each.
SHARD_WORDS = 200_000
#: Stretches that one task streams through its automaton, about.
STRETCHES = 50_000
#: Places of one block in a shard's passages; a block with more gives way to the whole windows that hold it.
PLACES = 16


class Phrases:
    """The automaton of some passages (bound, 64-bit words as bytes)."""

    def __init__(self, passages: list[tuple[int, bytes]], length: int):
        self.passages, self.length, self.block = passages, length, length // 2
        blocks: dict[tuple, list[tuple[int, int]]] = defaultdict(list)
        letters = [self.letters(body) for _, body in passages]
        for i, word in enumerate(letters):
            for at in range(0, len(word) - self.block + 1, self.block):
                blocks[word[at : at + self.block]].append((i, at))
        windows: dict[tuple, int] = {}
        self.automaton = ahocorasick.Automaton(ahocorasick.STORE_ANY, ahocorasick.KEY_SEQUENCE)
        for key, places in blocks.items():
            if len(places) <= PLACES:
                self.automaton.add_word(key, places)
                continue
            for i, at in places:
                for p in range(max(0, at + self.block - length), min(at, len(letters[i]) - length) + 1):
                    key = letters[i][p : p + length]
                    windows[key] = min(windows.get(key, NO_ID), passages[i][0])
        for key, bound in windows.items():
            self.automaton.add_word(key, bound)
        self.automaton.make_automaton()

    @staticmethod
    def letters(body: bytes) -> tuple[int, ...]:
        return tuple(np.frombuffer(body, np.uint32)[::2].tolist())

    def find(self, body: bytes, doc: int) -> list[tuple[int, int]]:
        """[start, end) of the words that occurrences of passages of documents before `doc` cover, 50 words or more."""
        out, done = [], {}
        for last, found in self.automaton.iter(self.letters(body)):
            if isinstance(found, int):
                if found < doc:
                    out.append((last + 1 - self.length, last + 1))
                continue
            for i, at in found:
                bound, passage = self.passages[i]
                shift = last + 1 - self.block - at
                if bound >= doc or done.get((i, shift), 0) > last:
                    continue
                start, end = agreement(body, passage, shift, last + 1 - self.block, last + 1)
                done[i, shift] = end
                if end - start >= self.length:
                    out.append((start, end))
        return out


def agreement(body: bytes, passage: bytes, shift: int, start: int, end: int) -> tuple[int, int]:
    """The longest run of equal words around [start, end) of `body`, with the passage laid at word `shift`."""
    a, b = max(0, shift), min(len(body) // 8, shift + len(passage) // 8)
    x, y = body[8 * a : 8 * b], passage[8 * (a - shift) : 8 * (b - shift)]
    if x == y:
        return a, b
    off = np.flatnonzero(np.frombuffer(x, np.uint64) != np.frombuffer(y, np.uint64)) + a
    left, right = np.searchsorted(off, (start, end))
    if left != right:  # other words under the letters of the block
        return end, end
    return int(off[left - 1]) + 1 if left else a, int(off[left]) if left < len(off) else b


def joined(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The spans that cover the same words without overlap: many passages may cover one stretch."""
    out: list[tuple[int, int]] = []
    for start, end in sorted(spans):
        if out and start <= out[-1][1]:
            out[-1] = out[-1][0], max(end, out[-1][1])
        else:
            out.append((start, end))
    return out


def confirm(rows: DataFrame, length: int = LENGTH) -> tuple[DataFrame, DataFrame]:
    """The runs of `keyed` rows whose anchor recurs, and the passages: anchor, bound and a place (key, p, n windows)."""
    hits = recurring_runs(rows, "word", length, min(GRAM, length), "earlier")
    dealt = rows.repartition(shuffle_parts(rows), "key")
    verdicts = window_verdicts(dealt, hits, "word", length, "earlier")
    firsts = [F.first(c).alias(c) for c in ("key", "at", "anchor", "least")]
    alone = hits.where("contents = 1").groupBy("content").agg(*firsts).select("key", *place(), F.col("least").alias("bound"), "anchor")
    where = hits.where("contents > 1").groupBy("content").agg(*firsts).select("content", "key", F.shiftright("at", 32).cast("int").alias("from"), "anchor")
    judged = where.join(verdicts, "content").select("key", (F.col("from") + F.col("at")).alias("p"), "n", "bound", "anchor")
    return hits, keep(alone.unionByName(judged), "passages")


def deal(rows: DataFrame, hits: DataFrame, passages: DataFrame, length: int = LENGTH) -> DataFrame:
    """shard, salt, kind, key, doc, p, words: the passages (kind 0) and the stretches to search (kind 1), as 64-bit words."""
    words = passages.agg(F.sum(F.col("n") + length - 1)).first()[0] or 0
    shards = -(-words // SHARD_WORDS) or 1
    shard = F.pmod(F.xxhash64("anchor"), F.lit(shards)).cast("int").alias("shard")
    visits = hits.select("key", shard, *place(), F.col("low").alias("bound"))
    salts = visits.groupBy("shard").agg(F.ceil(F.count("*") / STRETCHES).cast("int").alias("salts"))
    both = passages.select("key", shard, "p", "n", "bound", F.lit(0).alias("kind")).unionByName(visits.withColumn("kind", F.lit(1)))
    asked = both.join(keep(salts, "salts"), "shard").groupBy("key").agg(F.collect_list(F.struct("kind", "shard", "p", "n", "bound", "salts")).alias("asked"))
    texts = rows.repartition(shuffle_parts(rows), "key").join(asked.hint("shuffle_hash"), "key")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cuts = np.append(0, np.cumsum(b.column("asked").value_lengths().to_numpy()))
            flat = b.column("asked").flatten()
            kind, to, p, n, bound, salt = (flat.field(k).to_numpy().astype(np.int64) for k in ("kind", "shard", "p", "n", "bound", "salts"))
            key, doc = b.column("key").to_numpy(), b.column("doc").to_numpy()
            for start, stop, data, offsets in chunks(b.column("text")):
                h, first = symbols("word", data, offsets)
                i = np.arange(cuts[start], cuts[stop])
                row = np.repeat(np.arange(start, stop), np.diff(cuts[start : stop + 1]))
                use = (kind[i] == 0) | (bound[i] < doc[row])  # no earlier document has the anchor
                i, row = i[use], row[use]
                order = np.lexsort((p[i], to[i], kind[i], row))
                i, row = i[order], row[order]
                # neighbouring stretches for one shard are one stretch; passages stay as they are, also before a stretch
                new = np.r_[True, (row[1:] != row[:-1]) | (to[i][1:] != to[i][:-1]) | (kind[i][1:] == 0) | (kind[i][:-1] == 0) | (p[i][1:] > (p[i] + n[i])[:-1])] if len(i) else np.zeros(0, bool)
                heads = np.flatnonzero(new)
                ends = np.maximum.reduceat(p[i] + n[i], heads) if len(heads) else heads
                i, row = i[heads], row[heads]
                size = ends - p[i] + length - 1
                at = np.repeat(first[row - start] + p[i] - np.cumsum(size) + size, size) + np.arange(size.sum())
                ways = salt[i]
                own = (mix(key[row]) % ways.astype(np.uint64)).astype(np.int64)
                bounds = pa.py_buffer(np.append(0, np.cumsum(size * 8)).astype(np.int32).tobytes())
                body = pa.BinaryArray.from_buffers(pa.binary(), len(i), [None, bounds, pa.py_buffer(h[at].tobytes())])
                cols = (to[i], np.where(kind[i] == 0, -ways, own), kind[i], key[row], np.where(kind[i] == 0, bound[i], doc[row]), p[i])
                yield pa.RecordBatch.from_arrays([*(pa.array(c) for c in cols), body], ["shard", "salt", "kind", "key", "doc", "p", "words"])

    # all columns of the dealt texts are named, so that this exchange is the one that the spans come back to
    out = map_arrow(texts.select(*rows.columns, "asked"), run, "shard bigint, salt bigint, kind bigint, key bigint, doc bigint, p bigint, words binary")
    copies = F.explode(F.when(F.col("kind") == 0, F.sequence(F.lit(0).cast("bigint"), -F.col("salt") - 1)).otherwise(F.array("salt"))).alias("salt")
    return out.select("shard", copies, "kind", "key", "doc", "p", "words")


def locate(dealt: DataFrame, length: int = LENGTH) -> DataFrame:
    """key, p, n: the words that the shards' automata find covered (`deal`'s rows)."""
    rows = dealt.repartition(shuffle_parts(dealt), "shard", "salt").sortWithinPartitions("shard", "salt", "kind")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of, passages, phrases = None, [], None
        for b in batches:
            out: list[tuple[int, int, int]] = []
            cols = (b.column(c).to_pylist() for c in ("shard", "salt", "kind", "key", "doc", "p", "words"))
            for shard, salt, kind, key, doc, p, words in zip(*cols):
                if (shard, salt) != of:
                    of, passages, phrases = (shard, salt), [], None
                if kind == 0:
                    passages.append((doc, words))
                    continue
                if phrases is None:
                    phrases = Phrases(passages, length)
                out += [(key, p + s, e - s) for s, e in joined(phrases.find(words, doc))] if passages else []
            found = np.array(out, np.int64).reshape(-1, 3)
            yield pa.RecordBatch.from_arrays([pa.array(found[:, k]) for k in range(3)], ["key", "p", "n"])

    return map_arrow(rows, run, "key bigint, p bigint, n bigint")


def located(docs: DataFrame, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text", carry: Column | None = None) -> DataFrame:
    """key, doc, text, spans: the words (p, n) that passages of documents with a smaller id cover; null: none.

    `carry`, an expression over the columns of `docs`, comes along as a further column.
    """
    rows = keyed(docs, id_col, text_col, carry)
    hits, passages = confirm(rows.select("key", "doc", "text"), length)
    spans = locate(deal(rows, hits, passages, length), length).groupBy("key").agg(F.collect_list(F.struct("p", "n")).alias("spans"))
    return rows.repartition(shuffle_parts(rows), "key").join(spans.hint("shuffle_hash"), "key", "left")


def _kept(b: pa.RecordBatch) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, pa.Array]]:
    """start, stop, words, words removed and text left (words joined by one blank) of a batch of `located`'s rows, chunk by chunk."""
    for start, stop, data, offsets in chunks(b.column("text")):
        s, e, first = word_bounds(data, offsets)
        spans = b.column("spans").slice(start, stop - start)
        row = np.repeat(np.arange(stop - start), spans.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))
        p, n = (spans.flatten().field(k).to_numpy() for k in ("p", "n"))
        left = np.flatnonzero(~covered(len(s), first[row] + p, first[row] + p + n))
        cut = np.searchsorted(left, first)
        raw, s_, e_ = data.tobytes(), s[left].tolist(), e[left].tolist()
        words = [raw[x:y] for x, y in zip(s_, e_)]
        kept = [b" ".join(words[x:y]) for x, y in zip(cut[:-1].tolist(), cut[1:].tolist())]
        yield start, stop, np.diff(first), np.diff(first) - np.diff(cut), pa.array(kept, pa.binary()).cast(pa.string())


def remove(found: DataFrame) -> DataFrame:
    """key, doc, n_words, n_removed, kept (the words left, joined by one blank) of `located`'s rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for start, stop, n_words, n_removed, kept in _kept(b):
                cols = [*(b.column(c).slice(start, stop - start) for c in ("key", "doc")), pa.array(n_words), pa.array(n_removed), kept]
                yield pa.RecordBatch.from_arrays(cols, ["key", "doc", "n_words", "n_removed", "kept"])

    return map_arrow(found.select("key", "doc", "text", "spans"), run, "key bigint, doc bigint, n_words bigint, n_removed bigint, kept string")


def drop_repeats(docs: DataFrame, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """`docs` with repeated passages taken out of the texts that they changed; texts without any stay byte for byte.

    Null and empty texts stay, repeated rows (same id and text) both stay, a null id counts as the largest, other
    columns pass through whatever their names; a text that is nothing but repeats becomes empty.  They travel with
    the text in the one exchange that texts take, so no join by key follows.
    """
    rest = F.struct(*[F.col(f"`{c}`") for c in docs.columns if c != text_col])
    # key and doc are named only so that both uses of the dealt texts have the same columns, and so one exchange
    found = located(docs, length, id_col, text_col, rest).select("key", "doc", "text", "spans", "carried")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for start, stop, _, n_removed, kept in _kept(b):
                text, carried = (b.column(c).slice(start, stop - start) for c in ("text", "carried"))
                yield pa.RecordBatch.from_arrays([pc.if_else(pa.array(n_removed > 0), kept, text.cast(pa.string())), carried], ["text", "carried"])

    done = map_arrow(found, run, T.StructType([found.schema["text"], found.schema["carried"]]))
    return done.select(*[(F.col("text") if c == text_col else F.col("carried")[c]).alias(c) for c in docs.columns])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = remove(located(table(spark, sf_dir, "documents").select("doc_id", "text")))
    return done.select(F.expr(f"nullif(doc, {NO_ID})").alias("doc_id"), "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


SQL = rf"""
with t as (select doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as words from documents),
w as (select doc_id, words, unnest(generate_series(1, len(words)::bigint - {LENGTH - 1})) as p from t where len(words) >= {LENGTH}),
h as (select doc_id, p, md5(array_to_string(words[p : p + {LENGTH - 1}], ' ')) as name from w),
f as (select doc_id, p, min(doc_id) over (partition by name) as low from h),
c as (select distinct doc_id, p + k as i from f, range({LENGTH}) as s(k) where low < doc_id),
u as (select doc_id, unnest(words) as word, generate_subscripts(words, 1) as i from t),
g as (select u.doc_id, string_agg(word, ' ' order by u.i) filter (c.i is null) as kept, count(c.i) as n_removed
      from u left join c on c.doc_id = u.doc_id and c.i = u.i group by u.doc_id)
select doc_id, len(words)::bigint as n_words, coalesce(n_removed, 0)::bigint as n_removed, sha256(coalesce(kept, '')) as kept_sha256
from t left join g using (doc_id)
"""
