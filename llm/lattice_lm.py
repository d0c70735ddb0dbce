"""Language-model scoring by subword lattices.

A document is a stream of pieces of an existing vocabulary, drawn one by one by the vocabulary's scores, until the
end comes; its probability sums over all segmentations of its words, by the forward recursion in log space.  No
piece crosses from one word into the next, so a document's lattice is the chain of its words' lattices, and each
distinct word is worked on once.

Beside that marginal a model that has learned from the training texts is reported (`learned_score`, the query's score):
discounted counts of training words, and what is kept back goes to a lattice whose pieces are learned too, by
expectation-maximisation over all segmentations of all training words.  A few classes of words (languages, mostly) have
pieces of their own.  Words of a document that have come before are likelier to come again: a document's words are drawn
from an urn that starts with the learned distribution and gets each drawn word back twice.

No row per token is ever shuffled.  Texts are read once: each group of batches becomes a dictionary of its distinct
words and, per document, the numbers of its words; counts and scores travel between the word table and the
batches' dictionaries.
"""

from __future__ import annotations

import math
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bytekit import Rolling, byte_symbols, chunks, lower_ascii, word_bounds
from .common import keep, map_arrow, table
from .subword import BLANK, MODEL, Lattice, Vocabulary, lattice, log_sums

HOLD_OUT = 10
#: Kept back from every count of a training word, for the lattice.
DISCOUNT = 0.75
#: Classes of words in the learned lattice, rounds of its training, and what pooled counts and scores add to a class's counts.
CLASSES, ROUNDS, POOLED, BY_SCORE = 4, 5, 200.0, 100.0
#: Words with a smaller weight are summed in log space.
LEAST = 1e-200
#: Spread of the classes' first log scores around the vocabulary's.
NOISE = 1.0
#: Weights of the learned distribution in a document's urn, in words, and odds of the lattice against what is kept back: averaged over.
URNS, ODDS = (100.0, 500.0, 2500.0, 12500.0), (0.25, 1.0, 4.0)
#: Batches share one dictionary until they hold so many bytes of text: the more, the fewer words travel twice.
GROUP_BYTES = 32 << 20


# ---- texts to numbers ------------------------------------------------------------------------------------------


def code(docs: DataFrame) -> DataFrame:
    """Rows of two kinds per group of batches: its dictionary (words, counts in training), and its documents
    (numbers of their words in the dictionary and how often each occurs)."""
    kinds = {
        "batch": pa.int64(), "row": pa.int64(), "doc": pa.int64(), "held_out": pa.bool_(), "n_words": pa.int64(),
        "bag": pa.binary(), "words": pa.list_(pa.string()), "counts": pa.list_(pa.int64()),
    }
    names = list(kinds)

    def read(b: pa.RecordBatch) -> tuple:
        """Of one batch: rows, words per row, distinct (row, number, times), hashes, words and training counts of its words."""
        n = b.num_rows
        held = b.column("held_out").to_numpy(zero_copy_only=False).astype(bool)
        per_row = np.zeros(n, np.int64)
        hashes, rows, words, known = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)], [], [np.zeros(0, np.uint64)]
        for start, stop, data, offsets in chunks(b.column("text")):
            low = lower_ascii(data)
            s, e, first = word_bounds(low, offsets)
            per_row[start:stop] = np.diff(first)
            if not len(s):
                continue
            h = Rolling(byte_symbols(low)).at(s, e)
            hashes.append(h)
            rows.append(np.repeat(np.arange(start, stop), np.diff(first)))
            u, at = np.unique(h, return_index=True)
            known.append(u)
            raw = low.tobytes()
            words += [raw[x:y] for x, y in zip(s[at].tolist(), e[at].tolist())]
        h, row = np.concatenate(hashes), np.concatenate(rows)
        u, at = np.unique(np.concatenate(known), return_index=True)
        words = [words[i] for i in at.tolist()]
        pair, times = np.unique(row * max(1, len(u)) + np.searchsorted(u, h), return_counts=True)
        doc_of, number = pair // max(1, len(u)), pair % max(1, len(u))
        counts = np.bincount(number, weights=np.where(held[doc_of], 0, times), minlength=len(u)).astype(np.int64)
        cut = np.searchsorted(doc_of, np.arange(n + 1))
        return b.select(["doc", "held_out"]), per_row, cut, number.astype(np.int32), times.astype(np.int32), u, words, counts

    def write(group: list[tuple]) -> Iterator[pa.RecordBatch]:
        """One dictionary for all batches of a group, and their documents by its numbers."""
        name, done = uuid.uuid4().int >> 65, 0
        every, at = np.unique(np.concatenate([g[5] for g in group]), return_index=True)
        spelled = [w for g in group for w in g[6]]
        words = [spelled[i] for i in at.tolist()]
        counts = np.zeros(len(every), np.int64)
        press = zstandard.ZstdCompressor(level=3)
        none = lambda k, m: pa.nulls(m, kinds[k])
        for ids, per_row, cut, number, times, u, _, c in group:
            to, n = np.searchsorted(every, u).astype(np.int32), len(per_row)
            counts[to] += c
            number = to[number]  # still ascending in each document, as hashes are
            ends = cut.tolist()
            bag = [press.compress(np.concatenate([np.diff(number[x:y], prepend=0), times[x:y]]).astype(np.int32).tobytes()) for x, y in zip(ends[:-1], ends[1:])]
            cols = [pa.array(np.full(n, name)), pa.array(np.arange(done, done + n)), *ids.columns, pa.array(per_row), pa.array(bag, pa.binary()), none("words", n), none("counts", n)]
            yield pa.RecordBatch.from_arrays(cols, names)
            done += n
        for a in range(0, len(words), 1 << 15):  # a dictionary in slices: `row` holds the first number of each
            part = words[a : a + (1 << 15)]
            one = pa.array([0, len(part)], pa.int32())
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([name]), pa.array([a]), none("doc", 1), none("held_out", 1), none("n_words", 1), none("bag", 1),
                    pa.ListArray.from_arrays(one, pa.array(part, pa.binary()).cast(pa.string())), pa.ListArray.from_arrays(one, pa.array(counts[a : a + (1 << 15)])),
                ],
                names,
            )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group, held_bytes = [], 0
        for b in batches:
            if not b.num_rows:
                continue
            group.append(read(b))
            held_bytes += b.column("text").nbytes
            if held_bytes >= GROUP_BYTES:
                yield from write(group)
                group, held_bytes = [], 0
        if group:
            yield from write(group)

    ddl = "batch bigint, row bigint, doc bigint, held_out boolean, n_words bigint, bag binary, words array<string>, counts array<bigint>"
    return map_arrow(docs, run, ddl)


# ---- the lattice of words --------------------------------------------------------------------------------------


def word_lattice(words: pa.Array, v: Vocabulary):
    """The lattice of the words of a column, each with a blank in front."""
    raw = words.cast(pa.large_binary())
    n = len(raw)
    _, off, data = raw.buffers()
    o = np.frombuffer(off, np.int64)[raw.offset : raw.offset + n + 1]
    body = np.frombuffer(data, np.uint8)[o[0] : o[-1]] if data is not None else np.zeros(0, np.uint8)
    o = o - o[0]
    return lattice(np.insert(body, o[:-1], BLANK), o + np.arange(n + 1), v.trie)


def log_words(lat, v: Vocabulary, log_end: float) -> np.ndarray:
    """Log of the summed weight of all segmentations of each word; before every piece the stream has not ended.

    A character that no piece covers weighs what the vocabulary takes for an unknown one.
    """
    go_on = math.log1p(-math.exp(log_end))
    alpha = log_sums(lat, np.where(lat.piece >= 0, v.scores[lat.piece], v.unknown) + go_on)
    return alpha[lat.offsets[1:] - 1]


def whole_word(v: Vocabulary, log_end: float) -> float:
    """Log factor that turns a word's weight in the stream into its probability among words.

    A word is a piece that begins one, then pieces that go on, until a piece begins the next word or the stream ends.
    """
    begins = np.exp(v.scores[starts_word(v)]).sum()
    go_on = 1 - math.exp(log_end)
    return math.log1p(math.exp(log_end) / (go_on * begins))


def starts_word(v: Vocabulary) -> np.ndarray:
    return np.array([p.startswith(b" ") for p in v.pieces]) & np.isin(v.kinds, (1, 4))


# ---- learned pieces ---------------------------------------------------------------------------------------------


@dataclass
class Spelling:
    """Words as drawn by classes: a piece that begins a word, pieces that go on, then the stop."""

    pieces: np.ndarray  # log probabilities, a row per class
    stop: np.ndarray
    share: np.ndarray
    table: np.ndarray | None = None

    @classmethod
    def start(cls, v: Vocabulary) -> Spelling:
        """The vocabulary's scores, a little different in each class so that classes can part."""
        noise = np.random.default_rng(0).normal(0, NOISE, (CLASSES, len(v.scores)))
        usable = np.isin(v.kinds, (1, 4))
        weight = np.where(usable, np.exp(np.where(usable, v.scores, 0) + noise), 0)
        return cls.of(np.zeros_like(weight), np.full(CLASSES, POOLED / 2), v, weight)

    @classmethod
    def of(cls, counts: np.ndarray, words: np.ndarray, v: Vocabulary, prior: np.ndarray | None = None) -> Spelling:
        """By expected counts of pieces and of words per class; all classes lean on their sum, and that on the scores."""
        usable, begins = np.isin(v.kinds, (1, 4)), starts_word(v)
        by_score = np.where(usable, np.exp(np.where(usable, v.scores, 0)), 0) if prior is None else prior
        stop, out = np.ones(len(words)), np.full(counts.shape, -np.inf)
        for kind in (begins, usable & ~begins):
            base = np.where(kind, by_score, 0)
            base = base / base.sum(-1, keepdims=True)
            pooled = counts.sum(0) * kind + BY_SCORE * base
            own = np.where(kind, counts, 0) + POOLED * pooled / pooled.sum(-1, keepdims=True)
            total = own.sum(1) + (0 if kind is begins else words)
            with np.errstate(divide="ignore"):
                out = np.where(kind, np.log(own / total[:, None]), out)
            stop = words / total
        return cls(out, np.log(stop), np.log((words + 1) / (words + 1).sum()))

    def logs(self, lat, v: Vocabulary) -> np.ndarray:
        """Log probability of each word of a lattice."""
        weight, end = self.weights(lat, v), lat.offsets[1:] - 1
        whole = sums(lat, weight)[end]
        low = whole.min(1, initial=1) < LEAST
        with np.errstate(divide="ignore"):
            by_class = np.log(whole)
        if low.any():
            part = of_words(lat, low)
            for k in range(len(self.stop)):
                by_class[low, k] = log_sums(part, self.arcs(part, v, k))[end[low]]
        return np.logaddexp.reduce(by_class + self.stop + self.share, axis=1)

    def arcs(self, lat, v: Vocabulary, k: int) -> np.ndarray:
        return np.where(lat.piece >= 0, self.pieces[k][lat.piece], v.unknown)

    def weights(self, lat, v: Vocabulary) -> np.ndarray:
        if self.table is None:  # the last row stands for what no piece covers
            self.table = np.exp(np.append(self.pieces.T, np.full((1, len(self.stop)), v.unknown), axis=0))
        return self.table[lat.piece]

    def expected(self, lat, v: Vocabulary) -> np.ndarray:
        """Expected counts of each class's pieces, and last of its words, when every word of a lattice is drawn once."""
        weight, end, word = self.weights(lat, v), lat.offsets[1:] - 1, words_of(lat)
        before, after = sums(lat, weight), sums_back(lat, weight)
        whole = before[end]
        low = whole.min(1, initial=1) < LEAST
        safe = np.where(low[:, None], 1.0, whole)
        own = safe * np.exp(self.stop + self.share)
        own = np.where(low[:, None], 0.0, own / own.sum(1, keepdims=True))
        ways = before[lat.start]
        ways *= weight
        ways *= after[lat.end]
        ways *= (own / safe)[word]
        out = self._counts(lat, ways, own)
        if low.any():  # words too improbable for plain doubles: in log space
            part = of_words(lat, low)
            word, logs, ways = np.cumsum(low)[words_of(part)] - 1, [], []
            for k in range(len(self.stop)):
                arc = self.arcs(part, v, k)
                before, after = log_sums(part, arc), log_sums_back(part, arc)
                logs.append(before[end[low]] + self.stop[k] + self.share[k])
                ways.append(np.exp(before[part.start] + arc + after[part.end] - before[end[low]][word]))
            own = np.exp(np.array(logs) - np.logaddexp.reduce(logs, axis=0)).T
            out += self._counts(part, np.array(ways).T * own[word], own)
        return out

    def _counts(self, lat, ways: np.ndarray, own: np.ndarray) -> np.ndarray:
        size, known = self.pieces.shape[1], lat.piece >= 0
        return np.array([np.append(np.bincount(lat.piece[known], weights=w[known], minlength=size), o.sum()) for w, o in zip(ways.T, own.T)])


def words_of(lat) -> np.ndarray:
    """The word of each arc."""
    return np.repeat(np.arange(len(lat.offsets) - 1), np.diff(lat.offsets))[lat.start]


def of_words(lat, use: np.ndarray) -> Lattice:
    """The arcs of some words; nodes keep their numbers."""
    arcs = use[words_of(lat)]
    steps = np.unique(np.append(0, np.cumsum(arcs))[lat.steps])
    return Lattice(lat.start[arcs], lat.end[arcs], lat.piece[arcs], steps, lat.offsets)


def sums(lat, weight: np.ndarray) -> np.ndarray:
    """Per node and class, the summed weight of all ways from its unit's start; what is below the least double is 0."""
    alpha = np.zeros((lat.n_nodes + 1, weight.shape[1]))
    alpha[lat.offsets[:-1]] = 1.0
    for a, b in zip(lat.steps[:-1], lat.steps[1:]):
        end = lat.end[a:b]
        heads = np.flatnonzero(np.r_[True, end[1:] != end[:-1]])
        alpha[end[heads]] = np.add.reduceat(alpha[lat.start[a:b]] * weight[a:b], heads)
    return alpha


def sums_back(lat, weight: np.ndarray) -> np.ndarray:
    """Per node and class, the summed weight of all ways from there to its unit's end."""
    beta = np.zeros((lat.n_nodes + 1, weight.shape[1]))
    beta[lat.offsets[1:] - 1] = 1.0
    for a, b in zip(lat.steps[:-1][::-1], lat.steps[1:][::-1]):
        beta[lat.start[a:b]] += weight[a:b] * beta[lat.end[a:b]]
    return beta


def log_sums_back(lat, arc_score: np.ndarray) -> np.ndarray:
    """Per node, the log of the summed weight of all ways from there to its unit's end."""
    beta = np.full(lat.n_nodes + 1, -np.inf)
    beta[lat.offsets[1:] - 1] = 0.0
    for a, b in zip(lat.steps[:-1][::-1], lat.steps[1:][::-1]):
        at = lat.start[a:b]  # in one step, arcs of a unit end together, so each starts elsewhere
        beta[at] = np.logaddexp(beta[at], arc_score[a:b] + beta[lat.end[a:b]])
    return beta


def learn(words: DataFrame, v: Vocabulary, shared) -> Spelling:
    """The lattice's pieces by all training words (`word`), each once, as new words are what they are for.

    Counts of a task leave it as one vector, in slices that other tasks add up; the driver gets one vector a round.
    """
    spark, width = words.sparkSession, 1 << 14
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    model = Spelling.start(v)
    for _ in range(ROUNDS):
        sent = spark.sparkContext.broadcast(model)

        def count(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            v, total = shared.value, None
            for b in batches:
                for a in range(0, b.num_rows, 5_000):
                    found = sent.value.expected(word_lattice(b.column("word").slice(a, 5_000), v), v)
                    total = found if total is None else total + found
            if total is not None:
                flat = total.ravel()
                cut = [flat[a : a + width].tobytes() for a in range(0, len(flat), width)]
                yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(cut))), pa.array(cut, pa.binary())], ["slice", "sums"])

        def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = {}
            for b in batches:
                for at, x in zip(b.column("slice").to_pylist(), b.column("sums")):
                    held[at] = held.get(at, 0) + np.frombuffer(x.as_py())
            yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int64()), pa.array([x.tobytes() for x in held.values()], pa.binary())], ["slice", "sums"])

        kinds = "slice bigint, sums binary"
        rows = map_arrow(map_arrow(words.select("word"), count, kinds).repartition(min(parts, 16), "slice"), add, kinds).collect()
        sent.unpersist()
        if not rows:
            break
        found = np.concatenate([np.frombuffer(bytes(r["sums"])) for r in sorted(rows, key=lambda r: r["slice"])]).reshape(CLASSES, -1)
        model = Spelling.of(found[:, :-1], found[:, -1], v)
    return model


def log_gamma(x: np.ndarray) -> np.ndarray:
    """Of numbers from 1 on, by Stirling's series after eight steps up."""
    shift = np.ones_like(x)
    for i in range(8):
        shift = shift * (x + i)
    y = x + 8
    return (y - 0.5) * np.log(y) - y + 0.5 * math.log(2 * math.pi) + 1 / (12 * y) - 1 / (360 * y**3) + 1 / (1260 * y**5) - np.log(shift)


def urn(weight: float, logs: np.ndarray, times: np.ndarray, owner: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Log probability of documents' words: `weight` parts of a distribution (`logs`), and one part for each word drawn before."""
    again = np.flatnonzero(times > 1)
    part = math.log(weight) + logs
    x = weight * np.exp(logs[again])
    part[again] += log_gamma(x + times[again]) - log_gamma(x + 1)
    return np.bincount(owner, weights=part, minlength=len(n)) - (log_gamma(weight + n) - log_gamma(np.full(len(n), weight)))


# ---- scoring ---------------------------------------------------------------------------------------------------


def score(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model: str = MODEL, scores: str = "zipf") -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, learned_score, mixed_score; one row per row of `docs`.

    `score` is the lattice's marginal by the vocabulary's scores alone; only the chance of the end is learned (ends per
    training token).  `learned_score` learns the words' counts, the pieces and, as a document goes on, its words (an
    average over `URNS`); `mixed_score` also averages over `ODDS`, so over how many new words a document has.  Documents whose crc32(id as text)
    mod 10 is not 0 train; a null id counts as an empty text there.  Null and empty texts have the end as their only
    token; repeated rows are documents of their own and train as often; other columns are not read.  Without training
    documents the end has an even chance and the lattice stands for the counts.
    """
    spark = docs.sparkSession
    held = (F.crc32(F.coalesce(F.col(f"`{id_col}`").cast("string"), F.lit("")).cast("binary")) % HOLD_OUT) == 0
    d = docs.select(F.col(f"`{id_col}`").cast("bigint").alias("doc"), F.col(f"`{text_col}`").cast("string").alias("text"), held.alias("held_out"))
    ends = d.where(~F.col("held_out")).count()

    coded = keep(code(d), "coded")
    slices = coded.where("words is not null").select("batch", "row", F.posexplode(F.arrays_zip("words", "counts")).alias("i", "w"))
    entries = slices.select("batch", (F.col("row") + F.col("i")).cast("int").alias("number"), F.col("w.words").alias("word"), F.col("w.counts").alias("n"))
    words = keep(entries.groupBy("word").agg(F.sum("n").alias("c")), "words")
    facts = words.agg(F.sum("c").alias("n"), F.count_if(F.col("c") > 0).alias("types")).first()
    total, types = int(facts["n"] or 0) + ends, int(facts["types"] or 0) + (ends > 0)

    v = Vocabulary.load(model, scores)
    shared = spark.sparkContext.broadcast(v)
    floor = math.log(0.1) - math.log(total + 0.1 * (types + 1))
    log_end = math.log((ends + 0.5) / (total + 1.0))
    spelling = spark.sparkContext.broadcast(learn(words.where("c > 0"), v, shared))
    end_learned = math.log(max(ends - DISCOUNT, 0) / total) if total and ends > 1 else math.log(0.5 if not total else 0.5 / total)
    seen = float(words.agg(F.sum(F.greatest(F.col("c") - DISCOUNT, F.lit(0.0)))).first()[0] or 0)
    kept = DISCOUNT * types

    def learned(count: np.ndarray, spelled: np.ndarray, odds: float) -> np.ndarray:
        """Log probability of words with these counts and these log probabilities of their letters, when no end comes."""
        if not seen:
            return spelled
        share = odds * kept / (odds * kept + seen)
        with np.errstate(divide="ignore"):
            return np.logaddexp(np.log(np.maximum(count - DISCOUNT, 0) / seen) + math.log1p(-share), math.log(share) + spelled)

    def weigh(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = shared.value
        for b in batches:
            for a in range(0, b.num_rows, 5_000):
                part = b.slice(a, 5_000)
                lat = word_lattice(part.column("word"), v)
                logs, spelled = log_words(lat, v, log_end), spelling.value.logs(lat, v)
                # the count and the logs, exactly: 24 bytes
                packed = np.stack([part.column("c").to_numpy(), logs.view(np.int64), spelled.view(np.int64)], 1)
                cut = np.arange(part.num_rows + 1, dtype=np.int32) * 24
                packed = pa.BinaryArray.from_buffers(pa.binary(), part.num_rows, [None, pa.py_buffer(cut.tobytes()), pa.py_buffer(packed.tobytes())])
                yield pa.RecordBatch.from_arrays([part.column("word"), packed], ["word", "bag"])

    weighed = map_arrow(words, weigh, "word string, bag binary")
    back = entries.select("batch", "number", "word").join(weighed, "word").select("batch", "number", "bag")
    end_base = math.log(ends + 0.1) - math.log(total + 0.1 * (types + 1))

    rows = coded.where("words is null").select("batch", F.lit(1).alias("kind"), "row", "doc", "held_out", "n_words", "bag")
    nothing = [F.lit(None).cast(t).alias(x) for x, t in (("doc", "bigint"), ("held_out", "boolean"), ("n_words", "bigint"))]
    entry = back.select("batch", F.lit(0).alias("kind"), F.col("number").cast("bigint").alias("row"), *nothing, "bag")
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    both = entry.unionByName(rows).repartition(parts, "batch").sortWithinPartitions("batch", "kind", "row")

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        batch, entries_, c, logs = None, [], None, None
        unpress = zstandard.ZstdDecompressor()
        for b in batches:
            names, kind = b.column("batch").to_numpy(), b.column("kind").to_numpy()
            cuts = [0, *(np.flatnonzero((names[1:] != names[:-1]) | (kind[1:] != kind[:-1])) + 1).tolist(), len(names)]
            out = []
            for s, e in zip(cuts[:-1], cuts[1:]):
                if s == e:
                    continue
                if names[s] != batch:
                    batch, entries_, c, logs = names[s], [], None, None
                piece = b.slice(s, e - s)
                if kind[s] == 0:
                    entries_.append(_bytes(piece.column("bag"), np.int64)[0])
                    continue
                if c is None:
                    packed = np.concatenate([np.zeros(0, np.int64), *entries_]).reshape(-1, 3)
                    c, logs, spelled = packed[:, 0].copy(), *(np.ascontiguousarray(packed[:, i]).view(np.float64) for i in (1, 2))
                    by_odds, entries_ = [learned(c, spelled, o) for o in ODDS], []
                bags = [np.frombuffer(unpress.decompress(x.as_py()), np.int32).reshape(2, -1) for x in piece.column("bag")]
                numbers, times = (np.concatenate(x) for x in zip(*((np.cumsum(y[0]), y[1]) for y in bags)))
                owner = np.repeat(np.arange(e - s), [y.shape[1] for y in bags])
                add = lambda w: np.bincount(owner, weights=w * times, minlength=e - s)  # noqa: B023, E731
                base = add(np.log(c[numbers] + 0.1) - np.log(0.1) + floor) + end_base
                known = add((c[numbers] > 0).astype(float)) + (ends > 0)
                n = piece.column("n_words").to_numpy()
                ended = n * math.log1p(-math.exp(end_learned)) + end_learned
                urns = [[urn(w, x[numbers], times, owner, n) for w in URNS] for x in by_odds]
                average = lambda x: np.logaddexp.reduce(x, axis=0) - math.log(len(x)) + ended  # noqa: B023, E731
                found = (base, add(logs[numbers]) + log_end, average(urns[ODDS.index(1.0)]), average(sum(urns, [])))
                cols = [piece.column("doc"), piece.column("held_out"), pa.array(piece.column("n_words").to_numpy() + 1), pa.array(np.rint(known).astype(np.int64)), pa.array(np.full(e - s, total)), *(pa.array(x / math.log(10)) for x in found)]
                out.append(pa.RecordBatch.from_arrays(cols, ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score", "learned_score", "mixed_score"]))
            yield from out

    return map_arrow(both, finish, "doc_id bigint, held_out boolean, n_tokens bigint, n_known bigint, train_tokens bigint, base_score double, score double, learned_score double, mixed_score double")


def _bytes(column: pa.Array, kind: type) -> tuple[np.ndarray, np.ndarray]:
    """The numbers that a binary column holds, one after another, and how many each row has."""
    width = np.dtype(kind).itemsize
    if not len(column):
        return np.zeros(0, kind), np.zeros(0, np.int64)
    _, off, data = column.buffers()
    o = np.frombuffer(off, np.int32)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8)[o[0] : o[-1]].tobytes() if data is not None else b""
    return np.frombuffer(raw, kind), np.diff(o) // width


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The learned model's score; the vocabulary's own is `vocabulary_score`."""
    found = score(table(spark, sf_dir, "documents").select("doc_id", "text"))
    first = ("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score")
    return found.select(*first, F.col("learned_score").alias("score"), "mixed_score", F.col("score").alias("vocabulary_score"))
