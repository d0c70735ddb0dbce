"""Training, ranking and document models over rows of one entity each, a batch of rows at a time in numpy.

They give what `mixture.fit_mixture`, `estimate.compose` and `index.search` give, without a row per entity, word and
pair: an entity's pairs and words travel as lists of numbers, so a round is one pass without a shuffle, and several
models are ranked in one pass whose tasks pass on their best entities alone.  Vocabularies are matrices of pairs by
words that every task holds; callers take the joins of the other modules where those get too large (`fits`).
"""

from __future__ import annotations

import sys
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

cloudpickle.register_pickle_by_value(sys.modules[__name__])  # workers need not find this package

CELLS = 1 << 19  # of a matrix of pairs by words: 4 MB
_ROOM = 1 << 21  # of an array over a part of a batch


@dataclass
class Books:
    """Numbers of pairs and words, and what is known of each before training."""

    specs: list[str]
    words: list[str]  # of texts and queries
    bg: np.ndarray  # by word; infinite where the background lacks it, so that it adds nothing
    entities: np.ndarray  # by pair: the entities that have it
    own: np.ndarray  # pairs by words: how often a pair's name and value have the word
    tokens: np.ndarray  # by pair: all tokens of its name and value
    queries: list[int] = field(default_factory=list)
    asked: np.ndarray = field(default_factory=lambda: np.zeros(0, int))  # numbers of the queries' words
    qtf: np.ndarray = field(default_factory=lambda: np.zeros((0, 0)))  # queries by asked words

    @property
    def spec_text(self) -> np.ndarray:
        """Pairs by words: each pair's own words, as in `estimate.spec_text_model`."""
        return np.divide(self.own, self.tokens[:, None], out=np.zeros_like(self.own), where=self.tokens[:, None] > 0)

    def by_attribute(self, prior: DataFrame) -> np.ndarray:
        """Pairs by words of a prior (attribute, word, p): each pair has its attribute's row."""
        w, rows = {x: i for i, x in enumerate(self.words)}, {}
        for r in prior.collect():
            if r["word"] in w:
                rows.setdefault(r["attribute"], np.zeros(len(w)))[w[r["word"]]] = r["p"]
        return np.array([rows.get(s.split("=", 1)[0], np.zeros(len(w))) for s in self.specs])


@dataclass
class Model:
    """What a pass needs of a trained model: the vocabularies of all rounds, the last one's asked words, the marginal."""

    rounds: list[np.ndarray]  # before each round, pairs by words
    voc: np.ndarray  # after the last round, pairs by words; a pair without text has its own name's and value's words
    marginal: np.ndarray


def books(frequency: DataFrame, own: DataFrame, texts: DataFrame, bg: DataFrame, queries: DataFrame) -> Books | None:
    """Of pairs (spec, n_entities), their words (spec, word, n) and texts; None where their matrix would pass CELLS."""
    known = texts.select("word").unionByName(queries.select("word")).distinct()
    most = lambda df, col: sorted(r[0] for r in df.select(col).limit(CELLS + 1).collect())
    names, words = most(frequency, "spec"), most(known, "word")
    if not 0 < len(names) * len(words) <= CELLS:
        return None
    s, w = ({x: i for i, x in enumerate(x)} for x in (names, words))
    b = Books(names, words, np.full(len(words), np.inf), np.ones(len(names)), np.zeros((len(names), len(words))), np.zeros(len(names)))
    for r in bg.join(F.broadcast(texts.sparkSession.createDataFrame([(x,) for x in words], "word string")), "word").collect():
        b.bg[w[r["word"]]] = r["p"]
    for r in frequency.collect():
        b.entities[s[r["spec"]]] = r["n_entities"]
    for r in own.collect():
        b.tokens[s[r["spec"]]] += r["n"]
        if r["word"] in w:
            b.own[s[r["spec"]], w[r["word"]]] = r["n"]
    q = queries.select("query_id", "word", "qtf").collect()
    b.queries, b.asked = sorted({r["query_id"] for r in q}), np.array(sorted({w[r["word"]] for r in q}), int)
    b.qtf = np.zeros((len(b.queries), len(b.asked)))
    for r in q:
        b.qtf[b.queries.index(r["query_id"]), np.searchsorted(b.asked, w[r["word"]])] = r["qtf"]
    return b


def entity_rows(specs: DataFrame, texts: DataFrame, b: Books) -> DataFrame:
    """entity_id, specs, words, counts: every entity with the numbers of its pairs and of its texts' words (null: no text)."""
    spark = specs.sparkSession
    numbers = lambda names, col: F.broadcast(spark.createDataFrame(list(enumerate(names)), f"i int, {col} string"))
    s = specs.select("entity_id", "spec").join(numbers(b.specs, "spec"), "spec").groupBy("entity_id").agg(F.sort_array(F.collect_set("i")).alias("specs"))
    t = texts.join(numbers(b.words, "word"), "word").groupBy("entity_id").agg(F.collect_list(F.struct("i", F.col("n").cast("double").alias("n"))).alias("t"))
    return s.join(t, "entity_id", "left").select("entity_id", "specs", F.col("t.i").alias("words"), F.col("t.n").alias("counts"))


class _Batch:
    """Flat lists of a batch's pairs and words; `triples` adds a place for every pair and word of an entity."""

    def __init__(self, batch: pa.RecordBatch):
        flat = lambda c: (c.flatten().to_numpy(zero_copy_only=False), pc.fill_null(pc.list_value_length(c), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        self.ids = batch.column("entity_id").to_numpy(zero_copy_only=False)
        self.spec, self.pairs = flat(batch.column("specs"))
        self.word, self.texts = flat(batch.column("words"))
        self.n, _ = flat(batch.column("counts"))
        self.first = np.cumsum(self.pairs) - self.pairs
        self.owner = np.repeat(np.arange(len(self.ids)), self.pairs)  # of each pair
        self.reader = np.repeat(np.arange(len(self.ids)), self.texts)  # of each word

    def triples(self, words: int) -> None:
        k = self.pairs[self.reader]
        self.start = np.cumsum(k) - k
        self.row = np.repeat(np.arange(len(k)), k)
        self.pair = np.arange(len(self.row)) + np.repeat(self.first[self.reader] - self.start, k)
        self.cell = self.spec[self.pair].astype(np.int64) * words + self.word[self.row]
        self.even = (self.n / k)[self.row]

    def shares(self, weight: np.ndarray) -> np.ndarray:
        """Of each pair in its entity; none where an entity has no weight."""
        total = np.bincount(self.owner, weight, len(self.ids))[self.owner]
        return np.divide(weight, total, out=np.zeros(len(weight)), where=total > 0)

    def selection(self, expected: np.ndarray) -> np.ndarray:
        return self.shares(np.bincount(self.pair, expected, len(self.spec)))

    def trained(self, rounds: list[np.ndarray], bg: np.ndarray, lam: float) -> tuple[np.ndarray, np.ndarray]:
        """Expected counts of the last round and the selection after it; earlier selections are made again on the way."""
        e = self.even
        sel = self.selection(e)
        for voc in rounds:
            sv = sel[self.pair] * voc.ravel()[self.cell]
            mix = np.bincount(self.row, sv, len(self.n))
            e = sv * ((1 - lam) * self.n / (lam * bg[self.word] + (1 - lam) * mix))[self.row]
            sel = self.selection(e)
        return e, sel

    def compose(self, sel: np.ndarray, voc: np.ndarray) -> np.ndarray:
        return np.add.reduceat(sel[:, None] * voc[self.spec], self.first, axis=0)

    def document(self, b: Books) -> np.ndarray:
        """Entities by asked words: shares of an entity's own words, those of its pairs and of its texts."""
        counts = np.add.reduceat(b.own[:, b.asked][self.spec], self.first, axis=0)
        at = np.searchsorted(b.asked, self.word)
        hit = np.flatnonzero(b.asked[np.minimum(at, len(b.asked) - 1)] == self.word)
        np.add.at(counts, (self.reader[hit], at[hit]), self.n[hit])
        total = np.bincount(self.owner, b.tokens[self.spec], len(self.ids)) + np.bincount(self.reader, self.n, len(self.ids))
        return np.divide(counts, total[:, None], out=np.zeros_like(counts), where=total[:, None] > 0)


def _parts(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[_Batch]:
    step = max(1, _ROOM // max(1, width))
    for batch in batches:
        for i in range(0, batch.num_rows, step):
            yield _Batch(batch.slice(i, step))


def expected(rows: DataFrame, b: Books, vocs: list[list[np.ndarray]], lam: float) -> list[tuple[np.ndarray, np.ndarray]]:
    """Per model, from its vocabularies so far: the next one's sums (pairs by words), and the sums of selections by pair.

    Without vocabularies: equal responsibilities over an entity's pairs.
    """
    (s, w), bg = b.own.shape, b.bg

    def run(batches):
        sums = np.zeros((len(vocs), s * w + s))
        for x in _parts(batches, 256):
            if len(x.n):
                x.triples(w)
                for i, rounds in enumerate(vocs):
                    e, sel = x.trained(rounds, bg, lam)
                    sums[i, : s * w] += np.bincount(x.cell, e, s * w)
                    sums[i, s * w :] += np.bincount(x.spec, sel, s)
        model, place = np.nonzero(sums)
        yield pa.RecordBatch.from_arrays([pa.array(model, pa.int32()), pa.array(place, pa.int64()), pa.array(sums[model, place])], ["model", "place", "e"])

    got = rows.where("words is not null").mapInArrow(run, "model int, place bigint, e double").groupBy("model", "place").agg(F.sum("e").alias("e")).toArrow()
    sums = np.zeros((len(vocs), s * w + s))
    sums[got["model"].to_numpy(), got["place"].to_numpy()] = got["e"].to_numpy()
    return [(x[: s * w].reshape(s, w), x[s * w :]) for x in sums]


def _by_pair(counts: np.ndarray) -> np.ndarray:
    total = counts.sum(axis=1, keepdims=True)
    return np.divide(counts, total, out=np.zeros_like(counts), where=total > 0)


def train(rows: DataFrame, b: Books, lam: float, rounds: int, pseudo: list[np.ndarray]) -> tuple[np.ndarray, list[Model]]:
    """The pooled vocabulary (text shared evenly among an entity's pairs) and a model per matrix of pseudo-counts.

    Pseudo-counts reach the pairs that have text, as in `mixture.prior_rows`.
    """
    first, _ = expected(rows, b, [[]], lam)[0]
    covered = first.sum(axis=1, keepdims=True) > 0
    pseudo = [p * covered for p in pseudo]
    vocs, sums = [[_by_pair(first + p)] for p in pseudo], None
    for _ in range(rounds):
        sums = expected(rows, b, vocs, lam)
        for v, (e, _sel), p in zip(vocs, sums, pseudo):
            v.append(_by_pair(e + p))
    models = [Model(v[:-1], v[-1], sel / max(sel.sum(), 1e-300)) for v, (_, sel) in zip(vocs, sums)]
    bare = first.sum(axis=1) == 0  # pairs that no text covers speak with their own words, as in `World.voc`
    pooled = _by_pair(first)
    for voc in (pooled, *(m.voc for m in models)):
        voc[bare] = b.spec_text[bare]
    return pooled, models


def documents(rows: DataFrame, b: Books) -> DataFrame:
    """entity_id, word, p of the document model, asked words alone."""

    def run(batches):
        for x in _parts(batches, 64 + 2 * len(b.asked)):
            p = x.document(b)
            e, w = np.nonzero(p)
            yield pa.RecordBatch.from_arrays([pa.array(x.ids[e], pa.int64()), pa.array([b.words[i] for i in b.asked[w]], pa.string()), pa.array(p[e, w])], ["entity_id", "word", "p"])

    return rows.mapInArrow(run, "entity_id bigint, word string, p double")


class _Best:
    """The k best entities so far: higher scores first, scores that agree to nine digits by entity."""

    def __init__(self, k: int):
        self.k, self.least = k, 1.0
        self.ids, self.scores, self.keys = np.zeros(0, np.int64), np.zeros(0), np.zeros(0)

    def add(self, ids: np.ndarray, scores: np.ndarray, keys: np.ndarray) -> None:
        at = np.flatnonzero((keys >= self.least) & (scores > 0) if len(self.ids) == self.k else scores > 0)
        if not len(at):
            return
        if len(at) > 8 * self.k:
            at = at[keys[at] >= np.partition(keys[at], len(at) - self.k)[len(at) - self.k]]
        ids, scores, keys = (np.concatenate([a, x[at]]) for a, x in ((self.ids, ids), (self.scores, scores), (self.keys, keys)))
        o = np.lexsort((ids, -keys))[: self.k]
        self.ids, self.scores, self.keys = ids[o], scores[o], keys[o]
        self.least = self.keys[-1]


def search(rows: DataFrame, b: Books, pooled: np.ndarray, models: dict[str, Model], runs: list[tuple[str, float]], lam: float, mix: float, k: int) -> DataFrame:
    """run, query_id, entity_id, score: the k best of every task for each run, a model's code with its cut.

    A row without query holds, in place of an entity, how many postings the task read for the run.
    Codes are those of `World.mixed`; `pooled` and the models' vocabularies have a row for every pair.
    """
    pooled, models = pooled[:, b.asked], {c: Model(m.rounds, m.voc[:, b.asked], m.marginal) for c, m in models.items()}

    def run(batches):
        bg, readers = b.bg[b.asked], (b.qtf > 0).sum(axis=0)
        known = np.isfinite(bg)
        best, read = [[_Best(k) for _ in b.queries] for _ in runs], np.zeros(len(runs), np.int64)
        for x in _parts(batches, max(256, 8 * len(b.asked), len(b.queries))):
            rare, sel = x.shares(1.0 / b.entities[x.spec]), {"pool": x.shares(np.ones(len(x.spec)))}
            if models and len(x.n):
                x.triples(len(b.words))
            for c, m in models.items():
                sel[c] = x.shares(m.marginal[x.spec])
                if len(x.n):
                    seen = (x.texts > 0)[x.owner]
                    sel[c] = np.where(seen, x.trained(m.rounds, b.bg, lam)[1], sel[c])
            made: dict[str, np.ndarray] = {}

            def words(code: str) -> np.ndarray:
                if code not in made:
                    if code.endswith("+doc"):
                        made[code] = mix * words(code[:-4]) + (1 - mix) * words("doc")
                    elif code == "doc":
                        made[code] = x.document(b)
                    else:
                        model, *tilde = code.split("~")
                        s = mix * sel[model] + (1 - mix) * rare if tilde else sel[model]
                        made[code] = x.compose(s, pooled if model == "pool" else models[model].voc)
                return made[code]

            for i, (code, cut) in enumerate(runs):
                p = words(code)
                hit = (p > cut) & known
                read[i] += int(hit.sum(axis=0) @ readers)
                scores = b.qtf @ np.log1p((1 - lam) * np.where(hit, p, 0.0) / (lam * bg)).T
                keys = np.rint(scores * 1e9)
                for q in range(len(b.queries)):
                    best[i][q].add(x.ids, scores[q], keys[q])
        out = [(i, b.queries[q], t.ids, t.scores) for i, per in enumerate(best) for q, t in enumerate(per) if len(t.ids)]
        out += [(i, None, np.array([n]), np.zeros(1)) for i, n in enumerate(read)]
        column = lambda j, kind: pa.array([o[j] for o in out for _ in o[2]], kind)
        yield pa.RecordBatch.from_arrays([column(0, pa.int32()), column(1, pa.int32()), pa.array(np.concatenate([o[2] for o in out]), pa.int64()), pa.array(np.concatenate([o[3] for o in out]))], ["run", "query_id", "entity_id", "score"])

    return rows.mapInArrow(run, "run int, query_id int, entity_id bigint, score double")
