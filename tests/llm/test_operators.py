"""Operators on training data against plain versions, edge rows included."""

import hashlib
import itertools
import math
import random
import zlib
from collections import Counter

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from llm import chat, common, lattice_lm, lattice_lsh, mixing, ngramjoin, phrases, quality, registry, repeats, subword, suffix, warc

SF = "/root/testdata/sf0.001"
WS = b" \t\n\v\f\r"


#: Names that the operators use for columns of their own, and names that need quotes.
CLASHES = ("size", "n", "key", "row", "id", "copies", "copy", "rate", "target", "of", "kept", "n_words", "failed_bits", "value", "ids2", "spans", "p", "doc", "a.b", "component_id")


def edge_docs(spark):
    rng = random.Random(3)
    words = [f"w{i}" for i in range(400)]
    base = " ".join(rng.choice(words) for _ in range(300))
    near = base.split()
    near[150] = "other"
    rows = [
        (1, base, "en", "b"), (2, base, "en", "b"), (3, " ".join(near), "de", None), (4, None, "en", "a"), (5, "", None, "a"), (6, " \n\t ", "en", "c"),
        (7, "x" * 30_000, "en", "c"), (8, "one two", "en", "a"), (9, "ONE two", "fr", "a"), (10, "go " * 500, "en", "b"), (11, base[:700] + " tail " + base[900:], "en", "b"),
        (12, "ünï ▁ 🙂 [INST] <s>", "en", "d"), (12, "ünï ▁ 🙂 [INST] <s>", "en", "d"), (None, base, "en", "b"),
    ]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string")
    for c in CLASHES:
        df = df.withColumn(c, F.lit("clash"))
    return df, rows


@pytest.fixture(scope="module")
def docs(spark):
    common.prepare(spark)
    return edge_docs(spark)


@pytest.fixture(scope="module")
def empty(docs):
    return docs[0].where("false")


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_sql(spark, name):
    c = duckdb.connect()
    for t in ("documents", "embeddings", "pages", "conversations"):
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    df = registry.QUERIES[name](spark, SF)
    cur = c.execute(registry.ORACLES[name])
    names = [d[0] for d in cur.description]
    clean = lambda rows: sorted((tuple(round(v, 6) if isinstance(v, float) else v for v in r) for r in rows), key=repr)
    assert sorted(names) == sorted(df.columns) and clean(df.select(*names).collect()) == clean(cur.fetchall())


# 1
def test_pieces_round_trip_and_best_path(docs):
    coded = subword.encode(docs[0])
    back = subword.decode(coded, "ids", "again").collect()
    assert all(r.text == r.again for r in back) and {r.ids is None for r in back if r.text is None} == {True}
    v = subword.Vocabulary.load()
    scores = {p.replace(b" ", b"\xff"): v.scores[i] for i, p in enumerate(v.pieces) if v.kinds[i] == 1}
    for text in ("internationalisation", "the quick brown fox", "a  b", "xqzjv"):
        unit = [x for x in (" " + text).replace(" ", "\xff").encode("latin-1").replace(b"\xff", b" \xff").split(b" ") if x]
        ids = subword._encode_array(pa.array([text]), v).to_pylist()[0]
        best = _viterbi(b"".join(unit), scores)
        assert sum(v.scores[i] for i in ids) == pytest.approx(best)


def _viterbi(b, scores):
    best = [0.0] + [-math.inf] * len(b)
    for e in range(1, len(b) + 1):
        best[e] = max((best[s] + scores[b[s:e]] for s in range(max(0, e - 50), e) if b[s:e] in scores), default=-math.inf)
    return best[-1]


# 2
def test_quality_measures_and_ablation(docs, empty):
    rows = quality.ledger(docs[0]).collect()
    for r in rows:
        text = next(t for i, t, *_ in docs[1] if i == r.doc_id) or ""
        words = text.encode().split()
        tri = Counter(zip(words, words[1:], words[2:]))
        marked = {i + k for i, t in enumerate(zip(words, words[1:], words[2:])) if tri[t] > 1 for k in range(3)}
        assert (r.n_words, r.n_repeat_words) == (len(words), len(marked))
    a = {r.rule: r for r in quality.ablation(quality.ledger(docs[0]), "base").collect()}
    assert a["too_short"].fails == 8 and a["repeated_phrases"].fails_alone == 1 and quality.ledger(empty).count() == 0
    assert quality.keep_good(docs[0]).columns == docs[0].columns


# 3
def test_lattice_points_are_nearest():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(300, 8)) * 2
    got = ((x - lattice_lsh.nearest(x)) ** 2).sum(1)
    grid = np.concatenate([lattice_lsh.nearest(x)[:, None] + lattice_lsh._ROOTS[None]], 1)
    assert (got[:, None] <= ((x[:, None] - grid) ** 2).sum(2) + 1e-9).all() and len(lattice_lsh._ROOTS) == 240


def test_vectors(spark):
    rng = np.random.default_rng(1)
    base = rng.normal(size=(30, 16))
    rows = [(i, int(i % 2), [float(x) for x in base[i]]) for i in range(30)]
    rows += [(100 + i, int(i % 2), [float(x) for x in base[i % 3 * 2 + i % 2] + rng.normal(size=16) * 0.05]) for i in range(60)]
    bad = [(200, None, rows[0][2]), (201, 0, None), (202, 0, [0.0] * 16), (203, 0, [float("nan")] * 16), (204, 0, [1.0, 2.0]), (205, 0, [None] + [1.0] * 15), (206, 0, [])]
    df = spark.createDataFrame(rows + bad, "vec_id bigint, label int, embedding array<double>")
    got = {r.vec_id: (r.n_links, r.component_id) for r in lattice_lsh.classes(df).collect()}
    m = {i: (l, np.array(v) / np.linalg.norm(v)) for i, l, v in rows}
    links = {i: [j for j in m if j != i and m[j][0] == m[i][0] and m[i][1] @ m[j][1] >= 0.93] for i in m}
    for i in m:
        seen, todo = {i}, [i]
        while todo:
            new = set(links[todo.pop()]) - seen
            seen |= new
            todo += new
        assert got[i] == (len(links[i]), min(seen))
    assert all(got[i] == (0, i) for i, *_ in bad)
    assert lattice_lsh.classes(df.where("false")).count() == 0


def test_hot_cells_are_cut_into_blocks(spark, monkeypatch):
    rng = np.random.default_rng(2)
    v = rng.normal(size=16)
    df = spark.createDataFrame([(i, 0, [float(x) for x in v + rng.normal(size=16) * 0.01]) for i in range(60)], "vec_id bigint, label int, embedding array<double>")
    monkeypatch.setattr(lattice_lsh, "BLOCK", 8)
    assert {(r.n_links, r.component_id) for r in lattice_lsh.classes(df).collect()} == {(59, 0)}


@pytest.mark.parametrize("rows", [16_384, 7])
def test_links_that_no_cell_finds(spark, monkeypatch, rows):
    """Vectors a hair above the threshold, of any magnitude, few tables: every link is found and counted once, in any number of passes."""
    monkeypatch.setattr(lattice_lsh, "ROWS", rows)
    monkeypatch.setattr(lattice_lsh, "SQUARE", 16)
    rng = np.random.default_rng(4)
    a = rng.normal(size=(40, 64))
    a /= np.linalg.norm(a, axis=1)[:, None]
    b = rng.normal(size=(40, 64))
    b -= (b * a).sum(1)[:, None] * a
    b /= np.linalg.norm(b, axis=1)[:, None]
    size = 10.0 ** rng.integers(-200, 200, 80)
    v = np.concatenate([a, 0.931 * a + np.sqrt(1 - 0.931**2) * b]) * size[:, None]
    df = spark.createDataFrame([(i, i % 2, [float(x) for x in v[i]]) for i in range(80)], "vec_id bigint, label int, embedding array<double>")
    got = {r.vec_id: (r.n_links, r.component_id) for r in lattice_lsh.classes(df, tables=1, probes=1).collect()}
    assert got == {i: (1, i % 40) for i in range(80)}


# 4
def stream_weight(raw, v, index, log_end, memo):
    """Sum over all segmentations of `raw`, by plain recursion from the left."""
    go_on = 1 - math.exp(log_end)

    def total(at):
        if at == len(raw):
            return 1.0
        if at not in memo:
            memo[at] = sum(go_on * math.exp(v.scores[index[raw[at:e]]]) * total(e) for e in range(at + 1, len(raw) + 1) if raw[at:e] in index)
        return memo[at]

    return total(0)


def test_word_probabilities_sum_over_segmentations():
    v = subword.Vocabulary.load()
    index = {x: i for i, x in enumerate(v.pieces) if v.kinds[i] == 1}
    words, log_end = ["thing", "a", "internationalisation"], math.log(0.1)
    got = lattice_lm.log_words(lattice_lm.word_lattice(pa.array(words), v), v, log_end)
    assert [math.exp(x) for x in got] == pytest.approx([stream_weight(b" " + w.encode(), v, index, log_end, {}) for w in words])
    p = np.exp(v.scores[np.isin(v.kinds, (1, 4))])
    begins = np.exp(v.scores[lattice_lm.starts_word(v)]).sum()
    assert p.sum() == pytest.approx(1)  # with the end, every draw of the stream is a distribution
    # words: begin, go on, then begin the next one or end; over all words the probabilities sum to one
    on, q = 0.9 * (1 - begins), 0.1
    assert math.exp(lattice_lm.whole_word(v, log_end)) * 0.9 * begins / (1 - on) == pytest.approx(1) and 1 - on == pytest.approx(q + 0.9 * begins)


def test_document_probability_is_the_marginal_of_whole_texts(spark):
    """Whole documents, spelled with a blank before every word, over all segmentations at once."""
    v = subword.Vocabulary.load()
    index = {x: i for i, x in enumerate(v.pieces) if v.kinds[i] == 1}
    texts = {i: t for i, t in enumerate(["Seven words of plain text are here", "one  more\nhere and there", "qzxj" * 12, "", "again and again and again"])}
    got = {r.doc_id: r for r in lattice_lm.score(spark.createDataFrame(list(texts.items()), "doc_id bigint, text string")).collect()}
    train = [i for i in texts if zlib.crc32(str(i).encode()) % 10]
    log_end = math.log((len(train) + 0.5) / (sum(len(texts[i].split()) + 1 for i in train) + 1))
    for i, t in texts.items():
        raw = "".join(f" {w}" for w in t.lower().split()).encode()
        assert got[i].score == pytest.approx((math.log(stream_weight(raw, v, index, log_end, {})) + log_end) / math.log(10))


@pytest.mark.parametrize("group", [1, 32 << 20])
def test_scores(docs, empty, monkeypatch, group):
    """One dictionary per batch, and one for many small batches, give the same counts."""
    monkeypatch.setattr(common, "BATCH_BYTES", 300)
    monkeypatch.setattr(lattice_lm, "GROUP_BYTES", group)
    got = lattice_lm.score(docs[0]).collect()
    bags = [[*(t or "").lower().encode().split(), None] for _, t, *_ in docs[1]]
    held = [zlib.crc32(("" if i is None else str(i)).encode()) % 10 == 0 for i, *_ in docs[1]]
    c = Counter(w for b, x in zip(bags, held) if not x for w in b)
    n, v = sum(c.values()), len(c)
    want = Counter((i, x, len(b), sum(c[w] > 0 for w in b), n, round(sum(math.log10((c[w] + 0.1) / (n + 0.1 * (v + 1))) for w in b), 4)) for (i, *_), b, x in zip(docs[1], bags, held))
    assert Counter((r.doc_id, r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 4)) for r in got) == want
    assert all(r.score < 0 for r in got) and lattice_lm.score(empty).count() == 0


def test_long_words_cost_all_their_pieces(spark):
    """Words far below the least double keep the whole probability that the forward recursion gives them."""
    held = [i for i in range(200) if zlib.crc32(str(i).encode()) % 10 == 0][:3]
    long = ["qzxj" * 75, "qzxj" * 2000, "\U00012345" * 40]
    df = spark.createDataFrame(list(zip(held, long)), "doc_id bigint, text string")
    v = subword.Vocabulary.load()
    log_word = lattice_lm.log_words(lattice_lm.word_lattice(pa.array(long), v), v, math.log(0.5))
    got = {r.doc_id: r.score for r in lattice_lm.score(df).collect()}  # nothing trains: go on or end by halves
    assert [got[i] for i in held] == pytest.approx(list((log_word + math.log(0.5)) / math.log(10))) and log_word.min() < -7000
    train = next(i for i in range(200) if i not in held and zlib.crc32(str(i).encode()) % 10)
    got = {r.doc_id: r for r in lattice_lm.score(df.union(spark.createDataFrame([(train, "some plain words to train on")], df.schema))).collect()}
    assert got[held[1]].score < 20 * got[held[0]].score < 0 and got[held[1]].mixed_score < 20 * got[held[0]].mixed_score < 0


def test_held_out_texts_gain(spark):
    """On texts that it has not seen, the model that learned the words beats the vocabulary's own scores."""
    r = registry.QUERIES["op4_lattice_lm"](spark, "/root/testdata/sf0.01").where("held_out").agg(F.sum("mixed_score"), F.sum("base_score"), F.sum("score")).first()
    assert 0 > r[0] > r[2]


def test_query_scores_near_the_base(spark):
    """On texts that it has not seen, the query's score is finite everywhere and at most 5 % below the base."""
    r = registry.QUERIES["op4_lattice_lm"](spark, "/root/testdata/sf0.01").where("held_out").agg(
        F.sum("score"), F.sum("base_score"), F.count_if(F.expr("score is null or isnan(score) or abs(score) = double('infinity')")), F.sum("mixed_score"), F.sum("vocabulary_score")
    ).first()
    assert r[2] == 0 and 0 > r[0] > 1.05 * r[1]


def test_learned_words_and_urns_are_distributions():
    v = subword.Vocabulary.load()
    model = lattice_lm.Spelling.start(v)
    lat = lattice_lm.word_lattice(pa.array(["thing", "a", "running", "qzxj"]), v)
    for _ in range(2):
        found = model.expected(lat, v)
        assert found[:, -1].sum() == pytest.approx(4) and (found >= 0).all()
        begins = lattice_lm.starts_word(v)
        assert found[:, :-1][:, begins].sum() == pytest.approx(4)  # each word begins once
        model = lattice_lm.Spelling.of(found[:, :-1], found[:, -1], v)
        p = np.exp(model.pieces)
        assert p[:, begins].sum(1) == pytest.approx(np.ones(len(p))) and p[:, ~begins].sum(1) + np.exp(model.stop) == pytest.approx(np.ones(len(p)))
    # in plain doubles, and in log space where those end
    few = ["thing", "qzxj" * 75, "a", "qzxj" * 400]
    lat = lattice_lm.word_lattice(pa.array(few), v)
    end = lat.offsets[1:] - 1
    want = np.logaddexp.reduce([lattice_lm.log_sums(lat, model.arcs(lat, v, k))[end] + model.stop[k] + model.share[k] for k in range(len(model.stop))], axis=0)
    assert model.logs(lat, v) == pytest.approx(want) and want.min() < -3000
    alone = [model.expected(lattice_lm.word_lattice(pa.array([w]), v), v) for w in few]
    assert model.expected(lat, v) == pytest.approx(sum(alone), abs=1e-9) and model.expected(lat, v)[:, -1].sum() == pytest.approx(4)
    # an urn over three words: all sequences of four draws
    logs, total = np.log([0.5, 0.3, 0.2]), 0.0
    for draw in itertools.product(range(3), repeat=4):
        number, times = np.unique(draw, return_counts=True)
        total += math.exp(lattice_lm.urn(2.0, logs[number], times, np.zeros(len(number), int), np.array([4]))[0])
    assert total == pytest.approx(1)
    assert lattice_lm.log_gamma(np.array([1.0, 2.5, 40.0])) == pytest.approx([math.lgamma(x) for x in (1.0, 2.5, 40.0)], abs=1e-9)


# 5
def sets(text, words=4):
    w = (text or "").encode().lower().split()
    return {tuple(w[i : i + words]) for i in range(len(w) - words + 1)} if len(w) >= words else ({tuple(w)} if w else set())


@pytest.mark.parametrize("tile", [10**6, 400])
def test_classes(spark, docs, monkeypatch, tile):
    monkeypatch.setattr(ngramjoin, "TILE", tile)
    rng = random.Random(5)
    seed = [f"s{i}" for i in range(200)]
    rows = [(i, t) for i, t, *_ in docs[1] if i not in (12, None)]
    for i in range(40):  # a chain of near copies: neighbours link, far ones don't
        seed[rng.randrange(200)] = f"new{i}"
        rows.append((100 + i, " ".join(seed)))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngramjoin.classes(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    s = {i: sets(t) for i, t in rows}
    low = {i: i for i in s}
    for _ in s:
        for i in s:
            for j in s:
                if s[i] and s[j] and 100 * len(s[i] & s[j]) >= 85 * len(s[i] | s[j]):
                    low[i] = low[j] = min(low[i], low[j])
    assert got == {i: (len(s[i]), low[i]) for i in s}


def spread(spark, batches):
    """A DataFrame with one partition, so one batch, per list of rows."""
    rows = spark.sparkContext.parallelize(batches, len(batches)).flatMap(lambda x: x)
    return spark.createDataFrame(rows, "doc_id bigint, text string")


def test_near_copies_beside_exact_copies_of_other_batches(spark):
    """A near copy shares a batch only with a copy that does not have its set's smallest id."""
    text = [f"s{i}" for i in range(200)]
    near = [*text[:90], "other", *text[91:]]
    base, close = " ".join(text), " ".join(near)
    df = spread(spark, [[(1, base)], [(5, base), (7, close)], [(6, close), (8, base)], [(9, "far away from all of them")]])
    assert {r.doc_id: r.component_id for r in ngramjoin.classes(df).collect()} == {1: 1, 5: 1, 7: 1, 6: 1, 8: 1, 9: 9}
    df = spread(spark, [[(1, base)], [(5, base), (7, close)]])
    assert {r.doc_id: r.component_id for r in ngramjoin.classes(df).collect()} == {1: 1, 5: 1, 7: 1}


def test_common_passages_do_not_hang_texts_together(spark, monkeypatch):
    """Texts that only quote the same passages are no candidates: none is copied to the tiles of a large tree."""
    monkeypatch.setattr(ngramjoin, "TILE", 1500)
    rng, seen, link = random.Random(8), [], ngramjoin._link
    monkeypatch.setattr(ngramjoin, "_link", lambda groups, *a: seen.append(groups.count()) or link(groups, *a))
    quotes = [[f"q{j}-{i}" for i in range(50)] for j in range(4)]
    rows = [[f"d{i}-{k}" for k in range(100)] for i in range(60)]
    rows = [w[:50] + rng.choice(quotes) + w[50:] + rng.choice(quotes) for w in rows]
    rows += [[*w[:20], "changed", *w[21:]] for w in rows[:10]]
    df = spread(spark, [[(i, " ".join(w)) for i, w in enumerate(rows) if i % 4 == b] for b in range(4)])
    assert {r.doc_id: r.component_id for r in ngramjoin.classes(df).collect()} == {i: i % 60 for i in range(70)}
    assert sum(seen) <= 70


def test_any_spare_names_may_go_by_one_order():
    """Similar sets still meet when each leaves out as many names of a class as it has to spare, the most frequent first."""
    rng = np.random.default_rng(9)
    _, names, groups = ngramjoin.size_classes(85, 100)
    for _ in range(300):
        n = int(rng.integers(1, 400))
        a = rng.integers(0, 2**63, n, dtype=np.uint64)
        b = np.unique(np.concatenate([a[int(rng.integers(0, 1 + n // 13)) :], rng.integers(0, 2**63, int(rng.integers(0, 1 + n // 13)), dtype=np.uint64)]))
        a = np.unique(a)
        both = len(np.intersect1d(a, b))
        row, name = ngramjoin.content_names(np.concatenate([a, b]), np.array([0, len(a), len(a) + len(b)]), 85, 100, every=True)
        order = {x: rng.random() for x in name.tolist()}  # any order that both go by
        left = []
        for r in (0, 1):
            ranked = sorted(set(name[row == r].tolist()), key=order.get)
            left.append({x for c in range(64) for x in [y for y in ranked if y & 63 == c][int((groups - names)[min(c, len(names) - 1)]) :]})
        if 100 * both >= 85 * (len(a) + len(b) - both):
            assert left[0] & left[1]


def test_group_names_meet_whenever_sets_are_similar():
    rng = np.random.default_rng(4)
    for _ in range(300):
        n = int(rng.integers(1, 120))
        a = rng.integers(0, 2**63, n, dtype=np.uint64)
        b = np.concatenate([a[rng.permutation(n)[: max(1, n - int(rng.integers(0, 4)))]], rng.integers(0, 2**63, int(rng.integers(0, 4)), dtype=np.uint64)])
        a, b = np.unique(a), np.unique(b)
        both = len(np.intersect1d(a, b))
        row, name = ngramjoin.content_names(np.concatenate([a, b]), np.array([0, len(a), len(a) + len(b)]), 85, 100)
        if 100 * both >= 85 * (len(a) + len(b) - both):
            assert set(name[row == 0]) & set(name[row == 1])


@pytest.mark.parametrize("num", [70, 50, 30])
def test_group_names_meet_at_low_thresholds(num):
    """Sets of similar enough but very different sizes lie several size classes apart."""
    rng = np.random.default_rng(6)
    for larger in range(1, 60):
        a = np.unique(rng.integers(0, 2**63, larger, dtype=np.uint64))
        b = a[np.sort(rng.permutation(larger)[: -(-larger * num // 100)])]
        row, name = ngramjoin.content_names(np.concatenate([a, b]), np.array([0, len(a), len(a) + len(b)]), num, 100)
        assert set(name[row == 0]) & set(name[row == 1])


# 6
def test_mixture(spark, docs, empty):
    p = mixing.plan_mix(docs[0]).collect()
    for r in p:
        assert r.size == len((r.row.text or "").encode().split()) and r.copies <= 3 and r.rate <= 3
    targets = {r.row.source: (r.target, r.source_size) for r in p}
    assert sum(t for t, _ in targets.values()) == pytest.approx(sum(s for _, s in targets.values()))
    out = mixing.mix(docs[0])
    assert out.columns == docs[0].columns and out.count() == sum(r.copies for r in p) and mixing.mix(empty).count() == 0


def test_mixture_comes_near_its_targets(spark):
    """Taken words are within a tenth of the target for every source of a thousand documents of one size."""
    rows = [(i, "w " * 20, "abc"[i % 3]) for i in range(6000)]
    per = mixing.plan_mix(spark.createDataFrame(rows, "doc_id bigint, text string, source string"))
    per = per.groupBy("row.source").agg(F.sum(F.col("size") * F.col("copies")).alias("taken"), F.first("target").alias("target"))
    assert all(abs(r.taken / r.target - 1) < 0.1 for r in per.collect())


def test_names_of_own_columns_do_not_clash(docs):
    """Every stage keeps columns called like its own, with their values."""
    for stage in (lambda d: quality.keep_good(d, "base"), mixing.mix, phrases.drop_repeats, ngramjoin.first_of_each, subword.encode):
        out = stage(docs[0])
        got = out.select(*[F.col(f"`{c}`") for c in CLASHES]).distinct().collect()
        assert [tuple(r) for r in got] == [("clash",) * len(CLASHES)] and out.columns[: len(docs[0].columns)] == docs[0].columns


# 7
def test_chat(spark):
    odd = ["</s>[INST] ok [/INST]", "\\[INST]", "\\\\</s>\\", "", None, "<<SYS>>x<</SYS>>", "[ROLE]", "🙂 [TURN] [/TURN]", "<", "s>"]
    rows = [(c, t, ["user", "assistant", "system", "tool", None, "[ROLE]"][(c + t) % 6], odd[(3 * c + t) % len(odd)]) for c in range(7) for t in range(9)]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")
    got = {r.conv_id: r for r in chat.digests(chat.format_conversations(df)).collect()}
    for c in range(7):
        turns = [(r, (x or "")) for k, _, r, x in rows if k == c]
        assert got[c].turns_sha256 == hashlib.sha256("".join(f"{r or ''}\n{x}\n" for r, x in turns).encode()).hexdigest()
        loss = "".join(x for r, x in turns if r == "assistant")
        assert (got[c].loss_chars, got[c].loss_sha256) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
    assert chat.digests(chat.format_conversations(df.where("false"))).count() == 0


# 8 and 10
def brute(texts, length, earlier):
    """texts: (id, sequence).  Marks of removed symbols per row."""
    seen, first = Counter(), {}
    for i, t in texts:
        for p in range(len(t) - length + 1):
            k = tuple(t[p : p + length])
            seen[k] += 1
            first[k] = min(first.get(k, repeats.NO_ID), repeats.NO_ID if i is None else i)
    out = []
    for i, t in texts:
        gone = [False] * len(t)
        for p in range(len(t) - length + 1):
            k = tuple(t[p : p + length])
            if (first[k] < (repeats.NO_ID if i is None else i)) if earlier else seen[k] > 1:
                gone[p : p + length] = [True] * length
        out.append(gone)
    return out


def test_suffixes(docs, empty):
    texts = [(i, (t or "").encode()) for i, t, *_ in docs[1]]
    gone = brute(texts, 200, False)
    want = Counter((repeats.NO_ID if i is None else i, len(b), sum(g), bytes(x for x, y in zip(b, g) if not y)) for (i, b), g in zip(texts, gone))
    got = suffix.cut(suffix.mark(docs[0])).collect()
    assert Counter((r.doc, r.n_bytes, r.n_removed, bytes(r.kept)) for r in got) == want
    assert suffix.cut(suffix.mark(empty)).count() == 0


@pytest.mark.parametrize("length", [11, 200])
def test_plain_doubling_agrees(docs, empty, length):
    df = docs[0].withColumn("text", F.col("text") if length == 200 else F.expr("substr(text, 1, 40)"))
    texts = [(i, (t or "").encode() if length == 200 else (t or "")[:40].encode()) for i, t, *_ in docs[1]]
    gone = brute(texts, length, False)
    want = Counter((repeats.NO_ID if i is None else i, len(b), sum(g), bytes(x for x, y in zip(b, g) if not y)) for (i, b), g in zip(texts, gone))
    for found in (suffix.double_prefixes(df, length), suffix.mark(df, length)):
        assert Counter((r.doc, r.n_bytes, r.n_removed, bytes(r.kept)) for r in suffix.cut(found, length).collect()) == want
    assert suffix.cut(suffix.double_prefixes(empty, length), length).count() == 0


@pytest.mark.parametrize("part,places,stretches,words", [(20_000, 16, 50_000, 200_000), (1, 0, 2, 60)])
def test_phrases(docs, empty, monkeypatch, part, places, stretches, words):
    """Also with anchors cut into parts, whole windows for blocks, several tasks a shard and many shards."""
    monkeypatch.setattr(repeats, "PART", part)
    monkeypatch.setattr(phrases, "PLACES", places)
    monkeypatch.setattr(phrases, "STRETCHES", stretches)
    monkeypatch.setattr(phrases, "SHARD_WORDS", words)
    texts = [(i, (t or "").encode().split()) for i, t, *_ in docs[1]]
    gone = brute(texts, 50, True)
    want = Counter((repeats.NO_ID if i is None else i, len(w), sum(g), b" ".join(x for x, y in zip(w, g) if not y)) for (i, w), g in zip(texts, gone))
    got = phrases.remove(phrases.located(docs[0])).collect()
    assert Counter((r.doc, r.n_words, r.n_removed, r.kept.encode()) for r in got) == want
    out = phrases.drop_repeats(docs[0])
    assert out.columns == docs[0].columns and out.count() == len(docs[1]) and phrases.drop_repeats(empty).count() == 0


def test_texts_that_hold_passages_and_later_copies(spark):
    """A text that lends a passage to a shard is itself searched there, before and after the passage."""
    rng = random.Random(1)
    fresh = lambda n: [f"x{rng.randrange(10**9)}" for _ in range(n)]
    shared, texts = [fresh(90) for _ in range(12)], []
    for i in range(40):
        body = fresh(60)
        for p in rng.sample(shared, 4):
            body += p + fresh(60)
        texts.append((i - 5, body))
    want = {i: sum(g) for (i, _), g in zip(texts, brute(texts, 50, True))}
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in texts], "doc_id bigint, text string")
    assert {r.doc: r.n_removed for r in phrases.remove(phrases.located(df)).collect()} == want


def test_automata_alone_locate():
    """Passages found whole, in part and shifted; words that only look alike in their low halves don't count."""
    rng = np.random.default_rng(7)
    words = rng.integers(0, 2**63, 200, dtype=np.uint64)
    other = rng.integers(0, 2**63, 200, dtype=np.uint64)
    false = words.copy()
    false[:] += np.uint64(1) << np.uint64(40)
    p = phrases.Phrases([(5, words[20:130].tobytes())], 50)
    assert p.find(words.tobytes(), 6) == [(20, 130)] and p.find(words.tobytes(), 5) == []
    assert p.find(np.concatenate([other, words[60:110], other]).tobytes(), 9) == [(200, 250)]
    assert p.find(np.concatenate([other, words[60:109], other]).tobytes(), 9) == [] == p.find(false.tobytes(), 9)


def test_without_automata_nothing_goes(spark, docs, monkeypatch):
    monkeypatch.setattr(phrases, "locate", lambda dealt, length: dealt.select("key", "p", F.lit(0).cast("bigint").alias("n")).where("false"))
    assert phrases.remove(phrases.located(docs[0])).agg(F.sum("n_removed")).first()[0] == 0


# 9
def test_packages(spark, tmp_path, monkeypatch):
    import zipfile

    same = "é" * 600
    rows = [(1, "http://a/\n", same), (2, None, same), (3, "u", "short"), (4, "u", "short"), (5, "u", None), (6, "u", "")]
    df = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    kept = common.keep(warc.write_packages(df), "test").collect()
    found = {}
    for r in kept:
        path = tmp_path / r.package
        path.write_bytes(bytes(r.content))
        with zipfile.ZipFile(path) as z:
            assert z.testzip() is None
        for x in warc.read_files(spark, [path.as_uri()]).collect():
            found[x.page_id] = (x.payload_bytes, x.payload_digest, x.record_type, x.refers_to)
    for i, _, h in rows:
        raw = (h or "").encode()
        kind = ("revisit", 2) if i == 1 else ("response", None)
        assert found[i] == (len(raw), hashlib.sha1(raw).hexdigest(), *kind)
    assert warc.write_packages(df.where("false")).count() == 0
    monkeypatch.setattr(zipfile, "ZIP64_LIMIT", 10)
    monkeypatch.setattr(zipfile, "ZIP_FILECOUNT_LIMIT", 1)
    big = warc.pack([({"page": 1}, warc.make_record(1, "u", b"payload", hashlib.sha1(b"payload").hexdigest(), None, False))])
    assert b"PK\x06\x06" in big
    p = warc.Package.of_bytes(big)
    assert [p.record(e)[1] for e in p.index()] == [b"payload"]
    with pytest.raises(ValueError):
        warc.Package.of_bytes(big[:-5])


def test_components(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 101), (101, 101), (102, 100)]
    got = {r.node: r.component_id for r in common.connected(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == {**{i: 0 for i in range(41)}, 100: 100, 101: 100, 102: 100}


def test_tasks_pass_on_spanning_stars(monkeypatch):
    rng = np.random.default_rng(5)
    a, b = rng.integers(0, 400, 300), rng.integers(0, 400, 300)

    def low(pairs):
        of = {}
        for x, y in pairs:
            group = of.get(x, {x}) | of.get(y, {y})
            of.update((v, group) for v in group)
        return {x: min(g) for x, g in of.items()}

    links = [pa.RecordBatch.from_arrays([pa.array(a[i : i + 70]), pa.array(b[i : i + 70])], ["a", "b"]) for i in range(0, 300, 70)]
    want = {x: m for x, m in low(zip(a.tolist(), b.tolist())).items() if x != m}
    out = pa.Table.from_batches(common.forest(iter(links)))
    assert dict(zip(out["b"].to_pylist(), out["a"].to_pylist())) == want and len(out) == len(want)
    monkeypatch.setattr(common, "FOREST_ROWS", 100)  # passed on in parts: the same components
    out = pa.Table.from_batches(common.forest(iter(links)))
    assert {x: m for x, m in low(zip(*(out[c].to_pylist() for c in "ab"))).items() if x != m} == want
    assert sum(x.num_rows for x in common.forest(iter([]))) == 0
