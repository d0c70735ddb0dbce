"""The pipeline against a plain version of its stages."""

import hashlib
import random
from collections import Counter

import pytest

import corpus_pipeline
from llm import subword


def make(spark, path):
    rng = random.Random(11)
    words = [f"{a}{b}" for a in ("lo", "mi", "tra", "vel", "ko", "ser") for b in ("ra", "ten", "dis", "mul", "po", "gan", "fi", "shu")]
    text = lambda n: " ".join(rng.choice(words) for _ in range(n))
    shared = text(60)
    rows = []
    for i in range(40):
        rows.append([i, text(rng.randrange(80, 200)), "en", f"s{i % 3}" if i % 7 else None])
    for i in range(40, 50):
        near = rows[i - 40][1].split()
        near[len(near) // 2] = "changed"
        rows.append([i, " ".join(near), "en", "s1"])
    for i in range(50, 58):
        rows.append([i, text(70) + " " + shared + "\n" + text(70), "de", "s2"])
    rows += [[60, rows[3][1], "en", "s0"], [61, None, "en", "s0"], [62, "too short", "en", "s1"], [63, "bad | " * 90, "en", "s1"], [64, "same again " * 80, "en", "s1"]]
    rows = [(*r, len(r[1] or "")) for r in rows]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    df.write.parquet(f"{path}/documents.parquet")
    return rows


def plain(rows):
    kept = {}
    for i, text, lang, source, n in rows:
        w = (text or "").split()
        tri = Counter(zip(w, w[1:], w[2:]))
        repeats = {j + k for j in range(len(w) - 2) if tri[tuple(w[j : j + 3])] > 1 for k in range(3)}
        if len(w) >= 50 and 100 * len(repeats) <= 50 * len(w) and 20 * (text.count("|")) <= len(w):
            kept[i] = (text, lang, source)
    sets = {i: {tuple(t.split()[k : k + 5]) for k in range(len(t.split()) - 4)} for i, (t, *_) in kept.items()}
    low = {i: i for i in kept}
    for _ in range(5):
        for i in kept:
            for j in kept:
                if 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                    low[i] = low[j] = min(low[i], low[j])
    kept = {i: v for i, v in kept.items() if low[i] == i}
    first = {}
    for i in sorted(kept):
        w = kept[i][0].split()
        for p in range(len(w) - 49):
            first.setdefault(tuple(w[p : p + 50]), i)
    cut = {}
    for i, (text, lang, source) in kept.items():
        w = text.split()
        gone = {p + k for p in range(len(w) - 49) if first[tuple(w[p : p + 50])] < i for k in range(50)}
        if gone:
            text = " ".join(x for k, x in enumerate(w) if k not in gone)
        if text:
            cut[i] = (text, lang, source)
    size = Counter()
    for text, _, source in cut.values():
        size[source] += len(text.split())
    order = sorted(size, key=lambda s: (s is None, s or ""))
    weight = {s: 1 + k % 3 for k, s in enumerate(order)}
    total, target = sum(size.values()), {}
    while True:
        free = [s for s in order if s not in target]
        left = total - sum(target.values())
        share = {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = [s for s in free if share[s] > 3 * size[s]]
        if not over:
            target |= share
            break
        target |= {s: 3 * size[s] for s in over}
    out = Counter()
    for i, (text, lang, source) in cut.items():
        rate = target[source] / size[source]
        draw = int(hashlib.md5(f"{i}:mix-1".encode()).hexdigest()[:13], 16) / 16**13
        n = int(rate) + (draw < rate - int(rate))
        if n:
            out[i, text, lang, source, len(text)] += n
    return out


def test_pipeline(spark, tmp_path):
    rows = make(spark, tmp_path)
    got = corpus_pipeline.run(spark, str(tmp_path))
    assert Counter((r.doc_id, r.text, r.lang, r.source, r.n_chars) for r in got.collect()) == plain(rows)
    assert subword.decode(got, "ids", "again").where("not text <=> again").count() == 0


def test_stages(spark, tmp_path):
    make(spark, tmp_path)
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES][0] == "quality rules" and len(corpus_pipeline.STAGES) == 5
    for _, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs.where("false"), str(tmp_path))
        assert out.columns == docs.columns and out.count() == 0
    with pytest.raises(Exception):
        corpus_pipeline.run(spark, str(tmp_path / "none"))
