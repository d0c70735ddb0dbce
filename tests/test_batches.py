"""Several models trained and ranked over rows of one entity each, against the joins."""

import numpy as np
import pytest

from specrank.operators import batches as bt
from specrank.operators import estimate as est
from specrank.plans.queries import QUERIES

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted((tuple(round(v, 5) if isinstance(v, float) else v for v in r) for r in df.select(*sorted(df.columns)).collect()), key=repr)


@pytest.fixture(scope="module")
def joined(spark):
    """Results by the joins: no matrix is small enough."""
    cells, bt.CELLS = bt.CELLS, 0
    try:
        return {n: rows(QUERIES[n](spark, f"{SF}/.")) for n in ("sigma_sweep_text", "significance_text", "table_with_reviews", "unseen_ndcg")}
    finally:
        bt.CELLS = cells


def by_batches(spark, monkeypatch, name):
    """No row per entity and word is composed, for none of the models."""

    def composed(*_):
        raise AssertionError("a model was composed by joins")

    monkeypatch.setattr(est, "compose", composed)
    return rows(QUERIES[name](spark, f"{SF}/./."))


def test_sweep_reads_no_composed_rows(spark, monkeypatch, joined):
    assert by_batches(spark, monkeypatch, "sigma_sweep_text") == joined["sigma_sweep_text"] != []


def test_significance_reads_no_composed_rows(spark, monkeypatch, joined):
    assert by_batches(spark, monkeypatch, "significance_text") == joined["significance_text"] != []


def test_table_reads_no_composed_rows(spark, monkeypatch, joined):
    assert by_batches(spark, monkeypatch, "table_with_reviews") == joined["table_with_reviews"] != []


def test_unseen_reads_no_composed_rows(spark, monkeypatch, joined):
    assert by_batches(spark, monkeypatch, "unseen_ndcg") == joined["unseen_ndcg"] != []


def test_best_keeps_ties_by_entity():
    rng = np.random.default_rng(0)
    ids, scores = rng.permutation(5000), rng.integers(0, 40, 5000) / 8.0
    best = bt._Best(20)
    for i in range(0, 5000, 700):
        s = scores[i : i + 700]
        best.add(ids[i : i + 700], s, np.rint(s * 1e9))
    assert list(best.ids) == sorted(ids[scores > 0], key=lambda e: (-scores[np.flatnonzero(ids == e)[0]], e))[:20]
    few = bt._Best(20)
    few.add(ids[:3], np.array([0.0, 1.0, 2.0]), np.array([0.0, 1e9, 2e9]))
    assert list(few.ids) == [ids[2], ids[1]]


def test_models_are_those_of_the_joins(spark):
    """Vocabularies, selections' marginal and the document model, value by value."""
    from specrank.plans.world import MU, World

    w = World(spark, SF)
    b, (pooled, models) = w.books, w.models
    s, words = ({x: i for i, x in enumerate(names)} for names in (b.specs, b.words))
    learned = est.pooled_model(w.lean, w.bag_text, "share")
    for got, want in ((pooled, w.voc(learned)), (models["em"].voc, w.voc(w.fitted("text")[1])), (models["emprior"].voc, w.voc(w.fitted("text", MU)[1]))):
        want = [(r.spec, r.word, r.p) for r in want.collect() if r.word in words]
        assert [got[s[x], words[y]] for x, y, _ in want] == pytest.approx([p for *_, p in want])
        assert np.count_nonzero(got) == sum(p > 0 for *_, p in want)
    for name, mu in (("em", 0.0), ("emprior", MU)):
        want = {r.spec: r.p for r in est.pair_marginal(w.fitted("text", mu)[0]).collect()}
        total = sum(want.values())
        assert {x: models[name].marginal[s[x]] for x in want} == pytest.approx({x: p / total for x, p in want.items()})
    doc = {(r.entity_id, r.word): r.p for r in bt.documents(w.entity_rows, b).collect()}
    asked = {b.words[i] for i in b.asked}
    assert doc == pytest.approx({(r.entity_id, r.word): r.p for r in est.document_model(w.bag_lean, w.bag_text).collect() if r.word in asked}) and doc
