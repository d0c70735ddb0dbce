"""Every query with an oracle against DuckDB, and plans of the hot paths."""

import duckdb
import pytest

import __spark_entry__ as entry
from specrank.plans.oracles import ORACLES
from specrank.plans.queries import QUERIES

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


def same(spark, duck, fn, sql):
    df = fn(spark, SF)
    cur = duck.execute(sql)
    names = [d[0] for d in cur.description]
    assert sorted(names) == sorted(df.columns)
    clean = lambda rows: sorted((tuple(round(v, 5) if isinstance(v, float) else v for v in r) for r in rows), key=repr)
    assert clean(df.select(*names).collect()) == clean(cur.fetchall())


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_oracle(spark, duck, name):
    same(spark, duck, QUERIES[name], ORACLES[name])


def test_entry(spark):
    assert entry.entry(spark).columns == ["query_id", "rank", "entity_id", "score"]


def test_search_broadcasts_queries_and_limits_groups(spark):
    from specrank.operators import index as ix
    from specrank.plans.world import World

    w = World(spark, SF)
    plan = ix.search(w.queries("full"), w.postings("rare", "full"))._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "WindowGroupLimit" in plan and "CartesianProduct" not in plan


def test_sigma_only_removes_postings(spark):
    rows = {r.exponent: r.postings for r in QUERIES["sigma_sweep_postings"](spark, SF).collect()}
    assert [rows[e] for e in range(-1, -7, -1)] == sorted(rows.values())


def test_rankings_read_the_postings_of_asked_words_alone(spark):
    """They are those of the whole index, value by value, and no collection but the one asked for is built."""
    from specrank.plans.world import World

    w = World(spark, SF)
    words = {r.word for r in w.queries("text").select("word").distinct().collect()}
    for code in ("doc", "pool~rare+doc"):
        rows = lambda df: sorted((r.word, r.entity_id, round(r.p, 9), round(r.gain, 9)) for r in df.collect())
        assert rows(w.asked(code, "text")) == [r for r in rows(w.postings(code, "text")) if r[0] in words] != []
    w = World(spark, SF)
    w.bag("text")
    assert "bag_full" not in w.__dict__ and "bag_log" not in w.__dict__


@pytest.mark.parametrize("name", ["pool_overlap", "prior_cooccurrence", "query_words", "search_topk", "specs_nulls"])
def test_given_tables_are_read_whatever_ran_before(spark, monkeypatch, name):
    from specrank.plans import world
    from specrank.sources import collections as col

    QUERIES[name](spark, SF)
    read, load = [], world.load
    for module in (world, col):
        monkeypatch.setattr(module, "load", lambda s, sf, table: read.append(table) or load(s, sf, table))
    QUERIES[name](spark, SF)
    assert "part" in read
