from pyspark.sql import functions as F

from specrank.plans.queries import QUERIES
from specrank.plans.sql import register, register_search
from specrank.sources.tables import load, log_props
from specrank.streaming import clicks as st

SF = "/root/testdata/sf0.001"


def drain(spark, df, name, mode="append", tmp=None):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return spark.table(name).collect()


def test_windows_equal_their_batch_twin(spark):
    got = drain(spark, st.click_windows(st.stream_events(spark, SF).where("event_type = 'click'")), "w_tumbling", "complete")
    want = QUERIES["clicks_tumbling"](spark, SF).agg(F.sum("n"), F.count("*")).first()
    assert (sum(r.n for r in got), len(got)) == tuple(want)


def test_crossings(spark):
    got = {(r.k, r.form) for r in drain(spark, st.crossings(st.clicks(st.stream_events(spark, SF), "3650 days")), "w_crossings")}
    c = log_props(load(spark, SF, "events")).where("event_type = 'click' and k is not null")
    want = {(r.k, r.form) for r in c.groupBy("k", (F.col("user_id") % 4).cast("int").alias("form")).count().where("count >= 3").collect()}
    assert got == want


def test_sql_surface(spark):
    w = register(spark, SF)
    register_search(spark, w)
    assert spark.sql("select size(text_tokens('Red-rod 12mm, ÉTÉ'))").first()[0] == 4
    want = w.rank("rare+doc", "full").where("query_id = 1").orderBy("rank").limit(3).collect()
    text = " ".join(r.word for r in w.queries("full").where("query_id = 1").collect())
    got = spark.sql(f"select * from product_search('{text}', 3)").collect()
    assert [r.entity_id for r in got] == [r.entity_id for r in want]
