import datetime

from pyspark.sql import functions as F

from graphmatch import api
from graphmatch.query import Batch, make
from graphmatch.streaming import streams as ST

T0 = datetime.datetime(2024, 1, 1)


def write(spark, path, rows):
    spark.createDataFrame([(i, T0 + datetime.timedelta(minutes=m), u, e, 0.0, "{}") for i, m, u, e in rows], ST.EVENTS).coalesce(1).write.mode("append").parquet(path)


def test_late_rows_are_dropped_and_repeats_too(spark, tmp_path):
    path, check = str(tmp_path / "e"), str(tmp_path / "c")
    write(spark, path, [(1, 0, 1, "view"), (2, 10, 1, "view"), (3, 3000, 1, "view")])
    out = str(tmp_path / "out")

    def run():
        ST.into(ST.label_counts(ST.events(spark, path), "1 hour", delay="1 hour"), lambda b, n: b.write.mode("overwrite").parquet(f"{out}/batch={n}"), check)
        return {(r["start"].replace(tzinfo=None), r["n"]) for r in spark.read.parquet(out).collect()}

    assert (T0, 2) in run()
    # The window of the first hour is closed: a row that comes late for it is dropped.
    write(spark, path, [(4, 5, 1, "view"), (5, 6000, 1, "view")])
    assert [n for d, n in run() if d == T0] == [2]
    write(spark, str(tmp_path / "d"), [(1, 0, 1, "view"), (1, 1, 1, "view"), (2, 2, 1, "view")])
    assert ST.drain(ST.deduplicated(ST.events(spark, str(tmp_path / "d")))).count() == 2


def test_restart_adds_nothing(spark, tmp_path):
    path = str(tmp_path / "e")
    write(spark, path, [(1, 0, 1, "view"), (2, 10, 2, "click")])
    nodes = ST.event_nodes(ST.events(spark, path))
    for _ in range(3):
        ST.into(nodes, ST.append_postings(str(tmp_path / "i")), str(tmp_path / "c"))
    once = spark.read.parquet(str(tmp_path / "i")).count()
    write(spark, path, [(3, 20, 2, "click")])
    ST.into(nodes, ST.append_postings(str(tmp_path / "i")), str(tmp_path / "c"))
    assert spark.read.parquet(str(tmp_path / "i")).count() > once
    assert spark.read.parquet(str(tmp_path / "i")).where("key = 'click' AND tf = 0").count() == 2


def test_feedback_and_sessions(spark, tmp_path):
    path = str(tmp_path / "e")
    write(spark, path, [(1, 0, 1, "click"), (2, 30, 1, "purchase"), (3, 300, 1, "purchase"), (4, 10, 2, "purchase")])
    got = ST.drain(ST.feedback(ST.events(spark, path), ST.events(spark, path))).collect()
    assert [(r["click_id"], r["purchase_id"]) for r in got] == [(1, 2)]
    assert ST.drain(ST.sessions(ST.events(spark, path), "60 minutes"), "complete").where("user_id = 1").count() == 2


def test_api(spark):
    g = api.load_graph(spark, "/root/testdata/sf0.001")
    w, inst = api.train(g, 6, sizes=(1, 2))
    assert set(w) and api.update(w, inst)
    m = api.search(g, Batch({0: make(["r. plate"], k=3)}), weights=w)
    truth = m.where("rank = 1").select("query_id", "nodes")
    assert {r["metric"]: r["value"] for r in api.evaluate(m, truth, 3).collect()}["p_at_3_hit"] == 1.0
    assert api.card(g, 50).where(F.col("card") > 0).count() > 3
    nodes, edges = api.stream_graph(spark, "/root/testdata/sf0.001/events.parquet")
    assert nodes.isStreaming and edges.isStreaming
