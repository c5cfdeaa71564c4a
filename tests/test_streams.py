import datetime as dt

from pyspark.sql import functions as F

from graphkw.params import RewriteParams
from graphkw.plans import index as I
from graphkw.streaming import index as SI
from graphkw.streaming import queries as SQ
from tests.toys import publications


def log(spark, folder):
    rows = [(i, i % 2, dt.datetime(2024, 1, 1, 0, 7 * i), "award turing" if i % 3 else "john") for i in range(6)]
    for k, r in enumerate(rows):
        spark.createDataFrame([r], SQ.LOG).coalesce(1).write.mode("append").parquet(folder)
    return rows


def drain(df, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return df.sparkSession.table(name)


def test_streams_equal_batches(spark, tmp_path):
    folder = str(tmp_path / "log")
    log(spark, folder)
    ix = I.build(publications(spark))
    out = str(tmp_path / "out")
    SQ.rewrite_queries(SQ.read_log(spark, folder, files_per_batch=3), ix, RewriteParams(k=1), out, str(tmp_path / "c1")).awaitTermination(240)
    got = spark.read.parquet(out)
    assert {r.rewrite for r in got.collect()} == {"john", "award+turing"}
    rates = drain(SQ.rates(SQ.read_log(spark, folder), late="0 seconds"), "rates", "complete")
    assert rates.agg(F.sum("queries")).first()[0] == 6
    recent = {r.ts.minute: r.recent for r in drain(SQ.session_context(SQ.read_log(spark, folder, files_per_batch=10)), "recent").collect()}
    assert recent[0] == "" and recent[14] == "john"


def test_segment_counts_grow_with_the_stream(spark, tmp_path):
    folder, out = str(tmp_path / "nodes"), str(tmp_path / "counts")
    labels = publications(spark).values().select("node_id", "label")
    labels.repartition(3).write.parquet(folder)
    stream = spark.readStream.schema(labels.schema).option("maxFilesPerTrigger", 1).parquet(folder)
    SI.index_updates(stream, out, str(tmp_path / "c")).awaitTermination(240)
    want = sorted((r.seg, r.cnt) for r in SI.count_segments(labels).collect())
    assert sorted((r.seg, r.cnt) for r in SI.merged(spark, out).collect()) == want


def test_windows_sessions_repeats_and_clicks(spark, tmp_path):
    folder = str(tmp_path / "log")
    rows = log(spark, folder)
    sliding = drain(SQ.rates(SQ.read_log(spark, folder), "sliding", "20 minutes", "10 minutes", late="0 seconds"), "sliding", "complete")
    want = {}
    for _, _, ts, _ in rows:
        for start in (ts.minute // 10 * 10, ts.minute // 10 * 10 - 10):
            want[start] = want.get(start, 0) + 1
    day = dt.datetime(2024, 1, 1)
    assert {int((r.start - day).total_seconds() // 60): r.queries for r in sliding.collect()} == want
    sessions = drain(SQ.rates(SQ.read_log(spark, folder), "session", gap="15 minutes", late="1 hour"), "sessions", "complete")
    assert sorted((r.session_id, r.queries) for r in sessions.collect()) == [(0, 3), (1, 3)]  # 14 minutes apart each
    once = drain(SQ.dedup(SQ.read_log(spark, folder, files_per_batch=10)), "once")
    assert sorted((r.session_id, r.text) for r in once.collect()) == sorted({(s, t) for _, s, _, t in rows})
    events = str(tmp_path / "events")
    spark.createDataFrame([(1, 0, dt.datetime(2024, 1, 1, 0, 5), "click"), (2, 0, dt.datetime(2024, 1, 1, 0, 6), "view"), (3, 1, dt.datetime(2024, 1, 1, 0, 40), "click")], "event_id long, user_id long, ts timestamp, event_type string").write.parquet(events)
    stream = spark.readStream.schema(spark.read.parquet(events).schema).parquet(events)
    got = drain(SQ.clicks(SQ.read_log(spark, folder, files_per_batch=10), stream), "clicks").collect()
    assert sorted((r.query_id, r.event_id) for r in got) == [(0, 1), (5, 3)]


def test_late_rows_fall_to_the_watermark(spark, tmp_path):
    folder = str(tmp_path / "late")
    for k, minute in enumerate((0, 50, 100, 5)):  # the last file comes when its window is long closed
        one = [(k, 1, dt.datetime(2024, 1, 1, minute // 60, minute % 60), "x")]
        spark.createDataFrame(one, SQ.LOG).coalesce(1).write.parquet(f"{folder}/{k}")
    import os
    import time

    flat = str(tmp_path / "flat")
    os.makedirs(flat)
    for k in range(4):
        part = next(p for p in os.listdir(f"{folder}/{k}") if p.endswith(".parquet"))
        os.rename(f"{folder}/{k}/{part}", f"{flat}/{k}.parquet")
        os.utime(f"{flat}/{k}.parquet", (time.time() - 100 + k, time.time() - 100 + k))
    got = drain(SQ.rates(SQ.read_log(spark, flat), size="10 minutes", late="10 minutes"), "late", "append").collect()
    assert {r.start.minute: r.queries for r in got if r.start.hour == 0}[0] == 1


def test_new_links_equal_a_rebuild(spark):
    g = publications(spark)
    spark_ = spark
    new = type(g)(
        spark_.createDataFrame([("p9", "R", "t", None, None), ("p9.name", "A", "t", "name", "Ada Award")], "node_id string, kind string, tbl string, attr string, label string"),
        spark_.createDataFrame([("p9", "p9.name", "A", "name"), ("a2", "p9", "R", "to"), ("a3", "w1", "R", "to")], "src string, dst string, kind string, label string"),
    )
    whole = type(g)(g.nodes.unionByName(new.nodes), g.edges.unionByName(new.edges))
    occ = I.occurrences(g.values(), 2), I.occurrences(new.values(), 2)
    from graphkw.plans import graph as G

    links = lambda x, o: set(map(tuple, I.linked(o, G.reach(x, 3, values_only=True), 2).collect()))
    want = links(whole, occ[0].unionByName(occ[1])) - links(g, occ[0])
    assert set(map(tuple, SI.connect_delta(g, new, *occ, 3, 2).collect())) == want and want
