"""Streams give what the same rows give as a batch."""

import pytest
from pyspark.sql import functions as F

from sdsearch.config import SearchConfig
from sdsearch.functions.distance import mutation
from sdsearch.operators import features as feat
from sdsearch.operators import index
from sdsearch.operators.enumerate import make_query
from sdsearch.plans import search
from sdsearch.sources import graphdb, tables
from sdsearch.sources.graphdb import GraphDb
from sdsearch.streaming import stream


@pytest.fixture(scope="module")
def folder(spark, sf, tmp_path_factory):
    """Events by day, and a last far event that moves the watermark past all of them."""
    path = str(tmp_path_factory.mktemp("events") / "in")
    e = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    last = e.agg(F.max("ts").alias("m")).select(F.lit(-1).cast("long").alias("event_id"), (F.col("m") + F.expr("INTERVAL 30 DAYS")).alias("ts"), F.lit(-1).cast("long").alias("user_id"), F.lit("end").alias("event_type"), F.lit(0.0).alias("value"), F.lit("{}").alias("props"))
    e.select("event_id", "ts", "user_id", "event_type", "value", "props").coalesce(1).write.parquet(path)
    last.write.mode("append").parquet(path)
    return path


def batch_windows(spark, folder):
    e = spark.read.schema(stream.EVENT_SCHEMA).parquet(folder).where("user_id >= 0")
    return e.groupBy("user_id", F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def test_windows_equal_batch(spark, folder):
    out = stream.drain(stream.graphs(stream.read_events(spark, folder, per_trigger=1)), "t_windows")
    got = {(r["user_id"], r["start"]): len(r["events"]) for r in out.where("user_id >= 0").collect()}
    want = {(r["user_id"], r["start"]): r["n"] for r in batch_windows(spark, folder).collect()}
    assert got == want


def hours_that_follow(events):
    """Edges of one graph's sorted (us, id, type, value, hour), each step by itself."""
    steps = {}
    for (_, _, label, weight, h), (*_, n) in zip(events, events[1:]):
        if h != n:
            steps.setdefault((min(h, n), max(h, n)), []).append((label, weight))
    return {(a, b, min(x for x, _ in found), min(x for _, x in found)) for (a, b), found in steps.items()}


def plain_events(frame):
    rows = frame.select("user_id", F.unix_micros("ts").alias("us"), "event_id", "event_type", "value", F.hour("ts").alias("h")).collect()
    by = {}
    for r in sorted(rows, key=lambda r: (r["us"], r["event_id"])):
        by.setdefault(r["user_id"], []).append(tuple(r)[1:])
    return by


def test_edges_of_windows_equal_steps_between_events(spark, sf):
    e = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    w = e.groupBy("user_id").agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type", "value"))).alias("events")).withColumn("start", F.lit(0).cast("timestamp"))
    names = {r["gid"]: r["user_id"] for r in w.select("user_id", F.xxhash64("user_id", "start").alias("gid")).collect()}
    got = {(names[r["gid"]], r["src"], r["dst"], r["elabel"], r["eweight"]) for r in stream.edges_of(w).collect()}
    assert got == {(u, *x) for u, es in plain_events(e).items() for x in hours_that_follow(es)} and got


def test_sliding_and_session_windows(spark, folder):
    events = stream.read_events(spark, folder)
    for kind, extra in (("sliding", {"slide": "12 hours"}), ("session", {})):
        out = stream.drain(stream.graphs(events, kind, "1 day" if kind == "sliding" else "2 hours", **extra), f"t_{kind}")
        assert out.columns == ["user_id", "start", "end", "events"]
        e = spark.read.schema(stream.EVENT_SCHEMA).parquet(folder)
        span = F.window("ts", "1 day", "12 hours") if kind == "sliding" else F.session_window("ts", "2 hours")
        want = {(r["user_id"], r["w"]["start"], r["w"]["end"]): r["n"] for r in e.where("user_id >= 0").groupBy("user_id", span.alias("w")).agg(F.count("*").alias("n")).collect()}
        assert {(r["user_id"], r["start"], r["end"]): len(r["events"]) for r in out.where("user_id >= 0").collect()} == want


def test_stateful_graphs_are_the_sessions_of_all_events(spark, sf, tmp_path):
    path, gap = str(tmp_path / "in"), 600
    e = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp")).select("event_id", "ts", "user_id", "event_type", "value", "props").persist()
    # files in order of time, but for events that come up to 50 minutes late
    come = F.col("ts").cast("double") + F.pmod(F.xxhash64("event_id"), F.lit(3000))
    ends = e.select(come.alias("c")).approxQuantile("c", [0.0, 0.25, 0.5, 0.75, 1.0], 0.0)
    for n, (a, b) in enumerate(zip(ends, ends[1:])):
        e.where((come >= a) & ((come < b) | F.lit(n == 3))).coalesce(1).write.mode("append").parquet(f"{path}/{n}")
    e.orderBy(F.desc("ts")).limit(1).select(F.lit(-1).cast("long").alias("event_id"), (F.col("ts") + F.expr("INTERVAL 30 DAYS")).alias("ts"), F.lit(-1).cast("long").alias("user_id"), "event_type", "value", "props").write.parquet(f"{path}/4")
    events = spark.readStream.schema(stream.EVENT_SCHEMA).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(path)
    out = stream.drain(stream.stateful_graphs(events, gap), "t_state").where("user_id >= 0").collect()
    want = []
    for user, es in plain_events(e).items():
        cuts = [0, *(k for k in range(1, len(es)) if es[k][0] - es[k - 1][0] > gap * 60_000_000), len(es)]
        for a, b in zip(cuts, cuts[1:]):
            want.append((user, b - a, es[a][0], es[b - 1][0], tuple(sorted(hours_that_follow(es[a:b])))))
    got = [(r["user_id"], r["n_events"], r["first_us"], r["last_us"], tuple(sorted(map(tuple, r["edges"])))) for r in out]
    assert sorted(got) == sorted(want) and len(want) > len({w[0] for w in want}) and any(w[4] for w in want)


def test_standing_queries_equal_a_batch_search(spark, folder, tmp_path):
    found = []
    q = make_query(7, [(1, 2, "view"), (2, 3, "view")])
    config = SearchConfig(1, max_edges=2)
    windows = stream.graphs(stream.read_events(spark, folder))
    run = stream.match(windows, feat.all_up_to(2), [q], config, lambda rows, n: found.extend(rows.collect()), str(tmp_path / "cp"))
    run.awaitTermination()
    e = spark.read.schema(stream.EVENT_SCHEMA).parquet(folder)
    w = e.groupBy("user_id", F.window("ts", "1 day").alias("w")).agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type", "value"))).alias("events")).select("user_id", F.col("w.start").alias("start"), "events")
    from sdsearch.plans.baselines import full_scan

    want = {(r["gid"], r["distance"]) for r in full_scan(stream.db_of(w).stored(), [q], mutation(), 1).collect()}
    assert {(r["gid"], r["distance"]) for r in found} == want and len(found) == len(want)


def test_index_sink_and_joins(spark, folder, tmp_path):
    run = stream.index_sink(stream.graphs(stream.read_events(spark, folder)), feat.all_up_to(1), mutation(), str(tmp_path / "ix"), str(tmp_path / "cp"))
    run.awaitTermination()
    own, e = index.load(spark, str(tmp_path / "ix")), spark.read.schema(stream.EVENT_SCHEMA).parquet(folder)
    w = e.groupBy("user_id", F.window("ts", "1 day").alias("w")).agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type", "value"))).alias("events")).select("user_id", F.col("w.start").alias("start"), "events")
    db = stream.db_of(w).stored()
    whole = index.build(db, feat.all_up_to(1), mutation())
    assert own.n == whole.n > 0 and not own.postings.exceptAll(whole.postings).count() and not whole.postings.exceptAll(own.postings).count()
    q = make_query(7, [(1, 2, "view"), (2, 3, "view")])
    rows = lambda i: sorted(map(tuple, search.run(db, i, [q], SearchConfig(0, max_edges=1)).select("gid", "distance").collect()))
    assert rows(own) == rows(whole)
    costs = tables.score_matrix(spark, {("view", "purchase"): 2.0})
    rich = stream.drain(stream.enrich(stream.read_events(spark, folder), costs), "t_rich")
    assert rich.where("event_type = 'view' and score = 2.0").count() == e.where("event_type = 'view'").count() > 0 and rich.count() == e.count()
    followed = stream.drain(stream.follow(stream.read_events(spark, folder), stream.read_events(spark, folder)), "t_follow")
    pairs = e.alias("a").join(e.alias("b"), F.expr("a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 60 MINUTES AND a.event_id <> b.event_id"))
    assert sorted(map(tuple, followed.collect())) == sorted(map(tuple, pairs.select("a.event_id", "b.event_id").collect()))


def test_late_rows_are_counted(spark, tmp_path):
    path = str(tmp_path / "in")
    row = lambda k, t: spark.createDataFrame([(k, t, 1, "view", 0.0, "{}")], "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp"))
    for n, (k, t) in enumerate([(1, "2024-01-05 12:00:00"), (2, "2024-01-05 11:30:00"), (3, "2024-01-02 09:00:00"), (4, "2024-01-06 12:00:00")]):
        row(k, t).coalesce(1).write.mode("append").parquet(f"{path}/{n}")
    events = spark.readStream.schema(stream.EVENT_SCHEMA).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(path)
    q = stream.graphs(events).writeStream.format("memory").queryName("t_late").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    assert stream.late_counts(q) == 1
    assert [len(r["events"]) for r in spark.table("t_late").collect()] == [2]
