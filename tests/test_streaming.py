"""Streams replayed to their end against their batch twins."""

from copartite.functions import sql
from copartite.streaming import edges as stream


def replay(spark, df, path, out, mode="append"):
    q = df.writeStream.option("checkpointLocation", str(path / "state")).trigger(availableNow=True).format("memory").queryName(out).outputMode(mode).start()
    q.awaitTermination()
    return spark.table(out)


def source(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet")
    events.repartitionByRange(4, "ts").sortWithinPartitions("ts").write.parquet(str(tmp_path / "source"))
    return events, stream.read_events(spark, str(tmp_path / "source"), events.schema)


def test_windows_match_their_batch_twin(spark, small, tmp_path):
    events, live = source(spark, small, tmp_path)
    got = replay(spark, stream.window_degrees(live), tmp_path, "windows", "complete")
    expected = stream.window_degrees(events)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, expected.collect()))


def test_presence_is_kept_once(spark, small, tmp_path):
    events, live = source(spark, small, tmp_path)
    got = replay(spark, stream.all_time_presence(live), tmp_path, "presence")
    assert sorted(map(tuple, got.collect())) == sorted((r["r"], r["s"]) for r in stream.first_seen(events).collect())


def test_refit_joins_and_labels(spark, small, tmp_path):
    events, live = source(spark, small, tmp_path)
    seen = []
    q = stream.refit(live, lambda e, n: seen.append((n, e.count())), str(tmp_path / "fit"))
    q.processAllAvailable()
    q.stop()
    assert len(seen) == 4 and [n for _, n in seen] == sorted(n for _, n in seen)
    assert seen[-1] == (3, stream.event_edges(events).select("r", "s").distinct().count())
    made = []
    q = stream.refit(live, lambda e, n: made.append(("fit", n, e.count())), str(tmp_path / "fold"), lambda e, n: made.append(("fold", n, e.count())), every=2)
    q.processAllAvailable()
    q.stop()
    assert [x[:2] for x in made] == [("fit", 0), ("fold", 1), ("fit", 2), ("fold", 3)] and made[2][2] > made[0][2]
    labels = spark.createDataFrame([("r", "1", 7)], "side string, id string, cluster int")
    assert {r["cluster"] for r in stream.with_labels(events, labels).collect()} == {None, 7}
    pairs = stream.followed_by(events, "view", "purchase")
    assert all(0 < (r["then_ts"] - r["ts"]).total_seconds() <= 3600 for r in pairs.collect())


def test_late_rows_are_counted(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet")
    (tmp_path / "source").mkdir()
    for k, part in enumerate((events.where("ts >= '2024-01-15'"), events.where("ts < '2024-01-10'"), events.where("ts >= '2024-01-15'"))):
        part.coalesce(1).write.parquet(str(tmp_path / f"p{k}"))
        next((tmp_path / f"p{k}").glob("*.parquet")).rename(tmp_path / "source" / f"{k}.parquet")
    live = stream.read_events(spark, str(tmp_path / "source"), events.schema)
    q = stream.window_degrees(live).writeStream.option("checkpointLocation", str(tmp_path / "state")).format("memory").queryName("late").outputMode("append").start()
    q.processAllAvailable()
    q.stop()
    assert stream.late_rows(q) > 0


def test_a_remembered_edge_expires_by_event_time(spark, small, tmp_path):
    events, live = source(spark, small, tmp_path)
    got = replay(spark, stream.all_time_presence(live, "2 days"), tmp_path, "expiring")
    assert {tuple(r) for r in got.collect()} == {(r["r"], r["s"]) for r in stream.first_seen(events).collect()}
    assert got.count() >= got.distinct().count()


def test_sql_functions(spark):
    sql.register(spark)
    assert spark.sql("SELECT seg_split('e\u0301a')").first()[0] == ["e\u0301", "a"] and spark.sql("SELECT seg_distance('e\u0301', 'e')").first()[0] == 1.0
    assert spark.sql("SELECT seg_distance('kas', 'kes')").first()[0] == 1.0
    assert spark.sql("SELECT seg_align('kas', 'kes')").first()[0] == "k:k a:e s:s"
    assert spark.sql("SELECT * FROM align_steps('ok', 'ox')").count() == 2
    assert spark.sql("SELECT seg_split('ab')").first()[0] == ["a", "b"]
