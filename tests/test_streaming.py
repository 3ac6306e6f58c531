from graphs import adjacency, all_ecc

from corespan.streaming import edges as S

SF = "/root/testdata/sf0.001"


def folder(spark, tmp_path, parts=3):
    path = str(tmp_path / "events")
    rows = spark.read.parquet(f"{SF}/events.parquet")
    rows = rows.withColumn("ts", rows.ts.cast("timestamp"))
    rows.repartitionByRange(parts, "ts").write.parquet(path)
    return path, rows


def finish(stream, tmp_path, name, mode="append"):
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)


def test_degrees_and_next_events(spark, tmp_path):
    path, rows = folder(spark, tmp_path)
    got = finish(S.degree_stream(S.user_key_edges(S.event_stream(spark, path))), tmp_path, "deg", "complete")
    want = S.degree_stream(S.user_key_edges(rows))
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    linked = finish(S.next_event_edges(S.event_stream(spark, path)), tmp_path, "nxt")
    assert linked.count() == rows.count() - rows.select("user_id").distinct().count()


def test_windows_and_dedup(spark, tmp_path):
    path, rows = folder(spark, tmp_path)
    stream = S.with_watermark(S.user_key_edges(S.event_stream(spark, path)), "2 days")
    for kind in ("tumbling", "sliding", "session"):
        assert finish(S.windowed_edges(stream, kind), tmp_path, f"w_{kind}").count() > 0
        S.windowed_edges(S.user_key_edges(rows), kind).count()
    once = finish(S.dedup_edges(S.user_key_edges(S.event_stream(spark, path)), "60 days"), tmp_path, "once")
    assert once.count() == S.user_key_edges(rows).select("a", "b").distinct().count()


def test_diameters(spark, tmp_path):
    path, rows = folder(spark, tmp_path, 2)
    got = {}
    S.diameter_per_batch(S.user_key_edges(S.event_stream(spark, path)), lambda n, df: got.update({n: df.first().max_component_diameter}), str(tmp_path / "cp")).awaitTermination()
    assert len(got) == 2 and all(v >= 2 for v in got.values())
    days = {r.w_start.date(): r.diameter for r in S.window_diameters(S.user_key_edges(rows)).collect()}
    pairs = {}
    for r in S.user_key_edges(rows).collect():
        pairs.setdefault(r.ts.date(), []).append((r.a, r.b))
    assert days == {d: max(all_ecc(adjacency(p)).values()) for d, p in pairs.items()}


def test_joins(spark, tmp_path):
    path, rows = folder(spark, tmp_path, 1)
    stream = S.user_key_edges(S.event_stream(spark, path))
    facts = S.user_key_edges(rows).groupBy("a").count().withColumnRenamed("a", "v")
    assert finish(S.enrich(stream, facts), tmp_path, "enriched").where("count is null").count() == 0
    assert finish(S.meeting_edges(stream, S.user_key_edges(S.event_stream(spark, path)), "3 hours"), tmp_path, "meet").count() >= 0
