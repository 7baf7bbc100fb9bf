from tensorspark.streaming import growth as G

SF = "/root/testdata/sf0.001"


def test_daily_windows_equal_the_batch_result(spark, tmp_path):
    got = G.drain(G.daily(G.stream_events(spark, SF)), "daily_cells", str(tmp_path / "c")).toPandas()
    want = spark.sql(f"select user_id, event_type, to_date(ts) as day, sum(round(value * 100)) as cents from parquet.`{SF}/events.parquet` group by all").toPandas()
    key = ["user_id", "event_type", "day"]
    assert got.sort_values(key)["cents"].tolist() == want.sort_values(key)["cents"].tolist()


def test_a_replayed_batch_changes_nothing(spark):
    from tensorspark.sources.store import Cut
    from tensorspark.sources.catalog import toy3

    Cut(spark)
    g = G.GrowingTensor(toy3(spark))
    batch = spark.createDataFrame([(0, 1, 2, 4.0), (2, 2, 2, 1.0)], "i1 long, i2 long, i3 long, x double")
    g(batch, 0)
    g(batch, 0)
    assert sorted(map(tuple, g.t.nz.collect())) == [(0, 1, 2, 5.0), (1, 2, 0, 1.0), (2, 0, 1, 1.0), (2, 2, 2, 1.0)]


def test_drained_rows_do_not_pass_the_driver(spark, tmp_path):
    got = G.drain(G.deduplicated(G.stream_events(spark, SF)).select("event_id", "user_id"), "dedup_rows", str(tmp_path / "c"), "append")
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert "LocalRelation" not in plan and "Memory" not in plan and "parquet" in plan
    want = spark.read.parquet(f"{SF}/events.parquet").select("event_id", "user_id").distinct()
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
