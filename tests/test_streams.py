from hierscan.streaming import streams
from hierscan.table_queries import QUERIES


def test_no_event_of_interleaved_files_is_late(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet")
    for name, files in (("one", 1), ("several", 4)):
        events.repartition(files, "event_id").write.parquet(f"{tmp_path}/{name}/events.parquet")
    for query in ("stream_hourly_sums", "stream_session_users"):
        one, several = (sorted(map(tuple, QUERIES[query](spark, f"{tmp_path}/{name}").collect()), key=str) for name in ("one", "several"))
        assert one and several == one


def test_rows_of_a_stream_stay_out_of_the_driver(spark, small):
    out = QUERIES["stream_session_users"](spark, small)
    plan = out._jdf.queryExecution().optimizedPlan().toString()
    assert "Relation" in plan and "MemoryPlan" not in plan and out.inputFiles()
    assert out.agg({"n": "sum"}).first()[0] > 0.9 * spark.read.parquet(f"{small}/events.parquet").count()


def test_a_stream_without_files_gives_no_rows(spark, small, tmp_path):
    (tmp_path / "events").mkdir()
    stream = spark.readStream.schema(spark.read.parquet(f"{small}/events.parquet").schema).parquet(f"{tmp_path}/events")
    out = streams.run_to_end(streams.user_sessions(stream.selectExpr("*", "cast(ts AS timestamp) AS time")), "nothing")
    assert out.columns == ["user_id", "start", "end", "n"] and out.count() == 0
