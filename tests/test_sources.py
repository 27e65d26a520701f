import duckdb

from hierscan.table_queries import QUERIES, SQL


def test_generated_series_stand_on_the_events(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet")
    events.selectExpr("event_id * 130 AS event_id", "ts", "user_id", "event_type", "value", "props").repartition(3).write.parquet(f"{tmp_path}/events.parquet")  # ids over several partitions of the source
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    got = QUERIES["src_synth_series"](spark, str(tmp_path))
    assert got.inputFiles() and got.count() == events.count()
    assert sorted(map(tuple, got.select("series_id", "t", "v").collect())) == sorted(con.execute(f"SELECT series_id, t, v FROM ({SQL['src_synth_series']})").fetchall())
    events.limit(0).write.mode("overwrite").parquet(f"{tmp_path}/events.parquet")
    assert QUERIES["src_synth_series"](spark, str(tmp_path)).count() == 0
