"""Streams against the same result from their rows at rest."""

from pyspark.sql import functions as F

from hazejoin.streaming import incremental as st


def test_sessions_stay_off_the_driver(spark, tmp_path):
    rows = spark.range(400).select(F.col("id").alias("event_id"), F.timestamp_seconds(1.7e9 + F.col("id") * 997 % 90000).alias("ts"), (F.col("id") % 7).alias("user_id"))
    rows.write.parquet(f"{tmp_path}/events.parquet")
    provider = spark.conf.get(st.STATE_STORE, None)
    got = st.sessions(spark, str(tmp_path))
    assert got.inputFiles()  # before, a table in the driver's memory
    assert spark.conf.get(st.STATE_STORE, None) == provider
    want = rows.groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count("*").alias("n")).select("w.start", "w.end", "user_id", "n")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
