"""Baskets held in keyed state: over several batches, for users without a number, and with few keys."""

from pyspark.sql import functions as F

from rulescape.streaming.ingest import event_stream, state_baskets

SCHEMA = "event_id bigint, ts timestamp, user_id bigint, event_type string"


def test_baskets_grow_over_batches_and_share_keys(spark, tmp_path):
    big = 2**60 + 1
    files = [
        [(1, "2024-01-01 08:00:00", 1, "view"), (2, "2024-01-01 09:00:00", big, "buy"), (3, "2024-01-01 09:00:00", None, "view")],
        [(4, "2024-01-01 10:00:00", 1, "buy"), (5, "2024-01-01 11:00:00", 1, "view"), (6, "2024-01-01 12:00:00", 2, None)],
        [(7, "2024-01-09 10:00:00", 3, "buy")],
    ]
    source = str(tmp_path / "source")
    for rows in files:
        some = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string").withColumn("ts", F.col("ts").cast("timestamp"))
        some.coalesce(1).write.mode("append").parquet(source)
    out = state_baskets(event_stream(spark, source, 1, SCHEMA), buckets=1)
    query = out.writeStream.outputMode("append").format("memory").queryName("state_days").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    query.awaitTermination()
    got = {(r["user_id"], tuple(r["items"]), r["events"]) for r in spark.table("state_days").where("day = '2024-01-01'").collect()}
    assert got == {(1, ("buy", "view"), 3), (big, ("buy",), 1), (None, ("view",), 1)}
    rows = sum(o["numRowsUpdated"] for p in query.recentProgress for o in p["stateOperators"] if p["numInputRows"])
    assert rows == 3  # one key in each file, whatever the users
