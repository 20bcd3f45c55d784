"""Streams give what batches give; late rows are left out and counted; replays change nothing."""

from pyspark.sql import functions as F

from rulescape.config import MiningConfig, Thresholds
from rulescape.operators import archive
from rulescape.plans.workloads import index_of
from rulescape.streaming.ingest import Ingest, day_baskets, deduplicated, event_stream, late_rows, running_counts, session_baskets, start_ingest, with_item_levels

SCHEMA = "event_id bigint, ts timestamp, user_id bigint, event_type string"


def parts(spark, sf, path, n=3):
    events = spark.read.parquet(f"{sf}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type").orderBy("ts").cache()
    edges = [r[0] for r in events.selectExpr(f"percentile_approx(unix_micros(ts), array({', '.join(str(i / n) for i in range(1, n))})) AS e").collect()][0]
    low = None
    for i, high in enumerate([*edges, None]):
        some = events.where((F.unix_micros("ts") > low) if low is not None else F.lit(True)).where((F.unix_micros("ts") <= high) if high is not None else F.lit(True))
        some.coalesce(1).write.mode("append").parquet(path)
        low = high
    return events


def test_stream_equals_batch_and_history_grows(spark, sf, tmp_path):
    source = str(tmp_path / "source")
    parts(spark, sf, source)
    ingest = Ingest(str(tmp_path / "out"), MiningConfig(Thresholds(0.01, 0.1), 5))
    query = start_ingest(event_stream(spark, source, 1, SCHEMA), ingest, str(tmp_path / "cp"))
    query.awaitTermination()
    got = ingest.table(spark, "rules")
    index = index_of(spark, sf, "w5")
    pick = lambda df: {(r["period_id"], r["rule_key"], r["z_cnt"], r["n"]) for r in df.where("period_id <= 4").select("period_id", "rule_key", "z_cnt", "n").collect()}
    assert pick(got) == pick(index.rules) and late_rows(query) == 0
    want = archive.encode(index.rules.where("period_id <= 4"), index.periods.where("period_id <= 4"), "support")
    code = lambda df: {(r["rule_key"], r["bits"], tuple(r["vals"])) for r in df.collect()}
    assert code(ingest.history(spark, "support")) == code(want)
    for table, columns in (("regions", ("period_id", "cut_s", "cut_c", "n_own")), ("edges", ("period_id", "src_s", "src_c", "dst_s", "dst_c"))):
        rows = lambda df, columns=columns: {tuple(r) for r in df.where("period_id <= 4").select(*columns).collect()}
        assert rows(ingest.table(spark, table)) == rows(getattr(index, table))
    before = pick(got)
    ingest.close(spark)  # nothing new to close
    assert pick(ingest.table(spark, "rules")) == before


def test_late_rows_are_counted(spark, tmp_path):
    row = lambda i, day: (i, f"2024-01-{day:02d} 10:00:00", 1, "view")
    source = str(tmp_path / "late")
    for rows in ([row(1, 1), row(2, 9)], [row(3, 20)], [row(4, 2), row(5, 28)]):
        spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string").withColumn("ts", F.col("ts").cast("timestamp")).coalesce(1).write.mode("append").parquet(source)
    query = day_baskets(event_stream(spark, source, 1, SCHEMA)).writeStream.outputMode("append").format("memory").queryName("late_days").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    query.awaitTermination()
    days = {str(r["day"])[:10] for r in spark.table("late_days").collect()}
    assert "2024-01-02" not in days and "2024-01-01" in days and late_rows(query) == 1


def test_batch_forms_of_stream_operators(spark, tmp_path):
    rows = [(1, "2024-01-01 00:00:00", 1, "view"), (1, "2024-01-01 00:00:00", 1, "view"), (2, "2024-01-01 09:00:00", 1, "buy")]
    events = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string").withColumn("ts", F.col("ts").cast("timestamp"))
    assert session_baskets(events).count() == 2
    assert {(r["item"], r["events"]) for r in running_counts(events).collect()} == {("view", 2), ("buy", 1)}
    levels = spark.createDataFrame([("view", "soft")], "item string, level string")
    assert {(r["event_type"], r["level"]) for r in with_item_levels(events, levels).collect()} == {("view", "soft"), ("buy", None)}
    source = str(tmp_path / "twice")
    events.coalesce(1).write.parquet(source)
    query = deduplicated(event_stream(spark, source, 1, SCHEMA)).writeStream.format("memory").queryName("once").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    query.awaitTermination()
    assert spark.table("once").count() == 2


def test_weeks_without_baskets_keep_the_history(spark, tmp_path):
    ingest = Ingest(str(tmp_path / "out"), MiningConfig(Thresholds(0.01, 0.1), 2))
    baskets = lambda days: spark.createDataFrame([(u, f"2024-01-{d:02d} 00:00:00", ["buy", "view"]) for d in days for u in range(d % 3 + 2)], "user_id long, day string, items array<string>").withColumn("day", F.col("day").cast("timestamp"))
    ingest.take(baskets([1, 2]), 0)  # closes nothing
    assert ingest.done(spark) == []
    ingest.take(baskets([3, 16]), 1)  # week 2 has no basket
    assert ingest.done(spark) == [1, 2]
    ingest.take(baskets([3, 16, 23]), 1)  # the batch again, with another row: it replaces what it wrote
    assert {r["period_id"]: r["n_txn"] for r in ingest.table(spark, "periods").collect()} == {1: 3 + 4 + 2, 2: 0, 3: 3}
    history = {(r["rule_key"], r["param"]): (r["bits"], list(r["vals"])) for r in ingest.history(spark).collect()}
    assert history["buy=>view", "support"] == history["buy=>view", "confidence"] == (0b111, [1.0, 0.0, 1.0])
    index = ingest.index(spark)
    assert index.grid is not None and index.edges is not None and index.regions.count() == 2
