"""Arriving events: user-day baskets close with the watermark, periods close behind them, and each closed period is mined
once, indexed, and appended to the history.

State that a restart needs is in the output folder and the query's checkpoint.  A batch that is replayed overwrites what
it wrote before, so results do not depend on how often it ran.  Baskets are filed by period, so closing a period reads
that period alone; a period is done when its row in ``periods`` is written, which comes last, and one without baskets is
taken in its turn like any other: every rule is absent from it.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..config import ArchiveConfig, IndexConfig, MiningConfig
from ..operators import archive, mining, regions
from ..operators import rules as ruleset
from ..operators.index import RuleIndex, grid_index
from ..operators.timeline import assign_periods, period_table
from ..schemas import TXN

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files_each: int = 1, schema: str = EVENTS) -> DataFrame:
    """A folder of Parquet files as a stream; times are instants in UTC."""
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_each).parquet(path)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def day_baskets(events: DataFrame, delay: str = "1 day") -> DataFrame:
    """user_id, day, items: one basket for each user and day, final once the watermark has passed the day."""
    kept = events.where("event_type IS NOT NULL").withWatermark("ts", delay)
    grouped = kept.groupBy(F.window("ts", "1 day").alias("day"), "user_id").agg(F.collect_set("event_type").alias("items"))
    return grouped.select("user_id", F.col("day.start").alias("day"), F.array_sort("items").alias("items"))


def _numbers(spark: SparkSession, path: str, column: str) -> list[int]:
    """The values of a partition column, from the folder's names."""
    folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    files = folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not files.exists(folder):
        return []
    names = [f.getPath().getName() for f in files.listStatus(folder)]
    return sorted(int(n.split("=", 1)[1]) for n in names if n.startswith(f"{column}="))


def _drop(spark: SparkSession, path: str) -> None:
    folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(folder, True)


@dataclass
class Ingest:
    """Where a stream's results go, and how its periods are mined and indexed."""

    path: str
    cfg: MiningConfig
    origin: str = "2024-01-01"
    days: int = 7
    index_cfg: IndexConfig = IndexConfig()
    archive_cfg: ArchiveConfig = ArchiveConfig()

    def table(self, spark: SparkSession, name: str) -> DataFrame | None:
        """One of baskets, periods, itemsets, rules, locations, regions, edges, grid; None before the first."""
        return spark.read.parquet(f"{self.path}/{name}") if _numbers(spark, f"{self.path}/{name}", "period_id") else None

    def done(self, spark: SparkSession) -> list[int]:
        return _numbers(spark, f"{self.path}/periods", "period_id")

    def history(self, spark: SparkSession, param: str | None = None) -> DataFrame | None:
        """The archive: of every segment its newest version."""
        out = None
        for segment in _numbers(spark, f"{self.path}/archive", "segment_id"):
            one = self._segment(spark, segment)
            out = one if out is None else out.unionByName(one)
        return out if out is None or param is None else out.where(F.col("param") == param)

    def _segment(self, spark: SparkSession, segment: int, before: int | None = None) -> DataFrame | None:
        folder = f"{self.path}/archive/segment_id={segment}"
        versions = [v for v in _numbers(spark, folder, "upto") if before is None or v < before]
        return spark.read.parquet(f"{folder}/upto={versions[-1]}") if versions else None

    def index(self, spark: SparkSession) -> RuleIndex:
        """All that has been closed so far, as an index for the online queries."""
        held = {n: self.table(spark, n) for n in ("periods", "itemsets", "rules", "locations", "regions", "edges", "grid")}
        first = [held.pop(n) for n in ("periods", "itemsets", "rules", "locations")]
        return RuleIndex(self.cfg, *first, index_cfg=self.index_cfg, archive_cfg=self.archive_cfg, archive=self.history(spark), **held)

    def take(self, batch: DataFrame, number: int) -> None:
        """foreachBatch: file the closed baskets by period, then mine every period that newer baskets have closed."""
        placed = assign_periods(batch, "day", self.days, self.origin)
        txn = placed.select("period_id", F.concat_ws("/", "user_id", F.to_date("day").cast("string")).alias("txn_id"), "items", "day", F.lit(number).alias("batch"))
        txn.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("period_id", "batch").parquet(f"{self.path}/baskets")
        self.close(batch.sparkSession)

    def close(self, spark: SparkSession, everything: bool = False) -> None:
        """Take every closed period that is not done, in order, those without baskets too.

        Days come out in the order of the watermark, so a period is closed once its last day, or a later one, is there.
        """
        known = _numbers(spark, f"{self.path}/baskets", "period_id")
        if not known:
            return
        baskets = self.table(spark, "baskets")
        newest = baskets.where(F.col("period_id") == known[-1]).agg((F.max("day") + F.expr("INTERVAL 1 DAY")).alias("day"))
        open_from = known[-1] + 1 if everything else assign_periods(newest, "day", self.days, self.origin).first()["period_id"]
        done = self.done(spark)
        for period in range(done[-1] + 1 if done else known[0], open_from):
            some = baskets.where(F.col("period_id") == period) if period in known else spark.createDataFrame([], TXN)
            self.ingest_period(some.select("period_id", "txn_id", "items"), period)

    def ingest_period(self, txn: DataFrame, period: int) -> None:
        """Mine, place, link and archive one new period; nothing older is read but the open segment of the history."""
        spark = txn.sparkSession

        def put(name: str, df: DataFrame) -> DataFrame:
            path = f"{self.path}/{name}/period_id={period}"
            df.drop("period_id").write.mode("overwrite").parquet(path)
            return spark.read.parquet(path).withColumn("period_id", F.lit(period))

        periods = period_table(txn)
        itemsets = put("itemsets", mining.frequent_itemsets(txn, periods, self.cfg))
        found = ruleset.derive_rules(itemsets, periods, self.cfg.thresholds.lam, self.cfg.consequent)
        mine = put("rules", found.sortWithinPartitions("support", "confidence"))
        points = put("locations", regions.locations(mine))
        if self.index_cfg.cuts == "materialised":
            diagonal = put("diagonals", regions.diagonals(points))
            table = put("regions", regions.regions(mine, points, diagonal))
            put("edges", regions.dominance_edges(table.select("period_id", "cut_s", "cut_c"), points, diagonal=diagonal))
            put("grid", grid_index(table, self.index_cfg.gx, self.index_cfg.gy))
        self._archive(spark, mine, period)
        sizes = spark.range(1).select(F.lit(period).alias("period_id")).join(periods, "period_id", "left").fillna(0, ["n_txn"])
        put("periods", sizes.select("period_id", "n_txn"))

    def _archive(self, spark: SparkSession, mine: DataFrame, period: int) -> None:
        size = self.archive_cfg.segment
        segment = (period - 1) // size
        old = self._segment(spark, segment, before=period)
        history = None
        for param in self.archive_cfg.params:
            if old is None:
                one = archive.encode(mine, spark.range(1).select(F.lit(period).alias("period_id")), param, size, self.archive_cfg.digits)
            else:
                fresh = mine if self.archive_cfg.digits is None else mine.withColumn(param, F.round(param, self.archive_cfg.digits))
                one = archive.append_period(old, fresh, period, param, size)
            history = one if history is None else history.unionByName(one)
        folder = f"{self.path}/archive/segment_id={segment}"
        history.write.mode("overwrite").parquet(f"{folder}/upto={period}")  # a new version; the last stays readable
        for version in _numbers(spark, folder, "upto")[:-2]:
            _drop(spark, f"{folder}/upto={version}")


def start_ingest(events: DataFrame, ingest: Ingest, checkpoint: str, delay: str = "1 day") -> StreamingQuery:
    """Run until the source has no more (available now)."""
    baskets = day_baskets(events, delay)
    return baskets.writeStream.outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(ingest.take).start()


def late_rows(query: StreamingQuery) -> int:
    """Rows that came after the watermark and were left out."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for op in p.get("stateOperators", []))


def sliding_supports(events: DataFrame, width: str = "7 days", step: str = "1 day") -> DataFrame:
    """window_start, item, events over sliding windows; batch or stream (with a watermark set before)."""
    return events.where("event_type IS NOT NULL").groupBy(F.window("ts", width, step).alias("w"), "event_type").agg(F.count("*").alias("events")).select(
        F.col("w.start").alias("window_start"), F.col("event_type").alias("item"), "events"
    )


def session_baskets(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    """S3: user_id, begun, items: a user's events without a long pause are one basket."""
    return events.where("event_type IS NOT NULL").groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.collect_set("event_type").alias("items")).select(
        "user_id", F.col("s.start").alias("begun"), F.array_sort("items").alias("items")
    )


def running_counts(events: DataFrame) -> DataFrame:
    """Item, events so far; in update or complete mode the state is one row for each item."""
    return events.where("event_type IS NOT NULL").groupBy(F.col("event_type").alias("item")).agg(F.count("*").alias("events"))


def state_baskets(events: DataFrame, delay: str = "1 day", buckets: int = 256) -> DataFrame:
    """S4 with a timer: user_id, day, items, events of each user and day, held in keyed state and given out when the watermark
    passes the end of the day.  A key is a day and a bucket of users, so that Python is entered for many users at once; its
    state is each user's different items and a count, whatever the number of events.  More users want more ``buckets``."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key: tuple, batches: Iterator, state: GroupState) -> Iterator:
        import pandas as pd

        day, _ = key
        if state.hasTimedOut:
            users, items, counts = state.get
            state.remove()
            numbers = pd.array([None if u is None else int(u) for u in users], dtype="Int64")
            yield pd.DataFrame({"user_id": numbers, "day": [day] * len(users), "items": [list(x) for x in items], "events": list(counts)})
            return
        held = {u: [set(x), n] for u, x, n in zip(*state.get, strict=True)} if state.exists else {}
        for pdf in batches:
            for user, item in zip(pdf["user_id"].tolist(), pdf["event_type"].tolist(), strict=True):
                one = held.get(user)
                if one is None:
                    held[user] = [{item}, 1]
                else:
                    one[0].add(item)
                    one[1] += 1
        state.update((list(held), [sorted(x) for x, _ in held.values()], [n for _, n in held.values()]))
        state.setTimeoutTimestamp(int(pd.Timestamp(day).timestamp() * 1000) + 86_400_000)

    kept = events.where("event_type IS NOT NULL").withWatermark("ts", delay)
    bucket = F.pmod(F.xxhash64("user_id"), F.lit(buckets)).cast("int").alias("bucket")
    kept = kept.select(F.col("user_id").cast("string").alias("user_id"), F.date_trunc("day", "ts").alias("day"), bucket, "ts", "event_type")
    return kept.groupBy("day", "bucket").applyInPandasWithState(
        step, "user_id long, day timestamp, items array<string>, events long", "users array<string>, items array<array<string>>, events array<long>",
        "append", GroupStateTimeout.EventTimeTimeout,
    )


def deduplicated(events: DataFrame, delay: str = "1 day") -> DataFrame:
    """Events by id, repeats within the watermark left out."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def with_item_levels(events: DataFrame, dictionary: DataFrame) -> DataFrame:
    """A stream joined with a static dictionary (item, level)."""
    return events.join(dictionary, events["event_type"] == dictionary["item"], "left").drop(dictionary["item"])
