"""How tables are dealt: a large period goes to many files of like size; equal batches need no task that orders a table."""

import glob
import os

from pyspark.sql import functions as F

from rulescape.operators.timeline import assign_batches, id_units
from rulescape.plans.costs import explain_text
from rulescape.sources.scratch import by_period, written


def test_one_large_period_goes_to_many_files(spark):
    spark.conf.set("spark.sql.adaptive.advisoryPartitionSizeInBytes", "64k")
    try:
        rows = spark.range(200_000, numPartitions=12).select(F.when(F.col("id") % 100 == 0, 2).otherwise(1).alias("period_id"), F.sha2(F.col("id").cast("string"), 256).alias("item"))
        table = written(by_period(rows, "item"), "layout", "period_id")
        folder = table.inputFiles()[0].split("period_id=")[0].removeprefix("file:")
        sizes = sorted(os.path.getsize(f) for f in glob.glob(f"{folder}/period_id=1/*.parquet"))
    finally:
        spark.conf.unset("spark.sql.adaptive.advisoryPartitionSizeInBytes")
    assert len(sizes) > 8 and sizes[-1] < 3 * sizes[len(sizes) // 2]
    assert table.count() == 200_000


def test_batches_by_nested_units(spark):
    ids = [i * i * 37 % 5_000_000 for i in range(3000)]
    df = spark.createDataFrame([(i,) for i in set(ids)], "id long")
    placed = assign_batches(df, id_units("id"), ["id"], 7)
    got = {r["id"]: r["period_id"] for r in placed.collect()}
    ordered = sorted(got)
    each, more = divmod(len(ordered), 7)
    want, at = {}, 0
    for batch in range(7):
        for i in ordered[at : at + each + (batch < more)]:
            want[i] = batch + 1
        at += each + (batch < more)
    assert got == want
    assert "CartesianProduct" not in explain_text(placed)
