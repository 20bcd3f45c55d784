"""Readers and writers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .scratch import by_period


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given Parquet table; time columns without a zone are read as UTC instants."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.withColumns({c: F.col(c).cast("timestamp") for c, kind in df.dtypes if kind == "timestamp_ntz"})


def load_transactions(spark: SparkSession, path: str, fmt: str, schema: str, **options) -> DataFrame:
    """Transactions from Parquet, CSV or JSON with a stated schema (nothing is inferred)."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def load_basket_lines(spark: SparkSession, path: str, separator: str = " ") -> DataFrame:
    """One basket per line of text: txn_id (a hash of file, place and line) and its distinct sorted items."""
    lines = spark.read.text(path).select("value", F.col("_metadata.file_path").alias("file"), F.monotonically_increasing_id().alias("place"))
    items = F.array_sort(F.array_distinct(F.filter(F.split("value", separator), lambda x: x != "")))
    return lines.select(F.sha2(F.concat_ws("|", "file", "place"), 256).alias("txn_id"), items.alias("items"))


def write_by_period(df: DataFrame, path: str, dynamic: bool = False) -> None:
    """Parquet, one directory for each period, of as many files as its bytes need; with ``dynamic`` only the periods in df are replaced."""
    writer = by_period(df).write.mode("overwrite").partitionBy("period_id")
    (writer.option("partitionOverwriteMode", "dynamic") if dynamic else writer).parquet(path)


def export_rules(rules: DataFrame, path: str, fmt: str = "json") -> None:
    """Rules as JSON lines or CSV; arrays are joined for CSV."""
    flat = rules.withColumns({c: F.array_join(c, "|") for c in ("antecedent", "consequent")}) if fmt == "csv" else rules
    flat.write.mode("overwrite").format(fmt).option("header", fmt == "csv").save(path)


def force(df: DataFrame) -> None:
    """Run df for its cost alone."""
    df.write.format("noop").mode("overwrite").save()
