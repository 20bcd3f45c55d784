"""The index for SQL users: temporary views, and table functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.index import RuleIndex


def register_views(index: RuleIndex, prefix: str = "") -> list[str]:
    """Views rules, locations, periods, itemsets and, where built, archive, regions, edges, grid, shards."""
    names = []
    for name in ("rules", "locations", "periods", "itemsets", "archive", "regions", "edges", "grid", "shards"):
        df = getattr(index, name)
        if df is not None:
            df.createOrReplaceTempView(prefix + name)
            names.append(prefix + name)
    return names


def rules_at(spark: SparkSession, s: float, c: float, period: int, prefix: str = "") -> DataFrame:
    """The answer of a setting in one period, through the views and bound parameters."""
    return spark.sql(
        f"SELECT rule_key, support, confidence FROM {prefix}rules WHERE period_id = :period AND support >= :s AND confidence >= :c",
        args={"period": period, "s": float(s), "c": float(c)},
    )


def register_table_functions(spark: SparkSession) -> None:
    """``proper_subsets(array)``: each non-empty proper subset of an itemset and the rest; ``trajectory_rows(bits, vals, n)``: an archive entry as rows."""

    @F.udtf(returnType="side array<string>, rest array<string>")
    class ProperSubsets:
        def eval(self, items: list[str]):
            for mask in range(1, (1 << len(items)) - 1):
                yield [x for i, x in enumerate(items) if mask >> i & 1], [x for i, x in enumerate(items) if not mask >> i & 1]

    @F.udtf(returnType="place int, value double")
    class TrajectoryRows:
        def eval(self, bits: int, vals: list[float], n: int):
            for place in range(1, n + 1):
                yield place, vals[(bits & ((1 << place) - 1)).bit_count() - 1]

    spark.udtf.register("proper_subsets", ProperSubsets)
    spark.udtf.register("trajectory_rows", TrajectoryRows)
