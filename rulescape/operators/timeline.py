"""Periods: how time is cut, sized, and put together again."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..config import UnavailableTime
from ..sources.scratch import written


def assign_periods(df: DataFrame, ts: str, width_days: float, origin: str) -> DataFrame:
    """period_id from 1: tumbling periods of fixed width, half-open, counted from the origin."""
    width = int(width_days * 86_400_000_000)
    since = F.unix_micros(F.col(ts).cast("timestamp")) - F.unix_micros(F.lit(origin).cast("timestamp"))
    return df.withColumn("period_id", (F.floor(since / F.lit(width)) + 1).cast("int"))


def assign_calendar(df: DataFrame, ts: str, unit: str) -> DataFrame:
    """period_id from 1 by calendar month, quarter or year of the data's first instant; units without data keep their number."""
    first = df.agg(F.date_trunc(unit, F.min(F.col(ts).cast("timestamp"))).alias("t0"))
    months = {"month": 1, "quarter": 3, "year": 12}[unit]
    number = lambda t: F.year(t) * 12 + F.month(t)
    numbered = df.crossJoin(F.broadcast(first))  # one row
    return numbered.withColumn("period_id", (F.floor((number(F.col(ts)) - number(F.col("t0"))) / months) + 1).cast("int")).drop("t0")


def assign_batches(df: DataFrame, coarse: Column | Sequence[Column], order: Sequence[str], k: int) -> DataFrame:
    """period_id from 1: k batches of equal size in the given order (earlier ones one larger where it doesn't divide).

    ``coarse`` names units of rows, from the finest to the coarsest, each within the next and none falling along ``order``.
    A row's rank is the number of rows in earlier units of the coarsest kind, in earlier units of the next kind inside its
    own, and so on, plus its place in its finest unit.  So a task orders the units inside one larger unit at most; only the
    coarsest, which must be few (days, blocks of 10^9 ids), are ordered all together.
    """
    kinds = list(coarse) if isinstance(coarse, (list, tuple)) else [coarse]
    names = [f"_unit{at}" for at in range(len(kinds))]
    units = df.withColumns(dict(zip(names, kinds, strict=True)))
    plan = written(units.groupBy(*names).agg(F.count("*").alias("_n")), "units")
    total = plan.agg(F.sum("_n")).first()[0] or 0
    level, tables = plan, []
    for at in range(len(names)):
        inside = names[at + 1 :]
        sums = level.groupBy(*names[at:]).agg(F.sum("_n").alias("_n"))
        earlier = Window.partitionBy(*inside).orderBy(names[at]).rowsBetween(Window.unboundedPreceding, -1)
        tables.append(sums.withColumn(f"_before{at}", F.coalesce(F.sum("_n").over(earlier), F.lit(0))).drop("_n"))
        level = sums
    for at, table in enumerate(tables):
        plan = plan.join(table, names[at:])
    plan = plan.select(*names, sum((F.col(f"_before{at}") for at in range(len(names))), F.lit(0)).alias("_before"))
    inside = Window.partitionBy(*names).orderBy(*order)
    rank = F.col("_before") + F.row_number().over(inside) - 1
    each, more = divmod(total, k)
    head = more * (each + 1)
    batch = F.when(F.col("_rank") < head, F.floor(F.col("_rank") / (each + 1))).otherwise(more + F.floor((F.col("_rank") - head) / max(each, 1)))
    ranked = units.join(plan, names).withColumn("_rank", rank)
    return ranked.withColumn("period_id", (batch + 1).cast("int")).drop(*names, "_before", "_rank")


def id_units(column: str) -> list[Column]:
    """Blocks of ids for ``assign_batches``: of a thousand, a million, 10^9."""
    return [F.floor(F.col(column) / size) for size in (1_000, 1_000_000, 1_000_000_000)]


def period_table(txn: DataFrame, ts: str | None = None) -> DataFrame:
    """period_id, n_txn (empty baskets count), and the first and last instant where there is one."""
    times = [F.min(ts).alias("start"), F.max(ts).alias("end")] if ts else []
    return txn.groupBy("period_id").agg(F.countDistinct("txn_id").alias("n_txn"), *times)


@dataclass(frozen=True)
class PeriodSpec:
    """Labelled ranges of basic periods, both ends in."""

    ranges: tuple[tuple[str, int, int], ...]

    @staticmethod
    def each(low: int, high: int) -> PeriodSpec:
        return PeriodSpec(tuple((str(p), p, p) for p in range(low, high + 1)))

    @staticmethod
    def every(width: int, low: int, high: int) -> PeriodSpec:
        """Coarser periods of ``width`` basic ones; the last may be shorter."""
        return PeriodSpec(tuple((f"{a}-{min(a + width - 1, high)}", a, min(a + width - 1, high)) for a in range(low, high + 1, width)))

    @property
    def is_basic(self) -> bool:
        return all(low == high for _, low, high in self.ranges)


def resolve_spec(spec: PeriodSpec, periods: DataFrame) -> PeriodSpec:
    """The spec, if all of it is stored; the period table is small and goes to the driver."""
    stored = {r["period_id"] for r in periods.select("period_id").collect()}
    for label, low, high in spec.ranges:
        if low > high or low != int(low) or high != int(high):
            raise UnavailableTime(f"{label}: not a range of basic periods")
        gap = [p for p in range(low, high + 1) if p not in stored]
        if gap:
            raise UnavailableTime(f"{label}: period {gap[0]} is not stored")
    if len({label for label, _, _ in spec.ranges}) != len(spec.ranges):
        raise UnavailableTime("labels repeat")
    return spec


def spec_table(spark, spec: PeriodSpec) -> DataFrame:
    """label, place, period_id: one row for each basic period of each range."""
    rows = [(label, place, p) for place, (label, low, high) in enumerate(spec.ranges) for p in range(low, high + 1)]
    return spark.createDataFrame(rows, "label string, place int, period_id int")


def granularity(periods: DataFrame, width: int) -> DataFrame:
    """period_id and the number of the coarser period of ``width`` basic ones that holds it; divide again to drill up, drop to drill down."""
    return periods.select("period_id", (F.floor((F.col("period_id") - 1) / width) + 1).cast("int").alias("coarse_id"))


def measure_rule(txn: DataFrame, antecedent: Sequence[str], consequent: Sequence[str], low: int, high: int) -> DataFrame:
    """z_cnt, x_cnt, n, support, confidence of one rule over periods low..high, counted from the transactions."""
    has = lambda side: F.size(F.array_except(F.array(*(F.lit(i) for i in side)), "items")) == 0
    x, y = has(antecedent), has(consequent)
    counted = txn.where(F.col("period_id").between(low, high)).agg(
        F.count_if(x & y).alias("z_cnt"), F.count_if(x).alias("x_cnt"), F.count("*").alias("n")
    )
    return counted.withColumns({"support": F.col("z_cnt") / F.col("n"), "confidence": F.col("z_cnt") / F.col("x_cnt")})
