"""Evolution measures of rules over a trajectory: long rows (rule_key, place, support, confidence, valid)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def summarise(trajectory: DataFrame, m: int, eps: float = 0.0, absent: str = "zero") -> DataFrame:
    """rule_key, coverage, stability, sd_support, sd_confidence over m periods, of which absent ones may have no row.

    coverage: share of periods where the rule is valid.  stability: 1 - changes of support between neighbours / (m - 1).
    Deviations are of the population; ``absent='zero'`` counts absent periods as 0, ``'skip'`` leaves them out.
    Places run from 0 to m - 1.
    """
    along = Window.partitionBy("rule_key").orderBy("place")
    rows = trajectory.withColumns({"_before": F.lag("support").over(along), "_at": F.lag("place").over(along), "_after": F.lead("place").over(along)})
    # Against the neighbour before; a missing neighbour is 0. And, where the next period has no row, against it.
    gap_before = (F.col("place") > 0) & (F.coalesce("_at", F.lit(-1)) < F.col("place") - 1)
    earlier = F.when(F.col("place") == 0, 0).when(gap_before, (F.abs(F.col("support")) > eps).cast("int")).otherwise((F.abs(F.col("support") - F.col("_before")) > eps).cast("int"))
    gap_after = (F.col("place") < m - 1) & (F.coalesce("_after", F.lit(m)) > F.col("place") + 1)
    later = F.when(gap_after, (F.abs(F.col("support")) > eps).cast("int")).otherwise(0)
    n = F.count("*")
    zeros = 1.0 - n / F.lit(float(m)) if absent == "zero" else F.lit(0.0)
    number = F.lit(float(m)) if absent == "zero" else n

    def spread(c: str):
        """Deviation of what is there, widened by the zeros; no difference of large numbers is taken."""
        return F.sqrt((n * F.var_pop(c) + n * F.avg(c) * F.avg(c) * zeros) / number)

    changes = F.sum(earlier + later)
    return rows.groupBy("rule_key").agg(
        (F.count_if("valid") / F.lit(m)).alias("coverage"),
        (F.lit(1.0) if m == 1 else 1.0 - changes / F.lit(m - 1)).alias("stability"),
        spread("support").alias("sd_support"), spread("confidence").alias("sd_confidence"),
    )


def summary_of_set(measures: DataFrame) -> DataFrame:
    """Mean, least and greatest of each measure over a set of rules; one row."""
    names = ["coverage", "stability", "sd_support", "sd_confidence"]
    return measures.agg(F.count("*").alias("rules"), *(f(n).alias(f"{word}_{n}") for n in names for word, f in (("mean", F.avg), ("min", F.min), ("max", F.max))))


def per_period(trajectory: DataFrame) -> DataFrame:
    """place, rules, mean_support, mean_confidence of the valid rules of each period."""
    return trajectory.where("valid").groupBy("place").agg(F.count("*").alias("rules"), F.avg("support").alias("mean_support"), F.avg("confidence").alias("mean_confidence"))


def peaks(trajectory: DataFrame, m: int, z: float = 1.0) -> DataFrame:
    """rule_key, place, support, gap: periods where support exceeds mean + z deviations, and the distance from the peak before."""
    stats = trajectory.groupBy("rule_key").agg((F.sum("support") / m).alias("_mean"), (F.sum(F.col("support") * F.col("support")) / m).alias("_square"))
    bar = F.col("_mean") + z * F.sqrt(F.greatest(F.lit(0.0), F.col("_square") - F.col("_mean") * F.col("_mean")))
    high = trajectory.join(stats, "rule_key").where(F.col("support") > bar + 1e-12)
    along = Window.partitionBy("rule_key").orderBy("place")
    return high.select("rule_key", "place", "support", (F.col("place") - F.lag("place").over(along)).alias("gap"))


def periodicity(peak_rows: DataFrame) -> DataFrame:
    """rule_key, gap, share: the most frequent distance between peaks (the smallest of equals) and its share."""
    counted = peak_rows.where("gap IS NOT NULL").groupBy("rule_key", "gap").agg(F.count("*").alias("n"))
    of_rule = Window.partitionBy("rule_key")
    ranked = counted.withColumn("_all", F.sum("n").over(of_rule)).withColumn("_r", F.row_number().over(of_rule.orderBy(F.desc("n"), "gap")))
    return ranked.where("_r = 1").select("rule_key", "gap", (F.col("n") / F.col("_all")).alias("share"))
