"""Coarser time from fine periods, and how far off it can be, as rules below the primary thresholds were not kept."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .timeline import PeriodSpec, spec_table


def rollup(rules: DataFrame, periods: DataFrame, spec: PeriodSpec) -> DataFrame:
    """label, rule_key, antecedent, consequent, z_cnt, x_cnt, n, n_present, support, confidence.

    Support divides by the transactions of all periods of the range, confidence by the antecedent's counts where the
    rule was kept.  Whole counts are summed, one division comes last.  Only the periods asked for are read.
    """
    table = F.broadcast(spec_table(rules.sparkSession, spec))
    wanted = F.col("period_id").isin(sorted({p for _, low, high in spec.ranges for p in range(low, high + 1)}))
    sizes = periods.where(wanted).join(table, "period_id").groupBy("label").agg(F.sum("n_txn").alias("n"))
    kept = rules.where(wanted).select("period_id", "rule_key", "antecedent", "consequent", "z_cnt", "x_cnt", F.col("n").alias("_n")).join(table, "period_id").groupBy("label", "rule_key").agg(
        F.any_value("antecedent").alias("antecedent"), F.any_value("consequent").alias("consequent"),
        F.sum("z_cnt").alias("z_cnt"), F.sum("x_cnt").alias("x_cnt"), F.sum("_n").alias("n_present")
    )
    return kept.join(F.broadcast(sizes), "label").select(
        "label", "rule_key", "antecedent", "consequent", "z_cnt", "x_cnt", "n", "n_present", (F.col("z_cnt") / F.col("n")).alias("support"), (F.col("z_cnt") / F.col("x_cnt")).alias("confidence")
    )


def rollup_bounds(rules: DataFrame, periods: DataFrame, spec: PeriodSpec, theta: float, lam: float, bound: str = "sound") -> DataFrame:
    """What rollup gives, and support_high, confidence_margin, confidence_low, confidence_high.

    ``printed`` takes the confidence threshold as the worst lost support, which holds if it is not below the support
    threshold; ``sound`` takes the larger of both.  The margin is an estimate, the interval always holds.
    """
    worst = float(lam if bound == "printed" else max(theta, lam))
    t, c = float(theta), float(lam)
    absent = F.col("n") - F.col("n_present")
    z, x = F.col("z_cnt"), F.col("x_cnt")
    high = F.greatest(z / x, (z + absent * F.lit(t)) / (x + absent * F.lit(t)), (z + absent * F.lit(c)) / (x + absent))
    return rollup(rules, periods, spec).withColumns({
        "support_high": (absent * F.lit(worst) + z) / F.col("n"),
        "confidence_margin": (absent * F.lit(c) + z) / (absent + x),
        "confidence_low": z / (x + absent),
        "confidence_high": high,
    })


def exact_rollup(txn: DataFrame, rules: DataFrame, spec: PeriodSpec) -> DataFrame:
    """label, rule_key, z_exact, x_exact, n, support, confidence of the given rules, recounted from the transactions.

    A side meets the transactions by the rarest of its items, so a hot item meets only the sides that have no other.
    """
    spark = txn.sparkSession
    ranges = F.array(*(F.struct(F.lit(label).alias("label"), F.lit(low).alias("low"), F.lit(high).alias("high")) for label, low, high in spec.ranges))
    here = F.transform(F.filter(ranges, lambda r: F.col("period_id").between(r["low"], r["high"])), lambda r: r["label"])
    wanted = sorted({p for _, low, high in spec.ranges for p in range(low, high + 1)})
    placed = txn.where(F.col("period_id").isin(wanted)).select(here.alias("labels"), "items")
    sizes = placed.select(F.explode("labels").alias("label")).groupBy("label").agg(F.count("*").alias("n"))
    distinct = rules.select("rule_key", "antecedent", "consequent").distinct()
    x_sets = distinct.select("rule_key", F.col("antecedent").alias("need"), F.lit("x").alias("of"))
    z_sets = distinct.select("rule_key", F.array_sort(F.concat("antecedent", "consequent")).alias("need"), F.lit("z").alias("of"))
    sets = x_sets.unionByName(z_sets).select("need").distinct()
    counts = placed.select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("cnt"))
    rarest = sets.select("need", F.explode("need").alias("item")).join(counts, "item").groupBy("need").agg(F.min_by("item", F.struct("cnt", "item")).alias("item"))
    held = placed.select("labels", "items", F.explode("items").alias("item"))
    met = held.join(rarest, "item").where(F.size(F.array_except("need", "items")) == 0)
    counted = met.select("need", F.explode("labels").alias("label")).groupBy("label", "need").agg(F.count("*").alias("cnt"))
    names = spark.createDataFrame([(label,) for label, _, _ in spec.ranges], "label string")
    labels = distinct.select("rule_key", F.explode(F.array(*(F.lit(label) for label, _, _ in spec.ranges))).alias("label")).join(F.broadcast(names.join(sizes, "label")), "label")
    side = lambda sets, name: sets.join(counted, "need").select("label", "rule_key", F.col("cnt").alias(name))
    both = labels.join(side(z_sets, "z_exact"), ["label", "rule_key"], "left").join(side(x_sets, "x_exact"), ["label", "rule_key"], "left").fillna(0, ["z_exact", "x_exact"])
    return both.select(
        "label", "rule_key", "n", "z_exact", "x_exact",
        (F.col("z_exact") / F.col("n")).alias("support"), F.when(F.col("x_exact") > 0, F.col("z_exact") / F.col("x_exact")).alias("confidence"),
    )


def absence_cause(txn: DataFrame, rules: DataFrame, theta: float, lam: float, spec: PeriodSpec) -> DataFrame:
    """label, rule_key, cause (low support, low confidence, both) of the rules that a label's periods do not keep."""
    exact = exact_rollup(txn, rules, spec)
    low_s, low_c = F.col("support") < F.lit(float(theta)), F.coalesce("confidence", F.lit(0.0)) < F.lit(float(lam))
    cause = F.when(low_s & low_c, "both").when(low_s, "low support").when(low_c, "low confidence")
    return exact.withColumn("cause", cause).where("cause IS NOT NULL").select("label", "rule_key", "cause")


def rollup_error(rules: DataFrame, periods: DataFrame, txn: DataFrame, spec: PeriodSpec, theta: float, lam: float) -> DataFrame:
    """label, rule_key, errors of support and confidence, widths of the bounds, and whether they hold."""
    near = rollup_bounds(rules, periods, spec, theta, lam)
    true = exact_rollup(txn, rules, spec).select("label", "rule_key", F.col("support").alias("_s"), F.col("confidence").alias("_c"))
    eps = F.lit(1e-12)
    return near.join(true, ["label", "rule_key"]).select(
        "label", "rule_key", F.abs(F.col("support") - F.col("_s")).alias("support_error"), F.abs(F.col("confidence") - F.col("_c")).alias("confidence_error"),
        (F.col("support_high") - F.col("support")).alias("support_width"), (F.col("confidence_high") - F.col("confidence_low")).alias("confidence_width"),
        ((F.col("support") <= F.col("_s") + eps) & (F.col("_s") <= F.col("support_high") + eps)).alias("support_holds"),
        ((F.col("confidence_low") <= F.col("_c") + eps) & (F.col("_c") <= F.col("confidence_high") + eps)).alias("confidence_holds"),
    )


__all__ = ["absence_cause", "exact_rollup", "rollup", "rollup_bounds", "rollup_error"]
