"""What the index is compared with: mining at query time, stored itemsets only, and an index of one period only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import MiningConfig, Thresholds
from ..sources.scratch import written
from . import explore, measures, mining, rollup
from . import rules as ruleset
from .index import RuleIndex, build_index
from .timeline import PeriodSpec


def _mined(txn: DataFrame, periods: DataFrame, s: float, c: float, max_len: int, miner: str = "levelwise") -> DataFrame:
    cfg = MiningConfig(Thresholds(s, c), max_len, miner)
    return ruleset.derive_rules(mining.frequent_itemsets(txn, periods, cfg), periods, c)


def _periods(spec: PeriodSpec) -> list[int]:
    return sorted({p for _, low, high in spec.ranges for p in range(low, high + 1)})


def _recounted(txn: DataFrame, rules: DataFrame, spec: PeriodSpec, s: float, c: float, theta: float, lam: float) -> DataFrame:
    """Trajectories of rules counted from raw transactions, as far as an index with (theta, lam) would hold them."""
    exact = rollup.exact_rollup(txn, rules, spec).where((F.col("support") >= F.lit(float(theta))) & (F.col("confidence") >= F.lit(float(lam))))
    place = F.create_map(*(F.lit(x) for at, (label, _, _) in enumerate(spec.ranges) for x in (label, at)))
    valid = (F.col("support") >= F.lit(float(s))) & (F.col("confidence") >= F.lit(float(c)))
    return exact.select("rule_key", place[F.col("label")].alias("place"), "label", "support", "confidence", valid.alias("valid"))


def scratch_query(txn: DataFrame, periods: DataFrame, s: float, c: float, spec: PeriodSpec, anchor: str, max_len: int, primary: Thresholds) -> DataFrame:
    """B1, Q1 single: mine the anchor's transactions with the query's thresholds, count the trajectory in the others from raw data."""
    low, high = next((a, b) for label, a, b in spec.ranges if label == anchor)
    here = lambda df: df.where(F.col("period_id").between(low, high)).withColumn("period_id", F.lit(low))
    sizes = here(periods).groupBy("period_id").agg(F.sum("n_txn").alias("n_txn"))
    rules = written(_mined(here(txn), sizes, s, c, max_len), "scratch-rules")
    rows = _recounted(txn, rules, spec, s, c, primary.theta, primary.lam)
    return rows.drop("place").join(measures.summarise(rows, len(spec.ranges)), "rule_key")


def scratch_compare(txn: DataFrame, periods: DataFrame, first: tuple[float, float], second: tuple[float, float], spec: PeriodSpec, max_len: int) -> DataFrame:
    """B1, Q2 exact: mine all periods with the lower thresholds, then keep what answers one setting only."""
    theta, lam = min(first[0], second[0]), min(first[1], second[1])
    wanted = _periods(spec)
    some = lambda df: df.where(F.col("period_id").isin(wanted))
    rules = written(_mined(some(txn), some(periods), theta, lam, max_len), "scratch-rules")
    index = RuleIndex(MiningConfig(Thresholds(theta, lam), max_len), periods, rules, rules, rules)
    return explore.compare_settings(index, first, second, spec, "exact")


def itemset_index(txn: DataFrame, periods: DataFrame, theta: float, max_len: int) -> DataFrame:
    """B2, offline: frequent itemsets of every period, and nothing else."""
    return written(mining.levelwise(txn, periods, theta, max_len), "itemset-index", "period_id")


def itemset_rules(itemsets: DataFrame, periods: DataFrame, s: float, c: float) -> DataFrame:
    """B2, online: rules derived from the stored itemsets that the query's support lets through."""
    sized = itemsets.join(F.broadcast(periods.select("period_id", "n_txn")), "period_id")
    return ruleset.derive_rules(sized.where(F.col("cnt") / F.col("n_txn") >= F.lit(float(s))).drop("n_txn"), periods, c)


def itemset_query(itemsets: DataFrame, periods: DataFrame, s: float, c: float, spec: PeriodSpec, anchor: str, primary: Thresholds) -> DataFrame:
    """B2, Q1 single: derive the anchor's rules online; trajectories need the other periods' rules derived as well."""
    every = itemset_rules(itemsets.where(F.col("period_id").isin(_periods(spec))), periods, primary.theta, primary.lam)
    index = RuleIndex(MiningConfig(primary), periods, itemsets, every, every)
    low, high = next((a, b) for label, a, b in spec.ranges if label == anchor)
    if low == high:
        keys = itemset_rules(itemsets.where(F.col("period_id") == low), periods, s, c).select("rule_key")
    else:
        keys = explore.matching_rules(index, s, c, spec, "single", anchor)
    valid = (F.col("support") >= F.lit(float(s))) & (F.col("confidence") >= F.lit(float(c)))
    rows = explore.trajectory(index, spec).join(keys, "rule_key", "left_semi").withColumn("valid", valid)
    return rows.drop("place").join(measures.summarise(rows, len(spec.ranges)), "rule_key")


def itemset_compare(itemsets: DataFrame, periods: DataFrame, first: tuple[float, float], second: tuple[float, float], spec: PeriodSpec) -> DataFrame:
    """B2, Q2 exact: derive with the lower thresholds online, keep what answers one setting only."""
    theta, lam = min(first[0], second[0]), min(first[1], second[1])
    rules = itemset_rules(itemsets.where(F.col("period_id").isin(_periods(spec))), periods, theta, lam)
    index = RuleIndex(MiningConfig(Thresholds(theta, lam)), periods, itemsets, rules, rules)
    return explore.compare_settings(index, first, second, spec, "exact")


def static_index(txn: DataFrame, periods: DataFrame, cfg: MiningConfig, period: int) -> RuleIndex:
    """B3, offline: the full index of one period."""
    here = lambda df: df.where(F.col("period_id") == period)
    return build_index(here(txn), here(periods), cfg)


def static_query(index: RuleIndex, period: int, txn: DataFrame, s: float, c: float, spec: PeriodSpec) -> DataFrame:
    """B3, Q1 single on its own period: the answer comes from the index, the trajectory from raw data."""
    index.check(s, c)
    meets = (F.col("support") >= F.lit(float(s))) & (F.col("confidence") >= F.lit(float(c)))
    rules = index.rules.where((F.col("period_id") == period) & meets)
    rows = _recounted(txn, rules, spec, s, c, index.cfg.thresholds.theta, index.cfg.thresholds.lam)
    return rows.drop("place").join(measures.summarise(rows, len(spec.ranges)), "rule_key")
