"""The experiments, as functions that measure and return rows of results."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..config import MiningConfig, Thresholds
from ..operators import baselines, explore, mining, rollup
from ..operators import rules as ruleset
from ..operators.index import answers
from ..operators.timeline import PeriodSpec
from .costs import offline_by_task, orders_of_magnitude, overhead, response_split, sizes, stored_bytes, timed
from .workloads import WORKLOADS, index_of, static_index_of, transactions

#: Fixed ladders of thresholds: (fixed confidence, supports), (fixed support, confidences).
LADDERS = {
    "w1": ((0.1, (0.01, 0.0125, 0.015, 0.02, 0.025)), (0.01, (0.1, 0.12, 0.14, 0.16, 0.18))),
    "w2": ((0.2, (0.0012, 0.005, 0.02, 0.1, 0.2)), (0.0012, (0.2, 0.3, 0.4, 0.45, 0.5))),
    "w3": ((0.2, (0.001, 0.0012, 0.0014, 0.0017, 0.002)), (0.001, (0.2, 0.25, 0.3, 0.35, 0.4))),
    "w4": ((0.4, (0.3, 0.35, 0.4, 0.5, 0.6)), (0.3, (0.4, 0.5, 0.6, 0.8, 0.9))),
}


def _points(name: str, vary: str) -> list[tuple[float, float]]:
    (c, supports), (s, confidences) = LADDERS[name]
    return [(x, c) for x in supports] if vary == "support" else [(s, x) for x in confidences]


def _last(name: str, width: int = 4) -> PeriodSpec:
    n = WORKLOADS[name].periods
    return PeriodSpec.each(n - width + 1, n)


def mining_queries(spark: SparkSession, sf_dir: str, name: str, vary: str = "support", runs: int = 3, systems: tuple[str, ...] = ("main", "itemset", "static", "scratch")) -> list[dict]:
    """Rules of the newest period with their values in the four last, under each system."""
    txn, periods = transactions(spark, sf_dir, name)
    w, spec, index = WORKLOADS[name], _last(name), index_of(spark, sf_dir, name)
    newest = str(w.periods)
    static = static_index_of(spark, sf_dir, name, w.periods) if "static" in systems else None
    rows = []
    for s, c in _points(name, vary):
        ways = {
            "main": lambda s=s, c=c: explore.mine_rules(index, s, c, spec, "single"),
            "regions": lambda s=s, c=c: explore.mine_rules(index, s, c, spec, "single", via="index"),
            "itemset": lambda s=s, c=c: baselines.itemset_query(index.itemsets, periods, s, c, spec, newest, w.mining.thresholds),
            "static": lambda s=s, c=c: baselines.static_query(static, w.periods, txn, s, c, spec),
            "scratch": lambda s=s, c=c: baselines.scratch_query(txn, periods, s, c, spec, newest, w.max_len, w.mining.thresholds),
        }
        took = {system: timed(ways[system], runs)["median"] for system in systems}
        for system, seconds in took.items():
            rows.append({"workload": name, "support": s, "confidence": c, "system": system, "seconds": seconds, "orders": orders_of_magnitude(seconds, took["main"]) if "main" in took else None})
    return rows


def region_queries(spark: SparkSession, sf_dir: str, name: str, vary: str = "support", runs: int = 3) -> list[dict]:
    """The region of each setting in the newest period."""
    index, n = index_of(spark, sf_dir, name), WORKLOADS[name].periods
    return [{"workload": name, "support": s, "confidence": c, "seconds": timed(lambda s=s, c=c: explore.find_regions(index, s, c, PeriodSpec.each(n, n), "single"), runs)["median"]} for s, c in _points(name, vary)]


def compare_queries(spark: SparkSession, sf_dir: str, name: str, vary: str = "support", runs: int = 3, systems: tuple[str, ...] = ("main", "itemset", "scratch")) -> list[dict]:
    """The difference of two settings over four periods, exact; the second setting varies. Records its size too."""
    txn, periods = transactions(spark, sf_dir, name)
    index, w = index_of(spark, sf_dir, name), WORKLOADS[name]
    spec = _last(name)
    points = _points(name, vary)
    rows = []
    for second in points:
        ways = {
            "main": lambda b=second: explore.compare_settings(index, points[0], b, spec, "exact"),
            "regions": lambda b=second: explore.compare_settings(index, points[0], b, spec, "exact", via="index"),
            "itemset": lambda b=second: baselines.itemset_compare(index.itemsets, periods, points[0], b, spec),
            "scratch": lambda b=second: baselines.scratch_compare(txn, periods, points[0], b, spec, w.max_len),
        }
        size = ways["main"]().select("rule_key").distinct().count()
        rows += [{"workload": name, "first": points[0], "second": second, "system": x, "difference": size, "seconds": timed(ways[x], runs)["median"]} for x in systems]
    return rows


def offline_cost(spark: SparkSession, sf_dir: str, name: str) -> dict:
    """Seconds by task, and the overhead beyond itemset mining."""
    index = index_of(spark, sf_dir, name)
    return {"workload": name, **offline_by_task(index), "overhead": overhead(index)}


def stored_sizes(spark: SparkSession, sf_dir: str, name: str) -> dict:
    """E7, in entries and in bytes of Parquet."""
    index = index_of(spark, sf_dir, name)
    return {"workload": name, **sizes(index), "bytes": stored_bytes(index)}


def lookup_split(spark: SparkSession, sf_dir: str, name: str, vary: str = "support") -> list[dict]:
    """C4 along a ladder: seconds and finds of searching the region, collecting what it dominates, and fetching the rules."""
    index, n = index_of(spark, sf_dir, name), WORKLOADS[name].periods
    return [{"workload": name, "support": s, "confidence": c, **response_split(index, s, c, n)} for s, c in _points(name, vary)]


def shard_cost(spark: SparkSession, sf_dir: str, name: str, item: str, runs: int = 3) -> dict:
    """Rules of the newest period that hold an item, by the rules' arrays and by the regions' item index."""
    index, n = index_of(spark, sf_dir, name, shards=True), WORKLOADS[name].periods
    plain = timed(lambda: explore.search_items(index.rules.where(F.col("period_id") == n), [item]), runs)
    shards = timed(lambda: explore.search_shards(index, [item], period=n), runs)
    return {"workload": name, "item": item, "plain": plain["median"], "shards": shards["median"]}


def shard_sweep(spark: SparkSession, sf_dir: str, name: str, item: str, vary: str = "support", runs: int = 3) -> list[dict]:
    """E8 along a ladder, from many rules to few: Q1 with Q5 in the newest period, by the rules' arrays, by the regions' rules,
    and by merging the item shards of the regions collected."""
    index, n = index_of(spark, sf_dir, name, shards=True), WORKLOADS[name].periods
    rows = []
    for s, c in _points(name, vary):
        ways = {
            "plain": lambda s=s, c=c: explore.search_items(index.rules.where((F.col("period_id") == n) & (F.col("support") >= s) & (F.col("confidence") >= c)), [item]).select("rule_key"),
            "regions": lambda s=s, c=c: explore.search_items(answers(index, s, c, [n]), [item]).select("rule_key"),
            "shards": lambda s=s, c=c: explore.mine_items(index, s, c, PeriodSpec.each(n, n), [item]),
        }
        rows.append({"workload": name, "support": s, "confidence": c, "rules": ways["plain"]().count(), **{k: timed(make, runs)["median"] for k, make in ways.items()}})
    return rows


def rollup_errors(spark: SparkSession, sf_dir: str, name: str, width: int, thetas: tuple[float, ...], lams: tuple[float, ...]) -> list[dict]:
    """Errors and bounds of rolled-up rules as the primary thresholds move."""
    txn, periods = transactions(spark, sf_dir, name)
    w = WORKLOADS[name]
    n = periods.count()
    rows = []
    for theta in thetas:
        itemsets = mining.frequent_itemsets(txn, periods, MiningConfig(Thresholds(theta, 0.0), w.max_len))
        for lam in lams:
            found = ruleset.derive_rules(itemsets, periods, lam)
            error = rollup.rollup_error(found, periods, txn, PeriodSpec.every(width, 1, n), theta, lam).agg(
                F.max("support_error").alias("support_error"), F.max("confidence_error").alias("confidence_error"), F.avg("support_width").alias("support_width"),
                F.avg("confidence_width").alias("confidence_width"), F.avg(F.col("support_holds").cast("int")).alias("support_holds"), F.avg(F.col("confidence_holds").cast("int")).alias("confidence_holds"),
            ).first()
            rows.append({"workload": name, "theta": theta, "lam": lam, **error.asDict()})
    return rows
