"""The workloads: which baskets, how many periods, which thresholds; and the index of each, built once for a session."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from contextlib import contextmanager
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import MiningConfig, Thresholds
from ..operators.baselines import static_index
from ..operators.index import RuleIndex, build_index, complete, with_shards
from ..operators.mining import wide
from ..operators.timeline import period_table
from ..sources import baskets as source
from ..sources.scratch import by_period, written


@dataclass(frozen=True)
class Workload:
    name: str
    baskets: Callable[[SparkSession, str], DataFrame]
    periods: int
    theta: float
    lam: float
    max_len: int
    times: int = 1

    @property
    def mining(self) -> MiningConfig:
        return MiningConfig(Thresholds(self.theta, self.lam), self.max_len)


WORKLOADS = {
    w.name: w
    for w in (
        Workload("w1", lambda s, d: source.order_baskets(s, d, "brand", 10), 10, 0.01, 0.1, 3),
        Workload("w1b", lambda s, d: source.order_baskets(s, d, "brand", 10), 10, 0.003, 0.1, 3),
        Workload("w1c", lambda s, d: source.order_baskets(s, d, "brand", 10), 10, 0.01, 0.1, 3, times=100),
        Workload("w2", lambda s, d: source.order_baskets(s, d, "type", 5), 5, 0.0012, 0.2, 6),
        Workload("w3", lambda s, d: source.order_baskets(s, d, "brand_type", 5), 5, 0.001, 0.2, 3),
        Workload("w3b", lambda s, d: source.order_baskets(s, d, "brand", 5, by_customer=True), 5, 0.1, 0.3, 3),
        Workload("w4", lambda s, d: source.document_baskets(s, d, 10), 10, 0.3, 0.2, 3),
        Workload("w4b", lambda s, d: source.document_baskets(s, d, 10), 10, 0.1123, 0.2, 2),
        Workload("w5", source.event_baskets, 5, 0.01, 0.1, 5),
        Workload("w6", source.month_baskets, 80, 0.01, 0.1, 3),
        Workload("w7", lambda s, d: source.attribute_baskets(s, d, 10), 10, 0.01, 0.1, 4),
        Workload("w8", lambda s, d: source.document_baskets(s, d, 10, labels=True), 10, 0.3, 0.2, 3),
        Workload("w9", lambda s, d: source.conversation_baskets(s, d, 5), 5, 0.2, 0.2, 2),
    )
}

_built: dict[tuple, object] = {}


def once(spark: SparkSession, key: tuple, make: Callable[[], object]) -> object:
    """What is built offline, once for an application."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _built:
        _built[key] = make()
    return _built[key]


@contextmanager
def built_anew() -> Iterator[None]:
    """Inside, what was built before is not found: workloads are built from the given tables as they are now."""
    held = dict(_built)
    _built.clear()
    try:
        yield
    finally:
        _built.clear()
        _built.update(held)


def transactions(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame]:
    """txn (period_id, txn_id, items) and periods of a workload, written."""

    def make() -> tuple[DataFrame, DataFrame]:
        work = WORKLOADS[name]
        txn = wide(work.baskets(spark, sf_dir))
        if work.times > 1:  # whole baskets are repeated, behind the last shuffle
            txn = source.replicated(txn.repartition(2 * spark.sparkContext.defaultParallelism, "txn_id"), work.times)
        else:
            txn = by_period(txn)
        txn = written(txn, f"txn-{name}", "period_id")
        txn = txn.select("period_id", "txn_id", "items")
        return txn, written(period_table(txn), f"periods-{name}").withColumn("period_id", F.col("period_id").cast("int"))

    return once(spark, (sf_dir, name, "txn"), make)  # type: ignore[return-value]


def index_of(spark: SparkSession, sf_dir: str, name: str, parts: str = "all", shards: bool = False) -> RuleIndex:
    """The index of a workload; ``parts='rules'`` if only rules and locations are needed, ``shards`` with the item shards."""

    def make() -> RuleIndex:
        txn, periods = transactions(spark, sf_dir, name)
        return build_index(txn, periods, WORKLOADS[name].mining, parts="rules")

    index = once(spark, (sf_dir, name, "index"), make)
    if parts == "all" and index.archive is None:
        complete(index)
    return with_shards(index) if shards else index  # type: ignore[return-value]


def static_index_of(spark: SparkSession, sf_dir: str, name: str, period: int) -> RuleIndex:
    """The one-period index of the static baseline, built offline like the others."""

    def make() -> RuleIndex:
        txn, periods = transactions(spark, sf_dir, name)
        return static_index(txn, periods, WORKLOADS[name].mining, period)

    return once(spark, (sf_dir, name, "static", period), make)  # type: ignore[return-value]
