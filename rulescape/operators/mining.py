"""Frequent itemsets of every period at once, by four miners, and a brute force for tests.

All take ``txn`` (period_id, txn_id, items: sorted distinct array) and ``periods`` (period_id, n_txn) and give
period_id, itemset, k, cnt.  An itemset is frequent if ``cnt / n_txn >= theta``; the ratio, not a rounded count, is
compared, so ties stay in.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import MiningConfig
from ..sources.scratch import written


#: Frequent items of a period up to which they are held against each of its baskets in place.
FEW = 100


def wide(baskets: DataFrame) -> DataFrame:
    """Baskets (period_id, txn_id, item) as one sorted distinct array for each transaction."""
    return baskets.groupBy("period_id", "txn_id").agg(F.array_sort(F.collect_set("item")).alias("items"))


def frequent_itemsets(txn: DataFrame, periods: DataFrame, cfg: MiningConfig) -> DataFrame:
    return {"levelwise": levelwise, "fpgrowth": fpgrowth, "fpgrowth_each": fpgrowth_each, "grouped": grouped}[cfg.miner](
        txn, periods, cfg.thresholds.theta, cfg.max_len
    )


def _frequent(counts: DataFrame, periods: DataFrame, theta: float) -> DataFrame:
    sizes = F.broadcast(periods.select("period_id", "n_txn"))  # one row for each period
    return counts.join(sizes, "period_id").where(F.col("cnt") / F.col("n_txn") >= F.lit(float(theta))).drop("n_txn")


def levelwise(txn: DataFrame, periods: DataFrame, theta: float, max_len: int) -> DataFrame:
    """Level by level over occurrences: a row holds a frequent itemset of a transaction and the frequent items behind it.

    Baskets that hold the same frequent items are one row with their number.  Transactions are never joined with themselves: a level unfolds the tails in place, counts with map-side combining,
    and keeps the occurrences of what is frequent.  Each level's occurrences are written, so levels do not recompute.
    """
    items = txn.select("period_id", "txn_id", F.explode("items").alias("item"))
    single = _frequent(items.groupBy("period_id", "item").agg(F.count("*").alias("cnt")), periods, theta)
    single = written(single, "frequent-1")
    found = [single.select("period_id", F.array("item").alias("itemset"), F.lit(1).alias("k"), "cnt")]
    most = single.groupBy("period_id").count().agg(F.max("count")).first()[0] or 0
    if most <= FEW:  # every row takes its period's frequent items along: no shuffle of the baskets
        frequent = single.groupBy("period_id").agg(F.collect_list("item").alias("frequent"))
        tails = txn.join(F.broadcast(frequent), "period_id").select("period_id", F.array_intersect("items", "frequent").alias("tail"))
    else:
        kept = items.join(single.select("period_id", "item"), ["period_id", "item"], "left_semi")
        tails = kept.groupBy("period_id", "txn_id").agg(F.array_sort(F.collect_list("item")).alias("tail"))
    short = tails.where(F.size("tail") > 1)
    folded = short.groupBy("period_id", "tail").agg(F.count("*").alias("n"))  # baskets that are equal in what is frequent
    occurrences = written(folded.select("period_id", F.array().cast("array<string>").alias("itemset"), "tail", "n"), "occurrences-0")
    unfold = lambda df: df.select("period_id", "itemset", "tail", "n", F.posexplode("tail").alias("at", "item")).select(
        "period_id", F.concat("itemset", F.array("item")).alias("itemset"), F.expr("slice(tail, at + 2, size(tail))").alias("tail"), "n"
    )
    level = unfold(occurrences)  # the single items again, now with what follows them
    for k in range(2, max_len + 1):
        level = unfold(level.where(F.size("tail") > 0))
        frequent = written(_frequent(level.groupBy("period_id", "itemset").agg(F.sum("n").alias("cnt")), periods, theta), f"frequent-{k}")
        found.append(frequent.select("period_id", "itemset", F.lit(k).alias("k"), "cnt"))
        if k == max_len or frequent.isEmpty():
            break
        more = level.where(F.size("tail") > 0)  # others grow no further
        level = written(more.join(frequent.select("period_id", "itemset"), ["period_id", "itemset"], "left_semi"), f"occurrences-{k}")
    out = found[0]
    for more in found[1:]:
        out = out.unionByName(more)
    return out


def _code(period: Column, item: Column) -> Column:
    return F.concat(F.lpad(period.cast("string"), 10, "0"), F.lit("\u0001"), item)


def fpgrowth(txn: DataFrame, periods: DataFrame, theta: float, max_len: int) -> DataFrame:
    """One FP-tree fit for all periods: items carry their period, so trees of different periods share nothing.

    The fit's one support fraction is the smallest that any period needs; each period's own threshold follows it.
    """
    coded = txn.where(F.size("items") > 0).select(F.transform("items", lambda i: _code(F.col("period_id"), i)).alias("items"))
    total = coded.count()
    need = periods.agg(F.min(F.ceil(F.col("n_txn") * F.lit(float(theta)) - F.lit(1e-9)))).first()[0] or 1
    if not total:
        return _frequent(txn.select("period_id", "items", F.lit(0).alias("k"), F.lit(0).cast("long").alias("cnt")).withColumnRenamed("items", "itemset").limit(0), periods, theta)
    model = FPGrowth(itemsCol="items", minSupport=max(1, need) / total * (1 - 1e-12)).fit(coded)
    sets = model.freqItemsets.where(F.size("items") <= max_len)
    plain = F.array_sort(F.transform("items", lambda i: F.substring_index(i, "\u0001", -1)))
    counts = sets.select(F.substring_index(F.col("items")[0], "\u0001", 1).cast("int").alias("period_id"), plain.alias("itemset"), F.size("items").alias("k"), F.col("freq").alias("cnt"))
    return _frequent(counts, periods, theta).select("period_id", "itemset", "k", "cnt")


def fpgrowth_each(txn: DataFrame, periods: DataFrame, theta: float, max_len: int) -> DataFrame:
    """One fit for each period: as many jobs as periods, for comparison."""
    out = None
    for row in periods.orderBy("period_id").collect():  # the period table is small
        one = fpgrowth(txn.where(F.col("period_id") == row["period_id"]), periods.where(F.col("period_id") == row["period_id"]), theta, max_len)
        out = one if out is None else out.unionByName(one)
    return out


def grouped(txn: DataFrame, periods: DataFrame, theta: float, max_len: int) -> DataFrame:
    """One period for each Python group; for periods that fit a worker's memory only."""
    sized = txn.join(F.broadcast(periods.select("period_id", "n_txn")), "period_id").select("period_id", "n_txn", "items")

    def mine(pdf):
        import pandas as pd

        period, n = int(pdf["period_id"].iloc[0]), int(pdf["n_txn"].iloc[0])
        baskets = [frozenset(x) for x in pdf["items"]]
        level = {(i,): sum(1 for b in baskets if i in b) for i in sorted(set().union(*baskets))}
        rows, singles = [], None
        while level:
            level = {s: c for s, c in level.items() if c / n >= theta}
            rows += [(period, list(s), len(s), c) for s, c in level.items()]
            k = len(next(iter(level), ())) + 1
            if k == 1 or k > max_len:
                break
            singles = singles or sorted(s[0] for s in level)
            grown = [(*s, i) for s in level for i in singles if i > s[-1] and all((*s[:j], *s[j + 1 :], i) in level for j in range(len(s)))]
            level = {s: sum(1 for b in baskets if b.issuperset(s)) for s in grown}
            level = {s: c for s, c in level.items() if c}
        return pd.DataFrame(rows, columns=["period_id", "itemset", "k", "cnt"])

    return sized.groupBy("period_id").applyInPandas(mine, "period_id int, itemset array<string>, k int, cnt bigint")


def preview(txn: DataFrame, periods: DataFrame, theta: float, max_len: int, fraction: float, slack: float = 0.8, seed: int = 3) -> DataFrame:
    """Itemsets of a sample of the transactions at a lowered threshold: a quick first look, never the answer."""
    sample = txn.sample(fraction=fraction, seed=seed)
    sizes = sample.groupBy("period_id").agg(F.count("*").alias("n_txn"))
    return levelwise(sample, sizes, theta * slack, max_len).join(F.broadcast(periods.select("period_id")), "period_id", "left_semi")


def brute_force(baskets: list[tuple[int, list[str]]], max_len: int) -> dict[tuple[int, tuple[str, ...]], int]:
    """Counts of all itemsets of small baskets, in plain Python."""
    out: dict[tuple[int, tuple[str, ...]], int] = {}
    for period, items in baskets:
        for k in range(1, max_len + 1):
            for s in combinations(sorted(set(items)), k):
                out[period, s] = out.get((period, s), 0) + 1
    return out
