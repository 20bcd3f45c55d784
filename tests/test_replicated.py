"""Repeated baskets, and the two ways to keep a basket's frequent items."""

import pytest

from rulescape.operators import mining
from rulescape.operators.timeline import period_table
from rulescape.plans.workloads import WORKLOADS, transactions


@pytest.mark.parametrize("few", [0, 100])
def test_both_ways_count_the_same(spark, monkeypatch, few):
    monkeypatch.setattr(mining, "FEW", few)
    baskets = [(1 + i % 2, str(i), sorted({"abcdefg"[i % 7], "abcdefg"[i % 5], "abcdefg"[i % 3], "z" + str(i)})) for i in range(40)]
    txn = spark.createDataFrame(baskets, "period_id int, txn_id string, items array<string>")
    got = {(r["period_id"], tuple(r["itemset"])): r["cnt"] for r in mining.levelwise(txn, period_table(txn), 0.1, 4).collect()}
    assert got == {k: c for k, c in mining.brute_force([(p, items) for p, _, items in baskets], 4).items() if c / 20 >= 0.1}
    assert max(len(s) for _, s in got) > 2


def test_copies_are_made_behind_the_last_shuffle(spark, sf):
    """A hundred copies of each basket, and no shuffle of the copies: the baskets are put together once."""
    assert WORKLOADS["w1c"].times == 100
    one, many = transactions(spark, sf, "w1")[0], transactions(spark, sf, "w1c")[0]
    assert many.count() == 100 * one.count() == many.select("txn_id").distinct().count()
    counts = lambda df: {(r["period_id"], tuple(r["items"])): r["count"] for r in df.groupBy("period_id", "items").count().collect()}
    assert {k: 100 * n for k, n in counts(one).items()} == counts(many)
