"""Rules from frequent itemsets, with consequents of any length."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def rule_key(antecedent: Column, consequent: Column) -> Column:
    """``a|b=>c``; the marks inside items are escaped."""
    safe = lambda side: F.array_join(
        F.transform(side, lambda i: F.replace(F.replace(F.replace(i, F.lit("\\"), F.lit("\\\\")), F.lit("|"), F.lit("\\p")), F.lit("=>"), F.lit("\\a"))), "|"
    )
    return F.concat(safe(antecedent), F.lit("=>"), safe(consequent))


def derive_rules(itemsets: DataFrame, periods: DataFrame, lam: float, consequent: str = "any") -> DataFrame:
    """All splits of each itemset into two non-empty sides whose confidence reaches ``lam``.

    A split is a bit mask over the itemset; the antecedent's count comes by an equi-join with the itemsets themselves.
    """
    full = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("k")) - 1
    masks = F.sequence(F.lit(1).cast("long"), full - 1)
    if consequent == "single":
        masks = F.filter(masks, lambda m: F.bit_count(m) == F.col("k") - 1)
    split = itemsets.where("k > 1").select("period_id", "itemset", "cnt", F.explode(masks).alias("m"))
    one = lambda i: F.call_function("shiftleft", F.lit(1).cast("long"), i)
    chosen = F.filter("itemset", lambda x, i: F.col("m").bitwiseAND(one(i)) != 0)
    other = F.filter("itemset", lambda x, i: F.col("m").bitwiseAND(one(i)) == 0)
    sides = split.select("period_id", chosen.alias("antecedent"), other.alias("consequent"), F.col("cnt").alias("z_cnt"))
    known = itemsets.select("period_id", F.col("itemset").alias("antecedent"), F.col("cnt").alias("x_cnt"))
    sizes = F.broadcast(periods.select("period_id", F.col("n_txn").alias("n")))
    rated = sides.join(known, ["period_id", "antecedent"]).where(F.col("z_cnt") / F.col("x_cnt") >= F.lit(float(lam))).join(sizes, "period_id")
    return rated.select(
        "period_id", rule_key(F.col("antecedent"), F.col("consequent")).alias("rule_key"), "antecedent", "consequent", "z_cnt", "x_cnt", "n",
        (F.col("z_cnt") / F.col("n")).alias("support"), (F.col("z_cnt") / F.col("x_cnt")).alias("confidence"),
    )


def max_rules(n: int | Column, form: str = "exact") -> int | Column:
    """The most rules that n items allow with both sides non-empty; ``printed`` is the looser bound.  n is a number or a column."""
    return 3**n - 2 ** (n + 1) + 1 if form == "exact" else 3**n - 2**n + 1
