"""Further interest measures of a rule from its counts, to be used as parameters beside support and confidence."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def with_consequent_count(rules: DataFrame, itemsets: DataFrame) -> DataFrame:
    """Adds y_cnt, the count of the consequent."""
    known = itemsets.select("period_id", F.col("itemset").alias("consequent"), F.col("cnt").alias("y_cnt"))
    return rules.join(known, ["period_id", "consequent"])


def lift(z: Column, x: Column, y: Column, n: Column) -> Column:
    return z * n / (x * y)


def leverage(z: Column, x: Column, y: Column, n: Column) -> Column:
    return z / n - (x / n) * (y / n)


def conviction(z: Column, x: Column, y: Column, n: Column) -> Column:
    """Null where the rule never fails."""
    return F.when(z < x, (1.0 - y / n) / (1.0 - z / x))


def cosine(z: Column, x: Column, y: Column, n: Column) -> Column:
    return z / F.sqrt(x.cast("double") * y)


def jaccard(z: Column, x: Column, y: Column, n: Column) -> Column:
    return z / (x + y - z)


def kulczynski(z: Column, x: Column, y: Column, n: Column) -> Column:
    return (z / x + z / y) / 2.0


MEASURES = {"lift": lift, "leverage": leverage, "conviction": conviction, "cosine": cosine, "jaccard": jaccard, "kulczynski": kulczynski}


def with_interest(rules: DataFrame, itemsets: DataFrame, names: tuple[str, ...] = tuple(MEASURES)) -> DataFrame:
    """Adds the named measures to rules."""
    counts = (F.col("z_cnt"), F.col("x_cnt"), F.col("y_cnt"), F.col("n"))
    return with_consequent_count(rules, itemsets).withColumns({name: MEASURES[name](*counts) for name in names})
