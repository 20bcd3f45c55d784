"""The rule space of each period: locations, cuts, regions and their dominance links.

A region is the half-open staircase of thresholds that give one answer: its cut belongs to it, its lower corners do not.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def locations(rules: DataFrame) -> DataFrame:
    """period_id, support, confidence, n_rules: rules with equal values share a point."""
    return rules.groupBy("period_id", "support", "confidence").agg(F.count("*").alias("n_rules"))


def cuts(points: DataFrame) -> DataFrame:
    """period_id, cut_s, cut_c: every crossing of a support line and a confidence line of two points that reach it.

    (s, c) is one if the best confidence at support s reaches c and the best support at confidence c reaches s; so two
    aggregates and a join within the period, and no pair of points is ever formed.
    """
    at_s = points.groupBy("period_id", "support").agg(F.max("confidence").alias("top_c")).withColumnRenamed("support", "cut_s")
    at_c = points.groupBy("period_id", "confidence").agg(F.max("support").alias("top_s")).withColumnRenamed("confidence", "cut_c")
    return at_s.join(at_c, (at_s["period_id"] == at_c["period_id"]) & (F.col("top_c") >= F.col("cut_c")) & (F.col("top_s") >= F.col("cut_s"))).select(
        at_s["period_id"], "cut_s", "cut_c"
    )


def cuts_nd(points: DataFrame, params: Sequence[str]) -> DataFrame:
    """Cuts over any number of parameters: component-wise minima, taken in rounds until none is new.

    Each round meets the cuts so far with the points, so after n - 1 rounds every n-way meet is there.
    """
    held = points.select("period_id", *params).distinct()
    base = held.select("period_id", *(F.col(p).alias(f"_{p}") for p in params))
    for _ in range(len(params) - 1):
        held = held.join(base, "period_id").select("period_id", *(F.least(p, f"_{p}").alias(p) for p in params)).distinct()
    return held


def region_rules(rules: DataFrame, cut_table: DataFrame) -> DataFrame:
    """period_id, cut_s, cut_c, rule_key (null for a crossing that holds no rule itself)."""
    own = rules.select("period_id", F.col("support").alias("cut_s"), F.col("confidence").alias("cut_c"), "rule_key")
    return cut_table.join(own, ["period_id", "cut_s", "cut_c"], "left")


def diagonals(points: DataFrame) -> DataFrame:
    """period_id, support, confidence, next_s, next_c: for every point the least cut above it on both axes, null where there is none.

    Its parts are the first support line behind the point whose best confidence exceeds the point's, and the same with the
    axes exchanged.  One pass over a period's lines from the far end keeps those that no later one tops, so a point costs a
    binary search; a task holds the points of one period.
    """

    def first_beyond(lines, tops, at, bars):
        """For each (at, bar): the least line > at whose top is > bar; lines ascend."""
        import numpy as np

        out = np.full(len(at), np.nan)
        order = np.argsort(-at, kind="stable")
        kept, heights, line = [], [], len(lines) - 1  # kept lines descend, their heights fall towards the end of the list
        for q in order:
            while line >= 0 and lines[line] > at[q]:
                while heights and -heights[-1] <= tops[line]:
                    kept.pop()
                    heights.pop()
                kept.append(lines[line])
                heights.append(-tops[line])  # ascending, for bisect
                line -= 1
            place = bisect_left(heights, -bars[q])  # heights before it exceed the bar
            if place:
                out[q] = kept[place - 1]
        return out

    def run(pdf):
        s, c = pdf["support"].to_numpy(), pdf["confidence"].to_numpy()
        best_c, best_s = pdf.groupby("support")["confidence"].max(), pdf.groupby("confidence")["support"].max()
        out = pdf[["period_id", "support", "confidence"]].copy()
        out["next_s"] = first_beyond(best_c.index.to_numpy(), best_c.to_numpy(), s, c)
        out["next_c"] = first_beyond(best_s.index.to_numpy(), best_s.to_numpy(), c, s)
        return out

    found = points.select("period_id", "support", "confidence").groupBy("period_id").applyInPandas(run, "period_id int, support double, confidence double, next_s double, next_c double")
    return found.withColumns({c: F.nanvl(c, F.lit(None).cast("double")) for c in ("next_s", "next_c")})


def _row() -> Window:
    return Window.partitionBy("period_id", "cut_c").orderBy("cut_s")


def _column() -> Window:
    return Window.partitionBy("period_id", "cut_s").orderBy("cut_c")


def _maximal(rows: DataFrame, key: list[str]) -> DataFrame:
    """Of the points (s, c) of each cut, those that no other one reaches on both axes; as ``tops``, by rising s."""
    beyond = Window.partitionBy(*key).orderBy(F.desc("s"), F.desc("c")).rowsBetween(Window.unboundedPreceding, -1)
    kept = rows.withColumn("_higher", F.max("c").over(beyond)).where(F.col("_higher").isNull() | (F.col("c") > F.col("_higher")))
    return kept.groupBy(*key).agg(F.array_sort(F.collect_list(F.struct("s", "c"))).alias("tops"))


def _stairs(low_s: Column, low_c: Column) -> Column:
    """The corners between ``tops``, from (low_s, first top's c) to (last top's s, low_c)."""
    corner = lambda s, c: F.struct(s.alias("s"), c.alias("c"))
    along = F.zip_with(F.concat(F.array(low_s), F.transform("tops", lambda x: x["s"])), F.concat(F.transform("tops", lambda x: x["c"]), F.array(low_c)), corner)
    return F.when(F.col("tops").isNull(), F.array(corner(low_s, low_c))).otherwise(along)


def corner_lists(cut_table: DataFrame, points: DataFrame, diagonal: DataFrame | None = None) -> DataFrame:
    """period_id, cut_s, cut_c, lowers: lower corners by rising s, for a table that holds all cuts of its periods.

    A region reaches down to the cut before it in its row and the one before it in its column.  The points inside that box
    that no other of them tops cut steps out of it.  Such a point has this cut as the least one above it on both axes, so
    every point is looked at once, and no cut ever meets the points of its period.
    """
    key = ["period_id", "cut_s", "cut_c"]
    zero = F.lit(0.0)
    boxes = cut_table.select(*key, F.coalesce(F.lag("cut_s").over(_row()), zero).alias("_s"), F.coalesce(F.lag("cut_c").over(_column()), zero).alias("_c"))
    inside = (diagonal if diagonal is not None else diagonals(points)).where("next_s IS NOT NULL")
    inside = inside.select("period_id", F.col("next_s").alias("cut_s"), F.col("next_c").alias("cut_c"), F.col("support").alias("s"), F.col("confidence").alias("c"))
    steps = _maximal(boxes.join(inside, key).where((F.col("s") > F.col("_s")) & (F.col("c") > F.col("_c"))).select(*key, "s", "c"), key)
    return boxes.join(steps, key, "left").select(*key, _stairs(F.col("_s"), F.col("_c")).alias("lowers"))


def lower_corners(cut_table: DataFrame, points: DataFrame) -> DataFrame:
    """period_id, cut_s, cut_c, s, c: the same, one row for each corner."""
    return corner_lists(cut_table, points).select("period_id", "cut_s", "cut_c", F.explode("lowers").alias("k")).select("period_id", "cut_s", "cut_c", "k.s", "k.c")


def corners_of(some: DataFrame, points: DataFrame) -> DataFrame:
    """``corner_lists`` of a few cuts, at most one for each period, where a period's cuts are not stored: points that do not
    reach the cut, clipped to it, bound the region from below."""
    key = ["period_id", "cut_s", "cut_c"]
    p = points.select("period_id", "support", "confidence")
    above = (F.col("support") >= F.col("cut_s")) & (F.col("confidence") >= F.col("cut_c"))
    clipped = p.join(F.broadcast(some.select(*key)), "period_id").where(~above).groupBy(*key, F.least("support", "cut_s").alias("s")).agg(F.max(F.least("confidence", "cut_c")).alias("c"))
    found = some.select(*key).join(_maximal(clipped, key), key, "left")
    lowers = F.filter(_stairs(F.lit(0.0), F.lit(0.0)), lambda k: (k["s"] < F.col("cut_s")) & (k["c"] < F.col("cut_c")))
    return found.select(*key, lowers.alias("lowers"))


def regions(rules: DataFrame, points: DataFrame | None = None, diagonal: DataFrame | None = None) -> DataFrame:
    """The region table: cut, lower corners, number of own rules, whether a point sits on the cut."""
    points = points if points is not None else locations(rules)
    own = points.select("period_id", F.col("support").alias("cut_s"), F.col("confidence").alias("cut_c"), "n_rules")
    key = ["period_id", "cut_s", "cut_c"]
    return corner_lists(cuts(points), points, diagonal).join(own, key, "left").select(
        *key, "lowers", F.coalesce("n_rules", F.lit(0)).alias("n_own"), F.col("n_rules").isNotNull().alias("is_location")
    )


def dominates(u_s: Column, u_c: Column, v_s: Column, v_c: Column) -> Column:
    """Cut u is not above cut v on any axis, and is another."""
    return (u_s <= v_s) & (u_c <= v_c) & ~((u_s == v_s) & (u_c == v_c))


def dominance_edges(cut_table: DataFrame, points: DataFrame, reduce_edges: bool = True, diagonal: DataFrame | None = None) -> DataFrame:
    """period_id, src_s, src_c, dst_s, dst_c, axis: at most two links from each cut.

    The link along an axis leads to the least cut above on that axis and not below on the other: the next cut of the row
    (or column), or, at the end of it, where a point must sit, the least cut above on both.  ``reduce_edges`` drops a link
    whose target lies above the other link's: one to such a cut, if the other axis goes on.
    """
    key = ["period_id", "cut_s", "cut_c"]
    ends = (diagonal if diagonal is not None else diagonals(points)).where("next_s IS NOT NULL").select("period_id", F.col("support").alias("cut_s"), F.col("confidence").alias("cut_c"), "next_s", "next_c")
    nodes = cut_table.select(*key, F.lead("cut_s").over(_row()).alias("_s"), F.lead("cut_c").over(_column()).alias("_c")).join(ends, key, "left")
    link = lambda s, c, axis: F.struct(F.col(s).alias("dst_s"), F.col(c).alias("dst_c"), F.lit(axis).alias("axis"))
    none = F.lit(None).cast("struct<dst_s:double,dst_c:double,axis:string>")
    far = F.col("next_s").isNotNull()
    if reduce_edges:
        s_link = F.when(F.col("_s").isNotNull(), link("_s", "cut_c", "s")).when(far & F.col("_c").isNull(), link("next_s", "next_c", "s")).otherwise(none)
        c_link = F.when(F.col("_c").isNotNull(), link("cut_s", "_c", "c")).otherwise(none)
    else:
        s_link = F.when(F.col("_s").isNotNull(), link("_s", "cut_c", "s")).when(far, link("next_s", "next_c", "s")).otherwise(none)
        c_link = F.when(F.col("_c").isNotNull(), link("cut_s", "_c", "c")).when(far & F.col("_s").isNotNull(), link("next_s", "next_c", "c")).otherwise(none)
    return nodes.select("period_id", F.col("cut_s").alias("src_s"), F.col("cut_c").alias("src_c"), F.explode(F.array_compact(F.array(s_link, c_link))).alias("e")).select(
        "period_id", "src_s", "src_c", "e.dst_s", "e.dst_c", "e.axis"
    )


def location_answer(points: DataFrame, s: float, c: float) -> Column:
    """Whether a point answers thresholds (s, c)."""
    return reduce(lambda a, b: a & b, [points["support"] >= F.lit(float(s)), points["confidence"] >= F.lit(float(c))])
