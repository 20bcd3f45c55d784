"""The history archive: for each rule and parameter, a bit for every change and the values between changes.

Periods are numbered from 1; bit j - 1 of a word stands for place j, and the first bit of a word is always set.  A rule
that is absent in a period has value 0 there.  Histories longer than a word are kept in segments, each by itself; full
segments never change again, and a rule has no row in a segment that it is absent from.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

SEGMENT = 62


def offset(bits: Column, place: Column) -> Column:
    """How many values a history has started by this place: the position of its value in the list."""
    return F.bit_count(bits.bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), place.cast("int")) - 1))


def value_at(bits: Column, vals: Column, place: Column) -> Column:
    """The value at a place of a segment, by counting bits."""
    return F.element_at(vals, offset(bits, place).cast("int"))


def _bit(place: Column) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), (place - 1).cast("int"))


def encode(rules: DataFrame, periods: DataFrame, param: str, segment: int = SEGMENT, digits: int | None = None) -> DataFrame:
    """rule_key, segment_id, param, bits, vals of one parameter over all periods.

    Only places where a rule appears, changes or vanishes are ever rows; absence is never filled in.  ``digits``
    rounds values first and so is lossy.
    """
    last = F.broadcast(periods.agg(F.max("period_id").alias("_last")))  # one row
    value = F.round(param, digits) if digits is not None else F.col(param).cast("double")
    rows = rules.select("rule_key", F.floor((F.col("period_id") - 1) / segment).cast("int").alias("segment_id"), ((F.col("period_id") - 1) % segment + 1).alias("place"), value.cast("double").alias("v")).crossJoin(last)
    return _encode_rows(rows.withColumn("_size", F.least(F.lit(segment), F.col("_last") - F.col("segment_id") * segment)), param)


def _encode_rows(rows: DataFrame, param: str) -> DataFrame:
    """From rule_key, segment_id, place, v and the segment's number of places ``_size``."""
    along = Window.partitionBy("rule_key", "segment_id").orderBy("place")
    rows = rows.withColumn("_prev", F.lag("place").over(along)).withColumn("_next", F.lead("place").over(along))
    point = lambda place, v: F.struct(place.cast("int").alias("place"), v.alias("v"))
    none = F.array().cast("array<struct<place:int,v:double>>")
    zero = F.lit(0.0)
    opens = F.when(F.col("_prev").isNull() & (F.col("place") > 1), F.array(point(F.lit(1), zero))).otherwise(none)
    gap = (F.coalesce("_next", F.col("_size") + 1) > F.col("place") + 1) & (F.col("place") < F.col("_size"))
    closes = F.when(gap, F.array(point(F.col("place") + 1, zero))).otherwise(none)
    points = rows.select("rule_key", "segment_id", F.explode(F.concat(opens, F.array(point(F.col("place"), F.col("v"))), closes)).alias("p")).select("rule_key", "segment_id", "p.*")
    before = F.lag("v").over(along)
    changed = points.withColumn("_before", before).where(F.col("_before").isNull() | (F.col("_before") != F.col("v")))
    return changed.groupBy("rule_key", "segment_id").agg(
        F.sum(_bit(F.col("place"))).alias("bits"), F.transform(F.array_sort(F.collect_list(F.struct("place", "v"))), lambda x: x["v"]).alias("vals")
    ).select("rule_key", "segment_id", F.lit(param).alias("param"), "bits", "vals")


def decode(archive: DataFrame, n_periods: int, segment: int = SEGMENT) -> DataFrame:
    """rule_key, param, period_id, value: every stored value, zeros included."""
    size = F.least(F.lit(segment), F.lit(n_periods) - F.col("segment_id") * segment)
    values = F.transform(F.sequence(F.lit(1), size.cast("int")), lambda j: value_at(F.col("bits"), F.col("vals"), j))
    return archive.select("rule_key", "param", "segment_id", F.posexplode(values).alias("at", "value")).select(
        "rule_key", "param", (F.col("segment_id") * segment + F.col("at") + 1).cast("int").alias("period_id"), "value"
    )


def access(archive: DataFrame, period: int, segment: int = SEGMENT) -> DataFrame:
    """rule_key, param, value at one period: one segment is read, one list element taken."""
    seg, place = divmod(period - 1, segment)
    return archive.where(F.col("segment_id") == seg).select("rule_key", "param", value_at(F.col("bits"), F.col("vals"), F.lit(place + 1)).alias("value"))


def append_period(archive: DataFrame, new_rules: DataFrame, period: int, param: str, segment: int = SEGMENT) -> DataFrame:
    """The archive of one parameter after one more period; only the open segment is touched.

    One full outer join covers the cases: known and changed, known and equal, new, vanished.
    """
    seg, at = divmod(period - 1, segment)
    place = at + 1
    mine = archive.where(F.col("param") == param)
    closed = mine.where(F.col("segment_id") != seg)
    held = mine.where(F.col("segment_id") == seg).select("rule_key", "bits", "vals")
    fresh = new_rules.select("rule_key", F.col(param).cast("double").alias("v"))
    now = F.coalesce("v", F.lit(0.0))
    both = held.join(fresh, "rule_key", "full_outer")
    known = F.col("bits").isNotNull()
    changed = F.element_at("vals", -1) != now
    bit = F.lit(1 << at).cast("long")
    bits = F.when(known & changed, F.col("bits") + bit).when(known, F.col("bits")).otherwise(F.lit(1).cast("long") if place == 1 else bit + 1)
    started = F.array(now) if place == 1 else F.array(F.lit(0.0), now)
    vals = F.when(known & changed, F.concat("vals", F.array(now))).when(known, F.col("vals")).otherwise(started)
    opened = both.select("rule_key", F.lit(seg).alias("segment_id"), F.lit(param).alias("param"), bits.alias("bits"), vals.alias("vals"))
    return closed.unionByName(opened)


def purge(archive: DataFrame, k: int) -> DataFrame:
    """The archive without its first k periods, for histories of one segment; a rule that is left with zeros goes.

    The word moves by k and its first bit is set again; the list starts with the value of the first period left.
    """
    rest = F.shiftrightunsigned("bits", k).bitwiseOR(F.lit(1).cast("long"))
    start = offset(F.col("bits"), F.lit(k + 1)).cast("int")
    cut = archive.select("rule_key", "segment_id", "param", rest.alias("bits"), F.slice("vals", start, F.size("vals") - start + 1).alias("vals"))
    return cut.where(F.exists("vals", lambda v: v != 0.0))


def purge_segments(archive: DataFrame, k: int, n_periods: int, segment: int = SEGMENT) -> DataFrame:
    """The same for any length: whole segments are dropped, what remains is numbered anew."""
    if n_periods <= segment:
        return purge(archive, k)
    rows = decode(archive.where(F.col("segment_id") >= (k // segment)), n_periods, segment).where((F.col("period_id") > k) & (F.col("value") != 0.0))
    moved = rows.withColumn("p", F.col("period_id") - k)
    out = None
    for row in archive.select("param").distinct().collect():  # the parameters
        some = moved.where(F.col("param") == row["param"])
        placed = some.select("rule_key", F.floor((F.col("p") - 1) / segment).cast("int").alias("segment_id"), ((F.col("p") - 1) % segment + 1).alias("place"), F.col("value").alias("v"))
        one = _encode_rows(placed.withColumn("_size", F.least(F.lit(segment), F.lit(n_periods - k) - F.col("segment_id") * segment)), row["param"])
        out = one if out is None else out.unionByName(one)
    return out


def merged_rules(rules: DataFrame, periods: DataFrame, groups: DataFrame) -> DataFrame:
    """Rules of merged periods: support over all transactions of the range, confidence over the periods with the rule.

    ``groups`` maps period_id to coarse_id.  Counts are summed, so nothing is rounded on the way.
    """
    sizes = periods.join(F.broadcast(groups), "period_id").groupBy("coarse_id").agg(F.sum("n_txn").alias("n"))
    summed = rules.join(F.broadcast(groups), "period_id").groupBy("coarse_id", "rule_key").agg(F.sum("z_cnt").alias("z_cnt"), F.sum("x_cnt").alias("x_cnt"))
    return summed.join(F.broadcast(sizes), "coarse_id").select(
        F.col("coarse_id").alias("period_id"), "rule_key", "z_cnt", "x_cnt", "n", (F.col("z_cnt") / F.col("n")).alias("support"), (F.col("z_cnt") / F.col("x_cnt")).alias("confidence")
    )


def regroup(archive: DataFrame, periods: DataFrame, groups: DataFrame, param: str = "support", segment: int = SEGMENT) -> DataFrame:
    """The archive of one parameter over coarser periods; ``groups`` maps period_id to coarse_id, which runs from 1 without
    gaps and does not fall as periods rise.

    Stored ratios give whole counts back: support times the period's transactions is the count of both sides, and that by
    the confidence is the antecedent's.  So supports add up by themselves, confidences with the supports beside them in
    ``archive``, and the counts z_cnt and x_cnt as they are.  Full segments before the first change are passed on as they are.
    """
    sized = periods.select("period_id", "n_txn").join(F.broadcast(groups.select("period_id", "coarse_id")), "period_id")
    moves = sorted((r["period_id"], r["coarse_id"]) for r in sized.select("period_id", "coarse_id").collect())  # one row for each period
    last, count = moves[-1]
    to = dict(moves)
    same = 0
    while same < last and to.get(same + 1) == same + 1 and to.get(same + 2, same + 2) > same + 1:
        same += 1
    whole = same // segment
    kept = archive.where((F.col("param") == param) & (F.col("segment_id") < whole)).select("rule_key", "segment_id", "param", "bits", "vals")
    sized = F.broadcast(sized)
    totals = F.broadcast(sized.groupBy("coarse_id").agg(F.sum("n_txn").alias("n")))
    wanted = ["support", "confidence"] if param == "confidence" else [param]
    rows = decode(archive.where(F.col("param").isin(wanted) & (F.col("segment_id") >= whole)), last, segment).where("value <> 0").join(sized, "period_id")
    z = F.round(F.col("value") * F.col("n_txn"))
    if param == "confidence":
        both = rows.groupBy("rule_key", "period_id", "coarse_id", "n_txn").agg(*(F.max(F.when(F.col("param") == w, F.col("value"))).alias(w) for w in wanted))
        z = F.round(F.col("support") * F.col("n_txn"))
        merged = both.groupBy("rule_key", "coarse_id").agg((F.sum(z) / F.sum(F.round(z / F.col("confidence")))).alias("v"))
    elif param == "support":
        merged = rows.groupBy("rule_key", "coarse_id").agg(F.sum(z).alias("z")).join(totals, "coarse_id").select("rule_key", "coarse_id", (F.col("z") / F.col("n")).alias("v"))
    else:
        merged = rows.groupBy("rule_key", "coarse_id").agg(F.sum("value").alias("v"))
    at = F.col("coarse_id") - 1
    placed = merged.select("rule_key", F.floor(at / segment).cast("int").alias("segment_id"), (at % segment + 1).alias("place"), "v")
    return kept.unionByName(_encode_rows(placed.withColumn("_size", F.least(F.lit(segment), F.lit(count) - F.col("segment_id") * segment)), param))


def merge_periods(archive: DataFrame, periods: DataFrame, low: int, high: int, param: str = "support", segment: int = SEGMENT) -> DataFrame:
    """The archive of one parameter with periods low..high merged into one; later ones move up."""
    p = F.col("period_id")
    to = F.when(p < low, p).when(p <= high, F.lit(low)).otherwise(p - (high - low))
    return regroup(archive, periods, periods.select("period_id", to.cast("int").alias("coarse_id")), param, segment)


def tilt(archive: DataFrame, periods: DataFrame, param: str = "support", segment: int = SEGMENT, **how) -> DataFrame:
    """The archive over a tilted time line (``tilted_groups`` says how): old periods merged, new ones as they are."""
    return regroup(archive, periods, tilted_groups(periods, **how), param, segment)


def tilted_groups(periods: DataFrame, schedule: list[tuple[int, int]] | None = None, base: int | None = None) -> DataFrame:
    """period_id, coarse_id of a tilted time line: fine for the newest periods, ever coarser with age.

    ``schedule`` lists (width, how many) from the newest on, the last width going on; ``base`` makes widths grow as its powers.
    """
    newest = F.max("period_id").over(Window.partitionBy())
    age = newest - F.col("period_id")  # the period table is small
    if base:
        slot = F.floor(F.ln((age + 1).cast("double")) / F.ln(F.lit(float(base))) + F.lit(1e-12)).cast("int")
    else:
        slot, start, number = None, 0, 0
        for at, (width, keep) in enumerate(schedule):
            final = at == len(schedule) - 1
            mine = F.lit(number) + F.floor((age - start) / width)
            here = age >= start
            slot = F.when(here, mine) if slot is None else F.when(here, mine).otherwise(slot)
            if not final:
                start, number = start + width * keep, number + keep
        slot = slot.cast("int")
    aged = periods.withColumn("_slot", slot)
    top = F.max("_slot").over(Window.partitionBy())
    return aged.select("period_id", (top - F.col("_slot") + 1).cast("int").alias("coarse_id"))


def naive_archive(rules: DataFrame, periods: DataFrame, param: str) -> DataFrame:
    """rule_key, vals: every rule's value in every period, absent ones as 0."""
    grid = rules.select("rule_key").distinct().crossJoin(F.broadcast(periods.select("period_id")))
    full = grid.join(rules.select("rule_key", "period_id", F.col(param).alias("v")), ["rule_key", "period_id"], "left")
    return full.groupBy("rule_key").agg(F.transform(F.array_sort(F.collect_list(F.struct("period_id", F.coalesce("v", F.lit(0.0)).alias("v")))), lambda x: x["v"]).alias("vals"))
