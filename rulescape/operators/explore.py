"""Online exploration: five families of queries over the stored index, at any granularity, as lazy DataFrames."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import archive as history
from . import measures
from . import regions as space
from .index import RuleIndex, answers, coarse_index, dominated_regions, merged_shards, rules_of_regions, search_region
from .rollup import rollup
from .timeline import PeriodSpec, resolve_spec

MODES = ("exact", "single", "fuzzy", "only_one")


def _labelled(df: DataFrame, named: list[tuple[str, int]]) -> DataFrame:
    """Rows by period_id with place and label of the ranges that the period is; a period may be several ranges."""
    at: dict[int, list] = {}
    for place, (label, period) in enumerate(named):
        at.setdefault(period, []).append(F.struct(F.lit(place).alias("place"), F.lit(label).alias("label")))
    names = F.create_map(*(x for period, some in at.items() for x in (F.lit(period), F.array(*some))))
    return df.where(F.col("period_id").isin(list(at))).withColumn("_at", F.explode(names[F.col("period_id")])).withColumns({"place": F.col("_at.place"), "label": F.col("_at.label")}).drop("_at")


def _spread(index: RuleIndex, spec: PeriodSpec, regions_too: bool = False) -> tuple[RuleIndex, list[tuple[str, int]]]:
    """The index of the spec's granularity, and which of its periods each range is."""
    if spec.is_basic:
        return index, [(label, low) for label, low, _ in spec.ranges]
    return coarse_index(index, spec, regions_too), [(label, at) for at, (label, _, _) in enumerate(spec.ranges, 1)]


def trajectory(index: RuleIndex, spec: PeriodSpec) -> DataFrame:
    """rule_key, place, label, support, confidence of every stored rule in every range of the spec that it is kept in."""
    if spec.is_basic:
        named = [(label, low) for label, low, _ in spec.ranges]
        return _labelled(index.rules, named).select("rule_key", "place", "label", "support", "confidence")
    places = F.create_map(*(F.lit(x) for at, (label, _, _) in enumerate(spec.ranges) for x in (label, at)))
    return rollup(index.rules, index.periods, spec).select("rule_key", places[F.col("label")].alias("place"), "label", "support", "confidence")


def _meets(s: float, c: float) -> Column:
    return (F.col("support") >= F.lit(float(s))) & (F.col("confidence") >= F.lit(float(c)))


def match(flags: DataFrame, mode: str, m: int, anchor_place: int | None = None, at_least: int = 1) -> DataFrame:
    """rule_key of those whose valid places fit the mode; ``flags`` has rule_key, place, valid; absent places count as not valid."""
    if mode == "single":
        return flags.where((F.col("place") == F.lit(anchor_place)) & F.col("valid")).select("rule_key").distinct()
    count = F.count_if("valid")
    keep = {"exact": count == m, "fuzzy": count >= at_least, "only_one": count == 1}[mode]
    return flags.groupBy("rule_key").agg(keep.alias("_keep")).where("_keep").select("rule_key")


def _checked(index: RuleIndex, spec: PeriodSpec, mode: str, anchor: str | None) -> tuple[PeriodSpec, int | None]:
    if mode not in MODES:
        raise ValueError(f"mode is one of {MODES}")
    resolve_spec(spec, index.periods)
    if mode != "single":
        return spec, None
    labels = [label for label, _, _ in spec.ranges]
    return spec, labels.index(anchor if anchor is not None else labels[-1])


def matching_rules(index: RuleIndex, s: float, c: float, spec: PeriodSpec, mode: str, anchor: str | None = None, at_least: int = 1) -> DataFrame:
    """rule_key of the rules that answer thresholds (s, c) under a match mode.

    Exact matches can be looked for in any one basic period first: the one with the fewest qualifying rules is probed,
    which the locations tell, and the others only verify.
    """
    spec, place = _checked(index, spec, mode, anchor)
    rows = trajectory(index, spec)
    if mode == "exact" and spec.is_basic and len(spec.ranges) > 1:
        wanted = sorted({low for _, low, _ in spec.ranges})
        sizes = index.locations.where(F.col("period_id").isin(wanted) & _meets(s, c)).groupBy("period_id").agg(F.sum("n_rules").alias("n"))
        known = {r["period_id"]: r["n"] for r in sizes.collect()}  # one row for each period
        probe = min(wanted, key=lambda p: (known.get(p, 0), p))
        few = index.rules.where((F.col("period_id") == probe) & _meets(s, c)).select("rule_key")
        rows = rows.join(few, "rule_key", "left_semi")
    elif mode == "single":
        rows = rows.where(F.col("place") == place)  # one period is read
    return match(rows.select("rule_key", "place", _meets(s, c).alias("valid")), mode, len(spec.ranges), place, at_least)


def keys_by_index(index: RuleIndex, s: float, c: float, spec: PeriodSpec, mode: str, anchor: str | None = None, at_least: int = 1, walk: str = "range") -> DataFrame:
    """rule_key of the rules that answer (s, c), found through the regions: the grid gives the setting's region in a period,
    the regions it dominates are collected, and the rules that sit in them are the period's answer.

    One period is entered for a single match.  An exact match enters the period that promises fewest rules, and the others
    verify against the history archive (against the coarse rules where time is coarse).  The other modes enter every period.
    """
    spec, place = _checked(index, spec, mode, anchor)
    held, named = _spread(index, spec, True)
    if mode == "single":
        return answers(held, s, c, [named[place][1]], walk).select("rule_key").distinct()
    periods = [p for _, p in named]
    if mode == "exact" and len(periods) > 1:
        sizes = dominated_regions(held, s, c, periods).groupBy("period_id").agg(F.sum("n_own").alias("n"))
        known = {r["period_id"]: r["n"] for r in sizes.collect()}  # one row for each period
        probe = min(periods, key=lambda p: (known.get(p, 0), p))
        few = answers(held, s, c, [probe], walk).select("rule_key")
        rows = _from_archive(index, spec, few) if spec.is_basic and index.archive is not None else _labelled(held.rules, named).join(few, "rule_key", "left_semi")
        return match(rows.select("rule_key", "place", _meets(s, c).alias("valid")), mode, len(periods))
    found = _labelled(answers(held, s, c, periods, walk), named)
    return match(found.select("rule_key", "place", F.lit(True).alias("valid")), mode, len(periods), None, at_least)


def mine_rules(
    index: RuleIndex, s: float, c: float, spec: PeriodSpec, mode: str = "exact", anchor: str | None = None, at_least: int = 1, via: str = "rules", eps: float = 0.0
) -> DataFrame:
    """Q1: rule_key, label, support, confidence, valid and the evolution measures, one row for each period asked for.

    ``via='rules'`` filters the rule table.  ``via='index'`` finds the rules through the regions (``keys_by_index``) and
    reads their values from the history archive, as ``via='archive'`` does for rules found by filtering; at coarser time
    values come from the merged rules.
    """
    index.check(s, c)
    if via == "index":
        keys = keys_by_index(index, s, c, spec, mode, anchor, at_least)
        held, named = _spread(index, spec)
        rows = _from_archive(index, spec, keys) if spec.is_basic else _labelled(held.rules, named).join(keys, "rule_key", "left_semi").select("rule_key", "place", "label", "support", "confidence")
    else:
        keys = matching_rules(index, s, c, spec, mode, anchor, at_least)
        rows = _from_archive(index, spec, keys) if via == "archive" else trajectory(index, spec).join(keys, "rule_key", "left_semi")
    rows = rows.withColumn("valid", _meets(s, c))
    rated = measures.summarise(rows, len(spec.ranges), eps)
    return rows.drop("place").join(rated, "rule_key")


def mine_items(index: RuleIndex, s: float, c: float, spec: PeriodSpec, present: Sequence[str], absent: Sequence[str] = (), anchor: str | None = None, side: str = "any") -> DataFrame:
    """Q1 single with Q5: rule_key of the anchor's answer that holds all of ``present`` and none of ``absent``, by merging
    the item shards of the regions collected."""
    index.check(s, c)
    spec, place = _checked(index, spec, "single", anchor)
    held, named = _spread(index, spec)
    return merged_shards(held, s, c, list(present), list(absent), [named[place][1]], side).select("rule_key")


def _from_archive(index: RuleIndex, spec: PeriodSpec, keys: DataFrame) -> DataFrame:
    if not spec.is_basic:
        raise ValueError("the archive holds basic periods; coarser ones come from the rule table")
    size = index.archive_cfg.segment
    wanted = sorted({(low - 1) // size for _, low, _ in spec.ranges})
    held = index.archive.where(F.col("segment_id").isin(wanted)).join(keys, "rule_key", "left_semi")
    points = F.array(*(F.struct(F.lit(at).alias("place"), F.lit(label).alias("label"), F.lit((low - 1) // size).alias("seg"), F.lit((low - 1) % size + 1).alias("j")) for at, (label, low, _) in enumerate(spec.ranges)))
    read = held.withColumn("p", F.explode(points)).where(F.col("p.seg") == F.col("segment_id"))
    valued = read.select("rule_key", "p.place", "p.label", "param", history.value_at(F.col("bits"), F.col("vals"), F.col("p.j")).alias("v"))
    wide = valued.groupBy("rule_key", "place", "label").agg(F.max(F.when(F.col("param") == "support", F.col("v"))).alias("support"), F.max(F.when(F.col("param") == "confidence", F.col("v"))).alias("confidence"))
    return wide.where(F.col("support") > 0)


def compare_settings(
    index: RuleIndex, first: tuple[float, float], second: tuple[float, float], spec: PeriodSpec, mode: str = "exact", anchor: str | None = None, order: str = "match_first", via: str = "rules"
) -> DataFrame:
    """Q2: rule_key, label, side, support, confidence of rules that answer one of two settings but not the other.

    ``match_first`` compares the two answers; ``diff_first`` takes, in each period, only what answers one setting and
    not the other (a plain filter: common rules are never produced), and matches that.  ``via='index'`` collects the
    regions that each setting's region dominates and takes the flags of a rule from the region it sits in.
    """
    for s, c in (first, second):
        index.check(s, c)
    spec, place = _checked(index, spec, mode, anchor)
    m = len(spec.ranges)
    rows = _flagged_by_regions(index, first, second, spec) if via == "index" else trajectory(index, spec).withColumns({"a": _meets(*first), "b": _meets(*second)})
    if order == "diff_first":
        one, two = F.col("a") & ~F.col("b"), F.col("b") & ~F.col("a")
        sides = None
        for name, valid in (("only_first", one), ("only_second", two)):
            keys = match(rows.select("rule_key", "place", valid.alias("valid")), mode, m, place)
            part = rows.where(valid).join(keys, "rule_key", "left_semi").withColumn("side", F.lit(name))
            sides = part if sides is None else sides.unionByName(part)
        return sides.select("rule_key", "label", "side", "support", "confidence")
    reach = rows.where("a OR b")  # neither setting: never part of either answer
    hit = lambda flag: F.max(F.col(flag) & (F.col("place") == F.lit(place))) if mode == "single" else {"exact": F.count_if(flag) == m, "fuzzy": F.count_if(flag) >= 1, "only_one": F.count_if(flag) == 1}[mode]
    sided = reach.groupBy("rule_key").agg(hit("a").alias("in_a"), hit("b").alias("in_b")).where("in_a <> in_b")
    sided = sided.select("rule_key", F.when(F.col("in_a"), "only_first").otherwise("only_second").alias("side"))
    if via == "index" and spec.is_basic and index.archive is not None:  # values of the few that differ, from the history
        rows = _from_archive(index, spec, sided.select("rule_key"))
    elif via == "index":
        rows = trajectory(index, spec)
    return rows.join(sided, "rule_key").select("rule_key", "label", "side", "support", "confidence")


def _flagged_by_regions(index: RuleIndex, first: tuple[float, float], second: tuple[float, float], spec: PeriodSpec) -> DataFrame:
    """rule_key, place, label, support, confidence, a, b of the rules in regions that either setting reaches."""
    held, named = _spread(index, spec, True)
    periods = [p for _, p in named]
    reached = None
    for flag, setting in (("a", first), ("b", second)):
        own = dominated_regions(held, *setting, periods).where("n_own > 0").select("period_id", "cut_s", "cut_c", F.lit(flag == "a").alias("a"), F.lit(flag == "b").alias("b"))
        reached = own if reached is None else reached.unionByName(own)
    flags = reached.groupBy("period_id", "cut_s", "cut_c").agg(F.max("a").alias("a"), F.max("b").alias("b"))
    low_s, low_c = min(first[0], second[0]), min(first[1], second[1])
    near = held.rules.where(F.col("period_id").isin(periods) & _meets(low_s, low_c)).select("period_id", "rule_key", "support", "confidence")
    sat = near.join(flags.withColumnsRenamed({"cut_s": "support", "cut_c": "confidence"}), ["period_id", "support", "confidence"])
    return _labelled(sat, named).select("rule_key", "place", "label", "support", "confidence", "a", "b")


def _periods_in_mode(rows: DataFrame, mode: str, m: int, place: int | None, key: Sequence[str] = ()) -> DataFrame:
    """Rows by place, one at most for each key and place, that fit the mode: all places, the anchor's, any, or one alone."""
    if mode == "single":
        return rows.where(F.col("place") == F.lit(place))
    if mode == "fuzzy":
        return rows
    there = F.count("*").over(Window.partitionBy(*key))  # without a key: one row for each range of the spec
    return rows.withColumn("_n", there).where(F.col("_n") == (m if mode == "exact" else 1)).drop("_n")


def find_regions(index: RuleIndex, s: float, c: float, spec: PeriodSpec, mode: str = "exact", anchor: str | None = None) -> DataFrame:
    """Q3: label, cut_s, cut_c, lowers, n_own, n_answer: the region of a setting in each range asked for, basic or coarser.

    exact: only if every range has one; fuzzy: wherever there is one; single: the anchor's; only_one: only if one range alone has one.
    """
    index.check(s, c)
    spec, place = _checked(index, spec, mode, anchor)
    held, named = _spread(index, spec)
    periods = [named[place][1]] if mode == "single" else [p for _, p in named]
    found = search_region(held, s, c, periods)
    key = ["period_id", "cut_s", "cut_c"]
    points = held.locations.where(F.col("period_id").isin(periods))
    counts = points.where(_meets(s, c)).groupBy("period_id").agg(F.sum("n_rules").alias("n_answer"))
    table = held.regions if held.regions is not None else _described(found, points)
    full = _labelled(found.join(table, key).join(counts, "period_id"), named)
    return _periods_in_mode(full, mode, len(named), place).select("label", "cut_s", "cut_c", "lowers", "n_own", "n_answer")


def _described(found: DataFrame, points: DataFrame) -> DataFrame:
    """Lower corners and own rules of a few regions, from the locations: where cuts are not stored."""
    own = points.select("period_id", F.col("support").alias("cut_s"), F.col("confidence").alias("cut_c"), F.col("n_rules").alias("n_own"))
    return space.corners_of(found, points).join(own, ["period_id", "cut_s", "cut_c"], "left").fillna(0, ["n_own"])


def recommend(index: RuleIndex, s: float, c: float, period: int | tuple[str, int, int]) -> DataFrame:
    """tight_s, tight_c and, one row each, the loosest settings (open below) that give the same answer as (s, c), in a
    basic period or in a range (label, low, high)."""
    spec = PeriodSpec.each(period, period) if isinstance(period, int) else PeriodSpec((period,))
    found = find_regions(index, s, c, spec, "single")
    return found.select(F.col("cut_s").alias("tight_s"), F.col("cut_c").alias("tight_c"), F.explode("lowers").alias("k"), "n_answer").select("tight_s", "tight_c", F.col("k.s").alias("loose_s"), F.col("k.c").alias("loose_c"), "n_answer")


def regions_of_rules(index: RuleIndex, rule_keys: Sequence[str], spec: PeriodSpec, mode: str = "fuzzy", anchor: str | None = None) -> DataFrame:
    """Q4: rule_key, label, cut_s, cut_c: the regions that given rules lie in, in each range, basic or coarser.

    fuzzy: wherever a rule is kept; exact: of rules kept in all ranges; single: in the anchor's; only_one: of rules kept in one range alone.
    """
    spec, place = _checked(index, spec, mode, anchor)
    held, named = _spread(index, spec)
    own = _labelled(held.rules.where(F.col("rule_key").isin(list(rule_keys))), named).select("rule_key", "place", "label", F.col("support").alias("cut_s"), F.col("confidence").alias("cut_c"))
    return _periods_in_mode(own, mode, len(named), place, ["rule_key"]).drop("place")


def covering_region(index: RuleIndex, rule_keys: Sequence[str], spec: PeriodSpec) -> DataFrame:
    """Label, cut_s, cut_c: the tightest region whose answer has all given rules, in ranges where all are kept."""
    own = regions_of_rules(index, rule_keys, spec)
    return own.groupBy("label").agg(F.min("cut_s").alias("cut_s"), F.min("cut_c").alias("cut_c"), F.count("*").alias("n")).where(F.col("n") == len(set(rule_keys))).drop("n")


def search_items(rules: DataFrame, present: Sequence[str] = (), absent: Sequence[str] = (), side: str = "any") -> DataFrame:
    """Q5: the rules that hold all of ``present`` and none of ``absent`` on a side (antecedent, consequent, any)."""
    items = F.col(side) if side != "any" else F.concat("antecedent", "consequent")
    out = rules
    if present:
        out = out.where(F.size(F.array_except(F.array(*(F.lit(i) for i in present)), items)) == 0)
    if absent:
        out = out.where(~F.arrays_overlap(items, F.array(*(F.lit(i) for i in absent))))
    return out


def search_shards(index: RuleIndex, present: Sequence[str] = (), absent: Sequence[str] = (), side: str = "any", period: int | None = None) -> DataFrame:
    """Q5 over the regions' item index: period_id, rule_key."""
    held = index.shards if period is None else index.shards.where(F.col("period_id") == period)
    held = held if side == "any" else held.where(F.col("side") == side)
    if present:
        some = held.where(F.col("item").isin(list(present))).groupBy("period_id", "rule_key").agg(F.count_distinct("item").alias("n"))
        out = some.where(F.col("n") == len(set(present))).select("period_id", "rule_key")
    else:
        every = index.shards if period is None else index.shards.where(F.col("period_id") == period)
        out = every.select("period_id", "rule_key").distinct()
    if absent:
        out = out.join(held.where(F.col("item").isin(list(absent))).select("period_id", "rule_key"), ["period_id", "rule_key"], "left_anti")
    return out
