"""The stored index: rules, locations, regions, links, grid, shards and history of all periods, and its lookups."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import ArchiveConfig, BelowPrimaryThreshold, IndexConfig, MiningConfig
from ..sources.scratch import by_period, written
from . import archive as history
from . import mining, regions
from . import rules as ruleset
from .rollup import rollup
from .timeline import PeriodSpec, resolve_spec


@dataclass
class RuleIndex:
    """All tables of the offline phase; every online query reads these and never the transactions."""

    cfg: MiningConfig
    periods: DataFrame
    itemsets: DataFrame
    rules: DataFrame
    locations: DataFrame
    index_cfg: IndexConfig = field(default_factory=IndexConfig)
    archive_cfg: ArchiveConfig = field(default_factory=ArchiveConfig)
    archive: DataFrame | None = None
    regions: DataFrame | None = None
    edges: DataFrame | None = None
    grid: DataFrame | None = None
    shards: DataFrame | None = None
    seconds: dict[str, float] = field(default_factory=dict)
    coarser: dict[tuple, RuleIndex] = field(default_factory=dict)

    def check(self, s: float, c: float, allow_partial: bool = False) -> None:
        if not allow_partial and (s < self.cfg.thresholds.theta or c < self.cfg.thresholds.lam):
            raise BelowPrimaryThreshold(f"({s}, {c}) is below the stored ({self.cfg.thresholds.theta}, {self.cfg.thresholds.lam})")


def build_index(
    txn: DataFrame, periods: DataFrame, cfg: MiningConfig, index_cfg: IndexConfig | None = None, archive_cfg: ArchiveConfig | None = None, parts: str = "all"
) -> RuleIndex:
    """Mine, derive, archive and index all periods in one plan each; ``parts='rules'`` stops after the locations.

    Tables are written once, rules and what follows partitioned by period, and timed: the stages' cost is C1.
    """
    seconds: dict[str, float] = {}
    stage = _stages(seconds)
    periods = stage("periods", periods, periodic=False)
    began = time.perf_counter()
    itemsets = written(mining.frequent_itemsets(txn, periods, cfg), "itemsets")
    seconds["itemsets"] = time.perf_counter() - began
    found = stage("rules", ruleset.derive_rules(itemsets, periods, cfg.thresholds.lam, cfg.consequent), order=("support", "confidence"))
    points = stage("locations", regions.locations(found))
    index = RuleIndex(cfg, periods, itemsets, found, points, index_cfg or IndexConfig(), archive_cfg or ArchiveConfig(), seconds=seconds)
    return index if parts == "rules" else complete(index)


def _stages(seconds: dict[str, float]):
    def stage(name: str, df: DataFrame, periodic: bool = True, order: tuple[str, ...] = ()) -> DataFrame:
        """Files of a period sorted by support, where asked for, so that thresholds prune row groups."""
        began = time.perf_counter()
        out = written(by_period(df, *order), name, "period_id") if periodic else written(df, name)
        seconds[name] = seconds.get(name, 0.0) + time.perf_counter() - began
        return out

    return stage


def complete(index: RuleIndex) -> RuleIndex:
    """History, regions, links, grid and, where wanted, item shards of an index that has its rules and locations."""
    stage = _stages(index.seconds)
    encoded = None
    for param in index.archive_cfg.params:
        one = history.encode(index.rules, index.periods, param, index.archive_cfg.segment, index.archive_cfg.digits)
        encoded = one if encoded is None else encoded.unionByName(one)
    index.archive = stage("archive", encoded, periodic=False)
    if index.index_cfg.cuts == "materialised":
        _with_regions(index, stage)
    if index.index_cfg.shards:
        with_shards(index)
    return index


def with_shards(index: RuleIndex) -> RuleIndex:
    """The index with its item shards written."""
    if index.shards is None:
        index.shards = _stages(index.seconds)("shards", item_shards(index.rules), order=("item", "cut_s"))
    return index


def _with_regions(index: RuleIndex, stage) -> None:
    """Regions, links and grid from the locations; each table is written once."""
    diagonal = stage("diagonals", regions.diagonals(index.locations))
    index.regions = stage("regions", regions.regions(index.rules, index.locations, diagonal), order=("cut_s", "cut_c"))
    index.edges = stage("edges", regions.dominance_edges(index.regions.select("period_id", "cut_s", "cut_c"), index.locations, diagonal=diagonal))
    index.grid = stage("grid", grid_index(index.regions, index.index_cfg.gx, index.index_cfg.gy), order=("gx", "gy"))


def coarse_index(index: RuleIndex, spec: PeriodSpec, regions_too: bool = False) -> RuleIndex:
    """The index of coarser periods, made on request from the rules of the basic ones and kept: period_id counts the spec's ranges from 1.

    Rules, locations and periods, and with ``regions_too`` regions, links and grid; the history stays that of the basic periods.
    """
    held = index.coarser.get(spec.ranges)
    if held is None:
        resolve_spec(spec, index.periods)
        merged = rollup(index.rules, index.periods, spec)
        number = F.create_map(*(F.lit(x) for at, (label, _, _) in enumerate(spec.ranges, 1) for x in (label, at)))
        found = merged.select(number[F.col("label")].alias("period_id"), "rule_key", "antecedent", "consequent", "z_cnt", "x_cnt", "n", "support", "confidence")
        found = written(by_period(found, "support", "confidence"), "coarse-rules", "period_id")
        sizes = index.periods.join(F.broadcast(spec_numbers(index, spec)), "period_id").groupBy(F.col("number").alias("period_id")).agg(F.sum("n_txn").alias("n_txn"))
        points = written(by_period(regions.locations(found)), "coarse-locations", "period_id")
        held = index.coarser[spec.ranges] = RuleIndex(index.cfg, written(sizes, "coarse-periods"), index.itemsets, found, points, index.index_cfg, index.archive_cfg)
    if regions_too and held.regions is None:
        _with_regions(held, lambda name, df, order=(): written(by_period(df, *order), f"coarse-{name}", "period_id"))
    return held


def spec_numbers(index: RuleIndex, spec: PeriodSpec) -> DataFrame:
    """number (of the range, from 1), period_id; one row for each basic period of each range."""
    rows = [(at, p) for at, (_, low, high) in enumerate(spec.ranges, 1) for p in range(low, high + 1)]
    return index.rules.sparkSession.createDataFrame(rows, "number int, period_id int")


def grid_index(region_table: DataFrame, gx: int, gy: int) -> DataFrame:
    """period_id, gx, gy, cut_s, cut_c: the equal-sized cells that each region's box touches."""
    cell = lambda v, n: F.least(F.floor(v * n), F.lit(n - 1)).cast("int")
    low_s, low_c = F.array_min(F.transform("lowers", lambda k: k["s"])), F.array_min(F.transform("lowers", lambda k: k["c"]))
    across = region_table.select("period_id", "cut_s", "cut_c", F.sequence(cell(low_s, gx), cell(F.col("cut_s"), gx)).alias("xs"), F.sequence(cell(low_c, gy), cell(F.col("cut_c"), gy)).alias("ys"))
    return across.withColumn("gx", F.explode("xs")).withColumn("gy", F.explode("ys")).select("period_id", "gx", "gy", "cut_s", "cut_c")


def item_shards(rules: DataFrame) -> DataFrame:
    """period_id, cut_s, cut_c, item, side, rule_key: which rules of a region hold an item, and where."""
    sides = F.concat(F.transform("antecedent", lambda i: F.struct(i.alias("item"), F.lit("antecedent").alias("side"))), F.transform("consequent", lambda i: F.struct(i.alias("item"), F.lit("consequent").alias("side"))))
    return rules.select("period_id", F.col("support").alias("cut_s"), F.col("confidence").alias("cut_c"), F.explode(sides).alias("e"), "rule_key").select(
        "period_id", "cut_s", "cut_c", "e.item", "e.side", "rule_key"
    )


def search_region(index: RuleIndex, s: float, c: float, periods: list[int] | None = None, via: str = "locations") -> DataFrame:
    """period_id, cut_s, cut_c: the region of thresholds (s, c) in each period; no row where nothing qualifies.

    The least cut above (s, c) has the least support and the least confidence among the points above it.  ``via='grid'``
    looks into one grid cell instead.
    """
    index.check(s, c)
    wanted = (lambda df: df.where(F.col("period_id").isin(periods))) if periods else (lambda df: df)
    if via == "grid":
        n, m = index.index_cfg.gx, index.index_cfg.gy
        x, y = min(int(s * n), n - 1), min(int(c * m), m - 1)
        cell = wanted(index.grid).where((F.col("gx") == x) & (F.col("gy") == y) & (F.col("cut_s") >= F.lit(float(s))) & (F.col("cut_c") >= F.lit(float(c))))
        return cell.groupBy("period_id").agg(F.min("cut_s").alias("cut_s"), F.min("cut_c").alias("cut_c"))
    above = wanted(index.locations).where((F.col("support") >= F.lit(float(s))) & (F.col("confidence") >= F.lit(float(c))))
    return above.groupBy("period_id").agg(F.min("support").alias("cut_s"), F.min("confidence").alias("cut_c"))


def _from_region(index: RuleIndex, s: float, c: float, periods: list[int] | None, via: str) -> tuple[DataFrame, DataFrame]:
    """The regions of some periods that can answer, and the one of (s, c) in each: at most one row a period."""
    if index.regions is None:
        raise ValueError("the index holds no regions; build it with materialised cuts")
    start = search_region(index, s, c, periods, via=via).select(F.col("period_id").alias("_p"), F.col("cut_s").alias("_s"), F.col("cut_c").alias("_c"))
    held = index.regions.where(F.col("period_id").isin(periods)) if periods else index.regions
    return held.where((F.col("cut_s") >= F.lit(float(s))) & (F.col("cut_c") >= F.lit(float(c)))), start


def dominated_regions(index: RuleIndex, s: float, c: float, periods: list[int] | None = None, via: str = "range") -> DataFrame:
    """period_id, cut_s, cut_c, n_own of the region of (s, c) and of all that it dominates, in each period.

    ``range`` starts from the region's cut and takes all that is not below it; ``graph`` walks the links, a period in a
    task, which holds the period's links and visits each once.
    """
    held, start = _from_region(index, s, c, periods, "grid" if index.grid is not None else "locations")
    if via == "range":
        near = (F.col("period_id") == F.col("_p")) & (F.col("cut_s") >= F.col("_s")) & (F.col("cut_c") >= F.col("_c"))
        return held.join(F.broadcast(start), near).select("period_id", "cut_s", "cut_c", "n_own")
    links = index.edges.where(F.col("period_id").isin(periods)) if periods else index.edges
    rows = links.select("period_id", "src_s", "src_c", "dst_s", "dst_c").unionByName(
        start.select(F.col("_p").alias("period_id"), F.lit(None).cast("double").alias("src_s"), F.lit(None).cast("double").alias("src_c"), F.col("_s").alias("dst_s"), F.col("_c").alias("dst_c"))
    )

    def walk(pdf):
        import pandas as pd

        at_start = pdf["src_s"].isna()
        leads: dict[tuple, list[tuple]] = {}
        for a, b, x, y in pdf.loc[~at_start, ["src_s", "src_c", "dst_s", "dst_c"]].itertuples(index=False):
            leads.setdefault((a, b), []).append((x, y))
        front = list(pdf.loc[at_start, ["dst_s", "dst_c"]].itertuples(index=False, name=None))
        seen = set(front)
        while front:
            front = [x for x in {x for u in front for x in leads.get(u, ())} if x not in seen]
            seen.update(front)
        return pd.DataFrame([(pdf["period_id"].iloc[0], *x) for x in seen], columns=["period_id", "cut_s", "cut_c"])

    found = rows.groupBy("period_id").applyInPandas(walk, "period_id int, cut_s double, cut_c double")
    return found.join(held.select("period_id", "cut_s", "cut_c", "n_own"), ["period_id", "cut_s", "cut_c"])


def dominated(index: RuleIndex, period: int, s: float, c: float, via: str = "range") -> DataFrame:
    """cut_s, cut_c of one period's region of (s, c) and of all that it dominates."""
    return dominated_regions(index, s, c, [period], via).select("cut_s", "cut_c")


def rules_of_regions(index: RuleIndex, cuts: DataFrame, periods: list[int] | None = None) -> DataFrame:
    """The rules that sit in the given regions (period_id, cut_s, cut_c): each rule is held by one region only."""
    own = index.rules.where(F.col("period_id").isin(periods)) if periods else index.rules
    key = cuts.select(F.col("period_id").alias("_p"), F.col("cut_s").alias("_s"), F.col("cut_c").alias("_c"))
    return own.join(key, (own["period_id"] == F.col("_p")) & (own["support"] == F.col("_s")) & (own["confidence"] == F.col("_c")), "left_semi")


def answers(index: RuleIndex, s: float, c: float, periods: list[int] | None = None, via: str = "range") -> DataFrame:
    """The rules of the region of (s, c) and of those it dominates, in each period: found through the index alone."""
    reached = dominated_regions(index, s, c, periods, via).where("n_own > 0")
    meets = (F.col("support") >= F.lit(float(s))) & (F.col("confidence") >= F.lit(float(c)))  # implied; prunes row groups
    return rules_of_regions(index, reached, periods).where(meets)


def answer(index: RuleIndex, period: int, s: float, c: float, via: str = "range") -> DataFrame:
    """rule_key, support, confidence of one period's answer."""
    return answers(index, s, c, [period], via).select("rule_key", "support", "confidence")


def merged_shards(index: RuleIndex, s: float, c: float, present: list[str], absent: list[str], periods: list[int] | None = None, side: str = "any") -> DataFrame:
    """period_id, rule_key of the answer to (s, c) that holds all of ``present`` and none of ``absent``: the item shards of
    the region and of those it dominates are merged while these are collected, and no other rule is read."""
    if not present:
        raise ValueError("shards are entered by an item")
    held, start = _from_region(index, s, c, periods, "grid" if index.grid is not None else "locations")
    shards = index.shards if index.shards is not None else item_shards(index.rules)
    shards = shards.where(F.col("period_id").isin(periods)) if periods else shards
    shards = shards.where(F.col("item").isin([*present, *absent]) & (F.col("cut_s") >= F.lit(float(s))) & (F.col("cut_c") >= F.lit(float(c))))
    shards = shards if side == "any" else shards.where(F.col("side") == side)
    inside = (F.col("period_id") == F.col("_p")) & (F.col("cut_s") >= F.col("_s")) & (F.col("cut_c") >= F.col("_c"))
    lists = shards.join(F.broadcast(start), inside).groupBy("period_id", "rule_key").agg(F.collect_set("item").alias("items"))
    has = F.size(F.array_intersect("items", F.array(*(F.lit(i) for i in present)))) == len(set(present))
    none = ~F.arrays_overlap("items", F.array(*(F.lit(i) for i in absent))) if absent else F.lit(True)
    return lists.where(has & none).select("period_id", "rule_key")


def save(index: RuleIndex, path: str) -> None:
    """All tables of the index as Parquet below a path, those by period partitioned so."""
    for name in ("periods", "itemsets", "rules", "locations", "archive", "regions", "edges", "grid", "shards"):
        df = getattr(index, name)
        if df is not None:
            writer = df.write.mode("overwrite")
            (writer if name in ("periods", "archive") else writer.partitionBy("period_id")).parquet(f"{path}/{name}")


def load(spark, path: str, cfg: MiningConfig, index_cfg: IndexConfig | None = None) -> RuleIndex:
    """A saved index; tables that were not saved stay unset."""

    def table(name: str) -> DataFrame | None:
        try:
            return spark.read.parquet(f"{path}/{name}")
        except Exception as e:
            if "PATH_NOT_FOUND" in str(e):
                return None
            raise

    names = ("archive", "regions", "edges", "grid", "shards")
    return RuleIndex(cfg, *(table(n) for n in ("periods", "itemsets", "rules", "locations")), index_cfg=index_cfg or IndexConfig(), **{n: table(n) for n in names})


def index_of_items(index: RuleIndex) -> DataFrame:
    """The item shards, built if the index has none."""
    return index.shards if index.shards is not None else item_shards(index.rules)
