"""Every method, variant, baseline, measure and workload as a named query, with SQL where SQL says the same."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from functools import wraps

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import MiningConfig, Thresholds
from ..functions.interest import with_interest
from ..operators import archive, baselines, explore, measures, mining, regions, rollup, timeline
from ..operators import rules as ruleset
from ..operators.index import answer, answers, coarse_index, dominated, dominated_regions, index_of_items, merged_shards, search_region
from ..operators.timeline import PeriodSpec
from . import oracles as o
from .workloads import WORKLOADS, built_anew, index_of, once, static_index_of, transactions

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}

#: Queries that read a few kB of stored tables only: each builds these from the given tables itself, whatever the session holds.
FROM_TABLES = {
    "cuts_w5",
    "dominated_graph",
    "dominated_range",
    "edges_w5",
    "find_regions_single",
    "granularity_quarters",
    "grid_w5",
    "locations_w5",
    "max_rules",
    "mine_items_shards",
    "period_sizes_w1",
    "period_sizes_w6",
}


def query(name: str, sql: str | None = None):
    def alone(f):
        @wraps(f)
        def run(spark: SparkSession, d: str) -> DataFrame:
            with built_anew():
                return f(spark, d)

        return run

    def add(f):
        QUERIES[name] = alone(f) if name in FROM_TABLES else f
        if sql:
            SQL[name] = sql
        return f

    return add


def text(column: str | Column) -> Column:
    return F.array_join(column, "|")


def _pre(name: str, max_len: int | None = None) -> str:
    w = WORKLOADS[name]
    return "WITH " + o.rules(name, w.theta, w.lam, max_len or w.max_len)


# ---------------------------------------------------------------- periods and mining


def _period_sizes(name: str):
    @query(f"period_sizes_{name}", f"WITH {o.BASKETS[name]} SELECT period_id, count(DISTINCT txn) AS n_txn FROM b GROUP BY period_id")
    def run(spark: SparkSession, d: str) -> DataFrame:
        return transactions(spark, d, name)[1].select("period_id", "n_txn")


for _name in ("w1", "w2", "w5", "w6", "w7", "w9"):
    _period_sizes(_name)


def _itemsets(name: str, miner: str, max_len: int):
    w = WORKLOADS[name]
    key = f"itemsets_{name}" + ("" if miner == "levelwise" else f"_{miner}")

    @query(key, f"WITH {o.sets(name, w.theta, max_len)} SELECT period_id, array_to_string(items, '|') AS itemset, CAST(len(items) AS INTEGER) AS k, cnt FROM sets")
    def run(spark: SparkSession, d: str) -> DataFrame:
        txn, periods = transactions(spark, d, name)
        found = mining.frequent_itemsets(txn, periods, MiningConfig(Thresholds(w.theta, w.lam), max_len, miner))
        return found.select("period_id", text("itemset").alias("itemset"), "k", "cnt")


for _name, _miner in (("w1", "levelwise"), ("w1", "fpgrowth"), ("w2", "levelwise"), ("w3", "levelwise"), ("w5", "levelwise"), ("w5", "fpgrowth"), ("w5", "fpgrowth_each"), ("w5", "grouped"), ("w6", "levelwise"), ("w7", "levelwise")):
    _itemsets(_name, _miner, WORKLOADS[_name].max_len)

_RULE_COLUMNS = "period_id, rule_key, z_cnt, x_cnt, n, support, confidence"


def _rules(name: str):
    @query(f"rules_{name}", f"{_pre(name)} SELECT {_RULE_COLUMNS} FROM rules")
    def run(spark: SparkSession, d: str) -> DataFrame:
        return index_of(spark, d, name, "rules").rules.select(*_RULE_COLUMNS.split(", "))


for _name in ("w1", "w2", "w3", "w5", "w6", "w7"):
    _rules(_name)


@query("rules_single_consequent", f"{_pre('w5')} SELECT {_RULE_COLUMNS} FROM rules WHERE len(consequent) = 1")
def _single(spark, d):
    ix = index_of(spark, d, "w5", "rules")
    return ruleset.derive_rules(ix.itemsets, ix.periods, 0.1, "single").select(*_RULE_COLUMNS.split(", "))


@query("rules_multi_consequent", f"{_pre('w7')} SELECT period_id, rule_key, confidence FROM rules WHERE len(consequent) > 1")
def _multi(spark, d):
    return index_of(spark, d, "w7", "rules").rules.where(F.size("consequent") > 1).select("period_id", "rule_key", "confidence")


@query("rules_w1_replicated", f"WITH {o.rules('w1', 0.01, 0.1, 3)} SELECT period_id, rule_key, support, confidence FROM rules")
def _replicated(spark, d):
    """Every basket a hundred times: supports and confidences stay."""
    return index_of(spark, d, "w1c", "rules").rules.select("period_id", "rule_key", "support", "confidence")


@query("measure_rule_raw", f"WITH {o.BASKETS['w5']}, t AS (SELECT txn, bool_or(item = 'click') AS x, bool_or(item = 'view') AS y FROM b WHERE period_id BETWEEN 2 AND 4 GROUP BY txn) SELECT count(*) FILTER (x AND y) AS z_cnt, count(*) FILTER (x) AS x_cnt, count(*) AS n, CAST(count(*) FILTER (x AND y) AS DOUBLE) / count(*) AS support, CAST(count(*) FILTER (x AND y) AS DOUBLE) / count(*) FILTER (x) AS confidence FROM t")
def _measure(spark, d):
    """Support and confidence of one rule over an interval, straight from the transactions."""
    return timeline.measure_rule(transactions(spark, d, "w5")[0], ["click"], ["view"], 2, 4)


@query("granularity_quarters", f"WITH {o.BASKETS['w6']} SELECT DISTINCT period_id, CAST((period_id - 1) // 3 + 1 AS INTEGER) AS coarse_id FROM b")
def _granularity(spark, d):
    return timeline.granularity(transactions(spark, d, "w6")[1], 3)


@query("max_rules", f"WITH {o.BASKETS['w1']} SELECT n, count(*) AS baskets, CAST(pow(3, n) - pow(2, n + 1) + 1 AS BIGINT) AS exact, CAST(pow(3, n) - pow(2, n) + 1 AS BIGINT) AS printed FROM (SELECT txn, count(*) AS n FROM b GROUP BY txn) GROUP BY n")
def _max_rules(spark, d):
    """How many baskets hold n items, and the most rules that these allow."""
    sizes = transactions(spark, d, "w1")[0].groupBy(F.size("items").cast("long").alias("n")).agg(F.count("*").alias("baskets"))
    return sizes.select("n", "baskets", ruleset.max_rules(F.col("n")).cast("long").alias("exact"), ruleset.max_rules(F.col("n"), "printed").cast("long").alias("printed"))


# ---------------------------------------------------------------- rule space


def _space(name: str):
    pre = f"{_pre(name)}, {o.LOCATIONS}"

    @query(f"locations_{name}", f"{pre} SELECT * FROM loc")
    def locations(spark, d):
        return index_of(spark, d, name).locations

    @query(f"cuts_{name}", f"{pre}, {o.CUTS} SELECT * FROM cut")
    def cuts(spark, d):
        return index_of(spark, d, name).regions.select("period_id", "cut_s", "cut_c")


for _name in ("w1", "w5", "w6"):
    _space(_name)

_W5 = f"{_pre('w5')}, {o.LOCATIONS}, {o.CUTS}"


@query("corners_w5", f"{_W5}, {o.CORNERS} SELECT period_id, cut_s, cut_c, s, c FROM corner")
def _corners(spark, d):
    return index_of(spark, d, "w5").regions.select("period_id", "cut_s", "cut_c", F.explode("lowers").alias("k")).select("period_id", "cut_s", "cut_c", "k.s", "k.c")


@query("region_rules_w5", f"{_W5} SELECT cut.period_id, cut_s, cut_c, rule_key FROM cut LEFT JOIN rules ON rules.period_id = cut.period_id AND support = cut_s AND confidence = cut_c")
def _region_rules(spark, d):
    ix = index_of(spark, d, "w5")
    return regions.region_rules(ix.rules, ix.regions.select("period_id", "cut_s", "cut_c"))


_EDGES = f"""{_W5}, n AS (
  SELECT u.period_id, u.cut_s, u.cut_c,
    min(v.cut_s) FILTER (v.cut_s > u.cut_s) AS ss, min(v.cut_c) FILTER (v.cut_s > u.cut_s) AS sc,
    min(v.cut_s) FILTER (v.cut_c > u.cut_c) AS cs, min(v.cut_c) FILTER (v.cut_c > u.cut_c) AS cc
  FROM cut u JOIN cut v ON u.period_id = v.period_id AND v.cut_s >= u.cut_s AND v.cut_c >= u.cut_c GROUP BY ALL
), e AS (
  SELECT period_id, cut_s AS src_s, cut_c AS src_c, ss AS dst_s, sc AS dst_c, 's' AS axis, cs AS other_s, cc AS other_c FROM n WHERE ss IS NOT NULL
  UNION ALL SELECT period_id, cut_s, cut_c, cs, cc, 'c', ss, sc FROM n WHERE cs IS NOT NULL AND NOT coalesce(ss = cs AND sc = cc, false)
)
SELECT period_id, src_s, src_c, dst_s, dst_c, axis FROM e"""


@query("edges_w5", f"{_EDGES} WHERE NOT coalesce(other_s <= dst_s AND other_c <= dst_c AND NOT (other_s = dst_s AND other_c = dst_c), false)")
def _edges(spark, d):
    return index_of(spark, d, "w5").edges.select("period_id", "src_s", "src_c", "dst_s", "dst_c", "axis")


@query("cuts_three_parameters", f"{_pre('w5')}, y AS (SELECT r.*, CAST(z_cnt AS DOUBLE) * r.n / (CAST(x_cnt AS DOUBLE) * s.cnt) AS lift FROM rules r JOIN sets s ON s.period_id = r.period_id AND s.items = r.consequent WHERE r.period_id = 5), q AS (SELECT DISTINCT period_id, support, confidence, lift FROM y), q2 AS (SELECT DISTINCT a.period_id, least(a.support, b.support) AS support, least(a.confidence, b.confidence) AS confidence, least(a.lift, b.lift) AS lift FROM q a JOIN q b ON a.period_id = b.period_id) SELECT DISTINCT a.period_id, least(a.support, b.support) AS support, least(a.confidence, b.confidence) AS confidence, round(least(a.lift, b.lift), 9) AS lift FROM q2 a JOIN q b ON a.period_id = b.period_id")
def _cuts_nd(spark, d):
    """Regions over three parameters: support, confidence and lift, in the newest period."""
    ix = index_of(spark, d, "w5", "rules")
    lift = F.col("z_cnt").cast("double") * F.col("n") / (F.col("x_cnt").cast("double") * F.col("y_cnt"))
    newest = ix.rules.where("period_id = 5").join(ix.itemsets.select("period_id", F.col("itemset").alias("consequent"), F.col("cnt").alias("y_cnt")), ["period_id", "consequent"])
    found = regions.cuts_nd(newest.withColumn("lift", lift), ["support", "confidence", "lift"])
    return found.select("period_id", "support", "confidence", F.round("lift", 9).alias("lift")).distinct()


@query("grid_w5", f"{_W5}, {o.CORNERS}, lows AS (SELECT period_id, cut_s, cut_c, min(s) AS s, min(c) AS c FROM corner GROUP BY ALL) SELECT period_id, CAST(x AS INTEGER) AS gx, CAST(y AS INTEGER) AS gy, cut_s, cut_c FROM lows, unnest(range(CAST(least(floor(s * 16), 15) AS BIGINT), CAST(least(floor(cut_s * 16), 15) AS BIGINT) + 1)) AS a(x), unnest(range(CAST(least(floor(c * 16), 15) AS BIGINT), CAST(least(floor(cut_c * 16), 15) AS BIGINT) + 1)) AS q(y)")
def _grid(spark, d):
    return index_of(spark, d, "w5").grid.select("period_id", "gx", "gy", "cut_s", "cut_c")


@query("shards_w5", f"{_pre('w5')} SELECT period_id, support AS cut_s, confidence AS cut_c, unnest(antecedent) AS item, 'antecedent' AS side, rule_key FROM rules UNION ALL SELECT period_id, support, confidence, unnest(consequent), 'consequent', rule_key FROM rules")
def _shards(spark, d):
    return index_of_items(index_of(spark, d, "w5", "rules"))


# ---------------------------------------------------------------- lookups and answers

_AT = "support >= CAST(0.1 AS DOUBLE) AND confidence >= CAST(0.3 AS DOUBLE)"
_SEARCH = f"{_pre('w6')}, {o.LOCATIONS} SELECT period_id, min(support) AS cut_s, min(confidence) AS cut_c FROM loc WHERE {_AT} GROUP BY period_id"


@query("search_region", _SEARCH)
def _search(spark, d):
    return search_region(index_of(spark, d, "w6"), 0.1, 0.3)


@query("search_region_grid", _SEARCH)
def _search_grid(spark, d):
    return search_region(index_of(spark, d, "w6"), 0.1, 0.3, via="grid")


_LOW = "CAST(0.02 AS DOUBLE)", "CAST(0.2 AS DOUBLE)"
for _via in ("range", "graph"):

    @query(f"dominated_{_via}", f"{_W5} SELECT cut_s, cut_c FROM cut WHERE period_id = 5 AND cut_s >= {_LOW[0]} AND cut_c >= {_LOW[1]}")
    def _dominated(spark, d, via=_via):
        return dominated(index_of(spark, d, "w5"), 5, 0.02, 0.2, via)

    @query(f"answers_{_via}", f"{_pre('w5')} SELECT period_id, rule_key FROM rules WHERE support >= {_LOW[0]} AND confidence >= {_LOW[1]}")
    def _answers(spark, d, via=_via):
        """Every period's answer, from the region and those that it dominates."""
        return answers(index_of(spark, d, "w5"), 0.02, 0.2, via=via).select("period_id", "rule_key")


@query("answer_of_region", f"{_pre('w5')} SELECT rule_key, support, confidence FROM rules WHERE period_id = 5 AND support >= {_LOW[0]} AND confidence >= {_LOW[1]}")
def _answer(spark, d):
    return answer(index_of(spark, d, "w5"), 5, 0.02, 0.2)


@query("response_split", f"{_W5}, r AS (SELECT period_id, min(support) AS s, min(confidence) AS c FROM loc WHERE period_id = 5 AND support >= {_LOW[0]} AND confidence >= {_LOW[1]} GROUP BY period_id) SELECT 'search' AS step, count(*) AS found FROM r UNION ALL SELECT 'collect', count(*) FROM cut JOIN r USING (period_id) WHERE cut_s >= s AND cut_c >= c UNION ALL SELECT 'fetch', count(*) FROM rules JOIN r USING (period_id) WHERE support >= s AND confidence >= c")
def _split(spark, d):
    """C4: what each step of a lookup finds (``plans/costs.py`` times the steps)."""
    ix = index_of(spark, d, "w5")
    steps = (("search", search_region(ix, 0.02, 0.2, [5], "grid")), ("collect", dominated_regions(ix, 0.02, 0.2, [5])), ("fetch", answers(ix, 0.02, 0.2, [5])))
    out = None
    for name, rows in steps:
        one = rows.agg(F.count("*").alias("found")).select(F.lit(name).alias("step"), "found")
        out = one if out is None else out.unionByName(one)
    return out


S1, C1 = 0.015, 0.12
_SPEC = PeriodSpec.each(7, 10)
_OK = f"support >= CAST({S1} AS DOUBLE) AND confidence >= CAST({C1} AS DOUBLE)"
_KEYS = {
    "exact": f"SELECT rule_key FROM rules WHERE period_id BETWEEN 7 AND 10 AND {_OK} GROUP BY rule_key HAVING count(*) = 4",
    "single": f"SELECT rule_key FROM rules WHERE period_id = 10 AND {_OK}",
    "fuzzy": f"SELECT DISTINCT rule_key FROM rules WHERE period_id BETWEEN 7 AND 10 AND {_OK}",
    "only_one": f"SELECT rule_key FROM rules WHERE period_id BETWEEN 7 AND 10 AND {_OK} GROUP BY rule_key HAVING count(*) = 1",
}


def _q1(df: DataFrame) -> DataFrame:
    return df.select("rule_key", "label", "support", "confidence", "valid", "coverage", "stability", F.round("sd_support", 9).alias("sd_support"), F.round("sd_confidence", 9).alias("sd_confidence"))


def _mine(mode: str):
    sql = f"{_pre('w1')}, {o.measured(S1, C1, 7, 10, _KEYS[mode])}"

    @query(f"mine_{mode}", sql)
    def run(spark, d):
        return _q1(explore.mine_rules(index_of(spark, d, "w1"), S1, C1, _SPEC, mode))

    @query(f"mine_{mode}_index", sql)
    def run_index(spark, d):
        """Through grid, regions and history instead of the rule table."""
        return _q1(explore.mine_rules(index_of(spark, d, "w1"), S1, C1, _SPEC, mode, via="index"))

    if mode == "single":

        @query("mine_single_archive", sql)
        def run_archive(spark, d):
            return _q1(explore.mine_rules(index_of(spark, d, "w1"), S1, C1, _SPEC, mode, via="archive"))

        @query("baseline_scratch", sql)
        def run_scratch(spark, d):
            txn, periods = transactions(spark, d, "w1")
            return _q1(baselines.scratch_query(txn, periods, S1, C1, _SPEC, "10", 3, WORKLOADS["w1"].mining.thresholds))

        @query("baseline_itemset", sql)
        def run_itemset(spark, d):
            ix = index_of(spark, d, "w1", "rules")
            return _q1(baselines.itemset_query(ix.itemsets, ix.periods, S1, C1, _SPEC, "10", ix.cfg.thresholds))

        @query("baseline_static", sql)
        def run_static(spark, d):
            txn, _ = transactions(spark, d, "w1")
            ix = static_index_of(spark, d, "w1", 10)
            return _q1(baselines.static_query(ix, 10, txn, S1, C1, _SPEC))


for _mode in _KEYS:
    _mine(_mode)


@query("mine_fuzzy_two", f"{_pre('w1')} SELECT rule_key FROM rules WHERE period_id BETWEEN 7 AND 10 AND {_OK} GROUP BY rule_key HAVING count(*) >= 2")
def _fuzzy_two(spark, d):
    return explore.matching_rules(index_of(spark, d, "w1"), S1, C1, _SPEC, "fuzzy", at_least=2)


_A, _B = (0.01, 0.14), (0.0175, 0.1)


def _meets(setting: tuple[float, float]) -> str:
    return f"(support >= CAST({setting[0]} AS DOUBLE) AND confidence >= CAST({setting[1]} AS DOUBLE))"


def _compare(mode: str):
    hit = {"exact": "count(*) FILTER ({0}) = 4", "single": "bool_or({0} AND period_id = 10)", "fuzzy": "count(*) FILTER ({0}) >= 1", "only_one": "count(*) FILTER ({0}) = 1"}[mode]
    a, b = hit.format(_meets(_A)), hit.format(_meets(_B))
    sql = f"""{_pre('w1')}, s AS (
  SELECT rule_key, {a} AS a, {b} AS b FROM rules WHERE period_id BETWEEN 7 AND 10 GROUP BY rule_key
)
SELECT rule_key, CAST(period_id AS VARCHAR) AS label, CASE WHEN a THEN 'only_first' ELSE 'only_second' END AS side, support, confidence
FROM rules JOIN s USING (rule_key) WHERE period_id BETWEEN 7 AND 10 AND a <> b"""

    @query(f"compare_{mode}", sql)
    def run(spark, d):
        return explore.compare_settings(index_of(spark, d, "w1"), _A, _B, _SPEC, mode)

    @query(f"compare_{mode}_index", sql)
    def run_index(spark, d):
        return explore.compare_settings(index_of(spark, d, "w1"), _A, _B, _SPEC, mode, via="index")

    if mode == "exact":

        @query("baseline_scratch_compare", sql)
        def run_scratch(spark, d):
            txn, periods = transactions(spark, d, "w1")
            return baselines.scratch_compare(txn, periods, _A, _B, _SPEC, 3)

        @query("baseline_itemset_compare", sql)
        def run_itemset(spark, d):
            ix = index_of(spark, d, "w1", "rules")
            return baselines.itemset_compare(ix.itemsets, ix.periods, _A, _B, _SPEC)


for _mode in _KEYS:
    _compare(_mode)


def _diff_side(name: str, one: tuple, two: tuple) -> str:
    only = f"({_meets(one)} AND NOT {_meets(two)})"
    return f"SELECT rule_key, CAST(period_id AS VARCHAR) AS label, '{name}' AS side, support, confidence FROM rules WHERE period_id BETWEEN 7 AND 10 AND {only} AND rule_key IN (SELECT rule_key FROM rules WHERE period_id BETWEEN 7 AND 10 AND {only} GROUP BY rule_key HAVING count(*) >= 1)"


@query("compare_diff_first", f"{_pre('w1')} {_diff_side('only_first', _A, _B)} UNION ALL {_diff_side('only_second', _B, _A)}")
def _diff_first(spark, d):
    return explore.compare_settings(index_of(spark, d, "w1"), _A, _B, _SPEC, "fuzzy", order="diff_first")


_MONTHS = PeriodSpec.each(41, 70)


def _found(workload: str, at: str, among: str, label: str = "CAST(period_id AS VARCHAR)", pre: str | None = None) -> str:
    """SQL of Q3 up to a table found(label, cut_s, cut_c, lowers, n_own, n_answer)."""
    pre = pre or f"{_pre(workload)}, {o.LOCATIONS.replace('FROM rules', f'FROM rules WHERE {among}')}"
    return f"""{pre}, spot AS (SELECT period_id, min(support) AS cut_s, min(confidence) AS cut_c, CAST(sum(n_rules) AS BIGINT) AS n_answer FROM loc WHERE {at} GROUP BY period_id),
{o.CORNERS.replace('FROM cut', 'FROM spot')}, low AS (
  SELECT period_id, cut_s, cut_c, string_agg(printf('%.9f', s) || ':' || printf('%.9f', c), '|' ORDER BY s, c) AS lowers FROM corner GROUP BY ALL
), found AS (
  SELECT {label} AS label, spot.cut_s, spot.cut_c, low.lowers, coalesce(loc.n_rules, 0) AS n_own, n_answer
  FROM spot JOIN low USING (period_id, cut_s, cut_c) LEFT JOIN loc ON loc.period_id = spot.period_id AND loc.support = spot.cut_s AND loc.confidence = spot.cut_c
)"""


def _shown(found: DataFrame) -> DataFrame:
    return found.withColumn("lowers", F.array_join(F.transform("lowers", lambda k: F.concat(F.format_string("%.9f", k["s"]), F.lit(":"), F.format_string("%.9f", k["c"]))), "|"))


_FIND = _found("w6", _AT, "period_id BETWEEN 41 AND 70").replace("cut.", "spot.")


def _find(mode: str, where: str):
    @query(f"find_regions_{mode}", f"{_FIND} SELECT * FROM found{where}")
    def run(spark, d):
        return _shown(explore.find_regions(index_of(spark, d, "w6"), 0.1, 0.3, _MONTHS, mode))


_find("fuzzy", "")
_find("single", " WHERE label = '70'")
_find("exact", " QUALIFY count(*) OVER () = 30")

#: Settings of which some have a region in one only of three months, at any size of the tables.
_RARE = (0.22, 0.24, 0.25, 0.255, 0.26, 0.27, 0.28, 0.29, 0.3, 0.32, 0.36, 0.4, 0.44, 0.48)


@query("find_regions_only_one", f"{_pre('w6')}, t(s) AS (VALUES {', '.join(f'(CAST({x} AS DOUBLE))' for x in _RARE)}), g AS (SELECT s, period_id, min(support) AS cut_s, min(confidence) AS cut_c, count(*) AS n_answer FROM rules JOIN t ON support >= s AND confidence >= CAST(0.3 AS DOUBLE) WHERE period_id BETWEEN 41 AND 43 GROUP BY ALL) SELECT s AS at_least, CAST(period_id AS VARCHAR) AS label, cut_s, cut_c, n_answer FROM g QUALIFY count(*) OVER (PARTITION BY s) = 1")
def _find_only_one(spark, d):
    """Settings that have a region in one of three months only."""
    out = None
    for s in _RARE:
        one = explore.find_regions(index_of(spark, d, "w6"), s, 0.3, PeriodSpec.each(41, 43), "only_one").select(F.lit(s).alias("at_least"), "label", "cut_s", "cut_c", "n_answer")
        out = one if out is None else out.unionByName(one)
    return out


@query("find_regions_implicit", f"{_FIND} SELECT * FROM found")
def _find_implicit(spark, d):
    """The same where cuts are not stored but found from the locations on request."""
    ix = replace(index_of(spark, d, "w6", "rules"), regions=None)
    return _shown(explore.find_regions(ix, 0.1, 0.3, _MONTHS, "fuzzy"))


@query("mining_preview")
def _preview(spark, d):
    """A look at half of the transactions with a lowered threshold."""
    txn, periods = transactions(spark, d, "w1")
    return mining.preview(txn, periods, 0.01, 2, 0.5).select("period_id", text("itemset").alias("itemset"), "cnt")


_RECOMMEND = """{pre}, {corners}, spot AS (
  SELECT period_id, min(support) AS cut_s, min(confidence) AS cut_c, CAST(sum(n_rules) AS BIGINT) AS n_answer FROM loc WHERE {at} GROUP BY period_id
) SELECT cut_s AS tight_s, cut_c AS tight_c, s AS loose_s, c AS loose_c, n_answer FROM spot JOIN corner USING (period_id, cut_s, cut_c)"""


@query("recommend_setting", _RECOMMEND.format(pre=_W5, corners=o.CORNERS, at=f"support >= {_LOW[0]} AND confidence >= {_LOW[1]} AND period_id = 3"))
def _recommend(spark, d):
    return explore.recommend(index_of(spark, d, "w5"), 0.02, 0.2, 3)


_GIVEN = ["click=>view", "view=>click", "error=>signup"]
_GIVEN_SQL = ", ".join(f"'{k}'" for k in _GIVEN)
_OWN = f"{_pre('w5')}, own AS (SELECT rule_key, CAST(period_id AS VARCHAR) AS label, support AS cut_s, confidence AS cut_c FROM rules WHERE rule_key IN ({_GIVEN_SQL}))"


def _regions_of(mode: str, low: int, where: str):
    @query("regions_of_rules" + ("" if mode == "fuzzy" else f"_{mode}"), f"{_OWN} SELECT * FROM own WHERE CAST(label AS INTEGER) >= {low} {where}")
    def run(spark, d):
        return explore.regions_of_rules(index_of(spark, d, "w5"), _GIVEN, PeriodSpec.each(low, 5), mode)


_regions_of("fuzzy", 1, "")
_regions_of("exact", 1, "QUALIFY count(*) OVER (PARTITION BY rule_key) = 5")
_regions_of("single", 1, "AND label = '5'")


@query("regions_of_rules_only_one", f"{_pre('w1')} SELECT rule_key, CAST(period_id AS VARCHAR) AS label, support AS cut_s, confidence AS cut_c FROM rules WHERE period_id BETWEEN 7 AND 10 AND rule_key IN (SELECT rule_key FROM rules WHERE period_id = 10 AND len(antecedent) = 2) QUALIFY count(*) OVER (PARTITION BY rule_key) = 1")
def _regions_of_one(spark, d):
    """Of the newest period's rules with two items before the arrow, those kept in no other of four periods."""
    ix = index_of(spark, d, "w1")
    keys = [r["rule_key"] for r in ix.rules.where((F.col("period_id") == 10) & (F.size("antecedent") == 2)).select("rule_key").collect()]
    return explore.regions_of_rules(ix, keys, _SPEC, "only_one")


@query("covering_region", f"{_OWN} SELECT label, min(cut_s) AS cut_s, min(cut_c) AS cut_c FROM own GROUP BY label HAVING count(*) = {len(_GIVEN)}")
def _covering(spark, d):
    return explore.covering_region(index_of(spark, d, "w5"), _GIVEN, PeriodSpec.each(1, 5))


def _items(side: str):
    has = {"any": "list_concat(antecedent, consequent)", "antecedent": "antecedent", "consequent": "consequent"}[side]

    @query(f"search_items_{side}", f"{_pre('w5')} SELECT period_id, rule_key, support FROM rules WHERE list_contains({has}, 'click') AND NOT list_contains({has}, 'view')")
    def run(spark, d):
        return explore.search_items(index_of(spark, d, "w5", "rules").rules, ["click"], ["view"], side).select("period_id", "rule_key", "support")


for _side in ("any", "antecedent", "consequent"):
    _items(_side)


@query("search_items_shards", f"{_pre('w5')} SELECT period_id, rule_key FROM rules WHERE list_contains(list_concat(antecedent, consequent), 'click') AND NOT list_contains(list_concat(antecedent, consequent), 'view')")
def _item_shards(spark, d):
    return explore.search_shards(index_of(spark, d, "w5", shards=True), ["click"], ["view"])


_CLICKED = f"{_pre('w5')} SELECT rule_key FROM rules WHERE period_id = 5 AND support >= {_LOW[0]} AND confidence >= {_LOW[1]} AND list_contains(list_concat(antecedent, consequent), 'click') AND NOT list_contains(list_concat(antecedent, consequent), 'view')"


@query("mine_items", _CLICKED)
def _mine_items(spark, d):
    """Q5 over the answer of Q1, by the rules' arrays."""
    ix = index_of(spark, d, "w5", shards=True)
    return explore.search_items(answers(ix, 0.02, 0.2, [5]), ["click"], ["view"]).select("rule_key")


@query("mine_items_shards", _CLICKED)
def _mine_items_shards(spark, d):
    """The same by merging the item shards of the regions collected."""
    return explore.mine_items(index_of(spark, d, "w5", shards=True), 0.02, 0.2, PeriodSpec.each(1, 5), ["click"], ["view"])


@query("merged_shards", f"{_pre('w5')} SELECT period_id, rule_key FROM rules WHERE support >= {_LOW[0]} AND confidence >= {_LOW[1]} AND list_contains(antecedent, 'click')")
def _merged_shards(spark, d):
    return merged_shards(index_of(spark, d, "w5", shards=True), 0.02, 0.2, ["click"], [], side="antecedent")


@query("mine_then_search", f"{_pre('w1')} SELECT rule_key FROM rules WHERE period_id = 10 AND {_OK} AND list_contains(antecedent, 'Brand#11')")
def _chained(spark, d):
    """Q5 over the answer of Q1."""
    ix = index_of(spark, d, "w1")
    keys = explore.matching_rules(ix, S1, C1, _SPEC, "single")
    return explore.search_items(ix.rules.where("period_id = 10").join(keys, "rule_key", "left_semi"), ["Brand#11"], side="antecedent").select("rule_key")


# ---------------------------------------------------------------- history



def _as_text(df: DataFrame) -> DataFrame:
    return df.select("rule_key", "bits", F.array_join(F.transform("vals", lambda v: F.format_string("%.9f", v)), ",").alias("vals"))


_GRID = f"{_pre('w1')}, {o.dense('support')}"


@query("archive_encode", f"{_GRID} {o.encoded()}")
def _encode(spark, d):
    return _as_text(index_of(spark, d, "w1").archive.where("param = 'support'"))


@query("archive_encode_counts", f"{_pre('w1')}, {o.dense('z_cnt')} {o.encoded()}")
def _encode_counts(spark, d):
    ix = index_of(spark, d, "w1", "rules")
    return _as_text(archive.encode(ix.rules, ix.periods, "z_cnt"))


@query("archive_encode_segments", f"{_pre('w6')}, grid0 AS (SELECT k.rule_key, k.seg, p.period_id, coalesce(r.support, 0) AS v FROM (SELECT DISTINCT rule_key, (period_id - 1) // 62 AS seg FROM rules) k JOIN p ON (p.period_id - 1) // 62 = k.seg LEFT JOIN rules r ON r.rule_key = k.rule_key AND r.period_id = p.period_id), grid AS (SELECT rule_key || '@' || seg AS rule_key, (period_id - 1) % 62 + 1 AS period_id, v FROM grid0) {o.encoded()}")
def _segments(spark, d):
    """80 months: two segments of a history."""
    held = index_of(spark, d, "w6").archive.where("param = 'support'")
    return _as_text(held.withColumn("rule_key", F.concat_ws("@", "rule_key", F.col("segment_id").cast("string"))))


@query("archive_access", f"{_GRID} SELECT rule_key, v AS value FROM grid WHERE period_id = 4")
def _access(spark, d):
    return archive.access(index_of(spark, d, "w1").archive.where("param = 'support'"), 4).drop("param")


@query("archive_decode", f"{_pre('w6')}, grid AS (SELECT k.rule_key, p.period_id, coalesce(r.support, 0) AS value FROM (SELECT DISTINCT rule_key, (period_id - 1) // 62 AS seg FROM rules) k JOIN p ON (p.period_id - 1) // 62 = k.seg LEFT JOIN rules r ON r.rule_key = k.rule_key AND r.period_id = p.period_id) SELECT * FROM grid")
def _decode(spark, d):
    return archive.decode(index_of(spark, d, "w6").archive.where("param = 'support'"), 80).drop("param")


@query("archive_append", f"{_GRID} {o.encoded()}")
def _append(spark, d):
    """Nine periods, then the tenth appended: the same as all ten at once."""
    ix = index_of(spark, d, "w1", "rules")
    old = archive.encode(ix.rules.where("period_id < 10"), ix.periods.where("period_id < 10"), "support")
    return _as_text(archive.append_period(old, ix.rules.where("period_id = 10"), 10, "support"))


@query("archive_purge", f"{_pre('w1')}, {o.dense('support', 4, 10)}, late AS (SELECT rule_key, period_id - 3 AS place, v FROM grid WHERE rule_key IN (SELECT rule_key FROM rules WHERE period_id > 3)) {o.encoded('late', 'place')}")
def _purge(spark, d):
    return _as_text(archive.purge(index_of(spark, d, "w1").archive.where("param = 'support'"), 3))


@query("archive_merge", f"{_pre('w1')}, {o.dense('z_cnt')}, moved AS (SELECT rule_key, CASE WHEN g.period_id < 4 THEN g.period_id WHEN g.period_id <= 6 THEN 4 ELSE g.period_id - 2 END AS place, sum(g.v) AS z, sum(p.n) AS n FROM grid g JOIN p ON g.period_id = p.period_id GROUP BY ALL), m AS (SELECT rule_key, place, CAST(z AS DOUBLE) / n AS v FROM moved) {o.encoded('m', 'place')}")
def _merge(spark, d):
    """Periods 4 to 6 become one."""
    ix = index_of(spark, d, "w1")
    return _as_text(archive.merge_periods(ix.archive, ix.periods, 4, 6))


_SIZES = "n_of AS (SELECT place, sum(n) AS n FROM p JOIN at_place USING (period_id) GROUP BY place)"


def _regrouped(place: str, value: str, among: str = "") -> str:
    """SQL of an archive over coarser periods of W6, in segments: ``place`` of each period, ``value`` of a rule there (z, x, n)."""
    return f"""{_pre('w6')}, at_place AS (SELECT period_id, CAST({place} AS INTEGER) AS place FROM (SELECT *, max(period_id) OVER () - period_id AS age FROM p)), {_SIZES},
summed AS (SELECT rule_key, place, sum(z_cnt) AS z, sum(x_cnt) AS x FROM rules JOIN at_place USING (period_id) GROUP BY ALL),
held AS (SELECT rule_key, place, CAST({value} AS DOUBLE) AS v FROM summed JOIN n_of USING (place)),
grid AS (SELECT k.rule_key || '@' || k.seg AS rule_key, (n_of.place - 1) % 62 + 1 AS period_id, coalesce(held.v, 0) AS v
  FROM (SELECT DISTINCT rule_key, (place - 1) // 62 AS seg FROM held) k JOIN n_of ON (n_of.place - 1) // 62 = k.seg LEFT JOIN held ON held.rule_key = k.rule_key AND held.place = n_of.place)
{o.encoded()}"""


def _segmented(held: DataFrame) -> DataFrame:
    return _as_text(held.withColumn("rule_key", F.concat_ws("@", "rule_key", F.col("segment_id").cast("string"))))


_MERGED = "CASE WHEN period_id < 66 THEN period_id WHEN period_id <= 70 THEN 66 ELSE period_id - 4 END"


@query("archive_merge_w6", _regrouped(_MERGED, "CAST(z AS DOUBLE) / n"))
def _merge_long(spark, d):
    """Five of 80 months become one: the change lies in the second segment, the first stays as it is."""
    ix = index_of(spark, d, "w6")
    return _segmented(archive.merge_periods(ix.archive, ix.periods, 66, 70))


@query("archive_merge_confidence", _regrouped("CASE WHEN period_id < 3 THEN period_id WHEN period_id <= 7 THEN 3 ELSE period_id - 4 END", "CAST(z AS DOUBLE) / x"))
def _merge_confidence(spark, d):
    """Confidences merge with the supports beside them, through whole counts."""
    ix = index_of(spark, d, "w6")
    return _segmented(archive.merge_periods(ix.archive, ix.periods, 3, 7, "confidence"))


@query("archive_merge_counts", _regrouped(_MERGED, "z"))
def _merge_counts(spark, d):
    ix = index_of(spark, d, "w6", "rules")
    return _segmented(archive.merge_periods(archive.encode(ix.rules, ix.periods, "z_cnt"), ix.periods, 66, 70, "z_cnt"))


@query("archive_tilted", _regrouped("(SELECT max(slot) FROM (SELECT CASE WHEN a < 4 THEN a WHEN a < 28 THEN 4 + (a - 4) // 4 ELSE 10 + (a - 28) // 12 END AS slot FROM (SELECT max(period_id) - min(period_id) AS a FROM p))) - CASE WHEN age < 4 THEN age WHEN age < 28 THEN 4 + (age - 4) // 4 ELSE 10 + (age - 28) // 12 END + 1", "CAST(z AS DOUBLE) / n"))
def _archive_tilted(spark, d):
    """The history itself over a tilted time line: months, then four months, then years."""
    ix = index_of(spark, d, "w6")
    return _segmented(archive.tilt(ix.archive, ix.periods, schedule=[(1, 4), (4, 6), (12, 0)]))


@query("archive_tilted_log", _regrouped("(SELECT max(CAST(floor(ln(a + 1) / ln(2) + 1e-12) AS BIGINT)) FROM (SELECT max(period_id) - min(period_id) AS a FROM p)) - CAST(floor(ln(age + 1) / ln(2) + 1e-12) AS BIGINT) + 1", "CAST(z AS DOUBLE) / x"))
def _archive_tilted_log(spark, d):
    ix = index_of(spark, d, "w6")
    return _segmented(archive.tilt(ix.archive, ix.periods, "confidence", base=2))


@query("archive_purge_w6", f"{_pre('w6')}, held AS (SELECT rule_key, period_id - 9 AS place, support AS v FROM rules WHERE period_id > 9), pl AS (SELECT period_id - 9 AS place FROM p WHERE period_id > 9), grid AS (SELECT k.rule_key || '@' || k.seg AS rule_key, (pl.place - 1) % 62 + 1 AS period_id, coalesce(held.v, 0) AS v FROM (SELECT DISTINCT rule_key, (place - 1) // 62 AS seg FROM held) k JOIN pl ON (pl.place - 1) // 62 = k.seg LEFT JOIN held ON held.rule_key = k.rule_key AND held.place = pl.place) {o.encoded()}")
def _purge_long(spark, d):
    """Nine of 80 months go; what is left is two segments, numbered anew."""
    ix = index_of(spark, d, "w6")
    return _segmented(archive.purge_segments(ix.archive.where("param = 'support'"), 9, 80))


@query("archive_naive", f"{_GRID} SELECT rule_key, string_agg(printf('%.9f', v), ',' ORDER BY period_id) AS vals FROM grid GROUP BY rule_key")
def _naive(spark, d):
    ix = index_of(spark, d, "w1", "rules")
    return archive.naive_archive(ix.rules, ix.periods, "support").select("rule_key", F.array_join(F.transform("vals", lambda v: F.format_string("%.9f", v)), ",").alias("vals"))


def _tilted(name: str, slot: str, **how):
    sql = f"""{_pre('w6')}, g AS (SELECT period_id, n, {slot} AS slot FROM (SELECT *, max(period_id) OVER () - period_id AS age FROM p)),
h AS (SELECT *, max(slot) OVER () - slot + 1 AS coarse_id FROM g), s AS (SELECT coarse_id, sum(n) AS n FROM h GROUP BY coarse_id)
SELECT CAST(h.coarse_id AS INTEGER) AS period_id, rule_key, CAST(sum(z_cnt) AS BIGINT) AS z_cnt, CAST(sum(x_cnt) AS BIGINT) AS x_cnt, CAST(any_value(s.n) AS BIGINT) AS n,
  CAST(sum(z_cnt) AS DOUBLE) / any_value(s.n) AS support, CAST(sum(z_cnt) AS DOUBLE) / sum(x_cnt) AS confidence
FROM rules JOIN h ON rules.period_id = h.period_id JOIN s ON s.coarse_id = h.coarse_id GROUP BY h.coarse_id, rule_key"""

    @query(name, sql)
    def run(spark, d):
        ix = index_of(spark, d, "w6", "rules")
        return archive.merged_rules(ix.rules, ix.periods, archive.tilted_groups(ix.periods, **how))


_tilted("tilted_log", "CAST(floor(ln(age + 1) / ln(2) + 1e-12) AS BIGINT)", base=2)
_tilted("tilted_natural", "CASE WHEN age < 4 THEN age WHEN age < 28 THEN 4 + (age - 4) // 4 ELSE 10 + (age - 28) // 12 END", schedule=[(1, 4), (4, 6), (12, 0)])


# ---------------------------------------------------------------- coarser time

_QUARTERS = PeriodSpec.every(3, 1, 80)
_LABELLED = "c AS (SELECT period_id, n, (period_id - 1) // 3 AS q FROM p), l AS (SELECT *, CAST(3 * q + 1 AS VARCHAR) || '-' || CAST(least(3 * q + 3, 80) AS VARCHAR) AS label FROM c), ln AS (SELECT label, sum(n) AS n FROM l GROUP BY label)"
_ROLL = f"""{_pre('w6')}, {_LABELLED}, r AS (
  SELECT l.label, rule_key, CAST(sum(z_cnt) AS BIGINT) AS z_cnt, CAST(sum(x_cnt) AS BIGINT) AS x_cnt, CAST(any_value(ln.n) AS BIGINT) AS n, CAST(sum(rules.n) AS BIGINT) AS n_present
  FROM rules JOIN l ON l.period_id = rules.period_id JOIN ln ON ln.label = l.label GROUP BY l.label, rule_key
), rolled AS (SELECT *, CAST(z_cnt AS DOUBLE) / n AS support, CAST(z_cnt AS DOUBLE) / x_cnt AS confidence FROM r)"""


@query("rollup_quarter", f"{_ROLL} SELECT * FROM rolled")
def _rollup(spark, d):
    ix = index_of(spark, d, "w6", "rules")
    return rollup.rollup(ix.rules, ix.periods, _QUARTERS).drop("antecedent", "consequent")


def _bounds(kind: str, worst: float):
    @query(f"rollup_bounds_{kind}", f"""{_ROLL}, x AS (SELECT *, CAST(n - n_present AS DOUBLE) AS gone, CAST(z_cnt AS DOUBLE) AS z, CAST(x_cnt AS DOUBLE) AS y FROM rolled)
SELECT label, rule_key, round((gone * {worst} + z) / n, 9) AS support_high, round((gone * 0.1 + z) / (gone + y), 9) AS confidence_margin, round(z / (y + gone), 9) AS confidence_low,
  round(greatest(z / y, (z + gone * 0.01) / (y + gone * 0.01), (z + gone * 0.1) / (y + gone)), 9) AS confidence_high FROM x""")  # fmt: skip
    def run(spark, d):
        ix = index_of(spark, d, "w6", "rules")
        found = rollup.rollup_bounds(ix.rules, ix.periods, _QUARTERS, 0.01, 0.1, kind)
        return found.select("label", "rule_key", *(F.round(c, 9).alias(c) for c in ("support_high", "confidence_margin", "confidence_low", "confidence_high")))


_bounds("printed", 0.1)
_bounds("sound", 0.1)

_HALVES = PeriodSpec((("early", 1, 2), ("late", 3, 5)))
_EXACT = f"""{_pre('w5')}, h AS (SELECT *, CASE WHEN period_id <= 2 THEN 'early' ELSE 'late' END AS label FROM b), hn AS (SELECT label, count(DISTINCT txn) AS n FROM h GROUP BY label),
ti AS (SELECT label, txn, list(DISTINCT item) AS items FROM h GROUP BY label, txn), k AS (SELECT DISTINCT rule_key, antecedent, consequent FROM rules),
ex AS (SELECT hn.label, rule_key, count(ti.txn) FILTER (list_has_all(items, antecedent) AND list_has_all(items, consequent)) AS z_exact, count(ti.txn) FILTER (list_has_all(items, antecedent)) AS x_exact, any_value(hn.n) AS n
  FROM k CROSS JOIN hn JOIN ti ON ti.label = hn.label GROUP BY hn.label, rule_key)"""


@query("rollup_exact", f"{_EXACT} SELECT label, rule_key, z_exact, x_exact, n, CAST(z_exact AS DOUBLE) / n AS support, CASE WHEN x_exact > 0 THEN CAST(z_exact AS DOUBLE) / x_exact END AS confidence FROM ex")
def _exact(spark, d):
    ix = index_of(spark, d, "w5", "rules")
    return rollup.exact_rollup(transactions(spark, d, "w5")[0], ix.rules, _HALVES)


_ERROR = f"""{_ROLL}, ti AS (SELECT l.label, txn, list(DISTINCT item) AS items FROM b JOIN l ON b.period_id = l.period_id GROUP BY l.label, txn),
k AS (SELECT DISTINCT rule_key, antecedent, consequent FROM rules),
ex AS (SELECT label, rule_key, count(*) FILTER (list_has_all(items, antecedent) AND list_has_all(items, consequent)) AS ez, count(*) FILTER (list_has_all(items, antecedent)) AS ey FROM k CROSS JOIN ti GROUP BY label, rule_key),
x AS (SELECT r.*, CAST(n - n_present AS DOUBLE) AS gone, CAST(z_cnt AS DOUBLE) AS z, CAST(x_cnt AS DOUBLE) AS y, CAST(ez AS DOUBLE) / n AS es, CAST(ez AS DOUBLE) / ey AS ec FROM rolled r JOIN ex USING (label, rule_key)),
w AS (SELECT *, (gone * CAST(0.1 AS DOUBLE) + z) / n AS s_high, z / (y + gone) AS c_low, greatest(z / y, (z + gone * 0.01) / (y + gone * 0.01), (z + gone * 0.1) / (y + gone)) AS c_high FROM x)
SELECT label, rule_key, round(abs(support - es), 9) AS support_error, round(abs(confidence - ec), 9) AS confidence_error, round(s_high - support, 9) AS support_width, round(c_high - c_low, 9) AS confidence_width,
  support <= es + 1e-12 AND es <= s_high + 1e-12 AS support_holds, c_low <= ec + 1e-12 AND ec <= c_high + 1e-12 AS confidence_holds FROM w"""


@query("rollup_error", _ERROR)
def _error(spark, d):
    """C8 on monthly rules rolled up to quarters."""
    ix = index_of(spark, d, "w6", "rules")
    found = rollup.rollup_error(ix.rules, ix.periods, transactions(spark, d, "w6")[0], _QUARTERS, 0.01, 0.1)
    return found.withColumns({c: F.round(c, 9) for c, kind in found.dtypes if kind == "double"})


@query("absence_causes", f"{_EXACT}, pe AS (SELECT p.period_id, rule_key, p.n, count(t.txn) FILTER (list_has_all(items, antecedent) AND list_has_all(items, consequent)) AS z, count(t.txn) FILTER (list_has_all(items, antecedent)) AS x FROM k CROSS JOIN p JOIN (SELECT period_id, txn, list(DISTINCT item) AS items FROM b GROUP BY period_id, txn) t ON t.period_id = p.period_id GROUP BY ALL), f2 AS (SELECT *, CAST(z AS DOUBLE) / n < CAST(0.01 AS DOUBLE) AS low_s, coalesce(CAST(z AS DOUBLE) / nullif(x, 0), 0) < CAST(0.1 AS DOUBLE) AS low_c FROM pe) SELECT CAST(period_id AS VARCHAR) AS label, rule_key, CASE WHEN low_s AND low_c THEN 'both' WHEN low_s THEN 'low support' ELSE 'low confidence' END AS cause FROM f2 WHERE low_s OR low_c")
def _causes(spark, d):
    ix = index_of(spark, d, "w5", "rules")
    return rollup.absence_cause(transactions(spark, d, "w5")[0], ix.rules, 0.01, 0.1, PeriodSpec.each(1, 5))


@query("mine_quarters", f"{_ROLL}, k AS (SELECT rule_key FROM rolled WHERE label IN ('73-75', '76-78') AND support >= CAST(0.05 AS DOUBLE) AND confidence >= CAST(0.3 AS DOUBLE) GROUP BY rule_key HAVING count(*) = 2) SELECT label, rule_key, support, confidence FROM rolled JOIN k USING (rule_key) WHERE label IN ('73-75', '76-78')")
def _quarters(spark, d):
    """Q6: exact match over two quarters of monthly rules."""
    spec = PeriodSpec((("73-75", 73, 75), ("76-78", 76, 78)))
    return explore.mine_rules(index_of(spark, d, "w6"), 0.05, 0.3, spec, "exact").select("label", "rule_key", "support", "confidence")


_TWO = PeriodSpec((("73-75", 73, 75), ("76-78", 76, 78)))
_EIGHT = PeriodSpec.every(3, 55, 78)
_EIGHT_LABELS = ", ".join(f"'{label}'" for label, _, _ in _EIGHT.ranges)
_AT8 = f"support >= CAST(0.05 AS DOUBLE) AND confidence >= CAST(0.2 AS DOUBLE) AND label IN ({_EIGHT_LABELS})"


@query("mine_quarters_index", SQL["mine_quarters"])
def _quarters_index(spark, d):
    """The same through the regions of the coarser periods."""
    return explore.mine_rules(index_of(spark, d, "w6"), 0.05, 0.3, _TWO, "exact", via="index").select("label", "rule_key", "support", "confidence")


@query("compare_quarters", f"{_ROLL}, m AS (SELECT label, rule_key, support, confidence, support >= CAST(0.05 AS DOUBLE) AND confidence >= CAST(0.3 AS DOUBLE) AS a, support >= CAST(0.08 AS DOUBLE) AND confidence >= CAST(0.2 AS DOUBLE) AS b FROM rolled WHERE label IN ({_EIGHT_LABELS})), k AS (SELECT rule_key, count(*) FILTER (a) = 8 AS a, count(*) FILTER (b) = 8 AS b FROM m GROUP BY rule_key) SELECT m.rule_key, label, CASE WHEN k.a THEN 'only_first' ELSE 'only_second' END AS side, support, confidence FROM m JOIN k USING (rule_key) WHERE k.a <> k.b")
def _compare_quarters(spark, d):
    return explore.compare_settings(index_of(spark, d, "w6"), (0.05, 0.3), (0.08, 0.2), _EIGHT, "exact")


_COARSE = f"{_ROLL}, loc AS (SELECT label AS period_id, support, confidence, count(*) AS n_rules FROM rolled WHERE label IN ({_EIGHT_LABELS}) GROUP BY ALL)"


@query("coarse_regions", f"{_COARSE}, {o.CUTS} SELECT period_id AS label, cut_s, cut_c FROM cut")
def _coarse(spark, d):
    """Regions of coarser periods, made on request from the fine ones."""
    return _coarse_table(spark, d, "regions").select("label", "cut_s", "cut_c")


def _coarse_table(spark, d, name: str) -> DataFrame:
    table = getattr(coarse_index(index_of(spark, d, "w6"), _EIGHT, True), name)
    names = F.array(*(F.lit(label) for label, _, _ in _EIGHT.ranges))
    return table.withColumn("label", F.element_at(names, F.col("period_id")))


@query("coarse_corners", f"{_COARSE}, {o.CUTS}, {o.CORNERS} SELECT period_id AS label, cut_s, cut_c, s, c FROM corner")
def _coarse_corners(spark, d):
    return _coarse_table(spark, d, "regions").select("label", "cut_s", "cut_c", F.explode("lowers").alias("k")).select("label", "cut_s", "cut_c", "k.s", "k.c")


@query("coarse_edges", _EDGES.replace(_W5, f"{_COARSE}, {o.CUTS}").replace("SELECT period_id, src_s", "SELECT period_id AS label, src_s") + " WHERE NOT coalesce(other_s <= dst_s AND other_c <= dst_c AND NOT (other_s = dst_s AND other_c = dst_c), false)")
def _coarse_edges(spark, d):
    return _coarse_table(spark, d, "edges").select("label", "src_s", "src_c", "dst_s", "dst_c", "axis")


for _via in ("locations", "grid"):

    @query(f"coarse_search_{_via}", f"{_COARSE.replace('period_id, support, confidence, count', 'label, support, confidence, count')} SELECT label, min(support) AS cut_s, min(confidence) AS cut_c FROM loc WHERE {_AT8} GROUP BY label")
    def _coarse_search(spark, d, via=_via):
        found = search_region(coarse_index(index_of(spark, d, "w6"), _EIGHT, True), 0.05, 0.2, via=via)
        return found.select(F.element_at(F.array(*(F.lit(label) for label, _, _ in _EIGHT.ranges)), F.col("period_id")).alias("label"), "cut_s", "cut_c")


_FIND8 = _found("w6", _AT8.replace("label IN", "period_id IN"), "", "period_id", _COARSE).replace("cut.", "spot.")
_KEPT8 = f"{_ROLL} SELECT rule_key, label, support AS cut_s, confidence AS cut_c FROM rolled WHERE label IN ({_EIGHT_LABELS}) AND rule_key IN (SELECT DISTINCT rule_key FROM rules WHERE len(antecedent) = 1 AND len(consequent) = 1)"


@query("find_regions_quarters", f"{_FIND8} SELECT * FROM found QUALIFY count(*) OVER () = 8")
def _find_quarters(spark, d):
    """Q6 with Q3: the regions of a setting in eight quarters of monthly rules."""
    return _shown(explore.find_regions(index_of(spark, d, "w6"), 0.05, 0.2, _EIGHT, "exact"))


def _pairs(spark, d) -> list[str]:
    one = index_of(spark, d, "w6").rules.where((F.size("antecedent") == 1) & (F.size("consequent") == 1))
    return [r["rule_key"] for r in one.select("rule_key").distinct().collect()]


@query("regions_of_rules_quarters", f"{_KEPT8} QUALIFY count(*) OVER (PARTITION BY rule_key) = 8")
def _regions_of_quarters(spark, d):
    """Q6 with Q4."""
    return explore.regions_of_rules(index_of(spark, d, "w6"), _pairs(spark, d), _EIGHT, "exact")


@query("covering_region_quarters", f"{_ROLL}, own AS (SELECT label, support, confidence FROM rolled WHERE label IN ({_EIGHT_LABELS}) AND rule_key IN (SELECT rule_key FROM rolled WHERE label IN ({_EIGHT_LABELS}) AND len(string_split(rule_key, '|')) = 1 GROUP BY rule_key HAVING count(*) = 8)) SELECT label, min(support) AS cut_s, min(confidence) AS cut_c FROM own GROUP BY label")
def _covering_quarters(spark, d):
    """The tightest region of each quarter that answers with all pair rules kept throughout."""
    ix = index_of(spark, d, "w6")
    kept = [r["rule_key"] for r in explore.regions_of_rules(ix, _pairs(spark, d), _EIGHT, "exact").select("rule_key").distinct().collect()]
    return explore.covering_region(ix, kept, _EIGHT)


@query("recommend_quarter", _RECOMMEND.format(pre=f"{_COARSE}, {o.CUTS}", corners=o.CORNERS, at="support >= CAST(0.05 AS DOUBLE) AND confidence >= CAST(0.2 AS DOUBLE) AND period_id = '76-78'"))
def _recommend_quarter(spark, d):
    return explore.recommend(index_of(spark, d, "w6"), 0.05, 0.2, ("76-78", 76, 78))


# ---------------------------------------------------------------- measures, sizes, operators


@query("interest_measures", f"{_pre('w5')}, y AS (SELECT r.*, s.cnt AS y_cnt FROM rules r JOIN sets s ON s.period_id = r.period_id AND s.items = r.consequent), v AS (SELECT *, CAST(z_cnt AS DOUBLE) AS z, CAST(x_cnt AS DOUBLE) AS x, CAST(y_cnt AS DOUBLE) AS q, CAST(n AS DOUBLE) AS m FROM y) SELECT period_id, rule_key, round(z * m / (x * q), 9) AS lift, round(z / m - (x / m) * (q / m), 9) AS leverage, round(CASE WHEN z < x THEN (1 - q / m) / (1 - z / x) END, 9) AS conviction, round(z / sqrt(x * q), 9) AS cosine, round(z / (x + q - z), 9) AS jaccard, round((z / x + z / q) / 2, 9) AS kulczynski FROM v")
def _interest(spark, d):
    ix = index_of(spark, d, "w5", "rules")
    names = ("lift", "leverage", "conviction", "cosine", "jaccard", "kulczynski")
    return with_interest(ix.rules, ix.itemsets).select("period_id", "rule_key", *(F.round(c, 9).alias(c) for c in names))


@query("trajectory_measures", f"{_pre('w6')}, {o.measured(0.05, 0.3, 1, 80, 'SELECT DISTINCT rule_key FROM rules')}".replace("SELECT rule_key, CAST(period_id AS VARCHAR) AS label, support, confidence, valid, coverage, stability, sd_support, sd_confidence\nFROM traj JOIN rated USING (rule_key) WHERE support IS NOT NULL", "SELECT * FROM rated"))
def _trajectory(spark, d):
    rows = explore.trajectory(index_of(spark, d, "w6", "rules"), PeriodSpec.each(1, 80))
    rows = rows.withColumn("valid", (F.col("support") >= 0.05) & (F.col("confidence") >= 0.3))
    return measures.summarise(rows, 80).select("rule_key", "coverage", "stability", F.round("sd_support", 9).alias("sd_support"), F.round("sd_confidence", 9).alias("sd_confidence"))


_RATED = f"{_pre('w6')}, {o.measured(0.05, 0.0, 1, 80, 'SELECT DISTINCT rule_key FROM rules')}".split("SELECT rule_key, CAST(period_id AS VARCHAR) AS label")[0]
_NAMES = ("coverage", "stability", "sd_support", "sd_confidence")


@query("measures_of_set", _RATED + "SELECT count(*) AS rules, " + ", ".join(f"round({f}({n}), 6) AS {w}_{n}" for n in _NAMES for w, f in (("mean", "avg"), ("min", "min"), ("max", "max"))) + " FROM rated")
def _set_summary(spark, d):
    rows = explore.trajectory(index_of(spark, d, "w6", "rules"), PeriodSpec.each(1, 80)).withColumn("valid", F.col("support") >= 0.05)
    found = measures.summary_of_set(measures.summarise(rows, 80))
    return found.withColumns({c: F.round(c, 6) for c in found.columns if c != "rules"})


@query("answers_per_period", f"{_pre('w6')} SELECT CAST(period_id - 1 AS INTEGER) AS place, count(*) AS rules, round(avg(support), 9) AS mean_support, round(avg(confidence), 9) AS mean_confidence FROM rules WHERE support >= CAST(0.05 AS DOUBLE) GROUP BY period_id")
def _per_period(spark, d):
    rows = explore.trajectory(index_of(spark, d, "w6", "rules"), PeriodSpec.each(1, 80)).withColumn("valid", F.col("support") >= 0.05)
    return measures.per_period(rows).select("place", "rules", F.round("mean_support", 9).alias("mean_support"), F.round("mean_confidence", 9).alias("mean_confidence"))


_PEAKS = f"""{_pre('w6')}, t AS (SELECT rule_key, CAST(period_id - 1 AS INTEGER) AS place, support FROM rules),
st AS (SELECT rule_key, sum(support) / 80 AS m, sum(support * support) / 80 AS q FROM t GROUP BY rule_key),
h AS (SELECT t.* FROM t JOIN st USING (rule_key) WHERE support > m + sqrt(greatest(0, q - m * m)) + 1e-12),
pk AS (SELECT rule_key, place, support, place - lag(place) OVER (PARTITION BY rule_key ORDER BY place) AS gap FROM h)"""


@query("peak_periods", f"{_PEAKS} SELECT rule_key, place, support, CAST(coalesce(gap, -1) AS INTEGER) AS gap FROM pk")
def _peaks(spark, d):
    """Months in which a rule was more popular than usual; gap is -1 at a rule's first."""
    rows = explore.trajectory(index_of(spark, d, "w6", "rules"), PeriodSpec.each(1, 80))
    return measures.peaks(rows, 80).fillna(-1, ["gap"])


@query("periodicity", f"{_PEAKS}, c AS (SELECT rule_key, gap, count(*) AS n FROM pk WHERE gap IS NOT NULL GROUP BY ALL) SELECT rule_key, CAST(gap AS INTEGER) AS gap, CAST(n AS DOUBLE) / sum(n) OVER (PARTITION BY rule_key) AS share FROM c QUALIFY row_number() OVER (PARTITION BY rule_key ORDER BY n DESC, gap) = 1")
def _periodicity(spark, d):
    rows = explore.trajectory(index_of(spark, d, "w6", "rules"), PeriodSpec.each(1, 80))
    return measures.periodicity(measures.peaks(rows, 80))


@query("archive_sizes", f"{_pre('w1')}, {o.dense('support')}, e AS ({o.encoded()}) SELECT count(*) AS rules, CAST(sum(len(string_split(vals, ','))) AS BIGINT) AS kept_values, CAST(count(*) * 10 AS BIGINT) AS dense_values, (SELECT count(*) FROM sets) AS itemset_entries, (SELECT count(*) FROM rules) AS rule_entries FROM e")
def _sizes(spark, d):
    """What the archive keeps, against dense histories and the itemset index."""
    ix = index_of(spark, d, "w1")
    held = ix.archive.where("param = 'support'").agg(F.count("*").alias("rules"), F.sum(F.size("vals")).alias("kept_values"), (F.count("*") * 10).alias("dense_values"))
    return held.crossJoin(ix.itemsets.agg(F.count("*").alias("itemset_entries"))).crossJoin(ix.rules.agg(F.count("*").alias("rule_entries")))


@query("index_counts", f"{_W5}, r AS (SELECT period_id, count(*) AS rules FROM rules GROUP BY 1), l AS (SELECT period_id, count(*) AS locations FROM loc GROUP BY 1), c AS (SELECT period_id, count(*) AS cuts FROM cut GROUP BY 1) SELECT period_id, rules, locations, cuts FROM r JOIN l USING (period_id) JOIN c USING (period_id)")
def _counts(spark, d):
    """C9."""
    ix = index_of(spark, d, "w5")
    count = lambda df, name: df.groupBy("period_id").agg(F.count("*").alias(name))
    return count(ix.rules, "rules").join(count(ix.locations, "locations"), "period_id").join(count(ix.regions, "cuts"), "period_id")


@query("compressed_history", f"{_pre('w1')}, {o.dense('support')}, q AS (SELECT rule_key, period_id, round(v, 2) AS v FROM grid) {o.encoded('q')}")
def _quantised(spark, d):
    """Two digits only: longer runs, lossy."""
    ix = index_of(spark, d, "w1", "rules")
    return _as_text(archive.encode(ix.rules, ix.periods, "support", digits=2))


@query("topk_rules", f"{_pre('w1')} SELECT period_id, rule_key, support FROM rules QUALIFY row_number() OVER (PARTITION BY period_id ORDER BY support DESC, confidence DESC, rule_key) <= 5")
def _topk(spark, d):
    from pyspark.sql import Window

    best = Window.partitionBy("period_id").orderBy(F.desc("support"), F.desc("confidence"), "rule_key")
    return index_of(spark, d, "w1", "rules").rules.withColumn("r", F.row_number().over(best)).where("r <= 5").select("period_id", "rule_key", "support")


@query("pivot_trajectory", f"{_pre('w5')} SELECT rule_key, " + ", ".join(f"max(support) FILTER (period_id = {p}) AS p{p}" for p in range(1, 6)) + " FROM rules GROUP BY rule_key")
def _pivot(spark, d):
    named = index_of(spark, d, "w5", "rules").rules.select("rule_key", F.concat(F.lit("p"), "period_id").alias("p"), "support")
    return named.groupBy("rule_key").pivot("p", [f"p{p}" for p in range(1, 6)]).agg(F.max("support"))


@query("unpivot_trajectory", f"{_pre('w5')} SELECT rule_key, 'p' || period_id AS period, support FROM rules")
def _unpivot(spark, d):
    return _pivot(spark, d).unpivot("rule_key", [f"p{p}" for p in range(1, 6)], "period", "support").where("support IS NOT NULL")


@query("rule_count_rollup", f"{_pre('w5')} SELECT coalesce(period_id, -1) AS period_id, coalesce(CAST(len(antecedent) AS INTEGER), -1) AS body, count(*) AS rules FROM rules GROUP BY ROLLUP (period_id, len(antecedent))")
def _count_rollup(spark, d):
    rows = index_of(spark, d, "w5", "rules").rules.withColumn("body", F.size("antecedent"))
    return rows.rollup("period_id", "body").agg(F.count("*").alias("rules")).fillna(-1, ["period_id", "body"])


@query("rule_count_cube", f"{_pre('w5')} SELECT coalesce(CAST(len(consequent) AS INTEGER), -1) AS head, coalesce(CAST(len(antecedent) AS INTEGER), -1) AS body, count(*) AS rules FROM rules GROUP BY CUBE (len(consequent), len(antecedent))")
def _count_cube(spark, d):
    rows = index_of(spark, d, "w5", "rules").rules.select(F.size("consequent").alias("head"), F.size("antecedent").alias("body"))
    return rows.cube("head", "body").agg(F.count("*").alias("rules")).fillna(-1, ["head", "body"])


@query("rules_set_operations", f"{_pre('w5')} (SELECT rule_key, 'both' AS part FROM rules WHERE period_id = 1 INTERSECT SELECT rule_key, 'both' FROM rules WHERE period_id = 2) UNION ALL (SELECT rule_key, 'first' AS part FROM rules WHERE period_id = 1 EXCEPT SELECT rule_key, 'first' FROM rules WHERE period_id = 2)")
def _set_operations(spark, d):
    rows = index_of(spark, d, "w5", "rules").rules
    one, two = rows.where("period_id = 1").select("rule_key"), rows.where("period_id = 2").select("rule_key")
    return one.intersect(two).withColumn("part", F.lit("both")).unionByName(one.subtract(two).withColumn("part", F.lit("first")))


@query("support_moving_average", f"{_pre('w6')} SELECT rule_key, period_id, round(avg(support) OVER (PARTITION BY rule_key ORDER BY period_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 9) AS smooth FROM rules")
def _moving(spark, d):
    from pyspark.sql import Window

    w = Window.partitionBy("rule_key").orderBy("period_id").rowsBetween(-2, 0)
    return index_of(spark, d, "w6", "rules").rules.select("rule_key", "period_id", F.round(F.avg("support").over(w), 9).alias("smooth"))


@query("item_support_range_join", f"WITH {o.BASKETS['w5']}, q(label, low, high) AS (VALUES ('early', 1, 2), ('late', 3, 5), ('all', 1, 5)) SELECT label, item, count(*) AS cnt FROM b JOIN q ON period_id BETWEEN low AND high GROUP BY label, item")
def _range_join(spark, d):
    """Transactions against overlapping period ranges."""
    txn, _ = transactions(spark, d, "w5")
    spec = PeriodSpec((("early", 1, 2), ("late", 3, 5), ("all", 1, 5)))
    return txn.join(F.broadcast(timeline.spec_table(spark, spec)), "period_id").select("label", F.explode("items").alias("item")).groupBy("label", "item").agg(F.count("*").alias("cnt"))


@query("session_baskets", "WITH e AS (SELECT user_id, ts, event_type, CASE WHEN lag(ts) OVER w IS NULL OR ts >= lag(ts) OVER w + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS fresh FROM events WHERE event_type IS NOT NULL WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM e) SELECT user_id, count(*) AS events, count(DISTINCT event_type) AS items, CAST(epoch_us(min(ts)) AS BIGINT) AS begun FROM s GROUP BY user_id, session")
def _sessions(spark, d):
    from ..sources.tables import load_table

    events = load_table(spark, d, "events").where("event_type IS NOT NULL")
    grouped = events.groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count("*").alias("events"), F.count_distinct("event_type").alias("items"))
    return grouped.select("user_id", "events", "items", F.unix_micros(F.col("session_window.start")).alias("begun"))


@query("json_field_items", "SELECT event_id, 'k=' || CAST(json_extract_string(props, '$.k') AS VARCHAR) AS item FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL")
def _json(spark, d):
    from ..sources.baskets import json_items
    from ..sources.tables import load_table

    return json_items(load_table(spark, d, "events"), "k")


def _textual(name: str):
    @query(f"rules_{name}", f"{_pre(name)} SELECT {_RULE_COLUMNS} FROM rules" if name in o.BASKETS else None)
    def run(spark, d):
        """Words of documents or conversations as items, and lower thresholds."""
        return index_of(spark, d, name, "rules").rules.select(*_RULE_COLUMNS.split(", "))


for _name in ("w1b", "w3b", "w4", "w4b", "w8", "w9"):
    _textual(_name)


# ---------------------------------------------------------------- streams


def _ingested(spark: SparkSession, d: str, without: int | None = None):
    """The events as a stream, in one go, mined and indexed period by period; ``without`` leaves a week's events out."""
    from ..sources.scratch import new_path
    from ..streaming.ingest import Ingest, event_stream, start_ingest

    def make() -> Ingest:
        path, source = new_path(spark, "stream"), new_path(spark, "stream-source")
        events = spark.read.parquet(f"{d}/events.parquet")
        if without:
            week = F.floor(F.datediff(F.to_date("ts"), F.lit("2024-01-01")) / 7) + 1
            events = events.where(week != without)
        events.write.parquet(source)
        schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in events.schema)
        ingest = Ingest(f"{path}/out", WORKLOADS["w5"].mining)
        start_ingest(event_stream(spark, source, 1000, schema), ingest, f"{path}/checkpoint").awaitTermination()
        return ingest

    return once(spark, (d, "ingested", without), make)


@query("stream_rules", f"{_pre('w5')} SELECT {_RULE_COLUMNS} FROM rules WHERE period_id <= 4")
def _stream(spark, d):
    """The events as a stream: rules of the periods that it closes are those of the batch."""
    return _ingested(spark, d).table(spark, "rules").where("period_id <= 4").select(*_RULE_COLUMNS.split(", "))


_ANY = "WHERE event_type IS NOT NULL"
_GAP_WEEK = _ANY + " AND date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) // 7 <> 2"
_GAP = f"{_pre('w5').replace(_ANY, _GAP_WEEK)}, weeks AS (SELECT CAST(unnest(range(1, 5)) AS INTEGER) AS period_id)"


@query("stream_rules_gap", f"{_GAP} SELECT {_RULE_COLUMNS} FROM rules WHERE period_id <= 4")
def _stream_gap(spark, d):
    """A week without any event."""
    return _ingested(spark, d, 3).table(spark, "rules").where("period_id <= 4").select(*_RULE_COLUMNS.split(", "))


def _stream_history(param: str):
    kept = f"grid AS (SELECT k.rule_key, weeks.period_id, coalesce(r.{param}, 0) AS v FROM (SELECT DISTINCT rule_key FROM rules WHERE period_id <= 4) k CROSS JOIN weeks LEFT JOIN rules r ON r.rule_key = k.rule_key AND r.period_id = weeks.period_id)"

    @query(f"stream_history_gap_{param}", f"{_GAP}, {kept} {o.encoded()}")
    def run(spark, d):
        """The history across that week is that of a batch which knows of it."""
        return _as_text(_ingested(spark, d, 3).history(spark, param))


_stream_history("support")
_stream_history("confidence")


@query("stream_regions", f"{_W5}, {o.CORNERS} SELECT period_id, cut_s, cut_c, s, c FROM corner WHERE period_id <= 4")
def _stream_regions(spark, d):
    table = _ingested(spark, d).table(spark, "regions").where("period_id <= 4")
    return table.select("period_id", "cut_s", "cut_c", F.explode("lowers").alias("k")).select("period_id", "cut_s", "cut_c", "k.s", "k.c")


@query("stream_edges", SQL["edges_w5"] + " AND period_id <= 4")
def _stream_edges(spark, d):
    return _ingested(spark, d).table(spark, "edges").where("period_id <= 4").select("period_id", "src_s", "src_c", "dst_s", "dst_c", "axis")


@query("stream_mine_index", f"{_pre('w5')} SELECT CAST(period_id AS VARCHAR) AS label, rule_key, support, confidence FROM rules WHERE period_id <= 4 AND rule_key IN (SELECT rule_key FROM rules WHERE period_id <= 4 AND support >= {_LOW[0]} AND confidence >= {_LOW[1]} GROUP BY rule_key HAVING count(*) = 4)")
def _stream_mine(spark, d):
    """Q1 through the index that the stream has built so far: grid, regions, history."""
    return explore.mine_rules(_ingested(spark, d).index(spark), 0.02, 0.2, PeriodSpec.each(1, 4), "exact", via="index").select("label", "rule_key", "support", "confidence")


def _streamed(spark: SparkSession, d: str, name: str, change: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """The events through a stream operator, as the sink has them at the end."""
    from ..sources.scratch import new_path
    from ..streaming.ingest import event_stream

    path, source = new_path(spark, name), new_path(spark, f"{name}-source")
    events = spark.read.parquet(f"{d}/events.parquet")
    events.write.parquet(source)
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in events.schema)
    out = change(event_stream(spark, source, 1000, schema))
    out.writeStream.outputMode("append").option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).format("parquet").start(f"{path}/out").awaitTermination()
    return spark.read.schema(out.schema).parquet(f"{path}/out")


@query("stream_state_baskets", "SELECT user_id, CAST(epoch_us(CAST(CAST(ts AS DATE) AS TIMESTAMP)) AS BIGINT) AS day, string_agg(DISTINCT event_type, '|' ORDER BY event_type) AS items, count(*) AS events FROM events WHERE event_type IS NOT NULL AND CAST(ts AS DATE) < DATE '2024-01-27' GROUP BY user_id, CAST(ts AS DATE)")
def _state_baskets(spark, d):
    """Baskets held in keyed state and given out by a timer at the end of their day."""
    from ..streaming.ingest import state_baskets

    found = _streamed(spark, d, "state-baskets", state_baskets).where("day < DATE'2024-01-27'")
    return found.select("user_id", F.unix_micros("day").alias("day"), text("items").alias("items"), "events")


@query("stream_deduplicated", "SELECT DISTINCT event_id, event_type FROM events")
def _deduplicated(spark, d):
    """Every event twice in the stream, once in the sink."""
    from ..streaming.ingest import deduplicated

    return _streamed(spark, d, "once", lambda e: deduplicated(e.withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))))).select("event_id", "event_type")


@query("stream_item_levels", "SELECT event_id, event_type, CASE WHEN event_type IN ('view', 'click') THEN 'soft' WHEN event_type = 'purchase' THEN 'hard' END AS level FROM events")
def _levels(spark, d):
    """The stream joined with a static item dictionary."""
    from ..streaming.ingest import with_item_levels

    dictionary = spark.createDataFrame([("view", "soft"), ("click", "soft"), ("purchase", "hard")], "item string, level string")
    return _streamed(spark, d, "levels", lambda e: with_item_levels(e, dictionary).select("event_id", "event_type", "level"))


@query("sliding_supports", "WITH e AS (SELECT event_type AS item, CAST(ts AS DATE) AS day FROM events WHERE event_type IS NOT NULL) SELECT CAST(epoch_us(CAST(day - CAST(back AS INTEGER) AS TIMESTAMP)) AS BIGINT) AS window_start, item, count(*) AS events FROM e, unnest(range(0, 7)) AS r(back) GROUP BY ALL")
def _sliding(spark, d):
    from ..sources.tables import load_table
    from ..streaming.ingest import sliding_supports

    return sliding_supports(load_table(spark, d, "events")).select(F.unix_micros("window_start").alias("window_start"), "item", "events")


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """The newest period's rules with their trajectories over the last four periods."""
    return explore.mine_rules(index_of(spark, d, "w1"), 0.02, 0.12, _SPEC, "single")


__all__ = ["QUERIES", "SQL", "flagship"]
