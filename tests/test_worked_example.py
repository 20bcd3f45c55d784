"""The twenty baskets of the worked example: rules, regions, links, match modes, roll-up."""

import pytest
from pyspark.sql import functions as F

from rulescape.config import BelowPrimaryThreshold, IndexConfig, MiningConfig, Thresholds, UnavailableTime
from rulescape.operators import explore, rollup
from rulescape.operators.index import answer, build_index, dominated, load, save, search_region
from rulescape.operators.timeline import PeriodSpec, measure_rule, period_table, resolve_spec

BASKETS = {1: ["ab"] * 2 + ["ac"] * 2 + ["bc"] + ["b"] * 2 + ["c"] + [""] * 3, 2: ["ab"] + ["ac"] * 3 + ["bc"] + [""] * 4}
BOTH = PeriodSpec.each(1, 2)
CFG = MiningConfig(Thresholds(0.05, 0.25), 3)


@pytest.fixture(scope="module")
def txn(spark):
    rows = [(p, f"{p}-{i}", list(items)) for p, baskets in BASKETS.items() for i, items in enumerate(baskets)]
    return spark.createDataFrame(rows, "period_id int, txn_id string, items array<string>")


@pytest.fixture(scope="module")
def index(txn):
    return build_index(txn, period_table(txn), CFG, IndexConfig(gx=4, gy=4, shards=True))


def near(rows):
    return {tuple(round(x, 9) if isinstance(x, float) else x for x in r) for r in rows}


def test_rules_of_both_periods(index):
    got = near(index.rules.select("period_id", "rule_key", "support", "confidence").collect())
    one = {("a=>b", 2 / 11, 1 / 2), ("b=>a", 2 / 11, 2 / 5), ("a=>c", 2 / 11, 1 / 2), ("c=>a", 2 / 11, 1 / 2), ("c=>b", 1 / 11, 1 / 4)}
    two = {("a=>b", 1 / 9, 1 / 4), ("b=>a", 1 / 9, 1 / 2), ("a=>c", 3 / 9, 3 / 4), ("c=>a", 3 / 9, 3 / 4), ("c=>b", 1 / 9, 1 / 4), ("b=>c", 1 / 9, 1 / 2)}
    assert got == near([(1, *r) for r in one] + [(2, *r) for r in two])


def test_regions_and_corners(index):
    got = {(r["period_id"], round(r["cut_s"], 6), round(r["cut_c"], 6)): ([(round(k["s"], 6), round(k["c"], 6)) for k in r["lowers"]], r["n_own"]) for r in index.regions.collect()}
    f = lambda x: round(x, 6)
    assert got == {
        (1, f(1 / 11), 0.25): ([(0, 0)], 1),
        (1, f(2 / 11), 0.4): ([(0, 0.25), (f(1 / 11), 0)], 1),
        (1, f(2 / 11), 0.5): ([(0, 0.4)], 3),
        (2, f(1 / 9), 0.25): ([(0, 0)], 2),
        (2, f(1 / 9), 0.5): ([(0, 0.25)], 2),
        (2, f(3 / 9), 0.75): ([(0, 0.5), (f(1 / 9), 0)], 2),
    }


def test_links(index):
    got = near(index.edges.select("period_id", "src_s", "src_c", "dst_s", "dst_c").collect())
    assert got == near([(1, 1 / 11, 0.25, 2 / 11, 0.4), (1, 2 / 11, 0.4, 2 / 11, 0.5), (2, 1 / 9, 0.25, 1 / 9, 0.5), (2, 1 / 9, 0.5, 3 / 9, 0.75)])


@pytest.mark.parametrize("s", [0.0, 0.05, 0.1, 1 / 9, 0.15, 2 / 11, 0.3, 1 / 3, 0.4])
@pytest.mark.parametrize("c", [0.0, 0.25, 0.3, 0.4, 0.5, 0.6, 0.75, 0.9])
def test_lookup_by_region_grid_and_walk(index, s, c):
    if s < 0.05 or c < 0.25:
        with pytest.raises(BelowPrimaryThreshold):
            search_region(index, s, c)
        return
    plain, grid = (near(search_region(index, s, c, via=v).collect()) for v in ("locations", "grid"))
    assert plain == grid
    if (s, c) == (0.15, 0.4):
        for p in (1, 2):
            walked, ranged = (near(dominated(index, p, s, c, v).collect()) for v in ("graph", "range"))
            direct = near(index.rules.where((F.col("period_id") == p) & (F.col("support") >= s) & (F.col("confidence") >= c)).select("rule_key", "support", "confidence").collect())
            assert walked == ranged and near(answer(index, p, s, c).collect()) == direct


def keys(df):
    return {r["rule_key"] for r in df.select("rule_key").distinct().collect()}


def test_match_modes(index):
    mine = lambda mode, anchor=None: keys(explore.mine_rules(index, 0.1, 0.4, BOTH, mode, anchor))
    exact, fuzzy, only = mine("exact"), mine("fuzzy"), mine("only_one")
    assert exact == {"b=>a", "a=>c", "c=>a"}
    assert mine("single", "1") == {"a=>b", "b=>a", "a=>c", "c=>a"}
    assert mine("single", "2") == mine("single") == {"b=>a", "b=>c", "a=>c", "c=>a"}
    assert fuzzy == {"a=>b", "b=>a", "a=>c", "c=>a", "b=>c"} and only == {"a=>b", "b=>c"}
    assert exact <= mine("single") <= fuzzy and only <= fuzzy
    archived = explore.mine_rules(index, 0.1, 0.4, BOTH, "exact", via="archive")
    assert near(archived.select("rule_key", "label", "support", "coverage", "stability").collect()) == near(explore.mine_rules(index, 0.1, 0.4, BOTH, "exact").select("rule_key", "label", "support", "coverage", "stability").collect())


def test_compare_is_the_difference_of_answers(index):
    for mode in explore.MODES:
        a, b = (keys(explore.matching_rules(index, *x, BOTH, mode)) for x in ((0.05, 0.5), (0.15, 0.25)))
        got = explore.compare_settings(index, (0.05, 0.5), (0.15, 0.25), BOTH, mode)
        assert keys(got.where("side = 'only_first'")) == a - b and keys(got.where("side = 'only_second'")) == b - a


def test_rollup_and_bounds(index, txn):
    spec = PeriodSpec((("all", 1, 2),))
    got = {r["rule_key"]: r for r in rollup.rollup_bounds(index.rules, index.periods, spec, 0.05, 0.25, "printed").collect()}
    ab, bc = got["a=>b"], got["b=>c"]
    assert (ab["support"], ab["confidence"], ab["support_high"], ab["confidence_low"], ab["confidence_high"]) == pytest.approx((3 / 20, 3 / 8, 3 / 20, 3 / 8, 3 / 8))
    assert (bc["support"], bc["confidence"], bc["support_high"], bc["confidence_margin"]) == pytest.approx((1 / 20, 1 / 2, 0.1875, 3.75 / 13))
    assert (bc["confidence_low"], bc["confidence_high"]) == pytest.approx((1 / 13, 1.55 / 2.55))
    exact = {r["rule_key"]: r for r in rollup.exact_rollup(txn, index.rules, spec).collect()}
    assert (exact["b=>c"]["support"], exact["b=>c"]["confidence"]) == pytest.approx((2 / 20, 2 / 7))
    cause = rollup.absence_cause(txn, index.rules, 0.05, 0.25, PeriodSpec.each(1, 2)).collect()
    assert [(r["label"], r["rule_key"], r["cause"]) for r in cause] == [("1", "b=>c", "low confidence")]


def test_items_shards_and_rule_regions(index):
    held = {(r["period_id"], r["rule_key"]) for r in explore.search_items(index.rules, ["a"], ["b"]).collect()}
    assert held == {(r["period_id"], r["rule_key"]) for r in explore.search_shards(index, ["a"], ["b"]).collect()} == {(p, k) for p in (1, 2) for k in ("a=>c", "c=>a")}
    assert explore.search_items(index.rules, ["nothing"]).count() == 0 == explore.search_shards(index, ["nothing"]).count()
    cover = near(explore.covering_region(index, ["a=>c", "c=>b"], BOTH).collect())
    assert cover == near([("1", 1 / 11, 0.25), ("2", 1 / 9, 0.25)])


def test_measure_from_raw_and_time_checks(txn, index):
    row = measure_rule(txn, ["b"], ["c"], 1, 2).first()
    assert (row["z_cnt"], row["x_cnt"], row["n"]) == (2, 7, 20)
    for bad in (PeriodSpec((("x", 2, 3),)), PeriodSpec((("x", 2, 1),)), PeriodSpec((("x", 1, 1), ("x", 2, 2)))):
        with pytest.raises(UnavailableTime):
            resolve_spec(bad, index.periods)


def test_save_and_load(spark, index, tmp_path):
    save(index, str(tmp_path))
    again = load(spark, str(tmp_path), CFG, index.index_cfg)
    assert keys(explore.mine_rules(again, 0.1, 0.4, BOTH, "exact")) == {"b=>a", "a=>c", "c=>a"}
    assert near(again.regions.select("period_id", "cut_s", "cut_c").collect()) == near(index.regions.select("period_id", "cut_s", "cut_c").collect())
