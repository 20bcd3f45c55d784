"""Random rule spaces and baskets: closed forms against definitions, miners against each other and brute force."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from rulescape.config import MiningConfig, Thresholds
from rulescape.operators import mining, regions, rollup
from rulescape.operators import rules as ruleset
from rulescape.operators.timeline import PeriodSpec, assign_batches, period_table


def spaces(count=30, seed=1):
    rng = random.Random(seed)
    return [[(rng.randint(1, 11) / 12, rng.randint(1, 11) / 12) for _ in range(rng.randint(1, 9))] for _ in range(count)]


@pytest.fixture(scope="module")
def space(spark):
    rows = [(p + 1, s, c) for p, points in enumerate(spaces()) for s, c in set(points)]
    return spark.createDataFrame(rows, "period_id int, support double, confidence double")


def test_cuts_are_the_closure_of_minima(space):
    got = {(r["period_id"], r["cut_s"], r["cut_c"]) for r in regions.cuts(space).collect()}
    want = {(p + 1, min(a[0], b[0]), min(a[1], b[1])) for p, pts in enumerate(spaces()) for a, b in itertools.product(pts, pts)}
    assert got == want
    nd = {(r["period_id"], r["support"], r["confidence"]) for r in regions.cuts_nd(space, ["support", "confidence"]).collect()}
    assert nd == want


def test_corners_agree_with_lookup(space):
    table = regions.cuts(space)
    corners = {}
    for r in regions.lower_corners(table, space).collect():
        corners.setdefault((r["period_id"], r["cut_s"], r["cut_c"]), []).append((r["s"], r["c"]))
    for p, pts in enumerate(spaces()):
        for i, j in itertools.product(range(13), range(13)):
            s, c = (i + 0.5) / 12, (j + 0.5) / 12
            above = [q for q in pts if q[0] >= s and q[1] >= c]
            home = (p + 1, min(q[0] for q in above), min(q[1] for q in above)) if above else None
            inside = [k for k, lows in corners.items() if k[0] == p + 1 and s <= k[1] and c <= k[2] and any(s > a and c > b for a, b in lows)]
            assert inside == ([home] if home else [])


def test_links_reach_everything_dominated(space):
    table = regions.cuts(space)
    links, out = {}, {}
    for r in regions.dominance_edges(table, space).collect():
        links.setdefault((r["period_id"], r["src_s"], r["src_c"]), set()).add((r["period_id"], r["dst_s"], r["dst_c"]))
    nodes = [(r["period_id"], r["cut_s"], r["cut_c"]) for r in table.collect()]
    for n in nodes:
        assert len(links.get(n, ())) <= 2
        seen, todo = {n}, [n]
        while todo:
            for m in links.get(todo.pop(), ()):
                if m not in seen:
                    seen.add(m)
                    todo.append(m)
        assert seen == {m for m in nodes if m[0] == n[0] and m[1] >= n[1] and m[2] >= n[2]}
    assert out == {}


def test_one_answer_for_each_cut(space):
    """No two cuts of a period have the same points above them, and the dominated one's answer is the smaller."""
    answers = {}
    for r in regions.cuts(space).collect():
        p, s, c = r["period_id"], r["cut_s"], r["cut_c"]
        answers[p, s, c] = frozenset(q for q in spaces()[p - 1] if q[0] >= s and q[1] >= c)
    for period in {k[0] for k in answers}:
        mine = {k: v for k, v in answers.items() if k[0] == period}
        assert len(set(mine.values())) == len(mine) and all(mine.values())
        for a, b in itertools.permutations(mine, 2):
            if a[1] <= b[1] and a[2] <= b[2]:
                assert mine[b] < mine[a]


@pytest.fixture(scope="module")
def baskets(spark):
    rng = random.Random(2)
    rows = [(p, f"{p}-{i}", sorted(x for x in "abcdef" if rng.random() < 0.45)) for p in (1, 2, 3) for i in range(12 + 5 * p)] + [(4, "4-0", [])]
    return rows, spark.createDataFrame(rows, "period_id int, txn_id string, items array<string>")


@pytest.mark.parametrize("miner", ["levelwise", "fpgrowth", "fpgrowth_each", "grouped"])
def test_miners_agree_with_brute_force(baskets, miner):
    rows, txn = baskets
    periods = period_table(txn)
    sizes = {r["period_id"]: r["n_txn"] for r in periods.collect()}
    want = {k: n for k, n in mining.brute_force([(p, i) for p, _, i in rows], 4).items() if n / sizes[k[0]] >= 0.2}
    got = {(r["period_id"], tuple(r["itemset"])): r["cnt"] for r in mining.frequent_itemsets(txn, periods, MiningConfig(Thresholds(0.2, 0.5), 4, miner)).collect()}
    assert got == want
    if miner == "levelwise":
        sets = mining.levelwise(txn, periods, 0.2, 4)
        rules = {(r["period_id"], tuple(r["antecedent"]), tuple(r["consequent"])): r["confidence"] for r in ruleset.derive_rules(sets, periods, 0.5).collect()}
        brute = {}
        for (p, items), z in want.items():
            for k in range(1, len(items)):
                for x in itertools.combinations(items, k):
                    if z / want[p, x] >= 0.5:
                        brute[p, x, tuple(i for i in items if i not in x)] = z / want[p, x]
        assert rules == brute


def test_sound_bounds_hold(baskets):
    _, txn = baskets
    periods = period_table(txn)
    for theta, lam in ((0.1, 0.3), (0.3, 0.1), (0.25, 0.6)):
        rules = ruleset.derive_rules(mining.levelwise(txn, periods, theta, 3), periods, lam)
        bad = rollup.rollup_error(rules, periods, txn, PeriodSpec((("all", 1, 4), ("some", 2, 3))), theta, lam).where("NOT support_holds OR NOT confidence_holds")
        assert bad.count() == 0


def test_batches_are_equal_sized(spark):
    df = spark.range(103).select((F.col("id") / 7).cast("int").alias("day"), "id")
    got = assign_batches(df, F.col("day"), ["day", "id"], 10).orderBy("id").collect()
    assert [r["period_id"] for r in got] == [b + 1 for b in range(10) for _ in range(11 if b < 3 else 10)]


def test_rule_keys_escape_marks(spark):
    df = spark.createDataFrame([(["a|b", "c"], ["x=>y"])], "a array<string>, b array<string>")
    assert df.select(ruleset.rule_key(F.col("a"), F.col("b"))).first()[0] == "a\\pb|c=>x\\ay"


def test_max_rules():
    assert (ruleset.max_rules(2), ruleset.max_rules(2, "printed"), ruleset.max_rules(3)) == (2, 6, 12)
