"""Every catalogue query against its SQL on small tables; and what its plan must look like."""

import duckdb
import pytest

from rulescape.operators import explore
from rulescape.operators.timeline import PeriodSpec
from rulescape.plans.catalog import QUERIES, SQL
from rulescape.plans.costs import explain_text
from rulescape.plans.workloads import index_of

TABLES = "region nation customer supplier part orders lineitem events documents benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def shown(rows):
    return sorted(str(tuple(float(f"{x:.9g}") if isinstance(x, float) else x for x in r)) for r in rows)


#: Text workloads explode on very few documents a period, and low thresholds on few baskets: these run on larger tables.
LARGE = {"rules_w1b", "rules_w4", "rules_w4b", "rules_w8", "rules_w9", "period_sizes_w9"}
LARGER = "/root/testdata/sf0.01"
#: Rules of these baskets reach the confidence, or lie in one period only, on some tables and not on others.
MAY_BE_EMPTY = {"find_regions_only_one"}


@pytest.fixture(scope="module")
def larger_duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{LARGER}/{t}.parquet'")
    return con


#: Left to the driver's run: the same stream is compared with the batch in test_streaming.py, and like workloads are here.
ELSEWHERE = {"stream_rules", "stream_regions", "stream_edges", "stream_mine_index", "rules_w4b", "rules_w8", "period_sizes_w9"}


@pytest.mark.parametrize("name", sorted((set(SQL) & LARGE) - ELSEWHERE))
def test_large_query_equals_sql(spark, larger_duck, name):
    same(QUERIES[name](spark, LARGER), larger_duck, name)


@pytest.mark.parametrize("name", sorted(set(SQL) - LARGE - ELSEWHERE))
def test_query_equals_sql(spark, sf, duck, name):
    same(QUERIES[name](spark, sf), duck, name)


def same(df, duck, name):
    names = sorted(df.columns)
    ran = duck.execute(SQL[name])
    columns = [d[0] for d in ran.description]
    assert sorted(columns) == names
    want = [tuple(row[columns.index(n)] for n in names) for row in ran.fetchall()]
    assert want or name in MAY_BE_EMPTY, "an empty answer shows nothing"
    assert shown([tuple(r) for r in df.select(*names).collect()]) == shown(want)


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL)))
def test_query_runs(spark, sf, name):
    QUERIES[name](spark, sf).collect()


def test_online_plans_prune_periods_and_push_thresholds(spark, sf):
    index = index_of(spark, sf, "w5")
    plan = explain_text(explore.matching_rules(index, 0.1, 0.4, PeriodSpec.each(2, 3), "single"))
    assert "PartitionFilters" in plan and "GreaterThanOrEqual(support,0.1)" in plan and "GreaterThanOrEqual(confidence,0.4)" in plan
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_coarse_queries_read_only_their_periods(spark, sf):
    index = index_of(spark, sf, "w6")
    plan = explain_text(explore.trajectory(index, PeriodSpec((("a", 1, 3), ("b", 4, 6)))))
    assert "PartitionFilters: [period_id" in plan and "CartesianProduct" not in plan


def test_two_labels_of_one_period_stay_apart(spark, sf):
    index = index_of(spark, sf, "w5")
    twice = PeriodSpec((("x", 2, 2), ("y", 2, 2)))
    rows = explore.mine_rules(index, 0.02, 0.2, twice, "exact").groupBy("label").count().collect()
    assert len({r["count"] for r in rows}) == 1 and {r["label"] for r in rows} == {"x", "y"}
    assert explore.find_regions(index, 0.02, 0.2, twice, "exact").count() == 2
    assert explore.find_regions(index, 0.02, 0.2, twice, "only_one").count() == 0
