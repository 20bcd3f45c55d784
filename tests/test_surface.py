"""SQL views, table functions, readers and writers, experiments on small tables."""

from rulescape.functions.sql_surface import register_table_functions, register_views, rules_at
from rulescape.operators.rules import derive_rules
from rulescape.plans import experiments
from rulescape.plans.costs import response_split
from rulescape.plans.workloads import index_of
from rulescape.sources.tables import export_rules, load_basket_lines, write_by_period


def test_views_and_parameters(spark, sf):
    index = index_of(spark, sf, "w5")
    assert {"w5_rules", "w5_regions", "w5_archive"} <= set(register_views(index, "w5_"))
    assert rules_at(spark, 0.1, 0.4, 5, "w5_").count() == index.rules.where("period_id = 5 AND support >= 0.1 AND confidence >= 0.4").count()


def test_table_functions(spark):
    register_table_functions(spark)
    assert spark.sql("SELECT * FROM proper_subsets(array('a', 'b', 'c'))").count() == 6
    got = spark.sql("SELECT * FROM trajectory_rows(13L, array(0.6D, 0.4D, 0.5D), 4)").orderBy("place").collect()
    assert [r["value"] for r in got] == [0.6, 0.6, 0.4, 0.5]


def test_files(spark, sf, tmp_path):
    (tmp_path / "b.txt").write_text("x y x\n\nz\n")
    assert sorted(r["items"] for r in load_basket_lines(spark, str(tmp_path / "b.txt")).collect()) == [[], ["x", "y"], ["z"]]
    rules = index_of(spark, sf, "w5").rules
    write_by_period(rules, str(tmp_path / "rules"))
    write_by_period(rules.where("period_id = 2").limit(1), str(tmp_path / "rules"), dynamic=True)
    again = spark.read.parquet(str(tmp_path / "rules"))
    assert again.where("period_id = 2").count() == 1 and again.where("period_id = 1").count() == rules.where("period_id = 1").count()
    export_rules(rules, str(tmp_path / "csv"), "csv")
    assert spark.read.option("header", True).csv(str(tmp_path / "csv")).count() == rules.count()


def test_experiments_run(spark, sf):
    rows = experiments.mining_queries(spark, sf, "w2", runs=1, systems=("main", "itemset"))
    assert len(rows) == 10 and all(r["seconds"] > 0 for r in rows)
    diff = [r["difference"] for r in experiments.compare_queries(spark, sf, "w2", runs=1, systems=("main",))]
    assert diff == sorted(diff)  # the further apart, the larger
    assert experiments.offline_cost(spark, sf, "w2")["itemsets"] > 0 and experiments.stored_sizes(spark, sf, "w2")["archive_values"] > 0
    assert experiments.region_queries(spark, sf, "w2", runs=1)
    assert experiments.shard_cost(spark, sf, "w5", "click", 1)["shards"] > 0
    split = response_split(index_of(spark, sf, "w5"), 0.1, 0.4, 5)
    assert split["search_rows"] == 1 and split["collect_rows"] > 0 and split["fetch_rows"] > 0
    errors = experiments.rollup_errors(spark, sf, "w5", 5, (0.01, 0.2), (0.1,))
    assert errors[0]["support_error"] <= errors[1]["support_error"] and all(r["support_holds"] == 1.0 == r["confidence_holds"] for r in errors)


def test_single_consequents_are_a_subset(spark, sf):
    index = index_of(spark, sf, "w5")
    one = {r["rule_key"] for r in derive_rules(index.itemsets, index.periods, 0.1, "single").collect()}
    assert one < {r["rule_key"] for r in index.rules.collect()}
