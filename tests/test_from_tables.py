"""Queries over small stored tables read the given tables, not what an earlier query of the session left."""

import duckdb
import pytest

from rulescape.plans import catalog, workloads
from rulescape.plans.catalog import FROM_TABLES, QUERIES, SQL


def shown(rows):
    return sorted(str(tuple(float(f"{x:.9g}") if isinstance(x, float) else x for x in r)) for r in rows)


def test_a_changed_table_changes_the_answer(spark, sf, tmp_path):
    """The same path with other rows: an index of the session would still give the first answer."""
    events = spark.read.parquet(f"{sf}/events.parquet")
    for part in (0, 1):
        events.where(f"user_id % 3 <> {part}").write.mode("overwrite").parquet(str(tmp_path / "events.parquet"))
        spark.catalog.refreshByPath(str(tmp_path / "events.parquet"))
        con = duckdb.connect()
        con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
        df = QUERIES["locations_w5"](spark, str(tmp_path))
        ran = con.execute(SQL["locations_w5"])
        names = [x[0] for x in ran.description]
        assert shown(tuple(r) for r in df.select(*names).collect()) == shown(ran.fetchall())


def test_what_the_session_holds_stays(spark, sf, monkeypatch):
    seen = []
    real = workloads.period_table
    monkeypatch.setattr(workloads, "period_table", lambda txn: seen.append(1) or real(txn))
    held = workloads.transactions(spark, sf, "w6")
    seen.clear()
    assert QUERIES["granularity_quarters"](spark, sf).count() == held[1].count() and seen == [1]
    assert workloads.transactions(spark, sf, "w6") is held and seen == [1]
    assert set(QUERIES) >= FROM_TABLES


def test_max_rules_counts_the_orders(spark, sf):
    rows = QUERIES["max_rules"](spark, sf).collect()
    orders = spark.read.parquet(f"{sf}/lineitem.parquet").select("l_orderkey").distinct().count()
    assert sum(r["baskets"] for r in rows) == orders
    assert {(r["n"], r["exact"], r["printed"]) for r in rows} >= {(2, 2, 6)}


@pytest.mark.parametrize("name", sorted(FROM_TABLES))
def test_nothing_held_is_found(monkeypatch, name):
    """Each of them asks for its workload while the session's memory is out of sight."""

    class Asked(Exception):
        pass

    def asked(*_, **__):
        raise Asked(dict(workloads._built))

    held = {("app", "path"): "index"}
    monkeypatch.setattr(workloads, "_built", held)
    for maker in ("index_of", "transactions"):
        monkeypatch.setattr(catalog, maker, asked)
    with pytest.raises(Asked) as found:
        QUERIES[name](None, "path")
    assert found.value.args == ({},) and held == {("app", "path"): "index"} and name in SQL
