"""The archive: worked codes, and equality with encoding from scratch on random series."""

import random

from rulescape.operators import archive

SERIES = {"R1": [0.5, 0.5, 0.5, 0.6], "R2": [0.4, 0.3, 0.3, 0.3], "R3": [0.6, 0.6, 0.4, 0.5], "R4": [0.5, 0.3, 0.2, 0.3], "R5": [0.7, 0, 0, 0], "R6": [0, 0, 0, 0.8]}


def tables(spark, series, n=1000):
    length = len(next(iter(series.values())))
    rows = [(k, j + 1, float(v)) for k, vs in series.items() for j, v in enumerate(vs) if v]
    return spark.createDataFrame(rows, "rule_key string, period_id int, support double"), spark.createDataFrame([(j + 1, n) for j in range(length)], "period_id int, n_txn long")


def codes(df):
    return {(r["rule_key"], r["segment_id"]): (r["bits"], list(r["vals"])) for r in df.collect()}


def test_worked_codes(spark):
    got = codes(archive.encode(*tables(spark, SERIES), "support"))
    assert [got[f"R{i}", 0][0] for i in range(1, 7)] == [9, 3, 13, 15, 3, 9]
    assert [got[f"R{i}", 0][1] for i in range(1, 7)] == [[0.5, 0.6], [0.4, 0.3], [0.6, 0.4, 0.5], [0.5, 0.3, 0.2, 0.3], [0.7, 0], [0, 0.8]]


def test_access_purge_merge_append(spark):
    rules, periods = tables(spark, SERIES)
    held = archive.encode(rules, periods, "support")
    assert {r["rule_key"]: r["value"] for r in archive.access(held, 3).collect()}["R1"] == 0.5
    assert codes(archive.purge(held, 1))["R3", 0] == (7, [0.6, 0.4, 0.5])
    assert codes(archive.merge_periods(held, periods, 2, 3))["R2", 0] == (3, [0.4, 0.3])
    new = spark.createDataFrame([("R1", 0.6), ("R2", 0.2), ("R7", 0.4)], "rule_key string, support double")
    after = codes(archive.append_period(held, new, 5, "support"))
    assert after["R1", 0] == (9, [0.5, 0.6]) and after["R2", 0] == (19, [0.4, 0.3, 0.2])
    assert after["R5", 0] == (3, [0.7, 0.0]) and after["R7", 0] == (17, [0.0, 0.4])


def test_random_series_by_segments(spark):
    rng = random.Random(4)
    for length, segment in ((9, 62), (20, 7), (70, 62)):
        series = {f"r{i}": [rng.choice([0, 0, 0.1, 0.2, 0.3]) for _ in range(length)] for i in range(25)}
        series = {k: v for k, v in series.items() if any(v)}
        rules, periods = tables(spark, series)
        held = archive.encode(rules, periods, "support", segment)
        for r in archive.decode(held, length, segment).collect():
            assert series[r["rule_key"]][r["period_id"] - 1] == r["value"]
        # Appending one period after the other gives the same words.
        grown = archive.encode(rules.where("period_id = 1"), periods.where("period_id = 1"), "support", segment)
        if length == 20:
            for p in range(2, length + 1):
                grown = spark.createDataFrame(archive.append_period(grown, rules.where(f"period_id = {p}"), p, "support", segment).collect(), held.schema)
            want = {k: v for k, v in codes(held).items()}
            assert {k: v for k, v in codes(grown).items() if any(v[1])} == want
        k = 5
        cut = {name: v[k:] for name, v in series.items() if any(v[k:])}
        want = codes(archive.encode(*tables(spark, cut), "support", segment))
        assert codes(archive.purge_segments(held, k, length, segment)) == want


def test_naive_and_tilted(spark):
    rules, periods = tables(spark, SERIES)
    assert {r["rule_key"]: list(r["vals"]) for r in archive.naive_archive(rules, periods, "support").collect()} == {k: [float(x) for x in v] for k, v in SERIES.items()}
    months = spark.createDataFrame([(p, 10) for p in range(1, 13)], "period_id int, n_txn long")
    log = {r["period_id"]: r["coarse_id"] for r in archive.tilted_groups(months, base=2).collect()}
    assert log[12] == max(log.values()) and log[11] == log[10] == log[12] - 1 and log[1] == 1
    natural = {r["period_id"]: r["coarse_id"] for r in archive.tilted_groups(months, schedule=[(1, 4), (4, 0)]).collect()}
    assert [natural[p] for p in range(1, 13)] == [1, 1, 1, 1, 2, 2, 2, 2, 3, 4, 5, 6]


def test_merge_of_any_length(spark):
    rng = random.Random(8)
    for length, segment, low, high in ((80, 62, 1, 2), (80, 62, 66, 70), (17, 7, 6, 9)):
        sizes = [rng.randint(40, 60) for _ in range(length)]
        counts = {f"r{i}": [rng.choice([0, 0, 5, 10, 20]) for _ in range(length)] for i in range(12)}
        bodies = {k: [z + rng.randint(0, 9) if z else 0 for z in v] for k, v in counts.items()}
        flat = [(k, p + 1, z, bodies[k][p], z / sizes[p], z / bodies[k][p]) for k, v in counts.items() for p, z in enumerate(v) if z]
        rules = spark.createDataFrame(flat, "rule_key string, period_id int, z_cnt long, x_cnt long, support double, confidence double")
        periods = spark.createDataFrame([(p + 1, n) for p, n in enumerate(sizes)], "period_id int, n_txn long")
        held = archive.encode(rules, periods, "support", segment).unionByName(archive.encode(rules, periods, "confidence", segment))
        to = [p if p < low else low if p <= high else p - high + low for p in range(1, length + 1)]
        merged = {}
        for k, p, z, x, _, _ in flat:
            a, b = merged.get((k, to[p - 1]), (0, 0))
            merged[k, to[p - 1]] = a + z, b + x
        n_of = {}
        for p, n in enumerate(sizes):
            n_of[to[p]] = n_of.get(to[p], 0) + n
        want = spark.createDataFrame([(k, p, z / n_of[p], z / x) for (k, p), (z, x) in merged.items()], "rule_key string, period_id int, support double, confidence double")
        after = spark.createDataFrame([(p, n) for p, n in n_of.items()], "period_id int, n_txn long")
        for param in ("support", "confidence"):
            got = codes(archive.merge_periods(held, periods, low, high, param, segment))
            assert got == codes(archive.encode(want, after, param, segment)), (length, segment, low, high, param)
