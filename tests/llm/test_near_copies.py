"""Near copies: fingerprints give the first candidates, and a text beside a large class makes no row for each member."""

import random

import numpy as np
import pyarrow as pa

from rulescape.llm import simhash


def table(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, text string")


def test_fingerprint_links_are_checked_first(spark, monkeypatch):
    """Of copies with one word changed at the end of a long text, the fingerprints' links go to the check before any other."""
    rng = random.Random(4)
    base = [f"w{rng.randrange(5000)}" for _ in range(900)]
    rows = [(i, " ".join([*base, f"end{i}"])) for i in range(12)] + [(100 + i, f"other text {i} " * 9) for i in range(5)]
    seen = []
    real = simhash._checked

    def checked(texts, edges, *more):
        seen.append({tuple(r) for r in edges.select("a", "b").collect()})
        return real(texts, edges, *more)

    monkeypatch.setattr(simhash, "_checked", checked)
    got = {(r["doc_id"], r["component_id"]) for r in simhash.near_copy_classes(table(spark, rows)).collect()}
    assert got == {(i, 0) for i in range(12)}
    linked = {r["doc_id"] for r in simhash.near_duplicates(table(spark, rows)).where("component_id = 0").collect()}
    assert linked == set(range(12)) and {a for a, _ in seen[0]} == set(range(1, 12))
    assert all(not (edges & {(a, b) for a in range(12) for b in range(12)}) for edges in seen[1:])


def test_a_text_beside_a_large_class_makes_few_rows():
    """One shingle is held by a class of 2000 and by 20 texts that share nothing else: none of 40,000 pairs leaves the task."""
    rng = np.random.default_rng(1)
    one = np.unique(rng.integers(0, 2**63, 150, dtype=np.uint64))
    strange = [np.unique(rng.integers(0, 2**63, 150, dtype=np.uint64)) for _ in range(20)]
    near = np.append(one[:-3], rng.integers(0, 2**63, 3, dtype=np.uint64))
    sets = [one] * 2000 + strange + [near]
    n = len(sets)
    columns = {
        "key": np.zeros(n, np.int64), "tile": np.zeros(n, np.int32), "id": np.arange(n), "size": np.full(n, 150, np.int32),
        "place": np.zeros(n, np.int32), "label": np.append(np.zeros(2000, np.int64), np.arange(2000, n)),
    }
    columns["parity"] = [simhash._parities(x) for x in sets]
    batch = pa.RecordBatch.from_arrays([pa.array(x) for x in columns.values()], list(columns))
    found = [tuple(r.values()) for out in simhash._meet_rest(0.8)(iter([batch])) for r in out.to_pylist()]
    assert sorted(set(found)) == [(n - 1, i) for i in range(2000)]


def test_folded_maps_add_no_differing_bit():
    rng = np.random.default_rng(2)
    whole = np.unique(rng.integers(0, 2**63, 3000, dtype=np.uint64))
    part = whole[:2500]
    x, y = (int.from_bytes(simhash._folded(simhash._parities(s)), "little") for s in (whole, part))
    assert len(simhash._folded(simhash._parities(whole))) == simhash.LEAST_WIDTH // 8 and (x ^ y).bit_count() <= 500
