"""Costs and sizes: what the offline phase takes by task, what a query takes, and what is stored."""

from __future__ import annotations

import math
import time
from collections.abc import Callable
from statistics import mean, median

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.index import RuleIndex, answer, dominated, search_region
from ..sources.tables import force


def timed(make: Callable[[], DataFrame], runs: int = 5, warm: int = 1) -> dict[str, float]:
    """Mean and median seconds of a query's plan and run, after warm-up runs."""
    seconds = []
    for at in range(warm + runs):
        began = time.perf_counter()
        force(make())
        if at >= warm:
            seconds.append(time.perf_counter() - began)
    return {"mean": mean(seconds), "median": median(seconds), "runs": runs}


def response_split(index: RuleIndex, s: float, c: float, period: int) -> dict[str, float]:
    """C4: seconds to find the region, to collect what it dominates, and to fetch the rules; and how many of each."""
    out: dict[str, float] = {}
    steps = {
        "search": lambda: search_region(index, s, c, [period]),
        "collect": lambda: dominated(index, period, s, c),
        "fetch": lambda: answer(index, period, s, c),
    }
    for name, make in steps.items():
        began = time.perf_counter()
        out[f"{name}_rows"] = make().count()
        out[f"{name}_s"] = time.perf_counter() - began
    return out


def orders_of_magnitude(slow: float, fast: float) -> float:
    """C5."""
    return math.log10(slow / fast)


def offline_by_task(index: RuleIndex) -> dict[str, float]:
    """Seconds of itemsets, rules, archive and index (locations, regions, edges, grid, shards)."""
    s = index.seconds
    return {"itemsets": s.get("itemsets", 0.0), "rules": s.get("rules", 0.0), "archive": s.get("archive", 0.0), "index": sum(s.get(k, 0.0) for k in ("locations", "regions", "edges", "grid", "shards"))}


def overhead(index: RuleIndex) -> float:
    """What the index costs beyond the itemsets it starts from, as a share of them."""
    by = offline_by_task(index)
    return (by["rules"] + by["archive"] + by["index"]) / by["itemsets"]


def sizes(index: RuleIndex, param: str = "support") -> dict[str, int]:
    """Entries and values kept, against dense histories and the itemset index."""
    n = index.periods.count()
    kept = index.archive.where(F.col("param") == param).agg(F.sum(F.size("vals")).alias("v"), F.count("*").alias("words"), F.count_distinct("rule_key").alias("rules")).first()
    return {
        "itemset_entries": index.itemsets.count(), "rules": kept["rules"], "archive_values": kept["v"] or 0, "archive_words": kept["words"],
        "dense_values": kept["rules"] * n, "rule_entries": index.rules.count(),
    }


def stored_bytes(index: RuleIndex) -> dict[str, int]:
    """C6 in bytes of Parquet on disk, by table."""
    spark = index.rules.sparkSession
    conf = spark.sparkContext._jsc.hadoopConfiguration()
    out = {}
    for name in ("itemsets", "rules", "locations", "archive", "regions", "edges", "grid", "shards"):
        table = getattr(index, name)
        if table is None:
            continue
        paths = [spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f) for f in table.inputFiles()]
        out[name] = sum(p.getFileSystem(conf).getFileStatus(p).getLen() for p in paths)
    return out


def explain_text(df: DataFrame) -> str:
    """The formatted physical plan, for checks of pruning and pushed filters."""
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
