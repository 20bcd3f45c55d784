"""Mixing sources to target weights, with DataFrame functions only.

Every document gets a key that is random in its id; within a source, documents are put in key order by range buckets,
running totals come from two prefix sums (over buckets, then inside a bucket), and a source's last epoch is cut at its
exact budget.  A hot source is just more buckets, so no task holds a source.

Targets: a share of all words by weight; a source's target stops at ``max_epochs`` times its words, the excess going
to the other sources by weight until none is above.  That is a water level: target = min(stop, level x weight), and the
level follows from one pass over the sources in order of stop / weight.

Defined results: a null text has size 0 and takes 0 words; rows with a null id take no part; a null source is a source,
the last; sources without words get target 0; repeated rows are separate documents in no particular order between them.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import fresh_names, partitions_for, stash

#: A word: what lies between ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"
#: Rows that a range bucket holds at most, on average.
BUCKET_ROWS = 4096


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, weights: Sequence[float], share: float, max_epochs: float) -> DataFrame:
    """source, source_size, weight, target of a table of (source, size); weights repeat over the sources in code point order.

    Works on one row per source from the first aggregation on.
    """
    totals = sizes.groupBy("source").agg(F.sum("size").cast("long").alias("source_size"))
    place = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    weight = F.element_at(F.array(*(F.lit(float(w)) for w in weights)), (place % len(weights) + 1).cast("int"))
    stop = F.col("source_size") * F.lit(float(max_epochs))
    by_ratio = Window.orderBy((F.col("stop") / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    all_rows = Window.partitionBy()
    filled = F.coalesce(F.sum("stop").over(before), F.lit(0.0))
    left = F.sum("weight").over(all_rows) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))
    ranked = totals.withColumn("weight", weight).withColumn("stop", stop)
    level = (F.sum("source_size").over(all_rows) * F.lit(float(share)) - filled) / left
    ranked = ranked.withColumn("level", level).withColumn("place", F.row_number().over(by_ratio))
    # A source is at its stop while the level that the sources from it on would share is not below its own ratio.
    free = F.col("level") * F.col("weight") < F.col("stop")
    water = F.min(F.when(free, F.struct(F.col("place"), F.col("level")))).over(all_rows)
    return ranked.withColumn("water", water["level"]).select(
        "source", "source_size", "weight",
        F.when(F.col("water").isNull(), F.col("stop")).otherwise(F.least(F.col("stop"), F.col("water") * F.col("weight"))).alias("target"),
    )


def mix_to_weights(
    docs: DataFrame,
    weights: Sequence[float] = (5, 2, 1),
    share: float = 1.5,
    max_epochs: float = 2.0,
    id_col: str = "doc_id",
    text_col: str = "text",
    source_col: str = "source",
) -> DataFrame:
    """doc_id, source, size, source_size, target, taken: the words that the mix takes of each document, repeats counted.

    A source is taken whole floor(target / source_size) times; the rest of its target is taken from the front of its
    random order, and the document at the cut gives just the words still missing.
    """
    return _mixed(docs, weights, share, max_epochs, id_col, text_col, source_col).drop("text_key")


def _mixed(docs: DataFrame, weights: Sequence[float], share: float, max_epochs: float, id_col: str, text_col: str, source_col: str, keyed_by_text: bool = False) -> DataFrame:
    """The same, and text_key: a hash of the text where rows with one id are to be told apart."""
    text_key = F.xxhash64(F.col(text_col)) if keyed_by_text else F.lit(0).cast("long")
    rows = docs.select(
        F.col(id_col).cast("long").alias("doc_id"), F.col(source_col).cast("string").alias("source"), word_count(F.col(text_col)).alias("size"), text_key.alias("text_key")
    ).where("doc_id IS NOT NULL")
    sized = stash(rows, "mix-sizes", compact=True)
    targets = source_targets(sized, weights, share, max_epochs)
    buckets = max(4 * partitions_for(sized), -(-sized.count() // BUCKET_ROWS))
    keyed = sized.withColumn("key", F.md5(F.col("doc_id").cast("string")))
    unit = F.conv(F.substring("key", 1, 8), 16, 10).cast("double") / F.lit(float(1 << 32))
    keyed = keyed.withColumn("bucket", F.floor(unit * buckets).cast("long"))
    sums = keyed.groupBy("source", "bucket").agg(F.sum("size").alias("bucket_size"))
    up_to = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = sums.withColumn("start", F.coalesce(F.sum("bucket_size").over(up_to), F.lit(0)))
    plan = starts.join(F.broadcast(targets) if _few_sources(targets) else targets, starts["source"].eqNullSafe(targets["source"])).select(
        starts["source"].alias("s"), F.col("bucket").alias("b"), "start", "source_size", "target"
    )
    inside = Window.partitionBy("source", "bucket").orderBy("key", "doc_id", "text_key").rowsBetween(Window.unboundedPreceding, -1)
    placed = keyed.withColumn("inner", F.coalesce(F.sum("size").over(inside), F.lit(0)))
    joined = placed.join(plan, (placed["bucket"] == plan["b"]) & placed["source"].eqNullSafe(plan["s"]))
    budget = F.round("target").cast("long")
    epochs = F.when(F.col("source_size") > 0, F.floor(budget / F.col("source_size"))).otherwise(0).cast("long")
    rest = budget - F.col("epochs") * F.col("source_size")
    part = F.greatest(F.lit(0), F.least(F.col("size"), rest - F.col("start") - F.col("inner")))
    return joined.withColumn("epochs", epochs).select(
        "doc_id", "text_key", "source", "size", "source_size", "target", (F.col("epochs") * F.col("size") + part).cast("long").alias("taken")
    )


def _few_sources(targets: DataFrame, most: int = 10_000) -> bool:
    """Whether the table of sources is small enough to broadcast; it is counted, not guessed."""
    return targets.limit(most + 1).count() <= most


def take_mix(
    docs: DataFrame, weights: Sequence[float] = (5, 2, 1), share: float = 1.5, max_epochs: float = 2.0, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source"
) -> DataFrame:
    """The mixed rows, with all columns of docs: a document once for each time it is taken whole, and, where the
    budget cuts it, once more with the words still missing.  Documents without words are not taken.  Rows that share an id
    are separate documents, each taken as far as its own place in the mix says."""
    number, key, source, nth, size, taken, cut = fresh_names(docs, "_id", "_key", "_source", "_nth", "_size", "_taken", "_cut")
    again = not docs.where(F.col(id_col).isNotNull()).groupBy(F.col(id_col).cast("long").alias(number)).agg(F.count("*").alias(nth)).where(F.col(nth) > 1).isEmpty()
    mixed = _mixed(docs, weights, share, max_epochs, id_col, text_col, source_col, again)
    alike = ["doc_id", "text_key", "source"]
    if again:  # rows equal in id, text and source are interchangeable: the n-th of them is the n-th of the mix
        mixed = mixed.withColumn(nth, F.row_number().over(Window.partitionBy(*alike).orderBy(F.desc("taken"))))
        of_row = Window.partitionBy(F.col(id_col).cast("long"), F.xxhash64(F.col(text_col)), F.col(source_col).cast("string")).orderBy(F.lit(0))
        docs_in = docs.withColumn(nth, F.row_number().over(of_row))
    else:
        mixed, docs_in = mixed.withColumn(nth, F.lit(1)), docs
    part = mixed.where("taken > 0").select(
        F.col("doc_id").alias(number), F.col("text_key").alias(key), F.col("source").alias(source), F.col("size").alias(size), F.col("taken").alias(taken), F.col(nth).alias(f"{nth}2")
    )
    same = F.col(id_col).cast("long") == F.col(number)
    if again:
        same = same & (F.xxhash64(F.col(text_col)) == F.col(key)) & F.col(source_col).cast("string").eqNullSafe(F.col(source)) & (F.col(nth) == F.col(f"{nth}2"))
    whole = F.floor(F.col(taken) / F.col(size)).cast("int")
    left = (F.col(taken) % F.col(size)).cast("int")
    parts = F.concat(F.array_repeat(F.lit(0), whole), F.when(left > 0, F.array(left)).otherwise(F.array().cast("array<int>")))
    words = F.array_join(F.slice(F.regexp_extract_all(F.col(text_col), F.lit(WORD), F.lit(0)), 1, F.col(cut)), " ")
    rows = docs_in.join(part, same).withColumn(cut, F.explode(parts))
    return rows.withColumn(text_col, F.when(F.col(cut) > 0, words).otherwise(F.col(text_col))).select(*(F.col(f"`{c}`") for c in docs.columns))
