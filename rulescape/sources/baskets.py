"""Baskets from the given tables: (period_id, txn_id, item) and the periods they fall in.

Transactions without items still count in their period, so periods are sized from the transactions, not from the items.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.timeline import assign_batches, assign_calendar, assign_periods, id_units
from .tables import load_table

#: Item of an order line at each level of the product hierarchy.
LEVELS = {
    "brand": lambda: F.col("p_brand"),
    "type": lambda: F.col("p_type"),
    "brand_type": lambda: F.concat_ws("/", "p_brand", "p_type"),
    "part": lambda: F.col("p_partkey").cast("string"),
}


def order_lines(spark, sf_dir: str, level: str) -> DataFrame:
    """txn_id (order), custkey, ts, item: distinct items of orders; order lines repeat."""
    orders = load_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    lines = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    parts = load_table(spark, sf_dir, "part").select("p_partkey", LEVELS[level]().alias("item"))
    return (
        lines.join(parts, lines["l_partkey"] == parts["p_partkey"])
        .join(orders, lines["l_orderkey"] == orders["o_orderkey"])
        .select(F.col("o_orderkey").alias("txn_id"), F.col("o_custkey").alias("custkey"), F.col("o_orderdate").alias("ts"), "item")
        .distinct()
    )


def order_baskets(spark, sf_dir: str, level: str, batches: int, by_customer: bool = False) -> DataFrame:
    """Orders (or customers within a batch) as baskets, in equal batches by date and key; orders without lines stay out."""
    lines = order_lines(spark, sf_dir, level)
    orders = lines.select("txn_id", "ts").distinct()
    placed = assign_batches(orders, [F.floor(F.col("txn_id") / 1_000_000), F.col("ts")], ["ts", "txn_id"], batches).select("txn_id", "period_id")
    txn = F.col("custkey") if by_customer else F.col("txn_id")
    return lines.join(placed, "txn_id").select("period_id", txn.cast("string").alias("txn_id"), "item").distinct()


def month_baskets(spark, sf_dir: str, level: str = "type") -> DataFrame:
    """Orders by calendar month."""
    return assign_calendar(order_lines(spark, sf_dir, level), "ts", "month").select("period_id", F.col("txn_id").cast("string").alias("txn_id"), "item")


def event_baskets(spark, sf_dir: str, origin: str = "2024-01-01", days: int = 7) -> DataFrame:
    """A user's day is a basket of event types, in tumbling windows."""
    events = load_table(spark, sf_dir, "events").select("ts", "user_id", "event_type")
    placed = assign_periods(events, "ts", days, origin).where("event_type IS NOT NULL")
    return placed.select("period_id", F.concat_ws("/", "user_id", F.to_date("ts").cast("string")).alias("txn_id"), F.col("event_type").alias("item")).distinct()


def words(text: Column) -> Column:
    return F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit("[a-z]+"), F.lit(0)))


def document_baskets(spark, sf_dir: str, batches: int, labels: bool = False) -> DataFrame:
    """Documents as baskets of distinct words, in equal batches by id; ``labels`` adds what is known of a document as items."""
    docs = load_table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    items = words("text")
    if labels:
        known = load_table(spark, sf_dir, "labels").groupBy("doc_id").agg(F.max("quality").alias("q"), F.max("toxic").alias("t"))
        docs = docs.join(known, "doc_id", "left")
        tags = [F.concat(F.lit(f"{name}="), F.col(c).cast("string")) for name, c in (("lang", "lang"), ("source", "source"), ("quality", "q"), ("toxic", "t"))]
        items = F.concat(F.coalesce(items, F.array()), F.array_compact(F.array(*tags)))
    placed = assign_batches(docs.withColumn("items", items).drop("text"), id_units("doc_id"), ["doc_id"], batches)
    return placed.select("period_id", F.col("doc_id").cast("string").alias("txn_id"), F.explode("items").alias("item")).distinct()


def attribute_baskets(spark, sf_dir: str, batches: int) -> DataFrame:
    """Orders as baskets of attribute=value items of the order and its customer."""
    orders = load_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderstatus", "o_orderpriority")
    customers = load_table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    nations = load_table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    regions = load_table(spark, sf_dir, "region").select("r_regionkey", "r_name")
    full = (
        orders.join(customers, F.col("o_custkey") == F.col("c_custkey"))
        .join(nations, F.col("c_nationkey") == F.col("n_nationkey"))
        .join(regions, F.col("n_regionkey") == F.col("r_regionkey"))
    )
    tags = [F.concat(F.lit(f"{k}="), F.col(c)) for k, c in (("pri", "o_orderpriority"), ("st", "o_orderstatus"), ("seg", "c_mktsegment"), ("reg", "r_name"))]
    placed = assign_batches(full.withColumn("items", F.array_compact(F.array(*tags))), [F.floor(F.col("o_orderkey") / 1_000_000), F.to_date("o_orderdate")], ["o_orderdate", "o_orderkey"], batches)
    return placed.select("period_id", F.col("o_orderkey").cast("string").alias("txn_id"), F.explode("items").alias("item"))


def conversation_baskets(spark, sf_dir: str, batches: int) -> DataFrame:
    """Conversations as baskets of roles and of the words of their whole texts, in equal batches by id."""
    rows = load_table(spark, sf_dir, "conversations").select("conv_id", "role", "text")
    flat = rows.select("conv_id", F.explode(F.concat(F.array(F.concat(F.lit("role="), "role")), F.coalesce(words("text"), F.array()))).alias("item")).where("item IS NOT NULL").distinct()
    placed = assign_batches(rows.select("conv_id").distinct(), id_units("conv_id"), ["conv_id"], batches)
    return flat.join(placed, "conv_id").select("period_id", F.col("conv_id").cast("string").alias("txn_id"), "item")


def replicated(baskets: DataFrame, times: int) -> DataFrame:
    """Every basket ``times`` times under new ids; supports stay."""
    copies = F.explode(F.sequence(F.lit(1), F.lit(times)))
    return baskets.withColumn("_copy", copies).withColumn("txn_id", F.concat_ws("#", "txn_id", F.col("_copy").cast("string"))).drop("_copy")


def json_items(events: DataFrame, path: str) -> DataFrame:
    """event_id, item: values of a JSON field as items."""
    return events.select("event_id", F.concat(F.lit(f"{path}="), F.get_json_object("props", f"$.{path}")).alias("item")).where("item IS NOT NULL")
