"""Basket views: transactions (tid, items) built from the tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from votemine.functions.itemsets import bin_item, canon, tag_items
from votemine.session import table


def baskets(rows: DataFrame, tid: str, item: str) -> DataFrame:
    """Long rows (tid, item) to transactions; nulls and repeats go."""
    return rows.where(F.col(item).isNotNull()).groupBy(F.col(tid).alias("tid")).agg(F.array_sort(F.collect_set(item)).alias("items"))


def _lines(spark: SparkSession, sf_dir: str, *part: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    return lines.join(table(spark, sf_dir, "part").select("p_partkey", *part), F.col("l_partkey") == F.col("p_partkey"))


def order_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baskets(_lines(spark, sf_dir, "p_type"), "l_orderkey", "p_type")


def order_brands(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baskets(_lines(spark, sf_dir, "p_brand"), "l_orderkey", "p_brand")


def order_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baskets(_lines(spark, sf_dir, "p_name"), "l_orderkey", "p_name")


def order_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").cast("string").alias("item"))
    return baskets(rows, "l_orderkey", "item")


def mixed_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Long rows of order_mixed: four tagged items a line."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_returnflag", "l_linestatus")
    both = lines.join(table(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    tagged = F.array(F.concat(F.lit("b:"), "p_brand"), F.concat(F.lit("t:"), "p_type"), F.concat(F.lit("r:"), "l_returnflag"), F.concat(F.lit("s:"), "l_linestatus"))
    return both.select("l_orderkey", F.explode(tagged).alias("item"))


def order_mixed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baskets(mixed_lines(spark, sf_dir), "l_orderkey", "item")


def line_attrs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A transaction for each line, without a shuffle; order and line number do not tell lines apart, so tid is the row's place in the scan."""
    rows = table(spark, sf_dir, "lineitem").select(
        F.monotonically_increasing_id().alias("tid"),
        canon(F.array(
            F.concat(F.lit("rf:"), "l_returnflag"), F.concat(F.lit("ls:"), "l_linestatus"),
            F.concat(F.lit("disc:"), F.round(F.col("l_discount") * 100).cast("int").cast("string")), F.concat(F.lit("tax:"), F.round(F.col("l_tax") * 100).cast("int").cast("string")),
            F.concat(F.lit("qty:"), F.floor(F.col("l_quantity") / 10).cast("string")), F.concat(F.lit("year:"), F.year("l_shipdate").cast("string")),
        )).alias("items"),
    )
    return rows


def customer_brands(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    rows = _lines(spark, sf_dir, "p_brand").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return baskets(rows, "o_custkey", "p_brand")


def _user_day(events: DataFrame) -> DataFrame:
    day = F.datediff(F.to_date("ts"), F.lit("2024-01-01"))
    return events.withColumn("tid", F.col("user_id") * 1000 + day)


def user_day_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baskets(_user_day(table(spark, sf_dir, "events").select("ts", "user_id", "event_type")), "tid", "event_type")


def user_day_kinds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Event type with the bucket of the number in the JSON column."""
    rows = _user_day(table(spark, sf_dir, "events").select("ts", "user_id", "event_type", "props"))
    number = F.get_json_object("props", "$.k").cast("int")
    return baskets(rows.withColumn("item", F.concat("event_type", F.lit(":"), F.floor(number / 10).cast("string"))), "tid", "item")


def doc_head_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct words of whole texts; the name is from the time when only the head was read."""
    words = F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))
    return table(spark, sf_dir, "documents").where("text is not null").select(F.col("doc_id").alias("tid"), canon(words).alias("items")).where(F.size("items") > 0)


def embedding_peaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    peaks = F.filter(F.transform("embedding", lambda v, i: F.when(v > 0.1, i.cast("string"))), lambda x: x.isNotNull())
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("tid"), canon(peaks).alias("items")).where(F.size("items") > 0)


def page_tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    tags = F.regexp_extract_all("html", F.lit("<([a-z0-9]+)"), F.lit(1))
    return table(spark, sf_dir, "pages").where("html is not null").select(F.col("page_id").alias("tid"), canon(tags).alias("items")).where(F.size("items") > 0)


def order_context(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Status, priority, market segment and region of each order."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"))
    customers = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", F.col("c_mktsegment").alias("segment"))
    nations = table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    regions = table(spark, sf_dir, "region").select("r_regionkey", F.col("r_name").alias("region"))
    rows = (
        orders.join(customers, F.col("o_custkey") == F.col("c_custkey"))
        .join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(regions), F.col("n_regionkey") == F.col("r_regionkey"))
    )
    return rows.select(F.col("o_orderkey").alias("tid"), tag_items(["status", "priority", "segment", "region"]).alias("items"))


def label_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of labelled documents with their classes as items."""
    labels = table(spark, sf_dir, "labels").select(F.col("doc_id").alias("tid"), F.array(F.concat(F.lit("quality="), F.col("quality").cast("string")), F.concat(F.lit("toxic="), F.col("toxic").cast("string"))).alias("classes"))
    return doc_head_words(spark, sf_dir).join(labels, "tid").select("tid", canon(F.concat("items", "classes")).alias("items"))


VIEWS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (order_types, order_brands, order_mixed, order_parts, order_names, line_attrs, customer_brands, user_day_events, user_day_kinds, doc_head_words, embedding_peaks, page_tags, order_context, label_items)
}


def basket(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    return VIEWS[view](spark, sf_dir)


__all__ = ["VIEWS", "basket", "baskets", "bin_item"]
