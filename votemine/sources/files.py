"""Readers and writers for transactions and results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from votemine.functions.itemsets import canon, itemset_key
from votemine.session import table
from votemine.sources.baskets import VIEWS, baskets


def read_basket_text(spark: SparkSession, path: str, sep: str = " ") -> DataFrame:
    """A transaction a line; tid is a hash of file and place, stable over retries. Empty lines go."""
    lines = spark.read.text(path).select(F.input_file_name().alias("file"), F.monotonically_increasing_id().alias("at"), F.trim("value").alias("line")).where("line != ''")
    return lines.select(F.xxhash64("file", "at").alias("tid"), canon(F.split("line", sep)).alias("items"))


def read_long(spark: SparkSession, path: str, fmt: str = "csv", schema: str = "tid bigint, item string") -> DataFrame:
    """Long rows (tid, item) in CSV, JSON, ORC or Parquet with an explicit schema."""
    reader = spark.read.schema(schema)
    rows = reader.option("header", True).csv(path) if fmt == "csv" else reader.format(fmt).load(path)
    return baskets(rows, "tid", "item")


def write_result(result: DataFrame, path: str, fmt: str = "parquet", partition_by_size: bool = False) -> None:
    """Parquet or JSON with arrays; CSV with sets as joined strings; `noop` for timing."""
    if fmt == "noop":
        result.write.format("noop").mode("overwrite").save()
        return
    if fmt == "csv":
        for c in [f.name for f in result.schema.fields if f.dataType.typeName() == "array"]:
            result = result.withColumn(c, itemset_key(F.col(c)))
        result.write.mode("overwrite").option("header", True).csv(path)
        return
    writer = result.withColumn("size", F.size("items")).write.partitionBy("size") if partition_by_size else result.write
    writer.mode("overwrite").format(fmt).save(path)


def register_views(spark: SparkSession, sf_dir: str) -> list[str]:
    """All tables and basket views under their names for SQL."""
    names = "region nation customer supplier part orders lineitem events documents labels".split()
    for name in names:
        table(spark, sf_dir, name).createOrReplaceTempView(name)
    for name, make in VIEWS.items():
        make(spark, sf_dir).createOrReplaceTempView(name)
    return [*names, *VIEWS]
