"""Reading and writing transactions: basket text, Parquet, bucketed vertical tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from itemspark.baskets import Baskets


def write_basket_lines(b: Baskets, path: str, sep: str = " ") -> None:
    """One transaction a line, items in order, as public collections of such data have it."""
    b.pairs.groupBy("tid").agg(F.array_join(F.array_sort(F.collect_set("item")), sep).alias("value")).select("value").write.text(path)


def read_basket_lines(spark: SparkSession, path: str, sep: str = " ") -> Baskets:
    """A transaction for each line that isn't blank; its id is any unique number."""
    lines = spark.read.text(path).filter(F.trim("value") != "").select(F.monotonically_increasing_id().alias("tid"), F.split(F.trim("value"), sep).alias("items"))
    return Baskets.from_columns(lines.select("tid", F.explode("items").alias("item")).filter("item <> ''"), "tid", "item")


def write_json_lines(b: Baskets, path: str) -> None:
    """One object {tid, items} a line."""
    b.pairs.groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items")).write.json(path)


def read_json_lines(spark: SparkSession, path: str, tid: str = "long") -> Baskets:
    """Objects {tid, items}; with a schema stated, the text is read once."""
    rows = spark.read.schema(f"tid {tid}, items array<string>").json(path)
    return Baskets.from_columns(rows.select("tid", F.explode("items").alias("item")), "tid", "item")


def write_csv_pairs(b: Baskets, path: str) -> None:
    b.pairs.write.option("header", True).csv(path)


def read_csv_pairs(spark: SparkSession, path: str, tid: str = "long") -> Baskets:
    """Lines tid,item below a header."""
    return Baskets.from_columns(spark.read.schema(f"tid {tid}, item string").option("header", True).option("enforceSchema", False).csv(path), "tid", "item")


def write_vertical(payload: DataFrame, name: str, buckets: int = 64) -> None:
    """A table bucketed and sorted by shard: joins of a shard's payloads need no shuffle."""
    payload.write.bucketBy(buckets, "shard").sortBy("shard", "node").mode("overwrite").saveAsTable(name)


def write_freq(freq: DataFrame, path: str) -> None:
    """Itemsets by level."""
    freq.write.partitionBy("k").parquet(path)


def read_freq(spark: SparkSession, path: str, k: int | None = None) -> DataFrame:
    """Itemsets of all levels, or of one, whose folder alone is read."""
    freq = spark.read.schema("itemset string, support long, k int").parquet(path).select("itemset", "k", "support")
    return freq.filter(F.col("k") == k) if k is not None else freq
