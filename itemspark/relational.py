"""Relational operators around the miners."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Rows up to which one side of a nested loop may be sent everywhere.
SMALL = 10_000


def join_eq(a: DataFrame, b: DataFrame, on: str | list[str], how: str = "inner", strategy: str | None = None) -> DataFrame:
    """Equi join; strategy: "merge", "shuffle_hash" or "broadcast" (checked by the caller), or Spark's own choice."""
    return a.join(b.hint(strategy) if strategy else b, on, how)


def join_theta(a: DataFrame, b: DataFrame, key: str, predicate: Column) -> DataFrame:
    """Equal key and a predicate over aliases ``a`` and ``b``: never a bare product."""
    x, y = a.alias("a"), b.alias("b")
    return x.join(y, (F.col(f"a.{key}") == F.col(f"b.{key}")) & predicate)


def join_cross_small(a: DataFrame, b: DataFrame) -> DataFrame:
    """All pairs with a side of at most SMALL rows, else an error."""
    if b.limit(SMALL + 1).count() > SMALL:
        raise ValueError(f"the smaller side has more than {SMALL} rows")
    return a.crossJoin(F.broadcast(b))


def keep_in(a: DataFrame, b: DataFrame, on: Column | str | list[str]) -> DataFrame:
    """Rows of a with a partner in b, each once."""
    return a.join(b, on, "left_semi")


def drop_in(a: DataFrame, b: DataFrame, on: Column | str | list[str]) -> DataFrame:
    """Rows of a without a partner in b; those with a null key stay."""
    return a.join(b, on, "left_anti")


def join_interval(a: DataFrame, b: DataFrame, key: str | None, ta: str, tb: str, days: int) -> DataFrame:
    """Rows of equal key (of any key, if None) whose times are at most ``days`` apart.

    Times are cut into buckets of the width and b is copied to the neighbouring buckets, so a
    frequent key is spread over its buckets.
    """
    width = days * 86_400
    bucket = lambda t: F.floor(F.unix_timestamp(t) / width)
    x = a.withColumn("__b", bucket(ta))
    y = b.withColumn("__b", F.explode(F.array(bucket(tb) - 1, bucket(tb), bucket(tb) + 1)))
    met = x.join(y, [*([key] if key else []), "__b"])
    return met.filter(F.abs(F.unix_timestamp(ta) - F.unix_timestamp(tb)) <= width).drop("__b")


def join_asof(a: DataFrame, b: DataFrame, key: str, time: str, values: list[str]) -> DataFrame:
    """For each row of a the values of the latest b at or before it (b first at equal times)."""
    left = a.withColumns({"__side": F.lit(1)} | {v: F.lit(None).cast(b.schema[v].dataType) for v in values})
    right = b.select(key, time, *values).withColumn("__side", F.lit(0))
    both = left.unionByName(right, allowMissingColumns=True)
    before = Window.partitionBy(key).orderBy(time, "__side").rowsBetween(Window.unboundedPreceding, 0)
    held = both.withColumns({v: F.last(v, ignorenulls=True).over(before) for v in values})
    return held.filter("__side = 1").drop("__side")


def support_by(rows: DataFrame, dims: list[str], item: str, tid: str, mode: str = "rollup") -> DataFrame:
    """Distinct transactions of an item under a rollup or cube of dimensions, with the grouping id."""
    grouped = rows.rollup(*dims) if mode == "rollup" else rows.cube(*dims)
    return grouped.agg(F.grouping_id().cast("int").alias("gid"), F.countDistinct(tid).alias("transactions"), F.countDistinct(item).alias("items"))


def distinct_items(rows: DataFrame, dims: list[str], item: str, error: float = 0.05) -> DataFrame:
    """Distinct items of each group, estimated by a sketch of fixed size with this relative error."""
    return rows.groupBy(*dims).agg(F.approx_count_distinct(item, error).alias("items"))


def trailing_support(rows: DataFrame, item: str, day: str, days: int = 7) -> DataFrame:
    """item, day, n and the sum of n over the last ``days`` calendar days, whichever have rows."""
    per = rows.groupBy(item, day).agg(F.count("*").alias("n"))
    span = Window.partitionBy(item).orderBy(F.unix_date(day)).rangeBetween(1 - days, 0)
    return per.withColumn("trailing", F.sum("n").over(span))


def ranks(rows: DataFrame, by: str, value: str, tie: str, tiles: int = 4) -> DataFrame:
    """rank, dense_rank and quantile of each row's value within its group, the largest first."""
    order = Window.partitionBy(by).orderBy(F.desc(value))
    return rows.withColumns({"rank": F.rank().over(order), "dense": F.dense_rank().over(order), "tile": F.ntile(tiles).over(Window.partitionBy(by).orderBy(F.desc(value), tie))})


def running_support(rows: DataFrame, item: str, time: str) -> DataFrame:
    """item, time, n and the running sum of n by item."""
    day = rows.groupBy(item, time).agg(F.count("*").alias("n"))
    return day.withColumn("running", F.sum("n").over(Window.partitionBy(item).orderBy(time).rowsBetween(Window.unboundedPreceding, 0)))
