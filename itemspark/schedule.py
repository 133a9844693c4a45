"""Which task gets which class or block of candidates.

All take (rank from 0, weight) rows and give a slot; nothing is collected.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def assign_static(classes: DataFrame, tasks: int) -> DataFrame:
    """Equal contiguous blocks of ranks."""
    n = classes.agg(F.count("*").alias("__n"))
    return classes.crossJoin(F.broadcast(n)).withColumn("slot", F.floor(F.col("rank") * tasks / F.col("__n")).cast("int")).drop("__n")


def assign_dynamic(classes: DataFrame, chunk: int = 1) -> DataFrame:
    """One slot for each chunk of ranks: Spark's queue hands slots to free cores."""
    return classes.withColumn("slot", F.floor(F.col("rank") / chunk).cast("int"))


def guided_bounds(n: int, tasks: int, least: int = 1) -> list[int]:
    """First ranks of blocks that take ceil(rest / tasks) ranks each, ``least`` at least."""
    out, at = [], 0
    while at < n:
        out.append(at)
        at += max(least, -(-(n - at) // tasks))
    return out


def assign_guided(classes: DataFrame, tasks: int, least: int = 1) -> DataFrame:
    """Blocks of falling size, the heaviest classes first."""
    heavy = classes.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("weight"), "rank")) - 1)
    bounds = guided_bounds(classes.count(), tasks, least)
    starts = classes.sparkSession.createDataFrame([(s, (bounds + [1 << 62])[i + 1], i) for i, s in enumerate(bounds)] or [(0, 0, 0)], "lo long, hi long, slot int")
    return heavy.join(F.broadcast(starts), F.expr("rank >= lo AND rank < hi")).drop("lo", "hi")


def assign_weighted(classes: DataFrame, tasks: int) -> DataFrame:
    """Blocks of about equal weight: by the running sum of weights, heaviest first."""
    order = Window.orderBy(F.desc("weight"), "rank")
    total = classes.agg(F.sum("weight").alias("__w"))
    run = F.sum("weight").over(order.rowsBetween(Window.unboundedPreceding, -1))
    return classes.crossJoin(F.broadcast(total)).withColumn("slot", F.least(F.lit(tasks - 1), F.floor(F.coalesce(run, F.lit(0)) * tasks / F.col("__w"))).cast("int")).drop("__w")


def assign(classes: DataFrame, how: str, tasks: int, chunk: int = 1) -> DataFrame:
    made = {"static": lambda: assign_static(classes, tasks), "dynamic": lambda: assign_dynamic(classes, chunk), "guided": lambda: assign_guided(classes, tasks), "weighted": lambda: assign_weighted(classes, tasks)}
    return made[how]()


def slots_of(n: int, how: str, tasks: int, chunk: int = 1) -> np.ndarray:
    """The slot of each of ``n`` ranks, for blocks of candidates."""
    rank = np.arange(n)
    if how == "static":
        return rank * tasks // max(1, n)
    if how == "dynamic":
        return rank // chunk
    return np.searchsorted(guided_bounds(n, tasks), rank, "right") - 1


def place(rows: DataFrame, slots: int) -> DataFrame:
    """One task for each slot: a slot's number is its partition, and no partitions are merged."""
    return rows.repartitionById(max(1, slots), F.col("slot"))


def imbalance(slots: DataFrame) -> DataFrame:
    """Largest and mean work of a slot, and their ratio."""
    work = slots.groupBy("slot").agg(F.sum("weight").alias("w"))
    return work.agg(F.max("w").alias("max_work"), F.round(F.avg("w"), 6).alias("mean_work"), F.round(F.max("w") / F.avg("w"), 6).alias("imbalance"))
