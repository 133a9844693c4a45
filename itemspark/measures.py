"""Measures of runs (payload tables, what candidates read, what a walk holds), over answers, schedules and timings."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from itemspark.apriori import mine_levels
from itemspark.baskets import Encoded
from itemspark.eclat import mine_classes


def run_levels(e: Encoded, layout: str, **options) -> DataFrame:
    """(k, candidates, counted, frequent, cells, parents) of a breadth-first run.

    cells: ids, or words of masks, in the level's payload table; parents: cells of both parents of
    every candidate, summed over the tables that were read.
    """
    _, trace = mine_levels(e, layout, measure=True, **options)
    rows = [(t["k"], t["candidates"], t.get("counted", t["candidates"]), t["frequent"], int(t["cells"]), t.get("parents")) for t in trace]
    return e.pairs.sparkSession.createDataFrame(rows, "k int, candidates long, counted long, frequent long, cells long, parents long")


def run_path(e: Encoded, layout: str) -> DataFrame:
    """The largest number of cells that a task held while it walked its classes."""
    return mine_classes(e, layout, base="never", live=True).agg(F.max("live").alias("peak_path"))


def relative_support(freq: DataFrame, n: int) -> DataFrame:
    return freq.withColumn("relative", F.round(F.col("support") / F.lit(n), 6))


def with_parent(freq: DataFrame) -> DataFrame:
    """Each set of two items or more with the support of its prefix (labels in order)."""
    own = freq.filter("k > 1").withColumn("prefix", F.regexp_replace("itemset", ",[^,]*$", ""))
    return own.join(freq.select(F.col("itemset").alias("prefix"), F.col("support").alias("parent_support")), "prefix")


def footprint(freq: DataFrame, n: int, layout: str) -> DataFrame:
    """(k, cells): ids of lists or differences, 64-bit words of masks, by level."""
    if layout == "tidset":
        return freq.groupBy("k").agg(F.sum("support").alias("cells"))
    if layout == "bitmask":
        return freq.groupBy("k").agg((F.count("*") * ((n + 63) // 64)).alias("cells"))
    first = freq.filter("k = 1").groupBy("k").agg(F.sum(F.lit(n) - F.col("support")).alias("cells"))
    return first.unionByName(with_parent(freq).groupBy("k").agg(F.sum(F.col("parent_support") - F.col("support")).alias("cells")))


def footprint_ratio(freq: DataFrame, n: int) -> DataFrame:
    """(k, ratio): list ids for each difference id, levels of two items or more."""
    a, b = footprint(freq, n, "tidset").withColumnRenamed("cells", "ids"), footprint(freq, n, "diffset").withColumnRenamed("cells", "gone")
    return a.join(b, "k").filter("k > 1").select("k", F.round(F.col("ids") / F.greatest("gone", F.lit(1)), 6).alias("ratio"))


def peak_memory(freq: DataFrame) -> DataFrame:
    """Ids alive at once with lists: the largest level, and the largest sum over one path of classes.

    A class of prefix P holds the lists of all its members; a path holds the classes of all
    prefixes of P.
    """
    level = freq.groupBy("k").agg(F.sum("support").alias("ids")).agg(F.max("ids").alias("peak_level"))
    classes = with_parent(freq).groupBy("prefix").agg(F.sum("support").alias("ids"))
    cut_at = F.transform(F.sequence(F.lit(1), F.size(F.split("prefix", ","))), lambda i: F.array_join(F.slice(F.split("prefix", ","), 1, i), ","))
    path = classes.select("prefix", F.explode(cut_at).alias("up")).join(classes.select(F.col("prefix").alias("up"), "ids"), "up").groupBy("prefix").agg(F.sum("ids").alias("path"))
    return level.crossJoin(path.agg(F.max("path").alias("peak_path")))


def parents_read(freq: DataFrame, candidates: DataFrame) -> DataFrame:
    """(k, candidates, ids): ids read for both parents of every candidate, with lists."""
    return candidates.groupBy("k").agg(F.count("*").alias("candidates"), F.sum(F.col("left_support") + F.col("right_support")).alias("ids"))


def candidates(freq: DataFrame) -> DataFrame:
    """All candidates of levels two and up, from the frequent sets: (k, itemset, both supports)."""
    cutp = freq.withColumn("prefix", F.when(F.col("k") > 1, F.regexp_replace("itemset", ",[^,]*$", "")).otherwise("")).withColumn("last", F.regexp_extract("itemset", "[^,]*$", 0))
    a, b = cutp.alias("a"), cutp.alias("b")
    return a.join(b, F.expr("a.k = b.k AND a.prefix = b.prefix AND a.last < b.last")).select((F.col("a.k") + 1).alias("k"), F.concat_ws(",", "a.itemset", "b.last").alias("itemset"), F.col("a.support").alias("left_support"), F.col("b.support").alias("right_support"))


def level_counts(freq: DataFrame) -> DataFrame:
    """(k, candidates, frequent, pruned); level 1 has no candidates of its own."""
    made = candidates(freq).groupBy("k").agg(F.count("*").alias("candidates"))
    have = freq.groupBy("k").agg(F.count("*").alias("frequent"))
    out = made.join(have, "k", "full").select("k", F.coalesce("candidates", "frequent").alias("candidates"), F.coalesce("frequent", F.lit(0).cast("long")).alias("frequent"))
    return out.withColumn("pruned", F.col("candidates") - F.col("frequent"))


def layout_choice(freq: DataFrame, n: int) -> DataFrame:
    """(k, tid_ints, mask_ints, diff_ints, choice): the smallest payload of a level, in 32-bit units."""
    t, m, d = (footprint(freq, n, x).withColumnRenamed("cells", x) for x in ("tidset", "bitmask", "diffset"))
    j = t.join(m, "k").join(d, "k").select("k", F.col("tidset").alias("tid_ints"), (2 * F.col("bitmask")).alias("mask_ints"), F.col("diffset").alias("diff_ints"))
    least = F.least("tid_ints", "mask_ints", "diff_ints")
    return j.withColumn("choice", F.when(F.col("diff_ints") == least, "diffset").when(F.col("tid_ints") == least, "tidset").otherwise("bitmask"))


def speedup(timings: DataFrame) -> DataFrame:
    """Time on one worker divided by time, and that by the workers."""
    one = timings.filter("workers = 1").select("method", "layout", "workload", F.col("seconds").alias("one"))
    s = F.col("one") / F.col("seconds")
    return timings.join(one, ["method", "layout", "workload"]).select("method", "layout", "workload", "workers", F.round(s, 4).alias("speedup"), F.round(s / F.col("workers"), 4).alias("efficiency"))


def timed(make: Callable[[], DataFrame], reps: int = 1) -> float:
    """Median wall seconds of running a plan into the ``noop`` sink."""
    took = []
    for _ in range(reps):
        t = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - t)
    return sorted(took)[len(took) // 2]


def exchange_bytes(spark: SparkSession, run: Callable[[], object]) -> int:
    """Bytes read from shuffles by the executors during ``run``, from the status store."""
    store = spark.sparkContext._jsc.sc().statusStore()

    def read() -> int:
        held = store.executorList(False)
        return sum(int(held.apply(i).totalShuffleRead()) for i in range(held.size()))

    before = read()
    run()
    return read() - before
