"""What the vertical methods are compared with, and approximate variants."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemspark.apriori import BROADCAST_CANDIDATES, siblings
from itemspark.baskets import Baskets, Threshold, encode, label_sets
from itemspark.eclat import eclat, walk_class
from itemspark.layouts import to_bitwords, universe
from itemspark.session import cut, ship

#: Pairs of a part that one task mines in memory.
PART_PAIRS = 4_000_000


def _count_horizontal(rows: DataFrame, sets: DataFrame, items: int) -> DataFrame:
    """(node, support): each transaction counts the candidates it holds; partial sums, no locks.

    Candidates that may be sent along are walked in prefix order, so a prefix they share is tested
    once; more of them are joined with the transactions.
    """
    if sets.count() > BROADCAST_CANDIDATES:
        return _count_joined(rows, sets)
    spark = rows.sparkSession
    ship(spark)
    found = sets.select("node", "itemset").toPandas()
    inorder = sorted((list(map(int, s)), int(n)) for n, s in zip(found["node"], found["itemset"], strict=True))
    sent = spark.sparkContext.broadcast([(n, s) for s, n in inorder])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        want = sent.value
        total = np.zeros(len(want), np.int64)
        for b in batches:
            col = b.column(0)
            held = np.zeros((items, b.num_rows), bool)
            held[col.flatten().to_numpy(), np.repeat(np.arange(b.num_rows), col.value_lengths().to_numpy())] = True
            path: list[tuple[int, np.ndarray]] = []
            for c, (_, s) in enumerate(want):
                same = 0
                while same < min(len(path), len(s)) and path[same][0] == s[same]:
                    same += 1
                del path[same:]
                for item in s[same:]:
                    path.append((item, path[-1][1] & held[item] if path else held[item]))
                total[c] += path[-1][1].sum()
        yield pa.RecordBatch.from_arrays([pa.array([n for n, _ in want], pa.int64()), pa.array(total)], names=["node", "n"])

    return rows.select("items").mapInArrow(run, "node long, n long").groupBy("node").agg(F.sum("n").alias("support"))


def _count_joined(rows: DataFrame, sets: DataFrame) -> DataFrame:
    """The same by an equi-join: a transaction meets the candidates whose first two items it holds."""
    two = lambda v: F.coalesce(F.get(v, F.lit(1)), F.lit(-1))
    want = sets.select("node", "itemset", F.get("itemset", F.lit(0)).alias("a"), two("itemset").alias("b"))
    first = rows.select(F.posexplode("items").alias("p", "a"), "items")
    later = F.concat(F.array(F.lit(-1)), F.slice("items", F.col("p") + 2, F.size("items")))
    met = first.select("a", F.explode(later).alias("b"), "items").join(want, ["a", "b"])
    held = met.filter(F.size(F.array_except("itemset", "items")) == 0)
    return held.groupBy("node").agg(F.count("*").alias("support"))


def apriori_horizontal(b: Baskets, threshold: Threshold, mode: str = "broadcast_trie", max_k: int | None = None) -> DataFrame:
    """Level-wise mining that reads all transactions again at every level.

    mode "broadcast_trie" sends the candidates along while they are few; "explode" counts the
    subsets of each transaction at levels 2 and 3 and joins beyond; "join" joins at all levels.
    """
    e = encode(b, threshold)
    rows = cut(e.pairs.groupBy("shard", "off").agg(F.array_sort(F.collect_list("item")).alias("items")), "horizontal")
    trie, k, found = e.trie, 1, [e.trie]
    items = e.dict.count()
    while k < (max_k or 1 << 30):
        cands = cut(siblings(trie).withColumn("node", F.monotonically_increasing_id()), "candidates")
        if cands.isEmpty():
            break
        if mode == "explode" and k < 3:
            every = F.col("items")
            two = F.flatten(F.transform(every, lambda x: F.transform(F.filter(every, lambda y: y > x), lambda y: F.array(x, y))))
            more = two if k == 1 else F.flatten(F.transform(two, lambda p: F.transform(F.filter(every, lambda z: z > F.element_at(p, 2)), lambda z: F.concat(p, F.array(z)))))
            sums = rows.select(F.explode(more).alias("itemset")).groupBy("itemset").agg(F.count("*").alias("support"))
            counted = cands.join(sums, "itemset")
        else:
            count = _count_horizontal(rows, cands, items) if mode == "broadcast_trie" else _count_joined(rows, cands)
            counted = cands.join(count, "node")
        trie = cut(counted.filter(F.col("support") >= e.min_sup).select("node", F.col("left").alias("parent"), "item", "support", "itemset"), "trie")
        if trie.isEmpty():
            break
        found.append(trie)
        k += 1
    freq = found[0].select("itemset", "support")
    for t in found[1:]:
        freq = freq.unionByName(t.select("itemset", "support"))
    return label_sets(freq, e.dict)


def serial(b: Baskets, threshold: Threshold, layout: str = "tidset") -> DataFrame:
    """All classes in one task, one after another: what speed-ups are measured against."""
    return eclat(b, threshold, layout, how="static", tasks=1)


def fpgrowth(b: Baskets, threshold: Threshold) -> DataFrame:
    """The library's FP-growth, with a fraction that rounds up to the same support."""
    from pyspark.ml.fpm import FPGrowth

    min_sup = threshold.resolve(b.n)
    rows = b.pairs.groupBy("tid").agg(F.collect_set("item").alias("items"))
    model = FPGrowth(itemsCol="items", minSupport=(min_sup - 0.5) / max(1, b.n)).fit(rows)
    sets = model.freqItemsets
    return sets.select(F.array_join(F.array_sort("items"), ",").alias("itemset"), F.size("items").alias("k"), F.col("freq").cast("long").alias("support"))


def brute_force(b: Baskets, threshold: Threshold, max_k: int = 3) -> DataFrame:
    """All subsets of every transaction up to ``max_k`` items, counted."""
    min_sup = threshold.resolve(b.n)
    grown = b.pairs.select("tid", F.col("item").alias("itemset"), F.col("item").alias("last"), F.lit(1).alias("k"))
    every = grown
    for _ in range(max_k - 1):
        more = b.pairs.select(F.col("tid"), F.col("item").alias("next"))
        grown = grown.join(more, "tid").filter("next > last").select("tid", F.concat_ws(",", "itemset", "next").alias("itemset"), F.col("next").alias("last"), (F.col("k") + 1).alias("k"))
        every = every.unionByName(grown)
    return every.groupBy("itemset", "k").agg(F.count("*").alias("support")).filter(F.col("support") >= min_sup)


def mine_sql(b: Baskets, threshold: Threshold) -> DataFrame:
    """A recursive query: extend each frequent set by one later frequent item (small answers only).

    A recursive step can't add up rows, so a set's transactions are one row: a bit for each
    transaction, as the words of its shards. It starts from the empty set, which all transactions
    hold (no words), so the items' words are read where the step runs and not by the driver.
    """
    e = encode(b, threshold)
    every = universe(e).select("shard").crossJoin(F.broadcast(e.dict.select(F.col("item").cast("long").alias("node"))))
    words = every.join(to_bitwords(e), ["shard", "node"], "left").withColumn("data", F.coalesce("data", F.array().cast("array<long>")))
    held = words.groupBy(F.col("node").cast("int").alias("item")).agg(F.array_sort(F.collect_list(F.struct("shard", "data")))["data"].alias("data"))
    cut(held, "held").createOrReplaceTempView("held")
    freq = b.pairs.sparkSession.sql(f"""
        WITH RECURSIVE grown(itemset, last, data, support) AS (
          SELECT CAST(array() AS ARRAY<INT>), -1, CAST(NULL AS ARRAY<ARRAY<BIGINT>>), 0L
          UNION ALL
          SELECT itemset, last, data, support FROM (
            SELECT *, aggregate(data, 0L, (n, x) -> n + aggregate(x, 0L, (m, w) -> m + bit_count(w))) AS support FROM (
              SELECT array_append(g.itemset, h.item) AS itemset, h.item AS last,
                nvl2(g.data, zip_with(g.data, h.data, (x, y) -> zip_with(slice(x, 1, size(y)), slice(y, 1, size(x)), (v, w) -> v & w)), h.data) AS data
              FROM grown g JOIN held h ON h.item > g.last))
          WHERE support >= {e.min_sup})
        SELECT itemset, support FROM grown WHERE last >= 0""")
    return label_sets(freq, e.dict)


def two_pass(b: Baskets, threshold: Threshold, parts: int | None = None) -> DataFrame:
    """Mine each part at its share of the threshold; recount the union over all parts.

    A set frequent overall is frequent in some part at the proportional threshold. There are as
    many parts as keep each within PART_PAIRS pairs, since one is mined in memory.
    """
    e = encode(b, threshold)
    ship(b.pairs.sparkSession)
    parts = parts or max(8, -(-e.pairs.count() // PART_PAIRS))
    dealt = e.pairs.withColumn("part", F.pmod(F.xxhash64("shard", "off"), F.lit(parts)).cast("int"))
    n, min_sup = e.n, e.min_sup

    def local(df: pd.DataFrame) -> pd.DataFrame:
        key = df["shard"].to_numpy(np.int64) * 32_768 + df["off"].to_numpy(np.int64)
        ids, place = np.unique(key, return_inverse=True)
        need = max(1, -(-min_sup * len(ids) // n))
        items = np.unique(df["item"].to_numpy())
        lists = [np.sort(place[df["item"].to_numpy() == i]) for i in items]
        keep = [k for k, x in enumerate(lists) if len(x) >= need]
        names, lists = [int(items[k]) for k in keep], [lists[k] for k in keep]
        out = [[i] for i in names] + [s for s, _, _ in walk_class("tidset", [], names, lists, [len(x) for x in lists], need)]
        return pd.DataFrame({"itemset": out})

    found = dealt.groupBy("part").applyInPandas(local, "itemset array<int>").distinct()
    cands = cut(found.withColumn("node", F.monotonically_increasing_id()), "union")
    rows = e.pairs.groupBy("shard", "off").agg(F.array_sort(F.collect_list("item")).alias("items"))
    sums = _count_horizontal(rows, cands, e.dict.count())
    freq = cands.join(sums, "node").filter(F.col("support") >= min_sup)
    return label_sets(freq.select("itemset", "support"), e.dict)


def mine_sample(b: Baskets, threshold: Threshold, percent: int = 50, seed: int = 1) -> DataFrame:
    """Itemsets of a hashed sample of the transactions at the same share (approximate)."""
    kept = b.pairs.filter(F.pmod(F.xxhash64("tid", F.lit(seed)), F.lit(100)) < percent)
    some = Baskets(kept, kept.select("tid").distinct().count())
    share = threshold if threshold.count is None else Threshold(num=threshold.count, den=b.n)
    return eclat(some, share, "tidset")


def recall_precision(found: DataFrame, true: DataFrame) -> DataFrame:
    both = found.select("itemset").join(true.select("itemset"), "itemset").agg(F.count("*").alias("both"))
    sizes = found.agg(F.count("*").alias("found")).crossJoin(true.agg(F.count("*").alias("true"))).crossJoin(both)
    return sizes.select("found", "true", "both", F.round(F.col("both") / F.col("true"), 6).alias("recall"), F.round(F.col("both") / F.col("found"), 6).alias("precision"))
