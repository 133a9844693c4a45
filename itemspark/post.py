"""What is done with frequent itemsets: closed and maximal sets, rules, recommendations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from itemspark.baskets import Baskets
from itemspark.session import cut


def _shorter(freq: DataFrame) -> DataFrame:
    """(itemset, support, without): each set with every subset one item shorter."""
    parts = F.split("itemset", ",")
    drop = F.transform(F.sequence(F.lit(1), F.size(parts)), lambda i: F.struct(F.element_at(parts, i).alias("item"), F.array_join(F.array_except(parts, F.array(F.element_at(parts, i))), ",").alias("without")))
    return freq.filter("k > 1").select("itemset", "k", "support", F.explode(drop).alias("d")).select("itemset", "k", "support", "d.item", "d.without")


def closed_sets(freq: DataFrame) -> DataFrame:
    """Sets without a superset of equal support."""
    same = _shorter(freq).select(F.col("without").alias("itemset"), "support").distinct()
    return freq.join(same, ["itemset", "support"], "left_anti").select("itemset", "k", "support")


def maximal_sets(freq: DataFrame) -> DataFrame:
    """Sets without a frequent superset."""
    return freq.join(_shorter(freq).select(F.col("without").alias("itemset")).distinct(), "itemset", "left_anti")


def rules(freq: DataFrame, n: int, conf_num: int = 1, conf_den: int = 2) -> DataFrame:
    """antecedent, consequent (one item), support, confidence, lift; the bound is tested in integers."""
    whole = _shorter(freq)
    left = freq.select(F.col("itemset").alias("without"), F.col("support").alias("left_support"))
    right = freq.filter("k = 1").select(F.col("itemset").alias("item"), F.col("support").alias("right_support"))
    met = whole.join(left, "without").join(right, "item").filter(F.col("support") * conf_den >= F.col("left_support") * conf_num)
    conf = F.col("support") / F.col("left_support")
    return met.select(F.col("without").alias("antecedent"), F.col("item").alias("consequent"), "support", F.round(conf, 6).alias("confidence"), F.round(conf / (F.col("right_support") / F.lit(n)), 6).alias("lift"))


def recommend(b: Baskets, found: DataFrame, top: int = 3) -> DataFrame:
    """tid, rank, item: consequents of rules all of whose antecedent is bought and which aren't."""
    have = b.pairs
    ways = cut(found.select("antecedent", "consequent", "confidence", "lift").withColumn("rule", F.monotonically_increasing_id()), "rules")
    need = ways.select(F.col("rule"), F.explode(F.split("antecedent", ",")).alias("item"), F.size(F.split("antecedent", ",")).alias("size"))
    full = have.join(need, "item").groupBy("tid", "rule").agg(F.count("*").alias("n"), F.first("size").alias("size")).filter("n = size")
    hit = full.select("tid", "rule").join(ways, "rule")
    best = hit.groupBy("tid", F.col("consequent").alias("item")).agg(F.max(F.struct("confidence", "lift")).alias("s"))
    fresh = best.join(have, ["tid", "item"], "left_anti")
    order = Window.partitionBy("tid").orderBy(F.desc("s.confidence"), F.desc("s.lift"), "item")
    return fresh.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= top).select("tid", "rank", "item")


def top_k(freq: DataFrame, k: int, min_len: int = 1, max_len: int | None = None) -> DataFrame:
    kept = freq.filter(F.col("k") >= min_len)
    kept = kept.filter(F.col("k") <= max_len) if max_len else kept
    return kept.orderBy(F.desc("support"), "itemset").limit(k)


def rank_level(freq: DataFrame) -> DataFrame:
    return freq.withColumn("rank", F.row_number().over(Window.partitionBy("k").orderBy(F.desc("support"), "itemset")))


def same_answer(a: DataFrame, b: DataFrame) -> bool:
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()
