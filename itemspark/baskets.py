"""Transactions: long form, thresholds, dictionary, dense numbers, profile."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from itemspark.session import cut

#: Transactions of a shard: the width of Spark's bitmap blocks.
SHARD = 32_768
#: Rows of a dictionary that may be sent to every executor.
BROADCAST_ITEMS = 200_000


@dataclass(frozen=True)
class Threshold:
    """Absolute ``count``, or the exact fraction ``num`` / ``den`` of the transactions."""

    count: int | None = None
    num: int | None = None
    den: int | None = None

    def resolve(self, n: int, strict: bool = False) -> int:
        """The least support that is frequent, 1 at least; ``strict`` asks for more than the threshold."""
        if self.count is not None:
            return max(1, self.count + strict)
        return self.num * n // self.den + 1 if strict else max(1, -(-self.num * n // self.den))


def _place() -> tuple[Column, Column]:
    """Part and place in it of a row that is being written."""
    return F.spark_partition_id().alias("part"), F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1).alias("local")


@dataclass
class Baskets:
    """Distinct (tid, item) pairs and the number of transactions, which item filters don't change."""

    pairs: DataFrame
    n: int
    raw: DataFrame | None = None
    #: Whole transactions as they were written (tid, items, part, local), where each is a row of its source.
    rows: DataFrame | None = None

    @property
    def dropped(self) -> int:
        """Rows of the source with a null tid or item, counted when asked for."""
        return self.raw.filter("tid IS NULL OR item IS NULL").count() if self.raw is not None else 0

    @classmethod
    def from_columns(cls, df: DataFrame, tid: str | Column, item: str | Column) -> Baskets:
        """Null tids and items are dropped and counted; repeats collapse."""
        tid, item = (F.col(c) if isinstance(c, str) else c for c in (tid, item))
        raw = df.select(tid.alias("tid"), item.cast("string").alias("item"))
        pairs = cut(raw.dropna().distinct(), "pairs")
        return cls(pairs, pairs.select("tid").distinct().count(), raw)

    @classmethod
    def from_record(cls, df: DataFrame, tid: str | Column, exprs: dict[str, Column], unique: bool = False) -> Baskets:
        """One item ``name=value`` for each expression that isn't null.

        unique: no two rows have the same tid, so a row is a whole transaction without repeats. Rows are
        then written as they are, with their part and place, and pairs are only read from them.
        """
        tid = F.col(tid) if isinstance(tid, str) else tid
        items = F.array(*[F.concat(F.lit(f"{k}="), v.cast("string")) for k, v in exprs.items()])
        if not unique or any("=" in k for k in exprs):
            return cls.from_columns(df.select(tid.alias("tid"), F.explode(items).alias("item")), "tid", "item")
        whole = df.select(tid.alias("tid"), items.alias("items"))
        kept = whole.select("tid", F.array_compact("items").alias("items")).filter("tid IS NOT NULL AND size(items) > 0")
        rows = cut(kept.select("tid", "items", *_place()), "rows")
        return cls(rows.select("tid", F.explode("items").alias("item")), rows.count(), whole.select("tid", F.explode("items").alias("item")), rows)

    @classmethod
    def from_text(cls, df: DataFrame, tid: str, text: str, pattern: str = r"[^\p{L}]+") -> Baskets:
        words = F.filter(F.array_distinct(F.split(F.lower(F.col(text)), pattern)), lambda w: w != "")
        return cls.from_columns(df.select(F.col(tid).alias("tid"), F.explode(words).alias("item")), "tid", "item")

    @classmethod
    def from_array(cls, df: DataFrame, tid: str, arr: str, predicate) -> Baskets:
        """1-based positions of the elements that pass ``predicate``."""
        at = df.select(F.col(tid).alias("tid"), F.posexplode(arr).alias("pos", "value")).filter(predicate(F.col("value")))
        return cls.from_columns(at.withColumn("item", F.col("pos") + 1), "tid", "item")

    def supports(self) -> DataFrame:
        return self.pairs.groupBy("item").agg(F.count("*").alias("support"))

    def drop_ubiquitous(self, num: int = 4, den: int = 5) -> Baskets:
        """Without the items in num/den of the transactions or more; n stays."""
        common = self.supports().filter(F.col("support") * den >= num * self.n).select("item")
        return Baskets(self.pairs.join(common, "item", "left_anti"), self.n)

    def profile(self) -> DataFrame:
        """Items, transactions, pairs, mean length and density."""
        p = self.pairs.agg(F.countDistinct("item").alias("items"), F.count("*").alias("pairs"))
        n = F.lit(self.n)
        return p.select("items", n.cast("long").alias("transactions"), "pairs", F.round(F.col("pairs") / n, 6).alias("mean_length"), F.round(F.col("pairs") / (n * F.col("items")), 6).alias("density"))


def dictionary(b: Baskets, min_sup: int = 1, order: str = "id") -> DataFrame:
    """(item code from 0, label, support) of the frequent items, by label or by support.

    Numbered by one window, as the frequent items of a threshold are few.
    """
    by = {"id": ["label"], "asc": ["support", "label"], "desc": [F.desc("support"), "label"]}[order]
    found = b.supports().filter(F.col("support") >= min_sup).withColumnRenamed("item", "label")
    return found.withColumn("item", (F.row_number().over(Window.orderBy(*by)) - 1).cast("int")).select("item", "label", "support")


def dense_tid(b: Baskets) -> DataFrame:
    """(tid, dense) with dense from 1 without gaps, without a global sort.

    The tids are written with their part and place, so however the table is split when it is read,
    each keeps its number; a part starts at the sum of those before it (one number for each part
    is collected). Whole transactions have been written so, and are numbered where they lie.
    """
    tids = b.rows if b.rows is not None else cut(b.pairs.select("tid").distinct().select("tid", *_place()), "tids")
    sizes = sorted((r["part"], r["n"]) for r in tids.groupBy("part").agg(F.count("*").alias("n")).collect())
    starts, at = [], 0
    for part, n in sizes:
        starts.append((part, at))
        at += n
    base = tids.sparkSession.createDataFrame(starts or [(0, 0)], "part int, base long")
    dense = tids.join(F.broadcast(base), "part").withColumn("dense", F.col("base") + F.col("local") + 1)
    return dense.select("tid", "dense", "items") if b.rows is not None else cut(dense.select("tid", "dense"), "dense")


@dataclass
class Encoded:
    """Frequent items as codes over numbered transactions."""

    pairs: DataFrame  # shard int, off int (0-based), item int
    dict: DataFrame  # item, label, support
    n: int
    min_sup: int
    order: str
    tids: DataFrame  # tid, dense (from 1)
    rows: DataFrame | None = None  # items array<string> of whole transactions, if each is a row

    @property
    def trie(self) -> DataFrame:
        """Level 1 of the trie."""
        return self.dict.select(F.col("item").cast("long").alias("node"), F.lit(-1).cast("long").alias("parent"), "item", "support", F.array("item").alias("itemset"))


def encode(b: Baskets, threshold: Threshold, *, strict: bool = False, order: str = "id") -> Encoded:
    """Infrequent items leave before the wide shuffle; then transactions are numbered."""
    min_sup = threshold.resolve(b.n, strict)
    words = cut(dictionary(b, min_sup, order), "dictionary")
    codes = words.select(F.col("label").alias("item"), F.col("item").alias("code"))
    codes = F.broadcast(codes) if words.count() <= BROADCAST_ITEMS else codes
    tids = dense_tid(b)
    if b.rows is not None:
        numbered = tids.select("dense", F.explode("items").alias("item")).join(codes, "item").select("code", (F.col("dense") - 1).alias("d"))
    else:
        numbered = b.pairs.join(codes, "item").select("tid", "code").join(tids, "tid").select("code", (F.col("dense") - 1).alias("d"))
    pairs = numbered.select(F.shiftright("d", 15).cast("int").alias("shard"), F.col("d").bitwiseAND(SHARD - 1).cast("int").alias("off"), F.col("code").alias("item"))
    if b.rows is not None:
        return Encoded(pairs, words, b.n, min_sup, order, tids.select("tid", "dense"), b.rows.select("items"))
    return Encoded(cut(pairs, "encoded"), words, b.n, min_sup, order, tids)


def label_sets(freq: DataFrame, words: DataFrame) -> DataFrame:
    """FREQ with code arrays as (itemset string, k, support), labels in byte order.

    A dictionary of few rows goes along as one map; a larger one is joined by code.
    """
    if words.count() > BROADCAST_ITEMS:
        sets = cut(freq.withColumn("at", F.monotonically_increasing_id()), "sets")
        each = sets.select("at", "support", F.explode("itemset").alias("item")).join(words.select("item", "label"), "item")
        found = each.groupBy("at").agg(F.first("support").alias("support"), F.array_sort(F.collect_list("label")).alias("labels"))
        return found.select(F.array_join("labels", ",").alias("itemset"), F.size("labels").alias("k"), F.col("support").cast("long").alias("support"))
    one = words.agg(F.map_from_entries(F.collect_list(F.struct("item", "label"))).alias("names"))
    named = freq.crossJoin(F.broadcast(one)).withColumn("labels", F.array_sort(F.transform("itemset", lambda x: F.element_at(F.col("names"), x))))
    return named.select(F.array_join("labels", ",").alias("itemset"), F.size("labels").alias("k"), F.col("support").cast("long").alias("support"))
