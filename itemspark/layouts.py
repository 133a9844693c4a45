"""Horizontal rows and the three vertical layouts, cut into shards; their set operations.

Absent rows: a list or mask that isn't there is empty; a difference that isn't there would mean
that nothing is lost, so empty differences are kept as rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from itemspark.baskets import Baskets, Encoded


def to_horizontal(b: Baskets) -> DataFrame:
    return b.pairs.groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items"))


def to_tidsets(e: Encoded) -> DataFrame:
    """(shard, node, data array<int>): offsets in rising order."""
    return e.pairs.groupBy("shard", F.col("item").cast("long").alias("node")).agg(F.array_sort(F.collect_list("off")).alias("data"))


def to_bitmasks(e: Encoded) -> DataFrame:
    """(shard, node, data binary): one 32,768-bit block."""
    return e.pairs.groupBy("shard", F.col("item").cast("long").alias("node")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(CAST(off + 1 AS BIGINT)))").alias("data"))


def to_bitwords(e: Encoded, width: int = 64) -> DataFrame:
    """(shard, node, data array<long>) of ``width``-bit words up to the last set one; gaps are 0."""
    word, pos = F.floor(F.col("off") / width).cast("int"), F.col("off") % width
    part = e.pairs.groupBy("shard", F.col("item").cast("long").alias("node"), word.alias("word")).agg(F.bit_or(F.expr(f"shiftleft(1L, off % {width})")).alias("bits"))
    held = part.groupBy("shard", "node").agg(F.array_sort(F.collect_list(F.struct("word", "bits"))).alias("w"))
    gap = lambda x, i: x["word"] - F.coalesce(F.get("w", i - 1)["word"], F.lit(-1)) - 1
    words = F.transform("w", lambda x, i: F.concat(F.array_repeat(F.lit(0).cast("long"), gap(x, i)), F.array(x["bits"])))
    return held.select("shard", "node", F.flatten(words).alias("data"))


def universe(e: Encoded) -> DataFrame:
    """(shard, all array<int>): every offset of a shard, also of transactions left without items."""
    last = (e.n - 1) >> 15
    return e.pairs.sparkSession.range(last + 1).select(F.col("id").cast("int").alias("shard"), F.sequence(F.lit(0), F.when(F.col("id") == last, (e.n - 1) & 32767).otherwise(32767).cast("int")).alias("all")).filter(F.lit(e.n > 0))


def to_diffsets(e: Encoded) -> DataFrame:
    """Level-1 differences: all transactions but the item's, in every shard, empty ones too."""
    every = universe(e).crossJoin(F.broadcast(e.dict.select(F.col("item").cast("long").alias("node"))))
    have = to_tidsets(e)
    joined = every.join(have, ["shard", "node"], "left")
    return joined.select("shard", "node", F.array_except("all", F.coalesce("data", F.array().cast("array<int>"))).alias("data"))


def mask_to_ids(mask: Column) -> Column:
    """Offsets of the set bits of a block."""
    byte = lambda i: F.conv(F.hex(F.substring(mask, i + 1, F.lit(1))), 16, 10).cast("int")
    per = F.transform(F.sequence(F.lit(0), F.length(mask) - 1), lambda i: F.struct(i.alias("i"), byte(i).alias("b")))
    full = F.filter(per, lambda s: s["b"] > 0)
    bits = F.transform(full, lambda s: F.transform(F.filter(F.sequence(F.lit(0), F.lit(7)), lambda j: F.call_function("getbit", s["b"].cast("long"), j) == 1), lambda j: (s["i"] * 8 + j).cast("int")))
    return F.flatten(bits)


def words_to_ids(words: str, width: int = 64) -> Column:
    """Offsets of the set bits of an array of words."""
    return F.flatten(F.transform(words, lambda w, i: F.transform(F.filter(F.sequence(F.lit(0), F.lit(width - 1)), lambda j: F.call_function("getbit", w, j) == 1), lambda j: (i * width + j).cast("int"))))


def convert(v: DataFrame, e: Encoded, source: str, target: str) -> DataFrame:
    """Between "tidset", "bitmask" and "diffset" (against the universe)."""
    if source == target:
        return v
    if source == "bitmask":
        ids = v.select("shard", "node", mask_to_ids(F.col("data")).alias("data"))
    elif source == "diffset":
        ids = v.join(universe(e), "shard").select("shard", "node", F.array_except("all", "data").alias("data")).filter(F.size("data") > 0)
    else:
        ids = v
    if target == "tidset":
        return ids
    if target == "bitmask":
        off = ids.select("shard", "node", F.explode("data").alias("off"))
        return off.groupBy("shard", "node").agg(F.expr("bitmap_construct_agg(bitmap_bit_position(CAST(off + 1 AS BIGINT)))").alias("data"))
    nodes = ids.select("node").distinct()
    full = universe(e).crossJoin(F.broadcast(nodes)).join(ids, ["shard", "node"], "left")
    return full.select("shard", "node", F.array_except("all", F.coalesce("data", F.array().cast("array<int>"))).alias("data"))


def combine(layout: str, left: Column, right: Column) -> Column:
    """Payload of a child from its two parents (for differences the right less the left)."""
    if layout == "tidset":
        return F.array_intersect(left, right)
    if layout == "switch":
        return F.array_except(left, right)
    if layout == "diffset":
        return F.array_except(right, left)
    raise ValueError(layout)


def vertical(e: Encoded, layout: str, complement: bool = False) -> DataFrame:
    """Level-1 payloads: differences start as lists unless ``complement`` asks for theirs."""
    if layout == "bitmask":
        return to_bitmasks(e)
    return to_diffsets(e) if layout == "diffset" and complement else to_tidsets(e)
