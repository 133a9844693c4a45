"""The worked example, cell by cell."""

from pyspark.sql import functions as F

from itemspark.apriori import count_level, mine_levels, siblings
from itemspark.baskets import Threshold, encode
from itemspark.layouts import convert, mask_to_ids, to_bitmasks, to_bitwords, to_diffsets, to_horizontal, to_tidsets
from itemspark.session import cut
from itemspark.toy import ROWS, toy

#: A 4 is printed among the lost transactions of G; G is bought in 4, so it isn't lost there.
LOST = {"A": [4, 5], "B": [2, 3, 5, 6], "C": [3, 5], "D": [1, 2, 3, 4], "E": [1, 5], "F": [1, 2, 4, 6], "G": [1, 2, 5, 6]}


def _by_label(spark, e, v):
    """Payloads as true transaction numbers: dense numbers are mapped back by their items."""
    names = {r["item"]: r["label"] for r in e.dict.collect()}
    rows = {}
    for r in e.pairs.collect():
        rows.setdefault(r["off"], set()).add(names[r["item"]])
    true = {off: next(t for t, items in ROWS.items() if set(items) == held) for off, held in rows.items()}
    return {names[r["node"]]: sorted(true[x] for x in r["data"]) for r in v.collect()}


def test_layouts(spark):
    b = toy(spark)
    assert b.n == 6
    e = encode(b, Threshold(count=1))
    assert {r["label"]: r["support"] for r in e.dict.collect()} == {i: sum(i in t for t in ROWS.values()) for i in "ABCDEFG"}
    assert {r["tid"]: "".join(r["items"]) for r in to_horizontal(b).collect()} == ROWS
    ids = {i: [t for t, items in ROWS.items() if i in items] for i in "ABCDEFG"}
    assert _by_label(spark, e, to_tidsets(e)) == ids
    masks = to_bitmasks(e)
    assert all(len(r["data"]) == 4096 for r in masks.collect())
    assert _by_label(spark, e, masks.select("node", mask_to_ids(F.col("data")).alias("data"))) == ids
    assert {r["n"] for r in to_bitwords(e).select(F.size("data").alias("n")).collect()} == {1}
    assert _by_label(spark, e, to_diffsets(e)) == LOST
    assert _by_label(spark, e, convert(convert(to_tidsets(e), e, "tidset", "bitmask"), e, "bitmask", "diffset")) == LOST


def test_differences_by_level(spark):
    e = encode(toy(spark), Threshold(count=3))
    freq, trace = mine_levels(e, "diffset", complement=True)
    names = {r["item"]: r["label"] for r in e.dict.collect()}
    got = {"".join(names[i] for i in r["itemset"]): r["support"] for r in freq.collect()}
    assert got == {"A": 4, "C": 4, "E": 4, "AC": 3, "AE": 3, "CE": 3}
    # ACE is computed (support 2) and pruned
    assert trace == [{"k": 1, "candidates": 3, "frequent": 3}, {"k": 2, "candidates": 3, "frequent": 3}, {"k": 3, "candidates": 1, "frequent": 0}]
    cands = cut(siblings(e.trie).withColumn("node", F.monotonically_increasing_id()), "c")
    labels = {r["node"]: "".join(names[i] for i in r["itemset"]) for r in cands.collect()}
    start = to_diffsets(e)
    plain = {labels[r["node"]]: r["n"] for r in count_level(cands, start, "diffset").collect()}
    switch = {labels[r["node"]]: r["n"] for r in count_level(cands, to_tidsets(e), "switch").collect()}
    assert plain == switch == {"AC": 1, "AE": 1, "CE": 1}


def test_threshold():
    assert Threshold(num=1, den=2).resolve(7) == 4
    assert Threshold(num=1, den=2).resolve(8) == 4
    assert Threshold(num=1, den=2).resolve(8, strict=True) == 5
    assert Threshold(count=0).resolve(8) == 1
    assert Threshold(num=1, den=5).resolve(0) == 1
