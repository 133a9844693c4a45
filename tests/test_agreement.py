"""All methods give one answer, whatever the layout, order, schedule, mode and partitioning."""

import itertools
import random

import pytest

from itemspark import baselines, planner
from itemspark.apriori import apriori
from itemspark.baskets import SHARD, Baskets, Threshold
from itemspark.eclat import eclat, walk_class
from itemspark.toy import toy


def brute(rows: dict[int, set[str]], least: int) -> dict[str, int]:
    items, out = sorted(set().union(*rows.values())) if rows else [], {}
    for k in range(1, len(items) + 1):
        level = {}
        for c in itertools.combinations(items, k):
            n = sum(set(c) <= t for t in rows.values())
            if n >= least:
                level[",".join(c)] = n
        if not level:
            break
        out |= level
    return out


def answer(df) -> dict[str, int]:
    rows = df.collect()
    assert all(r["k"] == len(r["itemset"].split(",")) for r in rows)
    out = {r["itemset"]: r["support"] for r in rows}
    assert len(out) == len(rows)
    return out


def make(spark, rows):
    pairs = [(t, i) for t, items in rows.items() for i in items]
    return Baskets.from_columns(spark.createDataFrame(pairs, "tid long, item string"), "tid", "item")


@pytest.fixture(scope="module")
def case(spark):
    rng = random.Random(4)
    rows = {t * 7 - 50: {i for i in "abcdefgh" if rng.random() < 0.2 + 0.08 * "abcdefgh".index(i)} or {"a"} for t in range(40)}
    return make(spark, rows), rows


@pytest.mark.parametrize("layout", ["tidset", "bitmask", "diffset"])
def test_six_methods(case, layout):
    b, rows = case
    want = brute(rows, 12)
    assert answer(apriori(b, Threshold(count=12), layout)) == want
    assert answer(eclat(b, Threshold(count=12), layout)) == want


@pytest.mark.parametrize("options", [{"complement": True}, {"mode": "kernel"}, {"subset_prune": True}, {"order": "asc"}])
def test_breadth_first_variants(case, options):
    b, rows = case
    assert answer(apriori(b, Threshold(count=12), "diffset", **options)) == brute(rows, 12)


@pytest.mark.parametrize("options", [{"split_depth": 2, "how": "weighted"}, {"how": "static", "tasks": 3}, {"how": "guided", "order": "desc"}])
def test_depth_first_variants(case, options):
    b, rows = case
    assert answer(eclat(b, Threshold(count=12), "bitmask", **options)) == brute(rows, 12)


def test_strict_and_limits(case):
    b, rows = case
    assert answer(apriori(b, Threshold(count=12), "tidset", strict=True)) == brute(rows, 13)
    short = {k: v for k, v in brute(rows, 12).items() if k.count(",") < 2}
    assert answer(eclat(b, Threshold(count=12), "tidset", max_k=2)) == short
    assert answer(apriori(b, Threshold(count=12), "tidset", max_k=2)) == short
    assert answer(apriori(b, Threshold(count=41), "tidset")) == {}
    assert answer(eclat(b, Threshold(count=41), "diffset")) == {}


def test_baselines(spark):
    b = toy(spark)
    want = answer(apriori(b, Threshold(count=2), "tidset"))
    for f in (baselines.apriori_horizontal, baselines.fpgrowth, baselines.mine_sql, planner.mine, lambda b, t: baselines.two_pass(b, t, parts=3), lambda b, t: baselines.apriori_horizontal(b, t, mode="explode"), lambda b, t: baselines.brute_force(b, t, 7)):
        assert answer(f(b, Threshold(count=2))) == want


def test_edges(spark):
    empty = make(spark, {})
    assert answer(apriori(empty, Threshold(count=1), "tidset")) == {}
    assert answer(eclat(empty, Threshold(count=1), "diffset")) == {}
    one = make(spark, {5: {"x", "y"}})
    equal = make(spark, {t: {"x", "y"} for t in range(9)})
    for layout in ("tidset", "bitmask", "diffset"):
        assert answer(apriori(one, Threshold(count=1), layout)) == {"x": 1, "y": 1, "x,y": 1}
        assert answer(eclat(equal, Threshold(num=1, den=1), layout)) == {"x": 9, "y": 9, "x,y": 9}
    dirty = spark.createDataFrame([(1, "x"), (1, "x"), (None, "x"), (2, None), (2, "x")], "tid long, item string")
    assert answer(apriori(Baskets.from_columns(dirty, "tid", "item"), Threshold(count=2), "bitmask")) == {"x": 2}


@pytest.mark.parametrize("layout", ["tidset", "bitmask", "diffset"])
def test_shard_border(spark, layout):
    n = SHARD + 2
    df = spark.range(n).selectExpr("id AS tid", "explode(CASE WHEN id % 2 = 0 THEN array('a', 'b') ELSE array('a') END) AS item")
    b = Baskets.from_columns(df, "tid", "item")
    want = {"a": n, "b": n // 2, "a,b": n // 2}
    assert answer(apriori(b, Threshold(count=5), layout)) == want
    assert answer(eclat(b, Threshold(count=5), layout)) == want


def test_walk_keeps_one_path():
    """Depth first holds less than the levels do, and differences less than lists on dense data."""
    import numpy as np

    rng = np.random.default_rng(3)
    table = rng.random((200, 8)) < 0.8
    lists = [np.flatnonzero(c) for c in table.T]
    sup = [len(x) for x in lists]
    got = list(walk_class("tidset", [], list(range(8)), lists, sup, 40))
    level = {}
    for s, n, _ in got:
        level[len(s)] = level.get(len(s), 0) + n
    assert max(live for *_, live in got) < max(level.values()) + sum(sup)
    gone = [np.setdiff1d(np.arange(200), x) for x in lists]
    diff = list(walk_class("diffset", [], list(range(8)), gone, sup, 40))
    assert [(s, n) for s, n, _ in diff] == [(s, n) for s, n, _ in got]
    assert max(live for *_, live in diff) < max(live for *_, live in got)
