"""What has to hold at size: stable numbers, slots as tasks, budgets, large dictionaries, sources, streams."""

from datetime import datetime, timedelta

import pytest
from pyspark.sql import functions as F

from itemspark import apriori as levels
from itemspark import baselines, baskets, eclat, measures, planner, schedule, sources, streaming
from itemspark.apriori import apriori, count_level, count_scheduled, frequent_pairs, siblings
from itemspark.baskets import Baskets, Encoded, Threshold, dense_tid, encode
from itemspark.layouts import to_bitwords, to_tidsets, words_to_ids
from itemspark.session import cut, new_path
from itemspark.workloads import MAKE

SF = "/root/testdata/sf0.001"
HALF = Threshold(num=1, den=2)


def answer(df) -> dict[str, int]:
    return {r["itemset"]: r["support"] for r in df.collect()}


@pytest.fixture(scope="module")
def case(spark):
    b = MAKE["cust_brand"](spark, SF)
    return b, answer(apriori(b, HALF, "tidset"))


def test_numbers_survive_other_splits(spark, monkeypatch):
    """Transactions keep 1..n though the table of tids is split anew between its two readings."""
    b = Baskets.from_columns(spark.range(5000).selectExpr("id * 3 AS tid", "'x' AS item"), "tid", "item")
    old, size = spark.conf.get("spark.sql.files.maxPartitionBytes"), ["256", "1g", "512", "2g"]

    def other(df, name):
        out = cut(df, name)
        spark.conf.set("spark.sql.files.maxPartitionBytes", size.pop(0))
        spark.conf.set("spark.sql.files.openCostInBytes", "0")
        return out

    monkeypatch.setattr(baskets, "cut", other)
    try:
        got = dense_tid(b)
        assert sorted(r["dense"] for r in got.collect()) == list(range(1, 5001))
        assert got.select("tid").distinct().count() == 5000
    finally:
        spark.conf.set("spark.sql.files.maxPartitionBytes", old)
        spark.conf.unset("spark.sql.files.openCostInBytes")


def test_dropped_rows_are_counted(spark):
    b = Baskets.from_columns(spark.createDataFrame([(1, "x"), (None, "x"), (2, None), (2, "x")], "tid long, item string"), "tid", "item")
    assert b.dropped == 2 and b.n == 2


@pytest.mark.parametrize("how", ["static", "dynamic", "guided"])
def test_one_task_for_each_slot(spark, how):
    """A slot is one partition, and nothing else lies in it."""
    classes = spark.range(40).selectExpr("id AS rank", "40 - id AS weight", "id AS cls")
    slots = schedule.assign(classes, how, 4)
    n = slots.agg(F.max("slot")).first()[0] + 1
    rows = schedule.place(slots, n).withColumn("part", F.spark_partition_id()).select("slot", "part").distinct().collect()
    assert len(rows) == n and all(r["slot"] == r["part"] for r in rows)
    want = {r["rank"]: r["slot"] for r in schedule.assign(classes, how, 4).collect()}
    assert how == "guided" or schedule.slots_of(40, how, 4).tolist() == [want[k] for k in range(40)]


@pytest.mark.parametrize("layout", ["tidset", "bitmask", "diffset"])
def test_loop_over_candidates(spark, case, layout):
    b, want = case
    assert answer(apriori(b, HALF, layout, schedule="static", tasks=3)) == want
    if layout == "tidset":
        e = encode(b, HALF)
        cands = cut(siblings(e.trie).withColumn("node", F.monotonically_increasing_id()), "c")
        sums = lambda df: sorted(map(tuple, df.groupBy("node").agg(F.sum("n")).collect()))
        plain = sums(count_level(cands, to_tidsets(e), layout))
        for how in ("static", "dynamic", "guided"):
            assert sums(count_scheduled(cands, to_tidsets(e), layout, how, 3, 50)) == plain


@pytest.mark.parametrize("layout", ["tidset", "bitmask", "diffset"])
def test_classes_over_the_limit_stay_breadth_first(case, layout, monkeypatch):
    b, want = case
    grown = []
    plain = eclat.next_level
    monkeypatch.setattr(eclat, "next_level", lambda *a, **k: grown.append(a[4]) or plain(*a, **k))
    assert answer(eclat.eclat(b, HALF, layout, base="never", class_limit={"tidset": 4000, "bitmask": 50_000, "diffset": 2000}[layout])) == want
    assert max(grown) >= 2
    grown.clear()
    assert answer(eclat.eclat(b, HALF, layout, base="never")) == want and grown == [1]
    grown.clear()
    assert answer(eclat.eclat(b, HALF, layout)) == want and not grown


def test_base_is_sent_only_when_small(case, monkeypatch):
    b, want = case
    monkeypatch.setattr(eclat, "BASE_BYTES", 10)
    monkeypatch.setattr(eclat, "walk_base", None)
    assert answer(planner.mine(b, HALF)) == want


def test_large_dictionaries_and_candidate_sets(case, monkeypatch):
    b, want = case
    monkeypatch.setattr(baskets, "BROADCAST_ITEMS", 3)
    assert answer(apriori(b, HALF, "tidset")) == want
    monkeypatch.setattr(baselines, "BROADCAST_CANDIDATES", 3)
    monkeypatch.setattr(baselines, "PART_PAIRS", 300)
    few = {k: v for k, v in want.items() if v >= 100}
    assert answer(baselines.two_pass(b, Threshold(count=100))) == few


def test_sparse_pairs(spark):
    """Pairs from transactions equal pairs from candidates; a long transaction is no single value."""
    rows = spark.range(300).selectExpr("id % 30 AS tid", "CAST(id * 7 % 40 AS STRING) AS item").union(spark.range(2000).selectExpr("99 AS tid", "CAST(id AS STRING) AS item"))
    e = encode(Baskets.from_columns(rows, "tid", "item"), Threshold(count=2))
    got = {(r["a"], r["b"]) for r in frequent_pairs(e).collect()}
    lists = {r["node"]: set(r["data"]) for r in to_tidsets(e).collect()}
    assert got == {(a, b) for a in lists for b in lists if a < b and len(lists[a] & lists[b]) >= 2}


def test_horizontal_modes(spark):
    b = MAKE["user_day"](spark, SF)
    t = Threshold(num=1, den=20)
    want = answer(apriori(b, t, "tidset"))
    for mode in ("broadcast_trie", "explode", "join"):
        assert answer(baselines.apriori_horizontal(b, t, mode=mode)) == want
    assert answer(baselines.serial(b, t)) == want


def test_run_measures_follow_the_answer(case):
    """Tables and walks hold what the answer's supports say they should."""
    b, _ = case
    freq = cut(apriori(b, HALF, "tidset"), "freq")
    e = encode(b, HALF)
    for layout in ("tidset", "diffset"):
        got = {r["k"]: r["cells"] for r in measures.run_levels(e, layout).collect() if r["frequent"]}
        want = {r["k"]: r["cells"] for r in measures.footprint(freq, b.n, layout).collect()}
        assert {k: v for k, v in got.items() if k > 1} == {k: v for k, v in want.items() if k > 1}
    peak = measures.run_path(e, "tidset").first()["peak_path"]
    assert peak <= measures.peak_memory(freq).first()["peak_path"] < measures.peak_memory(freq).first()["peak_level"]


def test_json_and_csv(spark):
    b = MAKE["user_day"](spark, SF)
    want = sorted(map(tuple, b.supports().collect()))
    for put, get in ((sources.write_json_lines, sources.read_json_lines), (sources.write_csv_pairs, sources.read_csv_pairs)):
        path = new_path(spark, "pairs")
        put(b, path)
        back = get(spark, path, "string")
        assert back.n == b.n and sorted(map(tuple, back.supports().collect())) == want


def _stream(spark, rows, kind):
    path = new_path(spark, "events")
    spark.createDataFrame(rows, kind).coalesce(1).write.parquet(path)
    return spark.readStream.schema(kind).parquet(path)


def test_state_of_null_values(spark):
    rows = [("a", None), ("a", None), ("b", 2.0), ("b", None)]
    got = {r["event_type"]: (r["n"], r["top"]) for r in streaming.drain(streaming.running(_stream(spark, rows, "event_type string, value double")), "update").collect()}
    assert got == {"a": (2, None), "b": (2, 2.0)}


def test_returning_users(spark):
    at = lambda d: datetime(2024, 1, 1) + timedelta(days=d)
    rows = [("a", 1, at(0)), ("a", 1, at(2)), ("a", 1, at(5.5)), ("a", 2, at(1)), ("b", 1, at(1)), ("b", 1, at(1))]
    out = streaming.drain(streaming.baskets_of(_stream(spark, rows, "event_type string, user_id long, ts timestamp")))
    assert sorted((r["event_type"], r["user_id"], r["ts"]) for r in out.collect()) == [("a", 1, at(0)), ("a", 1, at(5.5)), ("a", 2, at(1)), ("b", 1, at(1))]


def test_upkeep_repeats_nothing(spark):
    """A user seen in two batches, and a batch delivered twice, count once."""
    path = new_path(spark, "upkeep")
    add = streaming.upkeep(path)
    one = spark.createDataFrame([(1, "x"), (2, "x")], "user_id long, event_type string")
    two = spark.createDataFrame([(1, "x"), (3, "y")], "user_id long, event_type string")
    for batch, n in ((one, 0), (two, 1), (two, 1)):
        add(batch, n)
    assert {r["event_type"]: r["support"] for r in streaming.kept_supports(spark, path).collect()} == {"x": 2, "y": 1}


def test_levels_are_counted_by_schedule_only_when_few(case, monkeypatch):
    b, want = case
    monkeypatch.setattr(levels, "BROADCAST_CANDIDATES", 10)
    monkeypatch.setattr(levels, "count_scheduled", None)
    short = {k: v for k, v in want.items() if k.count(",") < 2}
    assert answer(apriori(b, HALF, "tidset", schedule="static", max_k=2)) == short


def test_sampled_answers(case):
    """All transactions sampled give the exact answer; half of them an answer that is measured."""
    b, want = case
    exact = cut(apriori(b, HALF, "tidset"), "exact")
    assert answer(baselines.mine_sample(b, HALF, percent=100)) == want
    half = cut(baselines.mine_sample(b, HALF, percent=50), "half")
    got = baselines.recall_precision(half, exact).first()
    both = len(set(answer(half)) & set(want))
    assert (got["found"], got["true"], got["both"]) == (half.count(), len(want), both)
    assert got["recall"] == round(both / len(want), 6) and got["precision"] == round(both / half.count(), 6)


def test_time_and_exchange(spark):
    rows = spark.range(50_000).selectExpr("id % 1000 AS k")
    plain = lambda: rows.selectExpr("sum(k)").collect()
    shuffled = lambda: rows.repartition(8, "k").groupBy("k").count().collect()
    assert measures.exchange_bytes(spark, shuffled) > measures.exchange_bytes(spark, plain)
    assert 0 < measures.timed(lambda: rows, 3) < 60


@pytest.mark.parametrize("layout", ["tidset", "bitmask", "diffset"])
def test_whole_transactions_are_counted_where_they_lie(spark, monkeypatch, layout):
    """No table of pairs, numbers or payloads is written, and shards and passes of any size agree."""
    src = spark.range(500).selectExpr("id", "id % 2 AS a", "CASE WHEN id % 7 > 0 THEN id % 3 END AS b", "id % 5 AS c", "id % 4 DIV 2 AS d")
    exprs = {k: F.col(k) for k in "abcd"}
    stored, t = Baskets.from_record(src, "id", exprs), Threshold(count=5)
    want = {(r["itemset"], r["k"], r["support"]) for r in levels.apriori(stored, t, layout).collect()}
    written = []
    plain = baskets.cut
    for module in (baskets, levels):
        monkeypatch.setattr(module, "cut", lambda df, name, *a: written.append(name) or plain(df, name, *a))
    monkeypatch.setattr(levels, "BROADCAST_CANDIDATES", 7)
    monkeypatch.setattr(levels, "SHARD_BYTES", 4 * 14 * 33)
    whole = Baskets.from_record(src, "id", exprs, unique=True)
    assert whole.n == stored.n and whole.dropped == stored.dropped
    assert {(r["itemset"], r["k"], r["support"]) for r in levels.apriori(whole, t, layout).collect()} == want
    assert max(k for _, k, _ in want) == 4
    assert not [n for n in written if n.startswith(("pairs", "payload", "encoded", "tids", "dense"))]


def test_recursive_query_holds_bits(spark, monkeypatch):
    """The recursive step is given a bit for each transaction of an item, no ids, over several shards."""
    written = {}
    plain = baselines.cut

    def kept(df, name):
        out = plain(df, name)
        written.setdefault(name, out)
        return out

    monkeypatch.setattr(baselines, "cut", kept)
    n = 2 * baskets.SHARD + 10
    items = "explode(filter(array('a', IF(id % 2 = 0, 'b,c', NULL), IF(id % 3 > 0, 'd', NULL), IF(id % 30000 = 8, 'z', NULL), IF(id = 9, 'once', NULL)), x -> x IS NOT NULL)) AS item"
    b = Baskets.from_columns(spark.range(n).selectExpr("concat('transaction ', id) AS tid", items), "tid", "item")
    sets = {"a": lambda i: True, "b,c": lambda i: i % 2 == 0, "d": lambda i: i % 3 > 0, "z": lambda i: i % 30000 == 8}
    want = {}
    for mask in range(1, 16):
        names = [s for j, s in enumerate(sets) if mask >> j & 1]
        held = sum(all(sets[s](i) for s in names) for i in range(n))
        if held >= 3:
            want[",".join(names), len(names)] = held
    assert {(r["itemset"], r["k"]): r["support"] for r in baselines.mine_sql(b, Threshold(count=3)).collect()} == want
    words = written["held"].select("item", F.explode("data").alias("shard")).select("item", F.explode("shard").alias("word"))
    assert written["held"].count() == 4 and words.groupBy("item").count().agg(F.max("count")).first()[0] <= n // 64 + 1
    assert answer(baselines.mine_sql(b, Threshold(count=n + 1))) == {}
    assert answer(baselines.mine_sql(Baskets.from_columns(spark.createDataFrame([], "tid long, item string"), "tid", "item"), Threshold(count=1))) == {}


def test_words_with_gaps(spark):
    """Words between set bits are 0, whatever the width, and the last set one ends the array."""
    offs = [0, 1, 63, 64, 300, 32_767]
    e = Encoded(spark.createDataFrame([(s, o, 5) for s in (0, 3) for o in offs[s:]], "shard int, off int, item int"), None, 0, 1, "id", None)
    for width in (64, 32):
        got = {r["shard"]: r["data"] for r in to_bitwords(e, width).collect()}
        want = {s: [sum(1 << o % width for o in offs[s:] if o // width == w) for w in range(32_768 // width)] for s in (0, 3)}
        assert {s: [x % (1 << 64) for x in v] for s, v in got.items()} == want
        assert {r["ids"] and tuple(r["ids"]) for r in to_bitwords(e, width).select(words_to_ids("data", width).alias("ids")).collect()} == {tuple(offs), tuple(offs[3:])}
