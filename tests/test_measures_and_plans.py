"""Measures, workload definitions, plans, schedules, published numbers, streams."""

import io
from contextlib import redirect_stdout

import pytest
from pyspark.sql import functions as F

from itemspark import measures, planner, published, schedule, sources, streaming
from itemspark.apriori import apriori, count_level, siblings
from itemspark.baskets import Threshold, encode
from itemspark.layouts import to_tidsets
from itemspark.session import cut, new_path, table
from itemspark.workloads import MAKE

SF = "/root/testdata/sf0.001"


def explain(df) -> str:
    out = io.StringIO()
    with redirect_stdout(out):
        df.explain("formatted")
    return out.getvalue()


def test_published_speedups(spark):
    rows = {(r["method"], r["layout"], r["workload"], r["workers"]): r["speedup"] for r in measures.speedup(published.timings(spark)).collect()}
    assert int(rows["apriori", "diffset", "mushroom@0.005", 256]) == 52
    assert int(rows["eclat", "tidset", "pumsb@0.52", 256]) == 171
    assert len(rows) == 96


def test_star_filter(spark):
    full, star = MAKE["cust_mix"](spark, SF), MAKE["cust_mix_star"](spark, SF)
    assert star.n == full.n
    common = {r["item"] for r in full.supports().collect() if r["support"] * 5 >= 4 * full.n}
    assert common and not common & {r["item"] for r in star.supports().collect()}
    t = Threshold(count=full.n * 6 // 10)
    a = {(r["itemset"], r["support"]) for r in apriori(full, t, "tidset", max_k=2).collect()}
    b = {(r["itemset"], r["support"]) for r in apriori(star, t, "tidset", max_k=2).collect()}
    assert b == {x for x in a if not common & set(x[0].split(","))}


def test_payload_sizes(spark):
    dense = MAKE["cust_mix"](spark, SF)
    freq = cut(apriori(dense, Threshold(num=9, den=10), "diffset"), "freq")
    ratio = {r["k"]: r["ratio"] for r in measures.footprint_ratio(freq, dense.n).collect()}
    assert min(ratio.values()) > 1
    sparse = MAKE["order_part"](spark, SF)
    one = cut(sparse.supports().selectExpr("item AS itemset", "1 AS k", "support"), "one")
    lists = measures.footprint(one, sparse.n, "tidset").first()["cells"]
    assert measures.footprint(one, sparse.n, "diffset").first()["cells"] > 4 * lists
    assert planner.choose_layout(encode(sparse, Threshold(count=3))) != "diffset"
    assert planner.choose_layout(encode(dense, Threshold(num=4, den=5))) == "diffset"


def test_depth_first_memory(spark):
    b = MAKE["cust_brand"](spark, SF)
    r = measures.peak_memory(cut(apriori(b, Threshold(num=1, den=2), "tidset"), "freq")).first()
    assert r["peak_path"] < r["peak_level"]


def test_schedules(spark):
    classes = spark.createDataFrame([(i, 25 - i) for i in range(25)], "rank long, weight long")
    ranks = lambda df: sorted(r["rank"] for r in df.collect())
    for df in (schedule.assign_static(classes, 4), schedule.assign_dynamic(classes), schedule.assign_guided(classes, 4), schedule.assign_weighted(classes, 4)):
        assert ranks(df) == list(range(25))
    assert schedule.guided_bounds(25, 4) == [0, 7, 12, 16, 19, 21, 22, 23, 24]
    ratio = lambda df: schedule.imbalance(df).first()["imbalance"]
    assert ratio(schedule.assign_weighted(classes, 4)) < ratio(schedule.assign_static(classes, 4))


def test_plans(spark):
    e = encode(MAKE["cust_brand"](spark, SF), Threshold(count=1))
    cands = cut(siblings(e.trie).withColumn("node", F.monotonically_increasing_id()), "c")
    plan = explain(count_level(cands, to_tidsets(e), "tidset"))
    assert "CartesianProduct" not in plan and "BatchEvalPython" not in plan
    assert "CartesianProduct" not in explain(siblings(e.trie))
    read = explain(table(spark, SF, "lineitem").filter("l_quantity > 45").select("l_orderkey"))
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,45.0)]" in read
    assert "ReadSchema: struct<l_orderkey:bigint,l_quantity:double>" in read


def test_bucketed_payloads_join_in_place(spark):
    e = encode(MAKE["cust_brand"](spark, SF), Threshold(count=1))
    sources.write_vertical(to_tidsets(e), "vertical_test", 4)
    old = spark.conf.get("spark.sql.requireAllClusterKeysForCoPartition")
    spark.conf.set("spark.sql.requireAllClusterKeysForCoPartition", "false")
    try:
        v = spark.table("vertical_test")
        join = v.alias("a").hint("merge").join(v.alias("b"), F.expr("a.shard = b.shard AND a.node = b.node"))
        assert "Exchange" not in explain(join).replace("BroadcastExchange", "")
    finally:
        spark.conf.set("spark.sql.requireAllClusterKeysForCoPartition", old)
        spark.sql("DROP TABLE vertical_test")


def test_basket_text(spark):
    b = MAKE["user_day"](spark, SF)
    path = new_path(spark, "lines")
    sources.write_basket_lines(b, path)
    back = sources.read_basket_lines(spark, path)
    assert back.n == b.n
    assert sorted(map(tuple, back.supports().collect())) == sorted(map(tuple, b.supports().collect()))


@pytest.mark.parametrize("width", ["1 day", "7 days"])
def test_stream_equals_batch(spark, width):
    events = table(spark, SF, "events")
    end = events.agg(F.max("ts")).first()[0]
    batch = events.groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n")).filter(F.col("w.end") <= F.lit(end) - F.expr("INTERVAL 1 HOUR")).select(F.col("w.start").alias("window_start"), "event_type", "n")
    stream = streaming.drain(streaming.tumbling(streaming.read_events(spark, SF), width))
    assert stream.exceptAll(batch).isEmpty() and batch.exceptAll(stream).isEmpty()


def test_registry():
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(entry.queries()) > 100


@pytest.mark.parametrize("name", ["published_speedup", "published_efficiency", "sql_recursive_small"])
def test_given_tables_are_read_and_agree_with_sql(spark, name):
    import duckdb

    from itemspark import registry

    df = registry.queries()[name](spark, SF)
    con = duckdb.connect()
    for t in ("lineitem", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = sorted(map(tuple, df.collect()))
    assert got and got == sorted(con.execute(registry.oracle_sql()[name]).fetchall())
    assert "lineitem" in explain(df) or name == "sql_recursive_small"
