"""The queries of the engine, by name, and their SQL for DuckDB."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from itemspark import baselines, functions, measures, planner, post, published, relational, schedule, sources, streaming
from itemspark.apriori import apriori, count_level, mine_levels, next_level, siblings
from itemspark.baskets import SHARD, Baskets, Threshold, encode, label_sets
from itemspark.eclat import eclat
from itemspark.layouts import convert, mask_to_ids, to_bitmasks, to_bitwords, to_diffsets, to_horizontal, to_tidsets, vertical, words_to_ids
from itemspark.session import cut, new_path, table
from itemspark.workloads import MAKE, SQL, basket_sql, mined_sql

Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}

HALF = Threshold(num=1, den=2)


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        _QUERIES[name] = f
        if sql:
            _SQL[name] = sql
        return f

    return add


def _miner(name: str, run: Callable, workload: str, threshold: Threshold, width: int = 65_536) -> None:
    query(name, mined_sql(workload, threshold, width=width))(lambda spark, d: run(MAKE[workload](spark, d), threshold))


# --- layouts and counting, over brands bought by customers --------------------------------------

_CB = "WITH b AS (" + SQL["cust_brand"] + ")"


def _encoded(spark: SparkSession, d: str, threshold: Threshold = Threshold(count=1)):
    return encode(MAKE["cust_brand"](spark, d), threshold)


def _ids_as_text(v: DataFrame, e) -> DataFrame:
    """(item, n, tids) of a vertical layout: its dense ids are turned back into tids, and those digested."""
    each = v.select("node", F.explode("data").alias("off"), "shard").select("node", (F.col("shard").cast("long") * SHARD + F.col("off") + 1).alias("dense"))
    named = each.join(e.tids, "dense").join(F.broadcast(e.dict.select(F.col("item").cast("long").alias("node"), "label")), "node")
    digest = F.md5(F.array_join(F.array_sort(F.collect_list("tid")).cast("array<string>"), ","))
    return named.groupBy(F.col("label").alias("item")).agg(F.count("*").alias("n"), digest.alias("tids"))


@query("layout_horizontal", _CB + " SELECT tid, string_agg(item, ',' ORDER BY item) AS items FROM b GROUP BY tid")
def _(spark, d):
    return to_horizontal(MAKE["cust_brand"](spark, d)).select("tid", F.array_join("items", ",").alias("items"))


_PER_ITEM = _CB + " SELECT item, count(*) AS n FROM b GROUP BY item"
_TIDS = "count(*) AS n, md5(string_agg(CAST(tid AS VARCHAR), ',' ORDER BY tid)) AS tids"
_PER_IDS = _CB + f" SELECT item, {_TIDS} FROM b GROUP BY item"


@query("layout_tidset", _PER_IDS)
def _(spark, d):
    e = _encoded(spark, d)
    return _ids_as_text(to_tidsets(e), e)


@query("layout_bitmask", _PER_IDS)
def _(spark, d):
    e = _encoded(spark, d)
    return _ids_as_text(to_bitmasks(e).select("shard", "node", mask_to_ids(F.col("data")).alias("data")), e)


@query("layout_bitwords", _PER_IDS)
def _(spark, d):
    e = _encoded(spark, d)
    return _ids_as_text(to_bitwords(e).select("shard", "node", words_to_ids("data").alias("data")), e)


@query("layout_popcount", _PER_ITEM)
def _(spark, d):
    e = _encoded(spark, d)
    named = to_bitwords(e).join(F.broadcast(e.dict.select(F.col("item").cast("long").alias("node"), "label")), "node")
    return named.groupBy(F.col("label").alias("item")).agg(F.sum(functions.popcount_words_native("data")).alias("n"))


@query("layout_diffset", _CB + f" SELECT item, {_TIDS} FROM ((SELECT item, tid FROM (SELECT DISTINCT item FROM b), (SELECT DISTINCT tid FROM b)) EXCEPT SELECT item, tid FROM b) GROUP BY item")
def _(spark, d):
    e = _encoded(spark, d)
    return _ids_as_text(to_diffsets(e), e)


@query("layout_roundtrip", _PER_IDS)
def _(spark, d):
    e = _encoded(spark, d)
    v = to_tidsets(e)
    for a, b in (("tidset", "bitmask"), ("bitmask", "diffset"), ("diffset", "tidset")):
        v = convert(v, e, a, b)
    same = v.join(to_tidsets(e).withColumnRenamed("data", "was"), ["shard", "node"]).filter(F.col("data") == F.col("was")).drop("was")
    return _ids_as_text(same, e)


_PAIRS = _CB + " SELECT a.item || ',' || c.item AS itemset, count(*) AS support FROM b a JOIN b c ON a.tid = c.tid AND a.item < c.item GROUP BY a.item, c.item"


def _pairs(layout: str, complement: bool = False) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        e = _encoded(spark, d)
        start = to_bitmasks(e) if layout == "bitmask" else to_diffsets(e) if complement else to_tidsets(e)
        cands = cut(siblings(e.trie).withColumn("node", F.monotonically_increasing_id()), "candidates")
        sums = count_level(cands, start, layout).groupBy("node").agg(F.sum("n").alias("n"))
        counted = cands.join(sums, "node", "left").withColumn("n", F.coalesce("n", F.lit(0)))
        support = F.col("left_support") - F.col("n") if layout in ("switch", "diffset") else F.col("n")
        return label_sets(counted.withColumn("support", support).filter("support > 0").select("itemset", "support"), e.dict).drop("k")

    return run


for _name, _lay, _comp in (("pairs_tidset", "tidset", False), ("pairs_bitmask", "bitmask", False), ("pairs_diffset", "diffset", True), ("pairs_switch", "switch", False)):
    query(_name, _PAIRS)(_pairs(_lay, _comp))


@query("support_count_k2", _PAIRS)
def _(spark, d):
    e = _encoded(spark, d)
    cands = cut(siblings(e.trie).withColumn("node", F.monotonically_increasing_id()), "candidates")
    sums = count_level(cands, to_tidsets(e), "tidset", mode="kernel").groupBy("node").agg(F.sum("n").alias("support"))
    return label_sets(cands.join(sums, "node").select("itemset", "support"), e.dict).drop("k")


# --- single stages -------------------------------------------------------------------------------

_CAND = "SELECT a.itemset || ',' || string_split(b.itemset, ',')[-1] AS itemset FROM freq a JOIN freq b ON a.k = {k} AND b.k = {k} AND list_slice(string_split(a.itemset, ','), 1, {k} - 1) = list_slice(string_split(b.itemset, ','), 1, {k} - 1) AND string_split(a.itemset, ',')[-1] < string_split(b.itemset, ',')[-1]"


def _cands(k: int) -> Query:
    """The miner's own candidates of level k + 1, from its trie of level k."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        e = _encoded(spark, d, HALF)
        trie, payload = e.trie, vertical(e, "tidset")
        for at in range(1, k):
            trie, payload, _ = next_level(trie, payload, e.min_sup, "tidset", at)
        return label_sets(siblings(trie).select("itemset", F.lit(0).alias("support")), e.dict).select("itemset")

    return run


query("candidates_k2", mined_sql("cust_brand", HALF, _CAND.format(k=1)))(_cands(1))
query("candidates_k3", mined_sql("cust_brand", HALF, _CAND.format(k=2)))(_cands(2))
query("prune_threshold", mined_sql("cust_brand", HALF, "SELECT itemset, k, support FROM freq WHERE k <= 2"))(lambda s, d: apriori(MAKE["cust_brand"](s, d), HALF, "diffset", max_k=2))
query("apriori_subset_prune", mined_sql("cust_brand", HALF))(lambda s, d: apriori(MAKE["cust_brand"](s, d), HALF, "tidset", subset_prune=True))
_TRIED = ", q AS (SELECT *, CASE WHEN k > 1 THEN regexp_replace(itemset, ',[^,]*$', '') ELSE '' END AS pre, string_split(itemset, ',')[-1] AS last FROM freq), cd AS (SELECT a.k + 1 AS k, a.itemset || ',' || b.last AS itemset FROM q a JOIN q b ON a.k = b.k AND a.pre = b.pre AND a.last < b.last), su AS (SELECT cd.k, cd.itemset, array_to_string(list_filter(string_split(cd.itemset, ','), lambda x: x <> u.i), ',') AS sub FROM cd, unnest(string_split(cd.itemset, ',')) u(i)), ok AS (SELECT su.k, su.itemset, bool_and(f.itemset IS NOT NULL) AS fine FROM su LEFT JOIN freq f ON f.itemset = su.sub GROUP BY 1, 2)"


@query("subset_prune_trace", mined_sql("cust_brand", HALF, f"{_TRIED} SELECT CAST(ok.k AS INT) AS k, count(*) AS candidates, count(*) FILTER (fine) AS counted, any_value(coalesce(n.n, 0)) AS frequent FROM ok LEFT JOIN (SELECT k, count(*) AS n FROM freq GROUP BY k) n ON n.k = ok.k GROUP BY ok.k"))
def _(spark, d):
    _, trace = mine_levels(_encoded(spark, d, HALF), "tidset", subset_prune=True)
    rows = [(t["k"], t["candidates"], t["counted"], t["frequent"]) for t in trace if t["k"] > 1 and t["candidates"]]
    return spark.createDataFrame(rows, "k int, candidates long, counted long, frequent long")


query("star_filter", "WITH " + basket_sql("cust_mix_star") + " SELECT item, count(*) AS support, (SELECT n FROM n) AS n FROM b GROUP BY item")(lambda s, d: (lambda b: b.supports().withColumn("n", F.lit(b.n).cast("long")))(MAKE["cust_mix_star"](s, d)))

# --- miners --------------------------------------------------------------------------------------

_T = Threshold
for _lay in ("tidset", "bitmask", "diffset"):
    _miner(f"apriori_{_lay}_cust_brand", lambda b, t, lay=_lay: apriori(b, t, lay), "cust_brand", HALF)
    _miner(f"eclat_{_lay}_cust_brand", lambda b, t, lay=_lay: eclat(b, t, lay), "cust_brand", HALF)
    _miner(f"apriori_{_lay}_toy", lambda b, t, lay=_lay: apriori(b, t, lay), "toy", _T(count=2))
    _miner(f"eclat_{_lay}_toy", lambda b, t, lay=_lay: eclat(b, t, lay), "toy", _T(count=2))
_miner("apriori_complement_cust_brand", lambda b, t: apriori(b, t, "diffset", complement=True), "cust_brand", HALF)
_miner("apriori_kernel_cust_brand", lambda b, t: apriori(b, t, "diffset", mode="kernel"), "cust_brand", HALF)
_miner("eclat_split2_cust_brand", lambda b, t: eclat(b, t, "bitmask", split_depth=2, order="asc", how="weighted"), "cust_brand", HALF)
_miner("eclat_guided_cust_brand", lambda b, t: eclat(b, t, "tidset", how="guided", order="desc"), "cust_brand", HALF)
_miner("apriori_static_cust_brand", lambda b, t: apriori(b, t, "tidset", schedule="static", tasks=4), "cust_brand", HALF)
_miner("apriori_dynamic_cust_brand", lambda b, t: apriori(b, t, "diffset", schedule="dynamic", tasks=4, max_k=3), "cust_brand", _T(num=11, den=20))
_miner("apriori_guided_cust_brand", lambda b, t: apriori(b, t, "bitmask", schedule="guided", tasks=4), "cust_brand", _T(num=11, den=20))
_miner("eclat_assembled_cust_brand", lambda b, t: eclat(b, t, "diffset", base="never", how="static", tasks=4), "cust_brand", HALF)
_miner("eclat_limited_cust_brand", lambda b, t: eclat(b, t, "tidset", base="never", class_limit=8_000), "cust_brand", HALF)
_miner("apriori_diffset_line_record", lambda b, t: apriori(b, t, "diffset"), "line_record", _T(num=1, den=20))
_miner("eclat_tidset_line_record", lambda b, t: eclat(b, t, "tidset"), "line_record", _T(num=1, den=20))
_miner("eclat_diffset_en_words", lambda b, t: eclat(b, t, "diffset"), "en_words", HALF, width=8192)
_miner("apriori_diffset_en_words_star", lambda b, t: apriori(b, t, "diffset"), "en_words_star", _T(num=2, den=5), width=8192)
_miner("eclat_bitmask_cust_mix", lambda b, t: eclat(b, t, "bitmask"), "cust_mix", _T(num=7, den=10), width=16_384)
_miner("eclat_diffset_cust_mix_star", lambda b, t: eclat(b, t, "diffset"), "cust_mix_star", _T(num=2, den=5), width=16_384)
_miner("eclat_diffset_doc_words", lambda b, t: eclat(b, t, "diffset"), "doc_words", _T(num=2, den=5), width=16_384)
_miner("apriori_tidset_order_part", lambda b, t: apriori(b, t, "tidset"), "order_part", _T(count=3))
_miner("apriori_bitmask_order_brand", lambda b, t: apriori(b, t, "bitmask"), "order_brand", _T(num=1, den=100))
_miner("eclat_bitmask_embed_sign", lambda b, t: eclat(b, t, "bitmask"), "embed_sign", _T(num=1, den=5))
_miner("eclat_tidset_user_day", lambda b, t: eclat(b, t, "tidset"), "user_day", _T(num=1, den=100))
_miner("apriori_bitmask_user_props", lambda b, t: apriori(b, t, "bitmask"), "user_props", _T(num=1, den=4))
_miner("eclat_diffset_conv_words", lambda b, t: eclat(b, t, "diffset"), "conv_words", _T(num=3, den=5), width=16_384)

# --- baselines and variants ----------------------------------------------------------------------

_miner("apriori_horizontal_cust_brand", lambda b, t: baselines.apriori_horizontal(b, t), "cust_brand", HALF)
_miner("serial_cust_brand", baselines.serial, "cust_brand", HALF)
_miner("apriori_horizontal_join_user_day", lambda b, t: baselines.apriori_horizontal(b, t, mode="join"), "user_day", _T(num=1, den=100))
_miner("fpgrowth_cust_brand", baselines.fpgrowth, "cust_brand", HALF)
_miner("sql_recursive_small", baselines.mine_sql, "user_day", _T(num=1, den=100), width=4_194_304)
_miner("mine_auto_cust_brand", planner.mine, "cust_brand", HALF)
_miner("mine_auto_en_words", planner.mine, "en_words", _T(num=3, den=5), width=8192)
_miner("two_pass", baselines.two_pass, "cust_brand", HALF)
query("horizontal_k2", mined_sql("cust_brand", HALF, "SELECT * FROM freq WHERE k <= 2"))(lambda s, d: baselines.apriori_horizontal(MAKE["cust_brand"](s, d), HALF, mode="explode", max_k=2))
query("brute_k3", mined_sql("user_day", _T(num=1, den=100), "SELECT * FROM freq WHERE k <= 3"))(lambda s, d: baselines.brute_force(MAKE["user_day"](s, d), _T(num=1, den=100), 3))


@query("sample_accuracy")
def _(spark, d):
    b = MAKE["cust_brand"](spark, d)
    return baselines.recall_precision(cut(baselines.mine_sample(b, HALF), "sampled"), cut(eclat(b, HALF), "exact"))


# --- schedules and measures ----------------------------------------------------------------------

_CLASSES = "c AS (SELECT row_number() OVER (ORDER BY itemset) - 1 AS rank, support AS weight, itemset AS cls FROM freq WHERE k = 1)"


def _classes(spark: SparkSession, d: str) -> DataFrame:
    freq = apriori(MAKE["cust_brand"](spark, d), HALF, "tidset", max_k=1)
    return freq.select((F.row_number().over(Window.orderBy("itemset")) - 1).cast("long").alias("rank"), F.col("support").alias("weight"), F.col("itemset").alias("cls"))


def _sched_sql(tail: str) -> str:
    return mined_sql("cust_brand", HALF, tail).replace(" SELECT cls", f", {_CLASSES} SELECT cls", 1)


query("schedule_static", _sched_sql("SELECT cls, CAST(rank * 4 // (SELECT count(*) FROM c) AS INT) AS slot FROM c"))(lambda s, d: schedule.assign_static(_classes(s, d), 4).select("cls", "slot"))
query("schedule_dynamic", _sched_sql("SELECT cls, CAST(rank AS INT) AS slot FROM c"))(lambda s, d: schedule.assign_dynamic(_classes(s, d)).select("cls", "slot"))
# 25 classes over 4 tasks: blocks start at 0 7 12 16 19 21 22 23 24
query("schedule_guided", _sched_sql("SELECT cls, CAST((SELECT count(*) FROM (VALUES (7), (12), (16), (19), (21), (22), (23), (24)) v(s) WHERE s <= r) AS INT) AS slot FROM (SELECT cls, row_number() OVER (ORDER BY weight DESC, rank) - 1 AS r FROM c)"))(lambda s, d: schedule.assign_guided(_classes(s, d), 4).select("cls", "slot"))
query("imbalance", mined_sql("cust_brand", HALF, f", {_CLASSES}, w AS (SELECT sum(weight) AS w FROM c GROUP BY rank * 4 // (SELECT count(*) FROM c)) SELECT CAST(max(w) AS BIGINT) AS max_work, round(avg(w), 6) AS mean_work, round(max(w) / avg(w), 6) AS imbalance FROM w"))(lambda s, d: schedule.imbalance(schedule.assign_static(_classes(s, d), 4)))

_N = "(SELECT n FROM n)"


def _measure(name: str, f: Callable[[DataFrame, int], DataFrame], tail: str) -> None:
    def run(spark: SparkSession, d: str) -> DataFrame:
        b = MAKE["cust_brand"](spark, d)
        return f(cut(eclat(b, HALF, "tidset"), "freq"), b.n)

    query(name, mined_sql("cust_brand", HALF, tail))(run)


_UP = ", p AS (SELECT f.k, f.itemset, f.support, g.support AS up, g.itemset AS prefix FROM freq f JOIN freq g ON g.itemset = regexp_replace(f.itemset, ',[^,]*$', '') AND f.k = g.k + 1)"
_DIFF = f"SELECT k, CAST({_N} * count(*) - sum(support) AS BIGINT) AS cells FROM freq WHERE k = 1 GROUP BY k UNION ALL SELECT k, CAST(sum(up - support) AS BIGINT) FROM p GROUP BY k"
_measure("relative_support", measures.relative_support, f"SELECT itemset, k, support, round(support / {_N}, 6) AS relative FROM freq")
_measure("footprint_tidset", lambda f, n: measures.footprint(f, n, "tidset"), "SELECT k, CAST(sum(support) AS BIGINT) AS cells FROM freq GROUP BY k")
_measure("footprint_bitmask", lambda f, n: measures.footprint(f, n, "bitmask"), f"SELECT k, count(*) * (({_N} + 63) // 64) AS cells FROM freq GROUP BY k")
_measure("footprint_diffset", lambda f, n: measures.footprint(f, n, "diffset"), f"{_UP} {_DIFF}")
_measure("footprint_ratio", measures.footprint_ratio, f"{_UP} SELECT k, round(sum(support) / greatest(sum(up - support), 1), 6) AS ratio FROM p GROUP BY k")
_measure("layout_choice", measures.layout_choice, f"{_UP}, df AS ({_DIFF}), j AS (SELECT f.k, CAST(sum(support) AS BIGINT) AS tid_ints, 2 * count(*) * (({_N} + 63) // 64) AS mask_ints, any_value(df.cells) AS diff_ints FROM freq f JOIN df USING (k) GROUP BY f.k) SELECT *, CASE WHEN diff_ints = least(tid_ints, mask_ints, diff_ints) THEN 'diffset' WHEN tid_ints = least(tid_ints, mask_ints, diff_ints) THEN 'tidset' ELSE 'bitmask' END AS choice FROM j")
_measure("peak_memory", lambda f, n: measures.peak_memory(f), f"{_UP}, cl AS (SELECT prefix, sum(support) AS ids FROM p GROUP BY prefix), pa AS (SELECT a.prefix, sum(b.ids) AS path FROM cl a JOIN cl b ON a.prefix = b.prefix OR starts_with(a.prefix, b.prefix || ',') GROUP BY a.prefix) SELECT CAST((SELECT max(s) FROM (SELECT sum(support) AS s FROM freq GROUP BY k)) AS BIGINT) AS peak_level, CAST((SELECT max(path) FROM pa) AS BIGINT) AS peak_path")
_CANDS = ", q AS (SELECT *, CASE WHEN k > 1 THEN regexp_replace(itemset, ',[^,]*$', '') ELSE '' END AS pre, string_split(itemset, ',')[-1] AS last FROM freq), cd AS (SELECT a.k + 1 AS k, a.support AS ls, b.support AS rs FROM q a JOIN q b ON a.k = b.k AND a.pre = b.pre AND a.last < b.last)"
_measure("parents_read", lambda f, n: measures.parents_read(f, measures.candidates(f)), f"{_CANDS} SELECT k, count(*) AS candidates, CAST(sum(ls + rs) AS BIGINT) AS ids FROM cd GROUP BY k")
_measure("level_counts", lambda f, n: measures.level_counts(f), f"{_CANDS} SELECT coalesce(a.k, b.k) AS k, coalesce(a.c, b.c) AS candidates, coalesce(b.c, 0) AS frequent, coalesce(a.c, b.c) - coalesce(b.c, 0) AS pruned FROM (SELECT k, count(*) AS c FROM cd GROUP BY k) a FULL JOIN (SELECT k, count(*) AS c FROM freq GROUP BY k) b ON a.k = b.k")



def _run(name: str, f: Callable, tail: str) -> None:
    query(name, mined_sql("cust_brand", HALF, tail))(lambda spark, d: f(_encoded(spark, d, HALF)))


def _cells(layout: str) -> Callable:
    return lambda e: measures.run_levels(e, layout).filter("frequent > 0").select("k", "cells")


_run("run_footprint_tidset", _cells("tidset"), "SELECT k, CAST(sum(support) AS BIGINT) AS cells FROM freq GROUP BY k")
_run("run_footprint_bitmask", _cells("bitmask"), f"SELECT k, count(*) * 512 * (({_N} + 32767) // 32768) AS cells FROM freq GROUP BY k")
_run("run_footprint_diffset", _cells("diffset"), f"{_UP} SELECT k, CAST(sum(support) AS BIGINT) AS cells FROM freq WHERE k = 1 GROUP BY k UNION ALL SELECT k, CAST(sum(up - support) AS BIGINT) FROM p GROUP BY k")
_run("run_parents_read", lambda e: measures.run_levels(e, "tidset").filter("candidates > 0 AND k > 1").select("k", "candidates", F.col("parents").alias("ids")), f"{_CANDS} SELECT k, count(*) AS candidates, CAST(sum(ls + rs) AS BIGINT) AS ids FROM cd GROUP BY k")
_run("run_path_peak", lambda e: measures.run_path(e, "tidset"), f"{_UP}, cl AS (SELECT prefix, sum(support) AS ids FROM p GROUP BY prefix), pa AS (SELECT a.prefix, sum(b.ids) AS path FROM cl a JOIN cl b ON a.prefix = b.prefix OR starts_with(a.prefix, b.prefix || ',') GROUP BY a.prefix) SELECT CAST(max(path) AS BIGINT) AS peak_path FROM pa WHERE prefix LIKE '%,%'")

_SPEED = f"WITH t AS ({published.load_timings_sql()}) SELECT t.method, t.layout, t.workload, t.workers, "
query("published_speedup", _SPEED + "round(o.seconds / t.seconds, 4) AS speedup FROM t JOIN t o USING (method, layout, workload) WHERE o.workers = 1")(lambda s, d: measures.speedup(published.load_timings(s, d)).drop("efficiency"))
query("published_efficiency", _SPEED + "round(o.seconds / t.seconds / t.workers, 4) AS efficiency FROM t JOIN t o USING (method, layout, workload) WHERE o.workers = 1")(lambda s, d: measures.speedup(published.load_timings(s, d)).drop("speedup"))
for _w in ("cust_brand", "line_record"):
    query(f"profile_{_w}", "WITH " + basket_sql(_w) + " SELECT count(DISTINCT item) AS items, (SELECT n FROM n) AS transactions, count(*) AS pairs, round(count(*) / (SELECT n FROM n), 6) AS mean_length, round(count(*) / ((SELECT n FROM n) * count(DISTINCT item)), 6) AS density FROM b")(lambda s, d, w=_w: MAKE[w](s, d).profile())

# --- after mining --------------------------------------------------------------------------------

_SUB = ", s AS (SELECT f.itemset, f.k, f.support, u.i AS item, array_to_string(list_filter(string_split(f.itemset, ','), lambda x: x <> u.i), ',') AS without FROM freq f, unnest(string_split(f.itemset, ',')) u(i) WHERE f.k > 1)"
_measure("closed_sets", lambda f, n: post.closed_sets(f), f"{_SUB} SELECT itemset, k, support FROM freq f WHERE NOT EXISTS (SELECT 1 FROM s WHERE s.without = f.itemset AND s.support = f.support)")
_measure("maximal_sets", lambda f, n: post.maximal_sets(f), f"{_SUB} SELECT itemset, k, support FROM freq f WHERE NOT EXISTS (SELECT 1 FROM s WHERE s.without = f.itemset)")
_RULES = f"{_SUB}, ru AS (SELECT s.without AS antecedent, s.item AS consequent, s.support, round(s.support / l.support, 6) AS confidence, round(s.support / l.support / (r.support / {_N}), 6) AS lift FROM s JOIN freq l ON l.itemset = s.without JOIN freq r ON r.itemset = s.item WHERE s.support * 4 >= l.support * 3)"
_measure("assoc_rules", lambda f, n: post.rules(f, n, 3, 4), f"{_RULES} SELECT antecedent, consequent, support, confidence, lift FROM ru")
_measure("topk_itemsets", lambda f, n: post.top_k(f, 50, 2), "SELECT * FROM freq WHERE k >= 2 ORDER BY support DESC, itemset LIMIT 50")
_measure("win_rank_level", lambda f, n: post.rank_level(f), "SELECT *, CAST(row_number() OVER (PARTITION BY k ORDER BY support DESC, itemset) AS INT) AS rank FROM freq")


@query("recommend", mined_sql("cust_brand", HALF, f"{_RULES}, rn AS (SELECT row_number() OVER () AS rule, *, len(string_split(antecedent, ',')) AS size FROM ru), ne AS (SELECT rule, u.i AS item, size FROM rn, unnest(string_split(antecedent, ',')) u(i)), fu AS (SELECT b.tid, ne.rule FROM b JOIN ne ON ne.item = b.item GROUP BY b.tid, ne.rule HAVING count(*) = any_value(ne.size)), hit AS (SELECT fu.tid, rn.consequent AS item, max((rn.confidence, rn.lift)) AS s FROM fu JOIN rn USING (rule) GROUP BY fu.tid, rn.consequent), fr AS (SELECT h.* FROM hit h ANTI JOIN b ON b.tid = h.tid AND b.item = h.item) SELECT tid, CAST(rank AS INT) AS rank, item FROM (SELECT tid, item, row_number() OVER (PARTITION BY tid ORDER BY s[1] DESC, s[2] DESC, item) AS rank FROM fr) WHERE rank <= 3"))
def _(spark, d):
    b = MAKE["cust_brand"](spark, d)
    return post.recommend(b, post.rules(cut(eclat(b, HALF), "freq"), b.n, 3, 4))


def _two(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    b = MAKE["cust_brand"](spark, d)
    return cut(eclat(b, HALF), "a"), cut(eclat(b, Threshold(num=11, den=20)), "b")


for _name, _op, _f in (("set_union", ">= 0", lambda a, b: a.union(b).distinct()), ("set_intersect", "* 20 >= 11 * (SELECT n FROM n)", lambda a, b: a.intersect(b)), ("set_except", "* 20 < 11 * (SELECT n FROM n)", lambda a, b: a.exceptAll(b))):
    query(_name, mined_sql("cust_brand", HALF, f"SELECT * FROM freq WHERE support {_op}"))(lambda s, d, f=_f: f(*_two(s, d)))

# --- relational operators ------------------------------------------------------------------------


@query("src_parquet", "SELECT l_returnflag, count(*) AS n FROM lineitem GROUP BY l_returnflag")
def _(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n"))


@query("src_basket_text", _CB + ", r AS (SELECT string_agg(item, ' ' ORDER BY item) AS line FROM b GROUP BY tid) SELECT unnest(string_split(line, ' ')) AS item, count(*) AS n FROM r GROUP BY 1")
def _(s, d):
    path = new_path(s, "lines")
    sources.write_basket_lines(MAKE["cust_brand"](s, d), path)
    return sources.read_basket_lines(s, path).supports().withColumnRenamed("support", "n")


@query("src_json", _PER_ITEM)
def _(s, d):
    path = new_path(s, "json")
    sources.write_json_lines(MAKE["cust_brand"](s, d), path)
    return sources.read_json_lines(s, path).supports().withColumnRenamed("support", "n")


@query("src_csv", _PER_ITEM)
def _(s, d):
    path = new_path(s, "csv")
    sources.write_csv_pairs(MAKE["cust_brand"](s, d), path)
    return sources.read_csv_pairs(s, path).supports().withColumnRenamed("support", "n")


@query("sink_freq", mined_sql("cust_brand", HALF, "SELECT itemset, k, support FROM freq WHERE k = 2"))
def _(s, d):
    path = new_path(s, "freq")
    sources.write_freq(eclat(MAKE["cust_brand"](s, d), HALF), path)
    return sources.read_freq(s, path, 2)


@query("src_dropped", "SELECT count(*) FILTER (tid IS NULL OR item IS NULL) AS dropped FROM (SELECT user_id AS tid, json_extract_string(props, '$.none') AS item FROM events)")
def _(s, d):
    b = Baskets.from_columns(table(s, d, "events"), "user_id", F.get_json_object("props", "$.none"))
    return s.createDataFrame([(b.dropped,)], "dropped long")


@query("dictionary", _CB + " SELECT item AS label, CAST(row_number() OVER (ORDER BY item) - 1 AS INT) AS item, count(*) AS support FROM b GROUP BY b.item")
def _(s, d):
    return _encoded(s, d).dict


query("filter_predicates", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_quantity >= 45 AND l_returnflag IN ('A', 'R') AND l_shipdate IS NOT NULL")(lambda s, d: table(s, d, "lineitem").filter("l_quantity >= 45 AND l_shipdate IS NOT NULL").filter(F.col("l_returnflag").isin("A", "R")).select("l_orderkey", "l_partkey", "l_quantity"))


def _co(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    return table(s, d, "customer").withColumnRenamed("c_custkey", "key"), table(s, d, "orders").withColumnRenamed("o_custkey", "key")


query("join_inner", "SELECT c_mktsegment, count(*) AS n FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY 1")(lambda s, d: relational.join_eq(*_co(s, d), "key", "inner", "merge").groupBy("c_mktsegment").agg(F.count("*").alias("n")))
query("join_left", "SELECT c_custkey AS key, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1")(lambda s, d: relational.join_eq(*_co(s, d), "key", "left", "shuffle_hash").groupBy("key").agg(F.count("o_orderkey").alias("n")))
query("join_broadcast", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")(lambda s, d: table(s, d, "customer").join(F.broadcast(table(s, d, "nation")), F.expr("c_nationkey = n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n")))
query("join_theta_pairs", _PAIRS)(lambda s, d: (lambda p: relational.join_theta(p, p, "tid", F.expr("a.item < b.item")).groupBy(F.concat_ws(",", "a.item", "b.item").alias("itemset")).agg(F.count("*").alias("support")))(MAKE["cust_brand"](s, d).pairs))
query("join_cross_small", "SELECT r_name, n_name FROM nation, region")(lambda s, d: relational.join_cross_small(table(s, d, "nation"), table(s, d, "region")).select("r_name", "n_name"))
query("join_semi", "SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)")(lambda s, d: relational.keep_in(table(s, d, "orders"), table(s, d, "lineitem"), F.expr("o_orderkey = l_orderkey")).select("o_orderkey"))
query("join_anti", "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")(lambda s, d: relational.drop_in(table(s, d, "orders"), table(s, d, "lineitem"), F.expr("o_orderkey = l_orderkey")).select("o_orderkey"))
_IV = "SELECT a.o_orderkey AS first, b.o_orderkey AS second FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderkey < b.o_orderkey AND abs(epoch(a.o_orderdate) - epoch(b.o_orderdate)) <= 7 * 86400"


@query("join_interval", _IV)
def _(s, d):
    o = table(s, d, "orders")
    a = o.select("o_custkey", F.col("o_orderkey").alias("first"), F.col("o_orderdate").alias("ta"))
    b = o.select("o_custkey", F.col("o_orderkey").alias("second"), F.col("o_orderdate").alias("tb"))
    return relational.join_interval(a, b, "o_custkey", "ta", "tb", 7).filter("first < second").select("first", "second")


@query("join_interval_any", "SELECT a.o_orderkey AS first, b.o_orderkey AS second FROM orders a JOIN orders b ON a.o_orderpriority = '1-URGENT' AND b.o_orderpriority = '5-LOW' AND abs(epoch(a.o_orderdate) - epoch(b.o_orderdate)) <= 86400")
def _(s, d):
    o = table(s, d, "orders")
    a = o.filter("o_orderpriority = '1-URGENT'").select(F.col("o_orderkey").alias("first"), F.col("o_orderdate").alias("ta"))
    b = o.filter("o_orderpriority = '5-LOW'").select(F.col("o_orderkey").alias("second"), F.col("o_orderdate").alias("tb"))
    return relational.join_interval(a, b, None, "ta", "tb", 1).select("first", "second")


@query("join_asof", "SELECT a.event_id, b.event_id AS viewed FROM (SELECT * FROM events WHERE event_type = 'purchase') a ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'click' GROUP BY 1, 2) b ON a.user_id = b.user_id AND a.ts >= b.ts")
def _(s, d):
    e = table(s, d, "events")
    a = e.filter("event_type = 'purchase'").select("user_id", "ts", "event_id")
    b = e.filter("event_type = 'click'").groupBy("user_id", "ts").agg(F.max("event_id").alias("viewed"))
    return relational.join_asof(a, b, "user_id", "ts", ["viewed"]).select("event_id", "viewed")


_G = "FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def _grouped(s: SparkSession, d: str) -> DataFrame:
    c, n, r, o = (table(s, d, x) for x in ("customer", "nation", "region", "orders"))
    lines, part = table(s, d, "lineitem"), table(s, d, "part")
    j = lines.join(o, lines.l_orderkey == o.o_orderkey).join(part, lines.l_partkey == part.p_partkey).join(c, F.expr("o_custkey = c_custkey")).join(n, F.expr("c_nationkey = n_nationkey")).join(r, F.expr("n_regionkey = r_regionkey"))
    return j.select("r_name", "c_mktsegment", "p_brand", "o_custkey")


_GAGG = "CAST(grouping_id(r_name, c_mktsegment) AS INT) AS gid, count(DISTINCT o_custkey) AS transactions, count(DISTINCT p_brand) AS items"
query("agg_item_support", "SELECT p_brand, count(DISTINCT o_custkey) AS support " + _G + " GROUP BY 1")(lambda s, d: _grouped(s, d).groupBy("p_brand").agg(F.countDistinct("o_custkey").alias("support")))
query("agg_distinct", "SELECT count(DISTINCT p_brand) AS brands, count(DISTINCT o_custkey) AS customers " + _G)(lambda s, d: _grouped(s, d).agg(F.countDistinct("p_brand").alias("brands"), F.countDistinct("o_custkey").alias("customers")))
query("agg_rollup", f"SELECT r_name, c_mktsegment, {_GAGG} {_G} GROUP BY ROLLUP (r_name, c_mktsegment)")(lambda s, d: relational.support_by(_grouped(s, d), ["r_name", "c_mktsegment"], "p_brand", "o_custkey"))
query("agg_cube", f"SELECT r_name, c_mktsegment, {_GAGG} {_G} GROUP BY CUBE (r_name, c_mktsegment)")(lambda s, d: relational.support_by(_grouped(s, d), ["r_name", "c_mktsegment"], "p_brand", "o_custkey", "cube"))


@query("agg_approx_distinct", f"SELECT r_name, count(DISTINCT p_brand) AS items, true AS near {_G} GROUP BY r_name")
def _(s, d):
    g = _grouped(s, d)
    exact = g.groupBy("r_name").agg(F.countDistinct("p_brand").alias("items"))
    about = relational.distinct_items(g, ["r_name"], "p_brand").withColumnRenamed("items", "about")
    return exact.join(about, "r_name").select("r_name", "items", (F.abs(F.col("about") - F.col("items")) <= 0.15 * F.col("items")).alias("near"))


@query("agg_grouping_sets", f"SELECT r_name, c_mktsegment, {_GAGG} {_G} GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())")
def _(s, d):
    _grouped(s, d).createOrReplaceTempView("bought")
    return s.sql("SELECT r_name, c_mktsegment, CAST(grouping_id(r_name, c_mktsegment) AS INT) AS gid, count(DISTINCT o_custkey) AS transactions, count(DISTINCT p_brand) AS items FROM bought GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())")


_DAYS = "SELECT event_type, CAST(ts AS DATE) AS day, count(*) AS n FROM events GROUP BY 1, 2"
query("win_running", f"SELECT *, CAST(sum(n) OVER (PARTITION BY event_type ORDER BY day) AS BIGINT) AS running FROM ({_DAYS})")(lambda s, d: relational.running_support(table(s, d, "events").withColumn("day", F.to_date("ts")), "event_type", "day"))
query("win_range", f"SELECT *, CAST(sum(n) OVER (PARTITION BY event_type ORDER BY day RANGE BETWEEN INTERVAL 6 DAY PRECEDING AND CURRENT ROW) AS BIGINT) AS trailing FROM ({_DAYS})")(lambda s, d: relational.trailing_support(table(s, d, "events").withColumn("day", F.to_date("ts")), "event_type", "day"))
query("win_ranks", "SELECT c_custkey, CAST(rank() OVER w AS INT) AS rank, CAST(dense_rank() OVER w AS INT) AS dense, CAST(ntile(4) OVER (PARTITION BY c_nationkey ORDER BY floor(c_acctbal / 500) DESC, c_custkey) AS INT) AS tile FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY floor(c_acctbal / 500) DESC)")(lambda s, d: relational.ranks(table(s, d, "customer").withColumn("band", F.floor(F.col("c_acctbal") / 500)), "c_nationkey", "band", "c_custkey").select("c_custkey", "rank", "dense", "tile"))
query("win_lag", f"SELECT event_type, day, n - lag(n) OVER (PARTITION BY event_type ORDER BY day) AS change FROM ({_DAYS})")(lambda s, d: table(s, d, "events").groupBy("event_type", F.to_date("ts").alias("day")).agg(F.count("*").alias("n")).select("event_type", "day", (F.col("n") - F.lag("n").over(Window.partitionBy("event_type").orderBy("day"))).alias("change")))
query("win_topn", f"SELECT * FROM (SELECT o_custkey, p_brand, count(*) AS n, CAST(row_number() OVER (PARTITION BY o_custkey ORDER BY count(*) DESC, p_brand) AS INT) AS rank {_G} GROUP BY 1, 2) WHERE rank <= 3")(lambda s, d: _grouped(s, d).groupBy("o_custkey", "p_brand").agg(F.count("*").alias("n")).withColumn("rank", F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("n"), "p_brand"))).filter("rank <= 3"))
query("fn_string", "SELECT page_id, lower(split_part(split_part(url, '//', 2), '/', 1)) AS host, length(url) AS n FROM pages")(lambda s, d: table(s, d, "pages").select("page_id", F.lower(F.split_part(F.split_part("url", F.lit("//"), F.lit(2)), F.lit("/"), F.lit(1))).alias("host"), F.length("url").cast("long").alias("n")))
query("fn_date", "SELECT date_trunc('month', o_orderdate) AS month, count(*) AS n, CAST(max(datediff('day', TIMESTAMP '1992-01-01', o_orderdate)) AS INT) AS days FROM orders GROUP BY 1")(lambda s, d: table(s, d, "orders").groupBy(F.date_trunc("month", "o_orderdate").alias("month")).agg(F.count("*").alias("n"), F.max(F.datediff("o_orderdate", F.lit("1992-01-01"))).alias("days")))
query("fn_math", "SELECT CAST(floor(c_acctbal / 2000) AS INT) AS band, count(*) AS n, round(ln(count(*)), 6) AS log_n FROM customer GROUP BY 1")(lambda s, d: table(s, d, "customer").groupBy(F.floor(F.col("c_acctbal") / 2000).cast("int").alias("band")).agg(F.count("*").alias("n"), F.round(F.log(F.count("*")), 6).alias("log_n")))
query("fn_array", "SELECT b.item_id, CAST(len(list_filter(list_distinct(string_split_regex(lower(b.text), '[^\\p{L}]+')), lambda x: x <> '')) AS INT) AS words FROM benchmark b")(lambda s, d: table(s, d, "benchmark").select("item_id", F.size(F.filter(F.array_distinct(F.split(F.lower("text"), r"[^\p{L}]+")), lambda x: x != "")).alias("words")))
query("fn_map", "SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(DISTINCT event_type) AS kinds FROM events GROUP BY 1")(lambda s, d: table(s, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0).cast("long")).alias("clicks"), F.size("m").cast("long").alias("kinds")))
query("fn_json", "SELECT json_extract_string(props, '$.k') AS k, count(*) AS n FROM events GROUP BY 1")(lambda s, d: table(s, d, "events").groupBy(F.get_json_object("props", "$.k").alias("k")).agg(F.count("*").alias("n")))
query("udf_popcount", _PER_ITEM)(lambda s, d: (lambda e: to_bitwords(e).join(F.broadcast(e.dict.select(F.col("item").cast("long").alias("node"), "label")), "node").select("label", functions.popcount_words("data").alias("c")).groupBy(F.col("label").alias("item")).agg(F.sum("c").alias("n")))(_encoded(s, d)))
query("udaf_union", _CB + " SELECT substr(item, 1, 7) AS grp, count(DISTINCT tid) AS n FROM b GROUP BY 1")(lambda s, d: (lambda e: to_tidsets(e).join(F.broadcast(e.dict.select(F.col("item").cast("long").alias("node"), "label")), "node").groupBy(F.substring("label", 1, 7).alias("grp"), "shard").agg(functions.union_ids("data").alias("u")).groupBy("grp").agg(F.sum(F.size("u")).cast("long").alias("n")))(_encoded(s, d)))


query("udf_subset", _CB + " SELECT count(*) AS n FROM (SELECT tid FROM b WHERE item IN ('Brand#11', 'Brand#12') GROUP BY tid HAVING count(*) = 2)")(lambda s, d: to_horizontal(MAKE["cust_brand"](s, d)).withColumn("want", F.array(F.lit("Brand#11"), F.lit("Brand#12"))).filter(functions.subset_of("want", "items") & functions.subset_of_native("want", "items")).agg(F.count("*").alias("n")))


@query("udtf_subsets", "WITH b AS (" + SQL["user_day"] + ") SELECT a.item || ',' || c.item AS itemset, count(*) AS support FROM b a JOIN b c ON a.tid = c.tid AND a.item < c.item GROUP BY 1")
def _(s, d):
    s.udtf.register("subsets", functions.subsets_udtf())
    to_horizontal(MAKE["user_day"](s, d)).createOrReplaceTempView("rows_of_items")
    return s.sql("SELECT itemset, count(*) AS support FROM rows_of_items, LATERAL subsets(items, 2) GROUP BY itemset")


@query("class_conditional", "SELECT l.quality, count(*) AS documents, avg(d.n_chars) AS mean_chars FROM documents d JOIN labels l USING (doc_id) GROUP BY 1")
def _(s, d):
    return table(s, d, "documents").join(table(s, d, "labels"), "doc_id").groupBy("quality").agg(F.count("*").alias("documents"), F.avg("n_chars").alias("mean_chars"))


# --- streams -------------------------------------------------------------------------------------

_CLOSED = "<= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR"
query("stream_tumbling", f"SELECT date_trunc('day', ts)::TIMESTAMP AS window_start, event_type, count(*) AS n FROM events WHERE date_trunc('day', ts) + INTERVAL 1 DAY {_CLOSED} GROUP BY 1, 2")(lambda s, d: streaming.drain(streaming.tumbling(streaming.read_events(s, d))))
query("stream_sliding", f"SELECT w AS window_start, event_type, count(*) AS n FROM (SELECT time_bucket(INTERVAL 6 HOUR, ts::TIMESTAMP, TIMESTAMP '1970-01-01') - INTERVAL 6 HOUR * i AS w, event_type FROM events, range(4) r(i)) WHERE w + INTERVAL 1 DAY {_CLOSED} GROUP BY 1, 2")(lambda s, d: streaming.drain(streaming.tumbling(streaming.read_events(s, d), "1 day", "6 hours")))
query("stream_session", f"WITH g AS (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS sid FROM (SELECT user_id, ts, event_id, event_type, CASE WHEN row_number() OVER (PARTITION BY user_id, ts ORDER BY event_id) > 1 THEN 0 ELSE max(fresh) OVER (PARTITION BY user_id, ts) END AS fresh FROM g)) SELECT user_id, min(ts)::TIMESTAMP AS session_start, count(*) AS n, string_agg(DISTINCT event_type, ',' ORDER BY event_type) AS items FROM s GROUP BY user_id, sid HAVING max(ts) + INTERVAL 2 HOUR {_CLOSED}")(lambda s, d: streaming.drain(streaming.sessions(streaming.read_events(s, d))))
query("stream_pairs", f"WITH b AS (SELECT DISTINCT user_id, date_trunc('day', ts)::TIMESTAMP AS w, event_type FROM events) SELECT a.w AS window_start, a.event_type || ',' || c.event_type AS itemset, count(*) AS support FROM b a JOIN b c ON a.user_id = c.user_id AND a.w = c.w AND a.event_type < c.event_type WHERE a.w + INTERVAL 1 DAY {_CLOSED} GROUP BY 1, 2")(lambda s, d: streaming.drain(streaming.pairs(streaming.read_events(s, d))))
query("stream_dedup", "SELECT DISTINCT event_id, event_type FROM events")(lambda s, d: streaming.drain(streaming.dedup(streaming.read_events(s, d))))
query("stream_stateful", "SELECT event_type, count(*) AS n, max(value) AS top FROM events GROUP BY 1")(lambda s, d: streaming.drain(streaming.running(streaming.read_events(s, d)), "update"))

query("stream_baskets", "SELECT event_type, user_id, ts FROM (SELECT event_type, user_id, ts::TIMESTAMP AS ts, lag(ts::TIMESTAMP) OVER (PARTITION BY event_type, user_id ORDER BY ts) AS was FROM events) WHERE was IS NULL OR ts - was > INTERVAL 3 DAY")(lambda s, d: streaming.drain(streaming.baskets_of(streaming.read_events(s, d))))
query("stream_upkeep", "SELECT event_type, count(DISTINCT user_id) AS support FROM events GROUP BY 1")(lambda s, d: streaming.keep_up(streaming.read_events(s, d)))


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)
