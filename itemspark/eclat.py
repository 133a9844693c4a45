"""Depth-first mining: equivalence classes, each walked to its end by one task.

Where the lists or masks of single items are small, every task is sent them all and makes its
classes itself. Else classes are assembled from the payload tables; those whose payloads would not
fit into one task stay breadth first for another level, as often as needed.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from itemspark import schedule
from itemspark.apriori import next_level, payload_sizes
from itemspark.baskets import SHARD, Baskets, Encoded, Threshold, encode, label_sets
from itemspark.layouts import vertical
from itemspark.session import cut, ship

#: Emitted rows held before a batch leaves the task.
BATCH = 5_000
#: Bytes of single items' payloads that every task may be sent, with transactions up to a number,
#: and bytes of one class that a task may hold.
BASE_BYTES, BASE_TRANSACTIONS, CLASS_BYTES = 64 << 20, 1 << 25, 256 << 20
_FOUND = "itemset array<int>, k int, support long, live long"


def _children(layout: str, payload: list, support: list[int], i: int, min_sup: int, flag: np.ndarray):
    """Frequent children of member i: (place of the right sibling, payload, support).

    flag: one False for each id; it marks the ids of member i while its siblings are looked up.
    """
    mine = payload[i]
    if layout == "bitmask":
        rest = np.bitwise_and(mine, np.stack(payload[i + 1 :]))
        count = np.bitwise_count(rest).sum(1, dtype=np.int64)
        for j in np.flatnonzero(count >= min_sup).tolist():
            yield i + 1 + j, rest[j], int(count[j])
        return
    flag[mine] = True
    found = []
    for j in range(i + 1, len(payload)):
        if layout == "tidset":
            data = payload[j][flag[payload[j]]]
            n = len(data)
        else:
            # a child loses at least what its right parent loses beyond the left one
            if support[i] - (len(payload[j]) - len(mine)) < min_sup:
                continue
            data = payload[j][~flag[payload[j]]]
            n = support[i] - len(data)
        if n >= min_sup:
            found.append((j, data, n))
    flag[mine] = False
    yield from found


def walk_class(layout: str, prefix: list[int], items: list[int], payload: list, support: list[int], min_sup: int, max_k: int | None = None) -> Iterator[tuple[list[int], int, int]]:
    """(itemset, support, live payload) of all frequent sets below a class, by an explicit stack.

    Only the classes on one path are alive at a time.
    """
    if layout != "bitmask":
        # ids are renumbered inside the class, so the flags cost no more than the class
        ids = np.unique(np.concatenate(payload)) if payload else np.zeros(0, np.int64)
        payload = [np.searchsorted(ids, p) for p in payload]
        flag = np.zeros(len(ids), bool)
    else:
        flag = np.zeros(0, bool)
    stack = [(prefix, items, payload, support, 0)]
    live = sum(len(p) for p in payload)
    while stack:
        prefix, items, payload, support, i = stack.pop()
        if i >= len(items) - 1 or (max_k is not None and len(prefix) + 2 > max_k):
            live -= sum(len(p) for p in payload)
            continue
        stack.append((prefix, items, payload, support, i + 1))
        base, kids, datas, sups = [*prefix, items[i]], [], [], []
        for j, data, n in _children(layout, payload, support, i, min_sup, flag):
            kids.append(items[j])
            datas.append(data)
            sups.append(n)
        live += sum(len(d) for d in datas)
        for item, n in zip(kids, sups, strict=True):
            yield [*base, item], n, live
        stack.append((base, kids, datas, sups, 0))


def assemble(trie: DataFrame, payload: DataFrame, layout: str) -> DataFrame:
    """Rows (cls, prefix, item, support, shard, data) of classes with two members or more."""
    many = trie.groupBy("parent").agg(F.count("*").alias("members")).filter("members > 1").select("parent")
    own = trie.join(many, "parent", "left_semi").select("node", F.col("parent").alias("cls"), F.slice(F.col("itemset"), 1, F.size("itemset") - 1).alias("prefix"), "item", "support")
    return own.join(payload, "node").select("cls", "prefix", "item", "support", "shard", "data")


def class_weights(trie: DataFrame, layout: str) -> DataFrame:
    """(cls, rank, weight): members times payload, in rank order of the class."""
    size = F.sum("support")
    found = trie.groupBy(F.col("parent").alias("cls")).agg((size * F.count("*")).alias("weight"), F.count("*").alias("members")).filter("members > 1")
    return found.withColumn("rank", F.row_number().over(Window.orderBy("cls")) - 1).select("cls", "rank", "weight")


def class_bytes(trie: DataFrame, payload: DataFrame, layout: str) -> DataFrame:
    """(cls, bytes) of the members' payloads, measured."""
    sizes = payload_sizes(payload, layout).withColumn("bytes", F.col("cells") * (8 if layout == "bitmask" else 4))
    return trie.select("node", F.col("parent").alias("cls")).join(sizes, "node").groupBy("cls").agg(F.sum("bytes").alias("bytes"))


class _Found:
    """Emitted rows, in batches."""

    def __init__(self) -> None:
        self.rows: list[tuple[list[int], int, int]] = []

    def add(self, itemset: list[int], support: int, live: int) -> Iterator[pa.RecordBatch]:
        self.rows.append((itemset, support, live))
        if len(self.rows) == BATCH:
            yield from self.rest()

    def rest(self) -> Iterator[pa.RecordBatch]:
        if self.rows:
            sets, support, live = zip(*self.rows, strict=True)
            self.rows = []
            yield pa.RecordBatch.from_arrays([pa.array(sets, pa.list_(pa.int32())), pa.array([len(x) for x in sets], pa.int32()), pa.array(support, pa.int64()), pa.array(live, pa.int64())], names=["itemset", "k", "support", "live"])


def _without_empty_bits(data: list[np.ndarray]) -> list[np.ndarray]:
    used = np.bitwise_or.reduce(np.stack(data)) != 0
    return [d[used] for d in data]


def walk(rows: DataFrame, slots: DataFrame, layout: str, min_sup: int, n: int, max_k: int | None = None) -> DataFrame:
    """FREQ below all classes: rows meet by slot, a task walks its classes one after another.

    live: cells (ids, or bytes of masks) alive in the task when the set was found.
    """
    spark = rows.sparkSession
    ship(spark)
    width = np.int32 if n < 1 << 31 else np.int64

    def payloads(members: dict) -> list[np.ndarray]:
        if layout == "bitmask":
            # only shards in which the class has transactions
            held = sorted({shard for _, parts in members.values() for shard, _ in parts})
            at, out = {shard: k for k, shard in enumerate(held)}, []
            for item in sorted(members):
                mask = np.zeros((len(held), SHARD // 8), np.uint8)
                for shard, data in members[item][1]:
                    mask[at[shard]] = np.frombuffer(data.as_buffer(), np.uint8)
                out.append(mask.ravel())
            return _without_empty_bits(out)
        lists = []
        for item in sorted(members):
            parts = sorted(members[item][1], key=lambda p: p[0])
            lists.append(np.concatenate([data.values.to_numpy().astype(width) + width(shard * SHARD) for shard, data in parts]) if parts else np.zeros(0, width))
        return lists

    def finish(prefix: list[int], members: dict, out: _Found) -> Iterator[pa.RecordBatch]:
        items = sorted(members)
        for found in walk_class(layout, prefix, items, payloads(members), [members[i][0] for i in items], min_sup, max_k):
            yield from out.add(*found)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, prefix, members, out = None, [], {}, _Found()
        for b in batches:
            cls, pre, item, support, shard = (c.to_pylist() for c in b.columns[:5])
            for r, data in enumerate(b.column(5)):
                if cls[r] != at:
                    if at is not None:
                        yield from finish(prefix, members, out)
                    at, prefix, members = cls[r], pre[r], {}
                members.setdefault(item[r], (support[r], []))[1].append((shard[r], data))
        if at is not None:
            yield from finish(prefix, members, out)
        yield from out.rest()

    top = slots.agg(F.max("slot")).first()[0]
    dealt = schedule.place(rows.join(slots.select("cls", "slot"), "cls"), 1 if top is None else top + 1)
    return dealt.select("cls", "prefix", "item", "support", "shard", "data").sortWithinPartitions("cls").mapInArrow(run, _FOUND)


def base_bytes(e: Encoded, layout: str) -> int:
    ids, items = e.dict.agg(F.coalesce(F.sum("support"), F.lit(0)), F.count("*")).first()
    return items * (e.n // 8 + 1) if layout == "bitmask" else 4 * ids


def walk_base(e: Encoded, payload: DataFrame, layout: str, slots: DataFrame, max_k: int | None = None) -> DataFrame:
    """FREQ of two items and more: each task makes the classes of its items from the base that all are sent."""
    spark = payload.sparkSession
    ship(spark)
    min_sup, n = e.min_sup, e.n
    data: dict[int, list] = {}
    for r in payload.select("node", "shard", "data").toPandas().sort_values(["node", "shard"]).itertuples():
        data.setdefault(r.node, []).append((r.shard, r.data))
    base = []
    for item in sorted(data):
        if layout == "bitmask":
            mask = np.zeros(((n - 1) // SHARD + 1, SHARD // 8), np.uint8)
            for shard, bits in data[item]:
                mask[shard] = np.frombuffer(bits, np.uint8)
            base.append(mask.ravel()[: n // 8 + 1])
        else:
            base.append(np.concatenate([np.asarray(x, np.int32) + shard * SHARD for shard, x in data[item]]))
    sent = spark.sparkContext.broadcast((sorted(data), base))

    def members(i: int, items: list[int], base: list[np.ndarray], place: np.ndarray):
        """Right siblings that are frequent beside item i: payloads within i's own transactions."""
        mine = base[i]
        if layout == "bitmask":
            used = mine != 0
            mine = mine[used]
            for j in range(i + 1, len(items)):
                both = mine & base[j][used]
                yield items[j], both, int(np.bitwise_count(both).sum())
            return
        place[mine] = np.arange(len(mine), dtype=np.int32)
        for j in range(i + 1, len(items)):
            both = place[base[j]]
            both = both[both >= 0]
            if layout == "tidset":
                yield items[j], both, len(both)
            else:
                gone = np.ones(len(mine), bool)
                gone[both] = False
                yield items[j], np.flatnonzero(gone).astype(np.int32), len(both)
        place[mine] = -1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        items, base = sent.value
        place, out = np.full(n, -1, np.int32), _Found()
        for b in batches:
            for item in b.column(0).to_pylist():
                i = items.index(item)
                kept = [m for m in members(i, items, base, place) if m[2] >= min_sup]
                if not kept:
                    continue
                names, lists, support = (list(x) for x in zip(*kept, strict=True))
                live = sum(len(x) for x in lists)
                for name, s in zip(names, support, strict=True):
                    yield from out.add([item, name], s, live)
                for found in walk_class(layout, [item], names, lists, support, min_sup, max_k):
                    yield from out.add(*found)
        yield from out.rest()

    top = slots.agg(F.max("slot")).first()[0]
    return schedule.place(slots.select("cls", "slot"), 1 if top is None else top + 1).select("cls").mapInArrow(run, _FOUND)


def mine_classes(e: Encoded, layout: str, *, split_depth: int = 1, how: str = "dynamic", chunk: int = 1, tasks: int = 8, max_k: int | None = None, complement: bool = False, base: str = "auto", class_limit: int = CLASS_BYTES, live: bool = False) -> DataFrame:
    """FREQ of all levels: breadth first down to the classes, then depth first inside them.

    base: "auto" sends the items' payloads to every task when they are at most BASE_BYTES and
    classes of one item are asked for; "never" assembles classes from tables. Classes of more than
    ``class_limit`` bytes grow another level breadth first. live: with the cells alive in the task.
    """
    columns = ["itemset", "k", "support", *(["live"] if live else [])]

    def level(trie: DataFrame) -> DataFrame:
        return trie.select("itemset", F.size("itemset").alias("k"), "support", F.lit(None).cast("long").alias("live")).select(columns)

    trie, payload, k = e.trie, cut(vertical(e, layout, complement), "payload1"), 1
    freq = level(trie)
    if max_k == 1:
        return freq
    if base == "auto" and split_depth == 1 and not complement and e.n <= BASE_TRANSACTIONS and base_bytes(e, layout) <= BASE_BYTES:
        one = e.dict.select(F.col("item").alias("cls"), F.col("item").cast("long").alias("rank"), (F.col("support") * (F.lit(e.dict.count()) - F.col("item"))).alias("weight"))
        slots = cut(schedule.assign(one, how, tasks, chunk), "slots")
        # the walk is written once; readers of the result don't repeat it
        return freq.unionByName(cut(walk_base(e, payload, layout, slots, max_k), "walked").select(columns))
    while k <= split_depth:
        trie, payload, counts = next_level(trie, payload, e.min_sup, layout, k, complement=complement, sparse=e)
        freq, k = freq.unionByName(level(trie)), k + 1
        if counts["frequent"] < 2 or k == max_k:
            return freq
    while True:
        sizes = cut(class_bytes(trie, payload, layout), "class-bytes")
        light, heavy = sizes.filter(F.col("bytes") <= class_limit), sizes.filter(F.col("bytes") > class_limit)
        near = trie.join(light, F.col("parent") == F.col("cls"), "left_semi")
        slots = cut(schedule.assign(class_weights(near, layout), how, tasks, chunk), "slots")
        freq = freq.unionByName(cut(walk(assemble(near, payload, layout), slots, layout, e.min_sup, e.n, max_k), "walked").select(columns))
        if heavy.isEmpty():
            return freq
        trie = cut(trie.join(heavy, F.col("parent") == F.col("cls"), "left_semi"), "heavy")
        payload = payload.join(trie.select("node"), "node", "left_semi")
        trie, payload, counts = next_level(trie, payload, e.min_sup, layout, k, complement=complement, sparse=e)
        freq, k = freq.unionByName(level(trie)), k + 1
        if counts["frequent"] < 2 or k == max_k:
            return freq


def eclat(b: Baskets, threshold: Threshold, layout: str = "tidset", *, strict: bool = False, order: str = "id", **options) -> DataFrame:
    """(itemset string, k, support) of all frequent itemsets, depth first."""
    e = encode(b, threshold, strict=strict, order=order)
    return label_sets(mine_classes(e, layout, **options), e.dict)
