"""Near-duplicate documents: hash minima, bands, signature check, full-set check, components.

1. One pass over the texts gives each row the fingerprint of its shingle set, band keys and a
   short signature. Rows with equal sets form a class, the node of all that follows, whatever
   their ids.
2. Classes that share a band key are candidates. A bucket of n members is not
   expanded into n*n/2 pairs: each member is compared with the bucket's leader, the one that meets
   most others over all bands (of a group of edited copies that is the text they were made from,
   whatever its id), and verified links are merged into components. Pairs inside one component need no test, as their link
   cannot change the result. A pair across components is left out only where a bound proves
   that it is no link (``across``); all others are compared.
3. Leader pairs pass the signature check (an estimate, with a limit that a link falls short of
   with a chance under 1e-9); all candidates then pass the exact check on full shingle sets.
4. Components come from alternating large-star and small-star steps on tables.

Bands are chosen so that a pair at the threshold is missed with a chance under 1e-9.

Defined results: a null or empty text has no shingles and is alone; a null id takes part in
nothing, has a null component and is kept; rows with equal ids are nodes by their texts, so an id
that has several texts may be in several components; a component is named by the smallest id of
its rows; very long texts are one set each, as long as the text; similarity equal to the threshold
is a link; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from itemspark.llm import textbuf
from itemspark.session import cut, ship

ROWS = 4
MISS = 1e-9
#: Rows with texts, and rows with two shingle sets, that go to a Python worker at once.
TEXT_ROWS, SET_ROWS = 1000, 200


def bands_for(percent: int) -> int:
    return math.ceil(math.log(MISS) / math.log(1 - (percent / 100) ** ROWS))


def least_equal(percent: int, n: int) -> int:
    """Of n minima, the number that a pair at the threshold falls short of with a chance under MISS."""
    share, chance, k = percent / 100, 0.0, 0
    while True:
        chance += math.comb(n, k) * share**k * (1 - share) ** (n - k)
        if chance > MISS:
            return k
        k += 1


def shingles(column: pa.Array, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each text, sorted inside a row, and row offsets."""
    buf, offs = textbuf.layout(column)
    rows = len(column)
    start, end, row = textbuf.words(buf, offs)
    hashes = textbuf.span_hashes(buf, start, end, textbuf.LOWER)
    value, at = textbuf.windows(hashes, row, width)
    owner = row[at]
    n_words = np.bincount(row, minlength=rows)
    few = np.flatnonzero((n_words > 0) & (n_words < width))
    if len(few):
        first = np.searchsorted(row, few)
        whole = np.array([int(textbuf.mix(np.array([n * 0x51ED270B, *hashes[f : f + n] * textbuf._ROLL[32 : 32 + n]], np.uint64).sum(keepdims=True))[0]) for f, n in zip(first, n_words[few].tolist(), strict=True)], np.uint64)
        value, owner = np.append(value, whole), np.append(owner, few)
    order = np.lexsort((value, owner))
    value, owner = value[order], owner[order]
    new = np.ones(len(value), bool)
    new[1:] = (value[1:] != value[:-1]) | (owner[1:] != owner[:-1])
    value, owner = value[new], owner[new]
    return value, np.append(0, np.cumsum(np.bincount(owner, minlength=rows)))


def _families(n: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(9)
    return rng.integers(0, 1 << 63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 1 << 63, n, dtype=np.uint64)


def minima(value: np.ndarray, offs: np.ndarray, n: int) -> np.ndarray:
    """Minimum of each universal hash (multiply, add, high half) by row; rows without values 0."""
    factor, add = _families(n)
    out = np.zeros((len(offs) - 1, n), np.uint32)
    full = np.flatnonzero(offs[1:] > offs[:-1])
    if len(full):
        at, t = offs[:-1][full], np.empty_like(value)
        for k in range(n):
            np.multiply(value, factor[k], out=t)
            np.add(t, add[k], out=t)
            out[full, k] = np.minimum.reduceat(t, at) >> np.uint64(32)
    return out


def _signed(x: np.ndarray) -> pa.Array:
    return pa.array(x.view(np.int64))


def fingerprints(value: np.ndarray, offs: np.ndarray) -> tuple[pa.Array, pa.Array]:
    """128 bits of each set."""
    sums = (np.append(np.uint64(0), np.cumsum(textbuf.mix(value ^ np.uint64(salt)))) for salt in (0, 0xA5A5A5A55A5A5A5A))
    return tuple(_signed(t[offs[1:]] - t[offs[:-1]]) for t in sums)


def _sketches(docs: DataFrame, width: int, bands: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo, hi in textbuf.slices(b.column(1), 256 << 10):
                value, offs = shingles(b.column(1).slice(lo, hi - lo), width)
                low = minima(value, offs, bands * ROWS)
                f1, f2 = fingerprints(value, offs)
                key = np.empty((hi - lo, bands), np.uint64)
                for j in range(bands):
                    part = low[:, j * ROWS : (j + 1) * ROWS].astype(np.uint64)
                    key[:, j] = textbuf.mix(textbuf.mix((part[:, 0] << np.uint64(32)) | part[:, 1]) + textbuf.mix((part[:, 2] << np.uint64(32)) | part[:, 3]) * np.uint64(3) + np.uint64(j * 0x9E3779B1))
                short = low.astype(np.uint16)
                yield pa.RecordBatch.from_arrays(
                    [
                        b.column(0).slice(lo, hi - lo),
                        b.column(2).slice(lo, hi - lo),
                        pa.array(np.diff(offs)),
                        f1,
                        f2,
                        pa.array([x.tobytes() for x in short], pa.binary()),
                        pa.FixedSizeListArray.from_arrays(_signed(key.ravel()), bands).cast(pa.list_(pa.int64())),
                    ],
                    names=["doc", "th", "n_shingles", "f1", "f2", "sig", "bands"],
                )

    return docs.mapInArrow(run, "doc long, th long, n_shingles long, f1 long, f2 long, sig binary, bands array<long>")


def _sets_of(docs: DataFrame, wanted: DataFrame, nodes: DataFrame, width: int, name: str) -> DataFrame:
    """(node, set) of the ``wanted`` nodes, from the text of one row of each class."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo, hi in textbuf.slices(b.column(1)):
                value, offs = shingles(b.column(1).slice(lo, hi - lo), width)
                f1, f2 = fingerprints(value, offs)
                # two texts of one id with equal hashes differ here
                same = pc.and_(pc.equal(f1, b.column(2).slice(lo, hi - lo)), pc.equal(f2, b.column(3).slice(lo, hi - lo)))
                sets = [value[s:e].tobytes() for s, e in zip(offs[:-1], offs[1:], strict=True)]
                yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, hi - lo), pa.array(sets, pa.binary())], names=["node", "set"]).filter(same)

    asked = wanted.join(nodes.hint("merge"), "node")
    texts = docs.join(asked.hint("merge"), ["doc", "th"]).select("node", "text", "f1", "f2")
    return cut(texts.mapInArrow(run, "node long, set binary").dropDuplicates(["node"]), name, TEXT_ROWS)


def _pairs_where(pairs: DataFrame, side: DataFrame, column: str, test) -> DataFrame:
    """Pairs (a, b) whose two ``column`` values of ``side`` satisfy ``test``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ok = np.fromiter((test(x.as_buffer(), y.as_buffer()) for x, y in zip(batch.column(2), batch.column(3), strict=True)), bool, batch.num_rows)
            yield batch.select([0, 1]).filter(pa.array(ok))

    left = side.select(F.col("node").alias("a"), F.col(column).alias("x"))
    right = side.select(F.col("node").alias("b"), F.col(column).alias("y"))
    joined = pairs.join(left.hint("merge"), "a").join(right.hint("merge"), "b").select("a", "b", "x", "y")
    return joined.mapInArrow(run, "a long, b long")


def _alike(pairs: DataFrame, sketches: DataFrame, least: int) -> DataFrame:
    """Pairs whose signatures agree in ``least`` places."""

    def alike(x, y) -> bool:
        x, y = np.frombuffer(x, np.uint16), np.frombuffer(y, np.uint16)
        return int((x == y).sum()) >= least

    return _pairs_where(pairs, sketches, "sig", alike)


def _linked(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs that are links by their full sets."""

    def linked(x, y) -> bool:
        x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
        if 100 * min(len(x), len(y)) < percent * max(len(x), len(y)):
            return False
        both = len(np.intersect1d(x, y, assume_unique=True))
        return 100 * both >= percent * (len(x) + len(y) - both)

    return _pairs_where(pairs, sets, "set", linked)


def components(links: DataFrame, name: str = "stars") -> DataFrame:
    """(node, root) for each end of ``links`` (a, b): the smallest node that can be reached.

    Large-star and small-star steps in turn, until each node has one edge and no root has any.
    """
    edges = cut(links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a <> b").distinct(), f"{name}-edges")
    while True:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = cut(both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m")), f"{name}-least")
        edges = cut(both.join(least.hint("merge"), "a").filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct(), f"{name}-large")
        least = cut(edges.groupBy("a").agg(F.min("b").alias("m")), f"{name}-least")
        down = edges.join(least.hint("merge"), "a").filter("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        edges = cut(down.unionByName(least.withColumnRenamed("m", "b")).distinct(), f"{name}-small")
        ends = edges.select(F.col("a").alias("node"), F.lit(1).alias("child"), F.lit(0).alias("root")).unionByName(edges.select(F.col("b").alias("node"), F.lit(0).alias("child"), F.lit(1).alias("root")))
        if ends.groupBy("node").agg(F.sum("child").alias("child"), F.max("root").alias("root")).filter("child > 1 or (child = 1 and root = 1)").isEmpty():
            break
    return edges.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(edges.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())


def _differences(placed: DataFrame, sets: DataFrame) -> DataFrame:
    """For each (node, root, lead), other (than the lead's component): sizes, the shingles in the node only (own) and in the lead only (missing)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for node, root, lead, other, x, y in zip(*batch.columns, strict=True):
                x, y = np.frombuffer(x.as_buffer(), np.int64), np.frombuffer(y.as_buffer(), np.int64)
                own, missing = np.setdiff1d(x, y, assume_unique=True), np.setdiff1d(y, x, assume_unique=True)
                fixed = [pa.array([v], pa.int64()) for v in (node.as_py(), root.as_py(), lead.as_py(), len(x), len(y), len(own), len(missing))]
                yield pa.RecordBatch.from_arrays([*fixed, pa.array([other.as_py()]), *(pa.array([v], pa.list_(pa.int64())) for v in (own, missing))], names=["node", "root", "lead", "size", "lead_size", "a", "b", "other", "own", "missing"])

    joined = placed.join(sets.withColumnRenamed("set", "x").hint("merge"), "node").join(sets.select(F.col("node").alias("lead"), F.col("set").alias("y")).hint("merge"), "lead")
    kind = "node long, root long, lead long, size long, lead_size long, a long, b long, other boolean, own array<long>, missing array<long>"
    return cut(joined.select("node", "root", "lead", "other", "x", "y").mapInArrow(run, kind), "differences", SET_ROWS)


def meetings(diffs: DataFrame, percent: int) -> tuple[DataFrame, DataFrame]:
    """Two tables whose join on (lead, side, item) holds every possible link across components.

    Let p be the lead and D(x) the shingles in just one of x and p. A link of x and y allows
    tau = c (|x| + |y|), c = (1 - t) / (1 + t), shingles in just one of x and y, so it shares
        |D(x) & D(y)| >= (|D(x)| + |D(y)| - tau) / 2.
    With m the least |D(y)| - c |y| among the members that y may be, that is at least
    (|D(x)| - c |x| + m) / 2; and as |y| <= |x| / t, at least |D(x)| - c (1 + 1/t) |x|. So a pair
    shares one of the rarest elements of each D (prefix filtering). m is taken for each lead
    among the members that link with p ("near") and among the others ("far"). Pages of one
    template that are no links all lack the same of p, but m is so large that their own words, which
    no other page has, fill their prefixes; so do the edits of copies edited in different
    places. Pairs of near members are in p's component.
    """
    t = percent / 100
    c = (1 - t) / (1 + t)
    d = F.col("a") + F.col("b")
    spare = d - c * F.col("size")
    near = (100 + percent) * d <= (100 - percent) * (F.col("size") + F.col("lead_size"))
    others = diffs.filter("node <> lead").select("node", "lead", "size", "a", "b", near.alias("near"))
    least = others.groupBy("lead").agg(F.min(F.when(~F.col("near"), spare)).alias("m_far"), F.min(F.when(F.col("near"), spare)).alias("m_near"))
    alone = F.ceil(d - c * (1 + 1 / t) * F.col("size") - 1e-6)
    need = lambda m: F.greatest(F.lit(1).cast("long"), alone, F.ceil((spare + F.col(m)) / 2 - 1e-6))
    rated = others.join(least, "lead").select("node", "lead", "near", need("m_far").alias("to_far"), need("m_near").alias("to_near"))
    whole = diffs.join(rated.hint("merge"), ["node", "lead"])

    each = F.explode(F.concat("own", "missing"))
    often = cut(whole.select("lead", each.alias("item")).groupBy("lead", "item").agg(F.count("*").alias("n")).filter("n > 1"), "item-counts")
    flagged = lambda side, mine: F.transform(side, lambda x: F.struct(x.alias("item"), F.lit(mine).alias("mine")))
    items = whole.select("node", "root", "lead", "size", "a", "b", "near", "other", "to_far", "to_near", F.explode(F.concat(flagged("own", 1), flagged("missing", 0))).alias("i")).select("*", "i.*").drop("i")
    one = Window.partitionBy("node", "lead")
    found = items.join(often.hint("merge"), ["lead", "item"]).withColumns({"order": F.row_number().over(one.orderBy("n", "item")), "shared_a": F.sum("mine").over(one), "shared_b": F.sum(1 - F.col("mine")).over(one)})
    # what no other member has comes first
    shared = F.col("shared_a") + F.col("shared_b")
    placed = found.withColumns({"place": d - shared + F.col("order"), "shared": shared})
    placed = cut(placed.filter((F.least("to_far", "to_near") <= F.col("shared")) & (F.col("place") <= d - F.least("to_far", "to_near") + 1)).drop("order", "n", "mine"), "rarest")
    within = lambda need: (F.col(need) <= F.col("shared")) & (F.col("place") <= d - F.col(need) + 1)
    left = placed.filter("not near and other").withColumn("w", F.explode(F.array(F.struct(F.lit("far").alias("side"), F.col("to_far").alias("need")), F.struct(F.lit("near").alias("side"), F.col("to_near").alias("need"))))).select("*", "w.*").drop("w")
    right = placed.withColumn("side", F.when(F.col("near"), "near").otherwise("far"))
    return left.filter(within("need")), right.filter(within("to_far"))


def across(docs: DataFrame, own: DataFrame, centres: DataFrame, nodes: DataFrame, width: int, percent: int) -> tuple[DataFrame, DataFrame]:
    """Pairs (a, b) of different components in one bucket that can still be links, and their sets.

    The lead of a bucket is the most central node of its largest component. Members that link with it by the
    size of their difference are known; the others meet as ``meetings`` says, so a large group of
    copies edited in different places, or of pages of one template, makes no pairs, and no link
    is lost.
    """
    by_root = own.groupBy("key", "root").agg(F.count("*").alias("n"))
    main = by_root.groupBy("key").agg(F.max(F.struct("n", "root")).alias("main"), F.count("*").alias("roots")).filter("roots > 1")
    main = cut(main.select("key", F.col("main.root").alias("root")).join(centres, "root").select("key", "lead"), "open")
    roots = centres.select("lead", F.col("root").alias("lead_root"))
    placed = cut(own.join(main.hint("merge"), "key").select("node", "root", "lead").distinct().join(roots.hint("merge"), "lead").select("node", "lead", "root", (F.col("root") != F.col("lead_root")).alias("other")), "placed")
    sets = _sets_of(docs, placed.select("node").union(placed.select("lead")).distinct(), nodes, width, "open-sets")
    diffs = _differences(placed, sets)
    linked = (100 + percent) * (F.col("a") + F.col("b")) <= (100 - percent) * (F.col("size") + F.col("lead_size"))
    found = diffs.filter(linked & F.col("other")).select(F.greatest("node", "lead").alias("a"), F.least("node", "lead").alias("b"))
    left, right = meetings(diffs, percent)
    side = lambda df, k: df.select("lead", "side", "item", *(F.col(x).alias(f"{x}{k}") for x in ("node", "root", "size", "a", "b", "shared_a", "shared_b")))
    # shingles held by one member only can't be shared
    differ = sum(F.col(f"{x}1") + F.col(f"{x}2") - 2 * F.least(f"shared_{x}1", f"shared_{x}2") for x in "ab")
    can_be = (100 + percent) * differ <= (100 - percent) * (F.col("size1") + F.col("size2"))
    met = side(left, 1).join(side(right, 2).hint("merge"), ["lead", "side", "item"]).filter((F.col("root1") != F.col("root2")) & can_be)
    found = found.union(met.select(F.greatest("node1", "node2").alias("a"), F.least("node1", "node2").alias("b")))
    return found.distinct(), sets


def _assigned(docs: DataFrame, doc_id: str, text: str, width: int, percent: int) -> DataFrame:
    """doc, th, n_shingles, component (its smallest id) and first: the row's class gives the component's row.

    th is a hash of the text.
    """
    ship(docs.sparkSession)
    bands = bands_for(percent)
    least = least_equal(percent, bands * ROWS)
    sent = docs.select(F.col(doc_id).cast("long").alias("doc"), F.col(text).cast("string").alias("text")).withColumn("th", F.xxhash64("text"))

    all_rows = cut(_sketches(sent, width, bands), "sketches", TEXT_ROWS)
    live = all_rows.filter("doc is not null and n_shingles > 0")
    # numbered as they are written, by their smallest row, whose text stands for the class
    classes = live.groupBy("f1", "f2").agg(F.min(F.struct("doc", "th")).alias("r")).select("f1", "f2", "r.doc", "r.th")
    classes = classes.repartitionByRange("doc", "th", "f1", "f2").sortWithinPartitions("doc", "th", "f1", "f2")
    nodes = cut(classes.withColumn("node", F.monotonically_increasing_id()), "classes")
    chosen = cut(live.select("doc", "th", "f1", "f2", "sig", "bands").join(nodes.hint("merge"), ["doc", "th", "f1", "f2"]).dropDuplicates(["node"]).select("node", "sig", "bands"), "reps")

    banded = chosen.select("node", F.explode("bands").alias("key"))
    shared = cut(banded.groupBy("key").agg(F.count("*").alias("n")).filter("n > 1"), "shared")
    member = cut(banded.join(shared.hint("merge"), "key"), "members")
    # how many others a node meets over all its buckets
    central = cut(member.groupBy("node").agg(F.sum("n").alias("met")), "central")
    member = cut(member.join(central.hint("merge"), "node").select("node", "key", "met"), "met")
    leaders = member.groupBy("key").agg(F.max(F.struct("met", -F.col("node"))).alias("top")).select("key", (-F.col("top.col2")).alias("leader"))

    led = member.join(leaders.hint("merge"), "key").filter("node <> leader").select(F.greatest("node", "leader").alias("a"), F.least("node", "leader").alias("b"))
    near = cut(_alike(cut(led.distinct(), "led"), chosen, least), "near")
    sets = _sets_of(sent, near.select(F.explode(F.array("a", "b")).alias("node")).distinct(), nodes, width, "sets")
    links = cut(_linked(near, sets, percent), "links", SET_ROWS)
    comp = cut(components(links), "components")

    own = cut(member.join(comp.hint("merge"), "node", "left").select("node", "key", F.coalesce("root", "node").alias("root")), "own")
    centres = own.select("node", "root").distinct().join(central.hint("merge"), "node").groupBy("root").agg(F.max(F.struct("met", -F.col("node"))).alias("top")).select("root", (-F.col("top.col2")).alias("lead"))
    pairs, sets = across(sent, own, cut(centres, "centres"), nodes, width, percent)
    # pairs that were compared in full already
    more = cut(_linked(cut(pairs.join(near.hint("merge"), ["a", "b"], "left_anti"), "across"), sets, percent), "more-links", SET_ROWS)
    if not more.isEmpty():
        comp = cut(components(links.unionByName(more), "more-stars"), "more-components")

    # nodes are numbered by their ids, so the root has the smallest
    named = comp.join(nodes.select(F.col("node").alias("root"), F.col("doc").alias("component")).hint("merge"), "root")
    placed = nodes.join(named.hint("merge"), "node", "left")
    placed = placed.select("f1", "f2", F.coalesce("component", "doc").alias("component"), F.when(F.coalesce("root", "node") == F.col("node"), F.struct("doc", "th")).alias("head"))
    # rows without shingles, as many as there may be, stand alone and join nothing
    alone = all_rows.filter("doc is null or n_shingles = 0").select("doc", "th", "n_shingles", F.col("doc").alias("component"), F.lit(True).alias("first"))
    row = F.struct("doc", "th")
    rest = live.select("doc", "th", "n_shingles", "f1", "f2").join(placed.hint("merge"), ["f1", "f2"])
    return rest.select("doc", "th", "n_shingles", "component", F.coalesce(row == F.col("head"), F.lit(False)).alias("first")).unionByName(alone)


def near_duplicates(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", width: int = 3, percent: int = 85) -> DataFrame:
    """For each row: its id, n_shingles, component_id and kept: whether the id names the component."""
    out = _assigned(docs, doc_id, text, width, percent)
    return out.select(F.col("doc").alias(doc_id), "n_shingles", F.col("component").alias("component_id"), F.coalesce(F.col("doc") == F.col("component"), F.lit(True)).alias("kept"))


def keep_one(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", width: int = 5, percent: int = 80) -> DataFrame:
    """One row of each component, that of the smallest id, with the columns of ``docs``.

    Rows with a null id or without shingles are all kept. Of rows that repeat the smallest id and
    its text, one is kept.
    """
    head = _assigned(docs, doc_id, text, width, percent).filter("first and doc is not null and n_shingles > 0").select(F.col("doc").alias("__doc"), F.col("th").alias("__th")).distinct()
    names = [F.col(f"`{c}`") for c in docs.columns]
    body = F.col(f"`{text}`").cast("string")
    rows = docs.select(*names, F.col(f"`{doc_id}`").cast("long").alias("__doc"), F.xxhash64(body).alias("__th"))
    # no word, no shingle
    alone = F.col("__doc").isNull() | ~F.coalesce(body.rlike(textbuf.WORD), F.lit(False))
    one = rows.filter(~alone).groupBy("__doc", "__th").agg(F.first(F.struct(*names)).alias("__row"))
    one = one.join(head.hint("merge"), ["__doc", "__th"], "left_semi")
    return one.select(*(F.col(f"__row.`{c}`").alias(c) for c in docs.columns)).unionByName(rows.filter(alone).select(*names))
