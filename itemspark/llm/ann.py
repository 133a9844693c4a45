"""Nearest neighbours by inner product with multiprobe p-stable hashing.

Vectors are dealt to ranges of their norm. In each range they are divided by its largest norm and
lengthened by one coordinate to length one; queries are scaled to length one. So the largest inner
product is the smallest Euclidean distance, and a long vector changes nothing for the others.
Lengthened vectors are hashed by tables of M Gaussian projections cut into cells of a width.
A query visits in each table its own cell and then perturbed cells, in the order of their
estimated success: the expected squared distances to the cells' borders, by the rank of the
border among the query's own, give one order of perturbations for all queries. Candidates of
all tables are merged and ranked by the exact product of the original vectors.

The index is a written table: each vector once for each hash table, under its cell, cells of
more than ``CHUNK`` vectors cut into chunks, and chunks dealt to shards by a hash, so a crowded
cell is spread over many tasks. A directory has a short row for each chunk. Probes meet the directory
by an equi-join; a query is sent once to each shard that holds a chunk it visits, with the
list of those chunks. Only vectors of visited chunks are multiplied, and a shard returns at most k
rows for a query. Nothing of the queries or vectors comes to the driver.

Whether a vector is visited depends on its cosine with the query in the lengthened space. The
least cosine visited with a chance of ``sure`` is found by simulation. A range where a vector
could beat the query's k-th score at a smaller cosine is then scanned for that query, in blocks of
the first table's rows. So are all ranges for queries with fewer than k candidates.

``recall`` measures the share of true neighbours found, ``Index.visits`` what is multiplied. On
vectors without structure, as the given ones (64 dimensions, neighbours hardly nearer than other
vectors), most queries end in a scan; on clustered vectors few do.

Defined results: a vector that is null, zero, holds null or non-finite components, has no id, or
has another length than most, takes part in nothing, nor does one whose norm is no finite double;
ties go to the smaller id; repeated rows are candidates each, but never for their own id, and one
query; a pair whose product is no finite double is no candidate; an empty table gives an empty
result; other columns are not read.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from itemspark.session import cut, ship

#: Vectors of a chunk, bytes of index in a shard, fewest shards, and queries multiplied at once.
CHUNK, SHARD_BYTES, LEAST_SHARDS, BLOCK = 4096, 64 << 20, 16, 256
#: Rows with vectors that go to a Python worker at once.
ROWS = 4096

#: Norm ranges reach from RATIO**-0.5 to RATIO**0.5 times a power of RATIO.
RATIO = 1.25


def norms(x: np.ndarray) -> np.ndarray:
    most = np.abs(x).max(1)
    return most * np.sqrt(((x / np.where(most > 0, most, 1)[:, None]) ** 2).sum(1))


def ranges(norm: np.ndarray) -> np.ndarray:
    return np.floor(np.log(norm) / np.log(RATIO) + 0.5).astype(np.int64)


@dataclass
class Tables:
    """Projections (tables x length x M), shifts, width, the perturbations by border rank, and the
    least cosine visited for sure."""

    along: np.ndarray
    shift: np.ndarray
    width: float
    moves: list[tuple[int, ...]]
    cosine: float

    @classmethod
    def make(cls, length: int, tables: int, m: int, probes: int, width: float, seed: int, sure: float) -> Tables:
        rng = np.random.default_rng(seed)
        out = cls(rng.normal(size=(tables, length + 1, m)), rng.uniform(0, width, (tables, m)), width, perturbations(m, probes), 1.0)
        out.cosine = out.least_cosine(sure, rng)
        return out

    def least_cosine(self, sure: float, rng: np.random.Generator, pairs: int = 1000) -> float:
        """The least of a grid of cosines from which on a share ``sure`` of random pairs meet."""
        q, other = (x / np.sqrt((x * x).sum(1, keepdims=True)) for x in (rng.normal(size=(pairs, self.along.shape[1])) for _ in range(2)))
        other -= (other * q).sum(1, keepdims=True) * q
        other /= np.maximum(np.sqrt((other * other).sum(1, keepdims=True)), 1e-12)
        want = [self.probes(q, t) for t in range(len(self.along))]
        least = 1.0
        for cosine in np.arange(0.975, -1, -0.025):
            x = cosine * q + np.sqrt(1 - cosine**2) * other
            met = np.zeros(pairs, bool)
            for t, keys in enumerate(want):
                met |= (key(self.cells(x, t)[0])[:, None] == keys).any(1)
            if met.mean() < sure:
                break
            least = float(cosine)
        return least

    def lengthen(self, x: np.ndarray) -> np.ndarray:
        return np.column_stack([x, np.sqrt(np.maximum(1 - (x * x).sum(1), 0))])

    def cells(self, x: np.ndarray, table: int) -> tuple[np.ndarray, np.ndarray]:
        at = (x @ self.along[table] + self.shift[table]) / self.width
        cell = np.floor(at)
        return cell.astype(np.int64), at - cell

    def probes(self, x: np.ndarray, table: int) -> np.ndarray:
        """Keys (queries x probes) of the cells to visit, most promising first."""
        cell, inside = self.cells(x, table)
        m = cell.shape[1]
        order = np.argsort(np.concatenate([inside, 1 - inside], 1), axis=1, kind="stable")
        axis, step = order % m, np.where(order < m, -1, 1)
        rows = np.arange(len(cell))
        out = np.empty((len(cell), len(self.moves)), np.int64)
        for k, ranks in enumerate(self.moves):
            moved = cell.copy()
            for r in ranks:
                moved[rows, axis[:, r]] += step[:, r]
            out[:, k] = key(moved)
        return out


def key(cell: np.ndarray) -> np.ndarray:
    odd = np.random.default_rng(3).integers(1, 1 << 62, 64) * 2 + 1
    x = (cell * odd[: cell.shape[1]]).sum(1)
    return x ^ (x >> 29)


def perturbations(m: int, count: int) -> list[tuple[int, ...]]:
    """Sets of border ranks (0 to 2m-1, nearest first), by expected score; no axis moves twice."""
    rank = np.arange(1, 2 * m + 1)
    near = rank * (rank + 1) / (4 * (m + 1) * (m + 2))
    back = 2 * m + 1 - rank
    far = 1 - back / (m + 1) + back * (back + 1) / (4 * (m + 1) * (m + 2))
    score = np.where(rank <= m, near, far)
    heap, out = [(score[0], (0,))], [()]
    while heap and len(out) < count:
        s, ranks = heapq.heappop(heap)
        # ranks r and 2m-1-r are the two borders of one axis
        if not any(2 * m - 1 - r in ranks for r in ranks):
            out.append(ranks)
        last = ranks[-1]
        if last + 1 < 2 * m:
            heapq.heappush(heap, (s - score[last] + score[last + 1], (*ranks[:-1], last + 1)))
            heapq.heappush(heap, (s + score[last + 1], (*ranks, last + 1)))
    return out


def usable(vectors: DataFrame, vec_id: str, vector: str) -> DataFrame:
    """vec_id and v, as floats where the column has floats, else as doubles."""
    kind = vectors.schema[vector].dataType
    short = isinstance(kind, T.ArrayType) and isinstance(kind.elementType, T.FloatType)
    v = F.col(vector).cast("array<float>" if short else "array<double>")
    rows = vectors.select(F.col(vec_id).cast("long").alias("vec_id"), v.alias("v")).filter("vec_id is not null and v is not null and size(v) > 0")
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return rows.filter(fine & F.exists("v", lambda x: x != 0))


def _matrix(column: pa.Array, length: int) -> np.ndarray:
    return column.flatten().to_numpy().reshape(-1, length).astype(np.float64)


def _parts(batches: Iterator[pa.RecordBatch], length: int) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Rows with a finite norm, their vectors and norms, up to 8,192 at once."""
    for b in batches:
        for lo in range(0, b.num_rows, 8192):
            part = b.slice(lo, 8192)
            x = _matrix(part.column(1), length)
            norm = norms(x)
            fine = np.isfinite(norm)
            if fine.any():
                yield part.filter(pa.array(fine)), x[fine], norm[fine]


def best(ids: np.ndarray, x: np.ndarray, queries: np.ndarray, q: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query place, vector place, score) of each query's k best rows among x."""
    score = q @ x.T
    score[queries[:, None] == ids[None, :]] = -np.inf
    n = min(k, len(x))
    edge = np.partition(score, len(x) - n, axis=1)[:, len(x) - n]
    slack = 1e-9 * np.maximum(1, np.abs(np.where(np.isfinite(edge), edge, 0)))
    a, b = np.nonzero(np.isfinite(score) & (score >= (edge - slack)[:, None]))
    exact = np.concatenate([(q[a[i : i + 65536]] * x[b[i : i + 65536]]).sum(1) for i in range(0, len(a), 65536)]) if len(a) else np.zeros(0)
    keep = first_k(a, ids[b], exact, k)
    return a[keep], b[keep], exact[keep]


def first_k(query: np.ndarray, ids: np.ndarray, score: np.ndarray, k: int) -> np.ndarray:
    """Places of each query's k rows of the largest score, ties to the smaller id."""
    order = np.lexsort((ids, -score, query))
    at = query[order]
    return order[np.arange(len(at)) - np.searchsorted(at, at) < k]


@dataclass
class Index:
    """filed: slot (the shard), chunk, band, tab, row, vec_id, v; directory: band, tab, cell, chunk, shard, n."""

    filed: DataFrame
    directory: DataFrame
    queries: DataFrame
    tables: Tables
    bounds: dict[int, float]
    length: int
    shards: int

    @classmethod
    def build(cls, vectors: DataFrame, vec_id: str, vector: str, every: int, made: dict) -> Index | None:
        spark = vectors.sparkSession
        ship(spark)
        rows = usable(vectors, vec_id, vector)
        lengths = rows.groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), F.desc("n")).first()
        if lengths is None:
            return None
        length, total = lengths["n"], lengths["count"]
        rows = rows.filter(F.size("v") == length)

        def largest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for _, _, norm in _parts(batches, length):
                have, place = np.unique(ranges(norm), return_inverse=True)
                most = np.zeros(len(have))
                np.maximum.at(most, place, norm)
                yield pa.RecordBatch.from_arrays([pa.array(have), pa.array(most)], names=["band", "norm"])

        # doubles have some 6,400 ranges at most
        bounds = {r["band"]: r["norm"] for r in rows.mapInArrow(largest, "band long, norm double").groupBy("band").agg(F.max("norm").alias("norm")).collect()}
        tables = Tables.make(length, **made)
        model = spark.sparkContext.broadcast((tables, bounds))
        kind = dict(rows.dtypes)["v"]

        def hashed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            tables, bounds = model.value
            for part, x, norm in _parts(batches, length):
                band = ranges(norm)
                long_x = tables.lengthen(x / np.array([bounds[n] for n in band.tolist()])[:, None])
                for t in range(len(tables.along)):
                    yield pa.RecordBatch.from_arrays([*part.columns, pa.array(band), pa.array(np.full(len(band), t, np.int32)), pa.array(key(tables.cells(long_x, t)[0]))], names=["vec_id", "v", "row", "band", "tab", "cell"])

        def probed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for part, _, norm in _parts(batches, length):
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(norm)], names=["query_id", "v", "norm"])

        cells = cut(rows.withColumn("row", F.monotonically_increasing_id()).mapInArrow(hashed, f"vec_id long, v {kind}, row long, band long, tab int, cell long"), "cells", ROWS)
        counts = cells.groupBy("band", "tab", "cell").agg(F.count("*").alias("n")).withColumn("parts", F.ceil(F.col("n") / CHUNK))
        shards = max(LEAST_SHARDS, -(-total * len(tables.along) * length * 8 // SHARD_BYTES))
        named = lambda part: F.xxhash64("band", "tab", "cell", part)
        listed = counts.withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)))
        directory = listed.select("band", "tab", "cell", named(F.col("part")).alias("chunk"), (F.col("n") / F.col("parts")).alias("n"))
        directory = cut(directory.withColumn("shard", F.pmod("chunk", F.lit(shards)).cast("int")), "directory")
        crowded = counts.filter("parts > 1").select("band", "tab", "cell", "parts")
        filed = cells.join(crowded, ["band", "tab", "cell"], "left").withColumn("chunk", named(F.pmod(F.xxhash64("row"), F.coalesce("parts", F.lit(1).cast("long")))))
        filed = filed.select(F.pmod("chunk", F.lit(shards)).cast("int").alias("slot"), "chunk", "band", "tab", "row", "vec_id", "v")
        asked = rows.filter(F.pmod("vec_id", F.lit(every)) == 0).groupBy("vec_id").agg(F.min("v").alias("v"))
        asked = cut(asked.mapInArrow(probed, f"query_id long, v {kind}, norm double"), "queries", ROWS)
        return cls(filed, directory, asked, tables, bounds, length, shards)

    def visits(self) -> DataFrame:
        """(query_id, shard, unit, n): the chunks that the queries' probes open, and their vectors."""
        model, length = self.queries.sparkSession.sparkContext.broadcast(self.tables), self.length

        def probes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            tables = model.value
            for part, q, norm in _parts(batches, length):
                long_q = np.column_stack([q / norm[:, None], np.zeros(len(q))])
                for at in range(0, len(q), BLOCK):
                    for t in range(len(tables.along)):
                        want = tables.probes(long_q[at : at + BLOCK], t)
                        ids = part.column(0).to_numpy()[at : at + BLOCK]
                        yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids, want.shape[1])), pa.array(np.full(want.size, t, np.int32)), pa.array(want.ravel())], names=["query_id", "tab", "cell"])

        return self.queries.select("query_id", "v").mapInArrow(probes, "query_id long, tab int, cell long").join(self.directory, ["tab", "cell"]).select("query_id", "shard", F.col("chunk").alias("unit"), "n")

    def scans(self, kth: DataFrame) -> DataFrame:
        """(query_id, shard, unit, n): ranges where the k-th score may be beaten by a vector that wasn't visited."""
        bands = F.explode(F.array(*(F.struct(F.lit(b).cast("long").alias("band"), F.lit(float(n)).alias("most")) for b, n in sorted(self.bounds.items()))))
        open_ = self.queries.join(kth, "query_id", "left").select("query_id", "norm", F.coalesce("kth", F.lit(float("-inf"))).alias("kth"), bands.alias("b"))
        open_ = open_.filter(F.col("norm") * self.tables.cosine * F.col("b.most") > F.col("kth")).select("query_id", F.col("b.band").alias("band"))
        parts = self.directory.filter("tab = 0").groupBy("band", "shard").agg(F.sum("n").alias("n"))
        return open_.join(parts, "band").select("query_id", "shard", F.col("band").alias("unit"), "n")

    def ranked(self, visits: DataFrame, k: int, unit: str = "chunk") -> DataFrame:
        """(query_id, row, vec_id, score): the k best rows of each query in each shard it visits.

        unit: what is visited, a "chunk", or a "band" as the first table has it.
        """
        length = self.length
        lists = visits.groupBy("query_id", F.col("shard").alias("slot")).agg(F.collect_set("unit").alias("units"))
        sent = lists.join(self.queries.select("query_id", "v"), "query_id")
        none = lambda kind: F.lit(None).cast(kind)
        filed = self.filed.filter("tab = 0") if unit == "band" else self.filed
        both = filed.select("slot", F.lit(0).alias("kind"), F.col(unit).alias("unit"), "row", "vec_id", "v", none("array<long>").alias("units")).unionByName(sent.select("slot", F.lit(1).alias("kind"), none("long").alias("unit"), none("long").alias("row"), F.col("query_id").alias("vec_id"), "v", "units"))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held: dict[int, list] = {}
            ready: dict[int, list[tuple[np.ndarray, np.ndarray, np.ndarray]]] = {}
            for b in batches:
                kind = b.column(0).to_numpy()
                split = int(np.searchsorted(kind, 1))
                if split:
                    part = b.slice(0, split)
                    unit, row, ids, x = (part.column(1).to_numpy(), part.column(2).to_numpy(), part.column(3).to_numpy(), _matrix(part.column(4), length))
                    starts = np.flatnonzero(np.append(True, unit[1:] != unit[:-1]))
                    for lo, hi in zip(starts.tolist(), [*starts[1:].tolist(), split], strict=True):
                        held.setdefault(int(unit[lo]), []).append((row[lo:hi], ids[lo:hi], x[lo:hi]))
                for lo in range(split, b.num_rows, BLOCK):
                    part = b.slice(lo, BLOCK)
                    yield answer(held, ready, part.column(3).to_numpy(), _matrix(part.column(4), length), part.column(5).to_pylist())

        def answer(held: dict, ready: dict, queries: np.ndarray, q: np.ndarray, units: list[list[int]]) -> pa.RecordBatch:
            visitors: dict[int, list[int]] = {}
            for i, own in enumerate(units):
                for c in own:
                    visitors.setdefault(c, []).append(i)
            a, rows, ids, scores = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0)]
            for c, who in visitors.items():
                if c in held:
                    whole = [np.concatenate(x) for x in zip(*held.pop(c), strict=True)]
                    ready[c] = [tuple(x[lo : lo + CHUNK] for x in whole) for lo in range(0, len(whole[0]), CHUNK)]
                who = np.array(who)
                for row, own, x in ready.get(c, []):
                    i, j, score = best(own, x, queries[who], q[who], k)
                    for out, new in zip((a, rows, ids, scores), (who[i], row[j], own[j], score), strict=True):
                        out.append(new)
            a, rows, ids, scores = (np.concatenate(x) for x in (a, rows, ids, scores))
            # a row that several tables bring is one candidate
            order = np.lexsort((rows, a))
            new = np.ones(len(order), bool)
            new[1:] = (a[order][1:] != a[order][:-1]) | (rows[order][1:] != rows[order][:-1])
            a, rows, ids, scores = (x[order[new]] for x in (a, rows, ids, scores))
            keep = first_k(a, ids, scores, k)
            return pa.RecordBatch.from_arrays([pa.array(queries[a[keep]]), pa.array(rows[keep]), pa.array(ids[keep]), pa.array(scores[keep])], names=["query_id", "row", "vec_id", "score"])

        dealt = both.repartitionById(self.shards, F.col("slot")).sortWithinPartitions("kind", "unit")
        return dealt.select("kind", "unit", "row", "vec_id", "v", "units").mapInArrow(run, "query_id long, row long, vec_id long, score double")


def _top(found: DataFrame, k: int) -> DataFrame:
    one = found.groupBy("query_id", "row").agg(F.first("vec_id").alias("vec_id"), F.first("score").alias("score"))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id", "row")
    return one.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)


def search(vectors: DataFrame, *, vec_id: str = "vec_id", vector: str = "embedding", every: int = 20, k: int = 20, tables: int = 4, m: int = 10, probes: int = 150, width: float = 2.4, sure: float = 0.9, seed: int = 11) -> DataFrame:
    """query_id, rank, vec_id, score for queries whose id is divisible by ``every``."""
    index = Index.build(vectors, vec_id, vector, every, dict(tables=tables, m=m, probes=probes, width=width, seed=seed, sure=sure))
    if index is None:
        return vectors.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    near = cut(_top(cut(index.ranked(index.visits(), k), "visited", ROWS), k), "near")
    kth = near.filter(F.col("rank") == k).select("query_id", F.col("score").alias("kth"))
    more = cut(index.scans(kth), "scans")
    found = near.drop("rank")
    if not more.isEmpty():
        found = found.unionByName(cut(index.ranked(more, k, "band"), "scanned", ROWS))
    return _top(found, k).select("query_id", "rank", "vec_id", "score")


def recall(found: DataFrame, vectors: DataFrame, *, vec_id: str = "vec_id", vector: str = "embedding", every: int = 20, k: int = 20, queries: int = 200) -> float:
    """Share of the true k nearest found, by brute force for a bounded number of queries."""
    rows = usable(vectors, vec_id, vector)
    asked = rows.filter(F.pmod("vec_id", F.lit(every)) == 0).orderBy(F.xxhash64("vec_id")).limit(queries).select(F.col("vec_id").alias("query_id"), F.col("v").alias("q"))
    product = F.aggregate(F.zip_with("q", "v", lambda a, b: a.cast("double") * b), F.lit(0.0), lambda s, x: s + x)
    pairs = rows.join(F.broadcast(asked), F.col("vec_id") != F.col("query_id")).select("query_id", "vec_id", product.alias("s"))
    best = Window.partitionBy("query_id").orderBy(F.desc("s"), "vec_id")
    true = pairs.withColumn("r", F.row_number().over(best)).filter(F.col("r") <= k).select("query_id", "vec_id")
    n = true.count()
    return true.join(found.select("query_id", "vec_id").distinct(), ["query_id", "vec_id"]).count() / n if n else 1.0
