"""Best-fit packing of tokenised documents after a dominance reduction.

Documents become pieces of at most ``capacity`` tokens. What is packed is the histogram of piece
lengths, which has ``capacity`` entries at most whatever the corpus, so the plan is made on the
driver from counts; rows only look up their place in it.

Reduction (Martello and Toth): going down the lengths, a set of two or three lengths is fixed for
good as often as its counts allow when it provably dominates every other set that holds its
largest member (it fills the sequence exactly with one partner; or only one more item fits and the
partner is the largest such; or only two more fit, and any two fit into the partner's place, or
the smaller of any two into the second partner's). What is
left is packed best-fit by falling length, all bins of equal free space at once; equal rooms are
filled from the one made last.

Defined results: a null or empty text is just the end id; every row is packed, repeated ones too;
a null id is kept; a very long text is cut into pieces (its ids are in one task's memory); an empty
table gives an empty result.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, bisect_right, insort
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from itemspark.llm import tokens
from itemspark.session import cut, ship

#: Rows with texts that go to a Python worker at once.
TEXT_ROWS = 1000
#: (length, first rank, ranks, first sequence, items in a sequence, offset of the first item)
Segment = tuple[int, int, int, int, int, int]


class _Plan:
    def __init__(self, counts: dict[int, int], capacity: int) -> None:
        self.capacity = capacity
        self.left = {n: c for n, c in counts.items() if c > 0}
        self.rank = dict.fromkeys(counts, 0)
        self.sizes = sorted(self.left)
        self.segments: list[Segment] = []
        self.sequences = 0
        self.fixed = 0

    def take(self, size: int, bins: int, first: int, each: int, offset: int, ranks: int | None = None) -> None:
        n = bins * each if ranks is None else ranks
        self.segments.append((size, self.rank[size], n, first, each, offset))
        self.rank[size] += n
        self.left[size] -= n
        if not self.left[size]:
            del self.left[size]
            self.sizes.pop(bisect_left(self.sizes, size))

    def fix(self, members: list[int], bins: int) -> None:
        offset = 0
        for size in sorted(set(members), reverse=True):
            each = members.count(size)
            self.take(size, bins, self.sequences, each, offset)
            offset += each * size
        self.sequences += bins
        self.fixed += bins

    def _largest(self, room: int, without: list[int]) -> int | None:
        """The largest remaining length of at most ``room``, not counting ``without``."""
        k = bisect_left(self.sizes, room + 1) - 1
        while k >= 0:
            size = self.sizes[k]
            if self.left[size] > without.count(size):
                return size
            k -= 1
        return None

    def _smallest(self, n: int, without: list[int]) -> list[int]:
        out: list[int] = []
        for size in self.sizes:
            out += [size] * min(n - len(out), max(0, self.left[size] - without.count(size)))
            if len(out) == n:
                break
        return out

    def _largest_pair(self, room: int, without: list[int]) -> int:
        """The largest sum of two remaining lengths that is at most ``room``, 0 if none is."""
        have = [s for s in self.sizes[: bisect_left(self.sizes, room)] if self.left[s] > without.count(s)]
        best = 0
        for i, size in enumerate(have):
            k = min(i, bisect_right(have, room - size) - 1)
            if k == i and self.left[size] - without.count(size) < 2:
                k -= 1
            if k >= 0:
                best = max(best, size + have[k])
        return best

    def _times(self, members: list[int]) -> int:
        return min(self.left[x] // members.count(x) for x in set(members))

    def _dominating(self, size: int) -> list[int] | None:
        """A set that dominates all sets with an item of this length, if one is proved."""
        room = self.capacity - size
        k = self._largest(room, [size])
        if k is None:
            return [size]
        small = self._smallest(3, [size])
        if k == room or len(small) < 2 or small[0] + small[1] > room:
            return [size, k]
        if len(small) == 3 and sum(small) <= room:
            return None
        # at most two more fit: both beside k's place, or the smaller of them in b's
        b = self._largest(room - k, [size, k])
        if self._largest_pair(room, [size]) <= k:
            return [size, k] if b is None else [size, k, b]
        half = self._largest(room // 2, [size])
        return [size, k, b] if b is not None and (half is None or half <= b) else None

    def reduce(self) -> None:
        k = len(self.sizes) - 1
        while k >= 0:
            size = self.sizes[k]
            found = self._dominating(size)
            if found is not None:
                self.fix(found, self._times(found))
                k = min(k, len(self.sizes) - 1) if size in self.left else bisect_left(self.sizes, size) - 1
            else:
                k -= 1

    def best_fit(self) -> None:
        free: dict[int, list[tuple[int, int]]] = {}
        rooms: list[int] = []

        def put(room: int, first: int, bins: int) -> None:
            if room > 0 and bins > 0:
                if room not in free:
                    free[room] = []
                    insort(rooms, room)
                free[room].append((first, bins))

        for size in sorted(self.left, reverse=True):
            while size in self.left:
                want = self.left[size]
                k = bisect_left(rooms, size)
                if k < len(rooms):
                    room = rooms[k]
                    first, bins = free[room].pop()
                    if not free[room]:
                        del free[room]
                        rooms.pop(k)
                else:
                    room = self.capacity
                    first, bins = self.sequences, -(-want // (room // size))
                    self.sequences += bins
                each, at = room // size, self.capacity - room
                full = min(bins, want // each)
                if full:
                    self.take(size, full, first, each, at)
                    put(room - each * size, first, full)
                rest = want - full * each
                if rest and full < bins:
                    self.take(size, 1, first + full, each, at, ranks=rest)
                    put(room - rest * size, first + full, 1)
                    full += 1
                put(room, first + full, bins - full)


def plan(counts: dict[int, int], capacity: int) -> tuple[list[Segment], int, int]:
    """Segments for a histogram of lengths, the number of sequences, and how many the reduction fixed."""
    p = _Plan(counts, capacity)
    p.reduce()
    p.best_fit()
    return p.segments, p.sequences, p.fixed


def cut_documents(docs: DataFrame, *, doc_id: str, text: str, capacity: int, end_id: int, path: str | None, with_ids: bool) -> DataFrame:
    """One row for each piece; ``task`` and ``local`` number equal lengths inside a task."""
    ship(docs.sparkSession)
    sent = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = tokens.library_cache(path)
        task, seen = TaskContext.get().partitionId(), np.zeros(capacity + 1, np.int64)
        for b in batches:
            for lo, hi in tokens.batches_of(texts := b.column(1).to_pylist()):
                flat, offs = cache(texts[lo:hi])
                owner, piece, start, length, crc, local, ids = [], [], [], [], [], [], []
                for i, (s, e) in enumerate(zip(offs[:-1].tolist(), offs[1:].tolist(), strict=True)):
                    row = np.empty(e - s + 1, "<u4")
                    row[:-1], row[-1] = flat[s:e], end_id
                    for k, at in enumerate(range(0, len(row), capacity)):
                        part = row[at : at + capacity]
                        n = len(part)
                        owner.append(i)
                        piece.append(k)
                        start.append(at)
                        length.append(n)
                        crc.append(zlib.crc32(part.tobytes()))
                        local.append(int(seen[n]))
                        seen[n] += 1
                        if with_ids:
                            ids.append(part.astype(np.int32))
                cols = [b.column(0).slice(lo, hi - lo).take(pa.array(owner, pa.int64())), pa.array(piece, pa.int32()), *(pa.array(x, pa.int64()) for x in (start, length, crc)), pa.array([task] * len(owner), pa.int32()), pa.array(local, pa.int64())]
                names = ["doc_id", "piece", "start", "length", "ids_crc32", "task", "local"]
                if with_ids:
                    cols.append(pa.array(ids, pa.list_(pa.int32())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(cols, names=names)

    kind = dict(sent.dtypes)["doc_id"]
    return sent.mapInArrow(run, f"doc_id {kind}, piece int, start long, length long, ids_crc32 long, task int, local long" + ", ids array<int>" * with_ids)


def pack(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", capacity: int = 4096, end_id: int = 1, path: str | None = None, with_ids: bool = False) -> DataFrame:
    """Pieces of all documents with their sequence_id and offset; with_ids adds the ids themselves."""
    spark = docs.sparkSession
    pieces = cut(cut_documents(docs, doc_id=doc_id, text=text, capacity=capacity, end_id=end_id, path=path, with_ids=with_ids), "pieces", TEXT_ROWS)
    by_task = cut(pieces.groupBy("task", "length").agg(F.count("*").alias("n")), "lengths")
    counts = {r["length"]: r["n"] for r in by_task.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    segments, _, _ = plan(counts, capacity)
    table = np.array(sorted(segments), np.int64).reshape(-1, 6)
    model = spark.sparkContext.broadcast(table)

    before = Window.partitionBy("length").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
    base = by_task.select("task", "length", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    # (task, length) rows grow with the data, so neither side is ever broadcast
    ranked = pieces.join(base.hint("merge"), ["task", "length"]).withColumn("rank", F.col("base") + F.col("local")).drop("base", "local", "task")
    names = ranked.columns
    at_length, at_rank = names.index("length"), names.index("rank")
    keep = [n for n in ["doc_id", "piece", "start", "length", "ids_crc32", "ids"] if n in names]

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = model.value
        key = t[:, 0] * (1 << 48) + t[:, 1]
        for b in batches:
            length, rank = b.column(at_length).to_numpy(), b.column(at_rank).to_numpy()
            s = t[np.searchsorted(key, length * (1 << 48) + rank, "right") - 1]
            k = rank - s[:, 1]
            yield pa.RecordBatch.from_arrays([*(b.column(names.index(n)) for n in keep), pa.array(s[:, 3] + k // s[:, 4]), pa.array(s[:, 5] + k % s[:, 4] * length)], names=[*keep, "sequence_id", "offset"])

    kinds = dict(ranked.dtypes)
    return ranked.mapInArrow(place, ", ".join([*(f"{n} {kinds[n]}" for n in keep), "sequence_id long, offset long"]))
