"""Token-id files: documents in ascending id order, blocks under the context-mixing range coder.

A file: 8 bytes of mark; its groups; an index of each group's place, number of documents and of
ids; the number of groups (u64), the index's crc32 (u32) and the mark again. A group: bytes of its
directory (u32), crc32 of that (u32), bytes of its payload (u64), the directory, the payload. The
directory, deflated, holds the documents that begin in the group: null flags, ids, lengths. The
payload is that of ``IdCoder.java``: independently reset blocks, each with checksums of its bytes
and of its ids. Documents may span groups, not files. Little-endian throughout.

Writing: documents are range-partitioned by id (by a hash of the text and the place in the table,
where ids are equal, so one id with many rows is no single task) and sorted; a task tokenises its
range group by group and starts a new file after ``file_ids`` ids, so nothing it holds grows with
the corpus. Files have names of their own attempt, so a lost or repeated attempt leaves only files
that no manifest names. The manifest is written as a table; readers go by it.

Defined results: null and empty texts are just the end id; null ids come first; repeated ids
stay side by side; very long texts fill as many groups as they need, as ids (the text itself is
one value); an empty table gives an empty manifest and an empty result.
"""

from __future__ import annotations

import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from itemspark.llm import idcoder, tokens
from itemspark.session import cut, new_path, ship

MARK = b"IDMIXRC3"
#: Rows with texts or coded groups, and rows with a group's ids, that go to a Python worker at once.
TEXT_ROWS, GROUP_ROWS = 128, 32
FILE_IDS = 1 << 28
_GROUP = struct.Struct("<IIQ")
_GROUPS = "shard int, part int, n_docs long, n_ids long, directory binary, raw binary"


def pack_directory(docs: list[int | None], lengths: list[int]) -> bytes:
    null = np.array([d is None for d in docs], np.uint8)
    ids = np.array([d or 0 for d in docs], "<i8")
    return zlib.compress(struct.pack("<Q", len(docs)) + null.tobytes() + ids.tobytes() + np.array(lengths, "<u8").tobytes(), 6)


def unpack_directory(packed: bytes) -> tuple[list[int | None], list[int]]:
    body = zlib.decompress(packed)
    (n,) = struct.unpack_from("<Q", body)
    null, ids, lengths = np.frombuffer(body, np.uint8, n, 8), np.frombuffer(body, "<i8", n, 8 + n), np.frombuffer(body, "<u8", n, 8 + 9 * n)
    return [None if x else d for x, d in zip(null.tolist(), ids.tolist(), strict=True)], lengths.tolist()


class Grouper:
    """Cuts documents into groups of ``group`` ids, files of about ``file_ids``."""

    def __init__(self, shard: int, group: int, file_ids: int) -> None:
        self.shard, self.group, self.file_ids = shard, group, file_ids
        self.part = self.in_file = self.held = 0
        self.waiting: list[np.ndarray] = []
        self.docs: list[int | None] = []
        self.lengths: list[int] = []

    def add(self, doc: int | None, ids: np.ndarray) -> Iterator[pa.RecordBatch]:
        self.docs.append(doc)
        self.lengths.append(len(ids))
        self.in_file += len(ids)
        while self.held + len(ids) >= self.group:
            room = self.group - self.held
            self.waiting.append(ids[:room])
            self.held = self.group
            yield self.row()
            ids = ids[room:]
        if len(ids):
            self.waiting.append(ids)
            self.held += len(ids)
        if self.in_file >= self.file_ids:
            yield from self.close()
            self.part, self.in_file = self.part + 1, 0

    def close(self) -> Iterator[pa.RecordBatch]:
        if self.held:
            yield self.row()

    def row(self) -> pa.RecordBatch:
        raw = np.concatenate(self.waiting).astype("<u2").tobytes()
        values = [self.shard, self.part, len(self.docs), self.held, pack_directory(self.docs, self.lengths), raw]
        self.waiting, self.docs, self.lengths, self.held = [], [], [], 0
        kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.binary()]
        return pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(values, kinds, strict=True)], names=["shard", "part", "n_docs", "n_ids", "directory", "raw"])


class FileWriter:
    def __init__(self, out) -> None:
        self.out = out
        out.write(MARK)
        self.index: list[tuple[int, int, int]] = []
        self.docs = self.ids = 0

    def add(self, directory: bytes, payload: bytes, n_docs: int, n_ids: int) -> None:
        self.index.append((self.out.tell(), n_docs, n_ids))
        self.out.write(_GROUP.pack(len(directory), zlib.crc32(directory), len(payload)))
        self.out.write(directory)
        self.out.write(payload)
        self.docs += n_docs
        self.ids += n_ids

    def close(self) -> int:
        body = np.array(self.index, "<u8").tobytes()
        self.out.write(body + struct.pack("<QI", len(self.index), zlib.crc32(body)) + MARK)
        size = self.out.tell()
        self.out.close()
        return size


def read_groups(f) -> Iterator[tuple[bytes, bytes]]:
    """(directory, payload) of each group of a file, checked against the index."""
    size = f.size()
    f.seek(size - 20)
    tail = f.read(20)
    n, crc = struct.unpack("<QI", tail[:12])
    if tail[12:] != MARK or 24 * n + 28 > size:
        raise ValueError("not a token-id file")
    f.seek(size - 20 - 24 * n)
    body = f.read(24 * n)
    if zlib.crc32(body) != crc:
        raise ValueError("index checksum differs")
    for at, _, _ in np.frombuffer(body, "<u8").reshape(-1, 3).tolist():
        f.seek(at)
        d_size, d_crc, p_size = _GROUP.unpack(f.read(_GROUP.size))
        directory, payload = f.read(d_size), f.read(p_size)
        if zlib.crc32(directory) != d_crc or len(payload) != p_size:
            raise ValueError("directory checksum differs")
        yield directory, payload


def _texts(batches: Iterator[pa.RecordBatch], limit: int = 1 << 21) -> Iterator[tuple[list, list]]:
    """Ids and texts of about ``limit`` characters: more texts at once repeat their words more."""
    keys, texts, size = [], [], 0
    for b in batches:
        for key, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            keys.append(key)
            texts.append(text)
            size += len(text) if text else 0
            if size >= limit:
                yield keys, texts
                keys, texts, size = [], [], 0
    if keys:
        yield keys, texts


def write(docs: DataFrame, folder: str | None = None, *, doc_id: str = "doc_id", text: str = "text", end_id: int = 2, path: str | None = None, group: int = idcoder.GROUP, file_ids: int = FILE_IDS) -> DataFrame:
    """Write the files under ``folder`` (a new one in the shared folder by default).

    Returns the manifest: file, shard and part (their place in id order), n_docs, n_tokens, n_bytes, folder.
    """
    spark = docs.sparkSession
    ship(spark)
    folder = folder or new_path(spark, "token-ids")
    sent = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    sent = sent.withColumns({"h": F.xxhash64("text"), "at": F.monotonically_increasing_id()})
    ordered = sent.repartitionByRange("doc_id", "h", "at").sortWithinPartitions("doc_id", "h", "at").select("doc_id", "text")

    def group_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = tokens.library_cache(path)
        grouper = Grouper(TaskContext.get().partitionId(), group, file_ids)
        for keys, texts in _texts(batches):
            for lo, hi in tokens.batches_of(texts):
                flat, offs = cache(texts[lo:hi])
                for i in range(lo, hi):
                    yield from grouper.add(keys[i], np.append(flat[offs[i - lo] : offs[i - lo + 1]], np.uint16(end_id)))
        yield from grouper.close()

    def put(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        where, base = fs.FileSystem.from_uri(folder)
        where.create_dir(base, recursive=True)
        key = writer = name = None

        def closed() -> pa.RecordBatch:
            size = writer.close()
            return pa.RecordBatch.from_pydict({"file": [name], "shard": pa.array([key[0]], pa.int32()), "part": pa.array([key[1]], pa.int32()), "n_docs": [writer.docs], "n_tokens": [writer.ids], "n_bytes": [size]})

        for b in batches:
            for shard, part, n_docs, n_ids, directory, payload in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if (shard, part) != key:
                    if writer is not None:
                        yield closed()
                    key, name = (shard, part), f"{base}/ids-{shard:06d}-{part:04d}-{uuid.uuid4().hex}.bin"
                    writer = FileWriter(where.open_output_stream(name))
                writer.add(directory, payload, n_docs, n_ids)
        if writer is not None:
            yield closed()

    groups = ordered.mapInArrow(group_up, _GROUPS)
    coded = groups.select("shard", "part", "n_docs", "n_ids", "directory", idcoder.encode(spark, "raw").alias("payload"))
    manifest = coded.mapInArrow(put, "file string, shard int, part int, n_docs long, n_tokens long, n_bytes long")
    return cut(manifest, "manifest", TEXT_ROWS).withColumn("folder", F.lit(folder))


def read(manifest: DataFrame, *, with_ids: bool = False) -> DataFrame:
    """Documents of the files: doc_id, start, n_tokens, ids_crc32 and, if asked for, the ids."""
    spark = manifest.sparkSession
    ship(spark)
    # one short row for each file of many million ids
    before = Window.orderBy("shard", "part").rowsBetween(Window.unboundedPreceding, -1)
    files = manifest.withColumn("base", F.coalesce(F.sum("n_tokens").over(before), F.lit(0))).select("file", "folder", "base")
    n = max(1, manifest.count())

    def fetch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for file, folder, base in zip(*(c.to_pylist() for c in b.columns), strict=True):
                where, _ = fs.FileSystem.from_uri(folder)
                with where.open_input_file(file) as f:
                    for directory, payload in read_groups(f):
                        yield pa.RecordBatch.from_arrays([pa.array([base], pa.int64()), pa.array([directory], pa.binary()), pa.array([payload], pa.binary())], names=["base", "directory", "payload"])

    def documents(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        file = doc = None
        start = size = left = crc = 0
        parts: list[np.ndarray] = []
        for b in batches:
            rows = []
            for base, directory, raw in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
                if base != file:
                    file, start = base, base
                keys, lengths = unpack_directory(directory)
                ids, at, k = np.frombuffer(raw.as_buffer(), "<u2").astype("<u4"), 0, 0
                while at < len(ids):
                    if not left:
                        doc, size, crc, parts = keys[k], lengths[k], 0, []
                        left, k = size, k + 1
                    part = ids[at : at + left]
                    crc = zlib.crc32(part, crc)
                    if with_ids:
                        parts.append(part)
                    at, left = at + len(part), left - len(part)
                    if not left:
                        rows.append((doc, start, size, crc, np.concatenate(parts).astype(np.int32) if with_ids else None))
                        start += size
            columns = list(zip(*rows, strict=True)) or [()] * 5
            arrays = [pa.array(columns[i], pa.int64()) for i in range(4)]
            names = ["doc_id", "start", "n_tokens", "ids_crc32"]
            if with_ids:
                arrays.append(pa.array(columns[4], pa.list_(pa.int32())))
                names.append("ids")
            yield pa.RecordBatch.from_arrays(arrays, names=names)

    fetched = files.repartition(n).mapInArrow(fetch, "base long, directory binary, payload binary")
    decoded = fetched.select("base", "directory", idcoder.decode(spark, "payload").alias("raw"))
    kind = "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<int>" * with_ids
    return cut(decoded.mapInArrow(documents, kind), "documents-read", GROUP_ROWS)
