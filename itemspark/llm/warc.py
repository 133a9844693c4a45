"""WARC archives through a chunked record table.

An oversized payload never is one value on the way to an archive or back: a record is rows (record,
chunk number, bytes), and its SHA-1 is carried from chunk to chunk. ``plan_records`` cuts payloads
into such rows where the table is scanned; digests that choose the stored records travel as short
rows. A task gets its records chunk by chunk and streams them to its archive, checking number,
length and running digest against the head it wrote. Reading yields chunk rows of bounded size, the
last one of a record with the digest of the whole, whatever the record's length, and compares it
with the stated one.

Of records with equal payloads the one with the largest id is stored in full, the others revisit
it; they keep the payload digest and, in their HTTP head, the full length. Payloads below
``least`` bytes are never revisited. A record's id names page and digest, so that a revisit points
to one payload, whatever ids repeat.

Each record is a gzip member of its own, as is usual for archives of this kind.
Archives are written by tasks under names of their own attempt; the manifest table names those
that count. Defined results: a null payload is empty (one chunk of no bytes); a null id takes part
as a record of its own that never revisits nor is revisited; repeated ids are written each; rows
equal in the largest id and the payload are all stored; an empty table gives an empty manifest and
an empty result; other columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from itemspark.session import cut, new_path, ship

CHUNK = 1 << 18
#: Chunk rows that go to a Python worker at once.
CELL_ROWS = 256
_URN = "urn:page:"


def base32_sha1(column: Column) -> Column:
    """Upper-case base32 of a SHA-1, natively: 160 bits are 32 letters of five bits."""
    digits = F.concat_ws("", *[F.lpad(F.conv(F.substring(F.sha1(column), 1 + 10 * k, 10), 16, 32), 8, "0") for k in range(4)])
    return F.translate(digits, "0123456789ABCDEFGHIJKLMNOPQRSTUV", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567")


def plan_records(pages: DataFrame, *, page_id: str = "page_id", url: str = "url", payload: str = "html", least: int = 0, chunk: int = CHUNK) -> DataFrame:
    """The chunk table: record, chunk, bytes (null in revisits), last, and of its record page_id, url, size, digest, refers_to."""
    body = F.coalesce(F.encode(F.col(payload).cast("string"), "UTF-8"), F.lit(b""))
    sent = pages.select(F.col(page_id).cast("long").alias("page_id"), F.col(url).cast("string").alias("url"), body.alias("payload"))
    sent = sent.select("page_id", "url", "payload", base32_sha1(F.col("payload")).alias("digest"), F.octet_length("payload").cast("long").alias("size"))
    # one short row for each page is enough to choose the stored record of a digest
    short = cut(sent.filter(F.col("page_id").isNotNull() & (F.col("size") >= least)).groupBy("page_id", "digest").agg(F.lit(1).alias("one")), "digests")
    first = short.groupBy("digest").agg(F.max("page_id").alias("stored"))
    revisits = cut(short.join(first.hint("merge"), "digest").filter("page_id < stored").select("page_id", "digest", F.col("stored").alias("refers_to")), "revisits")
    numbers = F.sequence(F.lit(0), F.greatest(F.lit(1), F.ceil(F.col("size") / chunk)).cast("int") - 1)
    part = F.substring(F.col("payload"), F.col("chunk") * chunk + 1, F.lit(chunk))
    cells = sent.withColumn("record", F.monotonically_increasing_id()).withColumn("chunk", F.explode(numbers)).withColumns({"bytes": part, "last": (F.col("chunk") + 1).cast("long") * chunk >= F.col("size")}).drop("payload")
    # null ids meet no row, so they are dealt by their place
    cells = cells.withColumn("spread", F.when(F.col("page_id").isNull(), F.col("record")).otherwise(-1))
    joined = cells.join(revisits.withColumn("spread", F.lit(-1).cast("long")).hint("merge"), ["page_id", "digest", "spread"], "left").filter("refers_to is null or chunk = 0")
    return joined.select("record", "chunk", F.when(F.col("refers_to").isNull(), F.col("bytes")).alias("bytes"), "last", "page_id", "url", "size", "digest", "refers_to")


def _record_id(page_id: int | None, digest: str, record: int) -> str:
    return f"{_URN}{'null' if page_id is None else page_id}:{digest}" + f":{record}" * (page_id is None)


class ArchiveWriter:
    """Records of an archive, each opened by its head and then fed chunk by chunk."""

    def __init__(self, out) -> None:
        self.out, self.records = out, 0
        self.member = None

    def open(self, kind: str, fields: list[tuple[str, str]], head: bytes, size: int, digest: str | None) -> None:
        if self.member is not None:
            raise ValueError("the record before isn't complete")
        lines = [("WARC-Type", kind), *fields, ("Content-Length", str(len(head) + size))]
        self.member = zlib.compressobj(4, zlib.DEFLATED, 31)
        first = ("WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in lines) + "\r\n").encode("utf-8")
        self.out.write(self.member.compress(first + head))
        self.left, self.number, self.wanted, self.digest = size, 0, digest, hashlib.sha1()

    def feed(self, number: int, data, last: bool) -> None:
        if self.member is None or number != self.number:
            raise ValueError("a chunk is missing")
        self.digest.update(data)
        self.left, self.number = self.left - len(data), number + 1
        self.out.write(self.member.compress(data))
        if last:
            if self.left or (self.wanted and base64.b32encode(self.digest.digest()).decode() != self.wanted):
                raise ValueError("chunks don't add up to the record")
            self.out.write(self.member.compress(b"\r\n\r\n") + self.member.flush())
            self.member, self.records = None, self.records + 1

    def close(self) -> None:
        if self.member is not None:
            raise ValueError("the last record isn't complete")
        self.out.close()

    def info(self) -> None:
        body = b"software: itemspark\r\nformat: WARC File Format 1.1\r\n"
        self.open("warcinfo", [("WARC-Record-ID", f"<urn:uuid:{uuid.uuid4()}>"), ("WARC-Date", "2024-01-01T00:00:00Z"), ("Content-Type", "application/warc-fields")], b"", len(body), None)
        self.feed(0, body, True)

    def page(self, record: int, page_id: int | None, url: str | None, size: int, digest: str, refers_to: int | None) -> None:
        """Open a page's record; a revisit is complete at once."""
        head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n\r\n".encode()
        target = "".join(c for c in (url or "") if c not in "\r\n")
        fields = [("WARC-Record-ID", f"<{_record_id(page_id, digest, record)}>"), ("WARC-Date", "2024-01-01T00:00:00Z"), ("WARC-Target-URI", target), ("WARC-Payload-Digest", f"sha1:{digest}"), ("Content-Type", "application/http;msgtype=response")]
        if refers_to is None:
            self.open("response", fields, head, size, digest)
        else:
            fields += [("WARC-Refers-To", f"<{_record_id(refers_to, digest, 0)}>"), ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")]
            self.open("revisit", fields, head, 0, None)
            self.feed(0, b"", True)


def write(cells: DataFrame, folder: str | None = None) -> DataFrame:
    """Write a chunk table as archives; returns the manifest (file, n_records, folder)."""
    spark = cells.sparkSession
    ship(spark)
    folder = folder or new_path(spark, "warc")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        where, base = fs.FileSystem.from_uri(folder)
        where.create_dir(base, recursive=True)
        name = f"{base}/pages-{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex}.warc.gz"
        writer = None
        for b in batches:
            if b.num_rows and writer is None:
                writer = ArchiveWriter(where.open_output_stream(name, compression=None))
                writer.info()
            data = b.column(2)
            rows = zip(*(b.column(i).to_pylist() for i in (0, 1, 3, 4, 5, 6, 7, 8)), strict=True)
            for i, (record, number, last, page, url, size, digest, refers) in enumerate(rows):
                if number == 0:
                    writer.page(record, page, url, size, digest, refers)
                if refers is None:
                    writer.feed(number, data[i].as_buffer() or b"", last)
        if writer is not None:
            writer.close()
            yield pa.RecordBatch.from_pydict({"file": [name], "n_records": [writer.records]})

    sent = cells.select("record", "chunk", "bytes", "last", "page_id", "url", "size", "digest", "refers_to").sortWithinPartitions("record", "chunk")
    return cut(sent.mapInArrow(run, "file string, n_records long"), "manifest", CELL_ROWS).withColumn("folder", F.lit(folder))


def _exactly(f, n: int) -> bytes:
    data = f.read(n)
    if len(data) != n:
        raise ValueError("archive ends inside a record")
    return data


def _line(f) -> bytes:
    line = f.readline()
    if not line.endswith(b"\n"):
        raise ValueError("archive ends inside a head")
    return line.rstrip(b"\r\n")


def read_records(f, chunk: int = CHUNK) -> Iterator[dict]:
    """Chunk rows of one archive, front to back, holding one chunk at a time."""
    record = 0
    while True:
        mark = f.readline()
        if not mark:
            return
        if not mark.strip():
            continue
        if not mark.startswith(b"WARC/"):
            raise ValueError("record does not start with its version")
        fields: dict[str, str] = {}
        while line := _line(f):
            k, _, v = line.decode("utf-8").partition(":")
            fields[k.strip().lower()] = v.strip()
        left, http_length = int(fields["content-length"]), None
        if fields.get("content-type", "").startswith("application/http"):
            while True:
                line = f.readline()
                left -= len(line)
                if not line.strip():
                    break
                if line.lower().startswith(b"content-length:"):
                    http_length = int(line.split(b":", 1)[1])
        digest, number, size = hashlib.sha1(), 0, 0
        while True:
            data = _exactly(f, min(chunk, left))
            left -= len(data)
            size += len(data)
            digest.update(data)
            end = not left
            stated = fields.get("warc-payload-digest", "").removeprefix("sha1:")
            if end and stated and fields["warc-type"] == "response" and base64.b32encode(digest.digest()).decode() != stated:
                raise ValueError("payload differs from its stated digest")
            yield {
                "record": record,
                "record_id": fields["warc-record-id"].strip("<>"),
                "chunk": number,
                "bytes": data,
                "chunk_bytes": len(data),
                "last": end,
                "record_type": fields["warc-type"],
                "url": fields.get("warc-target-uri", ""),
                "refers_to": fields["warc-refers-to"].strip("<>") if "warc-refers-to" in fields else None,
                "http_length": http_length,
                "stated_digest": stated,
                "record_bytes": size if end else None,
                "digest": base64.b32encode(digest.digest()).decode() if end else None,
            }
            number += 1
            if end:
                break
        record += 1
        if _exactly(f, 4) != b"\r\n\r\n":
            raise ValueError("record is not closed")


_ROW = "file string, record long, record_id string, chunk int, bytes binary, chunk_bytes long, last boolean, record_type string, url string, refers_to string, http_length long, stated_digest string, record_bytes long, digest string"
_ARROW = pa.schema([("file", pa.string()), ("record", pa.int64()), ("record_id", pa.string()), ("chunk", pa.int32()), ("bytes", pa.binary()), ("chunk_bytes", pa.int64()), ("last", pa.bool_()), ("record_type", pa.string()), ("url", pa.string()), ("refers_to", pa.string()), ("http_length", pa.int64()), ("stated_digest", pa.string()), ("record_bytes", pa.int64()), ("digest", pa.string())])


def read(manifest: DataFrame, *, chunk: int = CHUNK, with_bytes: bool = True) -> DataFrame:
    """The chunk table of the manifest's archives; without bytes its rows have lengths only."""
    ship(manifest.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for file, folder in zip(*(c.to_pylist() for c in b.columns), strict=True):
                where, _ = fs.FileSystem.from_uri(folder)
                rows: list[dict] = []
                held = 0
                with where.open_input_stream(file, buffer_size=1 << 20, compression=None) as raw:
                    for row in read_records(_Lines(_Inflated(raw)), chunk):
                        if not with_bytes:
                            row["bytes"] = None
                        rows.append({"file": file, **row})
                        held += len(row["bytes"] or b"") + 200
                        if held > (4 << 20):
                            yield pa.RecordBatch.from_pylist(rows, schema=_ARROW)
                            rows, held = [], 0
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, schema=_ARROW)

    n = max(1, manifest.count())
    return manifest.select("file", "folder").repartition(n).mapInArrow(run, _ROW)


class _Inflated:
    """The members of a gzip file, one after another, a bounded piece at a time."""

    def __init__(self, raw) -> None:
        self.raw, self.member, self.rest = raw, None, b""

    def read(self, n: int) -> bytes:
        while data := self.rest or self.raw.read(1 << 16):
            if self.member is None:
                self.member = zlib.decompressobj(31)
            out = self.member.decompress(data, n)
            if self.member.eof:
                self.rest, self.member = self.member.unused_data, None
            else:
                self.rest = self.member.unconsumed_tail
            if out:
                return out
        if self.member is not None:
            raise ValueError("archive ends inside a member")
        return b""


class _Lines:
    """Buffered lines and reads over a stream."""

    def __init__(self, raw, block: int = 1 << 20) -> None:
        self.raw, self.block, self.data, self.at = raw, block, b"", 0

    def _fill(self) -> bool:
        more = self.raw.read(self.block)
        self.data, self.at = self.data[self.at :] + more, 0
        return bool(more)

    def readline(self) -> bytes:
        while (end := self.data.find(b"\n", self.at)) < 0:
            if not self._fill():
                end = len(self.data) - 1
                break
        line, self.at = self.data[self.at : end + 1], end + 1
        return line

    def read(self, n: int) -> bytes:
        while len(self.data) - self.at < n and self._fill():
            pass
        out = self.data[self.at : self.at + n]
        self.at += len(out)
        return out


def pages_of(chunks: DataFrame) -> DataFrame:
    """One row for each page record of a chunk table, whose chunks must be numbered without a gap."""
    mine = chunks.filter(F.col("record_type").isin("response", "revisit"))
    end = F.struct("record_id", "record_type", "refers_to", "http_length", "stated_digest", "record_bytes", "digest")
    whole = mine.groupBy("file", "record").agg(F.count("*").alias("n"), F.max("chunk").alias("top"), F.sum("chunk_bytes").alias("size"), F.max(F.when(F.col("last"), end)).alias("end"))
    whole = whole.select("n", "top", "size", "end.*")
    # a gap anywhere in the chunk table ends the job
    sound = (F.col("n") == F.col("top") + 1) & (F.col("size") == F.col("record_bytes"))
    number = lambda c: F.expr(f"try_cast(split_part({c}, ':', 3) AS BIGINT)")
    full = F.col("record_type") == "response"
    return whole.select(
        number("record_id").alias("page_id"),
        F.when(~F.coalesce(sound, F.lit(False)), F.raise_error(F.lit("chunks of a record are missing")).cast("long")).when(full, F.col("record_bytes")).otherwise(F.col("http_length")).alias("payload_bytes"),
        F.when(full, F.col("digest")).otherwise(F.col("stated_digest")).alias("payload_digest"),
        "record_type",
        number("refers_to").alias("refers_to"),
    )
