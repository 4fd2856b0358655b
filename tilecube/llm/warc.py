"""WARC archives: a writer, and a reader that splits compressed files at any byte.

The writer makes one gzip member for each record. Of pages with equal payloads the one with the largest id
becomes a response and the others short revisits that name it. The reader deals byte ranges to tasks.
A task looks for gzip's magic bytes from the start of its range, takes a place as a record's start only if the member there
decodes to a whole WARC record (header, length, check sum), and owns the records that start
inside its range, also when they end beyond it. So each record is read once, whatever the ranges.

A record may hold an archive as its payload. Deflate stores raw bytes in pieces of 64 KB at most, so a chain of members that goes on for
longer, or to the end of the file, isn't inside another record. A task whose first candidate has a shorter chain walks the file from its
start to be sure; what a range yields hence doesn't depend on where it starts.

Defined results: a null payload is empty; empty payloads are equal to each other; a null id is
written as such and never referred to; repeated rows of a response's id are responses too; a null
address is left out; bytes that aren't a record are skipped, among them members with a broken header or length; a number
that can't be read in a payload's own header counts as 0; a table without rows gives none.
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
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecube.llm.common import shared_dir, table

LEVEL = 3
SPLIT_BYTES = 8 << 20
READ_BYTES = 1 << 20
HEAD_BYTES = 4096
#: Fixed value: the most bytes that a stored piece of deflate holds.
STORED_BYTES = 65_535
MAGIC = b"\x1f\x8b\x08"
WRITTEN = "path string, bytes long, records long"
RECORD = "page_id long, url string, record_type string, refers_to long, payload_bytes long, payload_digest string, path string, offset long"


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None) -> bytes:
    """A compressed record. A revisit has the head of the answer, with the payload's size, but no payload."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if refers_to is not None else http + payload
    lines = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>", "WARC-Date: 1970-01-01T00:00:00Z"]
    if url is not None:
        lines.append("WARC-Target-URI: " + url.replace("\r", "%0D").replace("\n", "%0A"))
    lines.append(f"WARC-Payload-Digest: sha1:{digest(payload)}")
    if refers_to is not None:
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    packer = zlib.compressobj(LEVEL, zlib.DEFLATED, 31)
    return packer.compress("\r\n".join(lines).encode() + b"\r\n\r\n" + block + b"\r\n\r\n") + packer.flush()


def revisits(pages: DataFrame, least_bytes: int = 0) -> DataFrame:
    """(page_id, refers_to) of the pages that another page with the same payload stands for."""
    payload = F.coalesce("html", F.lit(""))
    light = pages.select("page_id", F.sha1(payload).alias("sha"), F.octet_length(payload).alias("n")).where(F.col("n") >= least_bytes)
    heads = light.groupBy("sha", "n").agg(F.max("page_id").alias("refers_to"), F.count("*").alias("copies")).where("copies > 1")
    return light.join(heads, ["sha", "n"]).where("page_id < refers_to").select("page_id", "sha", "refers_to").distinct()


def write_archives(pages: DataFrame, path: str, least_bytes: int = 0) -> DataFrame:
    """Writes the archives below `path`; one row (path, bytes, records) for each file, already done."""
    spark = pages.sparkSession
    # Keyed by page_id, which no two pages share, so that payloads go round once and evenly.
    known = pages.select("page_id", "url", "html", F.sha1(F.coalesce("html", F.lit(""))).alias("sha"))
    rows = known.join(revisits(pages, least_bytes), ["page_id", "sha"], "left").select("page_id", "url", "html", "refers_to")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, folder = fs.FileSystem.from_uri(path)
        store.create_dir(folder, recursive=True)
        name = f"{folder}/pages-{TaskContext.get().partitionId():06d}.warc.gz"
        draft, size, n = f"{name}.{uuid.uuid4().hex}", 0, 0
        with store.open_output_stream(draft, compression=None) as out:
            for b in batches:
                for page_id, url, html, refers_to in zip(*(c.to_pylist() for c in b.columns), strict=True):
                    data = record(page_id, url, (html or "").encode(), refers_to)
                    out.write(data)
                    size, n = size + len(data), n + 1
        if not n:
            store.delete_file(draft)
            return
        store.move(draft, name)  # a lost task's draft is never taken for a file; a second try gives the same file
        uri = name if "://" not in path else f"{path.split('://')[0]}://{name}"
        yield pa.record_batch([pa.array([uri]), pa.array([size]), pa.array([n])], ["path", "bytes", "records"])

    files = rows.mapInArrow(run, WRITTEN).collect()  # runs it; a row for each file
    return spark.createDataFrame([tuple(r) for r in files], WRITTEN)


class Bytes:
    """A file from a position on, read as far as needed."""

    def __init__(self, file, start: int, size: int):
        self.file, self.start, self.size, self.data = file, start, size, bytearray()

    def upto(self, end: int) -> bool:
        """Whether there is something at end - 1; reads on if it wasn't read yet."""
        end = min(end, self.size)
        have = self.start + len(self.data)
        if end > have:
            self.file.seek(have)
            self.data += self.file.read(max(end - have, READ_BYTES))
        return self.start + len(self.data) >= end

    def get(self, a: int, b: int) -> bytes:
        self.upto(b)
        return bytes(self.data[a - self.start : b - self.start])

    def drop(self, before: int) -> None:
        """Forgets what lies before a position; keeps memory at about a record."""
        if before - self.start > READ_BYTES:
            del self.data[: before - self.start]
            self.start = before

    def find(self, what: bytes, a: int, b: int) -> int:
        """First place of `what` at a or later that starts before b, or -1."""
        while a < b:
            stop = min(b, a + READ_BYTES)
            chunk = self.get(a, stop + len(what) - 1)
            at = chunk.find(what)
            if at >= 0 and a + at < b:
                return a + at
            self.drop(stop)
            a = stop
        return -1


def starts_record(source: Bytes, at: int) -> bool:
    """Whether a gzip member with a WARC record starts here: no reserved flags, and its first bytes decode to one."""
    head = source.get(at, at + HEAD_BYTES)
    if len(head) < 18 or head[:3] != MAGIC or head[3] & 0xE0:
        return False
    try:
        return zlib.decompressobj(31).decompress(head, 8).startswith(b"WARC/1.")
    except zlib.error:
        return False


def member(source: Bytes, at: int) -> tuple[bytes, int] | None:
    """The decoded member at a place and where it ends; None if it is damaged or cut off."""
    unpack, parts, pos = zlib.decompressobj(31), [], at
    try:
        while not unpack.eof:
            chunk = source.get(pos, pos + READ_BYTES)
            if not chunk:
                return None
            parts.append(unpack.decompress(chunk))
            pos += len(chunk)
    except zlib.error:
        return None
    return b"".join(parts), pos - len(unpack.unused_data)


def number(text: str | bytes | None) -> int | None:
    """A size as headers write it, or None."""
    digits = (text.decode("latin-1") if isinstance(text, bytes) else text or "").strip()
    return int(digits) if digits.isascii() and digits.isdigit() and len(digits) < 19 else None


def parse(data: bytes) -> tuple[dict[str, str], bytes] | None:
    """Named fields and the block of a record; None if the header is broken or its length isn't that of the block."""
    head, blank, rest = data.partition(b"\r\n\r\n")
    lines = head.split(b"\r\n")
    if not blank or not lines[0].startswith(b"WARC/"):
        return None
    fields = {}
    for line in lines[1:]:
        k, _, v = line.partition(b":")
        fields[k.decode("utf-8", "replace").strip().lower()] = v.decode("utf-8", "replace").strip()
    size = number(fields.get("content-length"))
    if size is None or size > len(rest) or not fields.get("warc-type"):
        return None
    return fields, rest[:size]


def record_at(source: Bytes, at: int) -> tuple[dict[str, str], bytes, int] | None:
    """Fields, block and end of the record that starts at a place, if one does."""
    got = member(source, at) if starts_record(source, at) else None
    made = got and parse(got[0])
    return made and (*made, got[1])


def is_outermost(source: Bytes, at: int) -> bool:
    """Whether records follow each other from here for longer than another record's payload could hold them raw, or to the end."""
    pos = at
    while pos - at <= STORED_BYTES and pos < source.size:
        got = record_at(source, pos)
        if got is None:
            return False
        pos = got[2]
    return True


def walked(path: str, start: int, end: int) -> int | None:
    """The first record's place in [start, end) when the file is read from its beginning."""
    return next((at for at, *_ in records_of(path, 0, end) if at >= start), None)


def records_of(path: str, start: int, end: int) -> Iterator[tuple[int, dict[str, str], bytes]]:
    """(offset, fields, block) of the records of a file that start in [start, end)."""
    store, name = fs.FileSystem.from_uri(path)
    with store.open_input_file(name) as f:
        source = Bytes(f, start, f.size())
        at, sure = start, start == 0
        while (at := source.find(MAGIC, at, end)) >= 0:
            got = record_at(source, at)
            if got is None:
                at += 1
                continue
            if not sure and not is_outermost(source, at):
                at = walked(path, start, end)
                if at is None:
                    return
                got, source = None, Bytes(f, at, f.size())
            sure = True
            fields, block, after = got or record_at(source, at)
            yield at, fields, block
            at = after
            source.drop(at)


def page_number(field: str | None) -> int | None:
    digits = (field or "").removeprefix("<urn:page:").removesuffix(">")
    plain = digits.removeprefix("-")
    return int(digits) if plain.isascii() and plain.isdigit() and len(plain) < 19 else None


def splits(files: DataFrame, split_bytes: int = SPLIT_BYTES) -> DataFrame:
    """(path, first, last) byte ranges of files, dealt out evenly."""
    first = F.explode(F.expr(f"sequence(0L, greatest(bytes - 1, 0), {int(split_bytes)}L)")).alias("first")
    return files.where("bytes > 0").select("path", first, "bytes").select("path", "first", F.least(F.col("first") + split_bytes, F.col("bytes")).alias("last"))


def read_archives(files: DataFrame, split_bytes: int = SPLIT_BYTES, payload: bool = False) -> DataFrame:
    """One row for each record of the files (path, bytes); with the payload if asked for."""
    ranges = splits(files, split_bytes)
    n = max(1, ranges.count())  # a row for each range
    schema = RECORD + (", payload binary" if payload else "")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), *[pa.binary()] * payload]
        names = [x.split()[0] for x in schema.split(", ")]
        make = lambda rows: pa.record_batch([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)
        rows = []
        for b in batches:
            for path, first, last in zip(*(c.to_pylist() for c in b.columns), strict=True):
                for offset, fields, block in records_of(path, first, last):
                    http, _, body = block.partition(b"\r\n\r\n")
                    kind = fields.get("warc-type")
                    if kind == "response":
                        size, sha = len(body), digest(body)
                    else:
                        size = next((number(x.partition(b":")[2]) or 0 for x in http.split(b"\r\n") if x.lower().startswith(b"content-length:")), 0)
                        sha = fields.get("warc-payload-digest", "").removeprefix("sha1:")
                    rows.append((page_number(fields.get("warc-record-id")), fields.get("warc-target-uri"), kind, page_number(fields.get("warc-refers-to")), size, sha, path, offset, *[body] * payload))
                    if len(rows) >= (64 if payload else 4096):
                        yield make(rows)
                        rows = []
        if rows:
            yield make(rows)

    return ranges.repartition(min(n, 100_000)).mapInArrow(run, schema)


def op1_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    files = write_archives(table(spark, sf_dir, "pages"), shared_dir(spark, "warc"))
    return read_archives(files).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
