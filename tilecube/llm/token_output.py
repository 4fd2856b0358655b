"""Token-ID output: lists of token ids in Parquet files, in ascending id order, with selective reads.

Documents are range-partitioned and sorted by id, or in another order that is asked for; each partition becomes one file. A row holds
its file's number, the ids of that file before it, its own number of ids and the ids. The
ids go to dictionary-encoded pages (a vocabulary has few distinct values; delta encoding can be asked
for), rows go to row groups of a set size, and pages hold a bounded number of rows, so that the
page index lets a reader take single documents or only the sizes. A document's place in the whole
stream is its file's base, a sum over the sizes alone, plus its place in the file.

Texts are split into pre-tokens, and the tokenizers library encodes each distinct one of them once; what it
returns is kept in a bounded cache. With a tokenizer that isn't plain byte-level BPE the library gets the whole texts.

Defined results: null text is empty (the end id alone); in the order of ids a null id sorts first, and rows with equal ids
are ordered by a hash of their text and each keep a place; further columns aren't read unless they are kept, and a kept column
can't have the name of one of the file's own; a table without rows gives files without rows.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilecube.llm.common import freeing, given_back, per_batch, shared_dir, size_groups, table, unused, written
from tilecube.llm.pretokens import TokenCache, added_pattern, read_spec, tokens_of

END_ID = 2
OWN_COLUMNS = ("doc_id", "file_no", "file_start", "n_tokens", "ids")
#: Pre-tokens whose ids a process keeps, at some 190 bytes each.
CACHED = 1 << 20
#: Bytes of the texts that are encoded at once, and after how many such groups freed memory is given back.
GROUP_BYTES, GROUPS_KEPT = 1 << 19, 4
ROW_GROUP_BYTES, PAGE_BYTES, PAGE_ROWS = 32 << 20, 256 << 10, 1000
_encoders: dict[str, LibraryEncoder] = {}


class LibraryEncoder:
    """Token ids of many texts through the tokenizers library, pre-token by pre-token."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        try:
            self.added = read_spec(path)[1]
        except (KeyError, ValueError):
            self.added = None  # another shape of tokenizer
        self.pattern = added_pattern(self.added or {})
        self.cache = TokenCache(self.new, CACHED)

    def new(self, tokens: list[str]) -> list[bytes]:
        """The ids of each pre-token as packed 32-bit integers, which take far less memory than arrays."""
        got = []
        for a in range(0, len(tokens), 4096):
            got += [np.array(e.ids, np.int32).tobytes() for e in self.library.encode_batch_fast(tokens[a : a + 4096], add_special_tokens=False)]
        return got

    def encode(self, texts: list[str], end_id: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """All ids one after the other, and each text's number of them."""
        if self.added is None:
            end = [] if end_id is None else [end_id]
            rows = [[*e.ids, *end] for e in self.library.encode_batch_fast(texts, add_special_tokens=False)]
            return np.array([x for r in rows for x in r], np.int32), np.array([len(r) for r in rows], np.int64)
        parts, owner, tail = [], [], []  # tail: the id after each part, or -1
        for i, t in enumerate(texts):
            pieces, at = [], 0
            for m in self.pattern.finditer(t) if self.pattern else ():
                pieces.append((t[at : m.start()], self.added[m.group()]))
                at = m.end()
            pieces.append((t[at:], -1))
            if end_id is not None:
                pieces.append(("", end_id))
            for x, last in pieces:
                parts.append(x)
                owner.append(i)
                tail.append(last)
        names, place, sizes = tokens_of(parts)
        ids = self.cache.get(names)
        pool = np.frombuffer(b"".join(ids), np.int32)
        each = np.array([len(x) // 4 for x in ids], np.int64)
        first = np.cumsum(each) - each
        count = each[place] if len(place) else np.zeros(0, np.int64)
        part_of = np.repeat(np.arange(len(parts)), sizes)
        body = np.zeros(len(parts), np.int64)
        np.add.at(body, part_of, count)
        tails = np.array(tail, np.int64)
        total = body + (tails >= 0)
        at = np.cumsum(total) - total
        out = np.empty(int(total.sum()), np.int32)
        has = tails >= 0
        out[(at + body)[has]] = tails[has]
        if len(place):
            before = np.cumsum(count) - count
            offset = np.arange(int(count.sum())) - np.repeat(before, count)
            in_body = np.cumsum(body) - body
            out[np.repeat(before - in_body[part_of] + at[part_of], count) + offset] = pool[np.repeat(first[place], count) + offset]
        lengths = np.zeros(len(texts), np.int64)
        np.add.at(lengths, np.array(owner, np.int64), total)
        return out, lengths


def encoder(path: str, cached: int = CACHED) -> LibraryEncoder:
    """One encoder for a file in each process, which from now on keeps the ids of about `cached` pre-tokens."""
    if path not in _encoders:
        _encoders[path] = LibraryEncoder(path)
    _encoders[path].cache.bound = cached
    return _encoders[path]


def token_batches(batches: Iterable[pa.RecordBatch], library: LibraryEncoder, end_id: int, file_no: int) -> Iterator[pa.RecordBatch]:
    """The rows of a file from those of its partition, whose last column is the text.

    Only a group's texts are Python strings at a time, and what numpy and the library have freed between long-lived
    ids goes back to the system every few groups, not when the partition ends.
    """
    start = groups = 0
    for b in batches:
        column = b.column(b.num_columns - 1)
        for lo, hi in size_groups(pc.binary_length(column).fill_null(0).to_pylist(), GROUP_BYTES):
            ids, n = library.encode([t or "" for t in column.slice(lo, hi - lo).to_pylist()], end_id)
            ends = np.cumsum(n)
            lists = pa.ListArray.from_arrays(pa.array(np.append(0, ends).astype(np.int32)), pa.array(ids))
            own = [b.column(i).slice(lo, hi - lo) for i in range(b.num_columns - 1)]
            yield pa.record_batch([*own, pa.array(np.full(hi - lo, file_no, np.int32)), pa.array(start + ends - n), pa.array(n), lists], [*b.schema.names[:-1], "file_no", "file_start", "n_tokens", "ids"])
            start += int(ends[-1])
            groups += 1
            if groups % GROUPS_KEPT == 0:
                given_back()


def write_tokens(
    docs: DataFrame, path: str, tokenizer: str, end_id: int = END_ID, keep: tuple[str, ...] = (), encoding: str = "dictionary",
    row_group_bytes: int = ROW_GROUP_BYTES, page_bytes: int = PAGE_BYTES, page_rows: int = PAGE_ROWS,
    order: list[Column] | None = None, cached: int = CACHED,
) -> None:
    """Writes (doc_id, *keep, file_no, file_start, n_tokens, ids) to `path`, which any Spark file system may hold, in the order of ids or in that given.

    A process keeps the ids of about `cached` pre-tokens; fewer take less memory and more time.
    """
    if {k.lower() for k in keep} & set(OWN_COLUMNS):
        raise ValueError(f"a kept column can't be named like one of {', '.join(OWN_COLUMNS)}")
    keys = [F.col("doc_id"), F.xxhash64("text")] if order is None else order
    at = unused(docs, *(f"at_{i}" for i in range(len(keys))))
    keyed = docs.select("doc_id", *keep, "text", *(k.alias(x) for k, x in zip(keys, at, strict=True)))
    rows = keyed.repartitionByRange(*at).sortWithinPartitions(*at).select("doc_id", *keep, "text")

    def run(batches):
        yield from token_batches(batches, encoder(tokenizer, cached), end_id, TaskContext.get().partitionId())

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields[:-1])
    made = rows.mapInArrow(freeing(run), f"{fields}, file_no int, file_start long, n_tokens long, ids array<int>")
    options = {"parquet.block.size": row_group_bytes, "parquet.page.size": page_bytes, "parquet.page.row.count.limit": page_rows}
    options |= {"parquet.enable.dictionary": str(encoding == "dictionary").lower()}
    if encoding == "delta":
        options["parquet.writer.version"] = "PARQUET_2_0"
    made.write.options(**{k: str(v) for k, v in options.items()}).parquet(path)


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    """The rows of the files; columns that aren't used are not read."""
    return spark.read.parquet(path)


def token_places(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, file_no) from the sizes alone, without reading any id."""
    rows = read_tokens(spark, path)
    totals = rows.groupBy("file_no").agg(F.sum("n_tokens").alias("n"))
    # One row for each file, so the one window without a key stays small.
    base = totals.select("file_no", (F.sum("n").over(Window.orderBy("file_no")) - F.col("n")).alias("base"))
    return rows.select("doc_id", "file_no", "file_start", "n_tokens").join(base, "file_no").select("doc_id", (F.col("base") + F.col("file_start")).alias("start"), "n_tokens", "file_no")


def token_digests(spark: SparkSession, path: str, keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, *keep, start, n_tokens, ids_crc32) from what the files hold."""
    rows = read_tokens(spark, path)

    def fn(b: pa.RecordBatch) -> pa.RecordBatch:
        lists = b.column(b.num_columns - 1)
        flat, ends = lists.flatten().to_numpy(zero_copy_only=False).astype("<u4"), np.cumsum([0, *lists.value_lengths().to_pylist()])
        sums = [zlib.crc32(flat[a:z].tobytes()) for a, z in zip(ends[:-1], ends[1:], strict=True)]
        own = [b.column(i) for i in range(b.num_columns - 1)]
        return pa.record_batch([*own, pa.array(np.diff(ends)), pa.array(sums, pa.int64())], [*b.schema.names[:-1], "n_tokens", "ids_crc32"])

    picked = rows.select("doc_id", *keep, "file_no", "file_start", "ids")
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in picked.schema.fields[:-1])
    got = per_batch(picked, fn, f"{fields}, n_tokens long, ids_crc32 long")
    totals = rows.groupBy("file_no").agg(F.sum("n_tokens").alias("n"))
    base = totals.select("file_no", (F.sum("n").over(Window.orderBy("file_no")) - F.col("n")).alias("base"))
    return got.join(base, "file_no").select("doc_id", *keep, (F.col("base") + F.col("file_start")).alias("start"), "n_tokens", "ids_crc32")


def starts_by_id(digests: DataFrame, place: str) -> DataFrame:
    """(doc_id, *keep, start, `place`, n_tokens, ids_crc32) of digests of files in another order: `start`, which is a place in the files, is
    named `place`, and `start` is the ids of all documents before it by id. Equal ids follow each other as in the files."""
    rows = digests.withColumnRenamed("start", place)
    r, base, n = unused(rows, "id_range", "id_base", "id_total")
    ranged = written(rows.repartitionByRange("doc_id", place).withColumn(r, F.spark_partition_id()), "by_id")
    totals = ranged.groupBy(r).agg(F.sum("n_tokens").alias(n))
    # One row for each range, so the one window without a key stays small.
    bases = totals.select(r, (F.sum(n).over(Window.orderBy(r)) - F.col(n)).alias(base))
    before = F.sum("n_tokens").over(Window.partitionBy(r).orderBy("doc_id", place)) - F.col("n_tokens")
    got = ranged.withColumn("start", before).join(F.broadcast(bases), r).withColumn("start", F.col(base) + F.col("start"))
    at = rows.columns.index(place)
    return got.select(*rows.columns[:at], "start", *rows.columns[at:])


def op3_token_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tilecube import _tokenizer_assets

    path = shared_dir(spark, "tokens")
    write_tokens(table(spark, sf_dir, "documents"), path, _tokenizer_assets.path("byte_bpe_50k.json"))
    return token_digests(spark, path)
