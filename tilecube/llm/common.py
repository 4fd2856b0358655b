"""What the operators of this subpackage share: tables, the shared folder, Arrow batches."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TABLE_COLUMNS = {
    "documents": ("doc_id", "text", "lang", "source", "n_chars"),
    "pages": ("page_id", "url", "html"),
    "benchmark": ("item_id", "text"),
    "labels": ("doc_id", "quality", "toxic"),
}
#: Texts are cut into groups of about so many characters, which bounds what one numpy step holds.
CHUNK_CHARS = 1 << 20
#: Bytes of a column's texts that are Python strings at once where they are taken out piecemeal.
TAKEN_BYTES = 1 << 18


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The known columns of a given table; further columns are left in the file."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet").select(*TABLE_COLUMNS[name])


def shared_dir(spark: SparkSession, label: str) -> str:
    """A new name below the folder that driver and executors share.

    The cluster names that folder in spark.checkpoint.dir. Only where it is unset and all runs in one process (local
    tests) a temporary folder is made and set as checkpoint folder; on a cluster without it this is an error.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        base = spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        base = tempfile.mkdtemp(prefix="tilecube-")
        spark.sparkContext.setCheckpointDir(base)
    return f"{base.rstrip('/')}/{label}-{uuid.uuid4().hex}"


def written(df: DataFrame, label: str) -> DataFrame:
    """Cuts lineage: the rows as a Parquet table in the shared folder, read again."""
    path = shared_dir(df.sparkSession, label)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.written_to = path
    return out


def written_order() -> list[Column]:
    """Sorts a table that was read from files into the order in which a sorted one was written: part numbers, names, places in the file.

    Spark numbers parts with five digits or more, so that from 100,000 on names alone don't sort. A table that isn't read from
    files has no such columns, which is an error.
    """
    name = F.col("_metadata.file_name")
    return [F.regexp_extract(name, r"^part-(\d+)", 1).try_cast("long"), name, F.col("_metadata.row_index")]


def dropped(*tables: DataFrame) -> None:
    """Deletes tables that `written` made and that nothing reads any more."""
    for df in tables:
        jvm = df.sparkSession.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(df.written_to)
        p.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def unused(df: DataFrame, *names: str) -> list[str]:
    """The names, each with as many underscores after it as it takes to clash with no column."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def held_out(doc_id: Column) -> Column:
    """Whether a document is kept away from every learner; a null id is never learned from."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % 5 == 0, F.lit(True))


def given_back() -> None:
    """Returns freed memory to the system: Python workers outlive their task, and the next stage's needs would come on top."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # other C libraries have none
    if trim:
        trim(0)


def freeing(run: Callable) -> Callable:
    """A function of a partition's batches that gives memory back when it ends."""

    def whole(batches):
        try:
            yield from run(batches)
        finally:
            given_back()

    return whole


def per_batch(df: DataFrame, fn: Callable[[pa.RecordBatch], pa.RecordBatch], schema) -> DataFrame:
    """mapInArrow with a function of one batch; empty batches are skipped."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                yield fn(b)

    return df.mapInArrow(freeing(run), schema)


def text_groups(texts: list[str], limit: int = CHUNK_CHARS) -> Iterator[tuple[int, int]]:
    """(first, end) of groups of texts with about `limit` characters; a longer text is a group of its own."""
    return size_groups(map(len, texts), limit)


def taken(column: pa.Array | pa.ChunkedArray, limit: int = TAKEN_BYTES) -> Iterator[list[str | None]]:
    """The texts of a column in its order, about `limit` bytes at a time: as Python strings a whole batch takes up to four times its bytes."""
    for lo, hi in size_groups(pc.binary_length(column).fill_null(0).to_pylist(), limit):
        yield column.slice(lo, hi - lo).to_pylist()


def size_groups(sizes: Iterable[int], limit: int) -> Iterator[tuple[int, int]]:
    """(first, end) of groups with sums of about `limit`; a larger size is a group of its own."""
    first = total = end = 0
    for i, n in enumerate(sizes):
        if total and total + n > limit:
            yield first, i
            first, total = i, 0
        total += n
        end = i + 1
    if first < end:
        yield first, end
