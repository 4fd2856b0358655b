"""Exact dedup by block naming: equal texts get equal integer names, and only equal texts do.

A text without its white space is cut into blocks of a fixed number of bytes. Blocks are sorted by a 64-bit
leading key and, where a key has several contents, by content; a block's name is its rank. Then adjacent names are paired, the
distinct pairs sorted and named anew, until each text has one name. Together with the number of
blocks that name identifies the text without collisions: that a key has one content only is established by gathering the
distinct contents of all blocks, and a key with several is resolved by the contents themselves.

Only DataFrame operations. Contents go round once, after each task has dropped its own repeats; all else that is
shuffled is integers. Names are written to the shared folder before use, so that a lost executor can't change them.
Hot groups: aggregates combine before the shuffle, and joins have a plain shuffle on either side that AQE can split.

Defined results: null text is empty, and all empty texts are equal; of rows with equal texts, lengths and ids
one stays; a null id is larger than any other; columns other than id and text aren't read; no rows give none.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilecube.llm.common import table, written

BLOCK_BYTES = 8192
#: The characters that don't count.
WHITE = " \t\n\x0b\x0c\r"


def normalised(text: Column) -> Column:
    """The text's bytes without white space."""
    out = F.coalesce(text, F.lit(""))
    for c in WHITE:
        out = F.replace(out, F.lit(c), F.lit(""))
    return F.encode(out, "utf-8")


def ranked(keys: DataFrame, *cols: str) -> DataFrame:
    """Distinct keys with a name: their place in sorted order (with gaps between the sorted ranges)."""
    made = keys.repartitionByRange(*cols).sortWithinPartitions(*cols).withColumn("name", F.monotonically_increasing_id())
    return written(made, "names")


def identities(docs: DataFrame, block_bytes: int = BLOCK_BYTES, key: Callable[[Column], Column] = F.xxhash64) -> DataFrame:
    """(row, doc_id, chars, sha256, n, name): rows with equal (n, name) have equal texts. `key` may be any function of a block."""
    body = docs.select("doc_id", F.coalesce(F.length("text"), F.lit(0)).alias("chars"), normalised(F.col("text")).alias("body"))
    n = F.greatest(F.lit(1), F.ceil(F.octet_length("body") / block_bytes)).cast("int")
    cut = F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.substring(F.col("body"), i * block_bytes + 1, F.lit(block_bytes)))
    rows = written(
        body.select(F.monotonically_increasing_id().alias("row"), "doc_id", "chars", F.sha2("body", 256).alias("sha256"), n.alias("n"), F.transform(cut, lambda b: key(b)).alias("keys")),
        "blocks",
    )
    blocks = body.select("doc_id", F.sha2("body", 256).alias("sha256"), F.posexplode(cut).alias("pos", "block")).withColumn("key", key(F.col("block")))
    contents = blocks.select("key", "block").distinct()
    kinds = written(contents.groupBy("key").agg(F.count("*").alias("kinds")), "kinds")
    parts = rows.select("row", "n", F.posexplode("keys").alias("pos", "key"))
    shared = kinds.where("kinds > 1")
    if shared.isEmpty():
        names = ranked(kinds.select("key", F.lit(1).alias("sub")), "key", "sub")
        parts = parts.withColumn("sub", F.lit(1))
    else:
        # The contents of such a key are numbered in their order; rows find their own by content.
        few = blocks.join(shared.select("key"), "key", "left_semi")
        sub = few.select("key", "block").distinct().withColumn("sub", F.row_number().over(Window.partitionBy("key").orderBy("block")))
        known = few.join(sub, ["key", "block"]).select("doc_id", "sha256", "pos", "sub").distinct()
        whose = rows.select("row", "doc_id", "sha256").alias("r").join(known.alias("k"), (F.col("r.doc_id").eqNullSafe(F.col("k.doc_id"))) & (F.col("r.sha256") == F.col("k.sha256"))).select("row", "pos", "sub")
        parts = parts.join(whose, ["row", "pos"], "left").withColumn("sub", F.coalesce("sub", F.lit(1)))
        names = ranked(parts.select("key", "sub").distinct(), "key", "sub")
    state = written(parts.join(names, ["key", "sub"]).select("row", "n", "pos", "name"), "level")
    done = [state.where("n = 1").select("row", "n", "name")]
    longest, width = rows.agg(F.max("n")).first()[0] or 1, 1
    while width < longest:
        # Adjacent pairs; a last one without a partner is paired with no name.
        half = F.floor(F.col("pos") / 2).cast("int")
        odd = F.col("pos") % 2 == 1
        pairs = state.where(F.col("n") > width).groupBy("row", "n", half.alias("pos")).agg(F.max(F.when(~odd, F.col("name"))).alias("a"), F.coalesce(F.max(F.when(odd, F.col("name"))), F.lit(-1)).alias("b"))
        pairs = written(pairs, "pairs")
        names = ranked(pairs.select("a", "b").distinct(), "a", "b")
        state = written(pairs.join(names, ["a", "b"]).select("row", "n", "pos", "name"), "level")
        width *= 2
        done.append(state.where((F.col("n") <= width) & (F.col("n") > width // 2)).select("row", "n", "name"))
    named = done[0]
    for d in done[1:]:
        named = named.unionByName(d)
    return rows.drop("keys", "n").join(named, "row")


def exact_dedup(docs: DataFrame, block_bytes: int = BLOCK_BYTES, key: Callable[[Column], Column] = F.xxhash64) -> DataFrame:
    """(doc_id, keep_id, group_size, kept, text_sha256) for each row; the longest original stays, then the smallest id."""
    known = written(identities(docs, block_bytes, key), "identities")
    first = F.min(F.struct((-F.col("chars")).alias("c"), F.col("doc_id").isNull().alias("no_id"), "doc_id", "row"))
    groups = known.groupBy("n", "name").agg(first.alias("best"), F.count("*").alias("group_size")).where("group_size > 1")
    groups = written(groups.select("n", "name", F.col("best.doc_id").alias("keep_id"), F.col("best.row").alias("keep_row"), "group_size"), "groups")
    alone = F.col("group_size").isNull()
    return known.join(groups, ["n", "name"], "left").select(
        "doc_id", F.when(alone, F.col("doc_id")).otherwise(F.col("keep_id")).alias("keep_id"), F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"),
        (alone | (F.col("row") == F.col("keep_row"))).alias("kept"), F.col("sha256").alias("text_sha256"),
    )


def op6_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(table(spark, sf_dir, "documents"))


OP6_SQL = """
WITH t AS (
  SELECT doc_id, coalesce(length(text), 0) AS chars,
         replace(replace(replace(replace(replace(replace(coalesce(text, ''), ' ', ''), chr(9), ''), chr(10), ''), chr(11), ''), chr(12), ''), chr(13), '') AS body
  FROM documents),
k AS (
  SELECT doc_id, body, first_value(doc_id) OVER (PARTITION BY body ORDER BY chars DESC, doc_id) AS keep_id,
         count(*) OVER (PARTITION BY body) AS group_size
  FROM t)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, sha256(body) AS text_sha256 FROM k
"""
