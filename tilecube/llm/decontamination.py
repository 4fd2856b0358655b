"""Benchmark decontamination: a prefix-filtered set join that finds whole windows of items in documents.

An item is cut into windows of `window` consecutive words (a shorter item is one window). A window's shingles are its runs of `shingle`
words. A document that holds the window holds all of them; hence, with threshold one, the prefix that has to be joined is a
single shingle, and the rarest is the best. So shingles get their document frequency over the whole corpus,
windows with a shingle that occurs nowhere are left out, and only the rarest shingle of each other window is
looked up in the documents. A match gives the one place where the window would start; places before the text or too near its
end are dropped (the positional and length bounds), and the words there are compared.

Only DataFrame operations, and one pass over the texts. Every place of a text gets its shingles' hashes, which meet the benchmark's shingles in the
same task, as these are broadcast; only places that match go on, each with the few words that a window over it may
take. Frequencies, prefixes and comparisons work on these. A benchmark with more than `inline` distinct shingles isn't broadcast: the words of the texts are
written once, places are dealt by hash to meet the shingles, and those that match fetch their words. Both ways give the same rows.

Defined results: null text has no words; items without an id or a word have no window; rows with equal ids
are documents of their own; other columns aren't read (`clean_only` hands them on); an empty table on either side gives no hits.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecube.llm.common import dropped, table, unused, written

WINDOW, SHINGLE = 10, 5
#: A shingle takes some 32 bytes of a broadcast, so 64 MB at most.
INLINE = 2_000_000
#: Stands for a hash in the one row that each document has besides those of its matches.
DOCUMENT = 0
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Fixed value: what a word is, once A-Z are lower case.
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def words(text: Column) -> Column:
    """The words of a text. Where all characters are ASCII the built-in lower() does the same and is faster."""
    t = F.coalesce(text, F.lit(""))
    low = F.when(F.octet_length(t) == F.length(t), F.lower(t)).otherwise(F.translate(t, UPPER, LOWER))
    return F.regexp_extract_all(low, F.lit(WORD), F.lit(0))


def windows_of(items: DataFrame, window: int = WINDOW) -> DataFrame:
    """(item_id as text, words of a window): each distinct one once."""
    w = items.where("item_id is not null").select(F.col("item_id").cast("string").alias("item_id"), words(F.col("text")).alias("w")).where(F.size("w") > 0)
    starts = F.explode(F.sequence(F.lit(1), F.greatest(F.lit(1), F.size("w") - window + 1)))
    return w.select("item_id", "w", starts.alias("i")).select("item_id", F.slice("w", F.col("i"), window).alias("words")).distinct()


def shingles_of(windows: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """(words, k, at, h) of each distinct window: every shingle's size, place and hash."""
    k = F.least(F.lit(shingle), F.size("words"))
    one = windows.select("words").distinct().withColumn("k", k)
    at = F.posexplode(F.transform(F.sequence(F.lit(1), F.size("words") - F.col("k") + 1), lambda i: F.xxhash64(F.slice("words", i, F.col("k")))))
    return one.select("words", "k", at.alias("at", "h"))


def place_hashes(ws: Column, sizes: list[int]) -> Column:
    """One array: DOCUMENT, then for each size in turn the hashes of the shingles from each word on."""

    def of_size(k: int) -> Column:
        every = F.transform(F.sequence(F.lit(0), F.size(ws) - k), lambda i: F.xxhash64(*(F.get(ws, i + j) for j in range(k))))
        return F.when(F.size(ws) >= k, every).otherwise(F.array().cast("array<bigint>"))

    return F.concat(F.array(F.lit(DOCUMENT).cast("bigint")), *(of_size(k) for k in sizes))


def place_of(i: Column, n: Column, sizes: list[int]) -> Column:
    """The word at which the shingle with number i of a text's array starts; -1 for its first entry."""
    pos, before = F.lit(-1), F.lit(1)
    for k in sizes:
        many = F.greatest(n - (k - 1), F.lit(0))
        pos = F.when((i >= before) & (i < before + many), i - before).otherwise(pos)
        before = before + many
    return pos.cast("int")


def found_places(docs: DataFrame, looked_for: DataFrame, sizes: list[int], left: int, window: int, broadcast: bool) -> DataFrame:
    """(row, doc_id, n_words, pos, h, from, around): a row for each document (pos -1), and one for each place with a shingle looked for.

    `around` holds the words from `from` on that a window over the place may take.
    """
    texts = docs.select("doc_id", words(F.col("text")).alias("w"))
    # The row's number in the same step keeps filters on the array from being worked out a second time below it.
    spelled = texts.select(F.monotonically_increasing_id().alias("row"), "doc_id", "w", place_hashes(F.col("w"), sizes).alias("hs"))
    wanted = looked_for.select("h").union(docs.sparkSession.range(1).select(F.lit(DOCUMENT).cast("bigint").alias("h"))).distinct()
    if broadcast:
        each = spelled.select("row", "doc_id", "w", F.posexplode("hs").alias("i", "h"))
        met = each.join(F.broadcast(wanted), "h")
    else:
        known = written(spelled, "words")
        each = known.select("row", F.posexplode("hs").alias("i", "h"))
        met = each.join(wanted, "h", "left_semi").join(known.select("row", "doc_id", "w"), "row")
    n = F.size("w")
    placed = met.select("row", "doc_id", "w", "h", n.alias("n"), place_of(F.col("i"), n, sizes).alias("pos")).where((F.col("pos") < 0) | (F.col("h") != DOCUMENT))
    first = F.greatest(F.col("pos") - left, F.lit(0))
    of_place = F.col("pos") >= 0
    return placed.select(
        "row", F.when(~of_place, F.col("doc_id")).alias("doc_id"), F.when(~of_place, F.col("n")).cast("long").alias("n_words"), "pos", "h",
        F.when(of_place, first).alias("from"), F.when(of_place, F.slice("w", first + 1, F.lit(window + left))).alias("around"),
    )


def match_windows(docs: DataFrame, items: DataFrame, window: int = WINDOW, shingle: int = SHINGLE, inline: int = INLINE) -> DataFrame:
    """(row, doc_id, n_words, hits) for each document; hits: structs (start, size, items) of window occurrences, or an empty list."""
    windows = written(windows_of(items, window), "windows")
    shingles = written(shingles_of(windows, shingle), "shingles")
    looked_for = written(shingles.select("h").distinct(), "lookup")
    small = looked_for.count() <= inline
    sizes = sorted(r["k"] for r in shingles.select("k").distinct().collect())  # at most `shingle` of them
    left = max(window - shingle, 0)
    found = written(found_places(docs, looked_for, sizes, left, window, small), "places")
    places = found.where("pos >= 0")
    # A document counts once for each of its shingles, whatever its number of places.
    frequency = written(places.select("row", "h").distinct().groupBy("h").agg(F.count("*").alias("df")), "frequency")
    # Windows of which every shingle occurs, each with its rarest.
    rated = shingles.join(frequency, "h", "left").groupBy("words").agg(F.bool_and(F.col("df").isNotNull()).alias("all"), F.min(F.struct("df", "at", "h")).alias("p")).where("all")
    whose = windows.groupBy("words").agg(F.collect_set("item_id").alias("items"))
    prefixes = written(rated.join(whose, "words").select(F.col("p.h").alias("h"), F.col("p.at").alias("at"), "words", "items"), "prefixes")
    dropped(frequency, looked_for, shingles, windows)
    pairs = places.select("row", "pos", "h", "from", "around").join(prefixes, "h")
    start, size = F.col("pos") - F.col("at"), F.size("words")
    same = (start >= 0) & (F.slice("around", F.greatest(start - F.col("from"), F.lit(0)) + 1, size) == F.col("words"))
    hits = pairs.where(same).select("row", F.struct(start.cast("int").alias("start"), size.cast("int").alias("size"), "items").alias("hit")).groupBy("row").agg(F.collect_set("hit").alias("hits"))
    none = F.array().cast("array<struct<start:int,size:int,items:array<string>>>")
    return found.where("pos < 0").select("row", "doc_id", "n_words").join(hits, "row", "left").withColumn("hits", F.coalesce("hits", none))


def contamination(docs: DataFrame, items: DataFrame, **options) -> DataFrame:
    """(doc_id, n_words, n_hit, n_items, item_ids, contaminated) for each row; doc_id may be of any type."""
    got = match_windows(docs, items, **options)
    places = F.flatten(F.transform("hits", lambda x: F.sequence(x["start"], x["start"] + x["size"] - 1)))
    ids = F.array_sort(F.array_distinct(F.flatten(F.transform("hits", lambda x: x["items"]))))
    return got.select("doc_id", "n_words", F.size(F.array_distinct(places)).cast("long").alias("n_hit"), ids.alias("item_ids")).select(
        "doc_id", "n_words", "n_hit", F.size("item_ids").cast("long").alias("n_items"), "item_ids", (F.col("n_hit") > 0).alias("contaminated")
    )


def clean_only(docs: DataFrame, items: DataFrame, **options) -> DataFrame:
    """The documents without a hit, with all their columns. Of rows with the same id, or none, only those whose own text is hit go."""
    bad_id, bad_text, own_text = unused(docs, "bad_id", "bad_text", "own_text")
    text_hash = F.xxhash64("text")
    keyed = docs.select(F.struct("doc_id", text_hash.alias("t")).alias("doc_id"), "text")
    bad = contamination(keyed, items, **options).where("contaminated").select(F.col("doc_id.doc_id").alias(bad_id), F.col("doc_id.t").alias(bad_text)).distinct()
    rows = docs.withColumn(own_text, text_hash)
    return rows.join(bad, rows["doc_id"].eqNullSafe(F.col(bad_id)) & (F.col(own_text) == F.col(bad_text)), "left_anti").select(*docs.columns)


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return got.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.array_join("item_ids", ","), 256).alias("items_sha256"), "contaminated")


OP2_SQL = r"""
WITH dw AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
  FROM documents),
bw AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
  FROM benchmark WHERE item_id IS NOT NULL),
wins AS (
  SELECT DISTINCT item_id, w[i:i + 9] AS words FROM (SELECT item_id, w, unnest(generate_series(1, greatest(1, len(w) - 9))) AS i FROM bw WHERE len(w) > 0)),
sizes AS (SELECT DISTINCT len(words) AS k FROM wins),
pos AS (SELECT doc_id, k, i, w[i:i + k - 1] AS words FROM (SELECT doc_id, w, k, unnest(generate_series(1, len(w) - k + 1)) AS i FROM dw, sizes WHERE len(w) >= k)),
hits AS (SELECT p.doc_id, p.i, p.k, b.item_id FROM pos p JOIN wins b ON p.words = b.words),
n AS (SELECT doc_id, count(DISTINCT q) AS n_hit FROM (SELECT doc_id, unnest(generate_series(i, i + k - 1)) AS q FROM hits) GROUP BY doc_id),
it AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS ids FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS item FROM hits) GROUP BY doc_id)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, coalesce(n.n_hit, 0)::BIGINT AS n_hit, coalesce(it.n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(it.ids, '')) AS items_sha256, coalesce(n.n_hit, 0) > 0 AS contaminated
FROM dw d LEFT JOIN n USING (doc_id) LEFT JOIN it USING (doc_id)
"""
