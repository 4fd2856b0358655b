"""Language ID by compression: a text belongs to the language whose dictionary makes it smallest.

Each language has a raw-content zstandard dictionary cut from labelled texts. A text is cut into pieces of bytes, each
of which is compressed anew with every dictionary, so that also in a long text the dictionary counts and
not the text's own past. The language with the smallest sum wins. When the runner-up is nearly
as small, the decision is rejected (`rejected`), though the best guess is still named.

Bounds: per language `per_language` documents are learned from, of each `pieces` pieces of `piece_chars` characters spread evenly from its
start to its end (a text no longer than these is taken whole), and `dict_bytes` of all of them. Everything else sees whole texts.
More than `most_languages` different labels are taken for an error and raised. Digits and signs aren't compressed.

Defined results: null texts and texts without a letter are `und` with score 0 and rejected; without any
labelled row every text is; equal sizes go to the language with most labelled rows, then to the first by name; repeated rows are
predicted each; columns other than id, text and, to learn, the label aren't read.
"""

from __future__ import annotations

import math

import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecube.llm.common import held_out, per_batch, table, taken
from tilecube.llm.samples import smallest_by_hash

PER_LANGUAGE, DICT_BYTES, PIECE_BYTES, LEVEL = 96, 64 << 10, 4096, 6
PIECES, PIECE_CHARS = 8, 128
MOST_LANGUAGES = 1000
MIN_MARGIN = 0.005
UNDECIDED = "und"
_compressors: dict[int, list] = {}
#: ASCII bytes that aren't lower-case letters (texts are lower-cased before) become spaces.
LETTERS_ONLY = bytes(b if b > 127 or 97 <= b <= 122 else 32 for b in range(256))


def plain(text: str) -> bytes:
    """The words of a text in lower case: digits and signs tell little of a language."""
    return b" ".join(text.lower().encode().translate(LETTERS_ONLY).split())


def spread_pieces(text: Column, pieces: int, piece_chars: int) -> Column:
    """Pieces of a text at even distances, the first at its start and the last at its end; a shorter text as it is."""
    far = F.length(text) - piece_chars
    at = F.transform(F.sequence(F.lit(0), F.lit(pieces - 1)), lambda i: F.substring(text, (F.floor(far * i / max(1, pieces - 1)) + 1).cast("int"), F.lit(piece_chars)))
    return F.when(F.length(text) <= pieces * piece_chars, text).otherwise(F.concat_ws(" ", at))


def learn(docs: DataFrame, per_language: int = PER_LANGUAGE, dict_bytes: int = DICT_BYTES, pieces: int = PIECES, piece_chars: int = PIECE_CHARS, most_languages: int = MOST_LANGUAGES) -> dict[str, bytes]:
    """Dictionaries by language, from documents that aren't held out and have a label and a letter."""
    rows = docs.where(~held_out(F.col("doc_id")) & F.col("lang").isNotNull() & F.col("text").rlike(r"\p{L}"))
    counts = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).limit(most_languages + 1).collect()}
    if len(counts) > most_languages:
        raise ValueError(f"more than {most_languages} languages; the label column seems wrong")
    parts: dict[str, list[bytes]] = {x: [] for x in counts}
    sample = rows.select("doc_id", "lang", spread_pieces(F.col("text"), pieces, piece_chars).alias("text"))
    for r in smallest_by_hash(sample, "lang", dict.fromkeys(counts, per_language), counts):
        parts[r["lang"]].append(plain(r["text"]))
    return {x: b" ".join(parts[x])[:dict_bytes] for x in sorted(parts, key=lambda x: (-counts[x], x)) if parts[x]}


def compressors(dictionaries: dict[str, bytes]) -> list:
    """A compressor for each language, kept for the process."""
    key = hash(tuple(dictionaries.items()))
    if key not in _compressors:
        _compressors.clear()
        made = []
        for x, data in dictionaries.items():
            d = zstandard.ZstdCompressionDict(data, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            d.precompute_compress(level=LEVEL)
            made.append((x, zstandard.ZstdCompressor(level=LEVEL, dict_data=d, write_checksum=False, write_content_size=False, write_dict_id=False)))
        _compressors[key] = made
    return _compressors[key]


def sizes(text: str, packers: list, piece: int = PIECE_BYTES) -> list[int]:
    data = plain(text)
    pieces = [data[i : i + piece] for i in range(0, len(data), piece)]
    return [sum(len(c.compress(p)) for p in pieces) for _, c in packers]


def decide(text: str | None, packers: list, min_margin: float) -> tuple[str, float, bool]:
    """(language, score, rejected)."""
    if not packers or not text or not any(map(str.isalpha, text)):
        return UNDECIDED, 0.0, True
    got = sizes(text, packers)
    best = min(range(len(got)), key=got.__getitem__)
    others = [n for i, n in enumerate(got) if i != best]
    margin = 1 - got[best] / max(1, min(others)) if others else 1.0
    return packers[best][0], 1 - 0.5 * math.exp(-margin / 0.02), margin < min_margin


def identify(docs: DataFrame, dictionaries: dict[str, bytes], min_margin: float = MIN_MARGIN, keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, *keep, lang_pred, score, rejected) for each row; every task gets the dictionaries, languages times dict_bytes at most."""
    rows = docs.select("doc_id", *keep, F.col("text").alias("_whole"))
    fields = rows.schema.fields[:-1]

    def fn(b: pa.RecordBatch) -> pa.RecordBatch:
        packers = compressors(dictionaries)
        lang, score, rejected = zip(*(decide(t, packers, min_margin) for texts in taken(b.column(len(fields))) for t in texts), strict=True)
        made = [pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(rejected, pa.bool_())]
        return pa.record_batch([*b.columns[:-1], *made], [*b.schema.names[:-1], "lang_pred", "score", "rejected"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in fields)
    return per_batch(rows, fn, f"{schema}, lang_pred string, score double, rejected boolean")


def accepted(docs: DataFrame, dictionaries: dict[str, bytes], min_margin: float = MIN_MARGIN) -> DataFrame:
    """The documents whose language isn't rejected, with all their columns; texts pass through once."""
    at = docs.columns.index("text")

    def fn(b: pa.RecordBatch) -> pa.RecordBatch:
        packers = compressors(dictionaries)
        return b.filter(pa.array([not decide(t, packers, min_margin)[2] for texts in taken(b.column(at)) for t in texts]))

    return per_batch(docs, fn, docs.schema)


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    got = identify(docs, learn(docs))
    return got.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score", "rejected")
