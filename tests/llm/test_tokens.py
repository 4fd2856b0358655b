import json
import random

import numpy as np
from tilecube import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from tilecube.llm.pretokens import code_points, token_starts
from tilecube.llm.token_counts import PairMerger, count_tokens, op9_token_counts

PATH = _tokenizer_assets.path("byte_bpe_50k.json")
CASES = [
    "", " ", "  a", "a  ", "it's we'll I'M 'save '' 's", "x'\n're", " 'll", "a\n\n b\t\tc 　d", "éà 12³ ½", "<|endoftext|>", "a<|endoftext|> <|endoftext|>b",
    "日本語 テスト", "🙂🙂 ok", "\x1c\x1d a\x85b​c", "a" * 3000, "don'tré 'd'd", "﻿́é",
]


def rand_text(rng):
    pool = "ab'stremvld  \n\t.,!12é日🙂 ́<|endoftext|>"
    return "".join(rng.choice(pool) for _ in range(rng.randrange(60)))


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(PATH)


def test_split_equals_library(library):
    rng = random.Random(1)
    texts = [t for t in CASES + [rand_text(rng) for _ in range(800)]]
    cp, ends = code_points(texts)
    starts = set(token_starts(cp, ends).tolist())
    for t, a in zip(texts, ends[:-1].tolist(), strict=True):
        want = {a + s for _, (s, e) in library.pre_tokenizer.pre_tokenize_str(t) if e > s}
        assert {s for s in starts if a <= s < a + len(t)} == want, repr(t)


def test_classes_equal_library(library):
    """Every assigned code point joins a letter, a number or a sign as in the library."""
    import unicodedata

    texts = [f"a{chr(c)}1" for c in range(0x110000) if not 0xD800 <= c < 0xE000 and unicodedata.category(chr(c)) != "Cn"][::37]
    cp, ends = code_points(texts)
    starts = np.split(token_starts(cp, ends), np.searchsorted(token_starts(cp, ends), ends[1:-1]))
    for t, a, s in zip(texts, ends[:-1].tolist(), starts, strict=True):
        assert [x - a for x in s.tolist()] == [x for _, (x, e) in library.pre_tokenizer.pre_tokenize_str(t)], repr(t)


def test_counts_equal_library(library):
    rng = random.Random(2)
    texts = CASES + [rand_text(rng) for _ in range(500)]
    want = [len(library.encode(t, add_special_tokens=False).ids) for t in texts]
    assert PairMerger(PATH).counts(texts).tolist() == want


def test_count_operator(spark):
    rows = [(1, "hello world", "x"), (1, "hello world", "x"), (None, None, None), (3, "", "y")]
    df = spark.createDataFrame(rows, "doc_id long, text string, n_tokens string")
    got = sorted((r.doc_id or -1, r.n_bytes, r.n_tokens, r.over_limit) for r in count_tokens(df, PATH, limit=1).collect())
    assert got == [(-1, 0, 0, False), (1, 11, 2, True), (1, 11, 2, True), (3, 0, 0, False)]
    assert count_tokens(df.limit(0), PATH).count() == 0


def test_every_code_point_counts_as_in_library(library):
    """All code points of the first planes, assigned or not, between a letter, a digit and a sign; further planes in steps."""
    points = [c for c in range(0x40000) if not 0xD800 <= c < 0xE000] + list(range(0x40000, 0x110000, 97)) + list(range(0xE0000, 0xE0200))
    texts = ["".join(f"b{chr(c)}7{chr(c)}?{chr(c)}'s " for c in points[a : a + 64]) for a in range(0, len(points), 64)]
    want = [len(e.ids) for e in library.encode_batch_fast(texts, add_special_tokens=False)]
    assert PairMerger(PATH).counts(texts).tolist() == want
    assert PairMerger(PATH).counts([".\u1c8a.\u1c8a's"]).tolist() == [len(library.encode(".\u1c8a.\u1c8a's", add_special_tokens=False).ids)]


def test_query_equals_library(spark, sf_dir, library):
    docs = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").collect()}
    got = op9_token_counts(spark, sf_dir).collect()
    assert len(got) == len(docs)
    for r in got:
        n = len(library.encode(docs[r.doc_id], add_special_tokens=False).ids)
        assert (r.n_bytes, r.n_tokens, r.over_limit) == (len(docs[r.doc_id].encode()), n, n > 512)


@pytest.mark.parametrize("change", [{"normalizer": {"type": "NFC"}}, {"pre_tokenizer": {"type": "ByteLevel", "add_prefix_space": True}}, {"pre_tokenizer": None}])
def test_other_shapes_are_refused(tmp_path, change):
    with open(PATH, encoding="utf-8") as f:
        spec = json.load(f) | change
    other = tmp_path / "t.json"
    other.write_text(json.dumps(spec))
    with pytest.raises(ValueError):
        PairMerger(str(other))
    with pytest.raises(ValueError):
        PairMerger(_tokenizer_assets.path("word_bpe_49k.json"))
