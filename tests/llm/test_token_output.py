import glob
import random
import zlib

import numpy as np
from tilecube import _tokenizer_assets
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from tokenizers import Tokenizer

from tests.llm.test_tokens import CASES, PATH, rand_text
from tilecube.llm.common import shared_dir
from tilecube.llm import token_output as T
from tilecube.llm.token_output import LibraryEncoder, op3_token_output, read_tokens, token_digests, token_places, write_tokens


def test_encoder_equals_library():
    lib = Tokenizer.from_file(PATH)
    rng = random.Random(3)
    texts = CASES + [rand_text(rng) for _ in range(400)]
    ids, n = LibraryEncoder(PATH).encode(texts, 2)
    want = [lib.encode(t, add_special_tokens=False).ids + [2] for t in texts]
    assert n.tolist() == [len(w) for w in want] and ids.tolist() == [x for w in want for x in w]


def test_query_round_trip(spark, sf_dir):
    lib = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    docs = sorted((r.doc_id, r.text or "") for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").collect())
    got = {r.doc_id: r for r in op3_token_output(spark, sf_dir).collect()}
    start = 0
    for i, t in docs:
        ids = np.array(lib.encode(t, add_special_tokens=False).ids + [2], "<u4")
        assert (got[i].start, got[i].n_tokens, got[i].ids_crc32) == (start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)


def test_files_and_special_cases(spark):
    rows = [(i, f"word {i} " * 30, "x") for i in range(200)] + [(None, None, None), (7, "again", "y"), (7, "again", "y")]
    df = spark.createDataFrame(rows, "doc_id long, text string, n_tokens string")
    path = shared_dir(spark, "t")
    write_tokens(df, path, PATH, page_rows=20)
    got = token_digests(spark, path)
    assert got.count() == 203 and got.groupBy().sum("n_tokens").first()[0] == read_tokens(spark, path).selectExpr("sum(size(ids))").first()[0]
    rows = got.orderBy("start").collect()
    assert rows[0].doc_id is None and all(a.start + a.n_tokens == b.start for a, b in zip(rows, rows[1:], strict=False))
    assert sorted(map(tuple, token_places(spark, path).select("start", "n_tokens").collect())) == [(r.start, r.n_tokens) for r in rows]
    meta = pq.ParquetFile(sorted(glob.glob(f"{path.removeprefix('file://')}/*.parquet"))[-1]).metadata.row_group(0)
    ids = [meta.column(i) for i in range(meta.num_columns) if "ids" in meta.column(i).path_in_schema][0]
    assert "RLE_DICTIONARY" in ids.encodings or "PLAIN_DICTIONARY" in ids.encodings
    assert ids.has_offset_index
    delta = shared_dir(spark, "t")
    write_tokens(df, delta, PATH, encoding="delta")
    assert sorted(map(str, token_digests(spark, delta).collect())) == sorted(map(str, got.collect()))
    none = shared_dir(spark, "t")
    write_tokens(df.limit(0), none, PATH)
    assert token_digests(spark, none).count() == 0


def test_other_tokenizers_and_names(spark):
    lib = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    ids, n = LibraryEncoder(_tokenizer_assets.path("word_bpe_49k.json")).encode(["Some Words", "", "x y"], 2)
    want = [lib.encode(t, add_special_tokens=False).ids + [2] for t in ("Some Words", "", "x y")]
    assert n.tolist() == [len(w) for w in want] and ids.tolist() == [x for w in want for x in w]
    df = spark.createDataFrame([(1, "a", 5, "k")], "doc_id long, text string, ids int, lang string")
    with pytest.raises(ValueError):
        write_tokens(df, shared_dir(spark, "t"), PATH, keep=("ids",))


def test_pages_are_read_selectively(spark):
    """A look-up of one document reads a page or two of its file, by the page index, and its ids are right."""
    df = spark.range(0, 40_000, numPartitions=1).selectExpr("id AS doc_id", "concat('word ', id, ' and another') AS text").coalesce(1)
    path = shared_dir(spark, "t")
    write_tokens(df, path, PATH, page_rows=50)
    one = read_tokens(spark, path).where("doc_id = 12345").select("doc_id", "ids")
    lib = Tokenizer.from_file(PATH)
    assert [r.ids for r in one.collect()] == [lib.encode("word 12345 and another", add_special_tokens=False).ids + [2]]
    plan = one._jdf.queryExecution().executedPlan()
    nodes, read = [plan], 0
    while nodes:
        p = nodes.pop()
        if "Scan" in p.nodeName() and p.metrics().contains("numOutputRows"):
            read += p.metrics().apply("numOutputRows").value()
        nodes += [p.children().apply(i) for i in range(p.children().size())]
    assert 1 <= read <= 2000


def test_memory_is_bounded_within_a_partition(monkeypatch):
    """Of a large batch only a group's texts are taken out at once, freed memory goes back between groups, and few pre-tokens may be kept."""
    texts = [" ".join(f"w{i}x{k}" for k in range(40)) for i in range(300)] + [None, "", "end"]
    seen, trims = [], []
    library = T.encoder(PATH, 500)
    monkeypatch.setattr(T, "GROUP_BYTES", 2000)
    monkeypatch.setattr(T, "given_back", lambda: trims.append(len(seen)))
    encode = library.encode
    monkeypatch.setattr(library, "encode", lambda some, end: seen.append(sum(map(len, some))) or encode(some, end))
    made = pa.Table.from_batches(T.token_batches([pa.record_batch([pa.array(range(len(texts))), pa.array(texts)], ["doc_id", "text"])], library, 2, 7)).to_pylist()
    lib = Tokenizer.from_file(PATH)
    assert [r["ids"] for r in made] == [lib.encode(t or "", add_special_tokens=False).ids + [2] for t in texts]
    assert [r["file_start"] for r in made] == np.cumsum([0, *(len(r["ids"]) for r in made)])[:-1].tolist() and {r["file_no"] for r in made} == {7}
    assert max(seen) <= 2000 and sum(seen) == sum(len(t or "") for t in texts) and len(trims) == len(seen) // T.GROUPS_KEPT > 1
    assert len(library.cache.known) + len(library.cache.older) < 3000 < len({w for t in texts for w in (t or "").split()})
