import os
import zlib

import numpy as np
from tilecube import _tokenizer_assets
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from tokenizers import Tokenizer

import corpus_pipeline as P
from tests.llm import test_decontamination as dec
from tests.llm import test_near_dedup as near
from tilecube.llm import mixing, token_output
from tilecube.llm.common import shared_dir, table, written, written_order
from tilecube.llm.language_id import op4_language_id

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def test_each_stage_equals_brute_force(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    steps = [docs]
    for name, stage in P.STAGES:
        steps.append(written(stage(spark, steps[-1], sf_dir), name))
    rows = [sorted(map(tuple, s.select(*COLUMNS).collect())) for s in steps[:-1]]
    assert all(s.columns == COLUMNS for s in steps[:-1])
    for before, after in zip(rows, rows[1:], strict=False):
        assert set(after) < set(before) or after == before
    ids = [{r[0] for r in x} for x in rows]
    assert ids[1] == {r.doc_id for r in op4_language_id(spark, sf_dir).collect() if not r.rejected}
    assert ids[2] == {r[0] for r in near.brute([r[:2] for r in rows[1]], 5) if r[3]}
    items = [tuple(r) for r in table(spark, sf_dir, "benchmark").select("item_id", "text").collect()]
    assert ids[3] == {r[0] for r in dec.brute([r[:2] for r in rows[2]], items) if not r[-1]}
    assert ids[4] == {r.doc_id for r in mixing.schedule(steps[3]).collect() if r.in_mix}
    lib = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    start, want = 0, set()
    for i, text, *_ in rows[4]:
        x = np.array([*lib.encode(text, add_special_tokens=False).ids, 2], "<u4")
        want.add((i, start, len(x), zlib.crc32(x.tobytes())))
        start += len(x)
    assert {(r.doc_id, r.start, r.n_tokens, r.ids_crc32) for r in steps[-1].collect()} == want
    assert len(ids[4]) > 0.2 * len(ids[0])


def test_nulls_and_repeats_pass(spark, sf_dir):
    odd = spark.createDataFrame([(None, None, None, None, None), (1, "the and that with this from there are words", "en", None, 1), (1, "the and that with this from there are words", "en", None, 1), (2, "", "en", "s", 0)], "doc_id long, text string, lang string, source string, n_chars long")
    for docs in (odd, odd.limit(0)):
        for name, stage in P.STAGES:
            docs = written(stage(spark, docs, sf_dir), name)
        docs.count()


@pytest.fixture
def many_files(spark):
    """Small tables too are written in several files."""
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    yield
    spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")


def test_token_files_are_in_the_order_of_the_mix(spark, many_files):
    sf = "/root/testdata/sf0.01"
    docs = table(spark, sf, "documents")
    plan = mixing.schedule(docs).orderBy("slot", "h", "tie").collect()
    order = [r.doc_id for r in plan]
    assert len({r.slot for r in plan}) > 10 and order != sorted(order)
    mix = written(P.keep_the_mix(spark, docs, sf), "mixing")
    rows = P.write_token_files(spark, mix, sf).collect()
    stream = sorted(rows, key=lambda r: r.mix_start)
    assert [r.doc_id for r in stream] == order
    for sort, start in ((stream, "mix_start"), (sorted(rows, key=lambda r: r.doc_id), "start")):
        assert [r[start] for r in sort] == np.cumsum([0, *(r.n_tokens for r in sort)])[:-1].tolist()
    path = shared_dir(spark, "tokens")
    token_output.write_tokens(mix, path, _tokenizer_assets.path(P.TOKENIZER), order=written_order())
    files = token_output.read_tokens(spark, path).select("doc_id", "file_no", "file_start").collect()
    assert [r.doc_id for r in sorted(files, key=lambda r: r[1:])] == order and len({r.file_no for r in files}) > 1


def test_order_of_written_files(spark, tmp_path):
    for i, no in enumerate(("00002", "99999", "100000")):
        pq.write_table(pa.table({"x": [2 * i, 2 * i + 1]}), os.path.join(tmp_path, f"part-{no}-a-c000.snappy.parquet"))
    got = spark.read.parquet(str(tmp_path)).orderBy(*written_order())
    assert [r.x for r in got.collect()] == list(range(6))
    odd = [(None, None, "en", None, 0), (3, "the words", "en", "s", 9), (3, "the words", "en", "s", 9), (1, "", "en", "t", 0)]
    df = written(spark.createDataFrame(odd, "doc_id long, text string, lang string, source string, n_chars long"), "odd")
    rows = sorted(P.write_token_files(spark, df, "").collect(), key=lambda r: r.start)
    assert [r.doc_id for r in rows] == [None, 1, 3, 3] and [r.start for r in rows] == [0, 1, 2, 2 + rows[2].n_tokens]
    assert sorted(r.mix_start for r in rows)[0] == 0 and P.write_token_files(spark, written(df.limit(0), "none"), "").count() == 0
