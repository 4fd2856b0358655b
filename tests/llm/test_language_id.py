import zlib

from tilecube.llm import language_id as L


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.01"
    truth = {r.doc_id: r.lang for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang").collect()}
    rows = L.op4_language_id(spark, sf).collect()
    assert len(rows) == len(truth)
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and 0 <= r.score <= 1 for r in rows)
    held = [r for r in rows if r.held_out]
    assert sum(r.lang_pred == truth[r.doc_id] for r in held) / len(held) > 0.96
    assert sum(r.rejected for r in rows) / len(rows) < 0.03


def test_special_cases(spark):
    rows = [(i, "the and that with this from here there", "en", "s") for i in range(12)] + [(i, "der und das mit von nicht eine schon", "de", "s") for i in range(20, 32)]
    odd = [(100, None, "en", "s"), (101, "", "en", "s"), (102, "123 !!", None, "s"), (None, "the and that with", "en", "s"), (103, "x", None, "s"), (103, "x", None, "s")]
    df = spark.createDataFrame(rows + odd, "doc_id long, text string, lang string, score string")
    d = L.learn(df)
    assert set(d) == {"en", "de"}
    got = L.identify(df, d, keep=("lang",)).collect()
    by = {r.doc_id: r for r in got}
    assert len(got) == len(rows) + len(odd)
    assert all(by[i].lang_pred == "und" and by[i].rejected and by[i].score == 0 for i in (100, 101, 102))
    assert by[103].rejected and by[None].lang_pred == "en" and by[25].lang_pred == "de"
    assert L.learn(df.limit(0)) == {} and L.identify(df.limit(0), d).count() == 0
    assert {r.lang_pred for r in L.identify(df, {}).collect()} == {"und"}


def test_long_text_is_read_to_its_end():
    d = {"en": L.plain("the and that with this from here there"), "de": L.plain("der und das mit von nicht eine schon")}
    p = L.compressors(d)
    text = "the and that with this " * 10 + "der und das nicht schon von eine " * 3000
    assert L.decide(text, p, 0.0)[0] == "de"


def test_learning_reads_pieces_of_whole_texts(spark):
    """A header in another language at the start of each text doesn't make up the dictionary."""
    head = "the and that with this from here there " * 40
    rows = [(i, head + "der und das mit von nicht eine schon " * 400, "de") for i in range(20)] + [(i, "the and that with this " * 9, "en") for i in range(30, 50)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    d = L.learn(df)
    assert d["de"].count(b"nicht") > 100 and d["en"].count(b"that") > 50
    one = df.select(L.spread_pieces(df.text, 3, 5).alias("p")).first().p.split(" ", 1)
    assert one[0] == head[:3] and df.select(L.spread_pieces(df.text, 3, 5).alias("p")).first().p.endswith("chon ")
    import pytest

    with pytest.raises(ValueError):
        L.learn(df, most_languages=1)


def test_query_equals_plain_loop(spark, sf_dir):
    """The whole query against a loop that compresses each text with each dictionary anew."""
    import zstandard

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    d = L.learn(docs)
    by = {r.doc_id: r for r in L.op4_language_id(spark, sf_dir).collect()}
    for r in docs.select("doc_id", "text").collect():
        if not r.text or not any(c.isalpha() for c in r.text):
            assert by[r.doc_id].lang_pred == "und" and by[r.doc_id].score == 0
            continue
        data, total = L.plain(r.text), {}
        for x, content in d.items():
            z = zstandard.ZstdCompressor(level=L.LEVEL, dict_data=zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT), write_checksum=False, write_content_size=False, write_dict_id=False)
            total[x] = sum(len(z.compress(data[i : i + L.PIECE_BYTES])) for i in range(0, len(data), L.PIECE_BYTES))
        best = min(total.values())
        assert by[r.doc_id].lang_pred == next(x for x in d if total[x] == best)
        assert by[r.doc_id].rejected == (1 - best / max(1, sorted(total.values())[1]) < L.MIN_MARGIN)
