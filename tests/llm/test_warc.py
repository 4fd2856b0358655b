import base64
import gzip
import hashlib
import os
import random

import pytest

from tilecube.llm import warc as W
from tilecube.llm.common import shared_dir


def brute(rows, least=0):
    """page_id, html -> the contract's answer."""
    heads = {}
    for i, t in rows:
        t = (t or "").encode()
        if i is not None:
            heads[t] = max(heads.get(t, i), i)
    out = []
    for i, t in rows:
        b = (t or "").encode()
        r = heads.get(b) if len(b) >= least and i is not None and heads.get(b) != i else None
        out.append((i, len(b), base64.b32encode(hashlib.sha1(b).digest()).decode(), "response" if r is None else "revisit", r))
    return sorted(out, key=str)


def test_query_equals_brute_force(spark, sf_dir):
    rows = [tuple(r) for r in spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "html").collect()]
    assert sorted(map(tuple, W.op1_warc(spark, sf_dir).collect()), key=str) == brute(rows)


CASES = [(1, "u", "same"), (2, "u\nv", "same"), (3, None, None), (4, "u", ""), (5, "u", "é\r\n\r\nx"), (5, "u", "é\r\n\r\nx"), (None, "u", "same"), (6, "u", "WARC/1.1\r\n" * 3000), (7, "u", None)]


@pytest.mark.parametrize("split", [37, 1000, 1 << 20])
def test_any_split_gives_each_record_once(spark, split):
    df = spark.createDataFrame([(*c, "x") for c in CASES], "page_id long, url string, html string, payload_digest string")
    files = W.write_archives(df.select("page_id", "url", "html"), shared_dir(spark, "warc"))
    got = W.read_archives(files, split, payload=True)
    rows = got.collect()
    assert sorted(((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in rows), key=str) == brute([(i, t) for i, _, t in CASES])
    assert {bytes(r.payload).decode() for r in rows if r.record_type == "response"} == {t or "" for _, _, t in CASES}
    least = W.write_archives(df.select("page_id", "url", "html"), shared_dir(spark, "warc"), least_bytes=5)
    got = W.read_archives(least, split).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
    assert sorted(map(tuple, got.collect()), key=str) == brute([(i, t) for i, _, t in CASES], 5)


def test_damage_and_false_magic(tmp_path):
    rng = random.Random(1)
    noise = bytes(rng.randrange(256) for _ in range(5000)) + W.MAGIC + b"\x00" * 30 + gzip.compress(b"no record")
    good = [W.record(i, "u", bytes(rng.randrange(256) for _ in range(3000)), None) for i in range(20)]
    data = good[0] + noise + b"".join(good[1:10]) + good[10][:50] + b"".join(good[11:])
    p = tmp_path / "a.warc.gz"
    p.write_bytes(data)
    for step in (501, 4096, len(data)):
        got = [W.page_number(f["warc-record-id"]) for a in range(0, len(data), step) for _, f, _ in W.records_of(str(p), a, min(a + step, len(data)))]
        assert got == [i for i in range(20) if i != 10]
    assert os.path.getsize(p) == len(data)


def test_no_pages(spark):
    df = spark.createDataFrame([], "page_id long, url string, html string")
    assert W.read_archives(W.write_archives(df, shared_dir(spark, "warc"))).count() == 0


def stored(data):
    """A gzip member that holds bytes as they are."""
    import zlib

    packer = zlib.compressobj(0, zlib.DEFLATED, 31)
    return packer.compress(data) + packer.flush()


def outer(page_id, block):
    head = f"WARC/1.1\r\nWARC-Type: response\r\nWARC-Record-ID: <urn:page:{page_id}>\r\nContent-Length: {len(block)}\r\n\r\n"
    return stored(head.encode() + block + b"\r\n\r\n")


@pytest.mark.parametrize("step", [701, 4096, 20_000, 1 << 22])
def test_archive_inside_a_record(tmp_path, step):
    """Records of an archive that is a payload aren't records of the file, wherever the splits are."""
    rng = random.Random(2)
    small = [W.record(100 + i, "u", bytes(rng.randrange(256) for _ in range(rng.choice((200, 5000)))), None) for i in range(40)]
    inner = b"".join(small)
    good = [W.record(i, "u", bytes(rng.randrange(256) for _ in range(3000)), None) for i in range(12)]
    data = b"".join(good[:4]) + outer(50, inner[:30_000]) + good[4] + outer(51, inner + b"\0" * 9) + b"".join(good[5:]) + outer(52, small[0])
    p = tmp_path / "a.warc.gz"
    p.write_bytes(data)
    got = [W.page_number(f["warc-record-id"]) for a in range(0, len(data), step) for _, f, _ in W.records_of(str(p), a, min(a + step, len(data)))]
    assert got == [0, 1, 2, 3, 50, 4, 51, *range(5, 12), 52]


def test_broken_headers_are_skipped(tmp_path):
    good = W.record(1, "u", b"x", None)
    broken = [b"WARC/1.1\r\nWARC-Type: response\r\nContent-Length: abc\r\n\r\nx", b"WARC/1.1\r\nWARC-Type: response\r\nContent-Length: 99\r\n\r\nx", b"WARC/1.1 and no end", b"WARC/1.1\r\nContent-Length: 1\r\n\r\nx"]
    data = good + b"".join(map(gzip.compress, broken)) + W.record(2, "u", b"y", None)
    p = tmp_path / "a.warc.gz"
    p.write_bytes(data)
    for step in (50, len(data)):
        got = [W.page_number(f["warc-record-id"]) for a in range(0, len(data), step) for _, f, _ in W.records_of(str(p), a, min(a + step, len(data)))]
        assert got == [1, 2]
    assert W.page_number("<urn:page:--3>") is None and W.page_number("<urn:page:-3>") == -3 and W.number(b" 12 ") == 12 and W.number("1x") is None
