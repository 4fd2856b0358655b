import hashlib

import pytest
from pyspark.sql import functions as F

from tilecube.llm.exact_dedup import exact_dedup, op6_exact_dedup

WHITE = dict.fromkeys(map(ord, " \t\n\x0b\x0c\r"))


def brute(rows):
    groups = {}
    for i, t in rows:
        groups.setdefault((t or "").translate(WHITE), []).append((i, t or ""))
    out = []
    for body, g in groups.items():
        keep = min(g, key=lambda x: (-len(x[1]), x[0] is None, x[0] or 0))[0]
        sha = hashlib.sha256(body.encode()).hexdigest()
        kept = False
        for i, t in sorted(g, key=lambda x: (-len(x[1]), x[0] is None, x[0] or 0)):
            out.append((i, keep, len(g), not kept, sha))
            kept = True
    return sorted(out, key=str)


def test_query_equals_brute_force(spark, sf_dir):
    rows = [tuple(r) for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").collect()]
    assert sorted(map(tuple, op6_exact_dedup(spark, sf_dir).collect()), key=str) == brute(rows)


CASES = [(1, "a b"), (2, "ab"), (3, " a\tb\n"), (4, None), (5, ""), (6, " "), (7, "é" * 50), (8, "é" * 50 + " "), (9, "é" * 51), (10, "x" * 333), (11, "x" * 333), (11, "x" * 333), (None, "ab"), (12, "a\xa0b"), (13, "xy" * 64), (14, "xy" * 63 + "yx"), (15, "yx" + "xy" * 63)]


@pytest.mark.parametrize(("size", "key"), [(4096, F.xxhash64), (7, F.xxhash64), (7, lambda b: F.xxhash64(b) % 3), (16, lambda b: F.lit(1).cast("long"))])
def test_small_blocks_and_clashing_keys(spark, size, key):
    df = spark.createDataFrame([(i, t, 9) for i, t in CASES], "doc_id long, text string, name int")
    assert sorted(map(tuple, exact_dedup(df, size, key).collect()), key=str) == brute(CASES)


def test_no_rows(spark):
    assert exact_dedup(spark.createDataFrame([], "doc_id long, text string")).count() == 0
