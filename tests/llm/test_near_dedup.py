import random
import re

import numpy as np

from tilecube.llm import near_dedup as N
from tilecube.llm import sketches as S


def shingles(t, k=4):
    w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate({c: c + 32 for c in range(65, 91)}))
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())


def brute(rows, k=4):
    sets = [(i, shingles(t, k)) for i, t in rows]
    comp = {i: i for i, _ in rows if i is not None}

    def root(x):
        while comp[x] != x:
            x = comp[x]
        return x

    index = {}
    for n, (_, s) in enumerate(sets):
        for x in s:
            index.setdefault(x, []).append(n)
    for n, (i, s) in enumerate(sets):
        for m in {m for x in s for m in index[x] if m < n}:
            j, o = sets[m]
            if i is not None and j is not None and 100 * len(s & o) >= 80 * len(s | o):
                a, b = sorted((root(i), root(j)))
                comp[b] = a
    return sorted(((i, len(s), None if i is None else root(i), i is None or root(i) == i) for i, s in sets), key=str)


def test_query_equals_brute_force(spark, sf_dir):
    rows = [tuple(r) for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").collect()]
    got = sorted(map(tuple, N.op8_near_dedup(spark, sf_dir).select("doc_id", "n_shingles", "component_id", "kept").collect()), key=str)
    assert got == brute(rows)


def test_large_groups_are_cut_and_whole(spark, monkeypatch):
    monkeypatch.setattr(N, "BUCKET_CHUNK", 8)
    monkeypatch.setattr(N, "CLUSTER_CHUNK", 4)
    rng = random.Random(6)
    base = [f"w{rng.randrange(500)}" for _ in range(60)]
    rows = []
    for i in range(90):
        w = list(base)
        for _ in range(rng.randrange(5)):
            w[rng.randrange(60)] = f"x{rng.randrange(9999)}"
        rows.append((i, " ".join(w)))
    rows += [(200, None), (201, ""), (202, " \n"), (203, "a b"), (204, "A  b"), (205, "b a"), (None, " ".join(base)), (7, rows[7][1])]
    df = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, digest int")
    got = sorted(map(tuple, N.near_dedup(df).select("doc_id", "n_shingles", "component_id", "kept").collect()), key=str)
    assert got == brute(rows)
    assert N.near_dedup(df.limit(0)).count() == 0
    kept = N.representatives(df)
    assert kept.columns == df.columns and kept.where("doc_id in (203, 204)").count() == 1


def test_sketch_estimates_and_merges():
    rng = np.random.default_rng(7)
    for j in (0.3, 0.8, 0.95):
        n = 4000
        both = rng.integers(0, 1 << 63, int(n * j)).astype(np.uint64)
        rest = rng.integers(0, 1 << 63, n - len(both)).astype(np.uint64)
        a, b = np.concatenate([both, rest[::2]]), np.concatenate([both, rest[1::2]])
        x, y = S.registers(a), S.registers(b)
        est = S.similarity(x[None], y[None], np.array([len(a)]), np.array([len(b)]))[0]
        assert abs(est - j) < 0.15
        assert (np.maximum(x, y) == S.registers(np.concatenate([a, b]))).all()


def test_sets_equal_plain_sets():
    texts = ["a b c d e", "A B  c\td\n e", "a b c", "", None, "é É \xa0x y z", "one\x0btwo\x0cthree four five one two three four"]
    got = S.shingle_sets(texts)
    assert [len(g) for g in got] == [len(shingles(t)) for t in texts]
    assert (got[0] == got[1]).all()


def test_what_meets_grows_with_the_members(spark):
    """A great tree with a few left over: rows in groups grow as the members do, and every pair with one of the few meets."""
    from pyspark.sql import functions as F

    total = {}
    for n in (10_000, 100_000):
        rows = spark.range(n).selectExpr("0 AS cluster", "id AS rep", "id < 7 AS few", "7L AS n_few", f"{n - 7}L AS n_many")
        got = N.chunk_pairs(rows, "rep", 64)
        total[n] = got.count()
        assert got.groupBy("lo", "hi").count().agg(F.max("count")).first()[0] < 64 + 64 * 2
        assert got.where("few").select("rep", "lo", "hi").distinct().groupBy("rep").count().agg(F.min("count")).first()[0] >= (n - 7) // 64
    assert total[100_000] < 11 * total[10_000]


def test_pairs_of_the_few_meet(spark):
    rows = [(0, i, i % 3 == 0, 34, 66) for i in range(100)]
    df = spark.createDataFrame(rows, "cluster int, rep long, few boolean, n_few long, n_many long")
    met, groups = set(), {}
    for r in N.chunk_pairs(df, "rep", 8).collect():
        groups.setdefault((r.lo, r.hi), set()).add(r.rep)
    for g in groups.values():
        met |= {(a, b) for a in g for b in g if a < b}
    assert all((a, b) in met for a in range(100) for b in range(a + 1, 100) if a % 3 == 0 or b % 3 == 0)


def test_chains_and_left_overs_equal_brute_force(spark, monkeypatch):
    """Groups in which the root isn't linked with all: chains of small steps, and texts near but not near enough."""
    monkeypatch.setattr(N, "BUCKET_CHUNK", 6)
    monkeypatch.setattr(N, "CLUSTER_CHUNK", 5)
    rng = random.Random(12)
    rows = []
    for g in range(6):
        w = [f"g{g}w{i}" for i in range(70)]
        for i in range(25):
            rows.append((100 * g + i, " ".join(w)))
            w = list(w)
            w[rng.randrange(70)] = f"n{rng.randrange(10**6)}"
    for i in range(60):
        w = [f"base{k}" for k in range(40)]
        for k in rng.sample(range(40), rng.choice((1, 2, 3, 4))):
            w[k] = f"m{rng.randrange(10**6)}"
        rows.append((5000 + i, " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(map(tuple, N.near_dedup(df).select("doc_id", "n_shingles", "component_id", "kept").collect()), key=str)
    assert got == brute(rows)


def test_repeated_rows_and_names(spark):
    t = "one two three four five six seven eight"
    rows = [(1, t, 1, 1), (1, t, 1, 1), (1, "quite another text of some words", 2, 2), (None, t, 3, 3), (None, t, 3, 3), (2, t + " nine", 4, 4), (3, None, 5, 5)]
    df = spark.createDataFrame(rows, "doc_id long, text string, gone_id int, _gone int")
    got = sorted(map(tuple, N.representatives(df).collect()), key=str)
    assert N.representatives(df).columns == df.columns
    assert got == sorted([rows[0], rows[2], rows[3], rows[4], rows[6]], key=str)  # "nine" makes four shingles of five: linked
