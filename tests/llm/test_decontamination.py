import hashlib
import random
import re

import duckdb
import pytest

from tilecube.llm import decontamination as D

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
ASCII_LOWER = {c: c + 32 for c in range(65, 91)}


def words(t):
    return WORD.findall((t or "").translate(ASCII_LOWER))


def brute(docs, items):
    wins = set()
    for i, t in items:
        w = words(t)
        if w and i is not None:
            wins |= {(str(i), tuple(w[a : a + 10])) for a in range(max(1, len(w) - 9))}
    out = []
    for i, t in docs:
        w, hit, ids = words(t), set(), set()
        for item, win in wins:
            for a in range(len(w) - len(win) + 1):
                if tuple(w[a : a + len(win)]) == win:
                    hit |= set(range(a, a + len(win)))
                    ids.add(item)
        out.append((i, len(w), len(hit), len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest(), bool(hit)))
    return sorted(out, key=str)


def digest(df):
    return sorted(((r.doc_id, r.n_words, r.n_hit, r.n_items, hashlib.sha256(",".join(r.item_ids).encode()).hexdigest(), r.contaminated) for r in df.collect()), key=str)


@pytest.mark.parametrize("inline", [D.INLINE, 0])
def test_equals_brute_force(spark, inline):
    rng = random.Random(4)
    pool = "the of é Ä one two three X9".split()
    text = lambda n: " ".join(rng.choice(pool) for _ in range(n))
    items = [(1, text(14)), (2, text(10)), (3, text(7)), (4, "one two"), (5, None), (6, "!!"), (7, "Ä"), (None, text(12)), (1, "one two three one one two the of of of é")]
    docs = [(i, text(rng.randrange(60))) for i in range(60)] + [(100, None), (101, ""), (102, text(5) + ", " + items[0][1].upper() + "." + items[1][1]), (102, "ONE-TWO"), (None, items[2][1])]
    d = spark.createDataFrame([(i, t, 5) for i, t in docs], "doc_id long, text string, words int")
    b = spark.createDataFrame([(i, t, 5) for i, t in items], "item_id long, text string, h int")
    assert digest(D.contamination(d, b, inline=inline)) == brute(docs, items)
    assert digest(D.contamination(d, b.limit(0))) == brute(docs, [])
    assert D.contamination(d.limit(0), b).count() == 0
    assert D.clean_only(d, b).columns == d.columns


def test_query_equals_sql(spark, sf_dir):
    con = duckdb.connect()
    for t in ("documents", "benchmark"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    df = D.op2_decontamination(spark, sf_dir)
    got = sorted(map(tuple, df.collect()))
    cols = ", ".join(df.columns)
    want = sorted(con.execute(f"SELECT {cols} FROM ({D.OP2_SQL})").fetchall())
    assert got == want and any(r[-1] for r in got)


def test_only_hit_rows_go_and_names_may_clash(spark):
    items = spark.createDataFrame([(1, "one two three four five six seven eight nine ten")], "item_id long, text string")
    bad = "x one two three four five six seven eight nine ten y"
    rows = [(None, bad, 1, 1), (None, "clean", 2, 2), (None, None, 3, 3), (5, bad, 4, 4), (5, "clean too", 5, 5), (6, "", 6, 6)]
    df = spark.createDataFrame(rows, "doc_id long, text string, bad_id int, _bad int")
    got = D.clean_only(df, items)
    assert got.columns == df.columns
    assert sorted((tuple(r) for r in got.collect()), key=str) == sorted((r for r in rows if r[1] != bad), key=str)


@pytest.mark.parametrize("inline", [10**9, 0])
def test_large_benchmark_both_ways(spark, inline):
    """A benchmark of a hundred thousand shingles, whose items are partly in the documents."""
    rng = random.Random(8)
    word = lambda: f"w{rng.randrange(3000)}"
    items = [(i, " ".join(word() for _ in range(rng.choice((9, 10, 40, 60))))) for i in range(4000)]
    docs, want = [], {}
    for d in range(400):
        parts, ids = [], set()
        for _ in range(rng.randrange(4)):
            i, t = rng.choice(items)
            parts += [" ".join(word() for _ in range(30)), t]
            ids.add(i)
        docs.append((d, " ".join(parts)))
        want[d] = ids
    a = spark.createDataFrame(docs, "doc_id long, text string")
    b = spark.createDataFrame(items, "item_id long, text string")
    assert D.shingles_of(D.windows_of(b)).select("h").distinct().count() > 80_000
    assert {r.doc_id: set(map(int, r.item_ids)) for r in D.contamination(a, b, inline=inline).collect()} == want
