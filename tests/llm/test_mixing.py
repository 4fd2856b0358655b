import collections

import pytest

from tilecube.llm import mixing as M


def test_schedule_is_fair_and_whole(spark):
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = M.schedule(docs, block_chars=5000).collect()
    assert len(rows) == docs.count()
    share = {r.source: (r.q, r.period_slots) for r in M.shares(docs.groupBy("source").agg({"n_chars": "sum"}).toDF("source", "total")).collect()}
    assert sum(q for q, _ in share.values()) == next(iter(share.values()))[1]
    slot = {}
    for r in rows:
        assert r.release <= r.slot < r.due
        assert slot.setdefault((r.source, r.block), r.slot) == r.slot
    blocks = collections.defaultdict(list)
    for (s, k), t in slot.items():
        blocks[s].append((k, t))
    assert all([t for _, t in sorted(v)] == sorted(t for _, t in v) for v in blocks.values())
    assert len(set(slot.values())) == len(slot)
    assert any(r.in_mix for r in rows) and not all(r.in_mix for r in rows)


def brute_period(q):
    n, done, out = sum(q), [0] * len(q), []
    for t in range(n):
        i = min((-(-(done[i] + 1) * n // q[i]), i) for i in range(len(q)) if done[i] < q[i] and done[i] * n // q[i] <= t)[1]
        done[i] += 1
        out.append(i)
    return out


@pytest.mark.parametrize("q", [[1], [3, 2], [1, 9], [7, 5, 1, 1], [50, 30, 13, 4, 2, 1]])
def test_period_equals_simulation(spark, q):
    n = sum(q)
    share = spark.createDataFrame([(f"s{i}", 100, x, n) for i, x in enumerate(q)], "source string, total long, q long, period_slots long")
    rows = sorted(M.period_table(share).collect(), key=lambda r: r.slot)
    assert [r.source for r in rows] == [f"s{i}" for i in brute_period(q)]
    had = collections.Counter()
    for t, r in enumerate(rows):
        assert r.release <= r.slot < r.due
        had[r.source] += 1
        for i, x in enumerate(q):
            assert abs(had[f"s{i}"] - (t + 1) * x / n) < 1


def test_given_weights_and_filter(spark):
    rows = [(i, "abcde" * (i % 4 + 1), "a" if i % 3 else "b", i) for i in range(300)] + [(1000, None, None, 1), (1001, "", None, 2), (5, "abcde" * 2, "a", 5)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, slot int")
    opts = {"weights": {"a": 1, "b": 1}, "block_chars": 50}
    plan = M.schedule(df, **opts).collect()
    assert {r.source for r in plan} == {"a", "b"} and len(plan) == 301
    kept = M.mixed(df, **opts)
    assert kept.columns == df.columns
    assert sorted(r.doc_id for r in kept.collect()) == sorted(r.doc_id for r in plan if r.in_mix)
    chars = collections.Counter()
    for r in kept.collect():
        chars[r.source] += len(r.text)
    assert abs(chars["a"] - chars["b"]) <= 150
    assert {r.source for r in M.schedule(df).collect()} == {"a", "b", "(none)"}
    assert M.mixed(df.limit(0)).count() == 0 and M.schedule(df.limit(0)).count() == 0


def test_no_source_ends_the_mix_for_others(spark):
    rows = [(i, "x" * 40, "hot" if i % 3 == 0 else f"s{i % 19:02}", i) for i in range(6000)] + [(9000, "one", "one", 0), (9001, "none", None, 0), (9001, "none", None, 0), (None, "none", None, 0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, n int")
    opts = {"block_chars": 400, "period": 100}
    kept = M.mixed(df, **opts).collect()
    assert collections.Counter(map(tuple, kept)) == collections.Counter(rows)
    plan = M.schedule(df, **opts).collect()
    slot = {(r.doc_id, r.source): r.slot for r in plan}
    at = [slot[r.doc_id, r.source or "(none)"] for r in kept]
    assert at == sorted(at)
    q = {r.source: r.q for r in M.shares(df.groupBy(M.source_of().alias("source")).agg({"n": "count"}).toDF("source", "total")).collect()}
    assert len(q) == 22
    assert any(r.in_mix for r in plan) and not all(r.in_mix for r in plan)


def brute_in_mix(q, k):
    """Blocks, in their order, up to the first with which a source is a block or more off its share."""
    order, n, had = brute_period(q), sum(q), [0] * len(q)
    slots = [(t + p * n, i) for p in range(max(-(-x // y) for x, y in zip(k, q, strict=True))) for t, i in enumerate(order)]
    done = 0
    for t, i in slots:
        if had[i] == k[i]:
            continue
        had[i] += 1
        done += 1
        if any(abs(h * n - done * x) >= n for h, x in zip(had, q, strict=True)):
            return t
    return None


@pytest.mark.parametrize("q,k", [([3, 2], [30, 7]), ([1, 9], [1, 400]), ([7, 5, 1, 1], [7, 5, 1, 1]), ([7, 5, 1, 1], [70, 3, 9, 1]), ([50, 30, 13, 4, 2, 1], [500, 300, 1, 44, 20, 1]), ([1] * 12, [1] * 11 + [50]), ([5, 1], [3, 1])])
def test_end_of_weights_equals_simulation(spark, q, k):
    share = spark.createDataFrame([(f"s{i:02}", 10 * y, x, sum(q)) for i, (x, y) in enumerate(zip(q, k, strict=True))], "source string, total long, q long, period_slots long")
    assert M.weights_end(share, M.period_table(share), 10) == brute_in_mix(q, k)


@pytest.mark.parametrize("weights", [{"a": 0.9996, "b": 0.0004}, {"a": 0.7, "b": 0.2, "c": 0.1}, {"a": 3, "b": 1, "c": 1.5, "d": 0.25}])
def test_given_weights_hold_exactly_for_ever(spark, weights):
    from fractions import Fraction

    totals = spark.createDataFrame([(s, 100) for s in weights], "source string, total long")
    share = M.shares(totals, weights)
    rows = sorted(M.period_table(share).collect(), key=lambda r: r.slot)
    w = {s: Fraction(str(x)) / sum(Fraction(str(x)) for x in weights.values()) for s, x in weights.items()}
    had = collections.Counter()
    for t in range(len(rows) * max(2, 12_000 // len(rows))):
        had[rows[t % len(rows)].source] += 1
        assert all(abs(had[s] - w[s] * (t + 1)) < 1 for s in w)


def test_weights_without_a_short_period_are_refused(spark):
    totals = spark.createDataFrame([("a", 1), ("b", 1)], "source string, total long")
    with pytest.raises(ValueError):
        M.shares(totals, {"a": 0.123456789, "b": 1})
    assert M.shares(totals, {"c": 1}).count() == 0
    df = spark.createDataFrame([(i, "x", f"s{i}") for i in range(30)], "doc_id long, text string, source string")
    with pytest.raises(ValueError):
        M.schedule(df, most_sources=29)


def test_many_sources(spark):
    """5000 sources, one of them with half of all: each within a block of its share at every slot."""
    n = 5000
    q = [n] + [1] * n
    share = spark.createDataFrame([(f"s{i:05}", 100, x, sum(q)) for i, x in enumerate(q)], "source string, total long, q long, period_slots long")
    rows = sorted(M.period_table(share).collect(), key=lambda r: r.slot)
    assert [r.slot for r in rows] == list(range(sum(q))) and all(r.release <= r.slot < r.due for r in rows)
    hot = 0
    for t, r in enumerate(rows):
        hot += r.source == "s00000"
        assert abs(hot - (t + 1) / 2) < 1
    assert collections.Counter(r.source for r in rows) == collections.Counter({f"s{i:05}": x for i, x in enumerate(q)})


def brute_schedule(docs, block_chars, period):
    """The whole query in a loop: packing, shares, slots and the end of the weights."""
    import xxhash

    seen, total = collections.defaultdict(list), collections.Counter()
    for i, text, source in docs:
        h = 42
        for x in (i, text):
            if x is not None:
                h = xxhash.xxh64_intdigest(str(x).encode(), h)
        s = source or "(none)"
        seen[s].append((h >> (64 - M.RANGE_BITS), h - (1 << 64) if h >> 63 else h, str(i), i, max(1, len(text or ""))))
        total[s] += max(1, len(text or ""))
    names = sorted(seen)
    power = [float(total[s]) ** M.POWER for s in names]
    q = [max(1, int(x / sum(power) * period + 0.5)) for x in power]
    order, out = brute_period(q), []
    n = len(order)
    at = [[t for t, k in enumerate(order) if k == i] for i in range(len(names))]
    ends = brute_in_mix(q, [-(-total[s] // block_chars) for s in names])
    for i, s in enumerate(names):
        upto = 0
        for _, _, _, doc, chars in sorted(seen[s]):
            upto += chars
            b = (upto - 1) // block_chars
            slot = b // q[i] * n + at[i][b % q[i]]
            out.append((doc, s, b, slot, b * n // q[i], -(-(b + 1) * n // q[i]), ends is None or slot < ends))
    return sorted(out)


@pytest.mark.parametrize("block_chars,period", [(M.BLOCK_CHARS, M.PERIOD), (3000, 50)])
def test_query_equals_simulation(spark, sf_dir, block_chars, period):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source")
    got = M.schedule(docs, block_chars=block_chars, period=period).select("doc_id", "source", "block", "slot", "release", "due", "in_mix")
    want = brute_schedule([tuple(r) for r in docs.collect()], block_chars, period)
    assert sorted(map(tuple, got.collect())) == want
    if (block_chars, period) == (M.BLOCK_CHARS, M.PERIOD):
        assert sorted(map(tuple, M.op5_mixing(spark, sf_dir).collect())) == want


def test_clashing_names(spark):
    df = spark.createDataFrame([(i, f"t{i}", "a", 1, 2, 3) for i in range(9)], "doc_id long, text string, source string, out int, at_source int, own_h int")
    got = M.mixed(df)
    assert got.columns == df.columns and sorted(map(tuple, got.collect())) == sorted(map(tuple, df.collect()))
    under = df.toDF("doc_id", "text", "source", "_source", "_k", "_slot")
    assert sorted(map(tuple, M.mixed(under).collect())) == sorted(map(tuple, df.collect()))
