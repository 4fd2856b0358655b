import hashlib
import re

from tilecube.llm import secret_scans as S
from tilecube.llm.secret_scans import op10_secret_scans, scan_secrets

HEX = "0123456789abcdef" * 2


def brute(text):
    """Each kind by its plain pattern, matches that are too short dropped afterwards."""
    t = text or ""
    got = [(m.start(), 0, m.end()) for m in re.finditer(r"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", t) if len(m[2]) >= 8]
    got += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", t) if len(m[0]) >= 16]
    got += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", t) if len(m[0]) >= 32]
    return sorted(got)


def test_query_equals_brute_force(spark):
    sf_dir = "/root/testdata/sf0.01"
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").collect()}
    rows = op10_secret_scans(spark, sf_dir).collect()
    assert len(rows) == len(texts) and any(r.n_assign for r in rows)
    for r in rows:
        want = brute(texts[r.doc_id])
        assert r.base_sha256 == hashlib.sha256(",".join(f"{S.KINDS[k]}:{s}:{e}" for s, k, e in want).encode()).hexdigest()
        assert (r.n_assign, r.n_access, r.n_hex) == tuple(sum(k == i for _, k, _ in want) for i in range(3))
        assert {f"{S.KINDS[k]}:{s}:{e}" for s, k, e in want} <= set(r.spans.split(","))


def test_base_cases():
    for t in ["", "tokKen: abcdefgh", "TOKEN='abcdefgh'", "token: short token: longenough", "api_key=a" + "b" * 9, "APIKEY : 12345678", "AKIA" + "A" * 11, "xAKIA" + "A" * 12, HEX + "g", "password=" + HEX, "é token=abcdefgh"]:
        assert S.base_spans(t) == brute(t), t


def test_parts_need_each_other():
    secret = "aB3" + "xY9zQ" * 7 + "ab"
    assert len(secret) == 40 and S.linked_spans(secret, []) == []
    t = f"user: someone {secret} at https://db.example.org/x"
    assert [S.KINDS[k] for _, k, _ in S.linked_spans(t, S.base_spans(t))] == ["weak_id", "weak_secret", "endpoint"]
    far = f"user: someone\n\n{secret}"
    assert S.linked_spans(far, []) == []
    gap = "user: someone " + "x " * 200 + secret
    assert S.linked_spans(gap, []) == [] and S.linked_spans(gap, [], reach=1000) != []
    assert S.linked_spans("see https://example.org now", []) == []


def test_nulls_repeats_and_empty_tables(spark):
    df = spark.createDataFrame([(None, None, "q"), (1, "token=abcdefgh", "q"), (1, "token=abcdefgh", "q")], "doc_id long, text string, spans string")
    assert sorted(len(r.base) for r in scan_secrets(df).collect()) == [0, 1, 1]
    assert scan_secrets(df.limit(0)).count() == 0
