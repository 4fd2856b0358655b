"""Secret scans: base patterns, and weak parts that count only together with what completes them.

A credential is often spread over several parts: an identifier (an access id, a user name), a secret (an assigned
value, a long hexadecimal or base-64 run) and an endpoint (an address). One such part alone
is weak evidence. Parts of a text are intervals; two are linked when they lie in the same
scope (no blank line between them) and their intervals, widened by `reach` characters, meet. The join is a sweep
over parts sorted by place. A weak secret is reported with a linked identifier, a weak identifier with a linked
secret, an endpoint with either. Base spans are always reported and also serve as partners.

Defined results: null text counts as empty (zeros, empty strings); repeated rows are reported
each; other columns aren't read; a table without rows gives none; whole texts are scanned.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecube.llm.common import per_batch, table

#: The base patterns and the least sizes of their matches.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{32,}")  # the same as maximal runs of which those under 32 are dropped
LEAST_VALUE, LEAST_ACCESS = 8, 16
#: Parts that are reported only when linked.
WEAK_ID = re.compile(r"""(?:user(?:_?name)?|login|account|client_?id|access_?key_?id)["']?\x20*[:=]\x20*["']?[A-Za-z0-9_.@-]{3,64}""", re.I | re.A)
WEAK_SECRET = re.compile(r"(?<![A-Za-z0-9+/=])[A-Za-z0-9+/]{40}(?![A-Za-z0-9+/=])")
ENDPOINT = re.compile(r"""(?:[a-z][a-z0-9+.-]{1,20}://[A-Za-z0-9._~:@%-]+|\b\d{1,3}(?:\.\d{1,3}){3}(?::\d{1,5})?\b)""", re.A)
BLANK = re.compile(r"\n[\x20\t\r]*\n")
KINDS = ("assign", "access", "hex", "weak_id", "weak_secret", "endpoint")
IDENTIFIERS, SECRETS = {"access", "weak_id"}, {"assign", "hex", "weak_secret"}
REACH = 200
Span = tuple[int, int, int]  # start, kind's place in KINDS, end


def base_spans(text: str) -> list[Span]:
    got = []
    if ":" in text or "=" in text:
        got += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= LEAST_VALUE]
    if "AKIA" in text:
        got += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= LEAST_ACCESS]
    got += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(got)


def mixed(value: str) -> bool:
    """Upper and lower case and digits together, as random base 64 nearly always has."""
    return any(c.isdigit() for c in value) and any(c.islower() for c in value) and any(c.isupper() for c in value)


def weak_parts(text: str) -> list[Span]:
    got = []
    if ":" in text or "=" in text:
        got += [(m.start(), 3, m.end()) for m in WEAK_ID.finditer(text)]
    got += [(m.start(), 4, m.end()) for m in WEAK_SECRET.finditer(text) if mixed(m[0])]
    if "." in text or "://" in text:
        got += [(m.start(), 5, m.end()) for m in ENDPOINT.finditer(text)]
    return got


def linked_spans(text: str, base: list[Span], reach: int = REACH) -> list[Span]:
    """Weak parts with a partner. Without any weak part or partner there is nothing to join."""
    weak = weak_parts(text)
    if not weak or (not base and len({k for _, k, _ in weak}) < 2):
        return []
    breaks = [m.start() for m in BLANK.finditer(text)]
    parts = sorted(base + weak)
    scope = [bisect_left(breaks, s) for s, _, _ in parts]
    needs = {"weak_id": SECRETS, "weak_secret": IDENTIFIERS, "endpoint": IDENTIFIERS | SECRETS}
    found = set()
    open_parts: list[tuple[Span, int]] = []  # earlier parts whose widened interval may still meet later ones
    for p, at in zip(parts, scope, strict=True):
        open_parts = [q for q in open_parts if q[0][2] + reach >= p[0] and q[1] == at]
        for q, _ in open_parts:
            if q[0] < p[2] and p[0] < q[2]:
                continue  # overlapping parts are one piece of text, not two that complete each other
            for x, y in ((p, q), (q, p)):
                if KINDS[y[1]] in needs.get(KINDS[x[1]], ()):
                    found.add(x)
        open_parts.append((p, at))
    return sorted(found)


def named(spans: list[Span]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)


def scan_secrets(docs: DataFrame, reach: int = REACH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, base and linked spans as arrays of start, kind, end) for each row."""

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        base, linked = [], []
        for t in batch.column(1).to_pylist():
            b = base_spans(t or "")
            base.append([{"s": s, "kind": KINDS[k], "e": e} for s, k, e in b])
            linked.append([{"s": s, "kind": KINDS[k], "e": e} for s, k, e in linked_spans(t or "", b, reach)])
        kind = pa.list_(pa.struct([("s", pa.int64()), ("kind", pa.string()), ("e", pa.int64())]))
        return pa.record_batch([batch.column(0), pa.array(base, kind), pa.array(linked, kind)], ["doc_id", "base", "linked"])

    kind = docs.schema[id_col].dataType.simpleString()
    span = "array<struct<s:long,kind:string,e:long>>"
    return per_batch(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")), fn, f"doc_id {kind}, base {span}, linked {span}")


def op10_secret_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = scan_secrets(table(spark, sf_dir, "documents"))
    order = F.array(*map(F.lit, KINDS))
    text = lambda spans: F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["s"], x["e"])), ",")
    ranked = F.array_sort(F.transform(F.concat("base", "linked"), lambda x: F.struct(x["s"].alias("s"), F.array_position(order, x["kind"]).alias("k"), x["e"].alias("e"), x["kind"].alias("kind"))))
    count = lambda kind: F.size(F.filter("base", lambda x: x["kind"] == kind)).cast("long")
    return got.select(
        "doc_id", *(count(k).alias(f"n_{k}") for k in KINDS[:3]), F.size("linked").cast("long").alias("n_linked"),
        F.sha2(text(F.col("base")), 256).alias("base_sha256"), text(ranked).alias("spans"),
    )


def digest(spans: list[Span]) -> str:
    return hashlib.sha256(named(spans).encode()).hexdigest()
