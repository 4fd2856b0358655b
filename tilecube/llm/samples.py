"""Bounded samples of labelled rows for the classifiers."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def smallest_by_hash(rows: DataFrame, label: str, per_label: dict, counts: dict) -> list:
    """About per_label[x] rows of each label x: those whose id has the smallest hash.

    A threshold on the hash, from the labels' counts, keeps about three times as many ids; of an id's rows with one label the
    one with the smallest text stays, and the driver drops the rest. So what is collected is bounded by the parameter, also where
    an id has many rows.
    """
    spread = F.pmod(F.xxhash64(F.col("doc_id").cast("string")), F.lit(1 << 40)).cast("double") / (1 << 40)
    share = F.lit(0.0)
    for x, n in counts.items():
        share = F.when(F.col(label) == F.lit(x), F.lit(min(1.0, 3.0 * per_label[x] / max(n, 1)))).otherwise(share)
    near = rows.select("doc_id", label, "text", spread.alias("spread")).where(F.col("spread") <= share)
    got = near.groupBy("doc_id", label, "spread").agg(F.min("text").alias("text")).collect()
    got.sort(key=lambda r: (r["spread"], str(r["doc_id"]), r["text"] or ""))
    kept, seen = [], dict.fromkeys(counts, 0)
    for r in got:
        if seen[r[label]] < per_label[r[label]]:
            seen[r[label]] += 1
            kept.append(r)
    return kept
