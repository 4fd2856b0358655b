"""Mixing sources to target weights: proportionate-fair scheduling of blocks.

A source's documents, in a hashed order, are packed into blocks of about `block_chars` characters. With an integer
share q of the Q slots of a period, block j of a source is released at slot floor(jQ/q) and due before
slot ceil((j+1)Q/q). Of the released blocks the one due first takes a slot, ties going to the source that comes first by
name. As shares sum to Q every block is on time, and at each slot each source has had its share to within
less than one block, for ever. The schedule repeats with the period, so one period is worked out
and every block of every source finds its slot by arithmetic and a small join.

Given weights are taken exactly: as fractions (0.1 is a tenth) brought to one denominator, which is the period. If that is over `most_slots`
the weights are refused, never rounded. Weights that follow the sources' sizes are whole parts by definition: the size's power as
a share of `period` slots, rounded, at least one; `shares` names them. More than `most_sources` sources are taken for an error
and raised. Both bounds keep the one task that works out a period small: it takes about slots times sources steps.

Every row has a slot. Where a source has no further block its slots stay empty, and with these left out the others go on in
their own proportions. `in_mix` marks the blocks before the first one, in that order, with which some source is a whole block off
its share: up to there all weights hold. Weights follow the sources' sizes to a power (1 keeps the proportions found,
0 makes all sources equal), and `mixed` has every row; or they are given, and `mixed` ends where they hold no more (`whole` says
otherwise).

Only DataFrame operations. A schedule doesn't move texts: a source may hold a third of all rows, so places within a source
come from sums over fixed hash ranges and windows inside one range. `mixed` moves them, into the order of slots.

Defined results: a null source is one of its own, named "(none)"; a null or empty text takes one character's
place; rows with equal ids and texts share a place; no rows give none; further columns aren't read.
"""

from __future__ import annotations

import math
from fractions import Fraction

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilecube.llm.common import table, unused, written

BLOCK_CHARS, PERIOD, RANGE_BITS, POWER = 1 << 16, 1000, 10, 0.75
MOST_SOURCES, MOST_SLOTS = 10_000, 100_000
#: Periods within which, from the first empty slot on, a source is a block off its share (or all have ended).
TAIL_PERIODS = 6
NO_SOURCE = "(none)"


def source_of() -> Column:
    return F.coalesce("source", F.lit(NO_SOURCE))


def place_key(bits: int = RANGE_BITS) -> list[Column]:
    """A document's order in its source: a hash range, the hash, the id."""
    h = F.xxhash64(F.col("doc_id").cast("string"), "text")
    return [F.shiftrightunsigned(h, 64 - bits).alias("range"), h.alias("h"), F.col("doc_id").cast("string").alias("tie")]


def whole_parts(weights: dict[str, float]) -> dict[str, int]:
    """The smallest whole numbers in the exact proportions of the positive weights."""
    exact = {s: Fraction(str(x)) for s, x in weights.items()}
    exact = {s: x for s, x in exact.items() if x > 0}
    scale = math.lcm(*(x.denominator for x in exact.values()))
    parts = {s: int(x * scale) for s, x in exact.items()}
    common = math.gcd(*parts.values())
    return {s: q // common for s, q in parts.items()}


def shares(totals: DataFrame, weights: dict[str, float] | None = None, power: float = POWER, period: int = PERIOD, most_slots: int = MOST_SLOTS) -> DataFrame:
    """(source, total, q, period_slots): whole shares of a period, at least one for each source that has rows.

    With given weights, sources that aren't named get none and leave the mix.
    """
    every = Window.partitionBy()  # a row for each source
    if weights is None:
        w = F.pow(F.col("total").cast("double"), F.lit(float(power)))
        rated = totals.withColumn("w", w).where("w > 0").withColumn("part", F.col("w") / F.sum("w").over(every))
        rated = rated.withColumn("q", F.greatest(F.lit(1), F.round(F.col("part") * period)).cast("long"))
        return rated.withColumn("period_slots", F.sum("q").over(every)).select("source", "total", "q", "period_slots")
    here = [r["source"] for r in totals.where(F.col("source").isin(*weights)).select("source").collect()]  # as many as weights at most
    parts = whole_parts({s: weights[s] for s in here}) if here else {}
    slots = sum(parts.values())
    if slots > most_slots:
        raise ValueError(f"these weights have no common period of at most {most_slots} slots, but one of {slots}; round them")
    q = totals.sparkSession.createDataFrame(list(parts.items()), "source string, q long")
    return totals.join(F.broadcast(q), "source").select("source", "total", "q", F.lit(slots).cast("long").alias("period_slots"))


def period_table(share: DataFrame) -> DataFrame:
    """(source, j, slot, release, due) of one period, by earliest due block among those released."""
    one = share.agg(F.array_sort(F.collect_list(F.struct("source", "q"))).alias("s"), F.max("period_slots").alias("n")).where("n is not null")
    order = F.expr(
        """aggregate(sequence(0L, n - 1), named_struct('done', transform(s, x -> 0L), 'order', cast(array() as array<int>)),
             (st, t) -> transform(
               array(array_min(filter(transform(s, (x, i) -> if(st.done[i] < x.q and (st.done[i] * n) div x.q <= t,
                   named_struct('due', ((st.done[i] + 1) * n + x.q - 1) div x.q, 'i', i), null)), x -> x is not null))),
               p -> named_struct('done', transform(st.done, (d, i) -> if(i = p.i, d + 1, d)), 'order', concat(st.order, array(p.i))))[0]).order"""
    )
    slots = one.select("s", "n", F.posexplode(order).alias("slot", "i")).select(F.expr("s[i].source").alias("source"), F.expr("s[i].q").alias("q"), "n", F.col("slot").cast("long").alias("slot"))
    j = F.row_number().over(Window.partitionBy("source").orderBy("slot")).cast("long") - 1
    numbered = slots.withColumn("j", j)
    return numbered.select("source", "j", "slot", F.expr("(j * n) div q").alias("release"), F.expr("((j + 1) * n + q - 1) div q").alias("due"))


def weights_end(share: DataFrame, slots: DataFrame, block_chars: int) -> int | None:
    """The slot of the first block with which a source is a whole block off its share; None if that never comes.

    Until the first empty slot all are on time. From there some periods of slots are gone through: a source without
    blocks falls behind, or another one gets ahead.
    """
    after = share.select("source", "q", "period_slots", F.ceil(F.col("total") / block_chars).alias("k"))
    missing = after.withColumn("j", F.expr("k % q")).join(F.broadcast(slots), ["source", "j"])
    first, behind = missing.agg(F.min(F.expr("(k div q) * period_slots + slot")), F.min(F.expr("((k + 1) * period_slots + q - 1) div q"))).first()
    if first is None:
        return None
    turns = slots.select("source", "j", "slot").join(F.broadcast(after), "source").withColumn("turn", F.explode(F.expr(f"sequence({first} div period_slots, {first} div period_slots + {TAIL_PERIODS})")))
    tail = turns.select("q", "period_slots", "k", F.expr("turn * q + j").alias("block"), F.expr("turn * period_slots + slot").alias("slot")).where(f"block < k AND slot >= {first}")
    tail = tail.withColumn("done", F.row_number().over(Window.orderBy("slot")) + F.lit(first))
    return tail.where(f"done >= {behind} OR (block + 1) * period_slots - q * done >= period_slots").agg(F.min("slot")).first()[0]


def schedule(docs: DataFrame, weights: dict[str, float] | None = None, power: float = POWER, block_chars: int = BLOCK_CHARS, period: int = PERIOD, most_sources: int = MOST_SOURCES, most_slots: int = MOST_SLOTS) -> DataFrame:
    """(doc_id, source, range, h, tie, block, slot, release, due, in_mix) for each row of a source with a weight."""
    rows = docs.select("doc_id", source_of().alias("source"), *place_key(), F.greatest(F.lit(1), F.coalesce(F.length("text"), F.lit(0))).cast("long").alias("chars"))
    ranges = written(rows.groupBy("source", "range").agg(F.sum("chars").alias("chars")), "ranges")
    share = written(shares(ranges.groupBy("source").agg(F.sum("chars").alias("total")), weights, power, period, most_slots), "shares")
    n_sources = share.count()
    if n_sources > most_sources:
        raise ValueError(f"more than {most_sources} sources; the source column seems wrong")
    # From here on `share` and the period have a bounded number of rows: most_sources, and these and the period together.
    slots = written(period_table(share), "period")
    ends = weights_end(share, slots, block_chars)
    before = F.coalesce(F.sum("chars").over(Window.partitionBy("source").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    base = ranges.select("source", "range", before.alias("base"))
    upto = F.sum("chars").over(Window.partitionBy("source", "range").orderBy("h", "tie").rangeBetween(Window.unboundedPreceding, Window.currentRow))
    placed = rows.withColumn("upto", upto).join(base, ["source", "range"]).withColumn("block", F.expr(f"(base + upto - 1) div {int(block_chars)}"))
    placed = placed.join(F.broadcast(share.select("source", "q", "period_slots")), "source").withColumn("j", F.expr("block % q"))
    offset = F.expr("(block div q) * period_slots")
    got = placed.join(F.broadcast(slots), ["source", "j"])
    return got.select(
        "doc_id", "source", "range", "h", "tie", "block", (offset + F.col("slot")).alias("slot"), (offset + F.col("release")).alias("release"),
        (offset + F.col("due")).alias("due"), (F.lit(True) if ends is None else (offset + F.col("slot")) < F.lit(ends)).alias("in_mix"),
    )


def mixed(docs: DataFrame, whole: bool | None = None, **options) -> DataFrame:
    """The rows of the mix in the order of their slots, with all their columns: every row of a source with a weight, or (whole=False) those in_mix.

    Unless told, the mix is whole if the weights come from the sizes, and given weights are kept.
    """
    if whole is None:
        whole = options.get("weights") is None
    plan = schedule(docs, **options)
    s, h, t, slot, own_s, own_h, own_t = unused(docs, "at_source", "at_h", "at_tie", "at_slot", "own_source", "own_h", "own_tie")
    kept = plan if whole else plan.where("in_mix")
    places = written(kept.select(F.col("source").alias(s), F.col("h").alias(h), F.col("tie").alias(t), F.col("slot").alias(slot)).distinct(), "places")
    _, key_h, key_tie = place_key()
    keyed = docs.withColumns({own_s: source_of(), own_h: key_h, own_t: key_tie})
    joined = keyed.join(places, (F.col(own_s) == F.col(s)) & (F.col(own_h) == F.col(h)) & F.col(own_t).eqNullSafe(F.col(t)))
    return joined.orderBy(slot, own_h, own_t).select(*docs.columns)


def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return schedule(table(spark, sf_dir, "documents")).select("doc_id", "source", "block", "slot", "release", "due", "in_mix")
