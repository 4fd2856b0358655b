"""Daily ingestion as a stream: day windows close with the watermark, late rows are set aside, closed days go to the index."""

from __future__ import annotations

import datetime as dt

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from tilecube.model import DatasetSpec
from tilecube.operators import index

EVENTS = "event_id bigint, ts timestamp_ntz, event_type string, user_id bigint, value double, props string"
CELL = ["dataset", "day", "h", "v", "x", "y"]


def read_events(spark: SparkSession, folder: str) -> DataFrame:
    """A file stream of events as readings; ts becomes a timestamp, as a watermark needs one."""
    schema = spark.read.parquet(folder).schema
    return as_readings(spark.readStream.schema(schema).parquet(folder))


def as_readings(events: DataFrame) -> DataFrame:
    k = F.get_json_object("props", "$.k").cast("int")
    return events.select(
        "event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), F.col("event_type").alias("dataset"), F.lit(17).alias("h"), F.lit(8).alias("v"),
        (F.col("user_id") % 12).cast("int").alias("x"), (k % 12).cast("int").alias("y"), F.round(F.col("value") * 100).cast("bigint").alias("value"),
    )


def daily_cells(readings: DataFrame, delay: str | None = "1 day") -> DataFrame:
    """The latest reading of each cell and day. Works on a batch as well; delay None: the input has its watermark."""
    source = readings.withWatermark("ts", delay) if readings.isStreaming and delay else readings
    day = F.window("ts", "1 day")
    got = source.groupBy(day.alias("w"), "dataset", "h", "v", "x", "y").agg(F.max_by("value", F.struct("ts", "event_id")).alias("value"))
    return got.select("dataset", F.to_date("w.start").alias("day"), "h", "v", "x", "y", "value")


def sliding_mean(readings: DataFrame, width: str = "7 days", step: str = "1 day") -> DataFrame:
    source = readings.withWatermark("ts", width) if readings.isStreaming else readings
    got = source.groupBy(F.window("ts", width, step).alias("w"), "dataset").agg(F.count("*").alias("n"), F.sum("value").alias("total"))
    return got.select("dataset", F.to_date("w.start").alias("d0"), "n", "total")


def sessions(readings: DataFrame, gap: str = "6 hours") -> DataFrame:
    source = readings.withWatermark("ts", gap) if readings.isStreaming else readings
    got = source.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"), F.sum("value").alias("total"))
    return got.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("end"), "n", "total")


#: Arrivals of a range of event_id; what came before a range is one row.
ARRIVALS = 100_000


def late_rows(readings: DataFrame, allowed: str = "1 day", arrivals: int = ARRIVALS) -> DataFrame:
    """Rows whose day had closed when they came, if rows come in the order of event_id: the latest earlier ts decides.

    Rows with one event_id come in the order of ts, so the answer doesn't depend on how the rows lie; those without one come last. Ranges of arrivals are looked at each on its own, with the latest ts of all ranges before; so no task holds a dataset.
    """
    part = F.floor(F.col("event_id") / arrivals)
    rows = readings.withColumn("part", part)
    tops = rows.groupBy("dataset", "part").agg(F.max("ts").alias("top"))
    before = tops.select(F.col("dataset").alias("of"), F.col("part").alias("to"), F.max("top").over(Window.partitionBy("dataset").orderBy(F.asc_nulls_last("part")).rowsBetween(Window.unboundedPreceding, -1)).alias("before"))
    inside = F.max("ts").over(Window.partitionBy("dataset", "part").orderBy(F.asc_nulls_last("event_id"), "ts").rowsBetween(Window.unboundedPreceding, -1))
    same = F.col("dataset").eqNullSafe(F.col("of")) & F.col("part").eqNullSafe(F.col("to"))
    seen = rows.withColumn("inside", inside).join(before, same).withColumn("seen", F.greatest("inside", "before"))
    closes = F.date_trunc("day", F.col("ts")) + F.expr("INTERVAL 1 DAY") + F.expr(f"INTERVAL {allowed}")
    return seen.where(F.col("seen") > closes).drop("part", "inside", "of", "to", "before")


def in_domain(readings: DataFrame, specs: tuple[DatasetSpec, ...]) -> DataFrame:
    """Readings of known datasets; marks of missing values and values outside the domain become null. Works on a stream and on a batch."""
    real = lambda e: None if e is None else float(e)
    rows = [(p.name, p.fill, real(p.vmin), real(p.vmax)) for p in specs]
    table = readings.sparkSession.createDataFrame(rows, "dataset string, fill bigint, vmin double, vmax double")
    bad = (F.col("value") == F.col("fill")) | (F.col("value") < F.col("vmin")) | (F.col("value") > F.col("vmax"))
    return readings.join(F.broadcast(table), "dataset").withColumn("value", F.when(~F.coalesce(bad, F.lit(False)), F.col("value"))).drop("fill", "vmin", "vmax")


def once(readings: DataFrame, delay: str = "1 day") -> DataFrame:
    """Drops repeated deliveries of an event within the watermark."""
    return readings.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"]) if readings.isStreaming else readings.dropDuplicates(["event_id"])


def ingest(readings: DataFrame, path: str, checkpoint: str, res: int, capacity: int, block_cells: int, asof: dt.date | None = None, delay: str = "1 day") -> StreamingQuery:
    """Runs over what is there and ends: each closed day's index is written, idempotently, and finished months and years merged.

    Without `asof` a period is over when a day after it has closed: the days seen decide.
    """

    def write(batch: DataFrame, _: int) -> None:
        batch = batch.persist()
        last = batch.agg(F.max("day")).first()[0]
        if last is not None:
            index.append_day(batch, path, asof or last, res, capacity, block_cells)
        batch.unpersist()

    return daily_cells(once(readings, delay), None).writeStream.outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(write).start()


def set_aside(readings: DataFrame, path: str, checkpoint: str, res: int, capacity: int, block_cells: int) -> StreamingQuery:
    """Late rows of a stream go to the table `late` beside the index: those of days that the index has closed and that aren't in it as they are."""

    def write(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        have = index.load(spark, path, res, capacity, block_cells).catalog.where("level = 'day'")
        closed = have.groupBy("dataset").agg(F.max("period").alias("closed"))  # a row for each dataset
        late = batch.withColumn("day", F.to_date("ts")).join(F.broadcast(closed), "dataset").where("day <= closed").drop("closed")
        late.write.mode("overwrite").parquet(f"{path}/late/batch={number}")

    return readings.writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(write).start()


def flush(readings: DataFrame, path: str, done: list[dt.date], asof: dt.date, res: int, capacity: int, block_cells: int) -> None:
    """Days that are still open at the end of the input, built from a batch of the same readings."""
    cells = daily_cells(readings).where(~F.col("day").isin(done) if done else F.lit(True))
    index.append_day(cells, path, asof, res, capacity, block_cells)
