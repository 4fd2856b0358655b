import datetime as dt

from pyspark.sql import functions as F

from tilecube.model import DateRange, Rect
from tilecube.operators import index, query
from tilecube.session import shared_dir
from tilecube.sources import feeds
from tilecube.streaming import ingest

SF = "/root/testdata/sf0.001"


def test_stream_builds_the_index(spark, tmp_path):
    folder = tmp_path / "in"
    e = spark.read.parquet(f"{SF}/events.parquet")
    e.coalesce(1).write.parquet(str(folder))
    path, asof = shared_dir(spark, "ix"), dt.date(2024, 2, 15)
    q = ingest.ingest(ingest.read_events(spark, str(folder)), path, str(tmp_path / "cp"), 12, 4, 64, asof)
    q.awaitTermination()
    ix = index.load(spark, path, 12, 4, 64)
    done = sorted(r[0] for r in ix.catalog.where("level = 'day'").select("period").distinct().collect())
    assert 25 <= len(done) <= 30
    ingest.flush(ingest.as_readings(e), path, done, asof, 12, 4, 64)
    ix = index.load(spark, path, 12, 4, 64)
    want = ingest.daily_cells(ingest.as_readings(e)).where("dataset = 'view'").agg({"value": "sum"}).first()[0]
    box, jan = Rect(17 * 12, 8 * 12, 18 * 12, 9 * 12), DateRange(dt.date(2024, 1, 1), dt.date(2024, 1, 31))
    assert query.aggregate(ix, "view", box, jan).first().n_sum == want
    assert ix.catalog.where("level = 'month' AND dataset = 'view'").count() == 1


def test_late_rows(spark):
    e = spark.read.parquet(f"{SF}/events.parquet")
    r = ingest.as_readings(e)
    assert ingest.late_rows(r, "0 days").count() >= ingest.late_rows(r, "9 days").count()
    assert feeds.evt(spark, SF).count() == ingest.daily_cells(r).count()


def test_streams_meet_tables_and_late_rows_go_aside(spark, tmp_path):
    from tilecube.workloads.relational import SPECS

    folder = tmp_path / "in"
    e = spark.read.parquet(f"{SF}/events.parquet")
    e.coalesce(1).write.parquet(str(folder))
    out = str(tmp_path / "out")
    stream = ingest.in_domain(ingest.read_events(spark, str(folder)), SPECS)
    stream.writeStream.format("parquet").option("checkpointLocation", str(tmp_path / "c1")).trigger(availableNow=True).start(out).awaitTermination()
    plain = ingest.in_domain(ingest.as_readings(e), SPECS)
    rows = lambda df: sorted((r.event_id, r.dataset, r.value) for r in df.select("event_id", "dataset", F.coalesce("value", F.lit(-1)).alias("value")).collect())
    assert rows(spark.read.parquet(out)) == rows(plain)
    path = shared_dir(spark, "ix")
    first = ingest.daily_cells(ingest.as_readings(e.where("ts < TIMESTAMP_NTZ'2024-01-11'")))
    index.append_day(first, path, dt.date(2024, 1, 11), 12, 4, 64)
    ingest.set_aside(ingest.read_events(spark, str(folder)), path, str(tmp_path / "c2"), 12, 4, 64).awaitTermination()
    late = spark.read.parquet(f"{path}/late")
    want = ingest.as_readings(e).withColumn("day", F.to_date("ts"))
    last = {r.dataset: r.d for r in first.groupBy("dataset").agg(F.max("day").alias("d")).collect()}
    assert late.count() == sum(1 for r in want.collect() if r.dataset in last and r.day <= last[r.dataset])
    dirty = index.mark_dirty(index.load(spark, path, 12, 4, 64).catalog, late).where("dirty").count()
    assert dirty > 0


def test_ranges_of_arrivals_see_what_came_before(spark):
    e = spark.read.parquet(f"{SF}/events.parquet")
    r = ingest.as_readings(e).withColumn("event_id", (F.col("event_id") * 7919) % 100_003)
    ids = lambda df: sorted(x.event_id for x in df.select("event_id").collect())
    assert ids(ingest.late_rows(r, arrivals=700)) == ids(ingest.late_rows(r, arrivals=1 << 40)) != []


def test_approximate_counts(spark):
    import __spark_entry__ as entry

    exact = {x.l_returnflag: x.parts for x in entry.queries()["agg_distinct"](spark, SF).collect()}
    for x in entry.queries()["agg_approx_distinct"](spark, SF).collect():
        assert abs(x.parts - exact[x.l_returnflag]) <= 0.15 * exact[x.l_returnflag]
