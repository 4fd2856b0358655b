import datetime as dt
import random

import pytest
from pyspark.sql import functions as F

from tilecube.functions.geometry import cell_to_lonlat
from tilecube.functions.register import register
from tilecube.model import DateRange, Rect
from tilecube.operators import baseline, index, query, service
from tilecube.pipeline import daily
from tilecube.session import shared_dir
from tilecube.sources import archive, datasource, feeds
from tilecube.workloads import built

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def small(spark):
    """F-ORD1 with one file partition for each period."""
    path = shared_dir(spark, "ix")
    r = feeds.ord1(spark, SF).where("day < DATE'2013-02-05'").cache()
    return r, path, index.bulk_load(r, path, dt.date(2013, 2, 5), 12, 4, 64)


def plain(row):
    return tuple(row)


def test_all_paths_agree_on_random_ranges(spark, small):
    r, path, ix = small
    rng = random.Random(9)
    gx, gy = 21 * 12, 6 * 12
    boxes = [Rect(gx, gy, gx + 12, gy + 12), Rect(gx + 3, gy + 3, gx + 3, gy + 9), Rect(0, 0, 5, 5), Rect(gx + 5, gy + 5, gx + 6, gy + 6)]
    boxes += [Rect(gx + a, gy + b, gx + a + rng.randrange(1, 9), gy + b + rng.randrange(1, 9)) for a, b in [(rng.randrange(9), rng.randrange(9)) for _ in range(2)]]
    spans = [("2012-12-20", "2013-02-04"), ("2013-01-01", "2013-01-31"), ("2012-12-30", "2013-02-02"), ("2013-01-05", "2013-01-05"), ("2010-01-01", "2010-02-01")]
    for i, box in enumerate(boxes):
        dates = DateRange(*map(dt.date.fromisoformat, spans[i % len(spans)]))
        want = plain(baseline.brute_aggregate(r, "ord", box, dates, 12).first())
        assert plain(query.aggregate(ix, "ord", box, dates).first()) == want
        local = query.local_aggregate(ix, path, "ord", box, dates)
        assert (local["n_sum"], local["n_min"], local["n_max"], local["n_cnt"]) == want[:4]
        rows = sorted(map(plain, query.select(ix, "ord", box, dates).select("day", "h", "v", "x", "y", "value").collect()))
        assert rows == sorted(map(plain, baseline.brute_select(r, "ord", box, dates, 12).select("day", "h", "v", "x", "y", "value").collect()))
        assert sorted(query.local_select(ix, path, "ord", box, dates)) == rows
    assert query.aggregate(ix, "nothing", boxes[0], DateRange(dt.date(2013, 1, 1), dt.date(2013, 1, 2))).first().n_cnt == 0


def test_periods_are_pruned(spark, small):
    _, _, ix = small
    df = query.aggregate(ix, "ord", Rect(21 * 12, 6 * 12, 21 * 12 + 5, 6 * 12 + 5), DateRange(dt.date(2013, 1, 1), dt.date(2013, 1, 31)))
    text = df._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(dataset" in text and "level" in text
    assert query.explain(ix, "ord", Rect(21 * 12, 6 * 12, 22 * 12, 7 * 12), DateRange(dt.date(2013, 1, 1), dt.date(2013, 1, 31)))["partitions"] == 1


def test_box_on_the_globe_and_engines(spark, small):
    r, path, ix = small
    dates = DateRange(dt.date(2013, 1, 1), dt.date(2013, 1, 3))
    a, b = cell_to_lonlat(*(F.col(c) for c in ("h", "v", "x", "y")), 12)
    want = r.where("day BETWEEN DATE'2013-01-01' AND DATE'2013-01-03'").where(a.between(22, 27.5) & b.between(34, 40)).count()
    got = query.select_lonlat(ix, "ord", (22, 27.5), (34, 40), dates)
    assert got.count() == want > 0 and query.select_lonlat(ix, "ord", (22, 27.5), (34, 40), dates, exact=False).count() >= want
    assert query.select_lonlat(ix, "ord", (22, 27.5), (175, -175), dates).count() == 0
    box = Rect(21 * 12 + 1, 6 * 12 + 1, 21 * 12 + 8, 6 * 12 + 9)
    answers = [query.answer(ix, path, "ord", box, dates, e) for e in ("auto", "local", "cluster")]
    assert answers[0] == answers[1] == answers[2]


def test_top_of_each_query_by_lateral_join(spark, small):
    r, _, _ = small
    days = spark.createDataFrame([(dt.date(2013, 1, 1),), (dt.date(2013, 1, 2),)], "d date")
    top = days.lateralJoin(r.where(F.col("day") == F.col("d").outer()).select("x", "y", "value").orderBy(F.desc("value")).limit(2))
    assert top.count() == 4


def test_append_late_day_and_rebuild(spark):
    path = shared_dir(spark, "ix")
    r = feeds.ord1(spark, SF).where("day BETWEEN DATE'2012-12-20' AND DATE'2013-01-31'")
    index.bulk_load(r.where("day <> DATE'2013-01-10'"), path, dt.date(2013, 2, 1), 12, 4, 64)
    ix = index.append_day(r.where("day = DATE'2013-01-10'"), path, dt.date(2013, 2, 1), 12, 4, 64)
    box, jan = Rect(21 * 12 + 1, 6 * 12 + 1, 22 * 12, 7 * 12), DateRange(dt.date(2013, 1, 1), dt.date(2013, 1, 31))
    assert plain(query.aggregate(ix, "ord", box, jan).first()) == plain(baseline.brute_aggregate(r, "ord", box, jan, 12).first())
    assert ix.catalog.where("level = 'month' AND period = DATE'2013-01-01'").first().c == 31
    again = index.append_day(r.where("day = DATE'2013-01-10'"), path, dt.date(2013, 2, 1), 12, 4, 64)
    assert again.catalog.where("level = 'day'").count() == 43


def test_daily_pipeline_fills_holes(spark):
    path = shared_dir(spark, "ix")
    cells = feeds.masked(feeds.ord1s(spark, SF)).where("day = DATE'2012-12-21'")
    ix = daily(cells.select(*feeds.COLUMNS), path, dt.date(2012, 12, 22), 12, 4, 64, F.expr(feeds.WATER))
    n = query.aggregate(ix, "ords", Rect(21 * 12, 6 * 12, 22 * 12, 7 * 12), DateRange(dt.date(2012, 12, 21), dt.date(2012, 12, 21))).first().n_cnt
    assert n == cells.where("NOT water").count()


def test_golden_values(spark):
    from tilecube.workloads import queries as Q

    got = query.aggregate(built.of(spark, SF, "ord"), "ord", Q.BOX, Q.CITY).first()
    assert (got.n_cnt, got.n_sum, got.n_min, got.n_max) == (1904, 46_556_606_813, 113_074, 49_988_912)
    got = query.aggregate(built.of(spark, SF, "ship_qty"), "ship_qty", Q.SHIP_ALL, Q.LONG).first()
    assert (got.n_cnt, got.n_sum, got.n_min, got.n_max) == (34_953, 898_744, 1, 50)


def test_source_pushes_ranges(spark, small):
    r, path, ix = small
    datasource.register(spark)
    df = spark.read.format("tilecube").options(path=path.removeprefix("file://"), dataset="ord", res=12, capacity=4).load()
    got = df.where("day BETWEEN DATE'2012-12-31' AND DATE'2013-02-01' AND gx >= 254 AND gx < 258 AND gy = 75")
    want = r.where("day BETWEEN DATE'2012-12-31' AND DATE'2013-02-01' AND x BETWEEN 2 AND 5 AND y = 3")
    assert sorted(map(plain, got.select("day", "x", "y", "value").collect())) == sorted(map(plain, want.select("day", "x", "y", "value").collect()))
    assert got.rdd.getNumPartitions() == 3  # a month and a day at either end
    assert df.where("gx < 0").count() == 0


def test_source_deals_tiles_to_tasks(spark, monkeypatch):
    ix = built.of(spark, SF, "ord4")
    path = shared_dir(spark, "ix")
    index.save(ix, path)
    datasource.register(spark)
    df = spark.read.format("tilecube").options(path=path, dataset="ord4", res=12, capacity=4).load()
    reader = datasource.TilecubeReader({"path": path, "dataset": "ord4", "res": "12", "capacity": "4"})
    monkeypatch.setattr(datasource, "TILES", 2)
    parts = reader.partitions()
    assert all(len(p.tiles) <= 2 for p in parts) and len(parts) > 1.5 * len({(p.level, p.period) for p in parts})
    assert df.count() == feeds.ord4(spark, SF).count()


def test_sql_functions(spark):
    register(spark)
    assert spark.sql("SELECT count(*) FROM quad_cover(12, 4, 2, 3, 9, 11) WHERE kind = 'node'").first()[0] == 6
    assert spark.sql("SELECT n_sum, n_cnt FROM tile_nodes(array(1L, 2L, NULL, 4L), 2, 4)").first() == (7, 3)
    assert spark.sql("SELECT tile_fill(array(1D, NULL, NULL, 4D), 2)").first()[0] == [1.0, 2.5, 2.5, 4.0]
    assert spark.sql("SELECT tile_fill_land(array(1D, NULL, NULL, 4D), 2, array(false, true, false, false))").first()[0] == [1.0, None, 2.5, 4.0]
    assert spark.sql("SELECT tile_zorder(array(0L, 1L, 2L, 3L), 2)").first()[0] == [0, 1, 2, 3]


def test_archive_round_trip(spark, sf_dir):
    path = shared_dir(spark, "archive")
    r = feeds.ord4(spark, sf_dir)
    archive.write(archive.to_arrays(r, 12), path)
    back = archive.to_cells(archive.read(spark, path, "ord4")).where("value IS NOT NULL").select(*feeds.COLUMNS)
    assert sorted(map(plain, back.collect())) == sorted(map(plain, r.collect()))
    assert archive.read(spark, path, "ord4", dt.date(2013, 12, 29), dt.date(2013, 12, 29)).select("day").distinct().count() == 1
    for fmt in ("orc", "json", "csv"):
        r.write.format(fmt).save(f"{path}-{fmt}")
        assert spark.read.format(fmt).schema(r.schema).load(f"{path}-{fmt}").count() == r.count()


def test_requests(spark, small):
    _, _, ix = small
    path = shared_dir(spark, "requests")
    box = Rect(21 * 12, 6 * 12, 22 * 12, 7 * 12)
    service.submit(spark, path, "a", "aggregate", "ord", box, service.date_range("2013-01-09", "2013-01-02"), "x@example.org")
    done = service.run_pending(spark, path, ix).collect()
    assert [d.state for d in done] == ["done"] and spark.read.parquet(done[0].result_path).first().n_cnt == 8 * 144
    assert service.run_pending(spark, path, ix).count() == 1
    assert service.place(feeds.gazetteer(spark, SF), "world") == Rect(204, 96, 228, 120)


def test_a_period_is_spread_over_files(spark):
    """A year of many tiles: no file, hence no task, holds more than about the set number of values."""
    arrays = spark.range(400).selectExpr("'d' AS dataset", "make_date(2012, 1 + CAST(id % 4 AS INT), 1 + CAST(id % 7 AS INT)) AS day", "CAST(id div 28 % 6 AS INT) AS h", "CAST(id div 168 AS INT) AS v", "24 AS res", "transform(sequence(0, 575), p -> CAST(p * 7 + id AS BIGINT)) AS vals").dropDuplicates(["day", "h", "v"])
    path = shared_dir(spark, "ix")
    ix = index.bulk_load_arrays(arrays, path, dt.date(2013, 1, 1), 24, 4, 64)
    index.save(index.Index(ix.values.where("level = 'year'"), ix.nodes.where("level = 'year'"), ix.catalog.where("level = 'year'"), 24, 4, 64), f"{path}-cut", file_values=20_000, file_nodes=2000)
    cut = index.load(spark, f"{path}-cut", 24, 4, 64)
    for df, most, size in ((cut.values, 20_000, F.sum(F.size("vals"))), (cut.nodes, 2000, F.count("*"))):
        per_file = [r.n for r in df.groupBy(F.input_file_name().alias("f"), "period").agg(size.alias("n")).collect()]
        assert len(per_file) > 1 and max(per_file) < 2.5 * most
    whole = ix.values.where("level = 'year'").select("h", "v", "start", "vals")
    assert sorted(map(str, whole.collect())) == sorted(map(str, cut.values.select("h", "v", "start", "vals").collect()))
    assert {r.n for r in ix.values.groupBy("level").agg(F.max(F.col("end") - F.col("start")).alias("n")).collect()} == {64, 16, 1}
    total = query.aggregate(cut, "d", Rect(0, 0, 200, 200), DateRange(dt.date(2012, 1, 1), dt.date(2012, 12, 31))).first()
    assert total.n_cnt == arrays.count() * 576 and query.explain(cut, "d", Rect(0, 0, 200, 200), DateRange(dt.date(2012, 1, 1), dt.date(2012, 12, 31)))["partitions"] == 1


def test_blocks_are_met_by_number(spark, small):
    _, _, ix = small
    df = query.select(ix, "ord", Rect(21 * 12 + 3, 6 * 12 + 3, 21 * 12 + 4, 6 * 12 + 4), DateRange(dt.date(2012, 12, 25), dt.date(2013, 2, 2)))
    text = df._jdf.queryExecution().executedPlan().toString()
    assert any("block_id" in x for x in text.split("\n") if "Join [level" in x) and "NestedLoop" not in text and "Cartesian" not in text
    got = query.opened(ix, "ord", Rect(21 * 12 + 3, 6 * 12 + 3, 21 * 12 + 4, 6 * 12 + 4), DateRange(dt.date(2012, 12, 25), dt.date(2013, 2, 2))).first()
    assert got.partitions == 10 and got.values_matching == 40 and got.values_read == 9 * 64 + 31 * 16


def test_whole_tiles_pass_without_runs(spark, small):
    r, _, ix = small
    box, dates = Rect(21 * 12, 6 * 12, 22 * 12, 7 * 12), DateRange(dt.date(2012, 12, 25), dt.date(2013, 2, 2))
    df = query.fetch_all(ix, query.plan(ix, "ord", box, dates))
    assert "block_id" not in next(x for x in df._jdf.queryExecution().executedPlan().toString().split("\n") if "Join" in x)
    assert query.select(ix, "ord", box, dates).count() == baseline.brute_select(r, "ord", box, dates, 12).count()


def test_without_aggregates(spark, small):
    r, _, _ = small
    path = shared_dir(spark, "ix")
    index.save(index.build_daily(r.where("day < DATE'2012-12-24'"), 12, 4, 64, aggregates=False), path)
    ix = index.load(spark, path, 12, 4, 64, aggregates=False)
    box, dates = Rect(21 * 12 + 1, 6 * 12 + 2, 21 * 12 + 7, 6 * 12 + 9), DateRange(dt.date(2012, 12, 20), dt.date(2012, 12, 23))
    assert plain(query.aggregate(ix, "ord", box, dates).first()) == plain(baseline.brute_aggregate(r, "ord", box, dates, 12).first())


def test_late_days_mark_periods(spark, small):
    _, _, ix = small
    late = spark.createDataFrame([("ord", dt.date(2013, 1, 7), 21, 6), ("ord", dt.date(2013, 2, 2), 21, 6), ("ord", dt.date(2013, 1, 9), 3, 3)], "dataset string, day date, h int, v int")
    got = {(r.level, str(r.period)) for r in index.mark_dirty(ix.catalog, late).where("dirty").collect()}
    assert got == {("day", "2013-01-07"), ("month", "2013-01-01"), ("day", "2013-02-02")}
