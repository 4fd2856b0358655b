import datetime as dt
import xml.etree.ElementTree as ET

import numpy as np
import pytest
from pyspark.sql import functions as F

from tilecube.model import Rect
from tilecube.operators import images, pyramid, recover, render, service
from tilecube.sources import archive, feeds
from tilecube.workloads.pictures import ORD4_PLANE, PART_PLANE, SHIP_PLANE

SF = "/root/testdata/sf0.01"


def test_png_and_kml():
    a = np.random.default_rng(1).integers(0, 256, (7, 5, 4)).astype(np.uint8)
    assert (images.png_decode(images.png(a)) == a).all()
    movie = images.apng([a, a[::-1]])
    assert movie.startswith(images.SIGNATURE) and movie.count(b"fcTL") == 2 and movie.count(b"fdAT") == 1
    root = ET.fromstring(images.kml(0, 10, -5, 5, "a.png", "x & y", "2014-04-08"))
    assert root.find(".//{*}north").text == "10"


def test_colours(spark):
    df = spark.createDataFrame([(0.0,), (25.0,), (50.0,), (75.0,), (100.0,), (500.0,)], "v double").withColumns(render.color(F.col("v"), 0, 100))
    got = [(r.r, r.g, r.b) for r in df.collect()]
    assert got == [(0, 0, 255), (0, 255, 255), (0, 255, 0), (255, 255, 0), (255, 0, 0), (255, 0, 0)]
    assert spark.range(1).withColumns(render.color(F.lit(3.0), 3, 3)).first().b == 255


def test_picture_and_video(spark):
    cells = feeds.ord4(spark, SF)
    d = dt.date(2013, 12, 28)
    img = images.png_decode(render.encode(render.heatmap(cells, 12, d, ORD4_PLANE, 48, 48, 0, 5e7), 48, 48))
    assert (img[..., 3] == 255).all()
    part = images.png_decode(render.encode(render.heatmap(feeds.part(spark, SF), 48, dt.date(2014, 4, 8), PART_PLANE, 64, 64, 1, 50, footprint=False), 64, 64))
    assert (part[..., 3] == 0).any() and (part[..., 3] == 255).any()
    assert render.video(cells, 12, d, d + dt.timedelta(days=2), ORD4_PLANE, 8, 8, 0, 5e7).count(b"fcTL") == 3


def test_pyramids(spark):
    p = feeds.part(spark, SF)
    full = pyramid.place(p, 48, PART_PLANE, 3, 16)
    assert full.count() == 3 * p.count()
    store = pyramid.write(pyramid.build(p, 48, PART_PLANE, 2, 16, "replicate"), 1, 50, 16).cache()
    assert images.png_decode(service.tile(store, 0, 0, 0)).shape == (16, 16, 4) and service.tile(store, 1, 9, 9) is None
    assert {r.name for r in store.collect()} <= {f"tile-{i}-{x}-{y}.png" for i in range(2) for x in range(2) for y in range(2)}


def test_sampling_follows_its_rates(spark):
    ship = feeds.ship(spark, SF)
    n = ship.count()
    rates = pyramid.rates(n, 3, 8)
    got = {r.i: r.n for r in pyramid.place(ship, 12, SHIP_PLANE, 3, 8, rates).groupBy("i").agg(F.count("*").alias("n")).collect()}
    for i, r in enumerate(rates):
        assert abs(got[i] - n * r) < 5 * (n * r) ** 0.5 + 1
    full = pyramid.build(ship, 12, SHIP_PLANE, 3, 8, "replicate").count()
    cover = [pyramid.build(ship, 12, SHIP_PLANE, 3, 8, "adaptive", a, n).count() / full for a in (1.0, 3.0, 1e9)]
    assert cover[0] < cover[1] <= cover[2] == 1
    a = sorted(map(str, pyramid.build(ship, 12, SHIP_PLANE, 3, 8, "adaptive", 1e9, n).collect()))
    assert a == sorted(map(str, pyramid.build(ship, 12, SHIP_PLANE, 3, 8, "replicate").collect()))


def test_degenerate(spark):
    none = feeds.part(spark, SF).limit(0)
    assert render.pixels(none, 48, PART_PLANE, 8, 8).count() == 0
    assert pyramid.rates(0, 2) == [1.0, 1.0] and pyramid.viewport(1, 0, 0, 600, 600, 256) == [(1, 0, 0), (1, 0, 1), (1, 1, 0), (1, 1, 1)]
    assert pyramid.estimate_points(Rect(0, 0, 3, 4), days=2, share=0.5) == 12


def drawn(df):
    return sorted((r.px, r.py, float(r.vsum), r.vcnt) for r in df.collect())


def test_arrays_and_readings_draw_alike(spark):
    cells = feeds.ord4(spark, SF).where("day = DATE'2013-12-29'")
    arrays = archive.to_arrays(cells, 12).cache()
    for rect in (ORD4_PLANE, Rect(17 * 12 + 3, 8 * 12 + 5, 18 * 12 + 9, 9 * 12 + 2), Rect(17 * 12, 8 * 12, 17 * 12 + 1, 8 * 12 + 1)):
        for w, h in ((5, 7), (24, 24), (50, 31), (1, 90)):
            for footprint in (True, False):
                want = drawn(render.pixels(cells, 12, rect, w, h, footprint=footprint))
                assert drawn(render.draw(arrays, 12, rect, w, h, footprint=footprint)) == want, (rect, w, h, footprint)
    globe = render.Globe(-11.0, 9.0, -12.0, 13.0)
    one = drawn(render.draw(arrays, 12, globe, 25, 40, footprint=False))
    assert one == drawn(render.pixels_globe(cells, 12, globe, 25, 40)) and one
    wide = render.draw(arrays, 12, globe, 250, 200)
    assert wide.count() > 20 * len(one) and {(r.px, r.py) for r in wide.collect()} <= {(x, y) for x in range(250) for y in range(200)}


def test_only_tiles_of_the_area_are_read(spark, tmp_path):
    archive.write(archive.to_arrays(feeds.ord4(spark, SF), 12), str(tmp_path))
    a = archive.read(spark, str(tmp_path))
    plan = render.draw(a.where("day = DATE'2013-12-29'"), 12, Rect(17 * 12, 8 * 12, 17 * 12 + 4, 8 * 12 + 4), 4, 4)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(h), IsNotNull(v), GreaterThanOrEqual(h,17), LessThanOrEqual(h,17)" in plan.replace("\n", " ")
    assert render.tiles_of(render.Globe(-5, 5, -5, 5), 12) == [(h, v) for h in (17, 18) for v in (8, 9)]
    assert render.in_area(a, Rect(0, 0, 12, 12), 12).count() == 0


def test_heat_map_sources(spark):
    from tilecube.workloads import built

    day, cells = dt.date(2013, 12, 29), feeds.ord4(spark, SF)
    want = sorted(map(str, render.heatmap(cells, 12, day, ORD4_PLANE, 9, 9, 0, 5e7).collect()))
    assert sorted(map(str, render.heatmap(archive.to_arrays(cells, 12), 12, day, ORD4_PLANE, 9, 9, 0, 5e7).collect())) == want
    ix = built.of(spark, SF, "ord4")
    assert sorted(map(str, render.heatmap(ix, 12, day, ORD4_PLANE, 9, 9, 0, 5e7, dataset="ord4").collect())) == want
    some = archive.to_arrays(cells.where("x <> 3 AND y <> 4"), 12)
    mask = recover.pack_mask(cells.where("day = DATE'2013-12-29'").selectExpr("h", "v", "x", "y", "x = 0 AS water"), 12)
    got = {(r.px, r.py) for r in render.heatmap(some, 12, day, ORD4_PLANE, 24, 24, 0, 5e7, recover=True, mask=mask).collect()}
    assert got == {(x, y) for x in range(24) for y in range(24) if x % 12}
    with pytest.raises(ValueError):
        render.heatmap(cells, 12, day, ORD4_PLANE, 9, 9, 0, 5e7, recover=True)


def test_pictures_of_strips(spark, monkeypatch):
    rng = np.random.default_rng(5)
    a = rng.integers(0, 256, (37, 11, 4)).astype(np.uint8)
    assert (images.png_decode(images.png_of_strips([images.strip(a[i : i + 5]) for i in range(0, 37, 5)], 11, 37)) == a).all()
    rows = [(x, y, *map(int, a[y, x, :3]), 255) for x in range(11) for y in range(37) if y % 9]
    df = spark.createDataFrame(rows, "px int, py int, r int, g int, b int, a int")
    monkeypatch.setattr(render, "STRIP_PIXELS", 44)
    got = images.png_decode(render.encode(df, 11, 37))
    a[..., 3] = 255
    a[::9] = 0
    assert (got == a).all()
    assert (images.png_decode(render.encode(df.limit(0), 11, 37)) == 0).all()


def test_stored_images_or_drawn(spark):
    from tilecube.workloads import built

    ix, day = built.of(spark, SF, "ord4"), dt.date(2013, 12, 29)
    store = pyramid.write(pyramid.build_day(ix, "ord4", day, ORD4_PLANE, 3, 8, "replicate"), 0, 5e7, 8).cache()
    for i, x, y in ((0, 0, 0), (2, 1, 2), (1, 1, 0)):
        made = service.tile_or_draw(store.limit(0), ix, "ord4", day, ORD4_PLANE, i, x, y, 8, 0, 5e7)
        assert (images.png_decode(made) == images.png_decode(service.tile(store, i, x, y))).all()
    for kind, magic in (("heatmap", 0), ("video", 3)):
        r = service.answered(ix, kind, "ord4", ORD4_PLANE, service.date_range("2013-12-29", "2013-12-31")).first()
        assert bytes(r.png).startswith(images.SIGNATURE) and bytes(r.png).count(b"fcTL") == magic
    low, high = render.stretch(feeds.ord4(spark, SF))
    assert low < high


def test_images_as_files(spark, tmp_path):
    (tmp_path / "a.png").write_bytes(images.png(np.zeros((2, 3, 4), np.uint8)))
    r = spark.read.format("binaryFile").load(str(tmp_path)).first()
    assert images.png_decode(bytes(r.content)).shape == (2, 3, 4)
