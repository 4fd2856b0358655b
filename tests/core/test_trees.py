import datetime as dt

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tilecube.functions.zorder import np_demorton, np_morton
from tilecube.model import DateRange, Rect
from tilecube.operators.metrics import tile_build
from tilecube.plans import stock
from tilecube.plans.covers import period_end, spatial_filter, temporal_cover


@pytest.mark.parametrize(("res", "cap", "n"), [(8, 4, 21), (12, 4, 50), (24, 4, 194), (48, 4, 770), (1200, 100, 30069), (7, 1, None), (12, 144, 1)])
def test_tree_shape(res, cap, n):
    t = stock.StockTree(res, cap)
    assert n is None or len(t.ids) == n
    assert sorted(t.lookup.tolist()) == list(range(res * res)) and (t.order[t.lookup] == np.arange(res * res)).all()
    x, y = t.cells(np.arange(res * res))
    assert (np.diff(np_morton(x, y, t.bits)) > 0).all()
    assert t.start[0] == 0 and t.end[0] == res * res and len(set(t.ids.tolist())) == len(t.ids)
    box = t.boxes(np.arange(len(t.ids)))
    for k in range(0, len(t.ids), max(1, len(t.ids) // 200)):
        xs, ys = x[t.start[k] : t.end[k]], y[t.start[k] : t.end[k]]
        assert (xs.min(), ys.min(), xs.max() + 1, ys.max() + 1) == tuple(box[k])
        kids = np.flatnonzero(t.ids >> 2 == t.ids[k])
        if len(kids):
            assert t.start[kids[0]] == t.start[k] and t.end[kids[-1]] == t.end[k] and not t.leaf[k]
        else:
            assert t.leaf[k]


def test_memory_of_the_largest_tree():
    assert stock.StockTree(4800, 100).nbytes <= 100e6


@settings(max_examples=60, deadline=None)
@given(st.sampled_from([8, 12, 24, 48]), st.sampled_from([1, 4, 100]), st.lists(st.integers(-3, 52), min_size=4, max_size=4))
def test_cover_tiles_the_box(res, cap, box):
    t = stock.get(res, cap)
    x0, y0, x1, y1 = min(box[0], box[2]), min(box[1], box[3]), max(box[0], box[2]), max(box[1], box[3])
    c = t.cover(x0, y0, x1, y1)
    x, y = t.cells(np.arange(res * res))
    want = np.flatnonzero((x >= x0) & (x < x1) & (y >= y0) & (y < y1))
    got = np.concatenate([np.arange(a, b) for a, b in c.runs] or [[]])
    assert got.tolist() == want.tolist()
    rows = t.at(c.nodes)
    parts = sum(int(t.end[r] - t.start[r]) for r in rows) + int(sum(b - a for a, b in c.border))
    assert parts == len(want)


def test_known_covers():
    c = stock.get(12, 4).cover(2, 3, 9, 11)
    assert (len(c.nodes), len(c.leaves), c.leaf_cells, c.visited) == (6, 11, 44, 46)
    c = stock.get(1200, 100).cover(100, 100, 1100, 900)
    assert (len(c.nodes), len(c.leaves), c.leaf_cells, c.visited) == (465, 450, 28800, 1783)


def test_morton_round_trip():
    x, y = np.meshgrid(np.arange(64), np.arange(64))
    a, b = np_demorton(np_morton(x, y, 6), 6)
    assert (a == x).all() and (b == y).all()


def calendar(d0, d1, asof):
    days = [d0 + dt.timedelta(days=i) for i in range((d1 - d0).days + 1)]
    out = {("day", d) for d in days}
    for lv in ("month", "year"):
        starts = {d.replace(day=1) if lv == "month" else d.replace(month=1, day=1) for d in days}
        out |= {(lv, s) for s in starts if period_end(lv, s) < asof}
    return out


@pytest.mark.parametrize(("d0", "d1", "years", "months", "days"), [
    ("2013-02-10", "2013-03-15", 0, 0, 34), ("2012-12-30", "2014-02-03", 1, 1, 5), ("2001-01-02", "2003-12-30", 1, 22, 60), ("2014-01-01", "2014-03-21", 0, 2, 21),
])
def test_temporal_cover(d0, d1, years, months, days):
    d0, d1 = dt.date.fromisoformat(d0), dt.date.fromisoformat(d1)
    asof = dt.date(2014, 3, 22) if d1.year == 2014 and d0.year == 2014 else dt.date(2020, 1, 1)
    have = calendar(dt.date(2000, 1, 1), dt.date(2014, 3, 21), asof)
    got = temporal_cover(have, DateRange(d0, d1))
    count = {lv: sum(p[0] == lv for p in got) for lv in ("year", "month", "day")}
    assert (count["year"], count["month"], count["day"]) == (years, months, days)
    covered = sorted(s + dt.timedelta(days=i) for lv, s in got for i in range((period_end(lv, s) - s).days + 1))
    assert covered == [d0 + dt.timedelta(days=i) for i in range((d1 - d0).days + 1)]
    assert len(temporal_cover(have, DateRange(d0, d1), ("day",))) == (d1 - d0).days + 1


def test_spatial_filter_and_bad_input():
    b = spatial_filter(Rect(5, 0, 24, 21), [(0, 0), (1, 0), (0, 1), (1, 1), (2, 2)], 12)
    assert [(t.h, t.v, t.contained) for t in b] == [(0, 0, False), (0, 1, False), (1, 0, True), (1, 1, False)]
    assert spatial_filter(Rect(3, 3, 3, 9), [(0, 0)], 12) == []
    for bad in (lambda: Rect(2, 0, 1, 1), lambda: DateRange(dt.date(2020, 1, 2), dt.date(2020, 1, 1)), lambda: stock.StockTree(0)):
        with pytest.raises(ValueError):
            bad()


def test_tile_build_with_and_without_shared_tree():
    assert tile_build(48, 4) >= 0 and tile_build(48, 4, shared=False) >= 0
