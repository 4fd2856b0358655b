"""The feeds and common steps as DuckDB SQL, written from the raw tables."""

from __future__ import annotations


def _cells(table: str, dataset: str, day: str, h: str, v: str, x: str, y: str, value: str, more: str = "") -> str:
    ints = ", ".join(f"CAST({e} AS INTEGER) AS {n}" for n, e in (("h", h), ("v", v), ("x", x), ("y", y)))
    return f"SELECT {dataset} AS dataset, CAST({day} AS DATE) AS day, {ints}, CAST({value} AS BIGINT) AS value FROM {table} {more}"


_CENTS = "round(o_totalprice * 100)"
ORD1 = "ord1 AS (" + _cells("orders", "'ord'", "DATE '2012-12-20' + CAST(o_orderkey // 144 AS INTEGER)", "21", "6", "o_orderkey % 144 % 12", "(o_orderkey % 144) // 12", _CENTS) + ")"
_SMOOTH = f"1000 + 40 * (o_orderkey % 144 % 12) + 25 * ((o_orderkey % 144) // 12) + 5 * ((o_orderkey // 144) % 30) + (CAST({_CENTS} AS BIGINT) % 7)"
ORD1S = "ord1s AS (" + _cells("orders", "'ords'", "DATE '2012-12-20' + CAST(o_orderkey // 144 AS INTEGER)", "21", "6", "o_orderkey % 144 % 12", "(o_orderkey % 144) // 12", _SMOOTH) + ")"
_T, _R = "((o_orderkey % 576) // 144)", "(o_orderkey % 576 % 144)"
_D4 = "DATE '2013-12-28' + CAST(o_orderkey // 576 AS INTEGER)"
ORD4 = "ord4 AS (" + _cells("orders", "'ord4'", _D4, f"17 + {_T} % 2", f"8 + {_T} // 2", f"{_R} % 12", f"{_R} // 12", _CENTS) + ")"
POLE = "pole AS (" + _cells("orders", "'pole'", _D4, f"14 + {_T} % 2", f"{_T} // 2", f"{_R} % 12", f"{_R} // 12", _CENTS) + ")"
SHIP = "ship AS (" + _cells("lineitem", "'ship_qty'", "l_shipdate", "17 + (l_partkey // 12) % 2", "8 + (l_orderkey // 12) % 2", "l_partkey % 12", "l_orderkey % 12", "max(l_quantity)", "GROUP BY ALL") + ")"
_K = "CAST(json_extract_string(props, '$.k') AS INTEGER)"
EVT_RAW = f"evr AS (SELECT event_id, user_id, ts, event_type AS dataset, CAST(ts AS DATE) AS day, 17 AS h, 8 AS v, CAST(user_id % 12 AS INTEGER) AS x, CAST({_K} % 12 AS INTEGER) AS y, CAST(round(value * 100) AS BIGINT) AS value FROM events)"
EVT = EVT_RAW + ", evt AS (SELECT dataset, day, h, v, x, y, max(value) AS value FROM evr GROUP BY ALL)"
EMB = """emb AS (SELECT 'emb' AS dataset, DATE '2013-01-01' + CAST(vec_id // 4 AS INTEGER) AS day, CAST(17 + (vec_id % 4) % 2 AS INTEGER) AS h, CAST(8 + (vec_id % 4) // 2 AS INTEGER) AS v,
  CAST(p % 8 AS INTEGER) AS x, CAST(p // 8 AS INTEGER) AS y, CAST(floor(CAST(embedding[p + 1] AS DOUBLE) * 10000) AS BIGINT) AS value FROM embeddings, range(64) t(p))"""
PART = "part1 AS (" + _cells("part", "'part'", "DATE '2014-04-08'", "10 + (p_partkey // 2304) % 3", "7 + (p_partkey // 2304) // 3", "p_partkey % 2304 % 48", "(p_partkey % 2304) // 48", "p_size") + ")"
WATER = "((x // 4) + 2 * (y // 4)) % 7 = 3"
_DI = "(day - DATE '2012-12-20')"
HIDDEN = f"(((x // 3) + (y // 3) + {_DI}) % 5 = 0 OR (x + 2 * {_DI}) % 12 = 0 OR ({_DI} % 3 = 0 AND y = {_DI} % 12))"
MASKED = f"masked AS (SELECT dataset, day, h, v, x, y, value AS truth, {WATER} AS water, CASE WHEN {HIDDEN} THEN NULL ELSE value END AS value FROM ord1s)"


def one_pass(src: str, dst: str, n: int) -> str:
    """A recovery pass over (day, x, y, val, pass_no), for one tile a day."""
    parts = []
    for a, line in (("x", "y"), ("y", "x")):
        before = f"OVER (PARTITION BY day, {line} ORDER BY {a} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)"
        after = f"OVER (PARTITION BY day, {line} ORDER BY {a} ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)"
        known = f"CASE WHEN val IS NOT NULL THEN {a} END"
        parts += [
            f"last_value({known} IGNORE NULLS) {before} AS {a}a", f"last_value(val IGNORE NULLS) {before} AS {a}av",
            f"first_value({known} IGNORE NULLS) {after} AS {a}b", f"first_value(val IGNORE NULLS) {after} AS {a}bv",
        ]
    est = {a: f"CASE WHEN {a}a IS NOT NULL AND {a}b IS NOT NULL AND {a}b > {a}a THEN ({a}av * ({a}b - {a}) + {a}bv * ({a} - {a}a)) / (({a} - {a}a) + ({a}b - {a})) ELSE coalesce({a}av, {a}bv) END" for a in "xy"}
    return f"""{dst}_w AS (SELECT *, {", ".join(parts)} FROM {src}),
{dst}_e AS (SELECT *, {est["x"]} AS ex, {est["y"]} AS ey FROM {dst}_w),
{dst} AS (SELECT day, x, y, truth, CASE WHEN val IS NOT NULL THEN val WHEN ex IS NOT NULL AND ey IS NOT NULL THEN (ex + ey) / 2 ELSE coalesce(ex, ey) END AS val,
  CASE WHEN val IS NULL AND coalesce(ex, ey) IS NOT NULL THEN {n} ELSE pass_no END AS pass_no FROM {dst}_e)"""


RECOVERED = ", ".join([
    ORD1S, MASKED, "p0 AS (SELECT day, x, y, truth, CAST(value AS DOUBLE) AS val, CASE WHEN value IS NOT NULL THEN 0 END AS pass_no FROM masked WHERE NOT water)", one_pass("p0", "p1", 1), one_pass("p1", "p2", 2),
])


def morton(x: str, y: str, bits: int) -> str:
    return " + ".join(f"((({x}::BIGINT >> {b}) & 1) << {2 * b}) + ((({y}::BIGINT >> {b}) & 1) << {2 * b + 1})" for b in range(bits))


def lookup(res: int, bits: int, name: str = "lk") -> str:
    return f"{name} AS (SELECT x, y, z, row_number() OVER (ORDER BY z) - 1 AS pos FROM (SELECT CAST(a % {res} AS INTEGER) AS x, CAST(a // {res} AS INTEGER) AS y, {morton(f'(a % {res})', f'(a // {res})', bits)} AS z FROM range({res * res}) t(a)))"


def nodes(res: int, bits: int, capacity: int) -> str:
    """lk, all (node, pos) pairs, and the nodes that exist: the root and those whose parent holds more than the capacity."""
    pairs = " UNION ALL ".join(f"SELECT {4**k} + (z >> {2 * (bits - k)}) AS node_id, {k} AS level, x, y, pos FROM lk" for k in range(bits + 1))
    return f"""{lookup(res, bits)}, np AS ({pairs}),
cnt AS (SELECT node_id, level, count(*) AS n, min(pos) AS start, max(pos) + 1 AS "end", min(x) AS bx0, min(y) AS by0, max(x) + 1 AS bx1, max(y) + 1 AS by1 FROM np GROUP BY ALL),
nodes AS (SELECT c.*, c.n <= {capacity} OR c.level = {bits} AS is_leaf FROM cnt c LEFT JOIN cnt p ON p.node_id = c.node_id >> 2 AND p.level = c.level - 1 WHERE c.level = 0 OR p.n > {capacity})"""


TOTALS = "CAST(sum(value) AS BIGINT) AS n_sum, min(value) AS n_min, max(value) AS n_max, count(value) AS n_cnt, round(CAST(sum(value) AS BIGINT) / count(value), 6) AS avg, max(value) - min(value) AS range"


def gazetteer(gx: int, gy: int, w: int, h: int) -> str:
    r0, r1 = (f"{gx} + ({w} * n_regionkey) // 5", f"{gx} + ({w} * (n_regionkey + 1)) // 5")
    b = "(n_nationkey // 5)"
    cast = lambda *e: ", ".join(f"CAST({x} AS INTEGER) AS {n}" for n, x in zip(("x0", "y0", "x1", "y1"), e, strict=True))
    sx, sy = f"{gx} + s_suppkey % {w}", f"{gy} + (s_suppkey // {w}) % {h}"
    return f"""gaz AS (SELECT 'WORLD' AS name, 'world' AS kind, {cast(gx, gy, gx + w, gy + h)}
UNION ALL SELECT r_name, 'region', {cast(r0.replace("n_region", "r_region"), gy, r1.replace("n_region", "r_region"), gy + h)} FROM region
UNION ALL SELECT n_name, 'nation', {cast(r0, f"{gy} + ({h} * {b}) // 5", r1, f"{gy} + ({h} * ({b} + 1)) // 5")} FROM nation
UNION ALL SELECT s_name, 'supplier', {cast(sx, sy, f"{sx} + 1", f"{sy} + 1")} FROM supplier)"""
