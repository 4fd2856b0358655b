"""The operators around the methods, one thin query each, and the streams' batch twins."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from tilecube.model import DatasetSpec
from tilecube.operators import index
from tilecube.plans import stock
from tilecube.registry import workload
from tilecube.session import read_table
from tilecube.sources import feeds
from tilecube.streaming import ingest
from tilecube.workloads import built
from tilecube.workloads import twins as T

CENTS = "CAST(round(l_extendedprice * 100) AS BIGINT)"
L = lambda s, d: read_table(s, d, "lineitem")
O = lambda s, d: read_table(s, d, "orders")  # noqa: E731, E741


def q(name, sql):
    return workload(name, sql)


q("scan_project", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem")(lambda s, d: L(s, d).select("l_orderkey", "l_partkey", "l_quantity"))
q("filter_range", "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity BETWEEN 10 AND 12 AND l_returnflag IN ('A', 'R')")(
    lambda s, d: L(s, d).where(F.col("l_quantity").between(10, 12) & F.col("l_returnflag").isin("A", "R")).select("l_orderkey", "l_linenumber", "l_quantity")
)
q("null_filter", f"WITH {T.ORD1S}, {T.MASKED} SELECT day, count(*) AS n_null FROM masked WHERE value IS NULL GROUP BY day")(
    lambda s, d: feeds.masked(feeds.ord1s(s, d)).where("value IS NULL").groupBy("day").agg(F.count("*").alias("n_null"))
)
q("join_broadcast", "SELECT s_name, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY s_name")(
    lambda s, d: L(s, d).join(read_table(s, d, "supplier"), F.col("l_suppkey") == F.col("s_suppkey")).groupBy("s_name").agg(F.count("*").alias("n"))
)
q("join_sortmerge", "SELECT o_orderstatus, count(*) AS n, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderstatus")(
    lambda s, d: O(s, d).hint("merge").join(L(s, d), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.sum(F.expr(CENTS)).alias("cents"))
)
q("join_left", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")(
    lambda s, d: read_table(s, d, "customer").join(O(s, d), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))
)
q("join_full", f"WITH {T.ORD1}, a AS (SELECT x, y, value AS va FROM ord1 WHERE day = DATE '2012-12-20' AND x < 8), b AS (SELECT x, y, value AS vb FROM ord1 WHERE day = DATE '2012-12-21' AND x > 4) SELECT x, y, va, vb FROM a FULL JOIN b USING (x, y)")(
    lambda s, d: _day(s, d, "2012-12-20", "x < 8", "va").join(_day(s, d, "2012-12-21", "x > 4", "vb"), ["x", "y"], "full").select("x", "y", "va", "vb")
)
q("join_semi", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)")(
    lambda s, d: read_table(s, d, "customer").join(O(s, d), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")
)
q("join_anti", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")(
    lambda s, d: read_table(s, d, "customer").join(O(s, d), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")
)
q("join_shuffled_hash", "SELECT o_orderstatus, l_linestatus, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL")(
    lambda s, d: L(s, d).join(O(s, d).hint("shuffle_hash"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderstatus", "l_linestatus").agg(F.count("*").alias("n"))
)
q("join_broadcast_hint", "SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")(
    lambda s, d: read_table(s, d, "supplier").join(F.broadcast(read_table(s, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))
)
q("join_anti_large", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_totalprice > 400000)")(
    lambda s, d: read_table(s, d, "customer").join(O(s, d).where("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")
)
q("join_cross", "SELECT r_name, n_name FROM region, nation")(lambda s, d: read_table(s, d, "region").select("r_name").crossJoin(read_table(s, d, "nation").select("n_name")))


def _day(s, d, day, where, name):
    return feeds.ord1(s, d).where(f"day = DATE'{day}' AND {where}").select("x", "y", F.col("value").alias(name))


@workload("join_range", f"WITH {T.lookup(12, 4)}, {T.ORD1}, c(r0, r1) AS (VALUES (0, 10), (40, 52), (100, 144)) SELECT r0, r1, count(*) AS n, CAST(sum(value) AS BIGINT) AS total FROM ord1 JOIN lk USING (x, y) JOIN c ON pos >= r0 AND pos < r1 GROUP BY ALL")
def join_range(spark, sf_dir):
    cells = feeds.ord1(spark, sf_dir).join(F.broadcast(stock.get(12, 4).lookup_df(spark)), ["x", "y"])
    runs = spark.createDataFrame([(0, 10), (40, 52), (100, 144)], "r0 int, r1 int")
    # An equal bucket of 16 positions comes first, so that the range test isn't a nested loop.
    near = runs.withColumn("bucket", F.explode(F.expr("sequence(r0 div 16, (r1 - 1) div 16)")))
    got = cells.withColumn("bucket", F.expr("pos div 16")).join(F.broadcast(near), "bucket").where("pos >= r0 AND pos < r1")
    return got.groupBy("r0", "r1").agg(F.count("*").alias("n"), F.sum("value").alias("total"))


@workload("join_asof", "SELECT a.event_id, b.event_id AS before_id FROM (SELECT * FROM events WHERE event_type = 'purchase') a ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type <> 'purchase' GROUP BY ALL) b ON a.user_id = b.user_id AND a.ts >= b.ts")
def join_asof(spark, sf_dir):
    """The latest other event of the same user at or before each purchase: a union and one window."""
    e = read_table(spark, sf_dir, "events").select("event_id", "user_id", "ts", (F.col("event_type") == "purchase").alias("asks"))
    w = Window.partitionBy("user_id").orderBy("ts", "asks", "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return e.withColumn("before_id", F.last(F.when(~F.col("asks"), F.col("event_id")), ignorenulls=True).over(w)).where("asks").select("event_id", "before_id")


q("agg_basic", "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(l_quantity) AS DOUBLE) AS qty, min(l_extendedprice) AS low, max(l_extendedprice) AS high FROM lineitem GROUP BY ALL")(
    lambda s, d: L(s, d).groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("double").alias("qty"), F.min("l_extendedprice").alias("low"), F.max("l_extendedprice").alias("high"))
)
q("agg_variance", f"WITH {T.SHIP} SELECT h, v, round(var_pop(value), 6) AS var_pop, round(stddev_pop(value), 6) AS stddev_pop FROM ship GROUP BY h, v")(
    lambda s, d: feeds.ship(s, d).groupBy("h", "v").agg(F.round(F.var_pop("value"), 6).alias("var_pop"), F.round(F.stddev_pop("value"), 6).alias("stddev_pop"))
)
q("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_returnflag")(lambda s, d: L(s, d).groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts")))
workload("agg_approx_distinct")(lambda s, d: L(s, d).groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey").alias("parts")))
q("agg_percentile", f"WITH {T.SHIP} SELECT h, v, quantile_cont(value, 0.5) AS median, round(quantile_cont(value, 0.9), 6) AS p90 FROM ship GROUP BY h, v")(
    lambda s, d: feeds.ship(s, d).groupBy("h", "v").agg(F.percentile("value", 0.5).alias("median"), F.round(F.percentile("value", 0.9), 6).alias("p90"))
)


def _ymd(s, d):
    return feeds.ship(s, d).withColumn("y4", F.year("day")).withColumn("m", F.month("day"))


_YMD = f"WITH {T.SHIP}, r AS (SELECT *, CAST(year(day) AS INTEGER) AS y4, CAST(month(day) AS INTEGER) AS m FROM ship)"
_TOT = "CAST(sum(value) AS BIGINT) AS total, count(*) AS n"
_SUM = lambda: [F.sum("value").alias("total"), F.count("*").alias("n")]
q("rollup_time", f"{_YMD} SELECT y4, m, day, {_TOT} FROM r GROUP BY ROLLUP (y4, m, day)")(lambda s, d: _ymd(s, d).rollup("y4", "m", "day").agg(*_SUM()))
q("cube_dataset_month", f"WITH {T.EVT} SELECT dataset, CAST(month(day) AS INTEGER) AS m, {_TOT} FROM evt GROUP BY CUBE (dataset, m)")(lambda s, d: feeds.evt(s, d).withColumn("m", F.month("day")).cube("dataset", "m").agg(*_SUM()))
q("grouping_sets", f"{_YMD} SELECT y4, h, v, {_TOT} FROM r GROUP BY GROUPING SETS ((y4), (h, v), ())")(lambda s, d: _ymd(s, d).groupingSets([["y4"], ["h", "v"], []], "y4", "h", "v").agg(*_SUM()).select("y4", "h", "v", "total", "n"))
_KINDS = ("click", "view", "purchase")
q("pivot_datasets", f"WITH {T.EVT} SELECT day, " + ", ".join(f"CAST(sum(value) FILTER (dataset = '{k}') AS BIGINT) AS {k}" for k in _KINDS) + " FROM evt GROUP BY day")(lambda s, d: feeds.evt(s, d).groupBy("day").pivot("dataset", list(_KINDS)).agg(F.sum("value")))
_W = lambda: Window.partitionBy("day").orderBy(F.desc("value"), "x", "y")
_WS = "OVER (PARTITION BY day ORDER BY value DESC, x, y)"
q("win_rank", f"WITH {T.ORD1} SELECT day, x, y, CAST(row_number() {_WS} AS INTEGER) AS rn, CAST(rank() {_WS} AS INTEGER) AS rk, CAST(dense_rank() {_WS} AS INTEGER) AS dr, CAST(ntile(4) {_WS} AS INTEGER) AS nt FROM ord1")(
    lambda s, d: feeds.ord1(s, d).select("day", "x", "y", F.row_number().over(_W()).alias("rn"), F.rank().over(_W()).alias("rk"), F.dense_rank().over(_W()).alias("dr"), F.ntile(4).over(_W()).alias("nt"))
)
_N = lambda: Window.partitionBy("day", "y").orderBy("x")
q("win_neighbors", f"WITH {T.ORD1S}, {T.MASKED} SELECT day, x, y, lag(value) OVER w AS a, lead(value) OVER w AS b, last_value(value IGNORE NULLS) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS near FROM masked WINDOW w AS (PARTITION BY day, y ORDER BY x)")(
    lambda s, d: feeds.masked(feeds.ord1s(s, d)).select("day", "x", "y", F.lag("value").over(_N()).alias("a"), F.lead("value").over(_N()).alias("b"), F.last("value", True).over(_N().rowsBetween(Window.unboundedPreceding, 0)).alias("near"))
)
_M = lambda: Window.partitionBy("x", "y").orderBy(F.datediff("day", F.lit("2012-01-01"))).rangeBetween(-6, 0)
q("win_moving_avg", f"WITH {T.ORD1} SELECT day, x, y, CAST(sum(value) OVER w AS BIGINT) AS total, count(*) OVER w AS n FROM ord1 WINDOW w AS (PARTITION BY x, y ORDER BY day RANGE BETWEEN INTERVAL 6 DAY PRECEDING AND CURRENT ROW)")(
    lambda s, d: feeds.ord1(s, d).select("day", "x", "y", F.sum("value").over(_M()).alias("total"), F.count("*").over(_M()).alias("n"))
)
q("topk_cells", f"WITH {T.SHIP} SELECT h, v, x, y, CAST(sum(value) AS BIGINT) AS total FROM ship GROUP BY ALL ORDER BY total DESC, h, v, x, y LIMIT 20")(
    lambda s, d: feeds.ship(s, d).groupBy("h", "v", "x", "y").agg(F.sum("value").alias("total")).orderBy(F.desc("total"), "h", "v", "x", "y").limit(20)
)
_CA, _CB = "SELECT x, y FROM ord1 WHERE day = DATE '2012-12-20' AND value % 2 = 0", "SELECT x, y FROM ord1 WHERE day = DATE '2012-12-21' AND value % 3 <> 0"
_A = lambda s, d: _day(s, d, "2012-12-20", "value % 2 = 0", "value").select("x", "y")
_B = lambda s, d: _day(s, d, "2012-12-21", "value % 3 <> 0", "value").select("x", "y")
q("set_union", f"WITH {T.ORD1} {_CA} UNION {_CB}")(lambda s, d: _A(s, d).unionByName(_B(s, d)).distinct())
q("set_intersect", f"WITH {T.ORD1} {_CA} INTERSECT {_CB}")(lambda s, d: _A(s, d).intersect(_B(s, d)))
q("set_except", f"WITH {T.ORD1} {_CA} EXCEPT {_CB}")(lambda s, d: _A(s, d).subtract(_B(s, d)))
_PA, _PB = "SELECT h, v, x FROM ship WHERE y < 6", "SELECT h, v, x FROM ship WHERE y > 3 AND value > 25"
_SA = lambda s, d: feeds.ship(s, d).where("y < 6").select("h", "v", "x")
_SB = lambda s, d: feeds.ship(s, d).where("y > 3 AND value > 25").select("h", "v", "x")
q("set_intersect_all", f"WITH {T.SHIP} {_PA} INTERSECT ALL {_PB}")(lambda s, d: _SA(s, d).intersectAll(_SB(s, d)))
q("set_except_all", f"WITH {T.SHIP} {_PA} EXCEPT ALL {_PB}")(lambda s, d: _SA(s, d).exceptAll(_SB(s, d)))
q("set_union_all", f"WITH {T.SHIP} SELECT h, v, x, count(*) AS n FROM ({_PA} UNION ALL {_PB}) GROUP BY ALL")(lambda s, d: _SA(s, d).unionByName(_SB(s, d)).groupBy("h", "v", "x").agg(F.count("*").alias("n")))
q("string_funcs", "SELECT s_suppkey, upper(s_name) AS up, substring(s_name, 1, 4) AS head, regexp_extract(s_name, '([0-9]+)', 1) AS digits, CAST(length(s_name) AS INTEGER) AS n FROM supplier")(
    lambda s, d: read_table(s, d, "supplier").select("s_suppkey", F.upper("s_name").alias("up"), F.substring("s_name", 1, 4).alias("head"), F.regexp_extract("s_name", "([0-9]+)", 1).alias("digits"), F.length("s_name").alias("n"))
)
q("date_layers", f"WITH {T.SHIP}, d AS (SELECT DISTINCT day FROM ship) SELECT day, CAST(date_trunc('month', day) AS DATE) AS month, last_day(day) AS month_end, CAST(date_trunc('year', day) AS DATE) AS year, CAST(day - DATE '1995-01-01' AS INTEGER) AS since FROM d")(
    lambda s, d: feeds.ship(s, d).select("day").distinct().select("day", F.trunc("day", "month").alias("month"), F.last_day("day").alias("month_end"), F.trunc("day", "year").alias("year"), F.datediff("day", F.lit("1995-01-01")).alias("since"))
)
q("math_funcs", "SELECT o_orderkey, CAST(floor(o_totalprice / 1000) AS BIGINT) AS k, CAST(ceil(o_totalprice / 1000) AS BIGINT) AS c, round(ln(o_totalprice + 1), 6) AS lg, o_orderkey % 7 AS m FROM orders")(
    lambda s, d: O(s, d).select("o_orderkey", F.floor(F.col("o_totalprice") / 1000).alias("k"), F.ceil(F.col("o_totalprice") / 1000).alias("c"), F.round(F.log(F.col("o_totalprice") + 1), 6).alias("lg"), (F.col("o_orderkey") % 7).alias("m"))
)


@workload("array_stats", f"WITH {T.EMB} SELECT day, h, v, CAST(sum(value) AS BIGINT) AS total, min(value) AS low, max(value) AS high, count(*) FILTER (value > 0) AS pos FROM emb GROUP BY day, h, v")
def array_stats(spark, sf_dir):
    a = feeds.emb_arrays(spark, sf_dir)
    zero = F.lit(0).cast("bigint")
    return a.select("day", "h", "v", F.aggregate("vals", zero, lambda x, y: x + y).alias("total"), F.array_min("vals").alias("low"), F.array_max("vals").alias("high"), F.size(F.filter("vals", lambda x: x > 0)).cast("bigint").alias("pos"))


@workload("array_zorder", f"WITH {T.EMB}, {T.lookup(8, 3)} SELECT day, h, v, list(value ORDER BY pos) AS vals FROM emb JOIN lk USING (x, y) GROUP BY day, h, v")
def array_zorder(spark, sf_dir):
    """A known permutation of an array, as one expression."""
    order = F.array(*(F.lit(int(i) + 1) for i in stock.get(8, 4).order))
    return feeds.emb_arrays(spark, sf_dir).select("day", "h", "v", F.transform(order, lambda i: F.element_at("vals", i)).alias("vals"))


@workload("node_map_lookup", f"WITH {T.ORD1}, {T.nodes(12, 4, 4)} SELECT day AS period, CAST(sum(value) FILTER (node_id = 1) AS BIGINT) AS root, CAST(sum(value) FILTER (node_id = 4) AS BIGINT) AS first_quarter FROM ord1 JOIN np USING (x, y) WHERE day < DATE '2012-12-25' GROUP BY day")
def node_map_lookup(spark, sf_dir, where="period < DATE'2012-12-25'"):
    n = built.of(spark, sf_dir, "ord").nodes.where("level = 'day'").where(where)
    blob = n.groupBy("period").agg(F.map_from_entries(F.collect_list(F.struct("node_id", "n_sum"))).alias("m"))  # a tile's nodes
    at = lambda k: F.element_at("m", F.lit(k).cast("bigint"))
    return blob.select("period", at(1).alias("root"), at(4).alias("first_quarter"))


workload("node_map_lookup_whole")(lambda s, d: node_map_lookup(s, d, "true"))


q("json_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")(lambda s, d: read_table(s, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k")))


q("json_write", "SELECT event_id, '{\"user\":' || user_id || ',\"kind\":\"' || event_type || '\"}' AS js FROM events")(
    lambda s, d: read_table(s, d, "events").select("event_id", F.to_json(F.struct(F.col("user_id").alias("user"), F.col("event_type").alias("kind"))).alias("js"))
)


def _events(s, d):
    return ingest.as_readings(read_table(s, d, "events"))


q("stream_daily_cells", f"WITH {T.EVT_RAW} SELECT dataset, day, h, v, x, y, arg_max(value, (ts, event_id)) AS value FROM evr GROUP BY ALL")(lambda s, d: ingest.daily_cells(_events(s, d)))
q("stream_sliding", f"WITH {T.EVT_RAW}, w AS (SELECT dataset, day - CAST(k AS INTEGER) AS d0, value FROM evr, range(7) t(k)) SELECT dataset, d0, count(*) AS n, CAST(sum(value) AS BIGINT) AS total FROM w GROUP BY ALL")(lambda s, d: ingest.sliding_mean(_events(s, d)))
q("stream_sessions", f"""WITH {T.EVT_RAW}, g AS (SELECT *, CASE WHEN ts - lag(ts) OVER u < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM evr WINDOW u AS (PARTITION BY user_id ORDER BY ts, event_id)),
 k AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS no FROM g) SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 6 HOUR AS "end", count(*) AS n, CAST(sum(value) AS BIGINT) AS total FROM k GROUP BY user_id, no""")(  # fmt: skip
    lambda s, d: ingest.sessions(_events(s, d))
)
q("stream_late_rows", f"""WITH {T.EVT_RAW}, s AS (SELECT *, max(ts) OVER (PARTITION BY dataset ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS seen FROM evr)
 SELECT dataset, count(*) AS n_late FROM s WHERE seen > date_trunc('day', ts) + INTERVAL 2 DAY GROUP BY dataset""")(  # fmt: skip
    lambda s, d: ingest.late_rows(_events(s, d)).groupBy("dataset").agg(F.count("*").alias("n_late"))
)


def _shuffled(s, d):
    """Events that arrive in another order than they happened: an arithmetic rearrangement of event_id."""
    return _events(s, d).withColumn("event_id", (F.col("event_id") * 7919) % 100_003)


_ARRIVES = f"{T.EVT_RAW}, arr AS (SELECT * REPLACE ((event_id * 7919) % 100003 AS event_id) FROM evr)"
_SEEN = "s AS (SELECT *, max(ts) OVER (PARTITION BY dataset ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS seen FROM arr)"
q("stream_late_rows_shuffled", f"WITH {_ARRIVES}, {_SEEN} SELECT dataset, count(*) AS n_late FROM s WHERE seen > date_trunc('day', ts) + INTERVAL 2 DAY GROUP BY dataset")(
    lambda s, d: ingest.late_rows(_shuffled(s, d)).groupBy("dataset").agg(F.count("*").alias("n_late"))
)


@workload("stream_dirty_periods", f"""WITH {_ARRIVES}, {_SEEN}, late AS (SELECT DISTINCT dataset, day, h, v FROM s WHERE seen > date_trunc('day', ts) + INTERVAL 2 DAY),
 c AS (SELECT DISTINCT dataset, 'day' AS level, day AS period FROM evr UNION SELECT dataset, 'month', CAST(date_trunc('month', day) AS DATE) FROM evr)
 SELECT dataset, level, period, EXISTS (SELECT 1 FROM late WHERE late.dataset = c.dataset AND c.period = CASE WHEN c.level = 'day' THEN late.day ELSE CAST(date_trunc('month', late.day) AS DATE) END) AS dirty FROM c""")  # fmt: skip
def stream_dirty_periods(spark, sf_dir):
    """Which periods of the catalog late rows make stale, until they are merged again."""
    cells = ingest.daily_cells(_events(spark, sf_dir))
    days = index.catalog_of(cells, 12)
    late = ingest.late_rows(_shuffled(spark, sf_dir)).withColumn("day", F.to_date("ts")).select("dataset", "day", "h", "v")
    return index.mark_dirty(days.unionByName(index.merge_catalog(days, "month")), late).select("dataset", "level", "period", "dirty")


SPECS = (DatasetSpec("click", 12, vmin=2000, vmax=30000), DatasetSpec("view", 12, vmin=0, vmax=25000), DatasetSpec("purchase", 12, fill=0))
_SPEC_ROWS = ", ".join(f"('{p.name}', {p.vmin if p.vmin is not None else 'NULL'}, {p.vmax if p.vmax is not None else 'NULL'}, {p.fill if p.fill is not None else 'NULL'})" for p in SPECS)


@workload("stream_static_join", f"""WITH {T.EVT_RAW}, p(name, vmin, vmax, fill) AS (VALUES {_SPEC_ROWS}) SELECT event_id, dataset, CASE WHEN value = fill OR value < vmin OR value > vmax THEN NULL ELSE value END AS value FROM evr JOIN p ON name = dataset""")
def stream_static_join(spark, sf_dir):
    """Readings meet the table of datasets; the function is the same for a stream."""
    return ingest.in_domain(_events(spark, sf_dir), SPECS).select("event_id", "dataset", "value")
