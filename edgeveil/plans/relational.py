"""Relational work around the methods: joins, windows, sets, samples, scalar functions and streams, each as a query with SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgeveil.functions import sqlsurface
from edgeveil.functions.channel import Budget
from edgeveil.functions.noise import Noise
from edgeveil.plans import replay
from edgeveil.sources.graphs import DUCK, load
from edgeveil.streaming import windows

QUERIES, SQL = {}, {}


def _add(name, run, sql=None):
    QUERIES[name] = run
    if sql:
        SQL[name] = sql


def _t(s: SparkSession, d: str, name: str) -> DataFrame:
    return s.read.parquet(f"{d}/{name}.parquet")


def _degrees(s, d, recipe="hour") -> DataFrame:
    g = load(s, d, recipe)
    return s.range(g.n1).select(F.col("id").alias("u")).join(g.edges.groupBy("u").agg(F.count("*").alias("d")), "u", "left").fillna(0, ["d"])


_E = f"WITH e AS ({DUCK['hour'][0]}), us AS (SELECT unnest(range(CAST(({DUCK['hour'][1]}) AS BIGINT))) AS u), dg AS (SELECT us.u, count(e.v) AS d FROM us LEFT JOIN e ON e.u = us.u GROUP BY us.u)"

# joins
_add("join_semi_hour", lambda s, d: (lambda g: s.range(g.n2).select(F.col("id").alias("v")).join(g.edges, "v", "left_semi"))(load(s, d, "hour")), f"{_E} SELECT v FROM (SELECT unnest(range(CAST(720 AS BIGINT))) AS v) x WHERE EXISTS (SELECT 1 FROM e WHERE e.v = x.v)")
_add("join_anti_hour", lambda s, d: (lambda g: s.range(g.n2).select(F.col("id").alias("v")).join(g.edges, "v", "left_anti"))(load(s, d, "hour")), f"{_E} SELECT v FROM (SELECT unnest(range(CAST(720 AS BIGINT))) AS v) x WHERE NOT EXISTS (SELECT 1 FROM e WHERE e.v = x.v)")
_add("join_left_degrees_hour", _degrees, f"{_E} SELECT u, d FROM dg")
_add("join_full_outer_views_buys", lambda s, d: (lambda e: e.where("event_type = 'view'").groupBy("user_id").agg(F.count("*").alias("views")).join(e.where("event_type = 'purchase' AND value > 90").groupBy("user_id").agg(F.count("*").alias("buys")), "user_id", "full_outer"))(_t(s, d, "events")),
     "SELECT coalesce(a.user_id, b.user_id) AS user_id, views, buys FROM (SELECT user_id, count(*) AS views FROM events WHERE event_type = 'view' GROUP BY 1) a FULL OUTER JOIN (SELECT user_id, count(*) AS buys FROM events WHERE event_type = 'purchase' AND value > 90 GROUP BY 1) b ON a.user_id = b.user_id")


def _range_join(s, d):
    buckets = s.createDataFrame([(0, 0, 20), (1, 20, 60), (2, 60, 70), (3, 70, 1 << 40)], "bucket int, low long, high long")  # four rows
    return _degrees(s, d).join(F.broadcast(buckets), (F.col("d") >= F.col("low")) & (F.col("d") < F.col("high"))).groupBy("bucket").agg(F.count("*").alias("n"), F.sum("d").alias("edges"))


_add("join_range_degree_buckets_hour", _range_join, f"{_E} SELECT bucket, count(*) AS n, CAST(sum(d) AS BIGINT) AS edges FROM dg JOIN (VALUES (0, 0, 20), (1, 20, 60), (2, 60, 70), (3, 70, 1099511627776)) b(bucket, low, high) ON d >= low AND d < high GROUP BY bucket")


def _interval_join(s, d):
    e = _t(s, d, "events").select("event_id", "user_id", "ts", "event_type")
    hour = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 3_600_000_000)
    view = e.where("event_type = 'view'").select("user_id", F.col("ts").alias("seen"), F.explode(F.array(hour, hour + 1)).alias("h"))
    buy = e.where("event_type = 'purchase'").select("user_id", "event_id", "ts", hour.alias("h"))
    # within an hour: equal in one of two hours, so an equi-join bounds the pairs
    near = buy.join(view, ["user_id", "h"]).where((F.col("ts") >= F.col("seen")) & (F.col("ts") <= F.col("seen") + F.expr("INTERVAL 1 HOUR")))
    return near.groupBy("event_id").agg(F.count("*").alias("views"))


_add("join_interval_views_before_buys", _interval_join, "SELECT b.event_id, count(*) AS views FROM events b JOIN events v ON v.user_id = b.user_id AND v.event_type = 'view' AND b.event_type = 'purchase' AND b.ts >= v.ts AND b.ts <= v.ts + INTERVAL 1 HOUR GROUP BY 1")


def _asof(s, d):
    e = _t(s, d, "events").where("event_type IN ('view', 'purchase')")
    seen = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True)
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return e.withColumn("last_view", seen.over(w)).where("event_type = 'purchase'").select("event_id", "last_view")


_add("join_asof_last_view", _asof, "SELECT event_id, last_view FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS last_view FROM events WHERE event_type IN ('view', 'purchase')) WHERE event_type = 'purchase'")
for _hint in ("broadcast", "merge", "shuffle_hash"):
    _add(f"join_{_hint}_nation_customers", lambda s, d, h=_hint: _t(s, d, "customer").join(_t(s, d, "nation").hint(h), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n")), "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")

# aggregates
for _kind in ("cube", "rollup"):
    _add(f"aggregate_{_kind}_customers", lambda s, d, k=_kind: getattr(_t(s, d, "customer").join(F.broadcast(_t(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")), k)("n_regionkey", "c_mktsegment").agg(F.count("*").alias("n"), F.round(F.avg("c_acctbal"), 4).alias("balance")),
         f"SELECT n_regionkey, c_mktsegment, count(*) AS n, round(avg(c_acctbal), 4) AS balance FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY {_kind.upper()} (n_regionkey, c_mktsegment)")
_add("aggregate_pivot_events", lambda s, d: _t(s, d, "events").groupBy(F.day("ts").alias("day")).pivot("event_type", ["view", "click", "purchase"]).agg(F.count(F.lit(1))).fillna(0),
     "SELECT CAST(day(ts) AS INT) AS day, count(*) FILTER (event_type = 'view') AS \"view\", count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'purchase') AS purchase FROM events GROUP BY 1")
_add("aggregate_bit_words_hour", lambda s, d: load(s, d, "hour").edges.groupBy("u", F.floor(F.col("v") / 63).alias("blk")).agg(F.bit_or(F.expr("shiftleft(1L, cast(v % 63 as int))")).alias("bits"), F.bit_xor("v").alias("odd")),
     f"{_E} SELECT u, CAST(v // 63 AS BIGINT) AS blk, bit_or(CAST(1 AS BIGINT) << CAST(v % 63 AS INT)) AS bits, bit_xor(v) AS odd FROM e GROUP BY 1, 2")
_add("aggregate_extremes_hour", lambda s, d: _t(s, d, "events").groupBy("event_type").agg(F.max_by("event_id", F.struct("value", "event_id")).alias("top"), F.min_by("event_id", F.struct("value", "event_id")).alias("low"), F.countDistinct("user_id").alias("users"), F.round(F.corr("value", "user_id"), 6).alias("r")),
     "SELECT event_type, arg_max(event_id, (value, event_id)) AS top, arg_min(event_id, (value, event_id)) AS low, count(DISTINCT user_id) AS users, round(corr(value, user_id), 6) AS r FROM events GROUP BY 1")
_add("aggregate_sketches", lambda s, d: _t(s, d, "lineitem").agg((F.abs(F.approx_count_distinct("l_partkey", 0.02) / F.countDistinct("l_partkey") - 1) < 0.1).alias("count_close"), (F.abs(F.percentile_approx("l_quantity", 0.5, 10000) - F.percentile("l_quantity", 0.5)) <= 1).alias("median_close")), "SELECT true AS count_close, true AS median_close")
_add("aggregate_grouping_sets", lambda s, d: _t(s, d, "events").groupingSets([["event_type"], ["user_id"]], "event_type", "user_id").agg(F.count("*").alias("n")), "SELECT event_type, user_id, count(*) AS n FROM events GROUP BY GROUPING SETS ((event_type), (user_id))")

# windows, top-k, sets, subqueries, samples


def _by_user():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


_add("window_running_events", lambda s, d: _t(s, d, "events").select("event_id", F.sum(F.lit(1)).over(_by_user().rowsBetween(Window.unboundedPreceding, 0)).alias("nth"), F.lag("event_id").over(_by_user()).alias("before"), F.lead("event_type").over(_by_user()).alias("then")),
     "SELECT event_id, CAST(sum(1) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS nth, lag(event_id) OVER w AS before, lead(event_type) OVER w AS \"then\" FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
_add("window_range_last_day", lambda s, d: _t(s, d, "events").select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-86_400_000_000, 0)).alias("n")),
     "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS n FROM events")
_add("window_ranks_hour", lambda s, d: _degrees(s, d).select("u", F.rank().over(Window.orderBy("d")).cast("long").alias("rank"), F.dense_rank().over(Window.orderBy("d")).cast("long").alias("dense"), F.ntile(4).over(Window.orderBy("d", "u")).cast("long").alias("quarter"), F.round(F.percent_rank().over(Window.orderBy("d")), 9).alias("share")),
     f"{_E} SELECT u, rank() OVER (ORDER BY d) AS rank, dense_rank() OVER (ORDER BY d) AS dense, ntile(4) OVER (ORDER BY d, u) AS quarter, round(percent_rank() OVER (ORDER BY d), 9) AS share FROM dg")
_add("top_hours_per_user", lambda s, d: _t(s, d, "events").groupBy("user_id", F.hour("ts").alias("h")).agg(F.count("*").alias("n")).withColumn("k", F.row_number().over(Window.partitionBy("user_id").orderBy(F.desc("n"), "h"))).where("k <= 3"),
     "SELECT user_id, CAST(h AS INT) AS h, n, k FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY n DESC, h) AS k FROM (SELECT user_id, hour(ts) AS h, count(*) AS n FROM events GROUP BY 1, 2)) WHERE k <= 3")
_add("top_degrees_hour", lambda s, d: _degrees(s, d).orderBy(F.desc("d"), "u").limit(10), f"{_E} SELECT u, d FROM dg ORDER BY d DESC, u LIMIT 10")
for _op, _sql in (("intersect", "INTERSECT"), ("subtract", "EXCEPT"), ("exceptAll", "EXCEPT ALL"), ("unionAll", "UNION ALL")):
    _add(f"set_{_op.lower()}_hours", lambda s, d, o=_op: (lambda e: getattr(e.where("event_type = 'view'").select("user_id", F.hour("ts").alias("h")), o)(e.where("event_type = 'click'").select("user_id", F.hour("ts").alias("h"))))(_t(s, d, "events")),
         f"SELECT user_id, CAST(hour(ts) AS INT) AS h FROM events WHERE event_type = 'view' {_sql} SELECT user_id, CAST(hour(ts) AS INT) AS h FROM events WHERE event_type = 'click'")
_add("set_symmetric_difference_noisy_hour", lambda s, d: (lambda g: (lambda n: n.exceptAll(g.edges).withColumn("kind", F.lit("gained")).unionByName(g.edges.exceptAll(n).withColumn("kind", F.lit("lost"))).groupBy("kind").agg(F.count("*").alias("n")))(_noisy(g)))(load(s, d, "hour")),
     f"{replay.cells('hour', 1.0)} SELECT CASE WHEN t = 0 THEN 'gained' ELSE 'lost' END AS kind, count(*) AS n FROM cell WHERE t <> a1 GROUP BY 1")


def _noisy(g):
    from edgeveil.operators import estimators as est

    return est.noisy_edges(est.randomize(g, 1.0, Noise(1))).select("u", "v")


_SUB = "SELECT user_id, count(*) AS n FROM events e WHERE value > (SELECT avg(value) FROM events) AND EXISTS (SELECT 1 FROM events b WHERE b.user_id = e.user_id AND b.event_type = 'purchase') AND user_id IN (SELECT o_custkey FROM orders) AND value >= (SELECT min(value) FROM events c WHERE c.user_id = e.user_id) GROUP BY user_id"


def _subqueries(s, d):
    for t in ("events", "orders"):
        _t(s, d, t).createOrReplaceTempView(f"ev_{t}")
    return s.sql(_SUB.replace("FROM events", "FROM ev_events").replace("FROM orders", "FROM ev_orders"))


_add("subqueries_active_users", _subqueries, _SUB)
_add("sample_keyed_users", lambda s, d: _t(s, d, "events").select("user_id").distinct().where(Noise(1).uniform("pick", F.col("user_id"), seed=F.lit(1)) < 0.3), f"SELECT DISTINCT user_id FROM events WHERE {replay.uniform(1, 'pick', 'user_id')} < 0.3")
_add("filters_and_cases", lambda s, d: _t(s, d, "lineitem").where("l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND l_shipdate IS NOT NULL").groupBy(F.when(F.col("l_discount") > 0.05, "high").otherwise("low").alias("kind"), F.col("l_linestatus").eqNullSafe("F").alias("f")).agg(F.count("*").alias("n")),
     "SELECT CASE WHEN l_discount > 0.05 THEN 'high' ELSE 'low' END AS kind, l_linestatus IS NOT DISTINCT FROM 'F' AS f, count(*) AS n FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND l_shipdate IS NOT NULL GROUP BY 1, 2")

# scalar functions and the SQL surface


def _sql_functions(s, d):
    sqlsurface.register(s)
    _t(s, d, "lineitem").createOrReplaceTempView("ev_lineitem")
    return s.sql("SELECT eps, round(rr_flip(eps), 9) AS flip, round(rr_gain(eps), 9) AS gain, round(rr_spread(eps), 9) AS spread, round(rr_phi(0, eps), 9) AS zero, round(hermite_choose2(5.5D, 2D * eps), 9) AS h2, round(hermite_choose3(5.5D, 2D * eps), 9) AS h3, choose2(7D) AS c2, choose3(7D) AS c3, round(laplace_quantile(0.9D, eps), 9) AS q FROM (SELECT DISTINCT l_linenumber / 2D AS eps FROM ev_lineitem)")


_add("sql_functions", _sql_functions, "SELECT eps, round(1 / (1 + exp(eps)), 9) AS flip, round(exp(eps) / (exp(eps) - 1), 9) AS gain, round(exp(eps) / power(exp(eps) - 1, 2), 9) AS spread, round(-1 / (exp(eps) - 1), 9) AS zero, round((5.5::DOUBLE * 5.5 - 2 * eps - 5.5) / 2, 9) AS h2, round((5.5::DOUBLE * 5.5 * 5.5 - 3 * 5.5 * 2 * eps - 3 * (5.5::DOUBLE * 5.5 - 2 * eps) + 11) / 6, 9) AS h3, 21::DOUBLE AS c2, 35::DOUBLE AS c3, round(-eps * ln(1 - 2 * (0.9::DOUBLE - 0.5)), 9) AS q FROM (SELECT DISTINCT l_linenumber / 2::DOUBLE AS eps FROM lineitem)")
_add("sql_exact_aggregate_hour", lambda s, d: load(s, d, "hour").edges.groupBy("v").agg(F.count("*").alias("w")).agg(sqlsurface.exact_choose_sum(F.col("w"), F.lit(2)).alias("n")), f"{_E} SELECT CAST(CAST(sum(w * (w - 1) // 2) AS HUGEINT) AS VARCHAR) AS n FROM (SELECT CAST(count(*) AS HUGEINT) AS w FROM e GROUP BY v)")


def _table_function(s, d):
    sqlsurface.register(s)
    load(s, d, "literal").edges.createOrReplaceTempView("ev_literal")
    return s.sql("SELECT method, estimate FROM biclique_estimate(TABLE(SELECT u, v FROM ev_literal) WITH SINGLE PARTITION, 7, 50, 2, 30D, 1)").select("method", F.round("estimate", 3).alias("estimate"))


_add("sql_table_function_literal", _table_function, f"WITH n AS ({replay.exact('literal', 2, 2)}) SELECT unnest(['noisy_plugin', 'one_round_debias']) AS method, CAST(n AS DOUBLE) AS estimate FROM n")
_add("strings_and_arrays_pages", lambda s, d: _t(s, d, "pages").select("page_id", F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).cast("long").alias("links"), F.array_join(F.slice(F.array_sort(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)))), 1, 2), "|").alias("first"), F.length("html").cast("long").alias("n"), F.md5(F.col("html").cast("binary")).alias("h")),
     "SELECT page_id, CAST(len(l) AS BIGINT) AS links, array_to_string(list_sort(list_distinct(l))[1:2], '|') AS first, CAST(length(html) AS BIGINT) AS n, md5(html) AS h FROM (SELECT *, regexp_extract_all(html, 'href=\"([^\"]*)\"', 1) AS l FROM pages)")
_add("json_props", lambda s, d: _t(s, d, "events").select(F.get_json_object("props", "$.k").cast("long").alias("k")).groupBy("k").agg(F.count("*").alias("n")), "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
_add("dates_orders", lambda s, d: _t(s, d, "orders").groupBy(F.date_trunc("month", "o_orderdate").cast("date").cast("string").alias("month"), F.dayofweek("o_orderdate").alias("day")).agg(F.count("*").alias("n"), F.max(F.datediff(F.lit("2030-01-01").cast("date"), F.to_date("o_orderdate"))).alias("age")),
     "SELECT CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR) AS month, CAST(dayofweek(o_orderdate) + 1 AS INT) AS day, count(*) AS n, CAST(max(datediff('day', CAST(o_orderdate AS DATE), DATE '2030-01-01')) AS INT) AS age FROM orders GROUP BY 1, 2")
_add("normal_quantiles", lambda s, d: _t(s, d, "lineitem").select((F.col("l_quantity") / 51).alias("u")).distinct().select("u", (F.abs(sqlsurface.normal_quantile(F.col("u"))) < 2.1).alias("inside")), "SELECT DISTINCT l_quantity / CAST(51 AS DOUBLE) AS u, true AS inside FROM lineitem")

# streams
_stamp = lambda c: F.unix_timestamp(c).alias(c)


def _stream(s, d):
    return windows.edge_stream(s, f"{d}/events.parquet*")  # a pattern, as the table may be one file or a folder


_CLOSED = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events)"
_add("stream_tumbling_degrees", lambda s, d: windows.to_table(windows.degrees(_stream(s, d)), "tumbling")[0].select(_stamp("start"), _stamp("end"), "u", "events"),
     f"SELECT CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS start, CAST(epoch(date_trunc('day', ts)) + 86400 AS BIGINT) AS \"end\", user_id AS u, count(*) AS events FROM events WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= {_CLOSED} GROUP BY 1, 2, 3")
_add("stream_sliding_degrees", lambda s, d: windows.to_table(windows.degrees(_stream(s, d), "1 day", "6 hours"), "sliding")[0].select(_stamp("start"), "u", "events"),
     f"SELECT CAST(w * 21600 AS BIGINT) AS start, u, count(*) AS events FROM (SELECT user_id AS u, CAST(floor(epoch(ts) / 21600) AS BIGINT) - unnest([0, 1, 2, 3]) AS w FROM events) WHERE w * 21600 + 86400 <= (SELECT epoch(max(ts)) - 3600 FROM events) GROUP BY 1, 2")
_add("stream_sessions", lambda s, d: windows.to_table(windows.sessions(_stream(s, d)), "sessions")[0].select(F.unix_micros("start").alias("start"), "u", "events"),
     f"""WITH a AS (SELECT user_id AS u, epoch_us(ts) AS t, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 1800000000 THEN 0 ELSE 1 END AS new FROM events),
b AS (SELECT *, sum(new) OVER (PARTITION BY u ORDER BY t ROWS UNBOUNDED PRECEDING) AS n FROM a)
SELECT min(t) AS start, u, count(*) AS events FROM b GROUP BY u, n HAVING max(t) + 1800000000 <= epoch_us({_CLOSED})""")
_add("stream_noisy_degrees", lambda s, d: windows.to_table(windows.noisy(windows.degrees(_stream(s, d)), 0.5, Noise(1)), "noisy")[0].select(_stamp("start"), "u", F.round("d", 6).alias("d")),
     f"SELECT start, u, round(events + {replay.laplace(1, 2.0, 'window', 'u', 'start')}, 6) AS d FROM ({SQL['stream_tumbling_degrees']})")
_add("stream_distinct_edges", lambda s, d: windows.to_table(windows.distinct_edges(_stream(s, d)), "distinct")[0].select("u", "v"), "SELECT DISTINCT user_id AS u, CAST((day(ts) - 1) * 24 + hour(ts) AS BIGINT) AS v FROM events")
_add("stream_known_neighbours", lambda s, d: windows.to_table(windows.known_neighbours(_stream(s, d)), "known")[0], "SELECT user_id AS u, count(*) AS events, count(DISTINCT (day(ts) - 1) * 24 + hour(ts)) AS neighbours FROM events GROUP BY 1")
_add("stream_window_estimates", lambda s, d: windows.window_estimates(_stream(s, d), load(s, d, "hour").n1, 720, 2, 2, Budget(), methods=("all_centre", "all_centre_dual")).select("start", "method", "truth"),
     f"""WITH e AS (SELECT DISTINCT CAST(floor(epoch(ts) / 864000) * 864000 AS BIGINT) AS start, user_id AS u, CAST((day(ts) - 1) * 24 + hour(ts) AS BIGINT) AS v FROM events),
c AS (SELECT * FROM e WHERE start + 864000 <= (SELECT epoch(max(ts)) - 3600 FROM events)),
w AS (SELECT a.start, count(*) AS w FROM c a JOIN c b ON a.start = b.start AND a.v = b.v AND a.u < b.u GROUP BY a.start, a.u, b.u)
SELECT s.start, unnest(['all_centre', 'all_centre_dual']) AS method, coalesce((SELECT CAST(sum(w * (w - 1) // 2) AS DOUBLE) FROM w WHERE w.start = s.start), 0) AS truth FROM (SELECT DISTINCT start FROM c) s""")
