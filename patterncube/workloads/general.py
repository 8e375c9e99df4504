"""Queries of the general operators, each with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import sql as surface
from ..functions.columns import unit_hash
from ..operators import relational as rel
from ..sources import io
from ..sources.io import table
from . import oracles
from .sets import SETS

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def put(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        ORACLES[name] = sql


def _round_trip(fmt: str, name: str, cols: list[str], schema: str):
    def query(s: SparkSession, d: str) -> DataFrame:
        path = io.write(table(s, d, name, cols), fmt, io.shared(s, "sink"), **({"header": "true"} if fmt == "csv" else {}))
        return io.read(s, fmt, path, schema, **({"header": "true"} if fmt == "csv" else {}))

    return query


# Scans and sinks
put("scan_parquet_pruned", lambda s, d: table(s, d, "lineitem", ["l_orderkey", "l_quantity"]), "SELECT l_orderkey, l_quantity FROM lineitem")
put("scan_pushdown", lambda s, d: table(s, d, "lineitem").where("l_quantity > 45").select("l_orderkey", "l_partkey"), "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_quantity > 45")
_EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
for _f in ("parquet", "orc", "json", "csv"):
    put(f"sink_roundtrip_{_f}", _round_trip(_f, "nation", ["n_nationkey", "n_name", "n_regionkey"], "n_nationkey int, n_name string, n_regionkey int"), "SELECT n_nationkey, n_name, n_regionkey FROM nation")


def _event_round_trip(fmt: str) -> Query:
    """All events written and read back with an explicit schema; JSON text and times come back unchanged."""

    def query(s: SparkSession, d: str) -> DataFrame:
        options = {"header": "true", "escape": '"'} if fmt == "csv" else {}
        path = io.write(table(s, d, "events", [c.split()[0] for c in _EVENTS.split(", ")]), fmt, io.shared(s, "sink"), **options)
        back = io.read(s, fmt, path, _EVENTS, **options)
        return back.withColumn("ts", F.date_format(F.col("ts").cast("timestamp"), "yyyy-MM-dd HH:mm:ss"))

    return query


for _f in ("parquet", "orc", "json", "csv"):
    put(f"sink_events_{_f}", _event_round_trip(_f), "SELECT event_id, strftime(ts, '%Y-%m-%d %H:%M:%S') AS ts, user_id, event_type, value, props FROM events")


def _text(s: SparkSession, d: str) -> DataFrame:
    path = io.write(table(s, d, "part", ["p_name"]).select(F.col("p_name").alias("value")), "text", io.shared(s, "sink"))
    return io.read(s, "text", path).groupBy("value").agg(F.count("*").alias("n"))


put("sink_text", _text, "SELECT p_name AS value, count(*)::BIGINT AS n FROM part GROUP BY 1")


def _bucketed(s: SparkSession, d: str) -> DataFrame:
    """Two tables bucketed by the same key, joined without a shuffle."""
    names = []
    for name, key, cols in (("orders", "o_orderkey", ["o_orderkey", "o_orderpriority"]), ("lineitem", "l_orderkey", ["l_orderkey", "l_quantity"])):
        path = io.shared(s, f"bucketed-{name}")
        names.append(io.write_bucketed(table(s, d, name, cols), "bucketed_" + path[-32:], key, 8, path))
    orders, lines = (s.table(n) for n in names)
    return orders.hint("merge").join(lines, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"))


put("sink_bucketed", _bucketed, "SELECT o_orderpriority, count(*)::BIGINT AS n, sum(l_quantity) AS quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")


def _partitioned(s: SparkSession, d: str) -> DataFrame:
    path = io.write(table(s, d, "events", ["event_id", "user_id", "event_type"]), "parquet", io.shared(s, "sink"), ["event_type"])
    return s.read.parquet(path).where("event_type = 'view'").select("event_id", "user_id")


put("sink_partitioned", _partitioned, "SELECT event_id, user_id FROM events WHERE event_type = 'view'")
put("project_cast_alias", lambda s, d: table(s, d, "orders").select(F.col("o_orderkey").cast("int").alias("key"), (F.col("o_totalprice") * 2).alias("twice")), "SELECT o_orderkey::INT AS key, o_totalprice * 2 AS twice FROM orders")
# Filters
for _n, _t, _c in (
    ("cmp", "customer", "c_acctbal >= 5000"),
    ("in", "customer", "c_mktsegment IN ('BUILDING', 'MACHINERY')"),
    ("between", "customer", "c_nationkey BETWEEN 5 AND 9"),
    ("like", "customer", "c_name LIKE '%7'"),
    ("null", "customer", "c_mktsegment IS NOT NULL"),
    ("bool", "customer", "(c_acctbal < 0 OR c_nationkey = 3) AND NOT c_mktsegment = 'BUILDING'"),
):
    put(f"filter_{_n}", lambda s, d, _t=_t, _c=_c: table(s, d, _t).where(_c).select("c_custkey", "c_acctbal"), f"SELECT c_custkey, c_acctbal FROM {_t} WHERE {_c}")
put("filter_rlike", lambda s, d: table(s, d, "part").where(F.col("p_name").rlike("[aeiou]{2}")).select("p_partkey"), "SELECT p_partkey FROM part WHERE regexp_matches(p_name, '[aeiou]{2}')")
# Joins
_LP = "SELECT p_brand, count(*)::BIGINT AS n, sum(l_quantity) AS quantity FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand"


def _line_part(s: SparkSession, d: str, hint: str) -> DataFrame:
    part = table(s, d, "part", ["p_partkey", "p_brand"])
    rows = table(s, d, "lineitem", ["l_partkey", "l_quantity"]).join(part.hint(hint), F.col("l_partkey") == F.col("p_partkey"))
    return rows.groupBy("p_brand").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"))


for _n, _h in (("inner_broadcast", "broadcast"), ("sortmerge", "merge"), ("shuffle_hash", "shuffle_hash")):
    put(f"join_{_n}", lambda s, d, _h=_h: _line_part(s, d, _h), _LP)
for _h in ("left", "right", "full"):
    put(
        f"join_{_h}",
        lambda s, d, _h=_h: table(s, d, "customer", ["c_custkey", "c_acctbal"]).where("c_acctbal >= 1000").join(table(s, d, "orders", ["o_custkey", "o_orderkey", "o_totalprice"]).where("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), _h).select("c_custkey", "o_orderkey"),
        f"SELECT c_custkey, o_orderkey FROM (SELECT c_custkey FROM customer WHERE c_acctbal >= 1000) {_h.upper()} JOIN (SELECT o_custkey, o_orderkey FROM orders WHERE o_totalprice > 400000) ON c_custkey = o_custkey",
    )
for _n, _h, _e in (("semi", "left_semi", "IN"), ("anti", "left_anti", "NOT IN")):
    put(f"join_{_n}", lambda s, d, _h=_h: table(s, d, "customer", ["c_custkey"]).join(table(s, d, "orders").where("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), _h), f"SELECT c_custkey FROM customer WHERE c_custkey {_e} (SELECT o_custkey FROM orders WHERE o_totalprice > 400000)")
put("join_cross_grid", lambda s, d: table(s, d, "region", ["r_name"]).crossJoin(F.broadcast(table(s, d, "nation", ["n_name"]))), "SELECT r_name, n_name FROM region, nation")
put(
    "join_theta",
    lambda s, d: table(s, d, "customer", ["c_custkey", "c_acctbal"]).join(F.broadcast(table(s, d, "nation", ["n_nationkey"])), F.col("c_acctbal") < F.col("n_nationkey") * 100).groupBy("n_nationkey").agg(F.count("*").alias("n")),
    "SELECT n_nationkey, count(*)::BIGINT AS n FROM customer JOIN nation ON c_acctbal < n_nationkey * 100 GROUP BY n_nationkey",
)
put(
    "join_range_band",
    lambda s, d: rel.band_join(table(s, d, "events", ["event_id", "user_id", "ts"]), table(s, d, "events", ["event_id", "user_id", "ts"]), "user_id", "ts", 60).where("event_id < r_event_id").select("event_id", "r_event_id"),
    "SELECT a.event_id, b.event_id AS r_event_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND abs(floor(epoch(a.ts)) - floor(epoch(b.ts))) <= 60",
)
put(
    "join_asof",
    lambda s, d: rel.asof_last(e.where("event_type = 'purchase'"), e.where("event_type = 'view'").withColumn("view_value", F.col("value")), "user_id", "ts", "event_id", "view_value").select("event_id", "view_value") if (e := table(s, d, "events", ["event_id", "user_id", "ts", "event_type", "value"])) is not None else None,
    "SELECT p.event_id, v.value AS view_value FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts",
)
_SESS = "e AS (SELECT *, sum(CASE WHEN floor(epoch(ts)) - floor(epoch(p)) > 3600 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM (SELECT *, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM events))"
put(
    "join_interval",
    lambda s, d: rel.interval_join(e, rel.sessions(e, "user_id", "ts", 3600), "user_id", "ts", "start", "end").groupBy("user_id", "session").agg(F.count("*").alias("n")) if (e := table(s, d, "events", ["event_id", "user_id", "ts"])) is not None else None,
    f"WITH {_SESS} SELECT user_id, session::BIGINT AS session, count(*)::BIGINT AS n FROM e GROUP BY 1, 2",
)
# Aggregations
_LI = ["l_returnflag", "l_linestatus", "l_quantity", "l_suppkey"]
put(
    "agg_hash",
    lambda s, d: table(s, d, "lineitem", _LI).groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("total"), F.round(F.avg("l_quantity"), 6).alias("mean"), F.min("l_quantity").alias("low"), F.max("l_quantity").alias("high"), F.round(F.stddev_samp("l_quantity"), 6).alias("dev")),
    "SELECT l_returnflag, count(*)::BIGINT AS n, sum(l_quantity) AS total, round(avg(l_quantity), 6) AS mean, min(l_quantity) AS low, max(l_quantity) AS high, round(stddev_samp(l_quantity), 6) AS dev FROM lineitem GROUP BY 1",
)
put("agg_distinct", lambda s, d: table(s, d, "events").agg(F.countDistinct("user_id").alias("users"), F.countDistinct("event_type").alias("types")), "SELECT count(DISTINCT user_id)::BIGINT AS users, count(DISTINCT event_type)::BIGINT AS types FROM events")
put("agg_approx_distinct", lambda s, d: table(s, d, "events").agg((F.abs(F.approx_count_distinct("user_id", 0.02) / F.countDistinct("user_id") - 1) < 0.1).alias("near")), "SELECT TRUE AS near")
put("agg_filtered", lambda s, d: table(s, d, "lineitem", _LI).groupBy("l_suppkey").agg(F.count_if(F.col("l_quantity") > 25).alias("large")), "SELECT l_suppkey, count(*) FILTER (WHERE l_quantity > 25)::BIGINT AS large FROM lineitem GROUP BY 1")
put("agg_having", lambda s, d: table(s, d, "lineitem", _LI).groupBy("l_suppkey").agg(F.count("*").alias("n")).where("n >= 610"), "SELECT l_suppkey, count(*)::BIGINT AS n FROM lineitem GROUP BY 1 HAVING count(*) >= 610")
put("agg_rollup", lambda s, d: table(s, d, "lineitem", _LI).rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping_id().alias("g")), "SELECT l_returnflag, l_linestatus, count(*)::BIGINT AS n, grouping_id(l_returnflag, l_linestatus)::BIGINT AS g FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
put("agg_cube", lambda s, d: table(s, d, "lineitem", _LI).cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")), "SELECT l_returnflag, l_linestatus, count(*)::BIGINT AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")


def _gsets(s: SparkSession, d: str) -> DataFrame:
    return s.sql("SELECT l_returnflag, l_linestatus, count(*) AS n FROM {lines} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())", lines=table(s, d, "lineitem", _LI))


put("agg_grouping_sets", _gsets, "SELECT l_returnflag, l_linestatus, count(*)::BIGINT AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
put("agg_pivot", lambda s, d: table(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count("o_orderkey")).na.fill(0), "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F')::BIGINT AS \"F\", count(*) FILTER (WHERE o_orderstatus = 'O')::BIGINT AS \"O\", count(*) FILTER (WHERE o_orderstatus = 'P')::BIGINT AS \"P\" FROM orders GROUP BY 1")
put("agg_unpivot", lambda s, d: table(s, d, "part").select("p_partkey", F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").alias("price")).unpivot("p_partkey", ["size", "price"], "what", "value"), "SELECT p_partkey, 'size' AS what, p_size::DOUBLE AS value FROM part UNION ALL SELECT p_partkey, 'price', p_retailprice FROM part")
put("agg_collect", lambda s, d: table(s, d, "orders").groupBy("o_custkey").agg(F.array_join(F.sort_array(F.collect_list("o_orderkey")), ",").alias("keys")), "SELECT o_custkey, string_agg(o_orderkey::VARCHAR, ',' ORDER BY o_orderkey) AS keys FROM orders GROUP BY 1")
put("agg_percentile", lambda s, d: table(s, d, "lineitem", _LI).groupBy("l_returnflag").agg(F.percentile("l_quantity", 0.25).alias("q1"), F.percentile("l_quantity", 0.5).alias("q2")), "SELECT l_returnflag, quantile_cont(l_quantity, 0.25) AS q1, quantile_cont(l_quantity, 0.5) AS q2 FROM lineitem GROUP BY 1")
put(
    "agg_histogram",
    lambda s, d: table(s, d, "lineitem", ["l_extendedprice"]).groupBy(F.width_bucket("l_extendedprice", F.lit(0.0), F.lit(100000.0), F.lit(20)).alias("bin")).agg(F.count("*").alias("n")),
    "SELECT CASE WHEN l_extendedprice < 0 THEN 0 WHEN l_extendedprice >= 100000 THEN 21 ELSE floor(l_extendedprice / 5000) + 1 END::BIGINT AS bin, count(*)::BIGINT AS n FROM lineitem GROUP BY 1",
)


def _samples(s: SparkSession, d: str) -> DataFrame:
    """Row samples at random, by stratum and by hash: each near its share; only the hash keeps whole sequences together."""
    events = table(s, d, "events")
    n = events.count()
    plain, strata = events.sample(0.3, 7).count() / n, events.sampleBy("event_type", {"view": 0.5, "purchase": 0.0}, 7).groupBy("event_type").count()
    share = {r.event_type: r["count"] for r in strata.collect()}
    views = events.where("event_type = 'view'").count()
    kept = events.where(unit_hash(F.col("user_id")) <= 0.3)
    split = kept.join(events.where(unit_hash(F.col("user_id")) > 0.3), "user_id", "left_semi").count()
    return s.createDataFrame([(abs(plain - 0.3) < 0.05, abs(share.get("view", 0) / views - 0.5) < 0.08, "purchase" not in share, split == 0)], "plain boolean, stratum boolean, none boolean, whole boolean")


put("sample_ways", _samples, "SELECT TRUE AS plain, TRUE AS stratum, TRUE AS none, TRUE AS whole")
put("agg_corr", lambda s, d: table(s, d, "lineitem").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r")), "SELECT round(corr(l_quantity, l_extendedprice), 6) AS r FROM lineitem")
put("agg_salted_count", lambda s, d: rel.salted_count(table(s, d, "events", ["event_id", "event_type"]), ["event_type"]), "SELECT event_type, count(*)::BIGINT AS n FROM events GROUP BY 1")
# Windows


def _W() -> Window:
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


_OVER = "OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)"
for _n, _f, _q in (
    ("row_number", lambda: F.row_number().over(_W()), f"row_number() {_OVER}::INT"),
    ("rank", lambda: F.rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")), "rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority)::INT"),
    ("dense_rank", lambda: F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")), "dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority)::INT"),
    ("ntile", lambda: F.ntile(4).over(_W()), f"ntile(4) {_OVER}::INT"),
    ("percent_rank", lambda: F.round(F.percent_rank().over(_W()), 6), f"round(percent_rank() {_OVER}, 6)"),
    ("cume_dist", lambda: F.round(F.cume_dist().over(_W()), 6), f"round(cume_dist() {_OVER}, 6)"),
    ("lead", lambda: F.lead("o_orderkey").over(_W()), f"lead(o_orderkey) {_OVER}"),
    ("lag", lambda: F.lag("o_orderkey", 2).over(_W()), f"lag(o_orderkey, 2) {_OVER}"),
    ("first", lambda: F.first("o_orderkey").over(_W()), f"first_value(o_orderkey) {_OVER}"),
    ("last", lambda: F.last("o_orderkey").over(_W().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)), "last_value(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"),
    ("nth", lambda: F.nth_value("o_orderkey", 3).over(_W()), f"nth_value(o_orderkey, 3) {_OVER}"),
    ("rows_frame", lambda: F.sum(F.col("o_totalprice").cast("decimal(18,2)")).over(_W().rowsBetween(-2, 0)).cast("double"), "sum(o_totalprice::DECIMAL(18,2)) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::DOUBLE"),
):
    put(f"win_{_n}", lambda s, d, _f=_f: table(s, d, "orders").select("o_orderkey", _f().alias("v")), f"SELECT o_orderkey, {_q} AS v FROM orders")
put(
    "win_range_frame",
    lambda s, d: table(s, d, "events").select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy(F.unix_timestamp("ts")).rangeBetween(-3600, 0)).alias("n")),
    "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts)) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW)::BIGINT AS n FROM events",
)
# Sorts and sets
put("sort_topk", lambda s, d: table(s, d, "orders", ["o_orderkey", "o_totalprice"]).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(15), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 15")
put("topk_per_group", lambda s, d: rel.topk_per_group(table(s, d, "orders", ["o_custkey", "o_orderkey", "o_totalprice"]), ["o_custkey"], [F.desc("o_totalprice"), F.col("o_orderkey")], 2), "SELECT o_custkey, o_orderkey, o_totalprice FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 2")
def _days(s: SparkSession, d: str, kind: str) -> DataFrame:
    return table(s, d, "events").where(F.col("event_type") == kind).select("user_id", F.date_format(F.col("ts").cast("timestamp"), "yyyy-MM-dd").alias("day"))


_DAYS = "SELECT user_id, strftime(ts, '%Y-%m-%d') AS day FROM events WHERE event_type = '{}'"
for _n, _f, _q in (("union_all", "unionAll", "UNION ALL"), ("intersect", "intersect", "INTERSECT"), ("intersect_all", "intersectAll", "INTERSECT ALL"), ("except", "subtract", "EXCEPT"), ("except_all", "exceptAll", "EXCEPT ALL")):
    put(f"set_{_n}", lambda s, d, _f=_f: getattr(_days(s, d, "view"), _f)(_days(s, d, "purchase")), f"{_DAYS.format('view')} {_q} {_DAYS.format('purchase')}")
put("set_union_distinct", lambda s, d: table(s, d, "events").select("user_id").union(table(s, d, "orders").select("o_custkey")).distinct(), "SELECT user_id FROM events UNION SELECT o_custkey FROM orders")
# Scalar functions
put(
    "fn_string",
    lambda s, d: table(s, d, "part").select("p_partkey", F.upper("p_name").alias("up"), F.length("p_name").alias("n"), F.substring("p_name", 2, 3).alias("sub"), F.regexp_replace("p_name", "[aeiou]", "*").alias("rep"), F.lpad("p_brand", 12, "-").alias("pad"), F.md5("p_name").alias("m"), F.levenshtein("p_name", "p_type").alias("lev"), F.concat_ws("|", "p_brand", "p_type").alias("cat"), F.split("p_name", " ")[0].alias("head")),
    "SELECT p_partkey, upper(p_name) AS up, length(p_name)::INT AS n, substr(p_name, 2, 3) AS sub, regexp_replace(p_name, '[aeiou]', '*', 'g') AS rep, lpad(p_brand, 12, '-') AS pad, md5(p_name) AS m, levenshtein(p_name, p_type)::INT AS lev, concat_ws('|', p_brand, p_type) AS cat, split_part(p_name, ' ', 1) AS head FROM part",
)
put(
    "fn_date",
    lambda s, d: table(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.datediff(F.lit("2000-01-01").cast("date"), F.to_date("o_orderdate")).alias("days"), F.date_format(F.add_months(F.to_date("o_orderdate"), 1), "yyyy-MM-dd").alias("later"), F.date_format(F.date_trunc("month", F.col("o_orderdate").cast("timestamp")), "yyyy-MM-dd").alias("first")),
    "SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, datediff('day', o_orderdate::DATE, DATE '2000-01-01')::INT AS days, strftime(o_orderdate::DATE + INTERVAL 1 MONTH, '%Y-%m-%d') AS later, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS first FROM orders",
)
put(
    "fn_math",
    lambda s, d: table(s, d, "lineitem", ["l_orderkey", "l_quantity", "l_discount"]).select("l_orderkey", F.ceil("l_discount").alias("c"), F.floor(F.col("l_quantity") / 7).alias("f"), F.round(F.exp("l_discount"), 6).alias("e"), F.round(F.sqrt("l_quantity"), 6).alias("s"), F.greatest("l_quantity", F.lit(20.0)).alias("g"), F.pmod(F.col("l_quantity"), F.lit(7.0)).alias("p")),
    "SELECT l_orderkey, ceil(l_discount)::BIGINT AS c, floor(l_quantity / 7)::BIGINT AS f, round(exp(l_discount), 6) AS e, round(sqrt(l_quantity), 6) AS s, greatest(l_quantity, 20.0) AS g, (l_quantity % 7)::DOUBLE AS p FROM lineitem",
)
put(
    "fn_array",
    lambda s, d: SETS["user_types"](s, d).select("sid", F.size("syms").alias("n"), F.element_at("syms", -1).alias("last"), F.array_join(F.array_sort(F.array_distinct("syms")), ",").alias("kinds"), F.array_position("syms", "purchase").alias("at"), F.size(F.filter("syms", lambda x: x == "view")).alias("views")),
    f"SELECT sid, len(v)::INT AS n, v[-1] AS last, array_to_string(list_sort(list_distinct(v)), ',') AS kinds, coalesce(list_position(v, 'purchase'), 0)::BIGINT AS at, len(list_filter(v, lambda x: x = 'view'))::INT AS views FROM ({oracles.SETS['user_types']})",
)
put("fn_json", lambda s, d: table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), F.from_json("props", "k int")["k"].alias("k2")), "SELECT event_id, (props->>'$.k')::INT AS k, (props->>'$.k')::INT AS k2 FROM events")
put("fn_map", lambda s, d: table(s, d, "nation").groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("n_nationkey", "n_name"))).alias("m")).select("n_regionkey", F.size(F.map_keys("m")).alias("n"), F.array_join(F.array_sort(F.map_values("m")), ",").alias("names")), "SELECT n_regionkey, count(*)::INT AS n, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
put("fn_html_tags", lambda s, d: table(s, d, "pages", ["page_id", "html"]).select("page_id", F.size(F.regexp_extract_all("html", F.lit("<([a-zA-Z][a-zA-Z0-9]*)"), F.lit(1))).alias("tags")), "SELECT page_id, len(regexp_extract_all(html, '<([a-zA-Z][a-zA-Z0-9]*)', 1))::INT AS tags FROM pages")
put("fn_url", lambda s, d: table(s, d, "pages", ["page_id", "url"]).select("page_id", F.parse_url("url", F.lit("HOST")).alias("host")), "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1) AS host FROM pages")
# Streaming aggregates run over the whole table
put("stream_tumbling_batch", lambda s, d: table(s, d, "events").groupBy(F.window(F.col("ts").cast("timestamp"), "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n"), "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*)::BIGINT AS n FROM events GROUP BY 1, 2")
put("stream_session_batch", lambda s, d: rel.sessions(table(s, d, "events", ["user_id", "ts"]), "user_id", "ts", 3600).groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest")), f"WITH {_SESS} SELECT user_id, count(*)::BIGINT AS sessions, max(n)::BIGINT AS longest FROM (SELECT user_id, session, count(*) AS n FROM e GROUP BY 1, 2) GROUP BY 1")


# SQL surface
def _sql_iceberg(s: SparkSession, d: str) -> DataFrame:
    SETS["user_types"](s, d).createOrReplaceTempView("user_types_sequences")
    return surface.iceberg(s, "user_types_sequences", "XYYX", 8)


put("sql_iceberg_user_types", _sql_iceberg, oracles.cuboid("user_types", "XYYX", having="count(*) >= 8"))


for _agg, _sql, _sigma in (("sum", "sum(m)", 30_000), ("avg", "sum(m)::DOUBLE / count(*)", 3_300)):

    def _sql_measure(s: SparkSession, d: str, agg=_agg, sigma=_sigma) -> DataFrame:
        SETS["user_types"](s, d).createOrReplaceTempView("user_types_sequences")
        out = surface.iceberg(s, "user_types_sequences", "XYYX", sigma, agg, "lists")
        return out.withColumn("value", F.round(F.col("value").cast("double"), 2))

    put(f"sql_iceberg_{_agg}_user_types", _sql_measure, oracles.cuboid("user_types", "XYYX", f"round(({_sql})::DOUBLE, 2)", having=f"{_sql} >= {_sigma}"))


def _sql_synopsis(s: SparkSession, d: str) -> DataFrame:
    """The sampled strategy through SQL; at this rate every cell is verified, so values are exact."""
    SETS["user_types"](s, d).createOrReplaceTempView("user_types_sequences")
    out = surface.iceberg(s, "user_types_sequences", "XYYX", 8, "count", "synopsis", x=0.5, epsilon=0.01)
    return out.where("is_exact").select("x", "y", F.col("value").cast("long").alias("value"))


put("sql_iceberg_synopsis_user_types", _sql_synopsis, f"WITH {oracles.verdicts('user_types', 'XYYX', 0.5, 8 / 150, 0.01)}, truth AS (SELECT x, y, count(*) AS value FROM d GROUP BY x, y) SELECT x, y, value::BIGINT AS value FROM truth LEFT JOIN q USING (x, y) WHERE value >= 8 AND coalesce(verdict, 'unseen') IN ('undecided', 'imprecise', 'unseen')")


def _sql_match(s: SparkSession, d: str) -> DataFrame:
    surface.register(s)
    SETS["user_types"](s, d).createOrReplaceTempView("user_types_sequences")
    return s.sql("SELECT m.bindings[0] AS x, m.bindings[1] AS y, count(DISTINCT sid) AS value FROM user_types_sequences, LATERAL match_template(syms, 'XYYX') m GROUP BY 1, 2")


put("udtf_match_user_types", _sql_match, oracles.cuboid("user_types", "XYYX"))
