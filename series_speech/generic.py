"""Operators around the methods: joins, aggregates, windows, sets, functions.

Each is the DataFrame form of what a user of the library needs, next to the SQL
that gives the same rows.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

Query = Callable[[SparkSession, str], DataFrame]
GENERIC: dict[str, Query] = {}
GENERIC_SQL: dict[str, str] = {}


def _t(s: SparkSession, d: str, name: str) -> DataFrame:
    return s.read.parquet(f"{d}/{name}.parquet")


def _add(name: str, sql: str | None, f: Query) -> None:
    GENERIC[name] = f
    if sql:
        GENERIC_SQL[name] = sql



def _n():
    return F.count(F.lit(1))


def _first_at_least(key: str, value: str):
    """The least key among the rows with the least value; rows without either are passed over."""
    return F.min_by(key, F.when(F.col(key).isNotNull() & F.col(value).isNotNull(), F.struct(value, key)))


def _log10(x: str):
    """As SQL engines with IEEE numbers have it: minus infinity of 0 and no number of less, where Spark gives null."""
    c = F.col(x)
    return F.when(c == 0, float("-inf")).when(c < 0, float("nan")).otherwise(F.log10(c))


# Joins
_add("join_broadcast", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name",
     lambda s, d: _t(s, d, "customer").join(F.broadcast(_t(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(_n().alias("n")))
_add("join_merge", "SELECT o_orderpriority, count(*) AS n, round(sum(l_quantity), 2) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1",
     lambda s, d: _t(s, d, "lineitem").hint("merge").join(_t(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(_n().alias("n"), F.round(F.sum("l_quantity"), 2).alias("q")))
_add("join_shuffle_hash", "SELECT o_orderstatus, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1",
     lambda s, d: _t(s, d, "lineitem").join(_t(s, d, "orders").hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderstatus").agg(_n().alias("n")))
_add("join_left", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1",
     lambda s, d: _t(s, d, "customer").join(_t(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n")))
_add("join_full", "SELECT coalesce(a.k, b.k) AS k, a.n AS na, b.n AS nb FROM (SELECT user_id AS k, count(*) AS n FROM events GROUP BY 1) a FULL JOIN (SELECT c_custkey AS k, count(*) AS n FROM customer GROUP BY 1) b ON a.k = b.k",
     lambda s, d: _t(s, d, "events").groupBy(F.col("user_id").alias("k")).agg(_n().alias("na")).join(_t(s, d, "customer").groupBy(F.col("c_custkey").alias("k")).agg(_n().alias("nb")), "k", "full"))
_add("join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)",
     lambda s, d: _t(s, d, "customer").join(_t(s, d, "orders").where("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"))
_add("join_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)",
     lambda s, d: _t(s, d, "customer").join(_t(s, d, "orders").where("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey"))
_add("join_cross", "SELECT a.r_name AS a, b.r_name AS b FROM region a CROSS JOIN region b",
     lambda s, d: _t(s, d, "region").select(F.col("r_name").alias("a")).crossJoin(_t(s, d, "region").select(F.col("r_name").alias("b"))))


def _range_join(s: SparkSession, d: str) -> DataFrame:
    """Points in ranges: both sides carry the hour cells that they touch, so the
    join has an equality to shuffle by."""
    spans = s.createDataFrame([(k, 30.0 * k, 30.0 * k + 47.0) for k in range(12)], "k int, lo double, hi double")
    size = 60.0
    spans = spans.withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") / size), F.floor(F.col("hi") / size))))
    points = _t(s, d, "events").select("value", F.floor(F.col("value") / size).alias("cell"))
    return points.join(F.broadcast(spans), "cell").where("value >= lo AND value < hi").groupBy("k").agg(_n().alias("n"))


_add("join_range", "SELECT k::INTEGER AS k, count(*) AS n FROM range(12) r(k) JOIN events ON value >= 30.0 * k AND value < 30.0 * k + 47.0 GROUP BY 1", _range_join)


def _asof(s: SparkSession, d: str) -> DataFrame:
    """For each order the last event of its customer before a fixed lag, by one
    window over the union of both sides."""
    o = _t(s, d, "orders").select(F.col("o_custkey").alias("u"), F.expr("timestamp_ntz'2024-01-01 00:00:00' + make_dt_interval(pmod(o_orderkey, 30))").alias("t"), "o_orderkey", F.lit(None).cast("bigint").alias("event_id"))
    e = _t(s, d, "events").select(F.col("user_id").alias("u"), F.col("ts").alias("t"), F.lit(None).cast("bigint").alias("o_orderkey"), "event_id")
    w = Window.partitionBy("u").orderBy("t", F.col("event_id").isNull()).rowsBetween(Window.unboundedPreceding, 0)
    both = o.unionByName(e).withColumn("last", F.last("event_id", ignorenulls=True).over(w))
    return both.where(F.col("o_orderkey").isNotNull()).select("o_orderkey", F.col("last").alias("event_id"))


_add("join_asof", "SELECT o_orderkey, e.event_id FROM (SELECT o_orderkey, o_custkey, TIMESTAMP '2024-01-01' + to_days((o_orderkey % 30)::INTEGER) AS t FROM orders) o ASOF LEFT JOIN events e ON o.o_custkey = e.user_id AND o.t >= e.ts", _asof)

# Aggregates
_add("agg_moments", "SELECT event_type, count(*) AS n, round(avg(value), 6) AS mean, round(var_pop(value), 6) AS var, min(value) AS lo, max(value) AS hi, arg_min(event_id, value) AS at_lo FROM events GROUP BY 1",
     lambda s, d: _t(s, d, "events").groupBy("event_type").agg(_n().alias("n"), F.round(F.avg("value"), 6).alias("mean"), F.round(F.var_pop("value"), 6).alias("var"), F.min("value").alias("lo"), F.max("value").alias("hi"), _first_at_least("event_id", "value").alias("at_lo")))
_add("agg_regression", "SELECT l_returnflag, round(regr_slope(l_extendedprice, l_quantity), 4) AS slope, round(regr_intercept(l_extendedprice, l_quantity), 3) AS base, round(corr(l_extendedprice, l_quantity), 6) AS r FROM lineitem GROUP BY 1",
     lambda s, d: _t(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"), F.round(F.regr_intercept("l_extendedprice", "l_quantity"), 3).alias("base"), F.round(F.corr("l_extendedprice", "l_quantity"), 6).alias("r")))
_add("agg_distinct", "SELECT o_orderpriority, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY 1",
     lambda s, d: _t(s, d, "orders").groupBy("o_orderpriority").agg(F.countDistinct("o_custkey").alias("customers")))
_add("agg_approx_distinct", None, lambda s, d: _t(s, d, "events").agg(F.approx_count_distinct("user_id", 0.02).alias("users"), F.percentile_approx("value", 0.5, 10_000).alias("median")))
_add("agg_rollup", "SELECT year(o_orderdate)::INTEGER AS y, quarter(o_orderdate)::INTEGER AS q, count(*) AS n FROM orders GROUP BY ROLLUP (1, 2)",
     lambda s, d: _t(s, d, "orders").rollup(F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q")).agg(_n().alias("n")))
_add("agg_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (1, 2)",
     lambda s, d: _t(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(_n().alias("n")))


def _grouping_sets(s: SparkSession, d: str) -> DataFrame:
    _t(s, d, "orders").createOrReplaceTempView("orders_for_sets")
    return s.sql("SELECT year(o_orderdate) AS y, quarter(o_orderdate) AS q, month(o_orderdate) AS m, count(*) AS n FROM orders_for_sets GROUP BY GROUPING SETS ((year(o_orderdate)), (year(o_orderdate), quarter(o_orderdate)), (year(o_orderdate), month(o_orderdate)))")


_add("agg_grouping_sets", "SELECT y, q, m, count(*) AS n FROM (SELECT year(o_orderdate)::INTEGER AS y, quarter(o_orderdate)::INTEGER AS q, month(o_orderdate)::INTEGER AS m FROM orders) GROUP BY GROUPING SETS ((y), (y, q), (y, m))", _grouping_sets)
_add("agg_pivot", "SELECT event_type, count(*) FILTER (WHERE h = 0) AS h0, count(*) FILTER (WHERE h = 1) AS h1 FROM (SELECT event_type, hour(ts) // 12 AS h FROM events) GROUP BY 1",
     lambda s, d: _t(s, d, "events").withColumn("h", F.floor(F.hour("ts") / 12)).groupBy("event_type").pivot("h", [0, 1]).agg(_n()).select("event_type", F.col("0").alias("h0"), F.col("1").alias("h1")))

# Windows
_by_user = lambda: Window.partitionBy("user_id").orderBy("ts")
_add("win_rank", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr FROM orders WINDOW w AS (PARTITION BY o_orderpriority ORDER BY o_orderdate, o_orderkey)",
     lambda s, d: (lambda w: _t(s, d, "orders").select("o_orderkey", F.row_number().over(w).cast("bigint").alias("rn"), F.rank().over(w).cast("bigint").alias("rk"), F.dense_rank().over(w).cast("bigint").alias("dr")))(Window.partitionBy("o_orderpriority").orderBy("o_orderdate", "o_orderkey")))
_add("win_lag_lead", "SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)",
     lambda s, d: _t(s, d, "events").select("event_id", F.lag("value").over(_by_user()).alias("before"), F.lead("value").over(_by_user()).alias("after")))
_add("win_running", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING), 4) AS total, min(value) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS low FROM events",
     lambda s, d: (lambda w: _t(s, d, "events").select("event_id", F.round(F.sum("value").over(w), 4).alias("total"), F.min("value").over(w).alias("low")))(_by_user().rowsBetween(Window.unboundedPreceding, 0)))
_add("win_moving_rows", "SELECT event_id, round(avg(value) OVER (PARTITION BY event_type ORDER BY ts ROWS BETWEEN 3 PRECEDING AND 3 FOLLOWING), 6) AS m FROM events",
     lambda s, d: _t(s, d, "events").select("event_id", F.round(F.avg("value").over(Window.partitionBy("event_type").orderBy("ts").rowsBetween(-3, 3)), 6).alias("m")))
_add("win_moving_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS n FROM events",
     lambda s, d: (lambda w: _t(s, d, "events").select("event_id", _n().over(w).alias("n")))(Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-86_400_000_000, 0)))
_add("win_ntile", "SELECT o_orderkey, ntile(4) OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice, o_orderkey)::INTEGER AS q FROM orders",
     lambda s, d: _t(s, d, "orders").select("o_orderkey", F.ntile(4).over(Window.partitionBy("o_orderstatus").orderBy("o_totalprice", "o_orderkey")).alias("q")))

# Sets and sorts
_ev = lambda s, d, kind: _t(s, d, "events").where(F.col("event_type") == kind).select("user_id")
_e = lambda kind: f"SELECT user_id FROM events WHERE event_type = '{kind}'"
_add("set_union", f"{_e('view')} UNION {_e('click')}", lambda s, d: _ev(s, d, "view").unionByName(_ev(s, d, "click")).distinct())
_add("set_intersect", f"{_e('view')} INTERSECT {_e('click')}", lambda s, d: _ev(s, d, "view").intersect(_ev(s, d, "click")))
_add("set_except", f"{_e('view')} EXCEPT {_e('error')}", lambda s, d: _ev(s, d, "view").subtract(_ev(s, d, "error")))
_add("set_except_all", f"{_e('view')} EXCEPT ALL {_e('error')}", lambda s, d: _ev(s, d, "view").exceptAll(_ev(s, d, "error")))
_add("sort_top", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25",
     lambda s, d: _t(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice"))
_add("sort_top_per_group", "SELECT o_orderpriority, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) <= 3",
     lambda s, d: _t(s, d, "orders").withColumn("r", F.row_number().over(Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("r <= 3").select("o_orderpriority", "o_orderkey"))

# Filters
_add("filter_logic", "SELECT o_orderkey FROM orders WHERE (o_orderdate BETWEEN TIMESTAMP '1997-01-01' AND TIMESTAMP '1997-03-31' OR o_orderdate >= TIMESTAMP '2001-06-01') AND o_orderpriority IN ('1-URGENT', '5-LOW') AND NOT (o_totalprice < 1000)",
     lambda s, d: _t(s, d, "orders").where("(o_orderdate BETWEEN timestamp_ntz'1997-01-01' AND timestamp_ntz'1997-03-31' OR o_orderdate >= timestamp_ntz'2001-06-01') AND o_orderpriority IN ('1-URGENT', '5-LOW') AND NOT (o_totalprice < 1000)").select("o_orderkey"))
_add("filter_like_null", "SELECT count(*) AS n FROM part WHERE p_type LIKE '%A%' AND p_name IS NOT NULL",
     lambda s, d: _t(s, d, "part").where(F.col("p_type").like("%A%") & F.col("p_name").isNotNull()).agg(_n().alias("n")))

# Functions
_add("str_functions", "SELECT c_custkey, upper(c_name) AS u, length(c_name)::INTEGER AS n, regexp_replace(c_name, '[0-9]+', '#') AS r, lpad(c_custkey::VARCHAR, 8, '0') AS p, md5(c_name) AS h, concat_ws('-', c_mktsegment, c_nationkey) AS j, translate(c_mktsegment, 'AEIOU', '12345') AS t, substr(c_name, 3, 4) AS b FROM customer",
     lambda s, d: _t(s, d, "customer").select("c_custkey", F.upper("c_name").alias("u"), F.length("c_name").alias("n"), F.regexp_replace("c_name", "[0-9]+", "#").alias("r"), F.lpad(F.col("c_custkey").cast("string"), 8, "0").alias("p"), F.md5("c_name").alias("h"), F.concat_ws("-", "c_mktsegment", "c_nationkey").alias("j"), F.translate("c_mktsegment", "AEIOU", "12345").alias("t"), F.substring("c_name", 3, 4).alias("b")))
_add("date_functions", "SELECT o_orderkey, date_trunc('quarter', o_orderdate)::TIMESTAMP AS q, year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, dayofyear(o_orderdate)::INTEGER AS doy, strftime(o_orderdate, '%Y-%m') AS f, (o_orderdate + INTERVAL 2 MONTH)::TIMESTAMP AS later, datediff('day', DATE '1995-01-01', o_orderdate::DATE)::INTEGER AS days FROM orders",
     lambda s, d: _t(s, d, "orders").select("o_orderkey", F.date_trunc("quarter", "o_orderdate").cast("timestamp_ntz").alias("q"), F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.dayofyear("o_orderdate").alias("doy"), F.date_format("o_orderdate", "yyyy-MM").alias("f"), F.expr("o_orderdate + INTERVAL 2 MONTH").alias("later"), F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date")).alias("days")))
_add("math_functions", "SELECT event_id, floor(value)::BIGINT AS f, ceil(value)::BIGINT AS c, round(sqrt(value), 6) AS r, round(log10(value), 6) AS l, greatest(value, 50) AS g, least(value, 50) AS m, sign(value - 50)::DOUBLE AS s FROM events",
     lambda s, d: _t(s, d, "events").select("event_id", F.floor("value").alias("f"), F.ceil("value").alias("c"), F.round(F.sqrt("value"), 6).alias("r"), F.round(_log10("value"), 6).alias("l"), F.greatest("value", F.lit(50.0)).alias("g"), F.least("value", F.lit(50.0)).alias("m"), F.signum(F.col("value") - 50).alias("s")))
_add("arr_embedding_series", "SELECT vec_id, len(embedding)::INTEGER AS n, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 5) AS norm, list_max(embedding)::DOUBLE AS top, len(list_filter(embedding, lambda x: x > 0))::INTEGER AS pos FROM embeddings",
     lambda s, d: _t(s, d, "embeddings").select("vec_id", F.size("embedding").alias("n"), F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x), 5).alias("norm"), F.array_max("embedding").cast("double").alias("top"), F.size(F.filter("embedding", lambda x: x > 0)).alias("pos")))
_add("arr_explode", "SELECT vec_id, i::INTEGER - 1 AS i, embedding[i]::DOUBLE AS y FROM (SELECT vec_id, embedding, unnest(range(1, 4)) AS i FROM embeddings)",
     lambda s, d: _t(s, d, "embeddings").select("vec_id", F.posexplode(F.slice("embedding", 1, 3)).alias("i", "y")).withColumn("y", F.col("y").cast("double")))
_add("map_functions", "SELECT event_id, CASE event_type WHEN 'view' THEN 1 WHEN 'click' THEN 2 ELSE 0 END AS code FROM events",
     lambda s, d: _t(s, d, "events").select("event_id", F.coalesce(F.element_at(F.create_map(F.lit("view"), F.lit(1), F.lit("click"), F.lit(2)), F.col("event_type")), F.lit(0)).alias("code")))
_add("json_functions", "SELECT event_id, (props->>'k')::BIGINT AS k FROM events",
     lambda s, d: _t(s, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k")))
_add("cond_functions", "SELECT event_id, coalesce(nullif(event_type, 'error'), 'none') AS kind, CASE WHEN value < 10 THEN 'low' WHEN value < 100 THEN 'mid' ELSE 'high' END AS level FROM events",
     lambda s, d: _t(s, d, "events").select("event_id", F.coalesce(F.nullif("event_type", F.lit("error")), F.lit("none")).alias("kind"), F.when(F.col("value") < 10, "low").when(F.col("value") < 100, "mid").otherwise("high").alias("level")))


def _scan(table: str, columns: list[str]) -> None:
    _add(f"scan_{table}", f"SELECT {', '.join(columns)} FROM {table}", lambda s, d: _t(s, d, table).select(*columns))


for _table, _columns in (("region", ["r_regionkey", "r_name"]), ("nation", ["n_nationkey", "n_name"]), ("supplier", ["s_suppkey", "s_acctbal"]), ("part", ["p_partkey", "p_brand"]), ("customer", ["c_custkey", "c_acctbal"]), ("pages", ["page_id", "url"]), ("labels", ["doc_id", "quality"]), ("benchmark", ["item_id", "text"])):
    _scan(_table, _columns)
