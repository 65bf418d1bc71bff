"""Relational and streaming operators that users of the methods need, as small functions and queries on the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import udfs
from ..operators import geometry
from ..sources.snapshot import shared_folder
from ..sources.tables import SCHEMAS, round_trip, table
from . import baselines, workloads
from .method_queries import DELTA, DIMS, H, ORTHANT, _placed as placed, ijr, pairs_sql, r, unit7, unit_sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(oracle: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = oracle
        return f

    return add


# ---- sources and sinks


@query(" UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in SCHEMAS))
def scan_counts(spark, sf):
    out = None
    for name in SCHEMAS:
        row = table(spark, sf, name).agg(F.lit(name).alias("name"), F.count("*").alias("n"))
        out = row if out is None else out.unionByName(row)
    return out


@query("SELECT kind, (SELECT count(*) FROM nation) AS n, 0::BIGINT AS changed FROM (VALUES ('parquet'), ('orc'), ('json'), ('csv')) t(kind)")
def file_round_trips(spark, sf):
    import uuid

    nation, out = table(spark, sf, "nation"), None
    for kind in ("parquet", "orc", "json", "csv"):
        back = round_trip(nation, f"{shared_folder(spark)}/trip-{uuid.uuid4().hex}", kind)
        row = back.agg(F.lit(kind).alias("kind"), F.count("*").alias("n")).join(F.broadcast(nation.exceptAll(back).agg(F.count("*").alias("changed"))))
        out = row if out is None else out.unionByName(row)
    return out


# ---- filters and joins


@query("SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS net FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1996-02-01' AND l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R')")
def filter_predicates(spark, sf):
    li = table(spark, sf, "lineitem")
    date = F.col("l_shipdate")
    kept = li.where((date >= F.lit("1996-01-01").cast("timestamp_ntz")) & (date < F.lit("1996-02-01").cast("timestamp_ntz")) & F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "R"))
    return kept.select("l_orderkey", "l_linenumber", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("net"))


@query("SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%a%' AND regexp_matches(p_type, '^[A-Z]') AND p_size IS NOT DISTINCT FROM p_size")
def filter_text(spark, sf):
    return table(spark, sf, "part").where(F.col("p_name").like("%a%") & F.col("p_type").rlike("^[A-Z]") & F.col("p_size").eqNullSafe(F.col("p_size"))).select("p_partkey", "p_name")


@query("SELECT c_mktsegment, count(*) AS orders, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
def join_equi(spark, sf):
    return table(spark, sf, "orders").join(table(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("orders"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("SELECT r_name, n_name, count(c_custkey) AS customers FROM region JOIN nation ON r_regionkey = n_regionkey LEFT JOIN customer ON c_nationkey = n_nationkey GROUP BY ALL")
def join_broadcast(spark, sf):
    """Region and nation are of fixed size: they go to every task."""
    places = F.broadcast(table(spark, sf, "nation").join(F.broadcast(table(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey")))
    counted = table(spark, sf, "customer").groupBy("c_nationkey").agg(F.count("*").alias("customers"))
    return places.join(counted, F.col("c_nationkey") == F.col("n_nationkey"), "left").select("r_name", "n_name", F.coalesce("customers", F.lit(0)).alias("customers"))


_JOIN_KINDS = "SELECT coalesce(s.s_suppkey, c.c_custkey) AS k, s.s_name, c.c_name FROM supplier s {} JOIN customer c ON s.s_suppkey = c.c_custkey"


def _kind(how: str):
    def run(spark, sf):
        s, c = table(spark, sf, "supplier").select("s_suppkey", "s_name"), table(spark, sf, "customer").select("c_custkey", "c_name")
        return s.join(c.hint("merge"), F.col("s_suppkey") == F.col("c_custkey"), how).select(F.coalesce("s_suppkey", "c_custkey").alias("k"), "s_name", "c_name")

    return run


for _how in ("left", "right", "full"):
    QUERIES[f"join_{_how}"] = _kind(_how)
    ORACLES[f"join_{_how}"] = _JOIN_KINDS.format(_how)


@query("SELECT s_suppkey, count(*) AS n FROM supplier JOIN lineitem ON s_suppkey = l_suppkey GROUP BY 1")
def join_shuffle_hash(spark, sf):
    return table(spark, sf, "lineitem").join(table(spark, sf, "supplier").hint("shuffle_hash"), F.col("s_suppkey") == F.col("l_suppkey")).groupBy("s_suppkey").agg(F.count("*").alias("n"))


@query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT user_id FROM events)")
def join_semi(spark, sf):
    return table(spark, sf, "customer").join(table(spark, sf, "events"), F.col("c_custkey") == F.col("user_id"), "left_semi").select("c_custkey")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def join_anti(spark, sf):
    return table(spark, sf, "customer").join(table(spark, sf, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("SELECT e.event_id, f.event_id AS other FROM events e JOIN events f ON e.user_id = f.user_id AND f.ts > e.ts AND f.ts <= e.ts + INTERVAL 1 HOUR")
def join_range(spark, sf):
    """Events of one user within an hour: each meets its own hour bucket and the next, an equi-join in place of a theta join."""
    e = table(spark, sf, "events").select("event_id", "user_id", "ts", F.floor(F.col("ts").cast("timestamp").cast("long") / 3600).alias("hour"))
    near = e.select("event_id", "user_id", "ts", F.explode(F.array("hour", F.col("hour") + 1)).alias("hour"))
    f = e.select(F.col("event_id").alias("other"), "user_id", F.col("ts").alias("ts2"), "hour")
    return near.join(f, ["user_id", "hour"]).where((F.col("ts2") > F.col("ts")) & (F.col("ts2") <= F.col("ts") + F.expr("interval 1 hour"))).select("event_id", "other")


@query("WITH q AS (SELECT event_id, user_id, ts, value FROM events WHERE event_type = 'purchase'), c AS (SELECT user_id, ts, value FROM events WHERE event_type = 'click') SELECT q.event_id, round(c.value, 6) AS last_click FROM q ASOF LEFT JOIN c ON q.user_id = c.user_id AND q.ts >= c.ts")
def join_asof(spark, sf):
    """The last click before each purchase of a user: both in one sorted sweep a user."""
    e = table(spark, sf, "events").where("event_type in ('purchase', 'click')")
    past = Window.partitionBy("user_id").orderBy("ts", F.expr("event_type = 'purchase'")).rowsBetween(Window.unboundedPreceding, 0)
    swept = e.withColumn("last_click", F.last(F.when(F.col("event_type") == "click", F.col("value")), ignorenulls=True).over(past))
    return swept.where("event_type = 'purchase'").select("event_id", F.round("last_click", 6).alias("last_click"))


@query("SELECT n_name, o.o_orderkey FROM nation, LATERAL (SELECT o_orderkey FROM orders JOIN customer ON o_custkey = c_custkey WHERE c_nationkey = n_nationkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 2) o")
def join_lateral_topk(spark, sf):
    """The two largest orders of each nation. A window filter keeps two rows a task and key before the shuffle."""
    joined = table(spark, sf, "orders").join(table(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    top = joined.withColumn("n", F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("n <= 2")
    return top.join(F.broadcast(table(spark, sf, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).select("n_name", "o_orderkey")


# ---- aggregation


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_extendedprice), 4) AS price, round(min(l_discount), 4) AS lo, round(max(l_tax), 4) AS hi FROM lineitem GROUP BY ALL HAVING count(*) > 1")
def agg_hash(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"), F.round(F.avg("l_extendedprice"), 4).alias("price"), F.round(F.min("l_discount"), 4).alias("lo"), F.round(F.max("l_tax"), 4).alias("hi")).where("n > 1")


@query("SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT date_trunc('day', ts)) AS days FROM events GROUP BY event_type")
def agg_distinct(spark, sf):
    return table(spark, sf, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.count_distinct(F.date_trunc("day", "ts")).alias("days"))


@query("SELECT true AS close FROM range(1)")
def agg_sketches(spark, sf):
    """Approximate distinct counts and medians within their bounds of the exact ones."""
    row = table(spark, sf, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.03).alias("a"), F.count_distinct("l_partkey").alias("b"), F.percentile_approx("l_quantity", 0.5, 1000).alias("c"), F.percentile("l_quantity", 0.5).alias("d"))
    return row.select(((F.abs(F.col("a") - F.col("b")) <= 0.1 * F.col("b")) & (F.abs(F.col("c") - F.col("d")) <= 1)).alias("close"))


@query("SELECT l_returnflag, round(corr(l_quantity, l_extendedprice), 5) AS c, round(regr_slope(l_extendedprice, l_quantity), 4) AS slope, round(regr_intercept(l_extendedprice, l_quantity), 2) AS intercept, round(covar_samp(l_quantity, l_extendedprice), 2) AS cov, round(regr_r2(l_extendedprice, l_quantity), 5) AS r2 FROM lineitem GROUP BY 1")
def agg_regression(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 5).alias("c"), F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"), F.round(F.regr_intercept("l_extendedprice", "l_quantity"), 2).alias("intercept"), F.round(F.covar_samp("l_quantity", "l_extendedprice"), 2).alias("cov"), F.round(F.regr_r2("l_extendedprice", "l_quantity"), 5).alias("r2"))


for _name, _sql in (("cube", "CUBE (o_orderstatus, o_orderpriority)"), ("rollup", "ROLLUP (o_orderstatus, o_orderpriority)")):
    QUERIES[f"agg_{_name}"] = lambda spark, sf, how=_name: getattr(table(spark, sf, "orders"), how)("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))
    ORACLES[f"agg_{_name}"] = f"SELECT o_orderstatus, o_orderpriority, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY {_sql}"


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def agg_grouping_sets(spark, sf):
    return table(spark, sf, "orders").groupingSets([["o_orderstatus"], ["o_orderpriority"], []], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@query("SELECT date_part('day', ts)::INT AS day, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS \"view\" FROM events GROUP BY 1")
def agg_pivot(spark, sf):
    wide = table(spark, sf, "events").groupBy(F.dayofmonth("ts").alias("day")).pivot("event_type", ["click", "view"]).agg(F.count("event_id"))
    return wide.select("day", F.coalesce("click", F.lit(0)).alias("click"), F.coalesce("view", F.lit(0)).alias("view"))


@query("SELECT user_id, arg_max(event_id, ts) AS last_event, list_sort(list(DISTINCT event_type)) AS kinds FROM events GROUP BY user_id")
def agg_collect(spark, sf):
    return table(spark, sf, "events").groupBy("user_id").agg(F.max_by("event_id", "ts").alias("last_event"), F.array_sort(F.collect_set("event_type")).alias("kinds"))


# ---- windows


@query("SELECT o_orderkey, row_number() OVER w::INT AS rn, rank() OVER v::INT AS rk, dense_rank() OVER v::INT AS dr, ntile(4) OVER w::INT AS nt, round(percent_rank() OVER v, 6) AS pr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderpriority)".replace("OVER w::INT", "OVER w").replace("OVER v::INT", "OVER v"))
def win_ranking(spark, sf):
    w, v = Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return table(spark, sf, "orders").select("o_orderkey", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(v).cast("long").alias("rk"), F.dense_rank().over(v).cast("long").alias("dr"), F.ntile(4).over(w).cast("long").alias("nt"), F.round(F.percent_rank().over(v), 6).alias("pr"))


@query("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id, 2) OVER w AS after, first_value(event_type) OVER w AS first, last_value(event_type) OVER (PARTITION BY user_id ORDER BY ts ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)")
def win_analytic(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, sf, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id", 2).over(w).alias("after"), F.first("event_type").over(w).alias("first"), F.last("event_type").over(whole).alias("last"))


@query("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts ROWS 3 PRECEDING), 4) AS by_rows, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS by_range FROM events")
def win_frames(spark, sf):
    e = table(spark, sf, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    rows = Window.partitionBy("user_id").orderBy("ts").rowsBetween(-3, 0)
    span = Window.partitionBy("user_id").orderBy("us").rangeBetween(-86_400_000_000, 0)
    return e.select("event_id", F.round(F.sum("value").over(rows), 4).alias("by_rows"), F.count("*").over(span).alias("by_range"))


@query("WITH n AS (SELECT l_suppkey, l_partkey, l_orderkey, l_linenumber, l_quantity AS x, l_extendedprice AS y FROM lineitem) SELECT l_orderkey, l_linenumber, round(corr(x, y) OVER (PARTITION BY l_suppkey ORDER BY l_orderkey, l_linenumber, l_partkey, y, x ROWS 29 PRECEDING), 4) AS rho FROM n QUALIFY row_number() OVER (PARTITION BY l_suppkey ORDER BY l_orderkey, l_linenumber, l_partkey, y, x) >= 30")
def win_rolling_corr(spark, sf):
    """From running sums: the corr aggregate itself divides by zero on frames of one row."""
    w = Window.partitionBy("l_suppkey").orderBy("l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice", "l_quantity")
    x, y, frame = F.col("l_quantity"), F.col("l_extendedprice"), w.rowsBetween(-29, 0)
    s = table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", F.row_number().over(w).alias("n"), *[F.sum(v).over(frame).alias(k) for k, v in (("sx", x), ("sy", y), ("sxx", x * x), ("syy", y * y), ("sxy", x * y))]).where("n >= 30")
    rho = F.try_divide(F.col("sxy") - F.col("sx") * F.col("sy") / 30, F.sqrt((F.col("sxx") - F.col("sx") * F.col("sx") / 30) * (F.col("syy") - F.col("sy") * F.col("sy") / 30)))
    return s.select("l_orderkey", "l_linenumber", F.round(rho, 4).alias("rho"))


# ---- sets, sorts, subqueries


@query("SELECT o_orderkey, round(o_totalprice, 2) AS o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 5")
def sort_limit_offset(spark, sf):
    return table(spark, sf, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(10).select("o_orderkey", F.round("o_totalprice", 2).alias("o_totalprice"))


@query(f"SELECT i, j FROM ({pairs_sql()}) INTERSECT SELECT i, j FROM ({pairs_sql(0.97)})")
def set_intersect(spark, sf):
    u = unit7(spark, sf)
    return baselines.all_pairs(u, 0.95).select("i", "j").intersect(baselines.spectral(u, 0.97, H).select("i", "j"))


@query(f"SELECT i, j FROM ({pairs_sql(0.9 + 0.01)}) EXCEPT SELECT i, j FROM ({pairs_sql()})")
def set_except(spark, sf):
    u = unit7(spark, sf)
    return baselines.all_pairs(u, 0.91).select("i", "j").exceptAll(baselines.all_pairs(u, 0.95, "sql").select("i", "j"))


@query("SELECT n_regionkey AS k FROM nation UNION SELECT r_regionkey FROM region UNION ALL SELECT r_regionkey FROM region")
def set_union(spark, sf):
    n, g = table(spark, sf, "nation").select(F.col("n_regionkey").alias("k")), table(spark, sf, "region").select(F.col("r_regionkey").alias("k"))
    return n.union(g).distinct().union(g)


@query("SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c.c_custkey AND o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders))")
def subquery_exists(spark, sf):
    for name in ("customer", "orders"):
        table(spark, sf, name).createOrReplaceTempView(f"{name}_view")
    return spark.sql("SELECT c_custkey FROM customer_view c WHERE EXISTS (SELECT 1 FROM orders_view WHERE o_custkey = c.c_custkey AND o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders_view))")


# ---- scalar functions


@query("SELECT p_partkey, upper(p_name) AS up, length(p_type) AS n, substr(p_brand, 2, 3) AS sub, p_brand || '-' || p_type AS cat, trim(replace(p_name, 'a', ' ')) AS rep, lpad(p_size::VARCHAR, 4, '0') AS pad FROM part")
def fn_string(spark, sf):
    return table(spark, sf, "part").select("p_partkey", F.upper("p_name").alias("up"), F.length("p_type").cast("long").alias("n"), F.substring("p_brand", 2, 3).alias("sub"), F.concat_ws("-", "p_brand", "p_type").alias("cat"), F.trim(F.replace("p_name", F.lit("a"), F.lit(" "))).alias("rep"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("pad"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, quarter(o_orderdate) AS q, strftime(o_orderdate + INTERVAL 40 DAY, '%Y-%m-%d') AS due, date_diff('day', TIMESTAMP '1995-01-01', o_orderdate) AS days FROM orders")
def fn_date(spark, sf):
    d = F.col("o_orderdate")
    return table(spark, sf, "orders").select("o_orderkey", F.year(d).cast("long").alias("y"), F.month(d).cast("long").alias("m"), F.quarter(d).cast("long").alias("q"), F.date_format(d + F.make_dt_interval(F.lit(40)), "yyyy-MM-dd").alias("due"), F.datediff(d, F.lit("1995-01-01").cast("date")).cast("long").alias("days"))


@query("SELECT l_orderkey, l_linenumber, round(sqrt(l_quantity), 6) AS s, round(ln(l_extendedprice + 1), 6) AS l, round(pow(l_discount, 2), 8) AS p, floor(l_quantity / 7)::BIGINT AS f, abs(l_quantity - 25) AS a, sign(l_tax - 0.04)::BIGINT AS g FROM lineitem")
def fn_math(spark, sf):
    return table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.sqrt("l_quantity"), 6).alias("s"), F.round(F.ln(F.col("l_extendedprice") + 1), 6).alias("l"), F.round(F.pow("l_discount", F.lit(2)), 8).alias("p"), F.floor(F.col("l_quantity") / 7).alias("f"), F.abs(F.col("l_quantity") - 25).alias("a"), F.signum(F.col("l_tax") - 0.04).cast("long").alias("g"))


@query("SELECT vec_id, round(list_sum(v), 5) AS total, len(list_filter(v, lambda x: x > 0)) AS positive, round(v[1], 6) AS head, round(list_max(v), 6) AS top FROM (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings)")
def fn_array(spark, sf):
    e = table(spark, sf, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("v"))
    return e.select("vec_id", F.round(F.aggregate("v", F.lit(0.0), lambda a, x: a + x), 5).alias("total"), F.size(F.filter("v", lambda x: x > 0)).cast("long").alias("positive"), F.round(F.element_at("v", 1), 6).alias("head"), F.round(F.array_max("v"), 6).alias("top"))


@query("SELECT event_id, (props->>'$.k')::BIGINT AS k FROM events")
def fn_json(spark, sf):
    return table(spark, sf, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("SELECT event_id, ((props->>'$.k')::BIGINT + 1) AS next FROM events")
def fn_map(spark, sf):
    m = F.from_json("props", "map<string,long>")
    return table(spark, sf, "events").select("event_id", F.element_at(F.transform_values(m, lambda k, v: v + 1), "k").alias("next"))


@query("SELECT doc_id, coalesce(nullif(quality, 0), -1) AS q, CASE WHEN toxic = 1 THEN 'toxic' WHEN quality = 1 THEN 'good' ELSE 'plain' END AS kind FROM labels")
def fn_null(spark, sf):
    return table(spark, sf, "labels").select("doc_id", F.coalesce(F.nullif("quality", F.lit(0)), F.lit(-1)).alias("q"), F.when(F.col("toxic") == 1, "toxic").when(F.col("quality") == 1, "good").otherwise("plain").alias("kind"))


@query("SELECT event_id AS id, round(cast('0x' || substr(md5(event_id || ':' || user_id), 1, 8) AS BIGINT) / 4294967296.0::DOUBLE, 12) AS u FROM events")
def fn_hash_uniform(spark, sf):
    key = F.concat(F.col("event_id").cast("string"), F.lit(":"), F.col("user_id").cast("string"))
    return table(spark, sf, "events").select(F.col("event_id").alias("id"), F.round(workloads.uniform(key), 12).alias("u"))


@query("SELECT l_returnflag, sum(l_extendedprice::DECIMAL(18, 2))::DECIMAL(28, 2)::VARCHAR AS total FROM lineitem GROUP BY 1")
def fn_decimal(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).cast("decimal(28,2)").cast("string").alias("total"))


# ---- functions of the methods for SQL


@query(unit_sql() + " SELECT id AS series_id, p AS pos, round(z, 6) + 0.0 AS z FROM z")
def udf_unit_window(spark, sf):
    udfs.register(spark)
    from ..operators import series

    series.latest_windows(workloads.user_day(spark, sf), H).createOrReplaceTempView("windows_view")
    return spark.sql("SELECT series_id, CAST(pos + 1 AS BIGINT) AS pos, round(x, 6) + 0D AS z FROM (SELECT series_id, posexplode(unit_window(w)) AS (pos, x) FROM windows_view)")


@query(unit_sql() + " SELECT id AS series_id, p AS pos, floor(z / 0.31622776601683805)::BIGINT AS cell FROM z")
def udf_cell_vector(spark, sf):
    udfs.register(spark)
    workloads.latest_unit(workloads.user_day(spark, sf), H).createOrReplaceTempView("unit_view")
    return spark.sql("SELECT series_id, CAST(pos + 1 AS BIGINT) AS pos, CAST(c AS BIGINT) AS cell FROM (SELECT series_id, posexplode(cell_vector(z, 0.31622776601683805D)) AS (pos, c) FROM unit_view)")


@query(pairs_sql())
def udf_pearson(spark, sf):
    """The correlation as a function on two windows; pairs of one sign in their first entry or not, so by the plain join."""
    udfs.register(spark)
    from ..operators import series

    series.stats(series.latest_windows(workloads.user_day(spark, sf), H)).where("std > 1e-9").createOrReplaceTempView("varied_view")
    return ijr(spark.sql("SELECT * FROM (SELECT a.series_id AS i, b.series_id AS j, pearson_of(a.w, b.w) AS rho FROM varied_view a JOIN varied_view b ON a.tick = b.tick AND a.series_id < b.series_id) WHERE rho >= 0.95"))


@query(unit_sql() + f", {ORTHANT} SELECT id AS series_id, own AS orthant FROM o")
def udf_orthant_mask(spark, sf):
    udfs.register(spark)
    workloads.latest_unit(workloads.user_day(spark, sf), H).createOrReplaceTempView("unit_view")
    return spark.sql(f"SELECT series_id, orthant_mask(z, {DIMS}) AS orthant FROM unit_view")


@query("SELECT 0::BIGINT AS violations, true AS tight")
def udf_bounds(spark, sf):
    """Bounds of every pair of windows of two tasks from their fits on their tasks' first windows, as a function: none is off, and those of two first windows are the distance."""
    udfs.register(spark)
    from ..operators import grouping, series

    assigned = grouping.assign_tasks(workloads.latest_unit(workloads.user_day(spark, sf), H), 2)
    pivots = assigned.groupBy("task").agg(F.min_by("z", "series_id").alias("pivot"))
    fitted = assigned.join(F.broadcast(pivots), "task").withColumn("slope", F.aggregate(F.zip_with("z", "pivot", lambda x, y: x * y), F.lit(0.0), lambda s, v: s + v))
    fitted.withColumn("resid", F.sqrt(F.greatest(F.lit(0.0), 1 - F.col("slope") * F.col("slope")))).createOrReplaceTempView("fitted_view")
    met = spark.sql("SELECT a.z AS x, b.z AS y, a.pivot = a.z AND b.pivot = b.z AS firsts, distance_bounds(a.slope, a.resid, b.slope, b.resid, aggregate(zip_with(a.pivot, b.pivot, (p, q) -> p * q), 0D, (s, v) -> s + v)) AS bounds FROM fitted_view a JOIN fitted_view b ON a.task = 0 AND b.task = 1")
    d = F.sqrt(F.aggregate(F.zip_with("x", "y", lambda p, q: (p - q) * (p - q)), F.lit(0.0), lambda s, v: s + v))
    off = (F.col("bounds.lo") > d + 1e-7) | (F.col("bounds.hi") < d - 1e-7)
    return met.agg(F.coalesce(F.sum(off.cast("long")), F.lit(0)).alias("violations"), F.bool_and(~F.col("firsts") | (F.col("bounds.hi") - F.col("bounds.lo") < 1e-6)).alias("tight"))


@query(unit_sql() + f" SELECT x.id AS series_id, (floor(x.z / {DELTA!r}) + a.x)::INT AS a, (floor(y.z / {DELTA!r}) + b.x)::INT AS b FROM z x JOIN z y ON x.id = y.id AND x.p = 1 AND y.p = 2, range(-1, 2) a(x), range(-1, 2) b(x)")
def udtf_neighbour_cells(spark, sf):
    """Cells around the first two entries of each window."""
    udfs.register(spark)
    unit7(spark, sf).select("series_id", F.slice(geometry.cell("z", DELTA), 1, 2).alias("near")).createOrReplaceTempView("cells_view")
    return spark.sql("SELECT series_id, n.cell[0] AS a, n.cell[1] AS b FROM cells_view, LATERAL neighbour_cells(near) n")


@query(f"{unit_sql()}, {ORTHANT} SELECT id AS series_id, x::INT AS orthant FROM o, range({1 << DIMS}) q(x) WHERE (xor(x::INT, own) & ~mask & {(1 << DIMS) - 1}) = 0")
def udtf_orthant_replicas(spark, sf):
    """Orthants of each window as a pivot of its own."""
    udfs.register(spark)
    placed(spark, sf).select("series_id", "own", "mask").createOrReplaceTempView("placed_view")
    return spark.sql(f"SELECT series_id, r.orthant FROM placed_view, LATERAL orthant_replicas(own, mask, {DIMS}) r")


@query(unit_sql().replace("QUALIFY p", "QUALIFY p") + " SELECT a.id AS i, b.id AS j, round(corr(a.v, b.v), 6) + 0.0 AS rho FROM w a JOIN w b ON a.p = b.p AND a.id < b.id WHERE a.id IN (SELECT id FROM z) AND b.id IN (SELECT id FROM z) GROUP BY a.id, b.id")
def udaf_rolling_corr(spark, sf):
    udfs.register(spark)
    from ..operators import series

    w = series.stats(series.latest_windows(workloads.user_day(spark, sf), H)).where("std > 1e-12").select("series_id", F.posexplode("w").alias("p", "v"))
    a, b = w.select(F.col("series_id").alias("i"), "p", F.col("v").alias("x")), w.select(F.col("series_id").alias("j"), "p", F.col("v").alias("y"))
    return ijr(a.join(b, "p").where("i < j").groupBy("i", "j").agg(F.call_udf("rolling_corr", "x", "y").alias("rho")))


@query()
def udtf_greedy_groups(spark, sf):
    """The groups of each task, by the table function."""
    udfs.register(spark)
    from ..operators import grouping, measures

    grouping.assign_tasks(workloads.latest_unit(workloads.user_day(spark, sf), H), 4).select("task", "series_id", "z").createOrReplaceTempView("assigned_view")
    return spark.sql(f"SELECT task, pivot, member FROM greedy_groups(TABLE(SELECT task, series_id, z FROM assigned_view) PARTITION BY (task), {measures.delta(0.95)!r}D)")


LETTERS = ", ".join(f"(length(t) - length(replace(t, '{c}', '')))::DOUBLE" for c in "abcdefghijklmnopqrstuvwxyz")


@query(f"WITH d AS (SELECT doc_id AS id, lower(coalesce(text, '')) AS t FROM documents), e AS (SELECT id, [{LETTERS}] AS v FROM d), n AS (SELECT id, list_transform(v, lambda x: x / sqrt(list_dot_product(v, v))) AS z FROM e WHERE list_dot_product(v, v) > 0) SELECT a.id AS i, b.id AS j, round(list_dot_product(a.z, b.z), 6) AS sim FROM n a JOIN n b ON a.id < b.id WHERE list_dot_product(a.z, b.z) >= 0.9995")
def letter_pairs(spark, sf):
    """Documents as vectors of letter counts: pairs at a cosine of 0.9995 or more, by the main method on rotated vectors."""
    from ..operators import series
    from .engine import threshold_pairs

    unit = series.unit(workloads.letter_windows(spark, sf), "cosine")
    return threshold_pairs(unit, 0.9995, 26, transform="random_rotation", parallelism=16).select("i", "j", r("rho").alias("sim"))
