"""Relational operators that users of the joins need around them, each with its SQL twin."""
from __future__ import annotations

import functools
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import udx
from ..sources import tables
from ..sources.tables import load
from . import ingest
from .workloads import BOXES, VECTORS, _cell_boxes

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


class T:
    """The tables of a folder by attribute."""

    def __init__(self, spark, sf):
        self._at = spark, sf

    def __getattr__(self, name):
        return load(*self._at, name)


def add(name: str, sql: str | None = None, spark: str | None = None):
    """Register a DataFrame form; with `spark` that SQL text runs on views instead of it."""
    def put(f):
        @functools.wraps(f)
        def run(session, sf):
            return f(T(session, sf), session, sf)
        QUERIES[name] = run
        if sql:
            SQL[name] = sql
        return f
    return put


def both(name: str, sql: str, *views: str, spark: str | None = None) -> None:
    """One SQL text for both engines over temporary views."""
    def run(session, sf):
        for v in views:
            load(session, sf, v).createOrReplaceTempView(v)
        return session.sql(spark or sql)
    QUERIES[name], SQL[name] = run, sql


c, lit = F.col, F.lit
count = lambda: F.count(F.lit(1))
r2 = lambda e, n=2: F.round(e, n)


# ---- projection, predicates -----------------------------------------------------------------------------------------
add("scan_project", "SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice > 400000")(lambda t, *_: t.orders.where(c("o_totalprice") > 400000).select("o_orderkey", "o_totalprice"))
add("proj_filter", "SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS net, CASE WHEN l_quantity > 25 THEN 'big' ELSE 'small' END AS size FROM lineitem WHERE l_quantity BETWEEN 10 AND 40 AND l_returnflag IN ('A', 'R')")(
    lambda t, *_: t.lineitem.where(c("l_quantity").between(10, 40) & c("l_returnflag").isin("A", "R")).select("l_orderkey", "l_linenumber", r2(c("l_extendedprice") * (1 - c("l_discount")), 4).alias("net"), F.when(c("l_quantity") > 25, "big").otherwise("small").alias("size")))
add("pred_null_safe", "SELECT count(*) FILTER (nullif(l_returnflag, 'A') IS NOT DISTINCT FROM NULL) AS nulls, count(*) FILTER (nullif(l_returnflag, 'A') IS NOT DISTINCT FROM 'R') AS rs FROM lineitem")(
    lambda t, *_: t.lineitem.select(F.nullif("l_returnflag", lit("A")).alias("f")).agg(F.count_if(c("f").eqNullSafe(lit(None))).alias("nulls"), F.count_if(c("f").eqNullSafe(lit("R"))).alias("rs")))
add("pred_like", "SELECT c_custkey FROM customer WHERE c_name LIKE '%7' AND regexp_matches(c_mktsegment, '^[A-M]')")(lambda t, *_: t.customer.where(c("c_name").like("%7") & c("c_mktsegment").rlike("^[A-M]")).select("c_custkey"))

# ---- joins --------------------------------------------------------------------------------------------------------
_ORDERS_OF = "SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY ALL"
for _name, _hint in (("join_inner", None), ("join_broadcast", "broadcast"), ("join_merge", "merge"), ("join_shuffle_hash", "shuffle_hash")):
    def _orders_of(t, *_, hint=_hint):
        customers = t.customer.hint(hint) if hint else t.customer
        return t.orders.join(customers, c("c_custkey") == c("o_custkey")).groupBy("c_mktsegment").agg(count().alias("n"), r2(F.sum("o_totalprice")).alias("total"))
    add(_name, _ORDERS_OF)(_orders_of)
add("join_left", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey AND o_totalprice > 450000 GROUP BY ALL")(
    lambda t, *_: t.customer.join(t.orders.where("o_totalprice > 450000"), c("c_custkey") == c("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n")))
add("join_full", "SELECT n_nationkey, s_nationkey, count(*) AS n FROM (SELECT * FROM nation WHERE n_nationkey < 15) FULL JOIN (SELECT * FROM supplier WHERE s_nationkey > 8) ON n_nationkey = s_nationkey GROUP BY ALL")(
    lambda t, *_: t.nation.where("n_nationkey < 15").join(t.supplier.where("s_nationkey > 8"), c("n_nationkey") == c("s_nationkey"), "full").groupBy("n_nationkey", "s_nationkey").agg(count().alias("n")))
add("join_semi", "SELECT c_custkey FROM customer SEMI JOIN (SELECT * FROM orders WHERE o_totalprice > 480000) ON c_custkey = o_custkey")(lambda t, *_: t.customer.join(t.orders.where("o_totalprice > 480000"), c("c_custkey") == c("o_custkey"), "left_semi").select("c_custkey"))
add("join_anti", "SELECT c_custkey FROM customer ANTI JOIN (SELECT * FROM orders WHERE o_totalprice > 200000) ON c_custkey = o_custkey")(lambda t, *_: t.customer.join(t.orders.where("o_totalprice > 200000"), c("c_custkey") == c("o_custkey"), "left_anti").select("c_custkey"))
add("join_cross", "SELECT r_name, n_name FROM region CROSS JOIN nation")(lambda t, *_: t.region.crossJoin(t.nation).select("r_name", "n_name"))
add("join_theta", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_acctbal < b.s_acctbal AND a.s_nationkey > b.s_nationkey")(
    lambda t, *_: t.supplier.select(c("s_suppkey").alias("a"), c("s_acctbal").alias("x"), c("s_nationkey").alias("n")).join(t.supplier.select(c("s_suppkey").alias("b"), c("s_acctbal").alias("y"), c("s_nationkey").alias("m")), (c("x") < c("y")) & (c("n") > c("m"))).select("a", "b"))


@add("join_range_bucketed", "SELECT a.s_suppkey AS a, b.c_custkey AS b FROM supplier a JOIN customer b ON abs(a.s_acctbal - b.c_acctbal) <= 5")
def _range(t, *_):
    """|a - b| <= 5 as an equi-join on buckets of that width, probing three."""
    s = t.supplier.select(c("s_suppkey").alias("a"), c("s_acctbal").alias("x"), F.explode(F.transform(F.array(lit(-1), lit(0), lit(1)), lambda d: F.floor(c("s_acctbal") / 5) + d)).alias("k"))
    k = t.customer.select(c("c_custkey").alias("b"), c("c_acctbal").alias("y"), F.floor(c("c_acctbal") / 5).alias("k"))
    return s.join(k, "k").where(F.abs(c("x") - c("y")) <= 5).select("a", "b")


@add("join_interval", BOXES + " SELECT a.cell AS a, b.cell AS b FROM box a JOIN box b ON a.cell < b.cell AND a.xmin <= b.xmax AND b.xmin <= a.xmax")
def _interval(t, spark, sf):
    """Overlapping x-intervals through buckets; a pair counts in the bucket where its overlap begins."""
    b = _cell_boxes(ingest.vectors(spark, sf)).withColumn("k", F.explode(F.sequence(F.floor(c("xmin") / 1000), F.floor(c("xmax") / 1000))))
    p = b.select("k", *[c(x).alias(f"a_{x}") for x in ("cell", "xmin", "xmax")]).join(b.select("k", *[c(x).alias(f"b_{x}") for x in ("cell", "xmin", "xmax")]), "k")
    p = p.where((c("a_cell") < c("b_cell")) & (c("a_xmin") <= c("b_xmax")) & (c("b_xmin") <= c("a_xmax")) & (F.floor(F.greatest("a_xmin", "b_xmin") / 1000) == c("k")))
    return p.select(c("a_cell").alias("a"), c("b_cell").alias("b"))


@add("join_asof", "WITH d AS (SELECT DISTINCT user_id, date_trunc('day', ts) AS day FROM events) SELECT d.user_id, CAST(d.day AS DATE) AS day, e.event_id FROM d ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events GROUP BY ALL) e ON d.user_id = e.user_id AND d.day >= e.ts")
def _asof(t, *_):
    """For each day the user's last event before it: one sort of both sides by user and time."""
    days = t.events.select("user_id", F.date_trunc("day", "ts").cast("timestamp_ntz").alias("ts")).distinct().withColumn("event_id", lit(None).cast("long")).withColumn("is_day", lit(1))
    w = Window.partitionBy("user_id").orderBy("ts", "is_day", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    both_ = days.unionByName(t.events.select("user_id", "ts", "event_id", lit(0).alias("is_day")))
    return both_.withColumn("last", F.last("event_id", True).over(w)).where("is_day = 1").select("user_id", c("ts").cast("date").alias("day"), c("last").alias("event_id"))


@add("knn_hybrid", f"WITH {VECTORS}, n AS (SELECT r.id AS r_id, s.id AS s_id, sqrt(pow(r.x - s.x, 2) + pow(r.y - s.y, 2)) AS d FROM obj r JOIN obj s ON r.id <> s.id WHERE r.id % 100 = 0 AND list_distance(r.series, s.series) <= 10.5), k AS (SELECT *, row_number() OVER (PARTITION BY r_id ORDER BY d, s_id) AS rank FROM n) SELECT r_id, s_id, round(d, 4) AS d_sp, CAST(rank AS INTEGER) AS rank FROM k WHERE rank <= 3")
def _knn(t, spark, sf):
    """The 3 nearest in space among similar series: rings of doubling radius until every query has its 3."""
    from ..functions import kernels
    from ..operators import tiered
    from ..operators.grid import UniformGrid

    o = tables.written(ingest.vectors(spark, sf), "vectors")
    left, radius, found = o.where("id % 100 = 0"), 2000.0, None
    while True:
        near = tiered.join_replicated(left, o, radius, 10.5, UniformGrid.over(0, 0, ingest.EXTENT, ingest.EXTENT, max(1, int(ingest.EXTENT // radius))), self_mode="ordered")
        w = Window.partitionBy("r_id").orderBy("d_sp", "s_id")
        ranked = tables.written(near.withColumn("rank", F.row_number().over(w)).where("rank <= 3"), "ring")
        last = radius > 2 * ingest.EXTENT
        done = ranked if last else ranked.join(ranked.groupBy("r_id").count().where("count = 3").select("r_id"), "r_id", "left_semi")
        found = done if found is None else found.unionByName(done)
        left = left.join(done.select(c("r_id").alias("id")).distinct(), "id", "left_anti")
        if last or left.isEmpty():
            return found.select("r_id", "s_id", F.round("d_sp", 4).alias("d_sp"), "rank")
        left, radius = tables.written(left, "left"), radius * 2


# ---- aggregation ------------------------------------------------------------------------------------------------------
add("agg_basic", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS q, round(avg(l_extendedprice), 4) AS p, min(l_discount) AS lo, max(l_tax) AS hi, round(stddev_pop(l_quantity), 6) AS sd FROM lineitem GROUP BY ALL")(
    lambda t, *_: t.lineitem.groupBy("l_returnflag", "l_linestatus").agg(count().alias("n"), r2(F.sum("l_quantity")).alias("q"), r2(F.avg("l_extendedprice"), 4).alias("p"), F.min("l_discount").alias("lo"), F.max("l_tax").alias("hi"), r2(F.stddev_pop("l_quantity"), 6).alias("sd")))
both("agg_filter", "SELECT o_orderstatus, count(*) FILTER (WHERE o_totalprice > 250000) AS big, round(avg(o_totalprice) FILTER (WHERE o_orderpriority = '1-URGENT'), 4) AS urgent FROM orders GROUP BY o_orderstatus", "orders")
add("agg_corr", "SELECT l_returnflag, round(corr(l_quantity, l_extendedprice), 6) AS r FROM lineitem GROUP BY ALL")(lambda t, *_: t.lineitem.groupBy("l_returnflag").agg(r2(F.corr("l_quantity", "l_extendedprice"), 6).alias("r")))
add("agg_count_distinct", "SELECT l_returnflag, count(DISTINCT l_suppkey) AS s, count(DISTINCT l_partkey) AS p FROM lineitem GROUP BY ALL")(lambda t, *_: t.lineitem.groupBy("l_returnflag").agg(F.count_distinct("l_suppkey").alias("s"), F.count_distinct("l_partkey").alias("p")))
add("agg_approx_distinct")(lambda t, *_: t.lineitem.groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey").alias("p")))
add("agg_kll")(lambda t, *_: t.orders.groupBy("o_orderstatus").agg(F.expr("kll_sketch_get_quantile_double(kll_sketch_agg_double(o_totalprice), 0.5D)").alias("median")))
add("agg_percentile", "SELECT o_orderstatus, round(quantile_cont(o_totalprice, 0.5), 4) AS median, round(quantile_cont(o_totalprice, 0.9), 4) AS p90 FROM orders GROUP BY ALL")(
    lambda t, *_: t.orders.groupBy("o_orderstatus").agg(r2(F.percentile("o_totalprice", lit(0.5)), 4).alias("median"), r2(F.percentile("o_totalprice", lit(0.9)), 4).alias("p90")))
add("agg_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")(lambda t, *_: t.lineitem.cube("l_returnflag", "l_linestatus").agg(count().alias("n")))
add("agg_rollup", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")(lambda t, *_: t.lineitem.rollup("l_returnflag", "l_linestatus").agg(count().alias("n")))
both("agg_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())", "orders")
add("agg_pivot", "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events WHERE event_type IN ('click', 'view') GROUP BY ALL")(
    lambda t, *_: t.events.where(c("event_type").isin("click", "view")).groupBy("user_id").pivot("event_type", ["click", "view"]).agg(count()).na.fill(0))
add("unpivot", "SELECT s_suppkey, name, v FROM (UNPIVOT (SELECT s_suppkey, s_acctbal, CAST(s_nationkey AS DOUBLE) AS s_nation FROM supplier) ON s_acctbal, s_nation INTO NAME name VALUE v)")(
    lambda t, *_: t.supplier.select("s_suppkey", "s_acctbal", c("s_nationkey").cast("double").alias("s_nation")).unpivot("s_suppkey", ["s_acctbal", "s_nation"], "name", "v"))

# ---- windows ----------------------------------------------------------------------------------------------------------
_W = lambda: Window.partitionBy("s_nationkey").orderBy("s_acctbal", "s_suppkey")
_O = "(PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey)"
add("win_rank", f"SELECT s_suppkey, CAST(row_number() OVER {_O} AS INTEGER) AS rn, CAST(rank() OVER {_O} AS INTEGER) AS rk, CAST(dense_rank() OVER {_O} AS INTEGER) AS dr, round(percent_rank() OVER {_O}, 6) AS pr, round(cume_dist() OVER {_O}, 6) AS cd FROM supplier")(
    lambda t, *_: t.supplier.select("s_suppkey", F.row_number().over(_W()).alias("rn"), F.rank().over(_W()).alias("rk"), F.dense_rank().over(_W()).alias("dr"), r2(F.percent_rank().over(_W()), 6).alias("pr"), r2(F.cume_dist().over(_W()), 6).alias("cd")))
add("win_ntile", f"SELECT s_suppkey, CAST(ntile(3) OVER {_O} AS INTEGER) AS t FROM supplier")(lambda t, *_: t.supplier.select("s_suppkey", F.ntile(3).over(_W()).alias("t")))
add("win_lag", f"SELECT s_suppkey, lag(s_suppkey) OVER {_O} AS before, lead(s_suppkey, 2) OVER {_O} AS after, first(s_suppkey) OVER {_O} AS least FROM supplier")(
    lambda t, *_: t.supplier.select("s_suppkey", F.lag("s_suppkey").over(_W()).alias("before"), F.lead("s_suppkey", 2).over(_W()).alias("after"), F.first("s_suppkey").over(_W()).alias("least")))
add("win_moving_avg", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 6) AS m FROM events")(
    lambda t, *_: t.events.select("event_id", r2(F.avg("value").over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-4, 0)), 6).alias("m")))
add("win_range", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY epoch(o_orderdate) RANGE BETWEEN 2592000 PRECEDING AND CURRENT ROW) AS n FROM orders")(
    lambda t, *_: t.orders.select("o_orderkey", F.count(lit(1)).over(Window.partitionBy("o_custkey").orderBy(c("o_orderdate").cast("timestamp").cast("long")).rangeBetween(-2592000, 0)).alias("n")))

# ---- order, sets --------------------------------------------------------------------------------------------------------
add("sort_multi", "SELECT n_name, n_regionkey FROM nation ORDER BY n_regionkey DESC, n_name")(lambda t, *_: t.nation.select("n_name", "n_regionkey").orderBy(c("n_regionkey").desc(), "n_name"))
add("topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")(lambda t, *_: t.orders.select("o_orderkey", "o_totalprice").orderBy(c("o_totalprice").desc(), "o_orderkey").limit(20))
add("topk_per_group", "SELECT o_orderpriority, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) <= 3")(
    lambda t, *_: t.orders.withColumn("k", F.row_number().over(Window.partitionBy("o_orderpriority").orderBy(c("o_totalprice").desc(), "o_orderkey"))).where("k <= 3").select("o_orderpriority", "o_orderkey"))
both("union_all", "SELECT s_nationkey AS k FROM supplier UNION ALL SELECT c_nationkey AS k FROM customer", "supplier", "customer")
both("union_distinct", "SELECT s_nationkey AS k FROM supplier UNION SELECT c_nationkey AS k FROM customer", "supplier", "customer")
both("intersect", "SELECT s_nationkey AS k FROM supplier INTERSECT SELECT c_nationkey AS k FROM customer WHERE c_nationkey > 5", "supplier", "customer")
both("except_all", "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey AS k FROM supplier", "supplier", "customer")
add("hash_sample", "SELECT event_id FROM events WHERE (7919 * event_id + 12345) % 1000003 % 10 = 0")(lambda t, *_: t.events.where((7919 * c("event_id") + 12345) % 1000003 % 10 == 0).select("event_id"))

# ---- functions ----------------------------------------------------------------------------------------------------------
both("str_funcs", "SELECT c_custkey, lower(c_mktsegment) AS low, substring(c_name, 1, 4) AS head, concat_ws('-', c_mktsegment, c_name) AS cat, lpad(CAST(c_custkey AS VARCHAR(20)), 8, '0') AS pad, length(c_name) AS n, regexp_extract(c_name, '([0-9]+)', 1) AS digits FROM customer", "customer",
     spark="SELECT c_custkey, lower(c_mktsegment) AS low, substring(c_name, 1, 4) AS head, concat_ws('-', c_mktsegment, c_name) AS cat, lpad(CAST(c_custkey AS STRING), 8, '0') AS pad, CAST(length(c_name) AS BIGINT) AS n, regexp_extract(c_name, '([0-9]+)', 1) AS digits FROM customer")
add("date_funcs", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS m, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(isodow(o_orderdate) - 1 AS INTEGER) AS wd, CAST(datediff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days, CAST(o_orderdate + INTERVAL 2 MONTH AS DATE) AS later FROM orders")(
    lambda t, *_: t.orders.select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("date").alias("m"), F.year("o_orderdate").alias("y"), F.weekday("o_orderdate").alias("wd"), F.datediff("o_orderdate", lit("1995-01-01")).alias("days"), F.add_months("o_orderdate", 2).alias("later")))
add("math_funcs", "SELECT s_suppkey, CAST(floor(s_acctbal) AS BIGINT) AS f, round(sqrt(abs(s_acctbal)), 6) AS q, greatest(s_acctbal, 0.0) AS g, ((s_suppkey - 7) % 5 + 5) % 5 AS m, round(ln(abs(s_acctbal) + 1), 6) AS l FROM supplier")(
    lambda t, *_: t.supplier.select("s_suppkey", F.floor("s_acctbal").alias("f"), r2(F.sqrt(F.abs("s_acctbal")), 6).alias("q"), F.greatest("s_acctbal", lit(0.0)).alias("g"), F.pmod(c("s_suppkey") - 7, lit(5)).cast("long").alias("m"), r2(F.ln(F.abs("s_acctbal") + 1), 6).alias("l")))
add("array_funcs", "SELECT vec_id, round(list_sum(list_transform(embedding[1:8], lambda v: CAST(v AS DOUBLE) * 2)), 5) AS twice, CAST(len(list_filter(embedding, lambda v: v > 0)) AS INTEGER) AS positive, round(CAST(list_max(embedding) AS DOUBLE), 6) AS top FROM embeddings")(
    lambda t, *_: t.embeddings.select("vec_id", r2(F.aggregate(F.transform(F.slice("embedding", 1, 8), lambda v: v.cast("double") * 2), lit(0.0), lambda a, v: a + v), 5).alias("twice"), F.size(F.filter("embedding", lambda v: v > 0)).alias("positive"), r2(F.array_max("embedding").cast("double"), 6).alias("top")))
add("map_funcs", "SELECT user_id, count(DISTINCT event_type) AS kinds, count(*) FILTER (event_type = 'click') AS clicks FROM events GROUP BY ALL")(
    lambda t, *_: t.events.groupBy("user_id", "event_type").agg(count().alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.size(F.map_keys("m")).cast("long").alias("kinds"), F.coalesce(F.try_element_at("m", lit("click")), lit(0)).cast("long").alias("clicks")))
add("json_funcs", "SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events WHERE CAST(json_extract(props, '$.k') AS INTEGER) > 50")(
    lambda t, *_: t.events.select("event_id", F.from_json("props", "k int")["k"].alias("k")).where("k > 50"))
add("struct_funcs", "SELECT n_nationkey, n_name AS name, n_regionkey + 1 AS next FROM nation")(
    lambda t, *_: t.nation.select("n_nationkey", F.struct(c("n_name").alias("name"), c("n_regionkey").alias("next")).alias("s")).withColumn("s", c("s").withField("next", c("s.next") + 1)).select("n_nationkey", "s.*"))
add("decimal_sum", "SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS VARCHAR) AS total FROM lineitem GROUP BY ALL")(lambda t, *_: t.lineitem.groupBy("l_returnflag").agg(F.sum(c("l_extendedprice").cast("decimal(18,2)")).cast("string").alias("total")))
both("subq_exists", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > (SELECT 1.9 * avg(o_totalprice) FROM orders))", "customer", "orders")
both("cte", "WITH spend AS (SELECT o_custkey, sum(o_totalprice) AS t FROM orders GROUP BY o_custkey), top AS (SELECT max(t) AS m FROM spend) SELECT o_custkey FROM spend, top WHERE t > 0.5 * m", "orders")

# ---- sources and reshaping ----------------------------------------------------------------------------------------------


def _roundtrip(fmt: str):
    def run(t, spark, sf):
        rows = t.customer.select(F.concat_ws("|", *t.customer.columns).alias("value")) if fmt == "text" else t.customer
        path = f"{tables.shared_dir(spark)}/{fmt}-{uuid.uuid4().hex}"
        tables.write_any(rows, fmt, path)
        back = tables.read_any(spark, fmt, path, rows.schema)
        return back.select(F.split("value", "\\|")[0].cast("long").alias("c_custkey")) if fmt == "text" else back.select("c_custkey", "c_acctbal", "c_mktsegment")
    add(f"roundtrip_{fmt}", "SELECT c_custkey FROM customer" if fmt == "text" else "SELECT c_custkey, c_acctbal, c_mktsegment FROM customer")(run)


for _fmt in ("csv", "json", "orc", "text"):
    _roundtrip(_fmt)

_LONG = f"WITH {VECTORS} SELECT id, CAST(unnest(range(64)) AS INTEGER) AS pos, round(unnest(series), 6) + 0.0 AS v FROM obj"
add("series_to_long", _LONG)(lambda t, spark, sf: ingest.vectors(spark, sf).select("id", F.posexplode("series").alias("pos", "v")).withColumn("v", r2(c("v"), 6) + 0.0))
add("series_from_long", f"WITH {ingest.sql_monthly('orders', 'o_custkey', 'o_orderdate', 'o_totalprice', 'customer', 'obj')} SELECT k, CAST(slot AS INTEGER) AS pos, round(v, 2) AS v FROM obj_d")(
    lambda t, *_: ingest.to_series(ingest.monthly_profile(t.orders, "o_custkey", "o_orderdate", "o_totalprice"), "o_custkey", "slot", "v", 84, "zero").select(c("o_custkey").alias("k"), F.posexplode("series").alias("pos", "v")).withColumn("v", r2(c("v"))))
add("profile_week", "SELECT user_id, CAST((isodow(ts) - 1) * 24 + hour(ts) AS INTEGER) AS slot, round(avg(value), 6) AS v FROM events GROUP BY ALL")(lambda t, *_: ingest.hour_of_week_profile(t.events).withColumn("v", r2(c("v"), 6)))
add("profile_day", "SELECT user_id, CAST(hour(ts) AS INTEGER) AS slot, round(avg(value), 6) AS v FROM events GROUP BY ALL")(lambda t, *_: ingest.hour_of_day_profile(t.events).withColumn("v", r2(c("v"), 6)))
add("profile_month", "SELECT l_suppkey, CAST((year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1 AS INTEGER) AS slot, round(sum(l_quantity), 2) AS v FROM lineitem GROUP BY ALL")(lambda t, *_: ingest.monthly_profile(t.lineitem, "l_suppkey", "l_shipdate", "l_quantity").withColumn("v", r2(c("v"))))

_DENSE = "WITH s AS (SELECT user_id, CAST(hour(ts) AS INTEGER) AS slot, avg(value) AS v FROM events GROUP BY ALL), d AS (SELECT u.user_id, g.slot, s.v FROM (SELECT DISTINCT user_id FROM events) u CROSS JOIN (SELECT CAST(range AS INTEGER) AS slot FROM range(24)) g LEFT JOIN s ON s.user_id = u.user_id AND s.slot = g.slot)"


def _dense(t) -> DataFrame:
    slots = t.events.select("user_id").distinct().select("user_id", F.explode(F.sequence(lit(0), lit(23))).alias("slot"))
    return slots.join(ingest.hour_of_day_profile(t.events), ["user_id", "slot"], "left")


add("gap_fill_mean", _DENSE + " SELECT user_id, slot, round(coalesce(v, avg(v) OVER (PARTITION BY user_id)), 6) AS v FROM d")(lambda t, *_: ingest.fill_gaps(_dense(t), "user_id", "slot", "v", "mean").withColumn("v", r2(c("v"), 6)))
add("gap_fill_last", _DENSE + " SELECT user_id, slot, round(last_value(v IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY slot), 6) AS v FROM d")(lambda t, *_: ingest.fill_gaps(_dense(t), "user_id", "slot", "v", "last").withColumn("v", r2(c("v"), 6)))
add("gap_fill_linear", _DENSE + """, e AS (SELECT *, last_value(v IGNORE NULLS) OVER b AS v0, last_value(CASE WHEN v IS NOT NULL THEN slot END IGNORE NULLS) OVER b AS x0,
  first_value(v IGNORE NULLS) OVER a AS v1, first_value(CASE WHEN v IS NOT NULL THEN slot END IGNORE NULLS) OVER a AS x1 FROM d
  WINDOW b AS (PARTITION BY user_id ORDER BY slot ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), a AS (PARTITION BY user_id ORDER BY slot ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))
SELECT user_id, slot, round(CASE WHEN v IS NOT NULL THEN v WHEN v0 IS NULL THEN v1 WHEN v1 IS NULL THEN v0 ELSE v0 + (v1 - v0) * (slot - x0) / (x1 - x0) END, 6) AS v FROM e""")(
    lambda t, *_: ingest.fill_gaps(_dense(t), "user_id", "slot", "v", "linear").withColumn("v", r2(c("v"), 6)))
add("replicate_series", f"WITH {ingest.sql_weekly(10)} SELECT CAST(id AS BIGINT) AS id, round(x, 4) AS x, round(y, 4) AS y, round(list_sum(list_transform(series[1:84], lambda v: abs(v))), 4) AS s FROM obj")(
    lambda t, spark, sf: ingest.weekly(spark, sf, 10).select("id", r2(c("x"), 4).alias("x"), r2(c("y"), 4).alias("y"), r2(F.aggregate(F.slice("series", 1, 84), lit(0.0), lambda a, v: a + F.abs(v)), 4).alias("s")))
add("mbr_as_json", BOXES + """ SELECT cell, 'POLYGON((' || xmin || ' ' || ymin || ', ' || xmax || ' ' || ymin || ', ' || xmax || ' ' || ymax || ', ' || xmin || ' ' || ymax || ', ' || xmin || ' ' || ymin || '))' AS wkt,
  '{"type":"Point","coordinates":[' || xmin || ',' || ymin || ']}' AS corner FROM box""")(lambda t, spark, sf: _cell_boxes(ingest.vectors(spark, sf)).select("cell", tables.mbr_as_wkt("xmin", "ymin", "xmax", "ymax").alias("wkt"), tables.point_as_geojson("xmin", "ymin").alias("corner")))

# ---- user-defined forms -------------------------------------------------------------------------------------------------
_NEXT = f"WITH {VECTORS} SELECT r.id AS r_id, round(list_distance(r.series, s.series), 4) AS d_ts FROM obj r JOIN obj s ON r.id + 1 = s.id"


@add("udf_series_distance", _NEXT)
def _udf(t, spark, sf):
    o = ingest.vectors(spark, sf)
    n = o.select(c("id").alias("r_id"), c("series").alias("a")).join(o.select((c("id") - 1).alias("r_id"), c("series").alias("b")), "r_id")
    return n.select("r_id", r2(udx.series_distance_udf("a", "b"), 4).alias("d_ts"))


@add("udaf_upper_envelope", f"WITH {VECTORS}, long AS (SELECT id, unnest(range(64)) AS i, unnest(series) AS v FROM obj) SELECT label, CAST(i AS INTEGER) AS pos, round(max(v), 6) AS hi FROM long JOIN embeddings ON id = vec_id GROUP BY ALL")
def _udaf(t, spark, sf):
    o = ingest.vectors(spark, sf).join(t.embeddings.select(c("vec_id").alias("id"), "label"), "id")
    return o.groupBy("label").agg(udx.upper_envelope_udaf("series").alias("hi")).select("label", F.posexplode("hi").alias("pos", "hi")).withColumn("hi", r2(c("hi"), 6))


@add("sql_hybrid_join", f"WITH {VECTORS},\n{ingest.sql_pairs(1000, 10, mode=None)}\nSELECT CAST(r_id AS BIGINT) AS r_id, CAST(s_id AS BIGINT) AS s_id, round(d_sp, 4) AS d_sp, round(d_ts, 4) AS d_ts FROM pairs")
def _sql_join(t, spark, sf):
    udx.register(spark)
    ingest.vectors(spark, sf).createOrReplaceTempView("geo_objects")
    return spark.sql(udx.hybrid_join_sql("geo_objects", "geo_objects", 1000.0, 10.0)).select("r_id", "s_id", r2(c("d_sp"), 4).alias("d_sp"), r2(c("d_ts"), 4).alias("d_ts"))


@add("sql_table_function_join", f"WITH {VECTORS},\n{ingest.sql_pairs(1000, 10, mode=None)}\nSELECT CAST(r_id AS BIGINT) AS r_id, CAST(s_id AS BIGINT) AS s_id, round(d_sp, 4) AS d_sp, round(d_ts, 4) AS d_ts FROM pairs")
def _table_function(t, spark, sf):
    """The join as a table function in SQL: a table of both sides' rows by block goes in, pairs come out."""
    from ..operators.grid import UniformGrid

    udx.register(spark)
    o = tables.written(ingest.vectors(spark, sf), "vectors")
    udx.block_view(spark, "geo_blocks", o, o, 1000.0, UniformGrid.over(0, 0, ingest.EXTENT, ingest.EXTENT, 8))
    found = spark.sql("SELECT * FROM hybrid_block_join(TABLE(geo_blocks) PARTITION BY (block), DOUBLE(1000), DOUBLE(10), 'envelope')")
    return found.select("r_id", "s_id", r2(c("d_sp"), 4).alias("d_sp"), r2(c("d_ts"), 4).alias("d_ts"))
