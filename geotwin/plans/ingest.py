"""From readings to objects: profiles, gaps, locations and replication. `sql_*` give the same inputs to DuckDB."""
from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.kernels import lists, matrix, np_z_normalize, z_normalize
from ..sources.tables import load, written

EXTENT = 16_000.0
#: Tags of the location hash by kind of key.
TAGS = {"embeddings": 1, "customer": 2, "supplier": 3, "part": 4, "user": 5}


def unit(s: str, c: str, i: str, k: int) -> str:
    """A fixed pseudo-random value in [0, 1) of whole numbers s, c, i and salt k, as text that Spark SQL and DuckDB both read."""
    p = "1000003"
    v0 = f"((7919 * ({s}) + 104729 * ({c}) + 611953 * ({i}) + 15485863 * {k}) % {p})"
    v1 = f"(({v0} * {v0} + 12345) % {p})"
    return f"(CAST(({v1} * {v1} + 7 * {v1} + {k}) % {p} AS DOUBLE) / CAST({p} AS DOUBLE))"


def np_unit(s: np.ndarray, c: np.ndarray, i: np.ndarray, k: int) -> np.ndarray:
    """`unit` of whole numbers in NumPy, remainders with the sign of the dividend as there."""
    p = 1000003
    v0 = np.fmod(7919 * s + 104729 * c + 611953 * i + 15485863 * k, p)
    v1 = np.fmod(v0 * v0 + 12345, p)
    return np.fmod(v1 * v1 + 7 * v1 + k, p) / p


def hash_location(df: DataFrame, key: str, tag: int) -> DataFrame:
    """x, y of a key in the extent, by the hash."""
    at = lambda k: F.expr(f"CAST({EXTENT} AS DOUBLE) * {unit(f'CAST({key} AS BIGINT)', f'CAST({tag} AS BIGINT)', 'CAST(0 AS BIGINT)', k)}")
    return df.withColumn("x", at(11)).withColumn("y", at(12))


def to_series(df: DataFrame, key: str, slot: str, value: str, n: int, fill: str = "mean") -> DataFrame:
    """Rows (key, slot, value), one for a slot, as (key, series of n values); absent slots get the key's mean of slots, or zero."""
    grouped = df.groupBy(key).agg(F.map_from_entries(F.collect_list(F.struct(F.col(slot).cast("int"), F.col(value).cast("double")))).alias("_m"), F.avg(value).alias("_mean"))
    other = F.col("_mean") if fill == "mean" else F.lit(0.0)
    series = F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda i: F.coalesce(F.try_element_at("_m", i), other))
    return grouped.select(key, series.alias("series"))


def fill_gaps(df: DataFrame, key: str, slot: str, value: str, method: str = "last") -> DataFrame:
    """Nulls of a dense (key, slot, value) table by the key's mean, zero, the last value before, or a straight line between neighbours."""
    from pyspark.sql import Window

    w = Window.partitionBy(key)
    if method == "mean":
        filled = F.coalesce(value, F.avg(value).over(w))
    elif method == "zero":
        filled = F.coalesce(value, F.lit(0.0))
    else:
        back, ahead = w.orderBy(slot).rowsBetween(Window.unboundedPreceding, 0), w.orderBy(slot).rowsBetween(0, Window.unboundedFollowing)
        before, after = F.last(value, True).over(back), F.first(value, True).over(ahead)
        if method == "last":
            filled = before
        else:
            at = F.when(F.col(value).isNotNull(), F.col(slot))
            x0, x1 = F.last(at, True).over(back), F.first(at, True).over(ahead)
            line = F.when(x1 == x0, before).otherwise(before + (after - before) * (F.col(slot) - x0) / (x1 - x0))
            filled = F.coalesce(line, before, after)
    return df.withColumn(value, filled)


def hour_of_week_profile(events: DataFrame) -> DataFrame:
    """(user_id, slot 0 to 167 from Monday 0 h, mean value)."""
    slot = F.weekday("ts") * 24 + F.hour("ts")
    return events.groupBy("user_id", slot.cast("int").alias("slot")).agg(F.avg("value").alias("v"))


def hour_of_day_profile(events: DataFrame) -> DataFrame:
    return events.groupBy("user_id", F.hour("ts").cast("int").alias("slot")).agg(F.avg("value").alias("v"))


def monthly_profile(df: DataFrame, key: str, date: str, value: str) -> DataFrame:
    """(key, months since January 1995, sum)."""
    return df.groupBy(key, ((F.year(date) - 1995) * 12 + F.month(date) - 1).cast("int").alias("slot")).agg(F.sum(value).alias("v"))


def replicate(profiles: DataFrame, copies: int, per_neighbourhood: bool = True, spread: float = 1600.0) -> DataFrame:
    """`copies` objects of each normalised weekly profile (user_id, series), with small fixed changes of pattern and location."""
    big = lambda name: f"CAST({name} AS BIGINT)"
    made = profiles.select("user_id", F.explode(F.sequence(F.lit(0), F.lit(copies - 1))).alias("c"), "series")

    def varied(user: pa.Array, c: pa.Array, series: pa.Array) -> pa.Array:
        if not len(user):
            return pa.array([], pa.list_(pa.float64()))
        v, own, copy = matrix(series), user.fill_null(0).to_numpy().astype(np.int64)[:, None], c.to_numpy().astype(np.int64)[:, None]
        amplitude = 2 * (0.02 + 0.012 * (copy % 10))
        return lists(np_z_normalize(v + (np_unit(own, copy, np.arange(v.shape[1]), 1) - 0.5) * amplitude), user.is_null().to_numpy(zero_copy_only=False))

    made = made.withColumn("series", F.arrow_udf(varied, "array<double>")("user_id", "c", "series"))
    q = F.col("user_id") % 24 if per_neighbourhood else F.col("user_id")
    made = made.withColumn("q", q)
    def place(a: int, b: int, c: int) -> Column:
        return F.expr(
            f"CAST(2000 AS DOUBLE) + 12000 * {unit(big('q'), big('0'), big('0'), a)} + {spread} * ({unit(big('user_id'), big('0'), big('0'), b)} - CAST(0.5 AS DOUBLE))"
            f" + 240 * ({unit(big('user_id'), big('c'), big('0'), c)} - CAST(0.5 AS DOUBLE))"
        ).cast("double")
    return made.select((1000 * F.col("user_id") + F.col("c")).alias("id"), place(2, 4, 5).alias("x"), place(3, 6, 7).alias("y"), "series")


# ---- inputs of the experiments ------------------------------------------------------------------------------------


#: Copies of each profile, at every path.
COPIES = 10


def weekly_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Normalised weekly profiles (user_id, series), written."""
    seeds = to_series(hour_of_week_profile(load(spark, sf_dir, "events")), "user_id", "slot", "v", 168)
    return written(seeds.select("user_id", z_normalize("series").alias("series")), "profiles")


def weekly(spark: SparkSession, sf_dir: str, copies: int | None = None, **options) -> DataFrame:
    """Replicated weekly profiles: the input of all experiments. Profiles are written; their copies are made where they are read, as they are ten times as large."""
    return replicate(weekly_profiles(spark, sf_dir), copies or COPIES, **options)


def first_objects(spark: SparkSession, sf_dir: str, size: int) -> DataFrame:
    """Exactly size * users // SIZED_USERS objects: whole copies, then the last copy in order of id. Density grows, the area stays."""
    seeds = load(spark, sf_dir, "events").select("user_id").distinct().count()
    n = size * seeds // SIZED_USERS
    whole, rest = divmod(n, max(1, seeds))
    o = weekly(spark, sf_dir, whole + 1)
    copy = F.col("id") % 1000
    last = o.where(copy == whole).select("id").orderBy("id").limit(rest)
    return o.where(copy < whole).unionByName(o.join(last, "id", "left_semi").select(*o.columns))


def in_size(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...]):
    """f(size, name of a column of ids): whether the object is one of `first_objects` of that size."""
    users = written(load(spark, sf_dir, "events").select("user_id").distinct(), "users")
    seeds, ends = users.count(), {}
    for size in sizes:
        whole, rest = divmod(size * seeds // SIZED_USERS, max(1, seeds))
        last = users.orderBy("user_id").limit(rest).agg(F.max("user_id")).first()[0] if rest else None
        ends[size] = whole, last

    def inside(size: int, column: str) -> Column:
        whole, last = ends[size]
        copy = F.col(column) % 1000
        return copy < whole if last is None else (copy < whole) | ((copy == whole) & (F.col(column) <= 1000 * last + copy))
    return inside


#: Users of the table for which sizes are given; another table has objects in proportion.
SIZED_USERS = 1500


def venues(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hour-of-day profiles of users as venues."""
    s = to_series(hour_of_day_profile(load(spark, sf_dir, "events")), "user_id", "slot", "v", 24)
    return _located(s, "user_id", "user")


#: Kinds of events, in the order of their codes.
EVENT_TYPES = ("click", "error", "purchase", "signup", "view")


def checkins(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Check-ins by hour of day: for each user and event type an object of 24 counts (id: user_id * 8 + code of the type)."""
    code = F.array_position(F.array(*[F.lit(t) for t in EVENT_TYPES]), F.col("event_type"))
    e = load(spark, sf_dir, "events").where(F.col("event_type").isin(*EVENT_TYPES)).withColumn("k", (F.col("user_id") * 8 + code - 1).cast("long"))
    counts = e.groupBy("k", F.hour("ts").cast("int").alias("slot")).agg(F.count(F.lit(1)).cast("double").alias("v"))
    return _located(to_series(counts, "k", "slot", "v", 24, "zero"), "k", "user")


def customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = to_series(monthly_profile(load(spark, sf_dir, "orders"), "o_custkey", "o_orderdate", "o_totalprice"), "o_custkey", "slot", "v", 84, "zero")
    return _located(s, "o_custkey", "customer")


def suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = to_series(monthly_profile(load(spark, sf_dir, "lineitem"), "l_suppkey", "l_shipdate", "l_quantity"), "l_suppkey", "slot", "v", 84, "zero")
    return _located(s, "l_suppkey", "supplier")


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = to_series(monthly_profile(load(spark, sf_dir, "lineitem"), "l_partkey", "l_shipdate", "l_quantity"), "l_partkey", "slot", "v", 84, "zero")
    return _located(s, "l_partkey", "part")


def vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The given vectors as series of length 64."""
    s = load(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("series"))
    return _located(s, "vec_id", "embeddings")


def _located(series: DataFrame, key: str, kind: str) -> DataFrame:
    return hash_location(series, key, TAGS[kind]).select(F.col(key).cast("long").alias("id"), "x", "y", z_normalize("series").alias("series"))


# ---- the same inputs for DuckDB -------------------------------------------------------------------------------------


def _sql_z(source: str, keys: str, name: str) -> str:
    """CTEs that normalise long rows (keys, slot, v)."""
    return (
        f"{name}_s AS (SELECT *, avg(v) OVER (PARTITION BY {keys}) AS mu, stddev_pop(v) OVER (PARTITION BY {keys}) AS sd FROM {source}),\n"
        f"{name} AS (SELECT {keys}, slot, CASE WHEN sd > 1e-12 THEN (v - mu) / sd ELSE 0 END AS v FROM {name}_s)"
    )


def sql_weekly(copies: int, name: str = "obj") -> str:
    b = lambda x: f"CAST({x} AS BIGINT)"
    place = lambda a, p, c: f"2000 + 12000 * {unit(b('user_id % 24'), b(0), b(0), a)} + 1600 * ({unit('user_id', b(0), b(0), p)} - 0.5) + 240 * ({unit('user_id', b('c'), b(0), c)} - 0.5)"
    return f"""slots AS (SELECT user_id, CAST((isodow(ts) - 1) * 24 + hour(ts) AS INTEGER) AS slot, avg(value) AS v FROM events GROUP BY 1, 2),
means AS (SELECT user_id, avg(v) AS m FROM slots GROUP BY 1),
dense AS (SELECT means.user_id, g.slot, coalesce(slots.v, means.m) AS v FROM means CROSS JOIN (SELECT CAST(range AS INTEGER) AS slot FROM range(168)) g LEFT JOIN slots ON slots.user_id = means.user_id AND slots.slot = g.slot),
{_sql_z('dense', 'user_id', 'seed')},
copied AS (SELECT user_id, c, slot, v + 2 * (0.02 + 0.012 * (c % 10)) * ({unit('user_id', b('c'), b('slot'), 1)} - 0.5) AS v FROM seed, (SELECT range AS c FROM range({copies})) r),
{_sql_z('copied', 'user_id, c', 'norm')},
{name} AS (SELECT 1000 * user_id + c AS id, {place(2, 4, 5)} AS x, {place(3, 6, 7)} AS y, list(v ORDER BY slot) AS series FROM norm GROUP BY user_id, c)"""


def sql_monthly(table: str, key: str, date: str, value: str, kind: str, name: str) -> str:
    return _sql_profile(f"SELECT {key} AS k, CAST((year({date}) - 1995) * 12 + month({date}) - 1 AS INTEGER) AS slot, sum({value}) AS v FROM {table} GROUP BY 1, 2", 84, "0.0", kind, name)


def sql_venues(name: str = "obj") -> str:
    return _sql_profile("SELECT user_id AS k, CAST(hour(ts) AS INTEGER) AS slot, avg(value) AS v FROM events GROUP BY 1, 2", 24, "m", "user", name)


def sql_checkins(name: str = "obj") -> str:
    code = "CASE event_type " + " ".join(f"WHEN '{t}' THEN {k}" for k, t in enumerate(EVENT_TYPES)) + " END"
    return _sql_profile(f"SELECT user_id * 8 + {code} AS k, CAST(hour(ts) AS INTEGER) AS slot, CAST(count(*) AS DOUBLE) AS v FROM events WHERE {code} IS NOT NULL GROUP BY 1, 2", 24, "0.0", "user", name)


def sql_vectors(name: str = "obj") -> str:
    rows = "SELECT vec_id AS k, unnest(range(64)) AS slot, CAST(unnest(embedding) AS DOUBLE) AS v FROM embeddings"
    return _sql_profile(rows, 64, "0.0", "embeddings", name)


def _sql_profile(rows: str, n: int, fill: str, kind: str, name: str) -> str:
    at = lambda k: f"{EXTENT} * {unit('k', f'CAST({TAGS[kind]} AS BIGINT)', 'CAST(0 AS BIGINT)', k)}"
    return f"""{name}_p AS ({rows}),
{name}_k AS (SELECT k, avg(v) AS m FROM {name}_p GROUP BY 1),
{name}_d AS (SELECT q.k, g.slot, coalesce(p.v, {fill}) AS v FROM {name}_k q CROSS JOIN (SELECT CAST(range AS INTEGER) AS slot FROM range({n})) g LEFT JOIN {name}_p p ON p.k = q.k AND p.slot = g.slot),
{_sql_z(f'{name}_d', 'k', f'{name}_z')},
{name} AS (SELECT k AS id, {at(11)} AS x, {at(12)} AS y, list(v ORDER BY slot) AS series FROM {name}_z GROUP BY k)"""


def sql_pairs(eps_sp: float, eps_ts: float, r: str = "obj", s: str = "obj", mode: str | None = "ordered") -> str:
    """CTE `pairs` of all qualifying pairs by brute force: no grid, no index."""
    other = {None: "", "ordered": "AND r.id <> s.id", "unordered": "AND r.id < s.id"}[mode]
    return f"""near AS (SELECT r.id AS r_id, s.id AS s_id, r.x AS rx, r.y AS ry, s.x AS sx, s.y AS sy, sqrt((r.x - s.x) * (r.x - s.x) + (r.y - s.y) * (r.y - s.y)) AS d_sp, r.series AS a, s.series AS b FROM {r} r, {s} s
  WHERE abs(r.x - s.x) <= {eps_sp} AND abs(r.y - s.y) <= {eps_sp} {other}),
pairs AS (SELECT * EXCLUDE (a, b) FROM (SELECT *, list_distance(a, b) AS d_ts FROM near WHERE d_sp <= {eps_sp}) WHERE d_ts <= {eps_ts})"""
