"""New objects against stored ones: rows move once a partition, not once a pair of near objects."""
import uuid

import pytest
from pyspark.sql import functions as F

from geotwin.model import GEO_SERIES
from geotwin.operators import blockjoin, grid, tiered
from geotwin.sources import tables
from geotwin.streaming import streams
from tests.fixtures import brute, cloud, pairs


def stored(spark, df, G, **options) -> str:
    table = f"cells_{uuid.uuid4().hex}"
    tiered.store_cells(df, G, table, **options)
    return table


@pytest.mark.parametrize("two, mode", [(False, "ordered"), (False, "unordered"), (True, None)])
def test_probe_equals_brute_force(spark, two, mode):
    R = cloud(spark, 200)
    S = cloud(spark, 150, seed=2) if two else R
    G = grid.UniformGrid.over(0, 0, 1000, 1000, 5)
    table = stored(spark, S, G)
    for eps_sp in (120.0, 450.0):  # the second over the cell side
        assert pairs(tiered.probe_cells(R, table, eps_sp, 1.5, G, mode)) == brute(R, S, eps_sp, 1.5, mode) != []


def test_crowded_partitions_meet_in_chunks_and_passes(spark):
    """Cells over a block are stored in chunks, new objects that crowd them come in passes, and of the passes only results stay."""
    df, G = cloud(spark, 200), grid.UniformGrid.over(0, 0, 1000, 1000, 2)
    table, before = stored(spark, df, G, max_block=20), set(tables._MADE)
    assert spark.table(table).select("home").distinct().count() >= 8
    found = tiered.probe_cells(df, table, 150.0, 1.0, G, "ordered", max_block=25)
    assert pairs(found) == brute(df, df, 150.0, 1.0, "ordered") != []
    left = [p.rsplit("/", 1)[1].split("-")[0] for p in tables._MADE if p not in before]
    assert left.count("pass") > 2 and set(left) == {"pass", "homes"}


def test_objects_beyond_the_extent_and_none(spark):
    G = grid.UniformGrid.over(0, 0, 1000, 1000, 4)
    df = cloud(spark, 80).withColumn("x", F.col("x") * 3 - 1000)
    table = stored(spark, df, G)
    assert pairs(tiered.probe_cells(df, table, 250.0, 1.5, G, "ordered")) == brute(df, df, 250.0, 1.5, "ordered") != []
    assert tiered.probe_cells(df.where("id < 0"), table, 250.0, 1.5, G).count() == 0
    assert tiered.probe_cells(df, stored(spark, spark.createDataFrame([], GEO_SERIES), G), 250.0, 1.5, G).count() == 0


def test_the_stored_side_is_read_in_place(spark):
    df, G = cloud(spark, 100), grid.UniformGrid.over(0, 0, 1000, 1000, 4)
    right = spark.table(stored(spark, df, G)).withColumnRenamed("home", "block")
    left = df.withColumn("block", F.col("id") * 0).withColumn("tier", F.lit("replicated"))
    plan = blockjoin.in_place(left, right, 150.0, 1.0, None)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and "Bucketed: true" in plan


def sent_to_python(spark) -> dict:
    """Rows that Python workers got and gave, by execution: Spark's own metric of bytes sent to them, as text."""
    store = spark._jsparkSession.sharedState().statusStore()
    runs = store.executionsList()
    return {runs.apply(k).executionId(): runs.apply(k) for k in range(runs.size())}


def test_query_sends_rows_not_pairs(spark, tmp_path, duck_pairs):
    """One crowded neighbourhood: every object is near hundreds of others. The pairs of SQL, with no more bytes to Python workers than some for each object."""
    events = spark.range(240 * 30).select(
        F.col("id").alias("event_id"), (F.timestamp_seconds(F.lit(1704067200) + F.col("id") * 353)).cast("timestamp_ntz").alias("ts"),
        ((F.col("id") % 240) * 24).alias("user_id"), F.lit("view").alias("event_type"), (F.col("id") * 7919 % 1009 / F.lit(100.0)).alias("value"), F.lit(None).cast("string").alias("props"),
    )
    events.coalesce(1).write.parquet(f"file://{tmp_path}/events.parquet")
    before = sent_to_python(spark)
    found = streams.stream_static_join(spark, str(tmp_path))
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    store, sent = spark._jsparkSession.sharedState().statusStore(), 0.0
    for number, run in sent_to_python(spark).items():
        if number in before:
            continue
        names = {run.metrics().apply(k).accumulatorId() for k in range(run.metrics().size()) if run.metrics().apply(k).name() == "data sent to Python workers"}
        values = store.executionMetrics(number)
        sent += sum(megabytes(values.apply(n)) for n in names if values.contains(n))
    rows = sorted(map(tuple, found.collect()))
    assert rows == duck_pairs(tmp_path)
    assert 0 < sent < 100, sent  # 2,400 objects of 1.3 KB; their near pairs alone hold over 400 MB


def megabytes(metric: str) -> float:
    """The total of a size metric: '12.3 MiB', alone or first in the line after its heading."""
    number, unit = metric.strip().splitlines()[-1].split("(")[0].split()[:2]
    return float(number.replace(",", "")) * {"B": 1e-6, "KiB": 1e-3, "MiB": 1.0, "GiB": 1e3}[unit]


@pytest.fixture
def duck_pairs():
    import duckdb

    def of(folder):
        with duckdb.connect() as c:
            c.sql(f"CREATE VIEW events AS SELECT * FROM '{folder}/events.parquet/*.parquet'")
            return sorted(c.sql(streams.SQL["stream_static_join"]).fetchall())
    return of
