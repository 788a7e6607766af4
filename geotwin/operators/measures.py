"""Cost and accuracy measures of the joins."""
from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.tables import written
from . import grid as grids, guided


def timed(run: Callable[[], DataFrame], runs: int = 3, warmup: int = 1) -> dict:
    """Mean seconds of full evaluations, and 'ok' or the failure."""
    seconds = []
    try:
        for k in range(runs + warmup):
            start = time.perf_counter()
            run().write.format("noop").mode("overwrite").save()
            if k >= warmup:
                seconds.append(time.perf_counter() - start)
    except Exception as error:  # a method that does not finish is a result of the experiment
        return {"status": type(error).__name__, "seconds": None}
    return {"status": "ok", "seconds": sum(seconds) / len(seconds)}


def shipped_tiered(S: DataFrame, eps_sp: float, grid: grids.UniformGrid) -> DataFrame:
    """tier, objects and raw values of S that leave their cell for the cross phase."""
    rows = grids.blocks(S.select("id", "x", "y", F.size("series").alias("n")), grid, eps_sp, "s").where("tier <> 'partition'")
    return rows.groupBy("tier").agg(F.count(F.lit(1)).alias("objects"), F.sum(F.col("n") + 3).cast("long").alias("raw_values"))


def shipped_guided(R: DataFrame, S: DataFrame, eps_sp: float, eps_ts: float, grid: grids.UniformGrid, summary: str = "envelope", **options) -> DataFrame:
    """The same for the guided join: only rows of S that survive."""
    _, s = guided.filtered(R, S, eps_sp, eps_ts, grid, summary, **options)
    return s.groupBy("tier").agg(F.count(F.lit(1)).alias("objects"), F.sum(F.size("series") + 3).cast("long").alias("raw_values"))


def summary_volume(leaves: DataFrame) -> DataFrame:
    """Rows of `guided.summarise`, and the bytes of numbers that they carry: what the guided join exchanges before raw rows."""
    width = 8 + 4 + 4 + 8 + 32 + F.coalesce(F.octet_length("lo"), F.lit(0)) + F.coalesce(F.octet_length("hi"), F.lit(0))  # partition, direction, leaf, block, rectangle
    return leaves.agg(F.count(F.lit(1)).alias("summaries"), F.coalesce(F.sum(width), F.lit(0)).cast("long").alias("summary_bytes"))


def shuffled(spark: SparkSession, run: Callable[[], DataFrame]) -> dict:
    """Seconds of one full evaluation, and what Spark's own stage records say of it: bytes written to shuffles, and stages run."""
    store = spark.sparkContext._jsc.sc().statusStore()

    def total() -> tuple[int, int]:
        stages = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(spark.sparkContext._jvm.double, 0), None)
        done = [stages.apply(k) for k in range(stages.size())]
        return sum(x.shuffleWriteBytes() for x in done), len(done)

    before, start = total(), time.perf_counter()
    run().write.format("noop").mode("overwrite").save()
    seconds = time.perf_counter() - start
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    after = total()
    return {"seconds": seconds, "shuffle_bytes": after[0] - before[0], "stages": after[1] - before[1]}


def saving(tiered: DataFrame, guided_: DataFrame) -> DataFrame:
    """1 - shipped(guided) / shipped(tiered), over all tiers."""
    a, b = (d.agg(F.coalesce(F.sum("objects"), F.lit(0)).alias(n)) for d, n in ((tiered, "tiered_objects"), (guided_, "guided_objects")))
    return a.join(b).withColumn("saving", 1 - F.col("guided_objects") / F.col("tiered_objects"))


def results_by_phase(pairs: DataFrame) -> DataFrame:
    """Pairs by tier with totals by phase and over all."""
    return pairs.rollup("phase", "tier").agg(F.count(F.lit(1)).alias("pairs"))


def result_count(pairs: DataFrame) -> DataFrame:
    return pairs.agg(F.count(F.lit(1)).alias("pairs"))


def duplicates(pairs: DataFrame) -> DataFrame:
    """Pairs found more than once: none, by the blocks' disjointness."""
    return pairs.groupBy("r_id", "s_id").agg(F.count(F.lit(1)).alias("n")).where("n > 1")


def compare_exact(found: DataFrame, expected: DataFrame) -> DataFrame:
    """missed and wrong pairs of a method: recall and precision are 1 where both are 0."""
    a, b = (written(d.select("r_id", "s_id"), "compared") for d in (found, expected))  # each is read twice
    return b.exceptAll(a).agg(F.count(F.lit(1)).alias("missed")).join(a.exceptAll(b).agg(F.count(F.lit(1)).alias("wrong")))


def tightness(pairs: DataFrame, bound: str, distance: str = "d_ts") -> DataFrame:
    """Distribution of bound / distance."""
    q = F.percentile_approx(F.col(bound) / F.col(distance), F.lit([0.1, 0.5, 0.9]), 10_000)
    return pairs.where(F.col(distance) > 0).agg(F.avg(F.col(bound) / F.col(distance)).alias("mean_ratio"), q.alias("quantiles"))
