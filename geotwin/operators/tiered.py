"""The tiered grid join: partitions, edge bands and corner boxes, each block pair joined on its own.

Every join first sees to bad rows (`model.checked`, by `on_bad`); an empty side gives no pairs.
"""
from __future__ import annotations

import functools
import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import checked
from ..sources.tables import alone, freed, made, shared_dir, written
from . import blockjoin, grid as grids, home

METHODS = ("spatial", "symbolic", "envelope")


def _phase():
    return F.when(F.col("tier") == "partition", "local").otherwise("cross")


def join(R: DataFrame, S: DataFrame, eps_sp: float, eps_ts: float, grid: grids.UniformGrid, method: str = "spatial", self_mode: str | None = "ordered", form: str = "kernel", tiers: tuple[str, ...] | None = None, on_bad: str = "raise", **options) -> DataFrame:
    """Pairs with tier and phase. One exchange carries all tiers: the block number says which pair of blocks a row is for."""
    R, S = checked(R, S, on_bad=on_bad)
    r, s = grids.blocks(R, grid, eps_sp, "r"), grids.blocks(S, grid, eps_sp, "s")
    if tiers:
        r, s = r.where(F.col("tier").isin(*tiers)), s.where(F.col("tier").isin(*tiers))
    out = blockjoin.relational(r, s, eps_sp, eps_ts, self_mode) if form == "relational" else blockjoin.kernel(r, s, eps_sp, eps_ts, self_mode, method, **options)
    return out.withColumn("phase", _phase())


#: Bytes of rows that one pass may exchange in any case, and rows for each row of both datasets that it may exchange beyond.
PASS_BYTES, PASS_ROWS = 256_000_000, 0.75


def passes(moved: int, rows: int, length: int) -> int:
    """In how many passes `moved` rows with series go through exchanges, of datasets of `rows` rows together."""
    return max(1, -(-moved // max(1, int(rows * PASS_ROWS), PASS_BYTES // (8 * length + 24))))


def join_in_passes(R: DataFrame, S: DataFrame, eps_sp: float, eps_ts: float, grid: grids.UniformGrid, method: str = "spatial", self_mode: str | None = "ordered", on_bad: str = "raise", **options) -> DataFrame:
    """`join`, its blocks dealt to passes one after the other, each written and its exchange freed: disk holds one pass, not all copies of all rows."""
    R, S = checked(R, S, on_bad=on_bad)
    return _in_passes(R, S, lambda d: grids.blocks(d, grid, eps_sp, "r"), lambda d: grids.blocks(d, grid, eps_sp, "s"), eps_sp, eps_ts, self_mode, method, **options).withColumn("phase", _phase())


#: Rows of a block of `join_replicated_in_passes`: fewer and larger blocks repeat fewer rows.
WIDE_BLOCK = 40_000


def join_replicated_in_passes(R: DataFrame, S: DataFrame, eps_sp: float, eps_ts: float, grid: grids.UniformGrid, method: str = "spatial", self_mode: str | None = "ordered", on_bad: str = "raise", **options) -> DataFrame:
    """`join_replicated`, its blocks in passes; S goes to cells that hold some of R, and cells are at least as wide as the radius, which no pair depends on."""
    R, S = checked(R, S, on_bad=on_bad)
    if eps_sp > grid.side:
        grid = grids.UniformGrid(grid.x0, grid.y0, float(eps_sp), max(1, math.ceil(grid.g * grid.side / eps_sp)))
    mine = lambda d: grids.assign_cell(d, grid).withColumnRenamed("cell", "block").withColumn("tier", F.lit("replicated"))
    held = F.broadcast(written(mine(R.select("x", "y")).select("block").distinct(), "cells"))
    other = lambda d: grids.replicas(d, grid, eps_sp).join(held, "block", "left_semi").withColumn("tier", F.lit("replicated"))
    return _in_passes(R, S, mine, other, eps_sp, eps_ts, self_mode, method, **{"max_block": WIDE_BLOCK} | options)


def _in_passes(R: DataFrame, S: DataFrame, r_blocks, s_blocks, eps_sp: float, eps_ts: float, self_mode: str | None, method: str, **options) -> DataFrame:
    moved = sum(put(d.select("id", "x", "y")).count() for d, put in ((R, r_blocks), (S, s_blocks)))
    first = R.select(F.size("series")).first()
    n = passes(moved, R.count() + S.count(), first[0] if first else 1)
    of = lambda d, k: d if n == 1 else d.where(F.pmod(F.xxhash64("block"), F.lit(n)) == k)
    part = lambda k: blockjoin.kernel(of(r_blocks(R), k), of(s_blocks(S), k), eps_sp, eps_ts, self_mode, method, **options)
    return functools.reduce(DataFrame.unionByName, [alone(R.sparkSession, functools.partial(part, k), "pass") for k in range(n)])


def join_replicated(R: DataFrame, S: DataFrame, eps_sp: float, eps_ts: float, grid, method: str = "spatial", self_mode: str | None = "ordered", form: str = "kernel", on_bad: str = "raise", **options) -> DataFrame:
    """The same pairs in one pass: R once in its cell, S in every cell that its buffer meets; any eps_sp, also on quad cells."""
    R, S = checked(R, S, on_bad=on_bad)
    if isinstance(grid, grids.QuadGrid):
        r, s = grid.place(R), grid.place(S, eps_sp)
    else:
        r, s = grids.assign_cell(R, grid).withColumnRenamed("cell", "block"), grids.replicas(S, grid, eps_sp)
    r, s = r.withColumn("tier", F.lit("replicated")), s.withColumn("tier", F.lit("replicated"))
    return blockjoin.relational(r, s, eps_sp, eps_ts, self_mode) if form == "relational" else blockjoin.kernel(r, s, eps_sp, eps_ts, self_mode, method, **options)


def prepare(df: DataFrame, grid: grids.UniformGrid, table: str, buckets: int = 8, method: str = "spatial", M: int | None = None, k: int = 2, on_bad: str = "raise") -> None:
    """Store a dataset by cell, each partition with its local index of the method, for local phases with any thresholds."""
    home.store(*checked(df, on_bad=on_bad), grid, table, method, M, k, buckets)


def local_phase_prebuilt(spark, r_table: str, s_table: str, eps_sp: float, eps_ts: float, self_mode: str | None = "ordered", bound: str = "norm") -> DataFrame:
    """The local tier over two stored tables, by their stored indexes: no exchange and no new index."""
    return home.local_join(spark.table(r_table), spark.table(s_table), eps_sp, eps_ts, self_mode, bound).withColumn("phase", _phase())


def join_prebuilt(R: DataFrame, S: DataFrame, r_table: str, s_table: str, eps_sp: float, eps_ts: float, grid: grids.UniformGrid, method: str = "spatial", self_mode: str | None = "ordered", **options) -> DataFrame:
    """The whole tiered join: stored partitions and their indexes for the local phase, the datasets' bands and boxes for the cross phase."""
    local = local_phase_prebuilt(R.sparkSession, r_table, s_table, eps_sp, eps_ts, self_mode)
    return local.unionByName(join(R, S, eps_sp, eps_ts, grid, method, self_mode, tiers=("band", "box"), **options))


def store_cells(df: DataFrame, grid: grids.UniformGrid, table: str, buckets: int | None = None, max_block: int | None = None, on_bad: str = "raise") -> None:
    """Store a dataset by cell (dense cells in chunks), bucketed by partition: the stored side of `probe_cells`, for any thresholds."""
    (df,) = checked(df, on_bad=on_bad)
    n = buckets or home.default_buckets(df.sparkSession)
    rows = home.placed(df, grid, max_block).select("home", "cell", "id", "x", "y", "series")
    with freed(df.sparkSession):
        rows.repartition(n, "home").write.option("path", made(f"{shared_dir(df.sparkSession)}/{table}")).bucketBy(n, "home").sortBy("home").saveAsTable(table)


#: Objects of a leaf of rectangles in `probe_cells`: with smaller ones, calls for pairs of leaves cost more than their pairs.
PROBE_LEAF = 200


def probe_cells(df: DataFrame, table: str, eps_sp: float, eps_ts: float, grid: grids.UniformGrid, self_mode: str | None = None, method: str = "spatial", max_block: int | None = None, on_bad: str = "raise") -> DataFrame:
    """Pairs (r_id, s_id, d_sp, d_ts) of new objects with those of `store_cells` on this grid, whose partitions are read in place.

    A new object goes to each partition whose cell its eps-buffer meets, and moves once a partition, not once a pair. New
    objects that would crowd a partition come in passes, one after the other.
    """
    (df,) = checked(df, on_bad=on_bad)
    stored = df.sparkSession.table(table)
    held = written(stored.select("cell", "home").distinct(), "homes")
    known = F.broadcast(held) if held.count() <= home.FEW_CELLS else held
    moved = lambda d: grids.replicas(d, grid, eps_sp).withColumnRenamed("block", "cell").join(known, "cell").withColumnRenamed("home", "block")
    most = moved(df.select("x", "y")).groupBy("block").count().agg(F.max("count")).first()[0] or 0
    n = max(1, -(-most // (max_block or blockjoin.MAX_BLOCK)))
    right = stored.withColumnRenamed("home", "block")

    def part(k: int) -> DataFrame:
        new = df.select("id", "x", "y", "series")
        left = moved(new if n == 1 else new.where(F.pmod(F.xxhash64("id"), F.lit(n)) == k)).withColumn("tier", F.lit("replicated"))
        return blockjoin.in_place(left, right, eps_sp, eps_ts, self_mode, method, PROBE_LEAF if method == "spatial" else None).drop("tier")
    return functools.reduce(DataFrame.unionByName, [alone(df.sparkSession, functools.partial(part, k), "pass") for k in range(n)])


def write_tiers(pairs: DataFrame, path: str) -> None:
    """Partial results by tier."""
    pairs.write.mode("overwrite").partitionBy("tier").parquet(path)
