"""The guided tiered join: summaries of border blocks are shipped first, and only rows that may match follow.

Both datasets lie in home partitions (`home`). From there, in place, each partition summarises its border blocks: one
row a leaf ('envelope': rectangle and k envelopes; 'mbr': rectangle; 'symbol': rectangle and word interval) or one row
an object ('signature': location and segment means). Only these rows are exchanged, to meet those of the facing block;
the numbers of leaves that may match go back to their partitions, which then ship the raw rows of these leaves, once.
The local tier joins partitions in place and ships nothing.

Summaries are small: envelopes are rounded outwards to multiples of one step, so a value takes a byte, and means are
32-bit; both stay lower bounds, as the tests allow for the rounding.
"""
from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import symbols
from ..functions.envelopes import scale as scale_of
from ..functions.kernels import planar_distance, rect_mindist, sided
from ..model import checked, slack
from ..sources.tables import alone, written
from . import blockjoin, grid as grids, home
from .central import length_of
from .localindex import CAPACITY, LocalIndex, bands_gap
from .tiered import _phase, passes

SUMMARIES = ("envelope", "mbr", "symbol", "signature")
#: own and facing: the block number of these rows as a side R and as a side S.
LEAF = "home long, dir int, leaf int, n_obj int, own long, facing long, xmin double, ymin double, xmax double, ymax double, lo binary, hi binary"
SHIPPED = "own long, facing long, tier string, id long, x double, y double, series array<double>"
MEANS = 24
#: Steps of the rounding to each side of zero.
STEPS = 126
#: What the rounding of means to 32 bits can change in a distance of normalised series.
ROUNDING = 1e-3
_METHOD = {"mbr": "spatial", "symbol": "symbolic", "envelope": "envelope"}


def step_of(*datasets: DataFrame) -> float:
    """The rounding step of envelopes: the largest value of all series over STEPS."""
    largest = F.array_max(F.transform("series", lambda v: F.abs(v)))
    return max([d.agg(F.max(largest)).first()[0] or 0.0 for d in {id(d): d for d in datasets}.values()] + [1e-9]) / STEPS


def _border_leaves(row: dict, grid: grids.UniformGrid, eps_sp: float, summary: str, M: int | None, k: int, only=None):
    """(direction, own, facing, rows of the partition near that border, their index) of each border: the same whenever it is asked for."""
    ids, x, y, series = home.unpacked(row)
    for direction, near, own, facing in grids.np_borders(grid, row["cell"], x, y, eps_sp):
        if only is not None and direction not in only:
            continue
        rows = np.flatnonzero(near)
        yield direction, own, facing, rows, None if summary == "signature" else LocalIndex.build(x[rows], y[rows], series[rows], _METHOD[summary], M or CAPACITY["spatial"], k)


def summarise(partitions: DataFrame, grid: grids.UniformGrid, eps_sp: float, summary: str, step: float, M: int | None = None, k: int = 2, w: int = MEANS) -> DataFrame:
    """Rows LEAF of all border blocks; no exchange. `lo` and `hi` are envelopes in steps, word intervals, or (lo alone) means."""
    kinds = [pa.int64()] + [pa.int32()] * 3 + [pa.int64()] * 2 + [pa.float64()] * 4 + [pa.binary()] * 2
    names = [c.split()[0] for c in LEAF.split(", ")]

    def work(batches):
        for batch in batches:
            for at in range(batch.num_rows):
                row, out = {c: batch.column(c)[at].as_py() for c in batch.schema.names}, []
                _, x, y, series = home.unpacked(row)
                for direction, own, facing, rows, index in _border_leaves(row, grid, eps_sp, summary, M, k):
                    head = (row["home"], direction)
                    if index is None:
                        means = symbols.np_paa(series[rows], min(w, series.shape[1])).astype(np.float32)
                        out += [(*head, int(r), 1, own, facing, x[r], y[r], x[r], y[r], m.tobytes(), None) for r, m in zip(rows, means)]
                        continue
                    leaf, count = index.levels[0], np.diff(index.starts)
                    lo = hi = [None] * len(count)
                    if summary == "envelope":
                        lo, hi = ([v.tobytes() for v in f(leaf[c] / step).astype(np.int8)] for f, c in ((np.floor, "lo"), (np.ceil, "hi")))
                    elif summary == "symbol":
                        lo, hi = ([v.tobytes() for v in leaf[c]] for c in ("lo", "hi"))
                    out += [(*head, j, int(n), own, facing, *box, a, b) for j, (n, box, a, b) in enumerate(zip(count, leaf["box"].tolist(), lo, hi))]
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds)], names)

    return partitions.select("home", "cell", "length", "ids", "xs", "ys", "series").mapInArrow(work, LEAF)


def _met(leaves: list[DataFrame], eps_sp: float, eps_ts: float, n: int, summary: str, step: float, k: int, bound: str, w: int) -> DataFrame:
    """(r_home, r_dir, r_leaf, s_home, s_dir, s_leaf) of summaries that may match, over the block that they share."""
    a, b = (sided(d.withColumnRenamed(c, "block").select("block", "home", "dir", "leaf", "xmin", "ymin", "xmax", "ymax", "lo", "hi"), side) for d, c, side in zip(leaves, ("own", "facing"), "rs"))
    near = rect_mindist() if summary != "signature" else planar_distance("r_xmin", "r_ymin", "s_xmin", "s_ymin")
    pairs = a.join(b, (F.col("r_block") == F.col("s_block")) & (near <= slack(eps_sp)))
    names = [f"{side}_{c}" for side in "rs" for c in ("home", "dir", "leaf")]
    if summary == "mbr":
        return pairs.select(*names)

    def gaps(batch) -> np.ndarray:
        read = lambda c, kind: np.frombuffer(b"".join(batch.column(c).to_pylist()), kind)
        if summary == "signature":
            lengths = np.array(symbols.segment_lengths(n, min(w, n)), float)
            d = read("r_lo", np.float32).astype(float) - read("s_lo", np.float32)
            return np.sqrt((d.reshape(-1, len(lengths)) ** 2 * lengths).sum(1)) - ROUNDING
        if summary == "symbol":
            lengths = np.array(symbols.segment_lengths(n, min(8, n)), float)
            lo1, hi1, lo2, hi2 = (read(c, float).reshape(-1, len(lengths)) for c in ("r_lo", "r_hi", "s_lo", "s_hi"))
            return np.sqrt((np.maximum(0, np.maximum(lo1 - hi2, lo2 - hi1)) ** 2 * lengths).sum(1))
        lo1, hi1, lo2, hi2 = (read(c, np.int8).astype(np.int16).reshape(-1, k, n) for c in ("r_lo", "r_hi", "s_lo", "s_hi"))
        return bands_gap(lo1, hi1, lo2, hi2) * step * scale_of(bound, n) - 1e-9

    def work(batches):
        size = max(1, 2_000_000 // (k * k * n))
        for whole in batches:
            for start in range(0, whole.num_rows, size):
                batch = whole.slice(start, size)
                keep = pa.array(gaps(batch) <= slack(eps_ts))
                yield pa.RecordBatch.from_arrays([batch.column(c).filter(keep) for c in names], names)

    return pairs.select(*names, "r_lo", "r_hi", "s_lo", "s_hi").mapInArrow(work, "r_home long, r_dir int, r_leaf int, s_home long, s_dir int, s_leaf int")


def _ship(partitions: DataFrame, wanted: DataFrame, grid: grids.UniformGrid, eps_sp: float, summary: str, M: int | None, k: int) -> DataFrame:
    """The raw rows of the wanted leaves (home, dir, leaf; leaf -1: the whole border block), read from their partitions in place."""
    asked = wanted.groupBy("home").agg(F.collect_set(F.struct("dir", "leaf")).alias("asked"))
    rows = partitions.select("home", "cell", "length", "ids", "xs", "ys", "series").join(asked.hint("shuffle_hash"), "home")
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.float64(), pa.float64(), pa.list_(pa.float64())]
    names = [c.split()[0] for c in SHIPPED.split(", ")]

    def work(batches):
        for batch in batches:
            for at in range(batch.num_rows):
                row = {c: batch.column(c)[at].as_py() for c in batch.schema.names}
                ids, x, y, series = home.unpacked(row)
                wanted_: dict[int, list[int]] = {}
                for a in row["asked"]:
                    wanted_.setdefault(a["dir"], []).append(a["leaf"])
                for direction, own, facing, rows_, index in _border_leaves(row, grid, eps_sp, summary, M, k, wanted_):
                    leaves = sorted(wanted_[direction])
                    if leaves[0] == -1:
                        found = rows_
                    else:
                        found = np.array(leaves) if index is None else np.concatenate([rows_[index.rows(j)] for j in leaves])
                    flat = pa.ListArray.from_arrays(pa.array(np.arange(len(found) + 1) * series.shape[1], pa.int32()), pa.array(series[found].ravel()))
                    values = [np.full(len(found), own), np.full(len(found), facing), [grids.tier_of(direction)] * len(found), ids[found], x[found], y[found]]
                    yield pa.RecordBatch.from_arrays([*(pa.array(v, t) for v, t in zip(values, kinds)), flat], names)

    return rows.mapInArrow(work, SHIPPED)


def shipped(r_home: DataFrame, s_home: DataFrame, eps_sp: float, eps_ts: float, grid: grids.UniformGrid, n: int, step: float, summary: str = "envelope", min_block_objects: int = 0, M: int | None = None, k: int = 2, bound: str = "norm", w: int = MEANS) -> tuple[DataFrame, DataFrame]:
    """Rows (block, tier, id, x, y, series) of R and S that may match across blocks; blocks where a side has fewer than `min_block_objects` go as they are."""
    return next(_shipped(r_home, s_home, eps_sp, eps_ts, grid, n, step, summary, min_block_objects, M, k, bound, w, False))


def _shipped(r_home: DataFrame, s_home: DataFrame, eps_sp: float, eps_ts: float, grid: grids.UniformGrid, n: int, step: float, summary: str, min_block_objects: int, M: int | None, k: int, bound: str, w: int, in_passes: bool):
    """`shipped`, or its blocks dealt to as many passes as `tiered.passes` says of the rows that are shipped."""
    grids.check_side(grid, eps_sp)
    leaves = [written(summarise(d, grid, eps_sp, summary, step, M, k, w), "summaries") for d in ([r_home] if s_home is r_home else [r_home, s_home])]
    leaves = leaves * 2 if len(leaves) == 1 else leaves
    tested, raw = leaves, None
    if min_block_objects:
        sizes = [d.groupBy(F.col(c).alias("block")).agg(F.sum("n_obj").alias(n_)) for d, c, n_ in zip(leaves, ("own", "facing"), ("a", "b"))]
        thin = written(sizes[0].join(sizes[1], "block").where(F.least("a", "b") < min_block_objects).select("block"), "thin-blocks")
        tested = [d.join(thin.withColumnRenamed("block", c), c, "left_anti") for d, c in zip(leaves, ("own", "facing"))]
        raw = [d.join(thin.withColumnRenamed("block", c), c, "left_semi").select("home", "dir", F.lit(-1).alias("leaf"), F.col(c).alias("block")).distinct() for d, c in zip(leaves, ("own", "facing"))]
    met = written(_met(tested, eps_sp, eps_ts, n, summary, step, k, bound, w), "leaf-pairs")
    # the number of R's block, which the facing block of S shares
    met = met.withColumn("block", F.expr(f"r_home div {home.CHUNKS} * 16 + r_dir"))
    sides = [("r", r_home, "own"), ("s", s_home, "facing")]
    wanted = [met.select(*[F.col(f"{side}_{c}").alias(c) for c in ("home", "dir", "leaf")], "block").distinct() for side, *_ in sides]
    wanted = wanted if raw is None else [a.unionByName(b) for a, b in zip(wanted, raw)]
    parts = 1
    if in_passes:
        keys = ["home", "dir", "leaf"]
        whole = [d.groupBy("home", "dir").agg(F.sum("n_obj").alias("n_obj")).withColumn("leaf", F.lit(-1)) for d in leaves]
        sizes = [a.join(d.select(*keys, "n_obj").unionByName(b.select(*keys, "n_obj")), keys).agg(F.coalesce(F.sum("n_obj"), F.lit(0))).first()[0] for a, d, b in zip(wanted, leaves, whole)]
        rows = sum(d.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0] for _, d, _ in sides)
        parts = passes(sum(sizes), rows, n)
    for p in range(parts):
        of = [a if parts == 1 else a.where(F.pmod(F.xxhash64("block"), F.lit(parts)) == p) for a in wanted]
        yield tuple(_ship(d, a, grid, eps_sp, summary, M, k).select(F.col(block).alias("block"), "tier", "id", "x", "y", "series") for a, (_, d, block) in zip(of, sides))


def homes(R: DataFrame, S: DataFrame, grid: grids.UniformGrid, method: str = "envelope", M: int | None = None, k: int = 2) -> tuple[DataFrame, DataFrame]:
    """Both datasets in home partitions; a self-join's only once."""
    r = home.store(R, grid, None, method, M, k)
    return r, r if S is R else home.store(S, grid, None, method, M, k)


def filtered(R: DataFrame, S: DataFrame, eps_sp: float, eps_ts: float, grid: grids.UniformGrid, summary: str = "envelope", min_block_objects: int = 0, M: int | None = None, k: int = 2, bound: str = "norm", on_bad: str = "raise") -> tuple[DataFrame, DataFrame]:
    """Cross-block rows of R and S that are shipped."""
    R, S = checked(R, S, on_bad=on_bad)
    return shipped(*homes(R, S, grid, "spatial"), eps_sp, eps_ts, grid, length_of(R), step_of(R, S), summary, min_block_objects, M, k, bound)


def join(R: DataFrame, S: DataFrame, eps_sp: float, eps_ts: float, grid: grids.UniformGrid, summary: str = "envelope", self_mode: str | None = "ordered", method: str = "envelope", reindex: bool = True, min_block_objects: int = 0, M: int | None = None, k: int = 2, bound: str = "norm", on_bad: str = "raise") -> DataFrame:
    """Pairs with tier and phase; `reindex` joins survivors through a new local index, else by a plain equi-join."""
    R, S = checked(R, S, on_bad=on_bad)
    r_home, s_home = homes(R, S, grid, method, M, k)
    cross = shipped(r_home, s_home, eps_sp, eps_ts, grid, length_of(R), step_of(R, S), summary, min_block_objects, M, k, bound)
    first = home.local_join(r_home, s_home, eps_sp, eps_ts, self_mode, bound)
    second = blockjoin.kernel(*cross, eps_sp, eps_ts, self_mode, method, M, k, bound) if reindex else blockjoin.relational(*cross, eps_sp, eps_ts, self_mode)
    return first.unionByName(second).withColumn("phase", _phase())


def join_in_passes(R: DataFrame, S: DataFrame, eps_sp: float, eps_ts: float, grid: grids.UniformGrid, summary: str = "envelope", self_mode: str | None = "ordered", method: str = "envelope", M: int | None = None, k: int = 2, bound: str = "norm", on_bad: str = "raise") -> DataFrame:
    """`join`, its cross phase in passes (`tiered.join_in_passes`); home partitions are deleted at the end."""
    R, S = checked(R, S, on_bad=on_bad)

    def run() -> DataFrame:
        r_home, s_home = homes(R, S, grid, method, M, k)
        found = [written(home.local_join(r_home, s_home, eps_sp, eps_ts, self_mode, bound), "pass")]
        for cross in _shipped(r_home, s_home, eps_sp, eps_ts, grid, length_of(R), step_of(R, S), summary, 0, M, k, bound, MEANS, True):
            found.append(written(blockjoin.kernel(*cross, eps_sp, eps_ts, self_mode, method, M, k, bound), "pass"))
        return functools.reduce(DataFrame.unionByName, found).withColumn("phase", _phase())

    return alone(R.sparkSession, run, "pairs")
