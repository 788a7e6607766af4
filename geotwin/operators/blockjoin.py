"""Joins of block pairs: rows of both sides that share a block number, by a pluggable local index.

Two physical forms give the same pairs. 'relational' is an equi-join on the block with both criteria as filters.
'kernel' brings a block pair's rows together in one Arrow call, indexes both sides (`localindex`: 'spatial',
'symbolic' or 'envelope'), descends both trees together and refines the leaf pairs that are left. In both, blocks over
`MAX_BLOCK` rows on a side are cut into chunks that meet chunk by chunk, so a dense cell fits in memory.
"""
from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernels import Screen, matched, matrix, planar_distance, refine, self_mode_filter, sided
from ..model import slack
from ..sources.tables import written
from .localindex import CAPACITY, LocalIndex, joint_descent

MAX_BLOCK = 20_000
RESULT = "r_id long, s_id long, d_sp double, d_ts double, tier string"
COLUMNS = ["block", "tier", "id", "x", "y", "series"]


def relational(r: DataFrame, s: DataFrame, eps_sp: float, eps_ts: float, self_mode: str | None, max_block: int = MAX_BLOCK) -> DataFrame:
    r, s = _chunked(r.select(*COLUMNS), s.select(*COLUMNS), max_block)
    left, right = sided(r, "r"), sided(s.drop("tier"), "s")
    near = planar_distance("r_x", "r_y", "s_x", "s_y") <= slack(eps_sp)
    same = (F.col("r_block") == F.col("s_block")) & (F.col("r__i") == F.col("s__i")) & (F.col("r__j") == F.col("s__j"))
    pairs = left.join(right, same & near & self_mode_filter(self_mode)).withColumnRenamed("r_tier", "tier")
    return refine(pairs, eps_sp, eps_ts, ["tier"])


def matches(R: tuple, S: tuple, a: LocalIndex, b: LocalIndex, eps_sp: float, eps_ts: float, self_mode: str | None, bound: str) -> list[tuple]:
    """(r ids, s ids, d_sp, d_ts) by leaf pair; a side is (ids, x, y, series matrix)."""
    out, left, right = [], [*R[:3], Screen(R[3])], [*S[:3], Screen(S[3])]
    pairs = joint_descent(a, b, eps_sp, eps_ts, R[3].shape[1], bound)
    for p, q in zip(*pairs):
        out += matched(left, a.rows(p), right, b.rows(q), eps_sp, eps_ts, self_mode)
    return out


def result(parts: list[tuple], tiers: list[str]) -> pa.Table:
    """Rows of RESULT from `matches`; a tier for each part."""
    columns = [np.concatenate(c) for c in zip(*parts)] if parts else [np.zeros(0)] * 4
    kinds = (pa.int64(), pa.int64(), pa.float64(), pa.float64())
    names = [t for p, t in zip(parts, tiers) for _ in range(len(p[0]))]
    return pa.table({**{c: pa.array(v, k) for c, v, k in zip(("r_id", "s_id", "d_sp", "d_ts"), columns, kinds)}, "tier": pa.array(names, pa.string())})


#: Leaves are about so wide, in radii, and hold at most so many objects, where the radius is wide for the usual leaf.
LEAF_RADII, WIDE_LEAF = 0.25, 1000


def _wide_leaf(side: tuple, eps_sp: float, method: str) -> int | None:
    """Objects of a leaf (None: as usual): with leaves far under the radius nearly all pairs of leaves meet, and calls cost more than their pairs."""
    if method != "spatial":
        return None
    _, x, y, _ = side
    area = max(np.ptp(x), 1e-9) * max(np.ptp(y), 1e-9)
    wide = len(x) * min(1.0, (LEAF_RADII * eps_sp) ** 2 / area)
    return int(min(WIDE_LEAF, wide)) if wide > CAPACITY["spatial"] else None


def _kernel(eps_sp: float, eps_ts: float, method: str, self_mode: str | None, M: int | None, k: int, bound: str):
    def work(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows or not right.num_rows:
            return result([], [])
        R, S = ((*(t.column(f"{p}_{c}").to_numpy() for c in ("id", "x", "y")), matrix(t.column(f"{p}_series"))) for t, p in ((left, "r"), (right, "s")))
        size = [M or _wide_leaf(d, eps_sp, method) for d in (R, S)]
        found = matches(R, S, *(LocalIndex.build(*d[1:], method, m, k) for d, m in zip((R, S), size)), eps_sp, eps_ts, self_mode, bound)
        return result(found, [left.column("r_tier")[0].as_py()] * len(found))

    return work


def kernel(r: DataFrame, s: DataFrame, eps_sp: float, eps_ts: float, self_mode: str | None, method: str = "spatial", M: int | None = None, k: int = 2, bound: str = "norm", max_block: int = MAX_BLOCK) -> DataFrame:
    r, s = r.select(*COLUMNS), s.select(*COLUMNS)
    r, s = _chunked(r, s, max_block)
    keys = ["block", "_i", "_j"]
    r, s = sided(r, "r"), sided(s, "s")  # a self-join's sides need columns of their own
    left, right = r.groupBy(*[f"r_{k}" for k in keys]), s.groupBy(*[f"s_{k}" for k in keys])
    return left.cogroup(right).applyInArrow(_kernel(eps_sp, eps_ts, method, self_mode, M, k, bound), RESULT)


def in_place(r: DataFrame, s: DataFrame, eps_sp: float, eps_ts: float, self_mode: str | None, method: str = "spatial", M: int | None = None, k: int = 2, bound: str = "norm") -> DataFrame:
    """`kernel` for blocks that fit in memory as they are: a side that is bucketed by block is read where it lies. S needs no tier."""
    left, right = sided(r.select(*COLUMNS), "r").groupBy("r_block"), sided(s.select("block", "id", "x", "y", "series"), "s").groupBy("s_block")
    return left.cogroup(right).applyInArrow(_kernel(eps_sp, eps_ts, method, self_mode, M, k, bound), RESULT)


def _chunked(r: DataFrame, s: DataFrame, max_block: int) -> tuple[DataFrame, DataFrame]:
    """Chunk numbers _i (of R) and _j (of S) for dense blocks: each side is hashed into its chunks and repeated for the other's."""
    def counts(df: DataFrame, name: str) -> DataFrame:
        return df.groupBy("block").agg(F.count(F.lit(1)).alias(name)).where(F.col(name) > max_block)

    sides = counts(r, "_ni"), counts(s, "_nj")
    if sides[0].select("block").union(sides[1].select("block")).isEmpty():
        zero = F.lit(0)
        return r.withColumn("_i", zero).withColumn("_j", zero), s.withColumn("_i", zero).withColumn("_j", zero)
    chunks = [F.ceil(F.col(c) / max_block).cast("int").alias(c) for c in ("_ni", "_nj")]
    cuts = written(sides[0].join(sides[1], "block", "full").select("block", *chunks), "dense-blocks")

    def dealt(df: DataFrame, own: str, other: str, n_own: str, n_other: str) -> DataFrame:
        j = df.join(cuts, "block", "left").withColumn(own, F.pmod(F.xxhash64("id"), F.coalesce(F.col(n_own), F.lit(1))).cast("int"))
        return j.withColumn(other, F.explode(F.sequence(F.lit(0), F.coalesce(F.col(n_other), F.lit(1)) - 1))).drop("_ni", "_nj")
    return dealt(r, "_i", "_j", "_ni", "_nj"), dealt(s, "_j", "_i", "_nj", "_ni")


FORMS = {"relational": relational, "kernel": kernel}
