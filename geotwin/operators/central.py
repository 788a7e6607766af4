"""Joins with one index over each whole dataset, and the product they are measured against.

Every join first sees to bad rows (`model.checked`, by `on_bad`); an empty side gives no pairs.
"""
from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernels import refine
from ..functions.symbols import segment_lengths
from ..model import checked
from . import descent, trees


def length_of(df: DataFrame) -> int:
    row = df.select(F.size("series")).first()
    return row[0] if row else 1


def join_cartesian(R: DataFrame, S: DataFrame, eps_sp: float, eps_ts: float, self_mode: str | None = "ordered", on_bad: str = "raise") -> DataFrame:
    """The baseline: the locations of every pair are examined, block by block, and the series of blocks that hold near objects."""
    R, S = checked(R, S, on_bad=on_bad)
    return descent.product_join(*_both(R, S, trees.build_spatial), eps_sp, eps_ts, self_mode)


def join_spatial(R, S, eps_sp, eps_ts, self_mode="ordered", m=10, M=50, spatial_test="mindist", prune_mixed=True, on_bad="raise") -> DataFrame:
    R, S = checked(R, S, on_bad=on_bad)
    left, right = _both(R, S, lambda d: trees.build_spatial(d, m, M))
    return descent.frontier_join(left, right, descent.prune_spatial(eps_sp, spatial_test), eps_sp, eps_ts, self_mode, prune_mixed)


def join_symbolic(R, S, eps_sp, eps_ts, self_mode="ordered", w=8, M=250, max_bits=8, prune_mixed=True, on_bad="raise") -> DataFrame:
    R, S = checked(R, S, on_bad=on_bad)
    n = length_of(R)
    left, right = _both(R, S, lambda d: trees.build_symbolic(d, n, w, M, max_bits))
    return descent.frontier_join(left, right, descent.prune_symbolic(eps_ts, segment_lengths(n, w)), eps_sp, eps_ts, self_mode, prune_mixed)


def join_envelope(R, S, eps_sp, eps_ts, self_mode="ordered", m=10, M=50, k=2, bound="norm", spatial_test="buffer", prune_mixed=True, on_bad="raise") -> DataFrame:
    R, S = checked(R, S, on_bad=on_bad)
    left, right = _both(R, S, lambda d: trees.build_envelope(d, m, M, k))
    return descent.frontier_join(left, right, descent.prune_envelope(eps_sp, eps_ts, length_of(R), bound, spatial_test), eps_sp, eps_ts, self_mode, prune_mixed)


def _both(R, S, build):
    left = build(R)
    return left, left if S is R else build(S)


METHODS = {"cartesian": join_cartesian, "spatial": join_spatial, "symbolic": join_symbolic, "envelope": join_envelope}


def series_only(R: DataFrame, S: DataFrame, eps_ts: float, self_mode: str | None = "ordered", on_bad: str = "raise") -> DataFrame:
    """Similar series wherever they are: the symbol tree join without a distance limit."""
    return join_symbolic(R, S, float(1e18), eps_ts, self_mode, on_bad=on_bad)


__all__ = ["METHODS", "join_cartesian", "join_envelope", "join_spatial", "join_symbolic", "length_of", "refine", "series_only"]
