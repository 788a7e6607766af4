"""Envelopes: pointwise bounds of sets of series, their merging, clustering and deviation."""
from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .kernels import box_gap


def group_envelopes(df: DataFrame, *keys: str, series: str = "series") -> DataFrame:
    """The envelope (lo, hi) of each group's series: bounds by position, so a group of any size is combined before it moves.

    Series without values bring nothing; a null value bounds nothing, NaN counts as the largest value.
    """
    by_place = df.select(*keys, F.posexplode(series).alias("_at", "_v")).groupBy(*keys, "_at").agg(F.min("_v").alias("_lo"), F.max("_v").alias("_hi"))
    placed = F.sort_array(F.collect_list(F.struct("_at", "_lo", "_hi")))  # one entry a position
    return by_place.groupBy(*keys).agg(placed.alias("_b")).select(*keys, F.col("_b._lo").alias("lo"), F.col("_b._hi").alias("hi"))


def merge(bands) -> tuple[Column, Column]:
    """(lo, hi) around an array of envelopes."""
    lows, highs = F.transform(bands, lambda b: b["lo"]), F.transform(bands, lambda b: b["hi"])
    fold = lambda arrays, pick: F.aggregate(F.slice(arrays, 2, F.size(arrays)), F.get(arrays, F.lit(0)), lambda a, v: F.zip_with(a, v, lambda p, q: pick(p, q)))
    return fold(lows, F.least), fold(highs, F.greatest)


def scale(bound: str, n: int) -> float:
    """What the norm of the gaps is multiplied with: 'norm' 1 (tightest), 'rms' 1/sqrt(n), 'mean' 1/n. All bound the distance from below."""
    return {"norm": 1.0, "rms": n**-0.5, "mean": 1.0 / n}[bound]


def envelope_gap(lo1, hi1, lo2, hi2, n: int, bound: str = "norm") -> Column:
    return box_gap(lo1, hi1, lo2, hi2) * scale(bound, n)


def bands_gap(bands1: str, bands2: str, n: int, bound: str = "norm") -> Column:
    """The least deviation over all pairs of envelopes of two nodes."""
    def norm(p: Column, q: Column) -> Column:
        z = F.arrays_zip(p["lo"].alias("a"), p["hi"].alias("b"), q["lo"].alias("c"), q["hi"].alias("d"))
        return F.sqrt(F.aggregate(z, F.lit(0.0), lambda s, v: s + F.pow(F.greatest(F.lit(0.0), v["a"] - v["d"], v["c"] - v["b"]), F.lit(2))))
    return F.array_min(F.transform(bands1, lambda p: F.array_min(F.transform(bands2, lambda q: norm(p, q))))) * scale(bound, n)


# ---- NumPy blocks -------------------------------------------------------------------------------------------------


def kmeans(points: np.ndarray, k: int, iterations: int = 10) -> np.ndarray:
    """Cluster numbers by Lloyd's steps from a farthest-first start at the first row: the same for the same rows in the same order."""
    k = min(k, len(points))
    centres = points[:1]
    while len(centres) < k:
        far = ((points[:, None] - centres) ** 2).sum(-1).min(1)
        if far.max() == 0:
            break
        centres = np.concatenate((centres, points[far.argmax()][None]))
    own = np.zeros(len(points), int)
    for _ in range(iterations):
        new = ((points[:, None] - centres) ** 2).sum(-1).argmin(1)
        centres = np.array([points[new == c].mean(0) if (new == c).any() else centres[c] for c in range(len(centres))])
        if (new == own).all():
            break
        own = new
    return own


def np_bands(lo: np.ndarray, hi: np.ndarray, k: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """k envelopes around envelopes (series: lo is hi), clustered by their joint bounds."""
    own = np.zeros(len(lo), int) if k == 1 else kmeans(lo if lo is hi else np.concatenate((lo, hi), 1), k)
    return [(lo[own == c].min(0), hi[own == c].max(0)) for c in np.unique(own)]


def np_bands_gap(a: list, b: list) -> float:
    """Least norm of gaps over pairs of envelopes."""
    return min(float(np.sqrt((np.maximum(0, np.maximum(la - hb, lb - ha)) ** 2).sum())) for la, ha in a for lb, hb in b)
