"""Distances and gaps, as column expressions for plans and as NumPy for blocks."""
from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import slack


def series_distance(a, b) -> Column:
    """Euclidean distance of two equally long arrays."""
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda p, q: (p - q) * (p - q)), F.lit(0.0), lambda s, v: s + v))


def series_within(a, b, eps: float) -> Column:
    """The distance where it is at most eps, else null; the sum stops growing once it is over."""
    limit = float(slack(eps)) ** 2
    total = F.aggregate(F.arrays_zip(F.col(a).alias("p"), F.col(b).alias("q")), F.lit(0.0), lambda s, v: F.when(s > limit, s).otherwise(s + (v["p"] - v["q"]) * (v["p"] - v["q"])))
    return F.when(F.sqrt(total) <= eps, F.sqrt(total))


def planar_distance(x1, y1, x2, y2) -> Column:
    dx, dy = F.col(x1) - F.col(x2), F.col(y1) - F.col(y2)
    return F.sqrt(dx * dx + dy * dy)


def hybrid_match(eps_sp: float, eps_ts: float, r: str = "r_", s: str = "s_") -> Column:
    """Both criteria; the series are only touched where the locations are near."""
    near = planar_distance(f"{r}x", f"{r}y", f"{s}x", f"{s}y") <= eps_sp
    return F.when(near, series_distance(f"{r}series", f"{s}series") <= eps_ts).otherwise(False)


def gap(lo1, hi1, lo2, hi2) -> Column:
    """Distance of two intervals."""
    return F.greatest(F.lit(0.0), lo1 - hi2, lo2 - hi1)


def box_gap(lo1, hi1, lo2, hi2, weights=None) -> Column:
    """Norm of per-axis interval gaps of two boxes given as arrays; `weights` multiply the squared gaps."""
    z = F.arrays_zip(F.col(lo1).alias("a"), F.col(hi1).alias("b"), F.col(lo2).alias("c"), F.col(hi2).alias("d"))
    g = F.transform(z, lambda v: F.pow(gap(v["a"], v["b"], v["c"], v["d"]), F.lit(2)))
    if weights is not None:
        g = F.zip_with(g, F.array(*[F.lit(float(w)) for w in weights]), lambda v, w: v * w)
    return F.sqrt(F.aggregate(g, F.lit(0.0), lambda s, v: s + v))


def rect_mindist(r: str = "r_", s: str = "s_") -> Column:
    """Least distance of two rectangles."""
    gx = gap(F.col(f"{r}xmin"), F.col(f"{r}xmax"), F.col(f"{s}xmin"), F.col(f"{s}xmax"))
    gy = gap(F.col(f"{r}ymin"), F.col(f"{r}ymax"), F.col(f"{s}ymin"), F.col(f"{s}ymax"))
    return F.sqrt(gx * gx + gy * gy)


def rect_buffer_intersects(eps: float, r: str = "r_", s: str = "s_") -> Column:
    """Whether a rectangle widened by eps on every side meets another."""
    e = F.lit(float(slack(eps)))
    return (
        (F.col(f"{r}xmin") - e <= F.col(f"{s}xmax")) & (F.col(f"{s}xmin") <= F.col(f"{r}xmax") + e)
        & (F.col(f"{r}ymin") - e <= F.col(f"{s}ymax")) & (F.col(f"{s}ymin") <= F.col(f"{r}ymax") + e)
    )


def z_normalize(series) -> Column:
    """Mean 0 and population deviation 1; a constant series becomes zeros."""
    def centred(a: Column) -> Column:
        n = F.size(a)
        mean = F.aggregate(a, F.lit(0.0), lambda s, v: s + v) / n
        off = F.transform(F.array(mean), lambda m: F.transform(a, lambda v: v - m))[0]
        def scaled(c: Column) -> Column:
            dev = F.sqrt(F.aggregate(c, F.lit(0.0), lambda s, v: s + v * v) / n)
            return F.transform(F.array(dev), lambda d: F.transform(c, lambda v: F.when(d > 1e-12, v / d).otherwise(0.0)))[0]
        return F.transform(F.array(off), scaled)[0]
    return F.transform(F.array(series), centred)[0]


def eps_to_corr(eps: float, n: int) -> float:
    """The correlation at a distance of z-normalised series of length n."""
    return 1 - eps * eps / (2 * n)


def corr_to_eps(corr: float, n: int) -> float:
    return math.sqrt(2 * n * (1 - corr))


# ---- NumPy blocks -------------------------------------------------------------------------------------------------


def matrix(column) -> np.ndarray:
    """An Arrow list column of equally long lists as an (n, length) matrix."""
    c = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    flat = c.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(c), -1) if len(c) else np.zeros((0, 0))


def lists(m: np.ndarray, null: np.ndarray | None = None) -> pa.Array:
    """The rows of a matrix as an Arrow list column; `null` marks rows that are null."""
    ends = np.arange(len(m) + 1, dtype=np.int32) * np.int32(m.shape[1])
    mask = pa.array(null) if null is not None and null.any() else None
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.ascontiguousarray(m).reshape(-1)), mask=mask)


def np_z_normalize(m: np.ndarray) -> np.ndarray:
    off = m - m.mean(1, keepdims=True)
    dev = np.sqrt((off * off).mean(1, keepdims=True))
    return np.where(dev > 1e-12, off / np.where(dev > 1e-12, dev, 1.0), 0.0)


class Screen:
    """Rows of series with what tells most pairs over `eps` apart without their distance: segment means, then products of whole rows."""

    def __init__(self, series: np.ndarray, w: int = 24):
        from .symbols import segment_bounds, segment_lengths

        n = series.shape[1]
        self.series, w = series, min(w, n)
        means = np.stack([series[:, a:b].mean(1) for a, b in segment_bounds(n, w)], 1) if n and len(series) else np.zeros((len(series), w))
        self.means = means * np.sqrt(np.array(segment_lengths(n, w), float)) if n else means
        self.squares = np.einsum("ij,ij->i", self.means, self.means)
        self.whole = np.einsum("ij,ij->i", series, series)


def maybe_alike(a: Screen, i, b: Screen, j, eps: float, live: np.ndarray) -> np.ndarray:
    """Of the pairs `live` of rows i and j those that may be within eps: bounds of their distance with room for rounding."""
    limit = slack(eps) ** 2
    for rows, squares in (("means", "squares"), ("whole", None)):
        p, q = (getattr(a, squares)[i], getattr(b, squares)[j]) if squares else (a.whole[i], b.whole[j])
        x, y = (a.means[i], b.means[j]) if rows == "means" else (a.series[i], b.series[j])
        room = 1e-9 * (1 + (p.max(initial=0.0) + q.max(initial=0.0)))
        live = live & (p[:, None] + q - 2 * (x @ y.T) <= limit + room)
        if np.count_nonzero(live) * 20 < live.size:
            break
    return live


def pair_distances(a: np.ndarray, b: np.ndarray, eps: float) -> tuple[np.ndarray, np.ndarray]:
    """Distances of paired rows and whether they are within eps; rows over eps on a quarter of the axes stop there."""
    limit, n = slack(eps) ** 2, a.shape[1]
    total, live = np.zeros(len(a)), np.arange(len(a))
    for k in range(0, n, max(1, n // 4)):
        d = a[live, k : k + max(1, n // 4)] - b[live, k : k + max(1, n // 4)]
        total[live] += np.einsum("ij,ij->i", d, d)
        live = live[total[live] <= limit]
    within = np.zeros(len(a), bool)
    within[live] = True
    d = np.sqrt(total)
    return d, within & (d <= eps)


#: Pairs whose distances are computed in one go.
GO = 100_000


def matched(R: list, i: np.ndarray, S: list, j: np.ndarray, eps_sp: float, eps_ts: float, self_mode: str | None) -> list[tuple]:
    """(r ids, s ids, d_sp, d_ts) of the pairs of rows i of R and j of S within both thresholds; a side is (ids, x, y, Screen)."""
    d = np.sqrt((R[1][i][:, None] - S[1][j]) ** 2 + (R[2][i][:, None] - S[2][j]) ** 2)
    near = d <= eps_sp
    if self_mode:
        near &= (R[0][i][:, None] != S[0][j]) if self_mode == "ordered" else (R[0][i][:, None] < S[0][j])
    if not near.any():
        return []
    at, to = np.nonzero(maybe_alike(R[3], i, S[3], j, eps_ts, near))
    out = []
    for a in range(0, len(at), GO):
        p, q = at[a : a + GO], to[a : a + GO]
        dist, ok = pair_distances(R[3].series[i[p]], S[3].series[j[q]], eps_ts)
        out.append((R[0][i[p]][ok], S[0][j[q]][ok], d[p, q][ok], dist[ok]))
    return out


def refine(pairs: DataFrame, eps_sp: float, eps_ts: float, extra: list[str] = ()) -> DataFrame:
    """r_id, s_id, d_sp, d_ts of candidate rows (r_*, s_*) that meet both criteria: locations in the plan, series in Arrow batches."""
    near = pairs.withColumn("d_sp", planar_distance("r_x", "r_y", "s_x", "s_y")).where(F.col("d_sp") <= eps_sp)
    extra = list(extra)
    near = near.select("r_id", "s_id", "d_sp", *extra, "r_series", "s_series")
    fields = {f.name: f.dataType.simpleString() for f in near.schema}
    schema = "r_id long, s_id long, d_sp double, d_ts double" + "".join(f", {c} {fields[c]}" for c in extra)

    def work(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            d, ok = pair_distances(matrix(batch.column("r_series")), matrix(batch.column("s_series")), eps_ts)
            if ok.any():
                mask = pa.array(ok)
                cols = [batch.column(c).filter(mask) for c in ("r_id", "s_id", "d_sp")] + [pa.array(d[ok])] + [batch.column(c).filter(mask) for c in extra]
                yield pa.RecordBatch.from_arrays(cols, ["r_id", "s_id", "d_sp", "d_ts", *extra])

    return near.mapInArrow(work, schema)


def self_mode_filter(mode: str | None) -> Column:
    """'ordered': both (a, b) and (b, a); 'unordered': a < b; None: two different datasets."""
    if mode is None:
        return F.lit(True)
    return F.col("r_id") != F.col("s_id") if mode == "ordered" else F.col("r_id") < F.col("s_id")


def sided(df: DataFrame, side: str) -> DataFrame:
    return df.select(*[F.col(c).alias(f"{side}_{c}") for c in df.columns])
