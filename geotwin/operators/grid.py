"""Disjoint space partitions, and the blocks around their borders."""
from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Directions to the eight neighbours; the first four share a side, the others a corner.
DIRECTIONS = [(1, 0), (-1, 0), (0, 1), (0, -1), (1, 1), (1, -1), (-1, 1), (-1, -1)]


@dataclass(frozen=True)
class UniformGrid:
    """g x g square cells over an extent; half-open cells, and what lies beyond the extent belongs to the nearest cell."""

    x0: float
    y0: float
    side: float
    g: int

    @classmethod
    def over(cls, x0: float, y0: float, x1: float, y1: float, g: int) -> UniformGrid:
        return cls(float(x0), float(y0), max(float(x1) - float(x0), float(y1) - float(y0), 1e-9) / g, g)

    @classmethod
    def fit(cls, g: int, *datasets: DataFrame) -> UniformGrid:
        """The joint extent of the datasets, one aggregate each."""
        rows = [d.agg(F.min("x"), F.min("y"), F.max("x"), F.max("y")).first() for d in datasets]
        rows = [r for r in rows if r[0] is not None] or [(0.0, 0.0, 1.0, 1.0)]
        return cls.over(min(r[0] for r in rows), min(r[1] for r in rows), max(r[2] for r in rows), max(r[3] for r in rows), g)

    def axis(self, v: Column, lo: float) -> Column:
        return F.greatest(F.lit(0), F.least(F.lit(self.g - 1), F.floor((v - F.lit(lo)) / F.lit(self.side)))).cast("long")

    def column(self) -> Column:
        return self.axis(F.col("x"), self.x0)

    def row(self) -> Column:
        return self.axis(F.col("y"), self.y0)

    def key(self, cx: Column, cy: Column) -> Column:
        return (cy * F.lit(self.g) + cx).cast("long")


def assign_cell(df: DataFrame, grid: UniformGrid) -> DataFrame:
    return df.withColumn("cell", grid.key(grid.column(), grid.row()))


def _borders(grid: UniformGrid) -> dict[int, Column]:
    """Distance of a point to the right, left, top and bottom border of its cell, by axis and sign."""
    left = F.lit(grid.x0) + F.col("_cx") * F.lit(grid.side)
    low = F.lit(grid.y0) + F.col("_cy") * F.lit(grid.side)
    return {"x": (left + F.lit(grid.side) - F.col("x"), F.col("x") - left), "y": (low + F.lit(grid.side) - F.col("y"), F.col("y") - low)}


def check_side(grid: UniformGrid, eps_sp: float) -> None:
    if eps_sp > grid.side and grid.g > 1:
        raise ValueError(f"eps_sp {eps_sp} is over the cell side {grid.side:.6g}: matches could lie beyond the neighbours; use fewer cells or tiered.join_replicated")


def blocks(df: DataFrame, grid: UniformGrid, eps_sp: float, side: str) -> DataFrame:
    """`df` once for each block it is in, with block (the same number for R's block and the facing one of S) and tier.

    A block number is (home cell of R, direction from R to S); direction 0 is the cell itself. R's rows are in the
    bands and boxes of their own cell; S's rows are in those that face them, so one equi-join meets all block pairs.
    """
    check_side(grid, eps_sp)
    e = F.lit(eps_sp * (1 + 1e-12) + 1e-9)
    d = df.withColumn("_cx", grid.column()).withColumn("_cy", grid.row())
    border, options = _borders(grid), [F.struct(F.lit(0).alias("dir"), F.col("_cx").alias("hx"), F.col("_cy").alias("hy"))]
    for k, (dx, dy) in enumerate(DIRECTIONS):
        near = F.lit(True)
        for axis, step in (("x", dx), ("y", dy)):
            if step:
                near = near & (border[axis][0 if step > 0 else 1] <= e)
        nx, ny = F.col("_cx") + dx, F.col("_cy") + dy
        inside = (nx >= 0) & (nx < grid.g) & (ny >= 0) & (ny < grid.g)
        # S in direction k of its own cell faces the R cell there; seen from R that is the opposite direction
        back = DIRECTIONS.index((-dx, -dy))
        option = F.struct(F.lit(k + 1).alias("dir"), F.col("_cx").alias("hx"), F.col("_cy").alias("hy")) if side == "r" else F.struct(F.lit(back + 1).alias("dir"), nx.alias("hx"), ny.alias("hy"))
        options.append(F.when(near & inside, option))
    kept = d.withColumn("_b", F.explode(F.filter(F.array(*options), lambda o: o.isNotNull())))
    tier = F.when(F.col("_b.dir") == 0, "partition").when(F.col("_b.dir") <= 4, "band").otherwise("box")
    number = grid.key(F.col("_b.hx"), F.col("_b.hy")) * 16 + F.col("_b.dir")
    return kept.withColumn("block", number.cast("long")).withColumn("tier", tier).drop("_cx", "_cy", "_b")


def np_borders(grid: UniformGrid, cell: int, x: np.ndarray, y: np.ndarray, eps_sp: float) -> list[tuple[int, np.ndarray, int, int]]:
    """For a cell's objects: (direction from 1, which of them are near that border, own block, facing block).

    The own block is the number that `blocks` gives these rows as a side R, the facing block the one as a side S.
    """
    e, cx, cy = eps_sp * (1 + 1e-12) + 1e-9, cell % grid.g, cell // grid.g
    left, low = grid.x0 + cx * grid.side, grid.y0 + cy * grid.side
    border = {"x": (left + grid.side - x, x - left), "y": (low + grid.side - y, y - low)}
    out = []
    for k, (dx, dy) in enumerate(DIRECTIONS):
        nx, ny = cx + dx, cy + dy
        if not (0 <= nx < grid.g and 0 <= ny < grid.g):
            continue
        near = np.ones(len(x), bool)
        for axis, step in (("x", dx), ("y", dy)):
            if step:
                near &= border[axis][0 if step > 0 else 1] <= e
        if near.any():
            back = DIRECTIONS.index((-dx, -dy))
            out.append((k + 1, near, cell * 16 + k + 1, (ny * grid.g + nx) * 16 + back + 1))
    return out


def tier_of(direction: int) -> str:
    return "partition" if direction == 0 else "band" if direction <= 4 else "box"


def replicas(df: DataFrame, grid: UniformGrid, eps_sp: float) -> DataFrame:
    """`df` once for each cell that its eps-buffer meets, in `block`: any eps, also over the cell side."""
    e = F.lit(eps_sp * (1 + 1e-12) + 1e-9)
    span = lambda c, lo: F.sequence(grid.axis(F.col(c) - e, lo), grid.axis(F.col(c) + e, lo))
    out = df.withColumn("_cx", F.explode(span("x", grid.x0))).withColumn("_cy", F.explode(span("y", grid.y0)))
    return out.withColumn("block", grid.key(F.col("_cx"), F.col("_cy"))).drop("_cx", "_cy")


def suggest_g(n_objects: int, extent: float, eps_sp: float, per_cell: int = 100_000, cores: int = 1) -> int:
    """Cells an axis: about `per_cell` objects in each, work for all cores, and no side under eps_sp."""
    wanted = max(1.0, n_objects / per_cell, min(cores * 3.0, n_objects / 1000))
    return max(1, min(math.ceil(math.sqrt(wanted)), int(extent // eps_sp) if eps_sp > 0 else 1 << 15))


class QuadGrid:
    """Cells of unequal depth, from counts on a fine grid: a cell with too many objects is split in four, down to the fine cells."""

    def __init__(self, fine: UniformGrid, depth: int, leaves: list[tuple[int, int, int]]):
        self.fine, self.depth, self.leaves = fine, depth, leaves

    @classmethod
    def from_counts(cls, df: DataFrame, max_per_cell: int, max_depth: int = 6, extent: tuple | None = None) -> QuadGrid:
        fine = UniformGrid.over(*extent, 1 << max_depth) if extent else UniformGrid.fit(1 << max_depth, df)
        counts = np.zeros((1 << max_depth, 1 << max_depth), np.int64)
        for r in df.groupBy(fine.column().alias("cx"), fine.row().alias("cy")).count().collect():  # at most 4^max_depth rows
            counts[r.cy, r.cx] = r["count"]
        leaves, todo = [], [(0, 0, 0)]
        while todo:
            d, cx, cy = todo.pop()
            w = 1 << (max_depth - d)
            if d == max_depth or counts[cy * w : (cy + 1) * w, cx * w : (cx + 1) * w].sum() <= max_per_cell:
                leaves.append((d, cx, cy))
            else:
                todo += [(d + 1, 2 * cx + i, 2 * cy + j) for i in (0, 1) for j in (0, 1)]
        return cls(fine, max_depth, sorted(leaves))

    def _map(self) -> np.ndarray:
        """The leaf number of each fine cell."""
        out = np.zeros((self.fine.g, self.fine.g), np.int64)
        for k, (d, cx, cy) in enumerate(self.leaves):
            w = 1 << (self.depth - d)
            out[cy * w : (cy + 1) * w, cx * w : (cx + 1) * w] = k
        return out

    def place(self, df: DataFrame, eps_sp: float | None = None) -> DataFrame:
        """`df` with `block`, the leaf that holds the object; with eps_sp once for each leaf that its buffer meets."""
        shared = df.sparkSession.sparkContext.broadcast(self._map())  # 4^depth numbers
        grid, names = self.fine, df.columns

        def work(batches):
            where = shared.value
            for batch in batches:
                x, y = (batch.column(c).to_numpy() for c in ("x", "y"))
                cell = lambda v, lo: np.clip(np.floor((v - lo) / grid.side).astype(np.int64), 0, grid.g - 1)
                if eps_sp is None:
                    rows, found = np.arange(len(x)), where[cell(y, grid.y0), cell(x, grid.x0)]
                else:
                    e = eps_sp * (1 + 1e-12) + 1e-9
                    box = [cell(x - e, grid.x0), cell(x + e, grid.x0), cell(y - e, grid.y0), cell(y + e, grid.y0)]
                    each = [np.unique(where[c : d + 1, a : b + 1]) for a, b, c, d in zip(*box)]
                    rows, found = np.repeat(np.arange(len(x)), [len(k) for k in each]), np.concatenate(each) if each else np.zeros(0, np.int64)
                taken = batch.take(pa.array(rows))
                yield pa.RecordBatch.from_arrays([*taken.columns, pa.array(found)], [*names, "block"])

        from pyspark.sql import types as T

        return df.mapInArrow(work, T.StructType([*df.schema.fields, T.StructField("block", T.LongType())]))
