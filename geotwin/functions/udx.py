"""User-defined forms of the kernels: Arrow scalar, grouped aggregate, and table functions; and the hybrid join in SQL text."""
from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.DoubleType())
def series_distance_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    """The kernel form of the series distance, batch by batch."""
    if not len(a):
        return pd.Series([], dtype="float64")
    d = np.stack(a.to_numpy()) - np.stack(b.to_numpy())
    return pd.Series(np.sqrt(np.einsum("ij,ij->i", d, d)))


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def upper_envelope_udaf(series: pd.Series) -> list:
    """The upper envelope of a group, as an aggregate."""
    return np.stack(series.to_numpy()).max(axis=0).tolist()


@F.udtf(returnType=T.StructType([T.StructField("cx", T.LongType()), T.StructField("cy", T.LongType())]))
class NeighbourCells:
    """The cells that the buffer of a point meets, on square cells of a side."""

    def eval(self, x: float, y: float, eps: float, side: float):
        for cx in range(int((x - eps) // side), int((x + eps) // side) + 1):
            for cy in range(int((y - eps) // side), int((y + eps) // side) + 1):
                yield cx, cy


@F.udtf(returnType=T.StructType([T.StructField("r_id", T.LongType()), T.StructField("s_id", T.LongType()), T.StructField("d_sp", T.DoubleType()), T.StructField("d_ts", T.DoubleType())]))
class HybridBlockJoin:
    """The hybrid join of the rows (side 'r' or 's', id, x, y, series) of each partition of a TABLE argument, by a local index of the method."""

    def __init__(self):
        self.rows, self.asked = {"r": [], "s": []}, None

    def eval(self, row, eps_sp: float, eps_ts: float, method: str):
        self.asked = eps_sp, eps_ts, method
        self.rows[row["side"]].append((row["id"], row["x"], row["y"], row["series"]))

    def terminate(self):
        from ..operators import blockjoin
        from ..operators.localindex import LocalIndex

        if not self.rows["r"] or not self.rows["s"]:
            return
        eps_sp, eps_ts, method = self.asked
        sides = [tuple(np.array(c, np.int64 if k == 0 else float) for k, c in enumerate(zip(*self.rows[side]))) for side in "rs"]
        trees = [LocalIndex.build(*d[1:], method) for d in sides]
        for part in blockjoin.matches(*sides, *trees, eps_sp, eps_ts, None, "norm"):
            yield from zip(*(c.tolist() for c in part))


def block_view(spark: SparkSession, name: str, R, S, eps_sp: float, grid) -> None:
    """A view of both datasets' rows by block (block, side, id, x, y, series), for `hybrid_block_join`: R in its cells, S in those that its buffers meet."""
    from ..operators import grid as grids

    r = grids.assign_cell(R, grid).withColumnRenamed("cell", "block").withColumn("side", F.lit("r"))
    s = grids.replicas(S, grid, eps_sp).withColumn("side", F.lit("s"))
    r.select("block", "side", "id", "x", "y", "series").unionByName(s.select("block", "side", "id", "x", "y", "series")).createOrReplaceTempView(name)


def register(spark: SparkSession) -> None:
    spark.udtf.register("hybrid_block_join", HybridBlockJoin)
    spark.udf.register("series_distance", series_distance_udf)
    spark.udtf.register("neighbour_cells", NeighbourCells)


def hybrid_join_sql(r: str, s: str, eps_sp: float, eps_ts: float) -> str:
    """The hybrid join of two views as one SQL text: replication over cells by the table function, an equi-join, both criteria."""
    side = max(eps_sp * 4, 1e-9)
    cells = f"SELECT {{0}}.*, c.cx, c.cy FROM {{0}}, LATERAL neighbour_cells({{0}}.x, {{0}}.y, DOUBLE({{1}}), DOUBLE({side})) c"
    return (
        f"WITH rc AS ({cells.format(r, 0.0)}), sc AS ({cells.format(s, eps_sp)}) "
        "SELECT rc.id AS r_id, sc.id AS s_id, sqrt(pow(rc.x - sc.x, 2) + pow(rc.y - sc.y, 2)) AS d_sp, series_distance(rc.series, sc.series) AS d_ts "
        f"FROM rc JOIN sc ON rc.cx = sc.cx AND rc.cy = sc.cy WHERE sqrt(pow(rc.x - sc.x, 2) + pow(rc.y - sc.y, 2)) <= {eps_sp} AND series_distance(rc.series, sc.series) <= {eps_ts}"
    )


