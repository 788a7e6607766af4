"""Home partitions: a dataset stored once by cell, each partition with its local index, for queries with any thresholds.

A row is one partition: a cell, or a chunk of a cell with over `MAX_BLOCK` objects, with the objects' arrays and their
index packed as bytes. Tables are bucketed by partition number, so joins of partitions, summaries of them and the
selection of survivors read them in place: only what a query finds or ships is exchanged.
"""
from __future__ import annotations

import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.kernels import matrix, sided
from ..sources.tables import freed, made, shared_dir, written
from . import blockjoin, grid as grids
from .localindex import LocalIndex

PACKED = "home long, cell long, chunk int, chunks int, n long, length int, ids binary, xs binary, ys binary, series binary, tree binary"
#: Chunks that a cell may have: the partition number is cell * CHUNKS + chunk.
CHUNKS = 1 << 20
#: Dense cells up to which their numbers are broadcast.
FEW_CELLS = 1_000_000


def _pack(method: str, M: int | None, k: int):
    def work(key, table):
        table = table.sort_by("id")
        ids, x, y, series = table.column("id").to_numpy(), table.column("x").to_numpy(), table.column("y").to_numpy(), matrix(table.column("series"))
        first = {c: table.column(c)[0].as_py() for c in ("cell", "chunk", "chunks")}
        tree = LocalIndex.build(x, y, series, method, M, k).to_bytes()
        row = {"home": key[0].as_py(), **first, "n": len(ids), "length": series.shape[1], "ids": ids.tobytes(), "xs": x.tobytes(), "ys": y.tobytes(), "series": np.ascontiguousarray(series).tobytes(), "tree": tree}
        kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int32()] + [pa.binary()] * 5
        return pa.table({c: pa.array([v], t) for (c, v), t in zip(row.items(), kinds)})

    return work


def unpacked(row: dict) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """ids, x, y and the series matrix of a partition."""
    return np.frombuffer(row["ids"], np.int64), np.frombuffer(row["xs"]), np.frombuffer(row["ys"]), np.frombuffer(row["series"]).reshape(-1, row["length"])


def placed(df: DataFrame, grid: grids.UniformGrid, max_block: int | None = None) -> DataFrame:
    """(home, cell, chunk, chunks, id, x, y, series): the partition that each object is in; a cell with over `max_block` objects is cut into chunks by id."""
    most = max_block or blockjoin.MAX_BLOCK
    celled = grids.assign_cell(df.select(F.col("id").cast("long").alias("id"), "x", "y", "series"), grid)
    counts = celled.groupBy("cell").agg(F.count(F.lit(1)).alias("_n"))
    few = 0
    if (counts.agg(F.max("_n")).first()[0] or 0) > most:
        dense = written(counts.where(F.col("_n") > most).select("cell", F.ceil(F.col("_n") / most).cast("int").alias("chunks")), "dense-cells")
        few = dense.count()
    if few:
        celled = celled.join(F.broadcast(dense) if few <= FEW_CELLS else dense, "cell", "left")
        celled = celled.withColumn("chunks", F.coalesce("chunks", F.lit(1))).withColumn("chunk", F.pmod(F.xxhash64("id"), F.col("chunks")).cast("int"))
    else:
        celled = celled.withColumn("chunks", F.lit(1)).withColumn("chunk", F.lit(0))
    return celled.withColumn("home", F.col("cell") * CHUNKS + F.col("chunk")).select("home", "cell", "chunk", "chunks", "id", "x", "y", "series")


def packed(df: DataFrame, grid: grids.UniformGrid, method: str = "spatial", M: int | None = None, k: int = 2, buckets: int | None = None, max_block: int | None = None) -> DataFrame:
    """One row a partition of `df`; one exchange."""
    rows = placed(df, grid, max_block)
    return rows.repartition(buckets or default_buckets(df.sparkSession), "home").groupBy("home").applyInArrow(_pack(method, M, k), PACKED)


def default_buckets(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def store(df: DataFrame, grid: grids.UniformGrid, table: str | None = None, method: str = "spatial", M: int | None = None, k: int = 2, buckets: int | None = None, max_block: int | None = None) -> DataFrame:
    """Store the partitions as a table bucketed by partition (without a name: one of its own in the shared folder) and read it."""
    spark, buckets = df.sparkSession, buckets or default_buckets(df.sparkSession)
    writer = packed(df, grid, method, M, k, buckets, max_block).write.mode("overwrite").bucketBy(buckets, "home").sortBy("home")
    if table is None:
        table = f"home_{uuid.uuid4().hex}"
        writer = writer.option("path", made(f"{shared_dir(spark)}/{table}"))
    with freed(spark):
        writer.saveAsTable(table)
    return spark.table(table)


def local_pairs(r: DataFrame, s: DataFrame) -> DataFrame:
    """Rows (r_*, s_*) of partitions of the same cell: in place, but for cells in chunks, whose chunks are dealt out to meet each other."""
    if (r.select("chunks").union(s.select("chunks")).agg(F.max("chunks")).first()[0] or 0) <= 1:
        return sided(r, "r").join(sided(s, "s").hint("merge"), F.col("r_home") == F.col("s_home"))
    dense = written(r.where("chunks > 1").select("cell").union(s.where("chunks > 1").select("cell")).distinct(), "dense-homes")
    few = dense.count()
    known = F.broadcast(dense) if few <= FEW_CELLS else dense
    plain = [sided(d.join(known, "cell", "left_anti"), side) for d, side in ((r, "r"), (s, "s"))]
    counts = [d.join(known, "cell", "left_semi").select("cell", F.col("chunks").alias(n)).distinct() for d, n in ((s, "_s"), (r, "_r"))]
    left, right = (d.join(c, "cell").withColumn(other, F.explode(F.sequence(F.lit(0), F.col(n) - 1))).withColumnRenamed("chunk", own).drop(n) for d, c, n, own, other in ((r, counts[0], "_s", "i", "j"), (s, counts[1], "_r", "j", "i")))
    left, right = sided(left, "r"), sided(right, "s")
    met = left.join(right, (F.col("r_cell") == F.col("s_cell")) & (F.col("r_i") == F.col("s_i")) & (F.col("r_j") == F.col("s_j")))
    out = plain[0].join(plain[1].hint("merge"), F.col("r_home") == F.col("s_home"))
    return out.select(*_BOTH).unionByName(met.select(*_BOTH))


_BOTH = [f"{side}_{c}" for side in "rs" for c in ("length", "ids", "xs", "ys", "series", "tree")]


def local_join(r: DataFrame, s: DataFrame, eps_sp: float, eps_ts: float, self_mode: str | None = "ordered", bound: str = "norm") -> DataFrame:
    """The local tier over stored partitions (r_id, s_id, d_sp, d_ts, tier), by the indexes stored with them."""

    def work(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                row = {c: batch.column(c)[k].as_py() for c in batch.schema.names}
                (R, a), (S, b) = (((lambda d: (unpacked(d), LocalIndex.from_bytes(d["tree"])))({c: row[f"{side}_{c}"] for c in ("length", "ids", "xs", "ys", "series", "tree")})) for side in "rs")
                found = blockjoin.matches(R, S, a, b, eps_sp, eps_ts, self_mode, bound)
                if found:
                    yield from blockjoin.result(found, ["partition"] * len(found)).to_batches()

    return local_pairs(r, s).select(*_BOTH).mapInArrow(work, blockjoin.RESULT)
