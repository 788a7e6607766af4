"""What the training-data operators share: reading, the shared folder, and cutting of lineage."""
from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that one slice of an Arrow batch holds at most (a single longer text makes a slice of its own).
SLICE_BYTES = 4 << 20


#: Bytes of an Arrow batch between Spark and a Python worker: both sides hold some batches of every running task.
BATCH_BYTES = 4 << 20


def small_batches(spark: SparkSession) -> None:
    """Lower the session's Arrow batch size to BATCH_BYTES, if it is larger (a run-time setting), so long texts don't fill memory."""
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    size, unit = re.match(r"(\d+)\s*([kmgt]?)", spark.conf.get(name).lower()).groups()
    if int(size) << {"": 0, "k": 10, "m": 20, "g": 30, "t": 40}[unit] > BATCH_BYTES:
        spark.conf.set(name, str(BATCH_BYTES))


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, with its scheme; only where the session names none (tests) a local one is set.

    A folder named without a scheme is one of the cluster's default file system, as for Spark itself.
    """
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        root = "file://" + tempfile.mkdtemp(prefix="shared-")
        spark.sparkContext.setCheckpointDir(root)
    if "://" in root:
        return root.rstrip("/")
    path = spark._jvm.org.apache.hadoop.fs.Path(root)
    return _with_authority(str(path.getFileSystem(spark._jsc.hadoopConfiguration()).makeQualified(path).toString()))


def _with_authority(uri: str) -> str:
    """file:/x as file:///x, which readers outside Hadoop take too."""
    scheme, rest = uri.rstrip("/").split(":", 1)
    return f"{scheme}://{rest}" if not rest.startswith("//") else f"{scheme}:{rest}"


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


#: Where this process has written intermediate tables.
_MADE: list[str] = []


def written(df: DataFrame, name: str, partition_by: list[str] | None = None) -> DataFrame:
    """Write `df` to a table in the shared folder and read it back: lineage is cut, and any executor can be lost."""
    spark = df.sparkSession
    small_batches(spark)
    path = new_path(spark, name)
    _MADE.append(path)
    writer = df.write.mode("overwrite")
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
    return spark.read.schema(df.schema).parquet(path) if not partition_by else spark.read.parquet(path)


def written_with(df: DataFrame, name: str, *measures: Column) -> tuple[DataFrame, dict]:
    """`written`, and aggregates of the rows, observed while they are written: no job of their own."""
    seen = Observation()
    table = written(df.observe(seen, *measures), name)
    return table, seen.get


def clear(spark: SparkSession) -> int:
    """Delete the tables that `written` has made in this process, when no result built on them is wanted any more; how many."""
    paths, n = list(_MADE), 0
    for uri in paths:
        path = spark._jvm.org.apache.hadoop.fs.Path(uri)
        n += path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
        _MADE.remove(uri)
    return n


def text_or_empty(text: str = "text") -> Column:
    return F.coalesce(F.col(text).cast("string"), F.lit(""))


def slices(texts: list, limit: int = SLICE_BYTES):
    """Index ranges of `texts` (str or bytes) whose sizes add up to `limit` at most, in order."""
    start = size = 0
    for i, t in enumerate(texts):
        n = len(t)
        if size and size + n > limit:
            yield start, i
            start, size = i, 0
        size += n
    if start < len(texts):
        yield start, len(texts)


#: Rows and key bytes up to which a statistics table counts as small enough to broadcast.
SMALL_ROWS, SMALL_BYTES = 20_000, 4 << 20
#: A key with more than this share of all rows is hot: there are fewer than 1 / HOT_SHARE such keys.
HOT_SHARE = 1 / 256


def stats_size(key: str, count: str) -> tuple[Column, ...]:
    """What `join_stats` asks of a statistics table: rows, bytes of keys, rows counted."""
    return F.count(F.lit(1)).alias("n"), F.sum(F.octet_length(F.col(key).cast("string"))).alias("b"), F.sum(count).alias("rows")


def join_stats(df: DataFrame, stats: DataFrame, key: str, count: str, how: str = "left", size: dict | None = None) -> DataFrame:
    """Left or inner join of `df` with one row a key, `stats` (a written table): broadcast behind a check of its size, else split.

    Beyond the check, rows of hot keys meet the few rows of hot keys by broadcast, and only the others are shuffled, so
    no key brings more than HOT_SHARE of all rows to a task. A null key matches nothing. `size`: `stats_size`, if known.
    """
    size = size or stats.agg(*stats_size(key, count)).first().asDict()
    if size["n"] <= SMALL_ROWS and (size["b"] or 0) <= SMALL_BYTES:
        return df.join(F.broadcast(stats), key, how)
    hot = stats.where(F.col(count) > size["rows"] * HOT_SHARE)
    keys = [r[0] for r in hot.select(key).collect()]  # fewer than 1 / HOT_SHARE
    if not keys:
        return df.join(stats, key, how)
    is_hot = F.coalesce(F.col(key).isin(keys), F.lit(False))
    return df.where(is_hot).join(F.broadcast(hot), key, how).unionByName(df.where(~is_hot).join(stats, key, how))
