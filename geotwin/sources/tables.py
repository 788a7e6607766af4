"""Reading and writing of tables, series in wide files, and stored partition indexes."""
from __future__ import annotations

import contextlib
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_any(spark: SparkSession, fmt: str, path: str, schema=None, **options) -> DataFrame:
    """CSV, JSON, ORC, text or Parquet with a given schema, so that no file is read twice to infer one."""
    reader = spark.read.format(fmt).options(**({"header": "true"} if fmt == "csv" else {}) | options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def write_any(df: DataFrame, fmt: str, path: str, **options) -> None:
    df.write.mode("overwrite").format(fmt).options(**({"header": "true"} if fmt == "csv" else {}) | options).save(path)


def from_wide(df: DataFrame, value_columns: list[str], id: str = "id", x: str = "x", y: str = "y") -> DataFrame:
    """Point-file rows (id, x, y, one column a value) as objects."""
    series = F.array(*[F.col(c).cast("double") for c in value_columns])
    return df.select(F.col(id).cast("long").alias("id"), F.col(x).cast("double").alias("x"), F.col(y).cast("double").alias("y"), series.alias("series"))


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share (without a scheme: one of the default file system); a local one is made only where the session names none."""
    import tempfile

    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        root = "file://" + tempfile.mkdtemp(prefix="shared-")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


#: Whether files of exchanges go as soon as the execution that made them ends.
FREED = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Where this process has written intermediate tables.
_MADE: list[str] = []


def clear(spark: SparkSession) -> int:
    """Delete the tables that `written` has made in this process, when no result built on them is wanted any more; how many."""
    return _deleted(spark, list(_MADE))


def _deleted(spark: SparkSession, paths: list[str]) -> int:
    n = 0
    for uri in paths:
        path = spark._jvm.org.apache.hadoop.fs.Path(uri)
        n += path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
        _MADE.remove(uri)
    return n


def written(df: DataFrame, name: str) -> DataFrame:
    """`df` as a table in the shared folder: lineage is cut, and a lost executor loses nothing."""
    import uuid

    path = made(f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}")
    with freed(df.sparkSession):
        df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def made(path: str) -> str:
    """The path of an intermediate table, noted for `clear`."""
    _MADE.append(path)
    return path


@contextlib.contextmanager
def freed(spark: SparkSession):
    """For writing a table, which needs its exchanges no more once it is there."""
    before = spark.conf.get(FREED, None)
    spark.conf.set(FREED, "true")
    try:
        yield
    finally:
        spark.conf.unset(FREED) if before is None else spark.conf.set(FREED, before)


def alone(spark: SparkSession, run: Callable[[], DataFrame], name: str) -> DataFrame:
    """The result of `run` as a table; the tables that it made on its way are deleted."""
    before = set(_MADE)
    out = written(run(), name)
    _deleted(spark, [p for p in _MADE[:-1] if p not in before])
    return out


def mbr_as_wkt(xmin: str, ymin: str, xmax: str, ymax: str):
    """A rectangle as well-known text."""
    corner = lambda a, b: F.concat_ws(" ", F.col(a).cast("string"), F.col(b).cast("string"))
    return F.concat(F.lit("POLYGON(("), F.concat_ws(", ", corner(xmin, ymin), corner(xmax, ymin), corner(xmax, ymax), corner(xmin, ymax), corner(xmin, ymin)), F.lit("))"))


def point_as_geojson(x: str = "x", y: str = "y"):
    return F.to_json(F.struct(F.lit("Point").alias("type"), F.array(x, y).alias("coordinates")))
