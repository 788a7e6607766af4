"""The data model: objects with a planar location and a series, and the pairs that joins return."""
from __future__ import annotations

import weakref

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

GEO_SERIES = T.StructType([
    T.StructField("id", T.LongType(), False),
    T.StructField("x", T.DoubleType(), False),
    T.StructField("y", T.DoubleType(), False),
    T.StructField("series", T.ArrayType(T.DoubleType(), False), False),
])
#: Columns of a join's result, beside tier and phase where a grid is used.
PAIRS = ["r_id", "s_id", "d_sp", "d_ts"]


def slack(eps: float) -> float:
    """A bound is compared with this, so rounding can't prune an exact answer."""
    return eps * (1 + 1e-12) + 1e-12


#: DataFrames that a join has found fit, and their length, so that further joins of the same ones don't look again.
_FIT: weakref.WeakKeyDictionary = weakref.WeakKeyDictionary()


def _finite(c: Column) -> Column:
    return c.isNotNull() & ~F.isnan(c) & (F.abs(c) < float("inf"))


def _good() -> Column:
    good = F.col("id").isNotNull() & _finite(F.col("x")) & _finite(F.col("y")) & F.col("series").isNotNull() & F.forall("series", _finite)
    return F.coalesce(good, F.lit(False))


def validate(df: DataFrame, length: int, on_bad: str = "raise") -> DataFrame:
    """Rows fit for a join: finite coordinates, `length` finite values, no null, no id twice. 'drop' removes bad rows (of equal ids all)."""
    flagged = df.withColumn("_fit", _good() & (F.size("series") == length))
    twice = df.where(F.col("id").isNotNull()).groupBy("id").agg(F.count(F.lit(1)).alias("_n")).where("_n > 1").select("id")
    repeated = not twice.isEmpty()
    if on_bad == "raise":
        bad = flagged.where(~F.coalesce("_fit", F.lit(False))).count()
        if bad or repeated:
            raise ValueError(f"{bad} rows have nulls, values that are not finite or a wrong length; ids {'repeat' if repeated else 'are unique'}")
        return df
    kept = flagged.where("_fit").drop("_fit")
    return kept.join(twice, "id", "left_anti") if repeated else kept


def checked(*datasets: DataFrame, on_bad: str = "raise") -> tuple[DataFrame, ...]:
    """The datasets, fit for a join with each other; the entry of every join.

    A bad row has a null or repeated id, a null or infinite coordinate or value or NaN, a null series, or one whose
    length is not that of the others. 'raise' (one narrow aggregate a dataset) fails if there is one; 'drop' leaves out
    bad rows, of a repeated id all, and of unequal lengths all but the most frequent one (of ties the longer); 'trust'
    looks at nothing. Columns other than id, x, y and series do no harm and don't come out of a join.
    """
    if on_bad == "trust" or (all(d in _FIT for d in datasets) and len({_FIT[d] for d in datasets} - {None}) <= 1):
        return datasets
    once = list({id(d): d for d in datasets}.values())
    lengths: dict[int, int] = {}
    if on_bad == "raise":
        for d in once:
            rows = d.select("id", F.size("series").alias("n"), _good().alias("good")).groupBy("id").agg(F.count(F.lit(1)).alias("c"), F.min("n").alias("lo"), F.max("n").alias("hi"), F.count_if(~F.col("good")).alias("bad"))
            r = rows.agg(F.sum("bad").alias("bad"), F.max(F.when(F.col("id").isNotNull(), F.col("c"))).alias("times"), F.min("lo").alias("lo"), F.max("hi").alias("hi")).first()
            lengths |= {n: 1 for n in (r.lo, r.hi) if n is not None}
            if r.bad or (r.times or 0) > 1 or len(lengths) > 1:
                raise ValueError(f"{r.bad} rows have nulls or values that are not finite; ids {'repeat' if (r.times or 0) > 1 else 'are unique'}; lengths {sorted(lengths)}")
        fit = {id(d): d for d in once}
    else:
        for d in once:
            for r in d.where(_good()).groupBy(F.size("series").alias("n")).agg(F.count(F.lit(1)).alias("c")).collect():  # one row a length
                lengths[r.n] = lengths.get(r.n, 0) + r.c
        length = max(lengths, key=lambda n: (lengths[n], n), default=0)
        fit = {id(d): validate(d, length, "drop") for d in once}
    out = tuple(fit[id(d)] for d in datasets)
    for d in out:
        _FIT[d] = max(lengths, key=lambda n: (lengths[n], n), default=None)
    return out
