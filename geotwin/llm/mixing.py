"""Mixing of sources to target weights by Poisson replication, in DataFrame functions only.

A source's target repetition rate is its target weight times all rows, over its own rows. Each row gets the number
of copies that inverts a Poisson distribution of that mean at a value from 0 to 1 hashed from the seed and doc_id, so
the draw is the same in every run and on every cluster. Copies are dealt to partitions by a hash of seed, doc_id,
text, copy and the input partition, and sorted by it: a global shuffle. Rows without an id, or with one id, are so
spread like any others, and even equal rows go to as many partitions as they come from.

Defined results: a null source is a source of its own; weights of absent sources are ignored and sources without a
weight get none; rows with equal doc_id get equal counts; a row without doc_id draws by `null` and its text's MD5 (a
null text by that of an empty one), so equal such rows get equal counts; an empty table gives no rows; all columns of
the input are kept.
"""
from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import join_stats, written

SEED = 17
#: Without given weights a source's weight is its row count to this power.
TEMPERATURE = 0.5
_NULL = "\x00"


def unit_hash(*parts: Column | str | int) -> Column:
    """A value in [0, 1) from the first 52 bits of an MD5 of the parts."""
    return hash_52(*parts) / F.lit(float(1 << 52))


def hash_52(*parts) -> Column:
    text = F.concat_ws(":", *[F.coalesce(p.cast("string"), F.lit("null")) if isinstance(p, Column) else F.lit(str(p)) for p in parts])
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 13), 16, 10).cast("long")


def poisson_inverse(u: Column, rate: Column) -> Column:
    """The least k whose cumulative probability exceeds u, for a Poisson distribution of mean `rate`."""
    top = F.greatest(F.lit(20), F.ceil(rate + 12 * F.sqrt(rate) + 20)).cast("int")  # the tail beyond has no mass in 52 bits
    start = F.struct(F.exp(-rate).alias("p"), F.exp(-rate).alias("c"), F.lit(0).alias("n"))
    step = lambda a, k: F.struct((a["p"] * rate / k).alias("p"), (a["c"] + a["p"] * rate / k).alias("c"), (a["n"] + F.when(a["c"] <= u, 1).otherwise(0)).alias("n"))
    return F.aggregate(F.sequence(F.lit(1), top), start, step, lambda a: a["n"])


def copies_of(seed: int, key: Column, rate: Column) -> Column:
    """Poisson count for a row: means over 500 (exp would vanish) are a sum of independent equal parts."""
    parts = F.greatest(F.lit(1), F.ceil(rate / 500)).cast("int")
    part = lambda j: poisson_inverse(F.when(j == 0, unit_hash(seed, key)).otherwise(unit_hash(seed, key, j)), rate / parts)
    return F.aggregate(F.transform(F.sequence(F.lit(0), parts - 1), part), F.lit(0), lambda a, x: a + x)


def rates(docs: DataFrame, weights: dict[str | None, float] | None = None, temperature: float = TEMPERATURE) -> DataFrame:
    """_source, _rows and _rate, one row a source."""
    counts = written(docs.select(F.coalesce(F.col("source").cast("string"), F.lit(_NULL)).alias("_source")).groupBy("_source").agg(F.count(F.lit(1)).alias("_rows")), "sources")
    if weights is None:
        weighed = counts.withColumn("_weight", F.pow(F.col("_rows").cast("double"), F.lit(temperature)))
    else:
        given = F.create_map(*[F.lit(x) for k, v in weights.items() for x in (_NULL if k is None else k, float(v))])
        weighed = counts.withColumn("_weight", F.coalesce(F.try_element_at(given, F.col("_source")), F.lit(0.0)))
    total = weighed.agg(F.sum("_rows").alias("n"), F.sum("_weight").alias("w")).first()  # one row
    return weighed.select("_source", "_rows", (F.lit(float(total.n or 0)) * F.col("_weight") / F.lit(float(total.w or 1)) / F.col("_rows")).alias("_rate"))


def replicate(docs: DataFrame, weights: dict[str | None, float] | None = None, seed: int = SEED, temperature: float = TEMPERATURE) -> DataFrame:
    """The copies of all rows, with their columns, `copy` (from 1) and `copies` (a clash with an input column takes the name with _ behind)."""
    table = written(rates(docs, weights, temperature), "rates")
    name = lambda n: n + "_" if n in docs.columns else n
    text = F.coalesce(F.col("text").cast("string"), F.lit("")) if "text" in docs.columns else F.lit("")
    key = F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("null:"), F.md5(text.cast("binary"))))
    # the tie-breaker depends on a row's content and input partition alone, so a repeated task deals its rows as before
    keyed = docs.withColumns({"_source": F.coalesce(F.col("source").cast("string"), F.lit(_NULL)), "_key": key, "_tie": F.xxhash64(text, F.spark_partition_id())})
    drawn = join_stats(keyed, table, "_source", "_rows").withColumn("_n", copies_of(seed, F.col("_key"), F.col("_rate")))
    copies = drawn.where("_n > 0").withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_n"))))
    copies = copies.withColumn("_order", hash_52(seed, "order", F.col("_key"), F.col("_tie"), F.col("_copy")))
    dealt = copies.repartition("_order").sortWithinPartitions("_order")
    return dealt.select(*docs.columns, F.col("_copy").alias(name("copy")), F.col("_n").alias(name("copies")))


def mix_documents(docs: DataFrame) -> DataFrame:
    rows = docs.select("doc_id", "source", "text")
    return replicate(rows).select("doc_id", "source", "copy", "copies", F.sha2(F.col("text").cast("string").cast("binary"), 256).alias("text_sha256"))


ORACLE_SQL = """
WITH RECURSIVE s AS (SELECT source, count(*) AS n FROM documents GROUP BY source),
t AS (SELECT sum(n) AS n, sum(pow(n, 0.5)) AS w FROM s),
r AS (SELECT s.source, CAST(t.n AS DOUBLE) * pow(s.n, 0.5) / t.w / s.n AS rate FROM s, t),
cdf(source, rate, k, p, c) AS (
  SELECT source, rate, 0, exp(-rate), exp(-rate) FROM r
  UNION ALL SELECT source, rate, k + 1, p * rate / (k + 1), c + p * rate / (k + 1) FROM cdf WHERE k < 20 + ceil(rate + 12 * sqrt(rate) + 20)),
u AS (SELECT row_number() OVER () AS rid, doc_id, source, text, CAST(CAST('0x' || substr(md5('17:' || coalesce(CAST(doc_id AS VARCHAR), 'null:' || md5(coalesce(text, '')))), 1, 13) AS BIGINT) AS DOUBLE) / 4503599627370496.0 AS u FROM documents),
k AS (SELECT rid, u.doc_id, u.source, u.text, count(*) FILTER (c <= u) AS copies FROM u JOIN cdf ON u.source IS NOT DISTINCT FROM cdf.source GROUP BY ALL)
SELECT doc_id, source, CAST(unnest(range(1, copies + 1)) AS INTEGER) AS copy, CAST(copies AS INTEGER) AS copies, sha256(text) AS text_sha256 FROM k
"""
