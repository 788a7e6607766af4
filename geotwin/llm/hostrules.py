"""Host-level quality rules, in DataFrame functions only.

Base counts of every text come from one scan without a shuffle: words, symbols, repeated lines, and words inside
three-word windows that occur again in the text (window hashes sorted within the row). Rule failures are then
aggregated by host, each host's failure rate is shrunk towards all hosts' by a beta prior fitted by moments, and a
host whose shrunk rate passes `HOST_LIMIT` rejects all its documents.

Defined results: a null text has no words and fails; a null host gets no verdict, so base rules alone decide; null
doc_ids and repeated rows are kept as they are; an empty table gives no rows; other columns are not read.
"""
from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import join_stats, text_or_empty, written

SPACE = " \t\n\x0b\x0c\r"
SPACES = r"[\x20\x09-\x0D]+"
SYMBOLS = "#*$%&|<>"
MIN_WORDS, MAX_REPEATED = 50, 50
HOST_LIMIT = 0.5


def _bound(value: Column, use) -> Column:
    """use(value) with `value` computed once for the row."""
    return F.transform(F.array(value), use)[0]


def repeated_words(words: Column) -> Column:
    """Words inside three-word windows that occur twice or more."""

    def positions(s: Column) -> Column:
        again = F.filter(s, lambda x, k: F.coalesce(x["h"] == F.get(s, k - 1)["h"], F.lit(False)) | F.coalesce(x["h"] == F.get(s, k + 1)["h"], F.lit(False)))
        return F.sort_array(F.transform(again, lambda x: x["i"]))

    windows = F.arrays_zip(words.alias("a"), F.slice(words, 2, F.size(words)).alias("b"), F.slice(words, 3, F.size(words)).alias("c"))
    hashes = F.transform(F.slice(windows, 1, F.size(words) - 2), lambda x, i: F.struct(F.xxhash64(x["a"], x["b"], x["c"]).alias("h"), i.alias("i")))
    covered = lambda p: F.aggregate(F.transform(p, lambda x, k: F.least(F.lit(3), F.coalesce(F.get(p, k + 1) - x, F.lit(3)))), F.lit(0), lambda a, x: a + x)
    return F.when(F.size(words) < 3, 0).otherwise(_bound(F.sort_array(hashes), lambda s: _bound(positions(s), covered))).cast("long")


def base_counts(docs: DataFrame) -> DataFrame:
    """doc_id, source and the base counts and flags of every row."""
    t = docs.select("doc_id", F.col("source").cast("string").alias("source"), text_or_empty().alias("_t"))
    t = t.withColumn("_trim", F.btrim("_t", F.lit(SPACE)))
    words = F.when(F.col("_trim") == "", F.array().cast("array<string>")).otherwise(F.split("_trim", SPACES))
    t = t.withColumn("_words", words)
    lines = F.filter(F.split("_t", "\n"), lambda x: F.btrim(x, F.lit(SPACE)) != "")
    length = lambda dropped: F.char_length(F.translate("_t", dropped, ""))
    t = t.select(
        "doc_id", "source",
        F.size("_words").cast("long").alias("n_words"),
        length(SPACE).cast("long").alias("word_chars"),
        (F.char_length("_t") - length(SYMBOLS)).cast("long").alias("n_symbols"),
        _bound(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines"),
        _bound(F.col("_words"), repeated_words).alias("n_repeat_words"),
    )
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEATED * F.col("n_words"))
    return t.withColumn("base_failed", failed)


def host_rates(base: DataFrame) -> DataFrame:
    """For each host: rows, failures of each rule and of any, and the failure rate shrunk by the beta prior of all hosts."""
    n = lambda c: F.sum(c.cast("long"))
    hosts = base.where(F.col("source").isNotNull()).groupBy("source").agg(
        F.count(F.lit(1)).alias("host_rows"), n(F.col("n_words") < MIN_WORDS).alias("few_words"),
        n(100 * F.col("n_repeat_words") > MAX_REPEATED * F.col("n_words")).alias("repeats"), n(F.col("base_failed")).alias("failures"),
    )
    hosts = written(hosts, "hosts")
    rate = F.col("failures") / F.col("host_rows")
    m, v = hosts.agg(F.avg(rate), F.var_pop(rate)).first()  # one row
    weight = max(m * (1 - m) / v - 1, 0.0) if v else 0.0
    return hosts.withColumn("host_rate", (F.col("failures") + F.lit(float((m or 0) * weight))) / (F.col("host_rows") + F.lit(float(weight))))


def judged(base: DataFrame, limit: float = HOST_LIMIT) -> DataFrame:
    """`base` (a written table) with host_rate and kept."""
    rates = written(host_rates(base).select("source", "host_rows", "host_rate"), "host-rates")
    out = join_stats(base, rates, "source", "host_rows")
    return out.withColumn("kept", ~F.col("base_failed") & F.coalesce(F.col("host_rate") <= limit, F.lit(True))).drop("host_rows")


def judge_documents(docs: DataFrame) -> DataFrame:
    out = judged(written(base_counts(docs), "base-counts"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


ORACLE_SQL = r"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, source, coalesce(text, '') AS t FROM documents),
w AS (SELECT rid, unnest(ws) AS w, generate_subscripts(ws, 1) AS i FROM (SELECT rid, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS ws FROM d)),
win AS (SELECT rid, i, w, lead(w) OVER o AS w2, lead(w, 2) OVER o AS w3 FROM w WINDOW o AS (PARTITION BY rid ORDER BY i)),
again AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, w, w2, w3) AS c FROM win WHERE w3 IS NOT NULL) WHERE c >= 2),
covered AS (SELECT rid, count(DISTINCT i + k) AS n FROM again, (VALUES (0), (1), (2)) AS v(k) GROUP BY rid),
n AS (SELECT rid, count(*) AS n_words, sum(length(w)) AS word_chars FROM w GROUP BY rid),
l AS (SELECT rid, count(*) - count(DISTINCT line) AS n_dup FROM (SELECT rid, unnest(string_split(t, chr(10))) AS line FROM d) WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY rid),
base AS (
  SELECT doc_id, source, coalesce(n_words, 0) AS n_words, coalesce(word_chars, 0) AS word_chars,
         length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) AS n_symbols, coalesce(n_dup, 0) AS n_dup_lines, coalesce(covered.n, 0) AS n_repeat_words
  FROM d LEFT JOIN n USING (rid) LEFT JOIN l USING (rid) LEFT JOIN covered USING (rid)),
flagged AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM base),
hosts AS (SELECT source, count(*) AS rows_, count(*) FILTER (base_failed) AS f FROM flagged WHERE source IS NOT NULL GROUP BY source),
prior AS (SELECT m, CASE WHEN v > 0 THEN greatest(m * (1 - m) / v - 1, 0.0) ELSE 0.0 END AS weight FROM (SELECT avg(f / rows_) AS m, var_pop(f / rows_) AS v FROM hosts)),
rates AS (SELECT source, (f + m * weight) / (rows_ + weight) AS host_rate FROM hosts, prior)
SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols,
       CAST(n_dup_lines AS BIGINT) AS n_dup_lines, CAST(n_repeat_words AS BIGINT) AS n_repeat_words, base_failed,
       NOT base_failed AND coalesce(host_rate <= 0.5, true) AS kept
FROM flagged LEFT JOIN rates USING (source)
"""
