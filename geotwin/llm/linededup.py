"""Line deduplication by a sharded minimal perfect hash over distinct line hashes.

Every document's distinct long lines become 128-bit hashes, aggregated (with map-side combine) to the rows, the
smallest and the largest doc_id of each. A shard holds the hashes with one remainder: a minimal perfect hash over
their first halves indexes arrays of fingerprints (the second halves), counts and first documents. Documents send
each distinct line's hash to its shard, which probes its arrays and answers only for lines to drop; texts themselves
move once, to meet those answers. Lines in more than HOT_SHARE of all line rows, of which there can be few, form a
shard that is broadcast, so no shard gets a flood of probes for one line.

A shard task first meets its arrays, then streams its probes: its memory does not grow with the number of probes, and
a task takes SHARDS_A_TASK shards one after the other.

Defined results: a null or empty text is one empty line; a null doc_id counts as the largest id, and all rows without
one as one document; rows with equal doc_id are one document; lines under 10 code points stay; an empty table gives no
rows. Answers go to rows by doc_id and, for rows without one, by a hash of the text, so these are no single key.
"""
from __future__ import annotations

import hashlib
import math
import struct

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import text_or_empty, written
from .mph import MinimalHash

MIN_CODE_POINTS = 10
KEYS_A_SHARD = 200_000
HOT_SHARE = 1 / 4096
SHARDS_A_TASK = 16
_SPACE = b" \t\n\x0b\x0c\r"
_LAST = (1 << 63) - 1


def line_key(line: bytes) -> bytes | None:
    """The stripped line with A-Z lower-cased, None if it is too short to count."""
    key = line.strip(_SPACE).lower()
    if len(key) < MIN_CODE_POINTS or (len(key) < 4 * MIN_CODE_POINTS and len(key.decode("utf-8", "replace")) < MIN_CODE_POINTS):
        return None
    return key


def _hashes(text: bytes) -> list[bytes | None]:
    out = []
    for line in text.split(b"\n"):
        key = line_key(line)
        out.append(None if key is None else xxhash.xxh3_128_digest(key))
    return out


def _ids(docs: DataFrame) -> DataFrame:
    """d, the document; r, which rows with d an answer is for; t, the text's bytes."""
    d = F.col("doc_id").cast("long")
    t = text_or_empty().cast("binary")
    return docs.select(F.coalesce(d, F.lit(_LAST)).alias("d"), F.when(d.isNull(), F.xxhash64(t)).otherwise(F.lit(0)).alias("r"), t.alias("t"))


def _line_rows(docs: DataFrame, skip: list[bytes] = ()) -> DataFrame:
    """(a, b, d, r): both halves of the hash of each distinct counted line of each document, without the lines in `skip`."""
    skip = frozenset(skip)

    def work(batches):
        for batch in batches:
            raw, counts = [], []
            for t in batch.column("t").to_pylist():
                found = set(_hashes(t))
                found.discard(None)
                found -= skip
                raw.extend(found)
                counts.append(len(found))
            h = np.frombuffer(b"".join(raw), ">u8").astype(np.uint64).view(np.int64).reshape(-1, 2)
            d, r = (np.repeat(c, counts) for c in _columns(batch, "d", "r"))
            yield pa.RecordBatch.from_arrays([pa.array(h[:, 0]), pa.array(h[:, 1]), pa.array(d), pa.array(r)], ["a", "b", "d", "r"])

    return _ids(docs).mapInArrow(work, "a long, b long, d long, r long")


class Shard:
    """Arrays behind a minimal perfect hash: fingerprint, count of documents (1 if only one holds the line), first document."""

    def __init__(self, index: MinimalHash, prints: np.ndarray, counts: np.ndarray, first: np.ndarray):
        self.index, self.prints, self.counts, self.first = index, prints, counts, first

    @classmethod
    def build(cls, a: np.ndarray, b: np.ndarray, counts: np.ndarray, first: np.ndarray) -> Shard:
        # equal first halves of different hashes are told apart by mixing in the second half
        index = MinimalHash.build(_joined(a, b))
        at = index(_joined(a, b))
        order = np.empty(len(at), np.int64)
        order[at] = np.arange(len(at))
        return cls(index, b.view(np.uint64)[order], np.minimum(counts, 2**32 - 1).astype(np.uint32)[order], first[order])

    def drops(self, a: np.ndarray, b: np.ndarray, d: np.ndarray) -> np.ndarray:
        """Whether document d loses the line: at least two documents hold it and d is not the first."""
        if not len(self.prints):
            return np.zeros(len(a), bool)
        at = self.index(_joined(a, b))
        known = (at >= 0) & (self.prints[at] == b.view(np.uint64))
        return known & (self.counts[at] > 1) & (self.first[at] < d)

    def to_bytes(self) -> bytes:
        return b"".join((struct.pack("<Q", len(self.prints)), self.index.to_bytes(), self.prints.tobytes(), self.counts.tobytes(), self.first.tobytes()))

    @classmethod
    def from_bytes(cls, raw: bytes) -> Shard:
        (n,) = struct.unpack_from("<Q", raw)
        index, used = MinimalHash.from_bytes(raw[8:])
        at = 8 + used
        return cls(index, np.frombuffer(raw, np.uint64, n, at), np.frombuffer(raw, np.uint32, n, at + 8 * n), np.frombuffer(raw, np.int64, n, at + 12 * n))


def _joined(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return a.view(np.uint64) ^ (b.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15))


def _columns(table, *names) -> list[np.ndarray]:
    return [np.ascontiguousarray(table.column(n).to_numpy(zero_copy_only=False) if isinstance(table, pa.RecordBatch) else table.column(n).to_numpy(), dtype=np.int64) for n in names]


def line_index(docs: DataFrame) -> tuple[DataFrame, int, list]:
    """(shard, arrays) as a written table, the number of shards, and the rows (a, b, n, first) of hot lines."""
    counted = written(_line_rows(docs).groupBy("a", "b").agg(F.count(F.lit(1)).alias("n"), F.min("d").alias("first"), F.max("d").alias("last")), "lines")
    size = counted.agg(F.count(F.lit(1)).alias("keys"), F.sum("n").alias("rows")).first()
    shards = max(1, math.ceil((size["keys"] or 0) / KEYS_A_SHARD))
    hot = counted.where((F.col("n") > max(64.0, (size["rows"] or 0) * HOT_SHARE)) & (F.col("first") < F.col("last"))).select("a", "b", "n", "first").collect()  # fewer than 1 / HOT_SHARE

    def build(key, table):
        a, b, n, first = _columns(table, "a", "b", "n", "first")
        return pa.table({"shard": pa.array([key[0].as_py()], pa.int32()), "arrays": pa.array([Shard.build(a, b, n, first).to_bytes()], pa.binary())})

    n = F.when(F.col("first") < F.col("last"), F.greatest(F.lit(2), F.col("n"))).otherwise(1).cast("long")
    keyed = counted.select(F.pmod("a", F.lit(shards)).cast("int").alias("shard"), "a", "b", n.alias("n"), "first")
    return written(keyed.groupBy("shard").applyInArrow(build, "shard int, arrays binary"), "line-index"), shards, hot


def _answers(docs: DataFrame, index: DataFrame, shards: int, hot: list) -> DataFrame:
    """(d, r, drops), a written table: the first hash halves of the lines that rows (d, r) lose, by probing the shards."""
    skip = [np.array([r.a, r.b], np.int64).astype(">i8").tobytes() for r in hot]
    probes = _line_rows(docs, skip).select(F.pmod("a", F.lit(shards)).cast("int").alias("shard"), F.lit(1).alias("kind"), "a", "b", "d", "r", F.lit(None).cast("binary").alias("arrays"))
    arrays = index.select("shard", F.lit(0).alias("kind"), *[F.lit(0).cast("long").alias(c) for c in "abdr"], "arrays")
    dealt = arrays.unionByName(probes).repartition(max(-(-shards // SHARDS_A_TASK), int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))), "shard").sortWithinPartitions("shard", "kind")

    def probe(batches):
        own, arrays = None, None
        for batch in batches:
            shard, kind = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("shard", "kind"))
            cuts = [0, *(np.flatnonzero((shard[1:] != shard[:-1]) | (kind[1:] != kind[:-1])) + 1).tolist(), batch.num_rows]
            for x, y in zip(cuts, cuts[1:]):
                if x == y:
                    continue
                if kind[x] == 0:
                    own, arrays = shard[x], Shard.from_bytes(batch.column("arrays")[x].as_py())
                    continue
                if own != shard[x]:
                    raise RuntimeError("a shard's arrays are missing")
                a, b, d, r = _columns(batch.slice(x, y - x), "a", "b", "d", "r")
                gone = arrays.drops(a, b, d)
                if gone.any():
                    yield pa.RecordBatch.from_arrays([pa.array(c[gone]) for c in (d, r, a)], ["d", "r", "a"])

    found = dealt.mapInArrow(probe, "d long, r long, a long")
    # a table of its own: the join below can then split a document of very many rows while it runs
    return written(found.groupBy("d", "r").agg(F.collect_set("a").alias("drops")), "answers")


def _deduplicated(docs: DataFrame, columns: list[str], finish, schema: T.StructType) -> DataFrame:
    """finish(batch of `columns`, texts, [(kept bytes, lines, dropped)]) for all rows, once the answers are in."""
    index, shards, hot = line_index(docs)
    answers = _answers(docs, index, shards, hot)
    rows = np.array([[r.a, r.b, max(2, r.n), r.first] for r in hot], np.int64).reshape(-1, 4)
    hot_shard = docs.sparkSession.sparkContext.broadcast(Shard.build(*np.ascontiguousarray(rows.T)).to_bytes())  # fewer than 1 / HOT_SHARE lines
    hot_keys = frozenset(np.array(r[:2], np.int64).astype(">i8").tobytes() for r in rows)

    def work(batches):
        shard = Shard.from_bytes(hot_shard.value)
        for batch in batches:
            docs_, texts, drops = (batch.column(len(columns) + k).to_pylist() for k in range(3))
            hashes = [_hashes(t) for t in texts]
            asked = [(i, h) for i, hs in enumerate(hashes) for h in hs if h in hot_keys]
            h = np.frombuffer(b"".join(h for _, h in asked), ">i8").astype(np.int64).reshape(-1, 2)
            gone = shard.drops(np.ascontiguousarray(h[:, 0]), np.ascontiguousarray(h[:, 1]), np.array([docs_[i] for i, _ in asked], np.int64))
            hot_gone = {pair for pair, g in zip(asked, gone) if g}
            results = []
            for i, (t, hs) in enumerate(zip(texts, hashes)):
                lines, answers_ = t.split(b"\n"), set(drops[i] or ())
                kept = [x for x, h in zip(lines, hs) if h is None or not (int.from_bytes(h[:8], "big", signed=True) in answers_ or (i, h) in hot_gone)]
                results.append((b"\n".join(kept), len(lines), len(lines) - len(kept)))
            yield finish(batch, results)

    d, t = F.col("doc_id").cast("long"), text_or_empty().cast("binary")
    wide = docs.select(*columns, F.coalesce(d, F.lit(_LAST)).alias("__d"), F.when(d.isNull(), F.xxhash64(t)).otherwise(F.lit(0)).alias("__r"), t.alias("__t"))
    joined = wide.join(answers.toDF("__d", "__r", "__drops").hint("shuffle_hash"), ["__d", "__r"], "left")
    return joined.select(*columns, "__d", "__t", "__drops").mapInArrow(work, schema)


def deduplicate(docs: DataFrame) -> DataFrame:
    """The documents with the lines that an earlier document holds taken out; n_chars, where it is, counts what is left."""
    columns = docs.columns

    def finish(batch, results):
        cols = []
        for k, c in enumerate(columns):
            if c == "text":
                cols.append(pa.array([r[0] for r in results], pa.string()))
            elif c == "n_chars":
                cols.append(pa.array([len(r[0].decode("utf-8", "replace")) for r in results], pa.int64()).cast(batch.column(k).type))
            else:
                cols.append(batch.column(k))
        return pa.RecordBatch.from_arrays(cols, columns)

    return _deduplicated(docs, columns, finish, docs.schema)


def line_digest(docs: DataFrame) -> DataFrame:
    """doc_id, n_lines, n_dropped and kept_sha256 of every row."""

    def finish(batch, results):
        return pa.RecordBatch.from_arrays(
            [batch.column(0), pa.array([r[1] for r in results], pa.int64()), pa.array([r[2] for r in results], pa.int64()), pa.array([hashlib.sha256(r[0]).hexdigest() for r in results], pa.string())],
            ["doc_id", "n_lines", "n_dropped", "kept_sha256"],
        )

    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    schema = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("n_lines", T.LongType()), T.StructField("n_dropped", T.LongType()), T.StructField("kept_sha256", T.StringType())])
    return _deduplicated(ids, ["doc_id"], finish, schema)


ORACLE_SQL = """
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
l AS (SELECT rid, doc_id, unnest(ls) AS line, generate_subscripts(ls, 1) AS i FROM d),
k AS (SELECT *, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM l),
s AS (SELECT key, min(doc_id) AS first FROM k WHERE length(key) >= 10 GROUP BY key HAVING min(doc_id) < max(doc_id)),
f AS (SELECT k.*, s.first IS NOT NULL AND s.first < k.doc_id AS gone FROM k LEFT JOIN s USING (key))
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (gone) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (NOT gone), '')) AS kept_sha256
FROM f GROUP BY rid, doc_id
"""
