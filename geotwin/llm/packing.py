"""Packing of token sequences into fixed windows by non-negative least squares.

Documents become token ids and an end id, cut at multiples of the window, so only last pieces are shorter than a
window. Which combinations of lengths fill windows is decided on the histogram of lengths alone, which has at most
`window` bins at any corpus size: combinations of one to three lengths with sum `window` are enumerated, repeat
counts are solved by non-negative least squares against the histogram, rounded down, and what is left is packed
greedily, again on counts. Pieces are then ranked within their length, in parallel, and a piece's rank gives its
sequence and offset by arithmetic. No task ever holds all pieces of one length.

Defined results: a null or empty text is the end id alone; rows with equal or null doc_id are packed like any
other row; an empty table gives no rows; columns other than doc_id and text are not read.
"""
from __future__ import annotations

import bisect
import math
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import slices, text_or_empty, written
from .tokens import encoder, tokenizer_path

WINDOW = 2048
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"
PIECES_WITH_IDS = PIECES + ", ids binary"
#: Pieces that one ranking task orders, about.
PIECES_A_BUCKET = 50_000
#: Bounds of the solver on the driver, not of the data: how many lengths, by count, the third place of a combination may
#: have, and how often coordinate descent passes over all counts. What the solution leaves over is packed greedily.
HEAVY_LENGTHS = 8
SWEEPS = 40


def token_pieces(docs: DataFrame, window: int = WINDOW, end_id: int = 1, tokenizer: str | None = None, with_ids: bool = False) -> DataFrame:
    """One row for each piece of at most `window` ids; pieces of a document are cut at multiples of `window`."""
    path = tokenizer or tokenizer_path()
    end = np.uint32(end_id).tobytes()

    def cut(batches):
        enc = encoder(path)
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for a, b in slices(texts, 1 << 20):
                rows = []
                for doc, raw in zip(ids[a:b], enc.encode_many(texts[a:b])):
                    raw += end
                    n = len(raw) // 4
                    for s in range(0, n, window):
                        part = raw[4 * s : 4 * (s + window)]
                        rows.append((doc, s, len(part) // 4, zlib.crc32(part), n) + ((part,) if with_ids else ()))
                cols = list(zip(*rows))
                kinds = [pa.int64()] * 5 + [pa.binary()] * with_ids
                names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "ids"]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names[: len(kinds)])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text")).mapInArrow(cut, PIECES_WITH_IDS if with_ids else PIECES)


def combinations(counts: dict[int, int], window: int = WINDOW, heavy: int = HEAVY_LENGTHS) -> list[tuple[int, ...]]:
    """Combinations of one to three present lengths that fill `window`; a third length is among the most frequent ones."""
    have, top = set(counts), sorted(counts, key=lambda k: (-counts[k], k))[:heavy]
    found = {(window,)} & {(k,) for k in have}
    found |= {(a, window - a) for a in have if a >= window - a and window - a in have}
    for c in top:
        for a in have:
            b = window - c - a
            if b > 0 and b in have:
                found.add(tuple(sorted((a, b, c), reverse=True)))
    return sorted(found, reverse=True)


def repeats(counts: dict[int, int], combos: list[tuple[int, ...]], sweeps: int = SWEEPS) -> np.ndarray:
    """Non-negative x with least ||A x - counts||, A having how often a combination uses a length: cyclic coordinate descent."""
    left = {k: float(v) for k, v in counts.items()}
    columns = []
    for c in combos:
        use = {k: c.count(k) for k in set(c)}
        columns.append((list(use.items()), float(sum(m * m for m in use.values()))))
    x = [0.0] * len(columns)
    for _ in range(sweeps):
        moved = 0.0
        for j, (use, norm) in enumerate(columns):
            step = max(-x[j], sum(m * left[k] for k, m in use) / norm)
            if step:
                x[j] += step
                moved = max(moved, abs(step))
                for k, m in use:
                    left[k] -= m * step
        if moved < 0.5:
            break
    return np.array(x)


def plan(counts: dict[int, int], window: int = WINDOW) -> list[tuple[list[tuple[int, int]], int]]:
    """(lengths with multiplicities, times) of all sequences: rounded least squares, then greedy on what is left."""
    left = {int(k): int(v) for k, v in counts.items() if v > 0}
    combos = combinations(left, window)
    x = repeats(left, combos)
    out = []
    for j in np.argsort(-x, kind="stable"):
        use = {k: combos[j].count(k) for k in combos[j]}
        times = min(int(x[j]), *(left[k] // m for k, m in use.items()))
        if times > 0:
            out.append((sorted(use.items(), reverse=True), times))
            for k, m in use.items():
                left[k] -= m * times
    rest = sorted(k for k, v in left.items() if v)
    while rest:
        use, room, at = {}, window, len(rest) - 1
        while at >= 0:
            k = rest[at]
            if m := min(left[k], room // k):
                use[k] = m
                room -= m * k
            at = min(at - 1, bisect.bisect_right(rest, room) - 1)
        times = min(left[k] // m for k, m in use.items())
        out.append((sorted(use.items(), reverse=True), times))
        for k, m in use.items():
            left[k] -= m * times
            if not left[k]:
                rest.pop(bisect.bisect_left(rest, k))
    return out


def places(groups: list[tuple[list[tuple[int, int]], int]]) -> np.ndarray:
    """Rows (length, first rank, first sequence, multiplicity, first offset) by length and rank: where a piece of a rank goes."""
    rows, used, sequence = [], {}, 0
    for use, times in groups:
        offset = 0
        for k, m in use:
            rows.append((k, used.get(k, 0), sequence, m, offset))
            used[k] = used.get(k, 0) + m * times
            offset += k * m
        sequence += times
    return np.array(sorted(rows), np.int64).reshape(-1, 5)


def pack(pieces: DataFrame, window: int = WINDOW) -> DataFrame:
    """`pieces` (read more than once: a written table) with sequence_id and offset. Column length is 1 to `window`.

    Pieces of a length are ranked in buckets by a hash of id, place, ids and, if there is one, column _part, so neither
    rows without an id nor copies are one task's work.
    """
    spark, names = pieces.sparkSession, [c for c in pieces.columns if c != "_part"]
    hist = {r.length: r.n for r in pieces.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}  # at most `window` rows
    total = sum(hist.values())
    table = spark.sparkContext.broadcast(places(plan(hist, window)))  # bounded by `window` and the number of combinations
    buckets = max(1, math.ceil(total / PIECES_A_BUCKET))
    dealt = pieces.withColumn("_bucket", F.pmod(F.xxhash64("doc_id", "start", "ids_crc32", *[c for c in pieces.columns if c == "_part"]), F.lit(buckets)))
    first = (
        dealt.groupBy("length", "_bucket").agg(F.count(F.lit(1)).alias("_n"))
        .withColumn("_first", F.sum("_n").over(Window.partitionBy("length").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)))
        .select("length", "_bucket", F.coalesce("_first", F.lit(0)).alias("_first"))
    )
    ranked = dealt.withColumn("_rank", F.row_number().over(Window.partitionBy("length", "_bucket").orderBy("doc_id", "start", "ids_crc32")) - 1)
    ranked = ranked.join(first, ["length", "_bucket"]).withColumn("_rank", (F.col("_rank") + F.col("_first")).cast("long")).select(*names, "_rank")
    schema = pieces.select(*names).schema.simpleString()[7:-1].replace(":", " ") + ", sequence_id long, offset long"

    def place(batches):
        t = table.value
        keys = (t[:, 0] << 44) + t[:, 1]
        for batch in batches:
            length, rank = (batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("length", "_rank"))
            row = t[np.searchsorted(keys, (length << 44) + rank, side="right") - 1]
            sequence, turn = np.divmod(rank - row[:, 1], row[:, 3])
            cols = [batch.column(c) for c in batch.schema.names if c != "_rank"]
            cols += [pa.array(row[:, 2] + sequence), pa.array(row[:, 4] + turn * length)]
            yield pa.RecordBatch.from_arrays(cols, [c for c in batch.schema.names if c != "_rank"] + ["sequence_id", "offset"])

    return ranked.mapInArrow(place, schema)


def sequences(packed: DataFrame, window: int = WINDOW, pad_id: int = 0) -> DataFrame:
    """sequence_id, n_tokens and the ids of each sequence, padded to `window`, from packed pieces that carry `ids`."""

    def join(key, table):
        table = table.sort_by("offset")
        raw = b"".join(table.column("ids").to_pylist())
        ids = np.full(window, pad_id, np.int32)
        ids[: len(raw) // 4] = np.frombuffer(raw, np.uint32)
        return pa.table({"sequence_id": [key[0].as_py()], "n_tokens": pa.array([len(raw) // 4], pa.int64()), "ids": [ids]}, schema=pa.schema({"sequence_id": pa.int64(), "n_tokens": pa.int64(), "ids": pa.list_(pa.int32())}))

    return packed.groupBy("sequence_id").applyInArrow(join, "sequence_id long, n_tokens long, ids array<int>")


def pack_documents(docs: DataFrame, window: int = WINDOW, end_id: int = 1, tokenizer: str | None = None) -> DataFrame:
    """The pieces of all documents with their places."""
    return pack(written(token_pieces(docs, window, end_id, tokenizer).withColumn("_part", F.spark_partition_id()), "pieces"), window)
