"""Removal of long repeated byte strings by blockwise suffix sorting with a difference cover.

What repeats is found in two steps.

1. Cutting into blocks. Every `LENGTH`-byte window chooses one of its 64-byte grams, the one of least hash, as its
   anchor; equal windows choose equal anchors, so windows can only be equal if their anchors are, and anchors that
   occur once are done. The run of windows that share an anchor is a segment; a segment that follows itself (a text of
   one character, or of a short period) is one row with a count. Copies are aggregated before anything is sorted:
   segments of one anchor with the same 64-bit hash are one kind, and of each kind that occurs more than once two
   copies are sorted, of any other the one there is. Kinds are dealt to blocks by anchor.

2. Suffix sorting in a block. Positions of a difference cover (mod `PERIOD`) are ranked once by their next
   LENGTH - PERIOD bytes. Suffixes are then sorted one bucket (a range of first bytes) at a time: by their first
   PERIOD bytes, then, for ties, by three-way partition about a pivot, where a suffix and the pivot are compared at the
   first distance at which both are in the cover, by the ranks there, and last by their final PERIOD bytes. Memory is
   bounded by the block's text, the cover's ranks and one bucket. Neighbours that stay equal are repeated windows, in
   exact copies as in passages with new surroundings; what the sort finds in a kind holds for all its occurrences.

An anchor whose kinds hold more text than a block (`BLOCK_BYTES`) would not fit one task; its windows are told apart
by 128-bit hashes instead, with map-side combine.

Defined results: a null text is empty; texts under LENGTH bytes lose nothing; rows that repeat a text lose all of it;
null or repeated doc_ids are fine (rows are then told apart by a hash of id and text); an empty table gives no rows.
"""
from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import join_stats, text_or_empty, written

LENGTH = 400
GRAM = 64
PERIOD = 64
#: Bytes of text that one block sorts, about, and suffixes that one bucket holds, about.
BLOCK_BYTES = 2 << 20
BUCKET = 1 << 16
#: Texts are cut into runs of this many windows, so positions fit into the low bits of a key.
CHUNK = 1 << 22
_BYTE = np.random.default_rng(11).integers(0, 1 << 63, 256, np.uint64) * np.uint64(2) + np.uint64(1)
_LEVEL = np.random.default_rng(12).integers(0, 1 << 63, (2, 16), np.uint64) * np.uint64(2) + np.uint64(1)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x7FB5D329728EA185)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x81DADEF4BC2DD44D)
    return x ^ (x >> np.uint64(33))


def grams(b: np.ndarray, size: int, seed: int = 0) -> np.ndarray:
    """A 64-bit hash of every `size` bytes that start at a position, by doubling."""
    n = len(b) - size + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    h, width, at, out = _BYTE[b] * _LEVEL[seed][15], 1, 0, None
    for level in range(size.bit_length()):
        if size & width:
            part = h[at : at + n]
            out = part.copy() if out is None else out * _LEVEL[seed][14] + part
            at += width
        if 2 * width <= size:
            h = h[:-width] * _LEVEL[seed][level] + h[width:]
            width *= 2
    return _mix(out)


def segments(text: bytes) -> list[tuple[int, int, int, int, int]]:
    """(anchor hash, segment hash, first window, windows, times) of the runs of windows that share an anchor; `times` in a row."""
    out = []
    last = (0, 0, 0, 0, 0)
    for base in range(0, len(text) - LENGTH + 1, CHUNK):
        part = text[base : base + CHUNK + LENGTH - 1]
        h = grams(np.frombuffer(part, np.uint8), GRAM)
        width, n = LENGTH - GRAM + 1, len(part) - LENGTH + 1
        key = (h & ~np.uint64(0xFFFFFF)) | np.arange(len(h), dtype=np.uint64)  # of equal hashes the leftmost
        rows = -(-len(key) // width)
        padded = np.full(rows * width, np.uint64(2**64 - 1))
        padded[: len(key)] = key
        grid = padded.reshape(rows, width)
        ahead = np.minimum.accumulate(grid, axis=1).ravel()
        behind = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
        anchor = (np.minimum(behind[:n], ahead[width - 1 : width - 1 + n]) & np.uint64(0xFFFFFF)).astype(np.int64)
        first = np.concatenate(([0], np.flatnonzero(anchor[1:] != anchor[:-1]) + 1))
        count = np.diff(np.append(first, n))
        for a, s, k in zip(h[anchor[first]].view(np.int64).tolist(), first.tolist(), count.tolist()):
            kind = xxhash.xxh3_64_intdigest(part[s : s + k + LENGTH - 1]) - (1 << 63)
            if (a, kind, k) == (last[0], last[1], last[3]) and base + s == last[2] + k * last[4]:
                last = out[-1] = (a, kind, last[2], k, last[4] + 1)
            else:
                last = (a, kind, base + s, k, 1)
                out.append(last)
    return out


def difference_cover(period: int) -> np.ndarray:
    """Residues such that any two residues have a common distance to the set, by a rule: 0 to r-1 and the last of each r."""
    r = math.isqrt(period - 1) + 1
    return np.array(sorted({*range(r)} | {min(k + r - 1, period - 1) for k in range(0, period, r)}))


def _common_distance(period: int) -> np.ndarray:
    """d[a, b]: the least distance from residues a and b to members of the cover."""
    member = np.zeros(period, bool)
    member[difference_cover(period)] = True
    turn = (np.arange(period)[:, None] + np.arange(period)) % period
    both = member[turn][:, None, :] & member[turn][None, :, :]
    assert both.any(axis=2).all()
    return both.argmax(axis=2)


_DISTANCE = _common_distance(PERIOD)


def _strings(text: np.ndarray, at: np.ndarray, size: int) -> np.ndarray:
    """The `size` bytes at each position, as one fixed-size string each (equal sizes: zero bytes at the end do no harm)."""
    view = np.lib.stride_tricks.sliding_window_view(text, size)
    return np.ascontiguousarray(view[at]).view(f"S{size}").ravel()


def cover_ranks(text: np.ndarray, windows: np.ndarray) -> np.ndarray:
    """By position: the rank of its next LENGTH - PERIOD bytes among cover positions that windows can meet, -1 elsewhere."""
    need = np.zeros(len(text) + 1, np.int32)
    np.add.at(need, windows, 1)
    np.add.at(need, np.minimum(windows + PERIOD, len(text)), -1)
    member = np.zeros(PERIOD, bool)
    member[difference_cover(PERIOD)] = True
    at = np.flatnonzero((np.cumsum(need[:-1]) > 0) & member[np.arange(len(text)) % PERIOD])
    rank, below = np.full(len(text), -1, np.int32), 0
    for own in _ranges(text, at, BUCKET):
        strings, place = np.unique(_strings(text, own, LENGTH - PERIOD), return_inverse=True)
        rank[own] = below + place
        below += len(strings)
    return rank


def _ranges(text: np.ndarray, at: np.ndarray, most: int):
    """`at` in order of first bytes, about `most` at a time; positions with the same 8 first bytes stay together."""
    lead = np.zeros(len(at), np.uint64)
    for k in range(8):
        lead = (lead << np.uint64(8)) | text[at + k]
    order = np.argsort(lead, kind="stable")
    lead, at = lead[order], at[order]
    starts = np.flatnonzero(np.concatenate(([True], lead[1:] != lead[:-1]))) if len(at) else np.zeros(0, np.int64)
    a = 0
    while a < len(at):
        k = np.searchsorted(starts, a + most, side="right") - 1
        b = int(starts[k]) if k >= 0 and starts[k] > a else (int(starts[k + 1]) if k + 1 < len(starts) else len(at))
        if len(at) - a <= most:
            b = len(at)
        yield at[a:b]
        a = b


def sorted_buckets(text: np.ndarray, windows: np.ndarray, bucket: int = BUCKET):
    """(suffix positions in order, class numbers in order) for one bucket of `windows` at a time; equal windows share a class."""
    if not len(windows):
        return
    rank = cover_ranks(text, windows)
    for own in _ranges(text, windows, bucket):
        prefix = _strings(text, own, PERIOD)
        order = np.argsort(prefix, kind="stable")
        own, prefix = own[order], prefix[order]
        group = np.concatenate(([0], np.cumsum(prefix[1:] != prefix[:-1])))
        del prefix
        klass, done = np.zeros(len(own), np.int64), 0
        live = np.arange(len(own))
        while len(live):
            g = group[live]
            start = np.concatenate(([0], np.flatnonzero(g[1:] != g[:-1]) + 1))
            size = np.diff(np.append(start, len(g)))
            pivot = np.repeat(own[live][start + size // 2], size)
            at = own[live]
            d = _DISTANCE[at % PERIOD, pivot % PERIOD]
            sign = np.sign(rank[at + d] - rank[pivot + d]).astype(np.int8)
            tie = np.flatnonzero((sign == 0) & (at != pivot))
            for k in range(LENGTH - PERIOD, LENGTH):
                x, y = text[at[tie] + k], text[pivot[tie] + k]
                odd = x != y
                if odd.any():
                    sign[tie[odd]] = np.where(x[odd] < y[odd], -1, 1)
                    tie = tie[~odd]
                if not len(tie):
                    break
            key = np.repeat(np.arange(len(size)), size) * 3 + sign + 1
            order = np.argsort(key, kind="stable")
            own[live] = at[order]
            key = key[order]
            group[live] = key
            equal = key % 3 == 1
            klass[live[equal]] = done + key[equal] // 3
            done += len(size)
            live = live[~equal]
        yield own, klass


def repeated_windows(text: np.ndarray, windows: np.ndarray, bucket: int = BUCKET) -> np.ndarray:
    """Those of `windows` (starts of LENGTH bytes) whose bytes another one has too."""
    out = [np.zeros(0, np.int64)]
    for own, klass in sorted_buckets(text, windows, bucket):
        same = klass[1:] == klass[:-1]
        out.append(own[np.concatenate(([False], same)) | np.concatenate((same, [False]))])
    return np.sort(np.concatenate(out))


def _rows(docs: DataFrame) -> DataFrame:
    """row (doc_id where that is a key, else a hash of id and text) and the bytes of every text."""
    ids = docs.agg(F.count(F.lit(1)).alias("n"), F.count("doc_id").alias("known")).first()
    unique = ids.n == ids.known and docs.groupBy("doc_id").agg(F.count(F.lit(1)).alias("c")).where("c > 1").isEmpty()
    t = docs.withColumn("__t", text_or_empty().cast("binary"))
    return t.withColumn("__row", F.col("doc_id").cast("long") if unique else F.xxhash64("doc_id", "__t"))


def _segment_rows(rows: DataFrame) -> DataFrame:
    def work(batches):
        for batch in batches:
            found, ids = [], []
            for row, t in zip(*(c.to_pylist() for c in batch.columns)):
                s = segments(t)
                found += s
                ids += [row] * len(s)
                if len(found) > 200_000:
                    yield _segment_batch(found, ids)
                    found, ids = [], []
            yield _segment_batch(found, ids)

    return rows.select("__row", "__t").mapInArrow(work, "anchor long, segment long, start int, windows int, times int, row long")


def _segment_batch(found, ids):
    cols = list(zip(*found)) or [()] * 5
    kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32())
    return pa.RecordBatch.from_arrays([*(pa.array(c, k) for c, k in zip(cols, kinds)), pa.array(ids, pa.int64())], ["anchor", "segment", "start", "windows", "times", "row"])


def _sort_block(key, table):
    """(anchor, segment, a, b): bytes of each piece, counted from its start, that repeated windows cover."""
    text = np.frombuffer(b"".join(table.column("bytes").to_pylist()), np.uint8)
    count = table.column("windows").to_numpy().astype(np.int64)
    size = count + LENGTH - 1
    base = np.cumsum(size) - size
    windows = np.repeat(base - (np.cumsum(count) - count), count) + np.arange(int(count.sum()))
    hit = repeated_windows(text, windows)
    piece = np.searchsorted(base, hit, side="right") - 1
    new = np.flatnonzero(np.concatenate(([True], (hit[1:] != hit[:-1] + 1) | (piece[1:] != piece[:-1])))) if len(hit) else np.zeros(0, np.int64)
    last, own = np.append(new[1:], len(hit))[: len(new)] - 1, piece[new]
    columns = (table.column("anchor").to_numpy()[own], table.column("segment").to_numpy()[own], hit[new] - base[own], hit[last] - base[own] + LENGTH)
    return pa.table({n: pa.array(c, pa.int64()) for n, c in zip(("anchor", "segment", "a", "b"), columns)})


def _window_hashes(pieces: DataFrame) -> DataFrame:
    names = ["x", "y", "anchor", "segment", "a"]

    def work(batches):
        for batch in batches:
            for t, anchor, segment, n in zip(*(batch.column(c).to_pylist() for c in ("bytes", "anchor", "segment", "windows"))):
                b = np.frombuffer(t, np.uint8)
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in (*(grams(b, LENGTH, s).view(np.int64) for s in (0, 1)), np.full(n, anchor), np.full(n, segment), np.arange(n))], names)

    return pieces.mapInArrow(work, "x long, y long, anchor long, segment long, a long")


def kinds_to_sort(known: DataFrame) -> DataFrame:
    """(anchor, segment, row, start, windows, wide): the copies of each kind of segment to be sorted; `wide` if their anchor's don't fit a block."""
    place = lambda at: F.struct("row", at.alias("start"), "windows")
    last = place((F.col("start") + F.col("windows") * (F.col("times") - 1)).cast("int"))
    kinds = known.groupBy("anchor", "segment").agg(F.sum("times").alias("n"), F.min(place(F.col("start"))).alias("one"), F.max(last).alias("two"))
    copies = kinds.select("anchor", "segment", F.explode(F.when(F.col("n") > 1, F.array("one", "two")).otherwise(F.array("one"))).alias("c"))
    copies = written(copies.select("anchor", "segment", "c.*"), "copies-to-sort")
    wide = copies.groupBy("anchor").agg(F.sum(F.col("windows") + (LENGTH - 1)).alias("b"), F.count(F.lit(1)).alias("copies")).where(F.col("b") > BLOCK_BYTES)
    wide = written(wide.select("anchor", "copies", F.lit(True).alias("wide")), "wide-anchors")
    return join_stats(copies, wide, "anchor", "copies").select("anchor", "segment", "row", "start", "windows", F.coalesce("wide", F.lit(False)).alias("wide"))


def repeated_spans(rows: DataFrame) -> DataFrame:
    """(row, spans): byte ranges (a, b), not merged, that repeated strings cover, by row of `_rows`."""
    found = written(_segment_rows(rows), "segments")
    anchors = written(found.groupBy("anchor").agg(F.sum("times").alias("n")).where("n > 1"), "anchors")
    known = written(join_stats(found, anchors, "anchor", "n", "inner").drop("n"), "known-segments")
    asked = kinds_to_sort(known).groupBy("row").agg(F.collect_list(F.struct("anchor", "segment", "wide", "start", "windows")).alias("asked"))
    texts = rows.select(F.col("__row").alias("row"), "__t").join(asked.hint("shuffle_hash"), "row")
    names, kinds = ["anchor", "segment", "wide", "windows", "bytes"], (pa.int64(), pa.int64(), pa.bool_(), pa.int32(), pa.binary())

    def cut(batches):
        for batch in batches:
            out = []
            for t, parts in zip(*(c.to_pylist() for c in batch.columns)):
                out += [(p["anchor"], p["segment"], p["wide"], p["windows"], t[p["start"] : p["start"] + p["windows"] + LENGTH - 1]) for p in parts]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(list(zip(*out)) or [()] * 5, kinds)], names)

    pieces = written(texts.select("__t", "asked").mapInArrow(cut, "anchor long, segment long, wide boolean, windows int, bytes binary"), "pieces-to-sort")
    size = pieces.agg(F.sum(F.octet_length("bytes")).alias("b"), F.max("wide").alias("wide")).first()
    blocks = max(1, math.ceil((size.b or 0) / BLOCK_BYTES))
    dealt = pieces.where(~F.col("wide")).withColumn("block", F.pmod(F.xxhash64("anchor"), F.lit(blocks)))
    covered = dealt.groupBy("block").applyInArrow(_sort_block, "anchor long, segment long, a long, b long")
    if size.wide:
        hashed = _window_hashes(pieces.where("wide"))
        twice = hashed.groupBy("x", "y").agg(F.count(F.lit(1)).alias("n")).where("n > 1").withColumnRenamed("y", "_y")
        again = join_stats(hashed, written(twice, "windows-twice"), "x", "n", "inner").where(F.col("y") == F.col("_y"))
        covered = covered.unionByName(again.select("anchor", "segment", "a", (F.col("a") + LENGTH).alias("b")))
    spans = covered.groupBy("anchor", "segment").agg(F.collect_set(F.struct("a", "b")).alias("covered"))
    counts = known.groupBy("anchor", "segment").agg(F.sum("times").alias("n"))
    spans = written(spans.join(counts, ["anchor", "segment"]).withColumnRenamed("anchor", "_anchor"), "kind-spans")
    met = join_stats(known, spans, "segment", "n", "inner").where(F.col("anchor") == F.col("_anchor"))
    # a segment that follows itself is repeated as a whole, and its times lie side by side
    shift = lambda s: F.struct((s["a"] + F.col("start")).alias("a"), (s["b"] + F.col("start") + F.col("windows") * (F.col("times") - 1)).alias("b"))
    return met.select("row", F.transform("covered", shift).alias("spans")).groupBy("row").agg(F.flatten(F.collect_list("spans")).alias("spans"))


def merged(spans: list) -> list[tuple[int, int]]:
    """Maximal runs of covered bytes."""
    out: list[list[int]] = []
    for a, b in sorted((s["a"], s["b"]) for s in spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def without_repeats(docs: DataFrame) -> DataFrame:
    """All columns of `docs`, with __kept (the bytes left over) and __spans (the byte ranges taken out)."""
    rows = _rows(docs)
    joined = rows.join(repeated_spans(rows).select(F.col("row").alias("__row"), F.col("spans").alias("__found")).hint("shuffle_hash"), "__row", "left")
    names = docs.columns

    def work(batches):
        for batch in batches:
            kept, taken = [], []
            for t, found in zip(*(batch.column(len(names) + k).to_pylist() for k in range(2))):
                runs, at, parts = merged(found or []), 0, []
                for a, b in runs:
                    parts.append(t[at:a])
                    at = b
                parts.append(t[at:])
                kept.append(b"".join(parts))
                taken.append([[a, b] for a, b in runs])
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(names)], pa.array(kept, pa.binary()), pa.array(taken, pa.list_(pa.list_(pa.int64())))], [*names, "__kept", "__spans"])

    schema = T.StructType([*docs.schema.fields, T.StructField("__kept", T.BinaryType()), T.StructField("__spans", T.ArrayType(T.ArrayType(T.LongType())))])
    return joined.select(*names, "__t", "__found").mapInArrow(work, schema)


def repeat_digest(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans and kept_sha256 of every row."""
    out = without_repeats(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")))
    kept = F.octet_length("__kept").cast("long")
    removed = F.aggregate("__spans", F.lit(0).cast("long"), lambda a, s: a + s[1] - s[0])
    return out.select("doc_id", (kept + removed).alias("n_bytes"), removed.alias("n_removed"), F.size("__spans").cast("long").alias("n_spans"), F.sha2("__kept", 256).alias("kept_sha256"))
