"""Audio columns: texts as 8-bit WAV samples, and their features as fixed-shape tensors with time spans.

A payload is stored losslessly as unsigned 8-bit mono PCM in a WAV container. Features come from the stored bytes:
polyphase resampling, overlapped log-mel filterbanks, and segments found by hysteresis on frame energy (a segment
opens above the upper threshold and closes below the lower one). Log-mel frames, in hundredths, are cut into tiles of
one fixed shape, each with its time span. All of it is one scan without a shuffle; a text is worked on in blocks of
frames, so memory beside the text itself is bounded.

`write_tensors` stores the tiles from the tasks: Arrow IPC files with a fixed-shape tensor column and time spans, and
beside each one a file of its documents. A task writes under a name of its own attempt, which the manifest (a table
with one row for a file) lists, so a lost executor only repeats its tasks. `read_digest` makes the query's rows from
what these files hold.

Defined results: a null text is an empty one, whose payload is 64 zero bytes; equal texts get equal values; null
doc_ids and repeated rows are kept as they are; an empty table gives no rows; other columns are not read.
"""
from __future__ import annotations

import functools
import hashlib
import math
import struct
import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import new_path, text_or_empty, written

RATE, UP, DOWN, TAPS = 8000, 3, 4, 16
FRAME_S, HOP_S, MELS = 0.025, 0.010, 32
TILE_FRAMES = 64
BLOCK_FRAMES = 4096
#: Segments open at mean + 0.5 deviations of frame energy and close under mean - 0.25.
OPEN_AT, CLOSE_AT = 0.5, -0.25


def payload(text: str | None) -> tuple[bytes, int]:
    """UTF-8 bytes, zero bytes up to a positive multiple of 64, and the size without them."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    return raw + b"\0" * (max(1, -(-len(raw) // 64)) * 64 - len(raw)), len(raw)


def to_wav(samples: bytes, rate: int = RATE) -> bytes:
    head = struct.pack("<4sI4s4sIHHIIHH4sI", b"RIFF", 36 + len(samples) + len(samples) % 2, b"WAVE", b"fmt ", 16, 1, 1, rate, rate, 1, 8, b"data", len(samples))
    return head + samples + b"\0" * (len(samples) % 2)


def from_wav(stored: bytes) -> tuple[bytes, int]:
    """The samples and the rate, read chunk by chunk."""
    if stored[:4] != b"RIFF" or stored[8:12] != b"WAVE":
        raise ValueError("not a WAV container")
    at, rate = 12, RATE
    while at + 8 <= len(stored):
        kind, n = struct.unpack_from("<4sI", stored, at)
        if kind == b"fmt ":
            rate = struct.unpack_from("<I", stored, at + 12)[0]
        elif kind == b"data":
            return stored[at + 8 : at + 8 + n], rate
        at += 8 + n + n % 2
    raise ValueError("no data chunk")


@functools.lru_cache(maxsize=8)
def _phases(up: int, down: int, taps: int) -> np.ndarray:
    """The windowed-sinc low-pass filter by phase, (up, taps), each phase with sum 1."""
    n = np.arange(up * taps) - (up * taps - 1) / 2
    h = np.sinc(n / max(up, down)) * np.kaiser(up * taps, 6.0)
    out = np.array([h[p::up][::-1] for p in range(up)])
    return (out / out.sum(axis=1, keepdims=True)).astype(np.float32)


def resample(x: np.ndarray, up: int = UP, down: int = DOWN, taps: int = TAPS) -> np.ndarray:
    """len(x) * up // down samples; output n uses only the phase n * down % up of the filter."""
    n = len(x) * up // down
    padded = np.concatenate((np.zeros(taps // 2, np.float32), x.astype(np.float32), np.zeros(taps + down, np.float32)))
    windows = np.lib.stride_tricks.sliding_window_view(padded, taps)
    y, h = np.empty(n, np.float32), _phases(up, down, taps)
    for k in range(up):
        first = k * down
        part = windows[first // up :: down][: len(range(k, n, up))]
        y[k::up] = part @ h[first % up]
    return y


@functools.lru_cache(maxsize=8)
def mel_bank(rate: int, size: int, mels: int = MELS) -> np.ndarray:
    """Triangular filters, even on the mel scale, (size // 2 + 1, mels)."""
    mel = lambda f: 2595 * math.log10(1 + f / 700)
    edges = 700 * (10 ** (np.linspace(0, mel(rate / 2), mels + 2) / 2595) - 1)
    f = np.linspace(0, rate / 2, size // 2 + 1)[:, None]
    return np.maximum(0, np.minimum((f - edges[:-2]) / (edges[1:-1] - edges[:-2]), (edges[2:] - f) / (edges[2:] - edges[1:-1]))).astype(np.float32)


def log_mel(y: np.ndarray, rate: int) -> tuple[np.ndarray, np.ndarray]:
    """(frames, mels) log filterbank energies and the frames' log energies; at least one frame."""
    width, hop = round(rate * FRAME_S), round(rate * HOP_S)
    size = 1 << (width - 1).bit_length()
    # zeros fill the last frame, so every sample lies in one
    y = np.concatenate((y, np.zeros(width + -(-max(0, len(y) - width) // hop) * hop - len(y), np.float32)))
    frames = np.lib.stride_tricks.sliding_window_view(y, width)[::hop]
    window, bank, mel, energy = np.hanning(width).astype(np.float32), mel_bank(rate, size), [], []
    for a in range(0, len(frames), BLOCK_FRAMES):
        block = frames[a : a + BLOCK_FRAMES] * window
        power = np.abs(np.fft.rfft(block, size, axis=1)) ** 2
        mel.append(np.log(power.astype(np.float32) @ bank + np.float32(1e-6)))
        energy.append(np.log((block * block).sum(axis=1) + np.float32(1e-6)))
    return np.concatenate(mel), np.concatenate(energy)


def segments(energy: np.ndarray, open_at: float = OPEN_AT, close_at: float = CLOSE_AT) -> list[tuple[int, int]]:
    """Half-open frame spans: open where energy passes the upper threshold, closed where it falls under the lower one."""
    e = energy.astype(np.float64)
    mean, dev = e.mean(), e.std()
    event = np.where(e > mean + open_at * dev, 1, np.where(e < mean + close_at * dev, -1, 0))
    at = np.maximum.accumulate(np.where(event != 0, np.arange(len(e)), -1))
    on = np.concatenate(([False], (at >= 0) & (event[at] == 1), [False]))
    edges = np.flatnonzero(on[1:] != on[:-1])
    return [(int(a), int(b)) for a, b in zip(edges[::2], edges[1::2])]


def tiles(mel: np.ndarray, frames: int = TILE_FRAMES) -> np.ndarray:
    """(n, frames, mels): fixed-shape tensors, the last one filled with the floor value."""
    n = -(-len(mel) // frames)
    out = np.full((n * frames, mel.shape[1]), np.log(np.float32(1e-6)), np.float32)
    out[: len(mel)] = mel
    return out.reshape(n, frames, mel.shape[1])


def features(stored: bytes) -> dict:
    """Tensors, their time spans and the segments' time spans, in seconds, of one stored sound."""
    samples, rate = from_wav(stored)
    x = (np.frombuffer(samples, np.uint8).astype(np.float32) - 128) / 128
    mel, energy = log_mel(resample(x), rate * UP // DOWN)
    tensor = tiles(mel)
    last = len(mel)
    return {
        "tensors": tensor,
        "spans": [(k * TILE_FRAMES * HOP_S, min((k + 1) * TILE_FRAMES, last) * HOP_S) for k in range(len(tensor))],
        "segments": [(a * HOP_S, b * HOP_S) for a, b in segments(energy)],
        "frames": last,
    }


OUTPUT = "doc_id long, media binary, tensors array<array<float>>, spans array<array<double>>, segments array<array<double>>"
DIGEST = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
#: The stored tensors: log energies in hundredths.
TENSOR = pa.fixed_shape_tensor(pa.int16(), (TILE_FRAMES, MELS), dim_names=("frame", "mel"))
TILES = pa.schema([("doc_id", pa.int64()), ("start_s", pa.float64()), ("end_s", pa.float64()), ("log_mel", TENSOR)])
SPANS = pa.list_(pa.list_(pa.float64(), 2))
DOCUMENTS = pa.schema([
    ("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()),
    ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("frames", pa.int64()), ("tiles", pa.int64()), ("segments", SPANS),
])
MANIFEST = "path string, documents long, tiles long"
#: Bytes of text whose tiles make one batch of a file.
BATCH_TEXT = 2 << 20


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))


def extract(docs: DataFrame) -> DataFrame:
    """doc_id, the stored sound, its tensors (flat, row by row), their time spans and the segments' time spans, in seconds."""
    from pyspark.sql.types import StructType

    kinds = StructType.fromDDL(OUTPUT)

    def work(batches):
        from pyspark.sql.pandas.types import to_arrow_schema

        arrow = to_arrow_schema(kinds)
        for batch in batches:
            rows, size = [], 0
            for doc, text in zip(*(c.to_pylist() for c in batch.columns)):
                raw, _ = payload(text)
                media = to_wav(raw)
                found = features(media)
                rows.append((doc, media, [t.ravel() for t in found["tensors"]], [list(s) for s in found["spans"]], [list(s) for s in found["segments"]]))
                size += len(raw)
                if size > 4 << 20:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), arrow)], schema=arrow)
                    rows, size = [], 0
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), arrow)], schema=arrow)

    return _texts(docs).mapInArrow(work, OUTPUT)


def tile_batch(docs: list, spans: list[tuple[float, float]], tensors: list[np.ndarray]) -> pa.RecordBatch:
    """Tiles as rows of TILES: a document's id and span for each, and the tensors (float, by document) in hundredths."""
    flat = np.round(np.concatenate(tensors) * 100).astype("<i2").ravel() if tensors else np.zeros(0, "<i2")
    storage = pa.FixedSizeListArray.from_arrays(pa.array(flat, pa.int16()), TILE_FRAMES * MELS)
    start, end = zip(*spans) if spans else ((), ())
    return pa.RecordBatch.from_arrays([pa.array(docs, pa.int64()), pa.array(start, pa.float64()), pa.array(end, pa.float64()), pa.ExtensionArray.from_storage(TENSOR, storage)], schema=TILES)


def as_tensor_table(rows: pa.Table) -> pa.Table:
    """Rows of `extract` (as Arrow) with one row a tile, in floats; `write_tensors` stores whole tables from the tasks."""
    kind = pa.fixed_shape_tensor(pa.float32(), (TILE_FRAMES, MELS), dim_names=("frame", "mel"))
    counts = rows.column("tensors").combine_chunks().value_lengths().to_numpy()
    flat = rows.column("tensors").combine_chunks().flatten().flatten().cast(pa.float32())
    spans = rows.column("spans").combine_chunks().flatten().flatten().to_numpy().reshape(-1, 2)
    log_mel = pa.ExtensionArray.from_storage(kind, pa.FixedSizeListArray.from_arrays(flat, TILE_FRAMES * MELS))
    docs = rows.column("doc_id").combine_chunks().take(pa.array(np.repeat(np.arange(len(counts)), counts)))
    return pa.table({"doc_id": docs, "start_s": spans[:, 0], "end_s": spans[:, 1], "log_mel": log_mel})


def write_tensors(docs: DataFrame, path: str | None = None) -> DataFrame:
    """Store the tensors of all texts; the manifest (path, documents, tiles), one row for a file: `path`.tiles.arrow and `path`.documents.arrow."""
    path = path or new_path(docs.sparkSession, "tensors")

    def write(batches):
        from pyarrow import fs

        store, folder = fs.FileSystem.from_uri(path)
        name = f"part-{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex[:12]}"
        files: list = []
        kept, owners, spans, tensors, size, n, tiles = [], [], [], [], 0, 0, 0

        def flush():
            if not files:
                store.create_dir(folder, recursive=True)
                packed = pa.ipc.IpcWriteOptions(compression="zstd")
                for kind, schema in (("tiles", TILES), ("documents", DOCUMENTS)):
                    sink = store.open_output_stream(f"{folder}/{name}.{kind}.arrow")
                    files.append((pa.ipc.new_stream(sink, schema, options=packed), sink))
            files[0][0].write_batch(tile_batch(owners, spans, tensors))
            files[1][0].write_batch(pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*kept), DOCUMENTS)], schema=DOCUMENTS))

        for batch in batches:
            for doc, text in zip(*(c.to_pylist() for c in batch.columns)):
                raw, n_bytes = payload(text)
                media = to_wav(raw)
                found, read = features(media), from_wav(media)[0]
                kept.append((doc, n_bytes, len(read), hashlib.sha256(read).hexdigest(), zlib.crc32(read[-64:]), len(media), hashlib.sha256(media).hexdigest(), found["frames"], len(found["tensors"]), [list(s) for s in found["segments"]]))
                owners += [doc] * len(found["tensors"])
                spans += found["spans"]
                tensors.append(found["tensors"])
                size, n, tiles = size + len(raw), n + 1, tiles + len(found["tensors"])
                if size > BATCH_TEXT:
                    flush()
                    kept, owners, spans, tensors, size = [], [], [], [], 0
        if kept:
            flush()
        for writer, sink in files:
            writer.close()
            sink.close()
        if files:
            yield pa.RecordBatch.from_pydict({"path": [f"{path}/{name}"], "documents": [n], "tiles": [tiles]})

    return written(_texts(docs).mapInArrow(write, MANIFEST), "tensor-manifest")


def read_tensors(path: str, kind: str = "tiles"):
    """The record batches of a stored file: tiles with their spans, or documents."""
    from pyarrow import fs

    store, p = fs.FileSystem.from_uri(f"{path}.{kind}.arrow")
    with store.open_input_stream(p) as f, pa.ipc.open_stream(f) as stream:
        yield from stream


def digests(path: str):
    """The rows of DIGEST, in batches, of one stored file: a document's tiles follow those of the one before it."""
    found = read_tensors(path)
    tensors, at = np.zeros((0, TILE_FRAMES * MELS), np.int16), 0
    for documents in read_tensors(path, "documents"):
        rows = []
        for d in documents.to_pylist():
            crc, need = 0, d["tiles"]
            while need:
                if at == len(tensors):
                    tensors, at = next(found).column("log_mel").storage.flatten().to_numpy().reshape(-1, TILE_FRAMES * MELS), 0
                part = tensors[at : at + need]
                crc, at, need = zlib.crc32(np.ascontiguousarray(part, "<i2"), crc), at + len(part), need - len(part)
            spoken = sum(b - a for a, b in d["segments"])
            feature = f"{d['frames']}x{MELS};tiles={d['tiles']};segments={len(d['segments'])};active={spoken:.2f};logmel={crc:08x}"
            rows.append(tuple(d[c] for c in DOCUMENTS.names[:7]) + (feature,))
        yield rows
    if at != len(tensors) or next(found, None) is not None:
        raise ValueError(f"{path}: tiles without a document")


def read_digest(manifest: DataFrame) -> DataFrame:
    """The rows of DIGEST of all stored files."""
    kinds = [pa.int64()] * 3 + [pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
    names = [*DOCUMENTS.names[:7], "feature"]

    def read(batches):
        for batch in batches:
            for path in batch.column(0).to_pylist():
                for rows in digests(path):
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names)

    return manifest.select("path").repartition(max(1, manifest.count())).mapInArrow(read, DIGEST)


def digest(docs: DataFrame) -> DataFrame:
    return read_digest(write_tensors(docs))
