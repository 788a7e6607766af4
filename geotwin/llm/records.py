"""Token ids as files of length-delimited binary records with masked checksums, and an offset index.

A record is: its payload's length (8 bytes), that length's masked CRC-32C (4), the payload, its masked CRC-32C (4),
all little-endian, so readers of this public framing open the files. A payload is a document's ids as unsigned
integers of the width the vocabulary needs. Beside each file lies an index: 16 bytes a record, its position and
size, so a reader fetches records in any order without reading the file.

Files are in ascending doc_id order: a range partition is a file. A task writes under a name of its own attempt and
returns it, so files of lost or repeated attempts are never listed and a lost executor only repeats its tasks;
`sweep` deletes such files. The manifest, a row for each file, is a table: only sums of a thousand files each reach
the driver.

Defined results: a null or empty text is the end id alone; null doc_ids come first; rows with equal or null doc_id
are neighbours in an order fixed by their text (its first 64 characters, then its hash), and may fill several files,
so that no id is one task's work; an empty table gives no files and no rows; other columns are not read.
"""
from __future__ import annotations

import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import new_path, slices, text_or_empty, written
from .tokens import encoder, tokenizer_path

MANIFEST = "part long, path string, records long, ids long, bytes long"
#: The mask of the public framing: rotate right by 15 bits, then add this.
MASK_DELTA = 0xA282EAD8
#: Text bytes of a file, about.
TEXT_A_FILE = 64 << 20
BLOCK = 512


def _tables() -> np.ndarray:
    """Slicing-by-8 tables of the Castagnoli polynomial, reflected."""
    t = np.arange(256, dtype=np.uint32)
    for _ in range(8):
        t = np.where(t & 1, (t >> 1) ^ np.uint32(0x82F63B78), t >> 1).astype(np.uint32)
    out = [t]
    for _ in range(7):
        out.append(t[out[-1] & 0xFF] ^ (out[-1] >> 8))
    return np.array(out)


_T = _tables()


def _blocks(m: np.ndarray) -> np.ndarray:
    """The register after each row of an (n, 8k) byte matrix, from zero."""
    c = np.zeros(len(m), np.uint32)
    words = np.ascontiguousarray(m).view("<u4")
    for k in range(0, words.shape[1], 2):
        a, b = words[:, k] ^ c, words[:, k + 1]
        c = _T[7][a & 0xFF] ^ _T[6][(a >> 8) & 0xFF] ^ _T[5][(a >> 16) & 0xFF] ^ _T[4][a >> 24]
        c ^= _T[3][b & 0xFF] ^ _T[2][(b >> 8) & 0xFF] ^ _T[1][(b >> 16) & 0xFF] ^ _T[0][b >> 24]
    return c


def _shift() -> np.ndarray:
    """Four tables that move a register over BLOCK zero bytes."""
    bits = np.uint32(1) << np.arange(32, dtype=np.uint32)
    m = np.zeros((32, BLOCK), np.uint8)
    m[:, :4] = bits.view(np.uint8).reshape(32, 4)
    moved = _blocks(m)
    byte = np.arange(256)
    return np.array([np.bitwise_xor.reduce(np.where((byte[:, None] >> np.arange(8)) & 1, moved[8 * k : 8 * k + 8], 0).astype(np.uint32), axis=1) for k in range(4)])


_SHIFT = _shift()


def crc32c(parts: list[bytes]) -> np.ndarray:
    """CRC-32C of each part (4 bytes or more), all at once: zeros in front change nothing, all-one start bits go into the first four bytes."""
    sizes = np.array([len(p) for p in parts], np.int64)
    blocks = -(-sizes // BLOCK)
    ends = np.cumsum(blocks) * BLOCK
    flat = np.zeros(int(blocks.sum()) * BLOCK, np.uint8)
    for p, to in zip(parts, ends.tolist()):
        flat[to - len(p) : to] = np.frombuffer(p, np.uint8)
        flat[to - len(p) : to - len(p) + 4] ^= 0xFF
    by_block = _blocks(flat.reshape(-1, BLOCK))
    first, c = ends // BLOCK - blocks, np.zeros(len(parts), np.uint32)
    order = np.argsort(-blocks, kind="stable")
    for k in range(int(blocks.max(initial=0))):
        live = order[: np.searchsorted(-blocks[order], -k, side="left")]
        x = c[live]
        x = _SHIFT[0][x & 0xFF] ^ _SHIFT[1][(x >> 8) & 0xFF] ^ _SHIFT[2][(x >> 16) & 0xFF] ^ _SHIFT[3][x >> 24] if k else x
        c[live] = x ^ by_block[first[live] + k]
    return c ^ np.uint32(0xFFFFFFFF)


def masked(crc: np.ndarray) -> np.ndarray:
    return ((crc >> np.uint32(15)) | (crc << np.uint32(17))) + np.uint32(MASK_DELTA)


def framed(payloads: list[bytes]) -> list[bytes]:
    heads = [struct.pack("<Q", len(p)) for p in payloads]
    a, b = masked(crc32c(heads)), masked(crc32c(payloads))
    return [b"".join((h, x.tobytes(), p, y.tobytes())) for h, x, p, y in zip(heads, a, payloads, b)]


def _store(path: str):
    """A file system of pyarrow and the path in it: local folders, HDFS and object stores alike."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(path)


#: Files whose ids one row of the driver's sums counts.
FILES_A_SUM = 1000


def write_files(docs: DataFrame, path: str | None = None, end_id: int = 2, tokenizer: str | None = None, files: int | None = None) -> DataFrame:
    """Write the files in ascending doc_id order; the manifest (part, path, records, ids, bytes), a written table with one row for a file."""
    spark = docs.sparkSession
    path, name = path or new_path(spark, "records"), tokenizer or tokenizer_path()
    if files is None:
        size = docs.agg(F.sum(F.octet_length(text_or_empty()))).first()[0] or 0
        files = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-size // TEXT_A_FILE))
    end = np.uint32(end_id).tobytes()

    def write(batches):
        part, own = TaskContext.get().partitionId(), uuid.uuid4().hex[:12]
        enc = encoder(name)
        kind = np.uint16 if max(enc.library.get_vocab_size(), end_id + 1) <= 1 << 16 else np.uint32
        store, folder = _store(path)
        at = records = n = 0
        data = index = None
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for a, b in slices(texts, 1 << 20):
                raw = [np.frombuffer(x + end, np.uint32) for x in enc.encode_many(texts[a:b])]
                payloads = [struct.pack("<qHH", -1 if d is None else d, d is None, kind().itemsize) + r.astype(kind).tobytes() for d, r in zip(ids[a:b], raw)]
                out = framed(payloads)
                if data is None:
                    store.create_dir(folder, recursive=True)
                    data, index = (store.open_output_stream(f"{folder}/part-{part:06d}-{own}.{x}") for x in ("rec", "idx"))
                sizes = np.array([len(x) for x in out], np.uint64)
                starts = np.uint64(at) + np.cumsum(sizes) - sizes
                data.write(b"".join(out))
                index.write(np.stack([starts, sizes], 1).astype("<u8").tobytes())
                at, records, n = at + int(sizes.sum()), records + len(out), n + sum(map(len, raw))
        if data is not None:
            data.close()
            index.close()
            yield pa.RecordBatch.from_pydict({"part": [part], "path": [f"{path}/part-{part:06d}-{own}.rec"], "records": [records], "ids": [n], "bytes": [at]})

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    # ties of doc_id are split by text, and copies by where they come from, so no id fills a file beyond its share
    order = ["doc_id", F.substring("text", 1, 64), F.xxhash64("text")]
    dealt = rows.repartitionByRange(files, *order, F.spark_partition_id()).sortWithinPartitions(*order, "text")
    return written(dealt.mapInArrow(write, MANIFEST), "manifest")


def write_records(docs: DataFrame, path: str | None = None, end_id: int = 2, tokenizer: str | None = None, files: int | None = None) -> list[tuple]:
    """`write_files` for few files: the manifest's rows as a list, in order."""
    return sorted(tuple(r) for r in write_files(docs, path, end_id, tokenizer, files).collect())


def sweep(path: str, manifest: DataFrame) -> int:
    """Delete files under `path` that no row of the manifest names (left by lost attempts, once none runs); how many."""
    from pyarrow import fs

    store, folder = _store(path)
    listed = {r.path.rsplit("/", 1)[1][:-4] for r in manifest.select("path").toLocalIterator()}
    strays = [f.path for f in store.get_file_info(fs.FileSelector(folder)) if f.base_name[-4:] in (".rec", ".idx") and f.base_name[:-4] not in listed]
    for f in strays:
        store.delete_file(f)
    return len(strays)


def read_file(path: str) -> Iterator[bytes]:
    """The payloads of a file in order; a wrong checksum or a cut-off record raises."""
    store, p = _store(path)
    with store.open_input_stream(p) as f:
        buffer, done = b"", False
        while not done or buffer:
            more = f.read(4 << 20)
            done = not more
            buffer += more
            at, found = 0, []
            while len(buffer) - at >= 12:
                n = int.from_bytes(buffer[at : at + 8], "little")
                if len(buffer) - at < n + 16:
                    break
                found.append((at, n))
                at += n + 16
            if found:
                heads, payloads = [buffer[a : a + 8] for a, _ in found], [buffer[a + 12 : a + 12 + n] for a, n in found]
                sums = np.array([[int.from_bytes(buffer[a + 8 : a + 12], "little"), int.from_bytes(buffer[a + 12 + n : a + 16 + n], "little")] for a, n in found], np.uint32)
                if (masked(crc32c(heads)) != sums[:, 0]).any() or (masked(crc32c(payloads)) != sums[:, 1]).any():
                    raise ValueError(f"{path}: a checksum does not match")
                yield from payloads
                buffer = buffer[at:]
            elif done and buffer:
                raise ValueError(f"{path}: the last record is cut off")


def read_at(path: str, records: list[int]) -> list[bytes]:
    """Payloads of the named records, by the index: what a shuffled reader does."""
    store, p = _store(path)
    with store.open_input_file(p[: -len("rec")] + "idx") as f:
        index = np.frombuffer(f.read(), "<u8").reshape(-1, 2)
    with store.open_input_file(p) as f:
        return [f.read_at(int(index[k, 1]), int(index[k, 0]))[12:-4] for k in records]


def decoded(payload: bytes) -> tuple[int | None, np.ndarray]:
    doc, null, width = struct.unpack_from("<qHH", payload)
    return None if null else doc, np.frombuffer(payload, np.dtype(f"<u{width}"), offset=12)


def read_records(spark: SparkSession, manifest: DataFrame | list[tuple]) -> DataFrame:
    """doc_id, start, n_tokens and ids_crc32 of every record, from the files; start counts the ids of all records before."""
    if not isinstance(manifest, DataFrame):
        manifest = spark.createDataFrame(manifest, MANIFEST)
    grouped = manifest.select("part", "path", "ids", F.floor(F.col("part") / FILES_A_SUM).alias("group"))
    sums = sorted(tuple(r) for r in grouped.groupBy("group").agg(F.sum("ids"), F.count(F.lit(1))).collect())  # one row for FILES_A_SUM files
    before, files, starts = 0, 0, []
    for group, ids, n in sums:
        starts.append((group, before))
        before, files = before + ids, files + n
    first = spark.createDataFrame(starts, "group long, first long")
    running = F.sum("ids").over(Window.partitionBy("group").orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    listed = grouped.withColumn("running", running).join(F.broadcast(first), "group")
    listed = listed.select("path", (F.coalesce("running", F.lit(0)) + F.col("first")).alias("before")).repartition(max(1, files))

    def read(batches):
        for batch in batches:
            for path, start in zip(*(c.to_pylist() for c in batch.columns)):
                out = []
                for doc, ids in map(decoded, read_file(path)):
                    out.append((doc, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes())))
                    start += len(ids)
                    if len(out) >= 20_000:
                        yield _digest(out)
                        out = []
                if out:
                    yield _digest(out)

    return listed.mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def _digest(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], ["doc_id", "start", "n_tokens", "ids_crc32"])
