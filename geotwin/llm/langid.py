"""Language identification with hyperdimensional profiles.

Each letter has a random vector of +1 and -1, drawn from its code point alone. An n-gram's vector is the product of
its letters' vectors, each rotated by its distance from the n-gram's end; a text's profile is the count-weighted sum
over its n-grams (lower-cased letters, any run of other characters being one gap). A language's prototype bundles the
unit profiles of its sample texts; a text gets the language whose prototype has the largest cosine with its profile.

The fit reads a bounded sample (`SAMPLE_A_LANGUAGE` rows a language, about) in one job; sums of vectors are merged
in two steps, and one for each language reaches the driver. Prediction is one scan without a shuffle.

Defined results: a null text or one without a letter is `und` with score 0; without any prototype all texts are
`und`; ties go to the alphabetically first language; null doc_ids and repeated rows are kept as they are.
"""
from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

DIMENSIONS = 1024
GRAM = 3
SAMPLE_A_LANGUAGE = 4000
UNKNOWN = "und"
#: Groups into which the tasks' sums of a language are merged first.
MERGE_WAYS = 256
_SUMS = pa.schema([("lang", pa.string()), ("part", pa.int64()), ("v", pa.list_(pa.float64()))])


@functools.lru_cache(maxsize=20_000)
def letter(code: int, dimensions: int = DIMENSIONS) -> np.ndarray:
    return np.random.default_rng([20_011, code]).integers(0, 2, dimensions, np.int8) * 2 - 1


@functools.lru_cache(maxsize=1)
def _is_letter() -> np.ndarray:
    return np.array([chr(c).isalpha() for c in range(0x110000)])


def profile(text: str | None, dimensions: int = DIMENSIONS, gram: int = GRAM) -> np.ndarray | None:
    """The unit profile of a text, None if it has no letter."""
    codes = np.frombuffer((text or "").lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    codes = np.where(_is_letter()[codes], codes, 0)
    if not codes.any():
        return None
    codes = np.concatenate(([0], codes, [0]))
    codes = codes[(codes != 0) | np.concatenate(([True], codes[:-1] != 0))]  # a run of other characters is one gap
    codes = np.concatenate((codes, np.zeros(max(0, gram - len(codes)), codes.dtype)))
    alphabet, at = np.unique(codes, return_inverse=True)
    vectors = np.array([letter(int(c), dimensions) for c in alphabet])
    key = np.zeros(len(at) - gram + 1, np.int64)
    for k in range(gram):
        key = key * len(alphabet) + at[k : len(at) - gram + 1 + k]
    total = np.zeros(dimensions, np.float32)
    keys, counts = np.unique(key, return_counts=True)
    rotated = [np.roll(vectors, k, axis=1) for k in range(gram)]
    for a in range(0, len(keys), 512):
        part, bound = keys[a : a + 512].copy(), None
        for k in range(gram):
            v = rotated[k][part % len(alphabet)]
            bound = v if bound is None else bound * v
            part //= len(alphabet)
        total += counts[a : a + 512].astype(np.float32) @ bound.astype(np.float32)
    norm = float(np.linalg.norm(total))
    return total / norm if norm else None


def fit(rows: DataFrame, dimensions: int = DIMENSIONS, gram: int = GRAM, a_language: int = SAMPLE_A_LANGUAGE) -> dict[str, np.ndarray]:
    """Unit prototypes from rows (text, lang, key); `key` seeds which rows of a frequent language are in the sample."""
    rows = rows.where(F.col("lang").isNotNull() & F.col("text").isNotNull())
    counts = {r.lang: r.n for r in rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}  # one row a language
    if not counts:
        return {}
    share = F.create_map(*[F.lit(x) for lang, n in counts.items() for x in (lang, int(min(1.0, a_language / n) * (1 << 20)))])
    sample = rows.where(F.pmod(F.xxhash64("key"), F.lit(1 << 20)) < share[F.col("lang")]).select("lang", "text")

    def bundle(batches):
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            for lang, text in zip(*(c.to_pylist() for c in batch.columns)):
                v = profile(text, dimensions, gram)
                if v is not None:
                    sums[lang] = sums.get(lang, 0) + v.astype(np.float64)
        if sums:
            yield pa.RecordBatch.from_pydict({"lang": list(sums), "part": [TaskContext.get().partitionId()] * len(sums), "v": list(sums.values())}, schema=_SUMS)

    def total(table):
        table = table.sort_by("part")  # floating-point sums in one order, whatever order rows came in
        vectors = table.column("v").combine_chunks().flatten().to_numpy().reshape(table.num_rows, -1)
        return pa.Table.from_pydict({"lang": table.column("lang")[:1], "part": table.column("part")[:1], "v": [vectors.sum(axis=0)]}, schema=_SUMS)

    # sums of tasks become sums of MERGE_WAYS groups, then one row a language: one job, and no task gets more than its share
    sums, schema = sample.mapInArrow(bundle, "lang string, part long, v array<double>"), "lang string, part long, v array<double>"
    merged = sums.groupBy("lang", F.pmod("part", F.lit(MERGE_WAYS))).applyInArrow(lambda _, t: total(t), schema).groupBy("lang").applyInArrow(lambda _, t: total(t), schema)
    out = {r.lang: np.array(r.v) for r in merged.collect()}  # one row a language
    return {k: (v / (np.linalg.norm(v) or 1)).astype(np.float32) for k, v in sorted(out.items())}


def identify(docs: DataFrame, prototypes: dict[str, np.ndarray], gram: int = GRAM) -> DataFrame:
    """doc_id, lang_pred, score (cosine, from 0 on) and margin over the runner-up, for every row (doc_id, text)."""
    names = sorted(prototypes)
    matrix = np.array([prototypes[n] for n in names]) if names else np.zeros((0, DIMENSIONS), np.float32)

    def predict(batches):
        for batch in batches:
            rows = []
            for doc, text in zip(*(c.to_pylist() for c in batch.columns)):
                v = profile(text, matrix.shape[1], gram) if names else None
                if v is None:
                    rows.append((doc, UNKNOWN, 0.0, 0.0))
                    continue
                cos = matrix @ v
                k = int(cos.argmax())
                rest = np.delete(cos, k)
                best = float(min(1.0, max(0.0, cos[k])))
                rows.append((doc, names[k], best, float(cos[k] - (rest.max() if len(rest) else 0.0))))
            cols = list(zip(*rows)) or [()] * 4
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.int64(), pa.string(), pa.float64(), pa.float64()))], ["doc_id", "lang_pred", "score", "margin"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(predict, "doc_id long, lang_pred string, score double, margin double")


def held_out(modulus: int, remainder: int) -> Column:
    """Whether crc32 of doc_id as text has that remainder; a null id counts as not held out."""
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(modulus)) == remainder, F.lit(False))


def identify_documents(docs: DataFrame) -> DataFrame:
    """Fit on the rows that are not held out (crc32(doc_id) mod 4 is not 2), predict all."""
    rows = docs.select(F.col("doc_id"), "text", "lang")
    learned = fit(rows.where(~held_out(4, 2)).select("text", "lang", F.col("doc_id").alias("key")))
    return identify(rows, learned).select("doc_id", held_out(4, 2).alias("held_out"), "lang_pred", "score", "margin")
