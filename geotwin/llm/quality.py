"""Quality classifier: naive Bayes support vectors over n-gram indicators.

Indicators of a text: byte n-grams (1 to 3), n-grams (1 to 6) of its sequence of character classes, where a run of
one class counts once, and n-grams (1 to 4) of "this word is the word before". Each indicator is scaled by its class
log-count ratio; a linear model with hinge loss is fitted on the scaled, unit-length rows by dual coordinate descent;
a logistic curve on the margins of the sample gives a score from 0 to 1.

The fit takes a bounded sample of labelled rows (`FIT_ROWS`, about, and twice that at most, however often ids or labels
repeat), whose hashed indicators reach the driver; the
model has `1 << BITS` weights at any corpus size. Scoring is one scan without a shuffle.

Defined results: a null text is scored as an empty one; without labels of both classes the score is the share of
label 1 in the sample, or 0.5 without any; null doc_ids and repeated rows are kept as they are.
"""
from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .langid import held_out

BITS = 18
FIT_ROWS = 8000
COST = 1.0
EPOCHS = 20
THRESHOLD = 0.3
#: Character classes of bytes: 0 other, 1 lower case or beyond ASCII, 2 upper case, 3 digit, 4 space, 5 line end, 6 sentence marks, 7 symbols.
_CLASS = np.zeros(256, np.uint8)
for _k, _chars in enumerate((b"abcdefghijklmnopqrstuvwxyz", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" \t", b"\n\r", b".,;:?'\"-()", b"!#*$%&|<>@^_~=+/\\{}[]"), 1):
    _CLASS[list(_chars)] = _k
_CLASS[128:] = 1
_WEIGHTS = np.random.default_rng(7).integers(1, 1 << 62, 4096, np.uint64) | np.uint64(1)


def _mix(x: np.ndarray, kind: int) -> np.ndarray:
    x = (x.astype(np.uint64) + np.uint64(kind << 56)) * np.uint64(0x9E3779B97F4A7C15)
    return ((x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)) >> np.uint64(64 - BITS)


def indicators(text: str | None) -> np.ndarray:
    """Sorted hashed indicators of a text."""
    b = np.frombuffer((text or "").encode("utf-8", "surrogatepass"), np.uint8)
    found = [np.zeros(1, np.uint64)]  # the constant
    code = np.zeros(len(b), np.uint32)
    for n in range(1, 4):
        code = (code[: len(b) - n + 1] << np.uint32(8)) | b[n - 1 :] if len(b) >= n else code[:0]
        found.append(_mix(np.unique(code), n))
    c = _CLASS[b]
    c = c[np.concatenate(([True], c[1:] != c[:-1]))] if len(c) else c
    code = np.zeros(len(c), np.uint32)
    for n in range(1, 7):
        code = (code[: len(c) - n + 1] << np.uint32(3)) | c[n - 1 :] if len(c) >= n else code[:0]
        found.append(_mix(np.unique(code), 8 + n))
    space = np.isin(b, np.frombuffer(b" \t\n\r\x0b\x0c", np.uint8))
    starts = np.flatnonzero(~space & np.concatenate(([True], space[:-1])))
    if len(starts):
        place = np.arange(starts[0], len(b)) - np.repeat(starts, np.diff(np.append(starts, len(b))))
        value = np.where(space[starts[0] :], 0, b[starts[0] :].astype(np.uint64) + np.uint64(1)) * _WEIGHTS[place % 4096]
        words = np.add.reduceat(value, starts - starts[0])
        same = (words[1:] == words[:-1]).astype(np.uint8)
        code = np.zeros(len(same), np.uint8)
        for n in range(1, 5):
            code = (code[: len(same) - n + 1] << 1) | same[n - 1 :] if len(same) >= n else code[:0]
            found.append(_mix(np.unique(code), 16 + n))
    return np.unique(np.concatenate(found)).astype(np.int32)


def fit(rows: list[tuple[np.ndarray, int]], cost: float = COST, epochs: int = EPOCHS) -> dict:
    """{'weights', 'ratio', 'slope', 'shift'}: score = logistic(slope * weights.x / |ratio.x| + shift)."""
    y = np.array([1 if q == 1 else -1 for _, q in rows])
    n, n1 = len(y), int((y > 0).sum())
    if not n1 or n1 == n:
        p = min(0.999, max(0.001, n1 / n)) if n else 0.5
        return {"weights": None, "ratio": None, "slope": 0.0, "shift": float(np.log(p / (1 - p)))}
    counts = {s: np.ones(1 << BITS) for s in (1, -1)}
    for (x, _), s in zip(rows, y):
        counts[s][x] += 1
    ratio = (np.log(counts[1] / counts[1].sum()) - np.log(counts[-1] / counts[-1].sum())).astype(np.float32)
    scaled = [ratio[x] / (np.linalg.norm(ratio[x]) or 1.0) for x, _ in rows]
    norms = [float(v @ v) or 1.0 for v in scaled]
    upper = np.where(y > 0, cost, cost * min(10.0, n1 / (n - n1)) if n1 > n - n1 else cost)
    w, alpha, rng = np.zeros(1 << BITS, np.float32), np.zeros(n), np.random.default_rng(5)
    for _ in range(epochs):
        most = 0.0
        for i in rng.permutation(n):
            x, v = rows[i][0], scaled[i]
            gradient = y[i] * float(w[x] @ v) - 1
            new = min(max(alpha[i] - gradient / norms[i], 0.0), upper[i])
            step = new - alpha[i]
            if step:
                most = max(most, abs(step))
                alpha[i] = new
                w[x] += np.float32(step * y[i]) * v
        if most < 1e-3:
            break
    margins = np.array([float(w[x] @ v) for (x, _), v in zip(rows, scaled)])
    slope, shift = _logistic(margins, (y > 0).astype(float))
    return {"weights": w * ratio, "ratio": ratio, "slope": slope, "shift": shift}


def _logistic(m: np.ndarray, t: np.ndarray) -> tuple[float, float]:
    """Newton steps on the log loss with smoothed targets."""
    n1 = t.sum()
    t = np.where(t > 0, (n1 + 1) / (n1 + 2), 1 / (len(t) - n1 + 2))
    a, b = 1.0, 0.0
    x = np.stack([m, np.ones_like(m)], 1)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a * m + b, -30, 30)))
        h = (x * (p * (1 - p))[:, None]).T @ x + 1e-6 * np.eye(2)
        d = np.linalg.solve(h, x.T @ (t - p))
        a, b = a + d[0], b + d[1]
        if abs(d).max() < 1e-8:
            break
    return float(a), float(b)


def score_one(model: dict, text: str | None) -> float:
    z = model["shift"]
    if model["weights"] is not None:
        x = indicators(text)
        z += model["slope"] * float(model["weights"][x].sum()) / (float(np.linalg.norm(model["ratio"][x])) or 1.0)
    return float(1 / (1 + np.exp(-min(30.0, max(-30.0, z)))))


def learn(docs: DataFrame, labels: DataFrame, label: str = "quality", rows: int = FIT_ROWS) -> dict:
    """Fit on labelled documents whose crc32(doc_id) mod 5 is not 0; `rows` bounds the sample, about (2 * rows at most)."""
    known = labels.select("doc_id", F.col(label).cast("int").alias("_label")).where(F.col("_label").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(5, 0)).distinct()
    n = known.count()
    chosen = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < int(min(1.0, rows / max(n, 1)) * (1 << 20)))
    sample = docs.select("doc_id", F.col("text").cast("string").alias("text")).join(F.broadcast(chosen), "doc_id").select("doc_id", "_label", "text")  # `rows` rows, about

    def features(batches):
        for batch in batches:
            doc, label, text = (c.to_pylist() for c in batch.columns)
            yield pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(label, pa.int32()), pa.array([indicators(t).tobytes() for t in text], pa.binary())], ["doc_id", "label", "x"])

    found = sample.mapInArrow(features, "doc_id long, label int, x binary").orderBy(F.xxhash64("doc_id", "x"), "label")
    got = found.limit(2 * rows).toArrow().to_pydict()
    order = sorted(range(len(got["x"])), key=lambda i: (got["doc_id"][i], got["label"][i], got["x"][i]))
    return fit([(np.frombuffer(got["x"][i], np.int32), got["label"][i]) for i in order])


def scored(docs: DataFrame, model: dict) -> DataFrame:
    """All columns of `docs` but the text, with _score from 0 to 1. One scan."""
    kept = [c for c in docs.columns if c != "text"]
    shared = docs.sparkSession.sparkContext.broadcast(model)  # fixed size

    def score(batches):
        for batch in batches:
            s = pa.array([score_one(shared.value, t) for t in batch.column(len(kept)).to_pylist()], pa.float64())
            yield pa.RecordBatch.from_arrays([batch.column(k) for k in range(len(kept))] + [s], kept + ["_score"])

    schema = T.StructType([docs.schema[c] for c in kept] + [T.StructField("_score", T.DoubleType())])
    return docs.select(*kept, F.col("text").cast("string").alias("text")).mapInArrow(score, schema)


def kept_documents(docs: DataFrame, model: dict, threshold: float = THRESHOLD) -> DataFrame:
    """The rows that the classifier accepts, with their own columns."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index("text")

    def keep(batches):
        for batch in batches:
            yield batch.filter(pa.array([score_one(shared.value, t) >= threshold for t in batch.column(at).to_pylist()], pa.bool_()))

    return docs.mapInArrow(keep, docs.schema)


def score_documents(docs: DataFrame, labels: DataFrame) -> DataFrame:
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    out = scored(ids, learn(ids, labels))
    return out.select("doc_id", held_out(5, 0).alias("held_out"), F.col("_score").alias("score"), (F.col("_score") >= THRESHOLD).cast("int").alias("predicted"))
