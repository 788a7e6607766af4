import hashlib
import math
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

from geotwin.llm import hostrules, langid, media, mixing, quality
from geotwin.llm.common import written


def test_language_held_out_accuracy(small, odd, empty):
    rows = langid.identify_documents(small).collect()
    truth = {r.doc_id: r.lang for r in small.collect()}
    test = [r for r in rows if r.held_out and r.lang_pred != "und"]
    assert len(rows) == 1000 and len(test) > 200
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in rows)
    assert np.mean([r.lang_pred == truth[r.doc_id] for r in test]) > 0.98
    got = langid.identify_documents(odd).collect()
    assert len(got) == 10 and all(0 <= r.score <= 1 for r in got)
    assert {r.lang_pred for r in got if r.doc_id in (3, 4, 8)} == {"und"}
    assert langid.identify_documents(empty).count() == 0


def test_profile_binds_permuted_letters():
    a, b, c = (langid.letter(ord(x)).astype(float) for x in "abc")
    gap = langid.letter(0).astype(float)
    grams = [(gap, a, b), (a, b, c), (b, c, gap)]
    want = sum(np.roll(x, 2) * np.roll(y, 1) * z for x, y, z in grams)
    assert np.allclose(langid.profile(" Abc!"), want / np.linalg.norm(want), atol=1e-6)


def test_quality_held_out_accuracy(spark, small, odd, empty):
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    rows = {r.doc_id: r for r in quality.score_documents(small, labels).collect()}
    truth = {r.doc_id: r.quality for r in labels.collect()}
    test = [rows[k] for k in truth if rows[k].held_out]
    assert len(rows) == 1000 and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.3) for r in rows.values())
    assert np.mean([r.predicted == truth[r.doc_id] for r in test]) > 0.95
    assert len(quality.score_documents(odd, labels).collect()) == 10
    assert len(quality.score_documents(odd, labels.limit(0)).collect()) == 10
    assert quality.score_documents(empty, labels).count() == 0


def test_dual_coordinate_descent_separates():
    rng = np.random.default_rng(1)
    rows = [(np.unique(np.append(rng.integers(0, 500, 20), 600 + q)).astype(np.int32), q) for q in rng.integers(0, 2, 200).tolist()]
    m = quality.fit(rows)
    z = [(m["weights"][x].sum() / np.linalg.norm(m["ratio"][x]), q) for x, q in rows]
    assert min(v for v, q in z if q) > max(v for v, q in z if not q)


def test_media_round_trip(odd, empty):
    rows = media.digest(odd).collect()
    texts = Counter()
    for r in odd.collect():
        raw = (r.text or "").encode()
        full = raw + b"\0" * (max(1, -(-len(raw) // 64)) * 64 - len(raw))
        texts[(r.doc_id, len(raw), len(full), hashlib.sha256(full).hexdigest(), zlib.crc32(full[-64:]))] += 1
    assert Counter((r.doc_id, r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) for r in rows) == texts
    same = {r.feature for r in rows if r.doc_id in (5, 6)} | {r.media_sha256 for r in rows if r.doc_id in (5, 6)}
    assert len(same) == 2 and all(r.media_bytes == r.payload_bytes + 44 for r in rows)
    assert media.digest(empty).count() == 0


def test_media_tensors(small):
    table = media.extract(small.limit(5)).toArrow()
    out = media.as_tensor_table(table)
    assert out.schema.field("log_mel").type == pa.fixed_shape_tensor(pa.float32(), (64, 32), dim_names=("frame", "mel"))
    assert out.num_rows == sum(len(t) for t in table.column("tensors").to_pylist())
    for r in table.to_pylist():
        assert media.from_wav(r["media"])[1] == media.RATE


def test_resample_keeps_a_low_tone_and_drops_a_high_one():
    t = np.arange(8000) / 8000
    y = media.resample(np.sin(2 * np.pi * 440 * t))
    assert len(y) == 6000
    spectrum = np.abs(np.fft.rfft(y[500:-500] * np.hanning(5000)))
    assert abs(spectrum.argmax() * 6000 / 5000 - 440) < 3
    assert np.abs(media.resample(np.sin(2 * np.pi * 3700 * t))[200:-200]).max() < 0.25


def test_hysteresis():
    e = np.array([0, 0, 5, 3, 3, 0, 3, 0, 5, 5], float)
    mean, dev = e.mean(), e.std()
    spans = media.segments(e, (4 - mean) / dev, (1 - mean) / dev)
    assert spans == [(2, 5), (8, 10)]


def brute_base(text):
    text = text or ""
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    wins = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    n = Counter(wins)
    hit = {i + k for i, w in enumerate(wins) if n[w] > 1 for k in range(3)}
    seen, dup = set(), 0
    for line in text.split("\n"):
        if re.search(r"[^\x20\x09-\x0D]", line):
            dup += line in seen
            seen.add(line)
    failed = len(words) < 50 or 100 * len(hit) > 50 * len(words)
    return len(words), sum(map(len, words)), sum(text.count(c) for c in "#*$%&|<>"), dup, len(hit), failed


def test_host_rules(small, odd, empty):
    for docs in (small, odd):
        texts = Counter((r.doc_id, *brute_base(r.text)) for r in docs.collect())
        rows = hostrules.judge_documents(docs).collect()
        assert Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in rows) == texts
        assert not any(r.kept and r.base_failed for r in rows)
    assert hostrules.judge_documents(empty).count() == 0


def test_a_bad_host_takes_its_documents_along(spark):
    good = " ".join(f"w{i}" for i in range(60))
    rows = [(i, "bad" if i < 20 else f"h{i % 5}", good if i % 10 == 0 or i >= 20 else "short") for i in range(200)]
    out = {r.doc_id: r.kept for r in hostrules.judge_documents(spark.createDataFrame(rows, "doc_id long, source string, text string")).collect()}
    assert not out[0] and not out[10] and all(out[i] for i in range(20, 200))


def test_join_stats_beyond_the_check(spark, monkeypatch):
    from geotwin.llm import common

    monkeypatch.setattr(common, "SMALL_ROWS", 2)
    docs = spark.createDataFrame([(i, "hot" if i % 3 else f"k{i % 600}") for i in range(3000)] + [(1, None)], "id long, k string")
    stats = written(docs.where("k is not null").groupBy("k").count(), "t")
    got = common.join_stats(docs, stats, "k", "count").collect()
    want = Counter(r.k for r in docs.collect())
    assert len(got) == 3001 and all((r["count"] is None) if r.k is None else r["count"] == want[r.k] for r in got)


def brute_poisson(seed, doc, rate):
    u = int(hashlib.md5(f"{seed}:{doc}".encode()).hexdigest()[:13], 16) / 2**52
    p = c = math.exp(-rate)
    k = 0
    while c <= u and k < 500:
        k += 1
        p *= rate / k
        c += p
    return k


def test_mixing(small, odd, empty):
    got = Counter((r.doc_id, r.source) for r in mixing.replicate(small, {"src1": 3.0, "src2": 1.0, None: 5.0}).collect())
    rows = small.collect()
    n = Counter(r.source for r in rows)
    want = Counter()
    for r in rows:
        w = {"src1": 3.0, "src2": 1.0}.get(r.source, 0) / 4  # no null source here
        k = brute_poisson(17, r.doc_id, len(rows) * w / n[r.source]) if w else 0
        if k:
            want[(r.doc_id, r.source)] = k
    assert got == want
    out = mixing.replicate(odd.withColumnRenamed("rank", "copy"))
    assert out.columns == ["doc_id", "text", "lang", "source", "n_chars", "length", "_bucket", "copy", "copy_", "copies"]
    assert out.count() > 0 and mixing.replicate(empty).count() == 0


@pytest.mark.parametrize("rate", [0.01, 1.0, 37.5, 1500.0])
def test_poisson_mean(spark, rate):
    from pyspark.sql import functions as F

    m, v = spark.range(4000).select(mixing.copies_of(3, F.col("id"), F.lit(rate)).alias("n")).agg(F.avg("n"), F.var_pop("n")).first()
    assert abs(m - rate) < 5 * (rate / 4000) ** 0.5 and abs(v / rate - 1) < 0.35 + 0.5 * (rate < 0.1)
