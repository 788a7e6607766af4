"""Independent versions of what no SQL can say: language profiles, quality indicators and audio features."""
import math
import zlib

import numpy as np
import pytest

from geotwin.llm import langid, media, quality


def naive_profile(text):
    codes, gap = [0], True
    for ch in (text or "").lower():
        if ch.isalpha():
            codes.append(ord(ch))
            gap = False
        elif not gap:
            codes.append(0)
            gap = True
    if not any(codes):
        return None
    if codes[-1]:
        codes.append(0)
    codes += [0] * max(0, 3 - len(codes))
    total = np.zeros(1024)
    for i in range(len(codes) - 2):
        a, b, c = (langid.letter(x).astype(float) for x in codes[i : i + 3])
        total += np.roll(a, 2) * np.roll(b, 1) * c
    return total / np.linalg.norm(total)


def test_languages_equal_a_naive_version(small):
    docs = small.where("doc_id % 9 = 0 and length(text) < 4000")
    rows = docs.collect()
    sums = {}
    for r in rows:
        v = naive_profile(r.text)
        if r.lang and v is not None and zlib.crc32(str(r.doc_id).encode()) % 4 != 2:
            sums[r.lang] = sums.get(r.lang, 0) + v
    names = sorted(sums)
    prototypes = np.array([sums[n] / np.linalg.norm(sums[n]) for n in names])
    got = {r.doc_id: r for r in langid.identify_documents(docs).collect()}
    assert len(got) == len(rows) > 60
    for r in rows:
        v = naive_profile(r.text)
        cos = prototypes @ v if v is not None else None
        assert got[r.doc_id].lang_pred == ("und" if v is None else names[int(cos.argmax())])
        assert got[r.doc_id].score == pytest.approx(0.0 if v is None else max(0.0, cos.max()), abs=1e-4)


def naive_indicators(text):
    b = (text or "").encode()
    kinds = [quality._CLASS[x] for x in b]
    runs = [k for i, k in enumerate(kinds) if i == 0 or k != kinds[i - 1]]
    words = b.split()
    same = [int(x == y) for x, y in zip(words, words[1:])]
    found = {0}
    for values, width, longest, base in ((list(b), 8, 3, 0), (runs, 3, 6, 8), (same, 1, 4, 16)):
        for n in range(1, longest + 1):
            for i in range(len(values) - n + 1):
                code = 0
                for v in values[i : i + n]:
                    code = code << width | int(v)
                found.add(int(quality._mix(np.array([code]), base + n)[0]))
    return found


@pytest.mark.parametrize("text", [None, "", "a", "Ab ab ab ab\n\n12 !!  ü é", "x\x0by\x0cy y", "no NO no no", " lead and trail \t"])
def test_indicators_equal_a_naive_version(text):
    assert set(quality.indicators(text).tolist()) == naive_indicators(text)


def test_scores_equal_a_naive_version(spark, small):
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    model = quality.learn(small, labels)
    got = {r.doc_id: r.score for r in quality.score_documents(small, labels).collect()}
    for r in small.where("doc_id % 40 = 0 and length(text) < 6000").collect():
        x = naive_indicators(r.text)
        assert set(quality.indicators(r.text).tolist()) == x
        norm = math.sqrt(sum(float(model["ratio"][i]) ** 2 for i in x)) or 1.0
        z = model["slope"] * sum(float(model["weights"][i]) for i in x) / norm + model["shift"]
        assert got[r.doc_id] == pytest.approx(1 / (1 + math.exp(-z)), abs=1e-3)


def test_repeated_labels_and_ids_stay_bounded(spark):
    docs = spark.createDataFrame([(7, f"word{i} word") for i in range(400)] + [(8, "!!! $$$")] * 50, "doc_id long, text string")
    labels = spark.createDataFrame([(7, 1)] * 300 + [(8, 0)] * 300 + [(None, 1), (7, None)], "doc_id long, quality int")
    kept = []
    fit = quality.fit
    try:
        quality.fit = lambda rows, **k: kept.append(len(rows)) or fit(rows, **k)
        quality.learn(docs, labels, rows=40)
    finally:
        quality.fit = fit
    assert 0 < kept[0] <= 80


def naive_log_mel(samples, rate=8000):
    x = [(v - 128) / 128 for v in samples]
    taps, up, down = media.TAPS, media.UP, media.DOWN
    middle = (up * taps - 1) / 2
    h = [np.sinc((n - middle) / max(up, down)) * np.kaiser(up * taps, 6.0)[n] for n in range(up * taps)]
    y = []
    for n in range(len(x) * up // down):
        phase, first = n * down % up, n * down // up
        part = h[phase::up][::-1]
        at = lambda k: x[k] if 0 <= k < len(x) else 0.0
        y.append(sum(c * at(first + k - taps // 2) for k, c in enumerate(part)) / sum(part))
    rate = rate * up // down
    width, hop = round(rate * 0.025), round(rate * 0.010)
    size = 1 << (width - 1).bit_length()
    frames = max(0, -(-(len(y) - width) // hop)) + 1
    y += [0.0] * (width + (frames - 1) * hop - len(y))
    mel = lambda f: 2595 * math.log10(1 + f / 700)
    edges = [700 * (10 ** (mel(rate / 2) * k / 33 / 2595) - 1) for k in range(34)]
    out = []
    for j in range(frames):
        w = [y[j * hop + n] * (0.5 - 0.5 * math.cos(2 * math.pi * n / (width - 1))) for n in range(width)]
        power = [abs(sum(v * complex(math.cos(2 * math.pi * f * n / size), -math.sin(2 * math.pi * f * n / size)) for n, v in enumerate(w))) ** 2 for f in range(size // 2 + 1)]
        row = []
        for lo, mid, hi in zip(edges, edges[1:], edges[2:]):
            total = 0.0
            for f, p in enumerate(power):
                hz = f * rate / size
                total += p * max(0.0, min((hz - lo) / (mid - lo), (hi - hz) / (hi - mid)))
            row.append(math.log(total + 1e-6))
        out.append(row)
    return np.array(out)


def test_stored_tensors_equal_a_naive_version(spark):
    texts = ["Some words of a text, " * 20, "x", None, "é日本 " * 70]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    manifest = media.write_tensors(docs)
    rows = {r.doc_id: r for r in media.read_digest(manifest).collect()}
    found = {}
    for r in manifest.collect():
        for batch in media.read_tensors(r.path):
            assert batch.schema.field("log_mel").type == media.TENSOR
            flat = batch.column("log_mel").storage.flatten().to_numpy().reshape(-1, media.TILE_FRAMES, media.MELS)
            for doc, a, b, tile in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "start_s", "end_s")), flat):
                found.setdefault(doc, []).append((a, b, tile))
    assert sorted(found) == sorted(rows) == [0, 1, 2, 3]
    for doc, text in enumerate(texts):
        want = naive_log_mel(media.payload(text)[0])
        tiles = sorted(found[doc], key=lambda t: t[0])
        got = np.concatenate([t for _, _, t in tiles])
        assert len(tiles) == -(-len(want) // 64) and np.abs(got[: len(want)] / 100 - want).max() < 0.02
        assert (got[len(want) :] == round(math.log(1e-6) * 100)).all()
        assert tiles[-1][1] == pytest.approx(len(want) * 0.010) and rows[doc].feature.startswith(f"{len(want)}x32;tiles={len(tiles)};")


@pytest.mark.parametrize("energy, want", [([0, 0, 9, 9, 0, 0], [(2, 4)]), ([0] * 20 + [9, 4, 4, 9, 0, 0], [(20, 24)]), ([1, 1, 1], [])])
def test_hysteresis_by_hand(energy, want):
    assert media.segments(np.array(energy, float)) == want
