import hashlib
import random
from collections import Counter

import numpy as np
import pytest

from geotwin.llm import suffixes


def brute(rows, length=400):
    texts = [(r.text or "").encode() for r in rows]
    seen, twice = set(), set()
    for t in texts:
        for i in range(len(t) - length + 1):
            w = hash(t[i : i + length])
            (twice if w in seen else seen).add(w)
    out = Counter()
    for r, t in zip(rows, texts):
        cover = np.zeros(len(t) + 1, bool)
        end = 0
        for i in range(len(t) - length + 1):
            if hash(t[i : i + length]) in twice:
                cover[max(i, end) : i + length] = True
                end = i + length
        edges = np.count_nonzero(cover & ~np.concatenate(([False], cover[:-1])))
        kept = bytes(b for b, c in zip(t, cover) if not c)
        out[(r.doc_id, len(t), int(cover.sum()), edges, hashlib.sha256(kept).hexdigest())] += 1
    return out


def got(docs):
    return Counter(tuple(r) for r in suffixes.repeat_digest(docs).collect())


@pytest.mark.parametrize("block", [2 << 20, 100_000, 1_500])
def test_whole_table(small, odd, empty, monkeypatch, block):
    """The smallest block holds two copies, so most anchors are told apart by window hashes."""
    monkeypatch.setattr(suffixes, "BLOCK_BYTES", block)
    for docs in (small, odd):
        assert got(docs) == brute(docs.collect())
    assert suffixes.repeat_digest(empty).count() == 0


def test_shared_passages_in_new_surroundings(spark, monkeypatch):
    rng = random.Random(1)
    word = lambda: "".join(rng.choices("abcdef", k=rng.randint(1, 7)))
    passages = [" ".join(word() for _ in range(n)) for n in (60, 90, 110, 200, 500)]
    rows = []
    for i in range(120):
        parts = [" ".join(word() for _ in range(rng.randint(0, 80)))]
        for _ in range(rng.randint(0, 3)):
            p = rng.choice(passages)
            a = rng.randint(0, max(0, len(p) - 395))
            parts += [p[a : a + rng.choice([395, 399, 400, 401, 640, 5000])], " ".join(word() for _ in range(rng.randint(0, 5)))]
        rows.append((i, "".join(parts)))
    rows.append((200, "ab" * 900 + "c" + "ab" * 300))
    rows.append((201, "x" * 401))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert got(docs) == brute(docs.collect())


def test_buckets_are_in_suffix_order():
    rng = np.random.default_rng(3)
    base = rng.integers(97, 99, 3000, dtype=np.uint8)
    text = np.concatenate((base, rng.integers(97, 99, 500, dtype=np.uint8), base[:2500], base[1000:2000], base[:900]))
    windows = np.arange(len(text) - 400 + 1)
    raw, order, classes = text.tobytes(), [], []
    for own, klass in suffixes.sorted_buckets(text, windows, bucket=700):
        order += own.tolist()
        classes.append(len(own))
        for a, b, x, y in zip(own, own[1:], klass, klass[1:]):
            assert (raw[a : a + 400] == raw[b : b + 400]) == (x == y)
    assert len(classes) > 3 and sorted(order) == windows.tolist()
    keys = [raw[a : a + 400] for a in order]
    assert keys == sorted(keys)


def test_cover_meets_every_pair_of_residues():
    d = suffixes._common_distance(64)
    cover = set(suffixes.difference_cover(64).tolist())
    assert all((a + d[a, b]) % 64 in cover and (b + d[a, b]) % 64 in cover for a in range(64) for b in range(64))


def test_a_text_of_one_character_or_period_is_few_rows():
    for text in (b"x" * 50_000, b"abc" * 20_000, b"-=" * 9_000 + b"\n"):
        found = suffixes.segments(text)
        assert len(found) < 20
        assert sum(k * times for _, _, _, k, times in found) == len(text) - 399


def test_all_removed_bytes_come_from_the_sort(small, monkeypatch):
    """Without the sort's answers nothing is removed: exact copies too are found by sorting."""
    import pyarrow as pa

    assert sum(r.n_removed for r in suffixes.repeat_digest(small).collect()) > 0
    none = pa.table({n: pa.array([], pa.int64()) for n in ("anchor", "segment", "a", "b")})
    monkeypatch.setattr(suffixes, "_sort_block", lambda key, table: none)
    assert sum(r.n_removed for r in suffixes.repeat_digest(small).collect()) == 0
