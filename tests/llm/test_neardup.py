import itertools
import random
import re
from collections import defaultdict

import numpy as np
import pytest

from geotwin.llm import neardup


def brute_classes(rows):
    """class_id by row from all pairs of distinct texts."""
    low = {}
    for r in rows:
        t = r.text or ""
        ids = [x for x in (low.get(t), r.doc_id) if x is not None]
        low[t] = min(ids) if ids else None
    sets, inverted = {}, defaultdict(list)
    for t in low:
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        sets[t] = {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()
    parent = {t: t for t in low}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    texts = list(low)
    for t in texts:
        for s in sets[t]:
            inverted[s].append(t)
    done = set()
    for group in inverted.values():
        for a, b in itertools.combinations(group, 2):
            if (a, b) not in done:
                done.add((a, b))
                n = len(sets[a] & sets[b])
                if 5 * n >= 4 * (len(sets[a]) + len(sets[b]) - n):
                    parent[find(a)] = find(b)
    least = {}
    for t in texts:
        ids = [x for x in (least.get(find(t)), low[t]) if x is not None]
        least[find(t)] = min(ids) if ids else None
    return sorted(((r.doc_id, least[find(r.text or "")]) for r in rows), key=str)


def got(docs):
    return sorted((tuple(r) for r in neardup.classes(docs).collect()), key=str)


def test_classes_equal_brute_force(small, odd, empty):
    for docs in (small, odd):
        assert got(docs) == brute_classes(docs.collect())
    assert neardup.classes(empty).count() == 0


@pytest.fixture(scope="module")
def chained(spark):
    """A large group of edits of one text, whose members are linked in chains."""
    rng = random.Random(4)
    base = [f"w{i}" for i in range(120)]
    rows = [(0, " ".join(base))]
    for i in range(1, 160):
        words = rows[rng.randrange(len(rows))][1].split() if rng.random() < 0.5 else list(base)
        for _ in range(rng.choice([1, 2, 2, 3, 6])):
            words[rng.randrange(len(words))] = f"x{rng.randrange(10**6)}"
        rows.append((i, " ".join(words)))
    rng.shuffle(rows)
    return spark.createDataFrame(rows, "doc_id long, text string")


@pytest.mark.parametrize("block", [2_000_000, 4_000, 900])
def test_a_large_group_in_blocks(chained, monkeypatch, block):
    monkeypatch.setattr(neardup, "BLOCK_SHINGLES", block)
    assert got(chained) == brute_classes(chained.collect())


def test_signatures_estimate_probability_jaccard():
    rng = np.random.default_rng(2)
    items = rng.integers(1, 2**63, 300).astype(np.uint64)
    wa, wb = rng.integers(0, 4, 300) * 1.0, rng.integers(0, 4, 300) * 1.0
    a, b = wa / wa.sum(), wb / wb.sum()
    want = sum(1 / np.maximum(a / a[i], b / b[i]).sum() for i in range(300) if a[i] > 0 and b[i] > 0)
    m = 4000
    x = neardup.signature(items[wa > 0], wa[wa > 0], m)
    y = neardup.signature(items[wb > 0], wb[wb > 0], m)
    assert abs((x == y).mean() - want) < 5 * (want * (1 - want) / m) ** 0.5


def test_components(spark):
    from geotwin.llm.common import written

    pairs = [(f"{i:04d}".encode(), f"{i + 1:04d}".encode()) for i in range(60) if i % 20] + [(b"9", b"8")]
    edges = written(spark.createDataFrame(pairs, "u binary, v binary"), "t")
    out = {bytes(r.key): bytes(r.label) for r in neardup.components(edges).collect()}
    assert out[b"9"] == b"8" and out[b"0020"] == b"0001" and out[b"0041"] == b"0041" and out[b"0060"] == b"0041" and len(out) == 62


def test_one_of_each(odd):
    kept = sorted((r.doc_id or -1) for r in neardup.one_of_each(odd).collect())
    assert kept == [-1, 1, 2, 2, 3, 5, 7, 8]
