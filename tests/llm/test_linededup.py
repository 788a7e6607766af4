import hashlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from geotwin.llm import linededup
from geotwin.llm.mph import MinimalHash

LAST = (1 << 63) - 1


def brute(rows):
    strip = " \t\n\x0b\x0c\r"
    up = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    key = lambda x: x.strip(strip).translate(up)
    holders = defaultdict(set)
    for r in rows:
        for x in (r.text or "").split("\n"):
            holders[key(x)].add(LAST if r.doc_id is None else r.doc_id)
    out = Counter()
    for r in rows:
        lines, d = (r.text or "").split("\n"), LAST if r.doc_id is None else r.doc_id
        kept = [x for x in lines if len(key(x)) < 10 or len(holders[key(x)]) < 2 or min(holders[key(x)]) == d]
        out[(r.doc_id, len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest())] += 1
    return out


@pytest.mark.parametrize("shard_keys, hot", [(200_000, 1 / 4096), (100, 1 / 4096), (50, 1e-9), (100, 2.0)])
def test_lines(small, odd, empty, monkeypatch, shard_keys, hot):
    monkeypatch.setattr(linededup, "KEYS_A_SHARD", shard_keys)
    monkeypatch.setattr(linededup, "HOT_SHARE", hot)
    for docs in (small, odd):
        got = Counter(tuple(r) for r in linededup.line_digest(docs).collect())
        assert got == brute(docs.collect())
    assert linededup.line_digest(empty).count() == 0


def test_operator_keeps_the_columns(odd):
    out = linededup.deduplicate(odd)
    assert out.schema == odd.schema
    rows = {r.doc_id: r for r in out.collect()}
    assert rows[1].text == "The quick brown fox jumps over it.\nthe QUICK brown fox  \n\n x"
    assert rows[2].text == "Il était une fois" and rows[2].n_chars == len(rows[2].text) and rows[6].lang == "de"


@pytest.mark.parametrize("n", [0, 1, 63, 5000])
def test_minimal_perfect_hash(n):
    keys = np.random.default_rng(n).integers(0, 2**63, n).astype(np.uint64)
    f = MinimalHash.build(keys)
    assert sorted(f(keys)) == list(range(n))
    g, used = MinimalHash.from_bytes(f.to_bytes() + b"tail")
    assert used == len(f.to_bytes()) and (g(keys) == f(keys)).all()
    assert 8 * len(f.words) <= 0.7 * n + 2000


def test_equal_keys_are_refused():
    with pytest.raises(ValueError):
        MinimalHash.build(np.array([5, 5], np.uint64))
