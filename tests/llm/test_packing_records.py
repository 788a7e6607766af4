import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from geotwin.llm import packing, records
from geotwin.llm.tokens import encoder, tokenizer_path


def brute_ids(text):
    return encoder(tokenizer_path()).library.encode(text or "", add_special_tokens=False).ids


def check_pieces(docs, rows):
    want = Counter()
    for r in docs.collect():
        ids = np.array(brute_ids(r.text) + [1], np.uint32)
        for s in range(0, len(ids), 2048):
            part = ids[s : s + 2048]
            want[(r.doc_id, s, len(part), zlib.crc32(part.tobytes()), len(ids))] += 1
    assert Counter((r.doc_id, r.start, r.length, r.ids_crc32, r.doc_tokens) for r in rows) == want
    by = defaultdict(list)
    for r in rows:
        by[r.sequence_id].append((r.offset, r.length))
    for spans in by.values():
        at = 0
        for offset, length in sorted(spans):
            assert offset == at
            at += length
        assert at <= 2048
    return by


def test_packing_small(small):
    rows = packing.pack_documents(small).collect()
    by = check_pieces(small, rows)
    total = sum(r.length for r in rows)
    assert len(by) <= -(-total // 2048) * 1.02 + 2
    assert sorted(by) == list(range(len(by)))


def test_packing_odd(odd, empty):
    check_pieces(odd, packing.pack_documents(odd).collect())
    assert packing.pack_documents(empty).count() == 0


def test_plan_uses_every_length_once():
    rng = random.Random(3)
    for top in (5, 300, 2048):
        counts = Counter(rng.randint(1, top) for _ in range(5000))
        used = Counter()
        for use, times in packing.plan(counts):
            assert times > 0 and sum(k * m for k, m in use) <= 2048
            for k, m in use:
                used[k] += m * times
        assert used == counts


def test_least_squares_finds_an_exact_cover():
    counts = {1500: 40, 548: 30, 1000: 7, 48: 7, 274: 20}
    x = packing.repeats(counts, [(1500, 548), (1000, 1000, 48), (1500, 274, 274)], sweeps=500)
    assert (x >= 0).all() and abs(x[0] - 30) < 1.5 and abs(x[2] - 10) < 1.5


def test_sequences_hold_the_ids(small):
    pieces = packing.token_pieces(small.limit(40), with_ids=True).cache()
    out = packing.sequences(packing.pack(pieces)).collect()
    assert sum(r.n_tokens for r in out) == sum(r.length for r in pieces.collect())
    assert all(len(r.ids) == 2048 for r in out)


@pytest.mark.parametrize("n", [4, 8, 11, 512, 513, 5000])
def test_crc32c(n):
    data = bytes(random.Random(n).randbytes(n))
    c = 0xFFFFFFFF
    for b in data:
        c ^= b
        for _ in range(8):
            c = (c >> 1) ^ (0x82F63B78 if c & 1 else 0)
    assert int(records.crc32c([b"12345678", data])[1]) == c ^ 0xFFFFFFFF


def test_crc32c_known_value():
    assert int(records.crc32c([b"123456789"])[0]) == 0xE3069283


def expect_records(docs):
    out, start = [], 0
    rows = sorted(docs.collect(), key=lambda r: (r.doc_id is not None, r.doc_id or 0, r.text or ""))
    for r in rows:
        ids = np.array(brute_ids(r.text) + [2], np.uint32)
        out.append((r.doc_id, start, len(ids), zlib.crc32(ids.tobytes())))
        start += len(ids)
    return out


def by_place(df):
    return sorted((tuple(r) for r in df.collect()), key=lambda r: r[1])


def test_records(spark, small, odd, empty):
    for docs in (small, odd):
        manifest = records.write_records(docs, files=3)
        assert by_place(records.read_records(spark, manifest)) == expect_records(docs)
    assert records.read_records(spark, records.write_records(empty)).count() == 0


def test_records_by_index_and_damage(spark, small, tmp_path):
    manifest = records.write_records(small.limit(50), path=f"file://{tmp_path}", files=2)
    path = manifest[0][1]
    whole = list(records.read_file(path))
    assert records.read_at(path, [3, 0]) == [whole[3], whole[0]]
    raw = bytearray(open(path[7:], "rb").read())
    raw[40] ^= 1
    open(path[7:], "wb").write(raw)
    with pytest.raises(ValueError):
        list(records.read_file(path))
