from collections import Counter


import corpus_pipeline
from geotwin.llm import quality
from geotwin.llm.common import written

from .test_linededup import brute as brute_lines
from .test_mixing_brute import brute_counts
from .test_neardup import brute_classes
from .test_packing_records import check_pieces

SF = "/root/testdata/sf0.01"


def test_stages_against_brute_force(spark, small):
    stages = dict(corpus_pipeline.STAGES)
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality classifier", "line dedup", "near dedup", "mixing", "packing"]
    docs = small
    kept = written(stages["quality classifier"](spark, docs, SF), "t")
    model = quality.learn(small, spark.read.parquet(f"{SF}/labels.parquet"))
    want = {r.doc_id for r in docs.collect() if quality.score_one(model, r.text) >= 0.3}
    assert {r.doc_id for r in kept.collect()} == want and 0.8 * docs.count() < len(want) < docs.count()
    assert kept.columns == small.columns

    lines = written(stages["line dedup"](spark, kept, SF), "t")
    expect = {k[0]: k for k in brute_lines(kept.collect())}
    import hashlib

    for r in lines.collect():
        assert hashlib.sha256(r.text.encode()).hexdigest() == expect[r.doc_id][3] and r.n_chars == len(r.text)

    near = written(stages["near dedup"](spark, lines, SF), "t")
    assert sorted(r.doc_id for r in near.collect()) == sorted({c for _, c in brute_classes(lines.collect())})

    mixed = written(stages["mixing"](spark, near, SF), "t")
    assert Counter(r.doc_id for r in mixed.collect()) == brute_counts(near.collect())

    rows = stages["packing"](spark, mixed, SF).collect()
    by = check_pieces(mixed, rows)
    assert len(by) <= -(-sum(r.length for r in rows) // 2048) * 1.03 + 2
    whole = corpus_pipeline.run(spark, SF)
    assert whole.columns == ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
    key = lambda r: (r.doc_id, r.start, r.length, r.ids_crc32)
    assert Counter(map(key, whole.collect())) == Counter(map(key, rows))


def test_empty_documents(spark, empty):
    docs = empty.select(*corpus_pipeline.COLUMNS)
    for _, stage in corpus_pipeline.STAGES:
        docs = written(stage(spark, docs, SF), "t")
    assert docs.count() == 0


def test_odd_documents(spark, odd):
    docs = odd
    for _, stage in corpus_pipeline.STAGES:
        docs = written(stage(spark, docs, SF), "t")
    assert docs.count() > 0
