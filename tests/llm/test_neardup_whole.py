"""Near duplicates that repeated passages hide, and one row of each class."""
from geotwin.llm import neardup

from .test_neardup import brute_classes, got


def test_repeated_differing_passages(spark):
    """Each pair shares 96 shingles and repeats an own refrain of six words a hundred times: set similarity 0.83."""
    rows = []
    for i in range(20):
        shared = " ".join(f"s{i}x{j}" for j in range(100))
        for side in "ab":
            rows.append((len(rows), shared + " " + " ".join(f"{side}{i}x{j}" for j in range(6)) + (" " + " ".join(f"{side}{i}x{j}" for j in range(6))) * 99))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = brute_classes(docs.collect())
    assert {c for _, c in want} == set(range(0, 40, 2))
    assert got(docs) == want


def test_one_row_of_each_class(spark):
    """Copies without an id, with an id beside them, and with a repeated id leave one row each."""
    a, b, c, d = (" ".join(f"{k}{j}" for j in range(60)) for k in "abcd")
    rows = [(None, a, "x"), (None, a, "y"), (None, a + " end", "x"), (None, b, "x"), (2, b, "x"), (3, b, "x"), (4, c, "y"), (4, c, "x"), (4, d, "x"), (1, d + " end", "x"), (5, None, "x"), (None, "", "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    kept = [tuple(r) for r in neardup.one_row_of_each(docs).collect()]
    assert len(kept) == 5
    assert sorted((r for r in kept if r[0] is not None), key=str) == [(1, d + " end", "x"), (2, b, "x"), (4, c, "x"), (5, None, "x")]
    assert [r[1] in (a, a + " end") for r in kept if r[0] is None] == [True]


def test_pipeline_stage_keeps_one_row_of_each_class(odd, spark):
    import corpus_pipeline

    near = dict(corpus_pipeline.STAGES)["near dedup"](spark, odd, "").collect()
    assert sorted((r.doc_id or -1) for r in near) == [-1, 1, 2, 3, 5, 7, 8]
