"""Rows without an id, and copies of one row: right results, and no single task for them."""
import hashlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from geotwin.llm import linededup, mixing, neardup, packing, records
from geotwin.llm.common import join_stats, written

from .test_neardup import brute_classes
from .test_packing_records import check_pieces, expect_records


@pytest.fixture(scope="module")
def nameless(spark):
    rows = [(None, f"A line that {i % 7} rows share\nown line number {i} here", "a") for i in range(90)]
    rows += [(None, "the very same text\nin very many rows", "a")] * 60 + [(None, None, None)] * 20
    rows += [(i, f"A line that {i % 7} rows share\nand another line {i // 2}", "b") for i in range(30)]
    return spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(6)


def test_lines(nameless):
    rows = [((1 << 63) - 1 if r.doc_id is None else r.doc_id, r) for r in nameless.collect()]
    holders = {}
    for d, r in rows:
        for line in (r.text or "").split("\n"):
            if len(line.strip()) >= 10:
                holders.setdefault(line.strip().lower(), set()).add(d)
    want = Counter()
    for d, r in rows:
        lines = (r.text or "").split("\n")
        kept = [x for x in lines if len(holders.get(x.strip().lower(), ())) < 2 or min(holders[x.strip().lower()]) == d]
        want[(r.doc_id, len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest())] += 1
    assert Counter(tuple(r) for r in linededup.line_digest(nameless).collect()) == want


def test_pieces_and_records(spark, nameless):
    check_pieces(nameless, packing.pack_documents(nameless).collect())
    manifest = records.write_files(nameless, files=5)
    assert manifest.where("records > 0").count() >= 4
    got = sorted((tuple(r) for r in records.read_records(spark, manifest).collect()), key=lambda r: r[1])
    # rows with one id, or none, may come in any order that their texts fix; ids stay in ascending order and starts without gaps
    assert Counter((r[0], *r[2:]) for r in got) == Counter((r[0], *r[2:]) for r in expect_records(nameless))
    assert [r[1] for r in got] == np.concatenate(([0], np.cumsum([r[2] for r in got])[:-1])).tolist()
    ids = [-1 if r[0] is None else r[0] for r in got]
    assert ids == sorted(ids)


def test_strays_are_swept(spark, nameless, tmp_path):
    path = f"file://{tmp_path}/records"
    manifest = records.write_files(nameless, path=path, files=2)
    (tmp_path / "records" / "part-000000-lost.rec").write_bytes(b"half a rec")
    (tmp_path / "records" / "part-000000-lost.idx").write_bytes(b"")
    assert records.sweep(path, manifest) == 2 and records.sweep(path, manifest) == 0
    assert records.read_records(spark, manifest).count() == 200


def test_starts_over_many_files(spark, small, monkeypatch):
    monkeypatch.setattr(records, "FILES_A_SUM", 3)
    got = sorted((tuple(r) for r in records.read_records(spark, records.write_files(small, files=11)).collect()), key=lambda r: r[1])
    assert got == expect_records(small)


def test_mixing_spreads_them(spark, nameless):
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")  # as on a table too large to be put together again
    try:
        spread_of_mixing(nameless)
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")


def spread_of_mixing(nameless):
    for seed in range(30):  # equal rows draw alike, so a seed is wanted for which they draw any copy
        out = mixing.replicate(nameless, {"a": 20.0, "b": 1.0, None: 1.0}, seed=seed).withColumn("part", F.spark_partition_id())
        same = out.where("text like 'the very same%'")
        if not same.isEmpty():
            break
    assert out.where("doc_id is null").select("part").distinct().count() >= 4
    assert same.groupBy("part").count().count() >= 2
    counts = {r.copies for r in same.select("copies").distinct().collect()}
    assert len(counts) <= 1  # equal rows without an id draw alike
    drawn = mixing.replicate(nameless.where("doc_id is null and text like 'A line%'"), {"a": 1.0})
    assert len({r.copies for r in drawn.select("copies").distinct().collect()}) > 1  # others don't


@pytest.mark.parametrize("few", [0, 20_000])
def test_near_duplicates_with_hot_buckets(spark, monkeypatch, few):
    """Beyond the check of size, hubs, buckets and labels meet their statistics by broadcast; the classes are the same."""
    from geotwin.llm import common

    monkeypatch.setattr(common, "SMALL_ROWS", few)
    base = [f"w{i}" for i in range(60)]
    rows = [(i, " ".join(base[:40] + [f"x{i}"] * (i % 2) + base[40:])) for i in range(120)] + [(500 + i, f"alone {i} " * 8) for i in range(40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted((tuple(r) for r in neardup.classes(docs).collect()), key=str)
    assert got == brute_classes(docs.collect())


def test_join_stats_inner(spark, monkeypatch):
    from geotwin.llm import common

    monkeypatch.setattr(common, "SMALL_ROWS", 0)
    rows = spark.createDataFrame([(1, "a")] * 900 + [(k, "b") for k in range(2, 60)] + [(None, "c")], "k long, v string")
    stats = written(rows.where("k % 2 = 1").groupBy("k").agg(F.count(F.lit(1)).alias("n")), "t")
    assert join_stats(rows, stats, "k", "n", "inner").count() == 900 + 29
    assert join_stats(rows, stats, "k", "n").where("n is null").count() == 29 + 1
