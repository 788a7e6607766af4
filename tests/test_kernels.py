import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from geotwin import model
from geotwin.functions import envelopes, kernels, symbols
from geotwin.plans import ingest
from geotwin.sources import tables

from .fixtures import cloud, z


def test_threshold_conversion():
    assert kernels.eps_to_corr(kernels.corr_to_eps(0.9, 168), 168) == pytest.approx(0.9)
    a, b = z([1, 2, 3, 5]), z([2, 1, 3, 6])
    rho = sum(x * y for x, y in zip(a, b)) / 4
    assert kernels.eps_to_corr(math.dist(a, b), 4) == pytest.approx(rho)


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**6), st.integers(1, 8), st.sampled_from([3, 4, 8, 12]))
def test_bounds_are_ordered(seed, bits, w):
    rng = np.random.default_rng(seed)
    s = rng.normal(size=(2, 25))
    means = symbols.np_paa(s, w)
    lengths = np.array(symbols.segment_lengths(25, w))
    lo_t, hi_t = symbols.interval_table(bits)
    words = symbols.np_words(means, bits)
    lo, hi = lo_t[words], hi_t[words]
    gap = np.maximum(0, np.maximum(lo[0] - hi[1], lo[1] - hi[0]))
    word, mean, exact = math.sqrt((lengths * gap**2).sum()), math.sqrt((lengths * (means[0] - means[1]) ** 2).sum()), float(np.linalg.norm(s[0] - s[1]))
    assert word <= mean + 1e-9 <= exact + 2e-9


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10**6), st.integers(1, 4))
def test_envelope_deviation_bounds_every_pair(seed, k):
    rng = np.random.default_rng(seed)
    a, b = rng.normal(size=(7, 10)), rng.normal(size=(9, 10)) + rng.normal()
    g = envelopes.np_bands_gap(envelopes.np_bands(a, a, k), envelopes.np_bands(b, b, k))
    least = min(np.linalg.norm(x - y) for x in a for y in b)
    assert all(g * envelopes.scale(bound, 10) <= least + 1e-9 for bound in ("norm", "rms", "mean"))


def test_words_nest_when_bits_are_dropped():
    v = np.linspace(-4, 4, 999)[:, None]
    for bits in range(2, 9):
        assert (symbols.np_words(v, bits) >> 1 == symbols.np_words(v, bits - 1)).all()
    assert symbols.promote(2, 2, 4) == (8, 11)


def test_prefix_intervals_hold_the_means():
    rng = np.random.default_rng(5)
    means = rng.normal(size=(50, 4))
    path = symbols.np_paths(symbols.np_words(means, 5), 5)
    for length in range(4, 21):
        keep = path >> np.uint64(20 - length) << np.uint64(20 - length)
        lo, hi = symbols.np_prefix_intervals(keep, np.full(50, length), 4, 5)
        assert ((lo <= means) & (means <= hi)).all()


def test_pair_distances_stop_early_but_not_wrongly():
    rng = np.random.default_rng(3)
    a, b = rng.normal(size=(200, 30)), rng.normal(size=(200, 30))
    exact = np.linalg.norm(a - b, axis=1)
    d, ok = kernels.pair_distances(a, b, 7.0)
    assert (ok == (exact <= 7.0)).all() and np.allclose(d[ok], exact[ok])


def test_expressions_equal_numpy(spark):
    df = cloud(spark, 20, length=25)
    n = kernels.sided(df, "r").join(kernels.sided(df, "s"), F.col("r_id") + 1 == F.col("s_id"))
    rows = n.select("r_series", "s_series", kernels.series_distance("r_series", "s_series").alias("d"), kernels.series_within("r_series", "s_series", 5.0).alias("w"), symbols.paa("r_series", 25, 4).alias("m")).collect()
    assert len(rows) == 19
    for r in rows:
        d = math.dist(r.r_series, r.s_series)
        assert r.d == pytest.approx(d) and ((r.w is None) == (d > 5)) and np.allclose(r.m, symbols.np_paa(np.array([r.r_series]), 4)[0])


def test_z_normalize(spark):
    rows = [(1, [1.0, 2.0, 4.0]), (2, [5.0, 5.0, 5.0])]
    out = {r.id: r.z for r in spark.createDataFrame(rows, "id long, s array<double>").select("id", kernels.z_normalize("s").alias("z")).collect()}
    assert out[1] == pytest.approx(z([1.0, 2.0, 4.0])) and out[2] == [0.0, 0.0, 0.0]


def test_kmeans_is_a_partition():
    pts = np.concatenate((np.zeros((5, 3)), np.ones((4, 3)) * 9))
    own = envelopes.kmeans(pts, 2)
    assert len(set(own[:5])) == 1 and len(set(own[5:])) == 1 and own[0] != own[5]
    assert len(envelopes.np_bands(pts[:3], pts[:3], 4)) == 1


def test_validation(spark):
    good = cloud(spark, 5, length=6)
    assert model.validate(good, 6).count() == 5
    bad = good.unionByName(good.where("id = 1")).unionByName(good.where("id = 2").withColumn("id", F.lit(50).cast("long")).withColumn("x", F.lit(float("nan"))))
    with pytest.raises(ValueError):
        model.validate(bad, 6)
    assert sorted(r.id for r in model.validate(bad, 6, "drop").collect()) == [0, 2, 3, 4]
    with pytest.raises(ValueError):
        model.validate(good, 7)


def test_gap_filling(spark):
    df = spark.createDataFrame([(1, 0, None), (1, 1, 2.0), (1, 2, None), (1, 3, None), (1, 4, 8.0), (1, 5, None)], "k int, s int, v double")
    get = lambda m: [r.v for r in ingest.fill_gaps(df, "k", "s", "v", m).orderBy("s").collect()]
    assert get("linear") == [2.0, 2.0, 4.0, 6.0, 8.0, 8.0] and get("last") == [None, 2.0, 2.0, 2.0, 8.0, 8.0]
    assert get("mean") == [5.0, 2.0, 5.0, 5.0, 8.0, 5.0] and get("zero") == [0.0, 2.0, 0.0, 0.0, 8.0, 0.0]


def test_wide_files(spark, tmp_path):
    path = f"file://{tmp_path}/wide"
    tables.write_any(spark.createDataFrame([(1, 2.5, 3.5, 0.1, 0.2)], "id long, x double, y double, v0 double, v1 double"), "csv", path)
    got = tables.from_wide(tables.read_any(spark, "csv", path, "id long, x double, y double, v0 double, v1 double"), ["v0", "v1"])
    assert got.schema.simpleString() == "struct<id:bigint,x:double,y:double,series:array<double>>" and got.first().series == [0.1, 0.2]


def test_intermediate_tables_are_cleared(spark):
    from geotwin.sources import tables

    kept = list(tables._MADE)
    tables._MADE.clear()
    try:
        t = tables.written(spark.range(5), "gone")
        path = tables._MADE[0]
        assert t.count() == 5 and tables.clear(spark) == 1 and not tables._MADE
        with pytest.raises(Exception):
            spark.read.parquet(path)
    finally:
        tables._MADE.extend(kept)
