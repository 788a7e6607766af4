"""Queries do the whole job: no row of the input is left out."""
import math

import numpy as np
import pytest

from geotwin import catalog
from geotwin.operators import central, descent, trees
from geotwin.plans import ingest, workloads
from geotwin.sources.tables import written

from .test_catalog import duck  # noqa: F401

SF = "/root/testdata/sf0.001"


def test_gaps_are_of_all_rows(spark):
    rows = ingest.vectors(spark, SF).collect()
    label = {r.vec_id: r.label for r in spark.read.parquet(f"{SF}/embeddings.parquet").collect()}
    groups, halves = {}, {}
    for r in rows:
        g = label[r.id] * 16 + r.id % 16
        groups.setdefault(g, []).append(r.series)
        halves.setdefault(g, {}).setdefault(r.id // 16 % 2, []).append(r.series)
    assert sum(map(len, groups.values())) == len(rows) == 500

    def gap(a, b):
        a, b = np.array(a), np.array(b)
        return np.linalg.norm(np.maximum(0, np.maximum(a.min(0) - b.max(0), b.min(0) - a.max(0))))

    pairs = {(a, b) for a in groups for b in groups if a < b}
    one = {(r.a, r.b): r.norm for r in catalog.queries()["envelope_gap"](spark, SF).collect()}
    two = {(r.a, r.b): r.norm for r in catalog.queries()["bands_gap"](spark, SF).collect()}
    assert one.keys() == two.keys() == pairs and np.mean([v > 0 for v in one.values()]) > 0.5
    for a, b in pairs:
        assert one[a, b] == pytest.approx(gap(groups[a], groups[b]), abs=1e-4)
        assert two[a, b] == pytest.approx(min(gap(x, y) for x in halves[a].values() for y in halves[b].values()), abs=1e-4)


def test_copies_do_not_depend_on_the_path(spark, tmp_path):
    path = tmp_path / "sf0.1"
    path.symlink_to(SF)
    assert ingest.weekly(spark, str(path)).count() == ingest.weekly(spark, SF).count() == 150


@pytest.mark.parametrize("size, n", [(1000, 10), (4000, 40), (20_000, 200), (2150, 21)])
def test_sizes_are_exact(spark, size, n):
    ids = sorted((r.id % 1000, r.id) for r in ingest.first_objects(spark, SF, size).select("id").collect())
    everything = sorted((r.id % 1000, r.id) for r in ingest.weekly(spark, SF, 27).select("id").collect())
    assert ids == everything[:n]


def test_sizes_equal_sql(spark, duck):
    want = {r[:2]: r[2] for r in duck.sql(catalog.oracle_sql()["w_central_sizes"]).fetchall()}
    for size in (3000, 20_000):
        o = ingest.first_objects(spark, SF, size)
        assert central.join_cartesian(o, o, 150.0, 0.35).count() == want["envelope", size] > 0
    assert {k for k in want} == {(m, z) for m in ("spatial", "symbolic", "envelope") for z in workloads.CENTRAL_SIZES}


@pytest.mark.parametrize("kind", ["spatial", "envelope", "symbol"])
def test_range_search_of_many_queries(spark, kind):
    o = written(ingest.vectors(spark, SF), "vectors")
    build = {"spatial": trees.build_spatial, "envelope": trees.build_envelope, "symbol": lambda d: trees.build_symbolic(d, 64, M=20)}[kind]
    got = {(r.query, r.id) for r in descent.range_search_all(build(o), o.where("id % 100 = 0"), 64, 6000.0, 11.0).collect()}
    rows = o.collect()
    want = {(q.id, r.id) for q in rows if q.id % 100 == 0 for r in rows if math.hypot(q.x - r.x, q.y - r.y) <= 6000 and math.dist(q.series, r.series) <= 11}
    assert got == want and len({q for q, _ in got}) == 5
