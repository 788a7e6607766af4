"""Tree joins at size: series move by runs of leaves and no table holds them."""
import numpy as np
import pytest

from geotwin.functions import kernels
from geotwin.operators import blockjoin, central, descent, grid, guided, tiered, trees
from geotwin.sources import tables
from tests.fixtures import brute, cloud, pairs


@pytest.mark.parametrize("build", [trees.build_envelope, lambda d: trees.build_symbolic(d, 24, 4, 20)])
def test_no_table_holds_series(spark, build):
    df = cloud(spark, 120)
    before = len(tables._MADE)
    build(df)
    assert not any("series" in spark.read.parquet(p).columns for p in tables._MADE[before:])


@pytest.mark.parametrize("method", ["spatial", "symbolic", "envelope"])
def test_parts_and_runs_lose_no_pair(spark, method, monkeypatch):
    df = cloud(spark, 160)
    monkeypatch.setattr(descent, "RUN", 40)
    monkeypatch.setattr(descent, "MEET", 50)
    assert pairs(central.METHODS[method](df, df, 150.0, 1.0, M=20)) == brute(df, df, 150.0, 1.0, "ordered")


def test_ties_on_the_curve():
    z, ids = np.array([1, 1, 1, 2, 0, 3]), np.array([0, 5, 9, 1, 7, 2])
    assert trees.last_not_above(z, ids, np.array([0, 1, 1, 2]), np.array([0, 4, 8, 2])).tolist() == [0, 1, 2, 2, 0, 3]


def test_rounded_series_keep_their_room():
    v = np.random.default_rng(1).normal(size=(50, 24))
    made = descent._rounded(kernels.lists(v))
    near = kernels.matrix(made.field("steps")) * made.field("step").to_numpy()[:, None]
    assert (np.linalg.norm(v - near, axis=1) <= made.field("lost").to_numpy()).all()


def test_screen_keeps_pairs_at_the_threshold():
    a = np.random.default_rng(2).normal(size=(40, 24))
    s = kernels.Screen(a)
    d = np.linalg.norm(a[:, None] - a, axis=2)
    eps = float(np.sort(d.ravel())[300])
    kept = kernels.maybe_alike(s, np.arange(40), s, np.arange(40), eps, np.ones((40, 40), bool))
    assert kept[d <= eps].all()


@pytest.mark.parametrize("two, mode", [(False, "ordered"), (False, "unordered"), (True, None)])
def test_product_meets_all_chunks(spark, two, mode, monkeypatch):
    """Chunks, tiles and runs are smaller than the data, and no row with a series is paired by Spark's own product."""
    R = cloud(spark, 160)
    S = cloud(spark, 130, seed=2) if two else R
    for name, value in (("CHUNK", 40), ("TILE", (60, 70)), ("RUN", 50), ("MEET", 60)):
        monkeypatch.setattr(descent, name, value)
    found = central.join_cartesian(R, S, 150.0, 1.0, mode)
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan
    assert pairs(found) == brute(R, S, 150.0, 1.0, mode) != []


def test_product_far_from_the_origin(spark):
    """Locations are compared in 32 bits about their middle: none at the threshold is lost."""
    rows = [(i, 5e6 + 25.0 * i, 4e6, [1.0, -1.0]) for i in range(200)]
    df = spark.createDataFrame(rows, "id long, x double, y double, series array<double>")
    assert pairs(central.join_cartesian(df, df, 50.0, 0.1, "unordered")) == sorted((i, i + k) for i in range(200) for k in (1, 2) if i + k < 200)


@pytest.mark.parametrize("join", [tiered.join, guided.join])
def test_passes_give_the_same_and_leave_nothing(spark, join, monkeypatch):
    """A join in several passes: the pairs, tiers and phases of one pass, and of its tables only results stay."""
    df, G = cloud(spark, 200), grid.UniformGrid.over(0, 0, 1000, 1000, 4)
    one = sorted(map(tuple, join(df, df, 150.0, 1.0, G).select("r_id", "s_id", "tier", "phase").collect()))
    monkeypatch.setattr(tiered, "PASS_BYTES", 1)
    monkeypatch.setattr(tiered, "PASS_ROWS", 0.25)
    seen, before = [], set(tables._MADE)
    passes = tiered.passes
    for m in (tiered, guided):
        monkeypatch.setattr(m, "passes", lambda *a: seen.append(passes(*a)) or seen[-1])
    run = {tiered.join: tiered.join_in_passes, guided.join: guided.join_in_passes}[join]
    many = run(df, df, 150.0, 1.0, G)
    assert seen[0] > 2 and sorted(map(tuple, many.select("r_id", "s_id", "tier", "phase").collect())) == one
    assert [(a, b) for a, b, *_ in one] == brute(df, df, 150.0, 1.0, "ordered")
    left = [p.rsplit("/", 1)[1] for p in tables._MADE if p not in before]
    assert all(n.startswith(("pass-", "pairs-")) for n in left) and len(left) == (seen[0] if join is tiered.join else 1)


def test_a_radius_over_the_cells(spark, monkeypatch):
    """Passes over cells as wide as the radius, chunks of dense cells, and leaves that grow with the radius: the pairs of brute force, and few rows moved."""
    df, G = cloud(spark, 200), grid.UniformGrid.over(0, 0, 1000, 1000, 10)
    monkeypatch.setattr(tiered, "PASS_BYTES", 1)
    seen, passes = [], tiered.passes
    monkeypatch.setattr(tiered, "passes", lambda *a: seen.append(a) or passes(*a))
    found = tiered.join_replicated_in_passes(df, df, 400.0, 1.0, G, max_block=60)
    assert pairs(found) == brute(df, df, 400.0, 1.0, "ordered") and passes(*seen[0]) > 2
    assert seen[0][0] < 9 * 200 < grid.replicas(df, G, 400.0).count()
    x = np.random.default_rng(0).uniform(0, 1000, 5000)
    assert blockjoin._wide_leaf((None, x, x[::-1], None), 1000.0, "spatial") > 100 and blockjoin._wide_leaf((None, x, x[::-1], None), 10.0, "spatial") is None


def test_product_drops_bad_rows_of_one_plan(spark):
    """Both sides come from one plan with a join in it."""
    df = cloud(spark, 60)
    twice = df.unionByName(df.where("id < 3"))
    assert pairs(central.join_cartesian(twice, twice, 150.0, 1.0, on_bad="drop")) == brute(*[df.where("id >= 3")] * 2, 150.0, 1.0, "ordered")
