import math
import uuid

import numpy as np
import pytest
from pyspark.sql import functions as F

from geotwin.functions import symbols
from geotwin.operators import central, descent, grid, guided, home, measures, tiered, trees
from geotwin.operators.localindex import LocalIndex, joint_descent
from geotwin.model import GEO_SERIES, checked
from geotwin.plans import ingest, rewrite
from geotwin.sources.tables import written

from .fixtures import EXAMPLE_PAIRS, brute, cloud, pairs, points, worked_example

EPS = (120.0, 1.5)


@pytest.fixture(scope="module")
def data(spark):
    R = written(cloud(spark, 260), "r")
    S = written(cloud(spark, 150, seed=9), "s")
    return R, S, brute(R, S, *EPS, None), brute(R, R, *EPS, "ordered")


def every_method(R, S, eps_sp, eps_ts, mode, g=6, extent=None, few=False):
    G = grid.UniformGrid.over(*extent, g) if extent else grid.UniformGrid.fit(g, R, S)
    for name, f in central.METHODS.items():
        yield name, f(R, S, eps_sp, eps_ts, mode)
    if few:
        yield "tiered envelope", tiered.join(R, S, eps_sp, eps_ts, G, "envelope", mode)
        yield "guided envelope", guided.join(R, S, eps_sp, eps_ts, G, "envelope", mode)
        return
    for m in tiered.METHODS:
        yield f"tiered {m}", tiered.join(R, S, eps_sp, eps_ts, G, m, mode)
    yield "tiered relational", tiered.join(R, S, eps_sp, eps_ts, G, "spatial", mode, "relational")
    yield "replicated", tiered.join_replicated(R, S, eps_sp, eps_ts, G, "envelope", mode)
    for s in guided.SUMMARIES:
        yield f"guided {s}", guided.join(R, S, eps_sp, eps_ts, G, s, mode)


def test_worked_example(spark):
    R, S = (written(d, "e") for d in worked_example(spark))
    for name, found in every_method(R, S, 500.0, 0.4, None, 5, (0, 0, 5000, 5000), few=True):
        got = {(r.r_id, r.s_id): (round(r.d_sp, 3), round(r.d_ts, 4)) for r in found.collect()}
        assert got == EXAMPLE_PAIRS, name


def test_all_methods_equal_brute_force(data):
    R, S, two, own = data
    assert len(two) > 20 and len(own) > 50
    for name, found in every_method(R, S, *EPS, None, few=True):
        assert pairs(found) == two, name
    for name, found in every_method(R, R, *EPS, "ordered"):
        assert pairs(found) == own, name


def test_dense_blocks_meet_chunk_by_chunk(data):
    R, _, _, own = data
    G = grid.UniformGrid.fit(3, R)
    assert pairs(tiered.join(R, R, *EPS, G, "envelope", max_block=7)) == own


def test_tiers_partition_the_answer_and_exactly_once(data):
    R, _, _, own = data
    found = written(tiered.join(R, R, *EPS, grid.UniformGrid.fit(6, R)), "t")
    tiers = {r.tier: r["count"] for r in found.groupBy("tier").count().collect()}
    assert set(tiers) == {"partition", "band", "box"} and sum(tiers.values()) == len(own)
    assert measures.duplicates(found).isEmpty()
    r = measures.compare_exact(found, central.join_cartesian(R, R, *EPS)).first()
    assert (r.missed, r.wrong) == (0, 0)
    totals = {(x.phase, x.tier): x.pairs for x in measures.results_by_phase(found).collect()}
    assert totals[("cross", None)] == tiers["band"] + tiers["box"] and totals[(None, None)] == len(own)


def test_guided_ships_less_and_thin_blocks_go_raw(data):
    R, _, _, own = data
    G = grid.UniformGrid.fit(6, R)
    for s in guided.SUMMARIES:
        r = measures.saving(measures.shipped_tiered(R, EPS[0], G), measures.shipped_guided(R, R, *EPS, G, s, **({} if s == "signature" else {"M": 5}))).first()
        assert 0 <= r.saving < 1, s
    assert r.saving > 0.3  # signatures
    assert pairs(guided.join(R, R, *EPS, G, min_block_objects=9, reindex=False)) == own


def test_grid_edges(spark):
    rows = [(100, 50), (99, 50), (100, 100), (99, 99), (1000, 1000), (990, 985), (300, 500), (320, 500), (200, 200), (180.5, 180.5), (185.9, 185.9), (0, 0), (500, 299.999), (500, 300)]
    P = written(points(spark, rows), "p")
    for eps, g in ((20.0, 10), (100.0, 10)):
        G = grid.UniformGrid.over(0, 0, 1000, 1000, g)
        want = brute(P, P, eps, 1.0, "ordered")
        found = written(tiered.join(P, P, eps, 1.0, G), "f")
        assert pairs(found) == want and measures.duplicates(found).isEmpty()
    with pytest.raises(ValueError):
        tiered.join(P, P, 150.0, 1.0, grid.UniformGrid.over(0, 0, 1000, 1000, 10))
    wide = tiered.join_replicated(P, P, 150.0, 1.0, grid.UniformGrid.over(0, 0, 1000, 1000, 10))
    assert pairs(wide) == brute(P, P, 150.0, 1.0, "ordered")


@pytest.mark.parametrize("rows", [[(5, 5)], [(5, 5)] * 30, []])
def test_degenerate_inputs(spark, rows):
    P = written(points(spark, rows), "p")
    want = brute(P, P, 0.0, 0.0, "ordered")
    for name, found in every_method(P, P, 0.0, 0.0, "ordered", 2, few=True):
        assert pairs(found) == want, name


def test_quad_cells(data):
    R, S, two, _ = data
    q = grid.QuadGrid.from_counts(R, 20, 4)
    assert len({d for d, _, _ in q.leaves}) > 1
    assert sum((1 / 4**d) for d, _, _ in q.leaves) == pytest.approx(1)
    placed = q.place(R).groupBy("block").count().agg(F.sum("count"), F.max("count")).first()
    assert placed[0] == 260 and placed[1] <= 40
    assert pairs(tiered.join_replicated(R, S, *EPS, q, "spatial", None)) == two


@pytest.mark.parametrize("m, M", [(1, 2), (10, 50), (2, 1000)])
def test_tree_invariants(data, m, M):
    R = data[0]
    for t in (trees.build_spatial(R, m, M), trees.build_envelope(R, m, M, k=2)):
        fan = t.nodes.where("parent <> -1").groupBy("parent").count()
        leaf = t.members.groupBy("leaf").count()
        for counts in (fan, leaf):
            r = counts.agg(F.min("count"), F.max("count")).first()
            assert r[1] is None or (r[1] <= M and (r[0] >= m or counts.count() == 1))
        assert t.members.count() == 260 and t.nodes.where("parent = -1").count() == 1
        child = t.nodes.select(F.col("parent").alias("c_parent"), *[F.col(c).alias(f"c_{c}") for c in ("xmin", "ymin", "xmax", "ymax")])
        out = t.nodes.join(child, F.col("node") == F.col("c_parent")).where("c_xmin < xmin or c_ymin < ymin or c_xmax > xmax or c_ymax > ymax")
        assert out.isEmpty()


def test_envelopes_contain_their_members(data):
    t = trees.build_envelope(data[0], 5, 20, k=2)
    nodes = {r.node: r.bands for r in t.nodes.where("is_leaf").collect()}
    for r in t.members.collect():
        assert any(all(l <= v <= h for l, v, h in zip(b.lo, r.series, b.hi)) for b in nodes[r.leaf])


def test_symbol_tree_invariants(data):
    t = trees.build_symbolic(data[0], 24, w=4, M=20, max_bits=6)
    leaves = {r.node: r for r in t.nodes.where("is_leaf").collect()}
    assert t.members.count() == 260 and all(r.n_obj <= 20 or r.node.startswith("24:") for r in leaves.values())
    assert sum(r.n_obj for r in leaves.values()) == 260
    means = {r.id: r.m for r in t.members.select("id", symbols.paa("series", 24, 4).alias("m")).collect()}
    for r in t.members.collect():
        leaf = leaves[r.leaf]
        assert all(l - 1e-9 <= v <= h + 1e-9 for l, v, h in zip(leaf.lo, means[r.id], leaf.hi))
    own = {r.node: r for r in t.nodes.collect()}
    for r in own.values():
        if r.parent is not None:
            p = own[r.parent]
            assert all(a <= b for a, b in zip(p.lo, r.lo)) and all(a >= b for a, b in zip(p.hi, r.hi))


def test_symbol_leaf_with_bits_used_up(spark):
    same = written(points(spark, [(i, i) for i in range(40)], n=8), "p")
    t = trees.build_symbolic(same, 8, w=4, M=10, max_bits=3)
    assert t.nodes.where("is_leaf").first().n_obj == 40
    assert len(pairs(central.join_symbolic(same, same, 5.0, 0.1, w=4, M=10, max_bits=3))) == len(brute(same, same, 5.0, 0.1, "ordered"))


def test_the_averaged_bound_prunes_less_than_the_norm(data):
    R = data[0]
    t = trees.build_envelope(R, 2, 5, k=1)
    kept = {b: descent.profile(t, t, descent.prune_envelope(*EPS, 24, b)).orderBy(F.desc("level")).first().kept for b in ("norm", "rms", "mean")}
    box = descent.profile(t, t, descent.prune_spatial(EPS[0], "buffer")).orderBy(F.desc("level")).first().kept
    assert kept["norm"] < kept["mean"] <= box and kept["norm"] <= kept["rms"] <= kept["mean"]


def test_stored_index_and_range_search(data, tmp_path, spark):
    R = data[0]
    trees.build_envelope(R).persist(f"file://{tmp_path}/t")
    t = trees.load_tree(spark, f"file://{tmp_path}/t", "envelope")
    q = R.where("id = 3").first()
    got = sorted(r.id for r in descent.range_search(t, q.series, q.x, q.y, *EPS).collect())
    assert got == sorted([s for r, s in data[3] if r == 3] + [3])


@pytest.mark.parametrize("method", tiered.METHODS)
def test_prebuilt_local_tier(data, spark, method):
    R, own = data[0], data[3]
    G = grid.UniformGrid.fit(6, R)
    table = f"prebuilt_{uuid.uuid4().hex}"
    tiered.prepare(R, G, table, method=method, M=5)
    got = tiered.local_phase_prebuilt(spark, table, table, *EPS)
    assert "Exchange" not in got._jdf.queryExecution().executedPlan().toString()
    assert pairs(got) == pairs(tiered.join(R, R, *EPS, G, tiers=("partition",)))
    assert pairs(tiered.join_prebuilt(R, R, table, table, *EPS, G, method)) == own
    wide = pairs(tiered.local_phase_prebuilt(spark, table, table, 150.0, 2.0))  # the same index, other thresholds
    assert wide == pairs(tiered.join(R, R, 150.0, 2.0, G, tiers=("partition",)))
    spark.sql(f"DROP TABLE {table}")


def test_dense_home_partitions(data):
    R, S, two, own = data
    G = grid.UniformGrid.fit(3, R, S)
    r, s = (home.store(d, G, None, "envelope", max_block=7) for d in (R, S))
    assert r.agg(F.max("chunks")).first()[0] > 3
    assert pairs(home.local_join(r, s, *EPS, None)) == pairs(tiered.join(R, S, *EPS, G, self_mode=None, tiers=("partition",)))
    n, step = 24, guided.step_of(R, S)
    for summary in guided.SUMMARIES:
        cross = guided.shipped(r, s, *EPS, G, n, step, summary, M=3)
        found = guided.blockjoin.kernel(*cross, *EPS, None, max_block=11)
        assert pairs(found) == pairs(tiered.join(R, S, *EPS, G, self_mode=None, tiers=("band", "box"))), summary


def test_tiers_on_disk(data, tmp_path, spark):
    R = data[0]
    tiered.write_tiers(tiered.join(R, R, *EPS, grid.UniformGrid.fit(6, R)), f"file://{tmp_path}/pairs")
    assert spark.read.parquet(f"file://{tmp_path}/pairs").where("tier = 'box'").count() > 0


def test_upsert(data, spark):
    R = data[0]
    new = R.where("id in (1, 2)").withColumn("x", F.col("x") + 1).unionByName(R.where("id = 3").withColumn("id", F.lit(999).cast("long")))
    out = trees.upsert(R, new, spark.createDataFrame([(7,)], "id long"))
    assert out.count() == 260 and out.where("id = 7").isEmpty() and out.where("id = 999").count() == 1


@pytest.mark.parametrize("kind", ["spatial", "envelope"])
def test_maintained_tree(data, spark, kind):
    """Adds that crowd one spot, moved objects and deletes that empty leaves: a valid tree of the right objects, that finds the same pairs."""
    R = data[0]
    make = trees.build_spatial if kind == "spatial" else trees.build_envelope
    t = make(R, 4, 10)
    some = R.collect()
    adds = [(1000 + i, 100.0 + i % 9, 200.0 + i % 5, some[i].series) for i in range(60)] + [(r.id, r.x + 300, r.y, r.series) for r in some[:20]]
    adds = spark.createDataFrame(adds, GEO_SERIES)
    deletes = R.where("x > 600 and id % 4 <> 0").select("id").unionByName(spark.createDataFrame([(99999,)], "id long"))
    new = trees.maintained(t, adds, deletes, 4, 10)
    want = written(trees.upsert(R, adds, deletes), "after")
    assert sorted(r.id for r in new.members.collect()) == sorted(r.id for r in want.collect())
    leaf = new.members.groupBy("leaf").count().agg(F.min("count"), F.max("count")).first()
    assert leaf[0] >= 4 and leaf[1] <= 10
    fan = new.nodes.where("parent <> -1").groupBy("parent").count().agg(F.max("count")).first()[0]
    assert fan <= 10 and new.nodes.where("parent = -1").count() == 1
    prune = descent.prune_spatial(EPS[0]) if kind == "spatial" else descent.prune_envelope(*EPS, 24)
    assert pairs(descent.frontier_join(new, new, prune, *EPS)) == brute(want, want, *EPS, "ordered")


def test_planner_chooses(data):
    R, S, two, _ = data
    plan = rewrite.choose(R, S, *EPS)
    assert plan.method in ("cartesian", "tiered", "replicated") and pairs(rewrite.run(plan, R, S, *EPS, None)) == two
    big = rewrite.choose_for(10**9, 10**9, 16_000.0, 150.0, cores=4000)
    assert big.method == "guided" and big.g >= 20 and 16_000 / big.g >= 150


@pytest.mark.parametrize("M, other", [(10, 10), (3, 40), (2, 1000)])
@pytest.mark.parametrize("method", tiered.METHODS)
def test_leaf_pairs_are_supersets(data, method, M, other):
    """Trees of unequal heights meet at the leaves, and nothing that matches is pruned on the way."""
    rows = data[0].orderBy("id").collect()
    x, y, s = (np.array([getattr(r, c) for r in rows]) for c in ("x", "y", "series"))
    a, b = (LocalIndex.from_bytes(LocalIndex.build(x, y, s, method, m).to_bytes()) for m in (M, other))
    near = list(zip(*joint_descent(a, b, *EPS, s.shape[1])))
    got = {(int(i), int(j)) for p, q in near for i in a.rows(p) for j in b.rows(q)}
    assert {(i, j) for i, j in data[3]} <= got
    assert len(near) == len(set(near)) and (len(near) < (len(a.starts) - 1) * (len(b.starts) - 1) or other == 1000)
    assert sorted(a.order) == list(range(260)) and max(np.diff(a.starts)) <= M


def test_local_index_nests(data):
    rows = data[0].collect()
    x, y, s = (np.array([getattr(r, c) for r in rows]) for c in ("x", "y", "series"))
    t = LocalIndex.build(x, y, s, "envelope", 4, k=2)
    assert len(t.levels) > 2 and len(t.levels[-1]["box"]) == 1
    for below, level in zip(t.levels, t.levels[1:]):
        for n, (p, q) in enumerate(zip(level["child"], level["child"][1:])):
            assert (below["box"][p:q, :2] >= level["box"][n, :2]).all() and (below["box"][p:q, 2:] <= level["box"][n, 2:]).all()
            for lo, hi in zip(below["lo"][p:q].reshape(-1, 24), below["hi"][p:q].reshape(-1, 24)):
                assert any((a <= lo).all() and (hi <= b).all() for a, b in zip(level["lo"][n], level["hi"][n]))


def test_guided_moves_less_than_tiered(spark):
    """By Spark's own records: the bytes that each join writes to shuffles."""
    o = written(ingest.weekly(spark, "/root/testdata/sf0.01"), "o")
    for g in (20, 40):
        G = grid.UniformGrid.over(0, 0, ingest.EXTENT, ingest.EXTENT, g)
        tiered_ = measures.shuffled(spark, lambda: tiered.join(o, o, 150.0, 0.35, G, "envelope"))["shuffle_bytes"]
        for summary in ("envelope", "mbr", "signature"):
            moved = measures.shuffled(spark, lambda: guided.join(o, o, 150.0, 0.35, G, summary))["shuffle_bytes"]
            assert 0 < moved < tiered_, (g, summary, moved, tiered_)


def test_a_dense_spot(spark):
    """All objects at two places and of few words: ranges of the curve and of paths are still of even size, and nothing is lost."""
    rows = [(i, 5.0 if i % 7 else 900.0, 5.0, v.series) for i, v in enumerate(cloud(spark, 400, kinds=2).collect())]
    df = written(spark.createDataFrame(rows, GEO_SERIES), "dense")
    t = trees.build_spatial(df, 5, 20)
    leaf = t.members.groupBy("leaf").count().agg(F.min("count"), F.max("count")).first()
    assert leaf[0] >= 10 and leaf[1] <= 20 and t.members.count() == 400
    placed, n = trees.ranked(df)
    assert n == 400 and sorted(r._rank for r in placed.select("_rank").collect()) == list(range(400))
    parts = trees.in_order(df, "x", "id").groupBy("_part").count().agg(F.max("count")).first()[0]
    assert parts < 150
    y = trees.build_symbolic(df, 24, w=4, M=30, max_bits=6)
    sizes = {r.leaf: r["count"] for r in y.members.groupBy("leaf").count().collect()}
    assert sizes == {r.node: r.n_obj for r in y.nodes.where("is_leaf").collect()} and sum(sizes.values()) == 400
    q = rows[3]
    near = {r.id for r in descent.range_search_symbolic(y, q[3], 1.5).collect()}
    assert near == {r[0] for r in rows if math.dist(r[3], q[3]) <= 1.5}
    home_leaf = descent.probe_symbolic(y, q[3], 4, 6).select("leaf").distinct().collect()
    assert [r.leaf for r in home_leaf] == [y.members.where("id = 3").first().leaf]


@pytest.mark.parametrize("bad", ["nan", "null", "infinite", "value", "short", "repeat", "no id", "no series"])
def test_bad_rows(data, spark, bad):
    R, _, _, own = data
    one = R.where("id = 3").withColumn("id", F.lit(5000).cast("long"))
    rows = {
        "nan": one.withColumn("x", F.lit(float("nan"))), "null": one.withColumn("y", F.lit(None).cast("double")), "infinite": one.withColumn("x", F.lit(float("-inf"))),
        "value": one.withColumn("series", F.transform("series", lambda v, i: F.when(i == 2, F.lit(float("nan"))).otherwise(v))), "short": one.withColumn("series", F.slice("series", 1, 3)),
        "repeat": one.withColumn("id", F.lit(9).cast("long")), "no id": one.withColumn("id", F.lit(None).cast("long")), "no series": one.withColumn("series", F.lit(None).cast("array<double>")),
    }
    dirty = written(R.unionByName(rows[bad]), "dirty")
    want = [p for p in own if bad != "repeat" or 9 not in p]
    G = grid.UniformGrid.over(0, 0, 1000, 1000, 6)
    joins = {**{m: lambda f=f, **o: f(dirty, dirty, *EPS, **o) for m, f in central.METHODS.items()}, "tiered": lambda **o: tiered.join(dirty, dirty, *EPS, G, **o), "replicated": lambda **o: tiered.join_replicated(dirty, dirty, *EPS, G, **o), "guided": lambda **o: guided.join(dirty, dirty, *EPS, G, **o)}
    for run in joins.values():
        with pytest.raises(ValueError):
            run()
    for build in (trees.build_spatial, trees.build_envelope, lambda d: trees.build_symbolic(d, 24)):
        with pytest.raises(ValueError):
            build(dirty)
    (good,) = checked(dirty, on_bad="drop")
    assert good.count() == 260 - (bad == "repeat")
    for name in ("cartesian", "tiered") if bad != "nan" else joins:
        assert pairs(joins[name](on_bad="drop")) == want, name
