"""Joint descent of two trees, level by level: the recursion as a table of node pairs that still may hold matches."""
from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import envelopes, kernels, symbols
from ..functions.kernels import rect_buffer_intersects, rect_mindist, sided
from ..model import slack
from ..sources.tables import written
from .trees import ROOT, Tree


@dataclass(frozen=True)
class Prune:
    """The node tests of a method: `near` on narrow rows, then, if there is one, `alike` on the envelopes of what is left.

    `alike` takes (pairs, length) lower and upper bounds of both sides and gives the deviation of each pair; pairs up
    to `limit` stay.
    """

    near: Callable[[], Column]
    alike: Callable[..., np.ndarray] | None = None
    limit: float = 0.0


def prune_spatial(eps_sp: float, test: str = "mindist") -> Prune:
    if test == "buffer":
        return Prune(lambda: rect_buffer_intersects(eps_sp))
    return Prune(lambda: rect_mindist() <= slack(eps_sp))


def prune_symbolic(eps_ts: float, lengths: list[int]) -> Prune:
    return Prune(lambda: kernels.box_gap("r_lo", "r_hi", "s_lo", "s_hi", lengths) <= slack(eps_ts))


def prune_envelope(eps_sp: float, eps_ts: float, n: int, bound: str = "norm", test: str = "buffer") -> Prune:
    """The cheap rectangle test comes before the envelope test."""
    by = envelopes.scale(bound, n)

    def deviation(lo1, hi1, lo2, hi2):
        gap = np.maximum(np.maximum(lo1 - hi2, lo2 - hi1), 0)
        return np.sqrt(np.einsum("ij,ij->i", gap, gap)) * by

    return Prune(prune_spatial(eps_sp, test).near, deviation, slack(eps_ts))


def _steps(tree: Tree, side: str) -> DataFrame:
    """Rows (from, node, held, narrow geometry): a node from its parent, and a leaf from itself, so the shorter tree's leaves wait."""
    geometry = [c for c in ("xmin", "ymin", "xmax", "ymax", "lo", "hi") if c in tree.nodes.columns]
    own = tree.nodes.where(F.col("is_leaf")).select(F.col("node").alias("from"), "node", F.lit(True).alias("held"), *geometry)
    down = tree.nodes.where(F.col("parent").isNotNull()).select(F.col("parent").alias("from"), "node", F.lit(False).alias("held"), *geometry)
    return sided(down.unionByName(own), side)


def frontiers(left: Tree, right: Tree, prune: Prune, prune_mixed: bool = True, keep_levels: bool = False) -> list[tuple[DataFrame, DataFrame]]:
    """(tested, kept) node pairs of each level. As many levels as the higher tree has, known beforehand.

    Pairs carry node numbers and narrow geometry only; envelopes meet the pairs whose rectangles are near by runs of
    neighbouring nodes, so that they move a few times, not once a pair. Without envelopes no job runs here, unless
    `keep_levels` has each level written, for callers that read all of them.
    """
    r, s = _steps(left, "r"), _steps(right, "s")
    top = "root" if left.kind == "symbol" else ROOT
    spark = left.nodes.sparkSession
    kind = "string" if left.kind == "symbol" else "long"
    front = spark.createDataFrame([(top, top)], f"r_node {kind}, s_node {kind}")
    out = []
    levels = max(1, max(left.height, right.height) - (1 if left.kind == "symbol" else 0))
    for _ in range(levels):
        tested = front.withColumnsRenamed({"r_node": "r_up", "s_node": "s_up"}).join(r, F.col("r_up") == F.col("r_from")).join(s, F.col("s_up") == F.col("s_from"))
        mixed = F.col("r_held") != F.col("s_held")  # without `prune_mixed`, a pair with one held leaf goes down unchecked
        kept = tested.where(prune.near() if prune_mixed else mixed | prune.near()).select("r_node", "s_node", mixed.alias("mixed"))
        if prune.alike:
            kept = _alike(left, right, written(kept, "near"), prune, prune_mixed)
        kept = kept.select("r_node", "s_node")
        if keep_levels or prune.alike:
            kept = written(kept, "kept")
        if keep_levels:
            tested = written(tested.select("r_node", "s_node"), "tested")
        out.append((tested.select("r_node", "s_node"), kept))
        front = kept
    return out


#: Bits of a node's number within its run: nodes of a run are neighbours on the curve.
RUN_BITS = 9
#: Pairs of envelopes, and cells of a table of object pairs, that are looked at in one go.
GO, CELLS = 4096, 2_000_000


def _alike(left: Tree, right: Tree, near: DataFrame, prune: Prune, prune_mixed: bool) -> DataFrame:
    """The pairs of `near` (r_node, s_node, mixed), a table, whose envelopes pass."""
    pairs = near.withColumn("run", F.shiftright("r_node", RUN_BITS))
    need = written(pairs.select("run", F.col("s_node").alias("node")).distinct(), "needed")
    own = left.nodes.select(F.shiftright("node", RUN_BITS).alias("run"), F.lit(0).alias("side"), "node", "bands")
    met = right.nodes.select("node", "bands").join(need, "node").select("run", F.lit(1).alias("side"), "node", "bands")
    rows = own.join(F.broadcast(need.select("run").distinct()), "run", "left_semi").unionByName(met)
    deviation, limit = prune.alike, prune.limit

    def work(bands: pa.Table, pairs: pa.Table) -> pa.Table:
        keep = np.zeros(pairs.num_rows, bool)
        if pairs.num_rows and bands.num_rows:
            flat = bands.column("bands").combine_chunks()
            sizes = flat.value_lengths().to_numpy()
            inner = flat.flatten()
            lo, hi = (kernels.matrix(inner.field(k)) for k in (0, 1))
            start, side, node = np.cumsum(sizes) - sizes, bands.column("side").to_numpy(), bands.column("node").to_numpy()
            at = []
            for k, c in ((0, "r_node"), (1, "s_node")):
                rows = np.flatnonzero(side == k)
                rows = rows[np.argsort(node[rows])]
                at.append(rows[np.searchsorted(node[rows], pairs.column(c).to_numpy())])
            for a in range(0, len(keep), GO):
                p, q = at[0][a : a + GO], at[1][a : a + GO]
                for i in range(sizes[p].max()):
                    for j in range(sizes[q].max()):
                        ok = np.flatnonzero((i < sizes[p]) & (j < sizes[q]) & ~keep[a : a + GO])
                        m, n = start[p[ok]] + i, start[q[ok]] + j
                        keep[a + ok] |= deviation(lo[m], hi[m], lo[n], hi[n]) <= limit
            if not prune_mixed:
                keep |= pairs.column("mixed").to_numpy(zero_copy_only=False)
        return pairs.select(["r_node", "s_node"]).filter(pa.array(keep))

    return rows.groupBy("run").cogroup(pairs.groupBy("run")).applyInArrow(work, "r_node long, s_node long")


#: Objects of R in a run of neighbouring leaves, and of S that meet it in one task.
RUN, MEET = 20_000, 60_000


def _leaf_table(tree: Tree) -> list[tuple]:
    """(leaf, place in order, objects) of the leaves, in order of the curve or of paths."""
    rows = tree.nodes.where("is_leaf").select("node", "n_obj").collect()  # one narrow row a leaf
    rows.sort(key=(lambda r: int(r.node.split(":")[-1])) if tree.kind == "symbol" else lambda r: r.node)
    return [(r.node, at, r.n_obj) for at, r in enumerate(rows)]


def frontier_join(left: Tree, right: Tree, prune: Prune, eps_sp: float, eps_ts: float, self_mode: str | None = "ordered", prune_mixed: bool = True) -> DataFrame:
    """r_id, s_id, d_sp, d_ts of all qualifying pairs.

    Leaves that follow each other make runs of about RUN objects. A run of R meets the leaves of S that it is paired
    with in one Arrow call, so an object moves once a run that its leaf meets, not once a pair; of a self-join, objects
    that meet their own run move once. Where a run meets over MEET objects, these are dealt to several calls.

    Leaves of words lie anywhere, so a run meets many of them: there series move in 16-bit steps of their largest value,
    with the norm of what that rounds off as room, and whole series join the few pairs that are left.
    """
    met = frontiers(left, right, prune, prune_mixed)[-1][1].distinct()
    if left.kind != "symbol":
        return _by_runs(left, right, met, eps_sp, eps_ts, self_mode, "double")
    found = written(_by_runs(left, right, met, eps_sp, eps_ts, self_mode, "smallint").select("r_id", "s_id"), "maybe")
    pairs = found
    for tree, side in ((left, "r"), (right, "s")):
        ids = found.select(F.col(f"{side}_id").alias("id")).distinct()
        rows = tree.members.select("id", "x", "y", "series").join(F.broadcast(ids) if ids.count() <= FEW_IDS else ids, "id", "left_semi")
        pairs = pairs.join(sided(rows, side), f"{side}_id")
    return kernels.refine(pairs, eps_sp, eps_ts)


#: Ids up to which a set of them is broadcast.
FEW_IDS = 2_000_000


def _rounded(series: pa.Array) -> pa.Array:
    """Series as 16-bit steps: each row's steps, the size of a step, and at least the norm of what is rounded off."""
    v = kernels.matrix(series)
    step = np.maximum(np.abs(v).max(1, initial=0.0), 1e-300) / 32767
    steps = np.rint(v / step[:, None])
    off = v - steps * step[:, None]
    lost = np.sqrt(np.einsum("ij,ij->i", off, off)) * (1 + 1e-9) + 1e-12
    ends = np.arange(len(v) + 1, dtype=np.int32) * np.int32(v.shape[1])
    steps = pa.ListArray.from_arrays(pa.array(ends), pa.array(steps.astype(np.int16).reshape(-1)))
    return pa.StructArray.from_arrays([steps, pa.array(step), pa.array(lost)], ["steps", "step", "lost"])


#: Objects of one side of a chunk pair whose locations are all compared, and rows and columns that are compared in one go.
CHUNK, TILE = 100_000, (256, 2048)


def product_join(left: Tree, right: Tree, eps_sp: float, eps_ts: float, self_mode: str | None = "ordered") -> DataFrame:
    """r_id, s_id, d_sp, d_ts of all qualifying pairs by the whole product: only leaves that it finds near bring their series together."""
    return _by_runs(left, right, product_pairs(left, right, eps_sp), eps_sp, eps_ts, self_mode, "double")


def product_pairs(left: Tree, right: Tree, eps_sp: float) -> DataFrame:
    """(r_node, s_node) of leaves that hold objects near each other, by the locations of every pair of objects.

    No rectangle is asked: leaves are only neighbours in memory. Chunks of leaves meet each other; of a self-join a pair
    of chunks meets once, as near is near both ways.
    """
    spark, same = left.nodes.sparkSession, right is left
    sizes = [t.nodes.where("is_leaf").agg(F.count(F.lit(1)).alias("leaves"), F.coalesce(F.sum("n_obj"), F.lit(0)).alias("n")).first() for t in ([left] if same else [left, right])]
    chunks = [max(1, -(-s.n // CHUNK), min(spark.sparkContext.defaultParallelism, s.n // 5000)) for s in sizes] * (2 if same else 1)
    leaves = [max(1, s.leaves) for s in sizes] * (2 if same else 1)

    def dealt(tree: Tree, own: str, other: str, k: int, first: Column) -> DataFrame:
        rows = tree.members.select("leaf", "x", "y").withColumn(own, F.floor(F.col("leaf") * chunks[k] / F.lit(leaves[k])).cast("int"))
        return rows.withColumn(other, F.explode(F.filter(F.sequence(F.lit(0), F.lit(chunks[1 - k] - 1)), first)))

    if same:  # (i, j) with i <= j; a chunk meets itself as R alone
        r, s = dealt(left, "i", "j", 0, lambda j: j >= F.col("i")), dealt(left, "j", "i", 1, lambda i: i < F.col("j"))
    else:
        r, s = dealt(left, "i", "j", 0, lambda _: F.lit(True)), dealt(right, "j", "i", 1, lambda _: F.lit(True))
    r, s = sided(r, "r"), sided(s, "s")  # a self-join's sides need columns of their own
    return r.groupBy("r_i", "r_j").cogroup(s.groupBy("s_i", "s_j")).applyInArrow(_near_leaves(eps_sp, same), "r_node long, s_node long")


def _near_leaves(eps_sp: float, same: bool):
    def side(t: pa.Table, p: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        leaf = t.column(f"{p}_leaf").to_numpy()
        order = np.argsort(leaf, kind="stable")
        return leaf[order], np.column_stack([t.column(f"{p}_{c}").to_numpy()[order] for c in "xy"]), np.flatnonzero(np.diff(leaf[order], prepend=-1))

    def cut(starts: np.ndarray, n: int, size: int) -> list[tuple[int, int, np.ndarray]]:
        """Parts of about `size` rows that end where a leaf does: (first, end, where leaves begin in it)."""
        edge = starts[np.unique(np.searchsorted(starts, np.arange(0, n, size), "right") - 1)]
        return [(a, b, starts[slice(*np.searchsorted(starts, (a, b)))] - a) for a, b in zip(edge, [*edge[1:], n])]

    def work(key, r: pa.Table, s: pa.Table) -> pa.Table:
        own = same and key[0].as_py() == key[1].as_py()
        found = []
        if r.num_rows and (own or s.num_rows):
            R = side(r, "r")
            S = R if own else side(s, "s")
            middle = R[1].mean(0)
            a, b = R[1] - middle, S[1] - middle
            aa, bb = (np.einsum("ij,ij->i", v, v) for v in (a, b))
            # 32-bit products: what they round off is far under this room, and exact distances come after
            limit = slack(eps_sp) ** 2 + 2.0**-19 * (np.sqrt(aa.max()) + np.sqrt(bb.max())) ** 2
            limit = np.float32(min(limit, 3e38))
            left = np.column_stack([a, aa, np.ones(len(a))]).astype(np.float32)
            right = np.ascontiguousarray(np.column_stack([-2 * b, np.ones(len(b)), bb]).astype(np.float32).T)
            columns = cut(S[2], len(b), TILE[1])
            for p, q, rows in cut(R[2], len(a), TILE[0]):
                for m, n, cols in columns:
                    near = left[p:q] @ right[:, m:n] <= limit
                    if near.any():
                        i, j = np.nonzero(np.logical_or.reduceat(np.logical_or.reduceat(near, rows, 0), cols, 1))
                        found.append((R[0][p + rows[i]], S[0][m + cols[j]]))
        i, j = (np.concatenate(c) for c in zip(*found)) if found else (np.zeros(0, np.int64),) * 2
        if same and not own:
            i, j = np.concatenate((i, j)), np.concatenate((j, i))
        return pa.table({"r_node": pa.array(i, pa.int64()), "s_node": pa.array(j, pa.int64())})

    return work


def _by_runs(left: Tree, right: Tree, met: DataFrame, eps_sp: float, eps_ts: float, self_mode: str | None, values: str) -> DataFrame:
    """The pairs of objects of leaves that meet (r_node, s_node); of rounded values also pairs that rounding may have brought apart."""
    spark, same = left.nodes.sparkSession, right is left
    l_leaves = _leaf_table(left)
    r_leaves = l_leaves if same else _leaf_table(right)
    kind = "string" if left.kind == "symbol" else "long"
    total, runs, count = sum(n for *_, n in l_leaves), [], 0
    size = min(RUN, max(250, total // max(1, 2 * spark.sparkContext.defaultParallelism)))
    for leaf, at, n in l_leaves:
        runs.append((leaf, at, count // size))
        count += n
    r_map = F.broadcast(spark.createDataFrame(runs, f"r_node {kind}, r_at int, run int"))
    s_map = F.broadcast(spark.createDataFrame(r_leaves, f"s_node {kind}, s_at int, s_n long"))
    pairs = met.join(r_map, "r_node").join(s_map, "s_node").select("run", "r_at", "s_node", "s_at", "s_n")
    pairs = written(pairs, "leaf-pairs")
    need = pairs.select("run", "s_node", "s_at", "s_n").distinct()
    parts = [(r.run, -(-r.n // MEET)) for r in need.groupBy("run").agg(F.sum("s_n").alias("n")).collect()]  # one row a run
    parts = F.broadcast(spark.createDataFrame(parts, "run int, parts int"))
    part = F.pmod(F.xxhash64("s_at"), "parts").cast("int").alias("part")
    need = written(need.join(parts, "run").select("run", part, "s_node", "s_at"), "needed")
    mine = F.broadcast(spark.createDataFrame(runs, f"leaf {kind}, at int, run int"))
    series = F.col("series") if values == "double" else F.arrow_udf(_rounded, "steps array<smallint>, step double, lost double")("series").alias("series")
    members = lambda tree: tree.members.select("leaf", "id", "x", "y", series)
    if same:  # a run's own objects are there as R; here they go to the other runs that they meet
        home = spark.createDataFrame(runs, f"s_node {kind}, s_at int, home int").select("s_node", "home")
        need = need.join(F.broadcast(home), "s_node").where("home <> run")
        to = F.broadcast(need.groupBy("s_node").agg(F.collect_list(F.struct("run", "part")).alias("to")).withColumnRenamed("s_node", "leaf"))
        # a run that meets nothing needs its objects only where others meet them
        own = F.filter(F.transform(F.sequence(F.lit(0), F.greatest(F.col("parts"), F.lit(1)) - 1), lambda p: F.struct(F.col("run").alias("run"), p.alias("part"), F.lit(0).alias("side"))), lambda _: F.col("parts") > 0)
        where = F.concat(own, F.transform(F.coalesce("to", F.array()), lambda t: F.struct(t["run"].alias("run"), t["part"].alias("part"), F.lit(1).alias("side"))))
        mine_all = members(left).join(mine, "leaf").join(parts, "run", "left").withColumn("parts", F.coalesce("parts", F.lit(0)))
        rows = mine_all.join(to, "leaf", "left").select(F.explode(where).alias("w"), "at", "id", "x", "y", "series").select("w.*", "at", "id", "x", "y", "series")
    else:
        to = F.broadcast(need.select(F.col("s_node").alias("leaf"), F.col("s_at").alias("at"), "run", "part"))
        own = members(left).join(mine, "leaf").join(parts, "run").select("run", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.lit(0).alias("side"), "at", "id", "x", "y", "series")
        met = members(right).join(to, "leaf").select("run", "part", F.lit(1).alias("side"), "at", "id", "x", "y", "series")
        rows = own.unionByName(met)
    pairs = pairs.join(parts, "run").select("run", part, "r_at", "s_at")
    return rows.groupBy("run", "part").cogroup(pairs.groupBy("run", "part")).applyInArrow(_meet(eps_sp, eps_ts, self_mode, same), "r_id long, s_id long, d_sp double, d_ts double")


def _meet(eps_sp: float, eps_ts: float, self_mode: str | None, same: bool):
    def work(rows: pa.Table, pairs: pa.Table) -> pa.Table:
        out, eps = [], eps_ts
        if rows.num_rows and pairs.num_rows:
            side, at = rows.column("side").to_numpy(), rows.column("at").to_numpy()
            order = np.lexsort((side, at)) if same else np.lexsort((at, side))
            side, at = side[order], at[order]
            series = rows.column("series").combine_chunks()
            if pa.types.is_struct(series.type):
                eps += 2 * series.field("lost").to_numpy().max()
                series = kernels.matrix(series.field("steps")) * series.field("step").to_numpy()[:, None]
            else:
                series = kernels.matrix(series)
            data = [rows.column(c).to_numpy()[order] for c in ("id", "x", "y")] + [kernels.Screen(series[order])]
            own, met = (np.flatnonzero(side == 0), np.arange(len(side)) if same else np.flatnonzero(side == 1))
            r, s = pairs.column("r_at").to_numpy(), pairs.column("s_at").to_numpy()
            order = np.lexsort((s, r))
            r, s = r[order], s[order]
            for leaf, a, b in zip(*(lambda v, c: (v, np.cumsum(c) - c, np.cumsum(c)))(*np.unique(r, return_counts=True))):
                i = own[slice(*np.searchsorted(at[own], (leaf, leaf + 1)))]
                lo, hi = np.searchsorted(at[met], s[a:b], "left"), np.searchsorted(at[met], s[a:b], "right")
                n = hi - lo
                j = met[np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(n.sum())]
                step = max(1, CELLS // max(1, len(i)))
                for c in range(0, len(j), step):
                    out += kernels.matched(data, i, data, j[c : c + step], eps_sp, eps, self_mode)
        columns = [np.concatenate(c) for c in zip(*out)] if out else [np.zeros(0)] * 4
        return pa.table({c: pa.array(v, k) for c, v, k in zip(("r_id", "s_id", "d_sp", "d_ts"), columns, (pa.int64(), pa.int64(), pa.float64(), pa.float64()))})

    return work


def profile(left: Tree, right: Tree, prune: Prune) -> DataFrame:
    """Node pairs tested and kept by level: the pruning power."""
    out = None
    for level, (tested, kept) in enumerate(frontiers(left, right, prune, keep_levels=True)):
        row = tested.agg(F.count(F.lit(1)).alias("tested")).crossJoin(kept.agg(F.count(F.lit(1)).alias("kept"))).withColumn("level", F.lit(level))
        out = row if out is None else out.unionByName(row)
    return out


def word_of(query: list[float], w: int, max_bits: int) -> np.ndarray:
    """The symbols of one series at the highest cardinality."""
    return symbols.np_words(symbols.np_paa(np.array([query], float), w), max_bits)[0]


def probe_symbolic(tree: Tree, query: list[float], w: int = 8, max_bits: int = 8) -> DataFrame:
    """Objects of the one leaf that the query's word belongs to: from the root to the child whose interval has every mean.

    An approximate search, as a near series may lie in another leaf; none if the query's word has no leaf.
    """
    lo_t, hi_t = symbols.interval_table(max_bits)
    word = word_of(query, w, max_bits)
    low, high = (F.array(*[F.lit(float(v)) for v in t[word]]) for t in (lo_t, hi_t))
    inside = F.forall(F.arrays_zip(F.col("lo"), F.col("hi"), low.alias("a"), high.alias("b")), lambda z: (z["lo"] <= z["a"]) & (z["b"] <= z["hi"]))
    leaf = tree.nodes.where(F.col("is_leaf") & inside).select(F.col("node").alias("leaf"))
    return tree.members.join(F.broadcast(leaf), "leaf")  # one leaf at most


def range_search_symbolic(tree: Tree, query: list[float], eps_ts: float) -> DataFrame:
    """id and d_ts of all objects within eps_ts of one query: leaves by the bound of words, then exact distances."""
    w = len(tree.nodes.select("lo").first()[0]) if not tree.nodes.isEmpty() else 8
    lengths = symbols.segment_lengths(len(query), w)
    means = symbols.np_paa(np.array([query], float), w)[0]
    own = F.array(*[F.lit(float(v)) for v in means])
    gaps = F.zip_with(F.arrays_zip("lo", "hi"), own, lambda b, q: F.greatest(F.lit(0.0), b["lo"] - q, q - b["hi"]))
    bound = F.sqrt(F.aggregate(F.zip_with(gaps, F.array(*[F.lit(float(v)) for v in lengths]), lambda g, n: g * g * n), F.lit(0.0), lambda s, v: s + v))
    near = tree.nodes.where(F.col("is_leaf") & (bound <= slack(eps_ts))).select(F.col("node").alias("leaf"))
    distance = kernels.series_distance("series", F.array(*[F.lit(float(v)) for v in query]))
    return tree.members.join(near, "leaf", "left_semi").select("id", distance.alias("d_ts")).where(F.col("d_ts") <= eps_ts)


def range_search(tree: Tree, query: list[float], x: float, y: float, eps_sp: float, eps_ts: float, prune: Prune | None = None, bound: str = "norm") -> DataFrame:
    """Objects within both thresholds of one query: a descent against a tree of a single object."""
    spark = tree.nodes.sparkSession
    one = spark.createDataFrame([(0, float(x), float(y), [float(v) for v in query])], "id long, x double, y double, series array<double>")
    return range_search_all(tree, one, len(query), eps_sp, eps_ts, prune, bound).drop("query")


def range_search_all(tree: Tree, queries: DataFrame, n: int, eps_sp: float, eps_ts: float, prune: Prune | None = None, bound: str = "norm") -> DataFrame:
    """query, id, d_sp, d_ts of the objects within both thresholds of each query (an object with a series of length n), in one joint descent."""
    from .trees import build_envelope, build_spatial, build_symbolic

    if tree.kind == "symbol":
        some = tree.nodes.select(F.size("lo")).first()
        w = some[0] if some else 8
        other, default = build_symbolic(queries, n, w, max_bits=min(8, 64 // w)), prune_symbolic(eps_ts, symbols.segment_lengths(n, w))
    elif tree.kind == "envelope":
        other, default = build_envelope(queries, k=1), prune_envelope(eps_sp, eps_ts, n, bound)
    else:
        other, default = build_spatial(queries), prune_spatial(eps_sp)
    found = frontier_join(other, tree, prune or default, eps_sp, eps_ts, None)
    return found.select(F.col("r_id").alias("query"), F.col("s_id").alias("id"), "d_sp", "d_ts")
