"""Indexes as tables: packed spatial trees, envelope trees, and symbol trees.

A tree is a table of nodes (node, parent, level, is_leaf, n_obj and the node's geometry) and a table of members (leaf
and object). Spatial trees are packed along a space-filling curve: an object's rank on the curve gives its leaf, a
node's number its parent, by division, so levels need one aggregation each and nothing is inserted one by one.
Ranks come from one range-partitioned sort by curve code and id, whose ranges are of even size however dense a spot
is, and from the sizes of these ranges.

Symbol trees deepen only nodes that are too full, some bits a round. In either build only narrow rows are sorted or
counted: an object's leaf follows from the leaves' first keys (curve code and id, or path), so members are the dataset
with its leaf, made where they are read, and series move for the summaries of leaves alone. The dataset is read several
times; what is costly to make should be written before.

Builders see to bad rows first (`model.checked`, which raises); an empty dataset gives a tree without nodes.
"""
from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import envelopes, symbols
from ..functions.kernels import matrix
from ..model import checked
from ..sources.tables import written

#: Bits of a path that one round of a symbol tree looks ahead.
ROUND_BITS = 4
ROOT = -1


@dataclass
class Tree:
    kind: str
    nodes: DataFrame
    members: DataFrame
    height: int

    def persist(self, path: str) -> None:
        """Store for later queries with any thresholds."""
        self.nodes.withColumn("height", F.lit(self.height)).write.mode("overwrite").parquet(f"{path}/nodes")
        self.members.write.mode("overwrite").parquet(f"{path}/members")


def load_tree(spark: SparkSession, path: str, kind: str) -> Tree:
    nodes = spark.read.parquet(f"{path}/nodes")
    return Tree(kind, nodes.drop("height"), spark.read.parquet(f"{path}/members"), nodes.agg(F.max("height")).first()[0] or 0)


def curve_code(x: Column, y: Column, box: tuple[float, float, float, float]) -> Column:
    """Bits of both coordinates (16 each) in turn: a number near for near points."""
    def spread(v: Column) -> Column:
        for shift, mask in ((8, 0x00FF00FF), (4, 0x0F0F0F0F), (2, 0x33333333), (1, 0x55555555)):
            v = v.bitwiseOR(F.shiftleft(v, shift)).bitwiseAND(F.lit(mask).cast("long"))
        return v
    def cell(v: Column, lo: float, hi: float) -> Column:
        return F.least(F.lit(65535), F.floor((v - lo) / F.lit(max(hi - lo, 1e-9)) * 65536)).cast("long")
    return spread(cell(x, box[0], box[2])).bitwiseOR(F.shiftleft(spread(cell(y, box[1], box[3])), 1))


def in_order(df: DataFrame, *keys: str) -> DataFrame:
    """`df`, written, with _part and _at: the range partition of each row in order of `keys`, and its place there."""
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    placed = df.repartitionByRange(n, *keys).sortWithinPartitions(*keys).withColumn("_seq", F.monotonically_increasing_id())
    # the number holds the partition in its high bits and counts up from 0 within it
    return written(placed.withColumn("_part", F.shiftright("_seq", 33).cast("int")).withColumn("_at", F.col("_seq").bitwiseAND(F.lit((1 << 33) - 1))).drop("_seq"), "in-order")


def _ranked(df: DataFrame) -> tuple[DataFrame, int, tuple | None]:
    """`df` with _rank and _z, its place on the curve (ties by id) and its code, the number of rows, and their box."""
    box = df.agg(F.min("x"), F.min("y"), F.max("x"), F.max("y")).first()
    if box[0] is None:
        zero = F.lit(0).cast("long")
        return df.withColumn("_rank", zero).withColumn("_z", zero), 0, None
    box = tuple(map(float, box))
    sorted_ = in_order(df.withColumn("_z", curve_code(F.col("x"), F.col("y"), box)), "_z", "id")
    counts = dict(sorted_.groupBy("_part").count().collect())  # one row a partition
    first, total = {}, 0
    for k in sorted(counts):
        first[k], total = total, total + counts[k]
    start = df.sparkSession.createDataFrame(list(first.items()), "_part int, _first long")
    return sorted_.join(F.broadcast(start), "_part").withColumn("_rank", (F.col("_first") + F.col("_at")).cast("long")).drop("_part", "_at", "_first"), total, box


def ranked(df: DataFrame) -> tuple[DataFrame, int]:
    """`df` with _rank, its place on the curve (ties by id), and the number of rows."""
    placed, total, _ = _ranked(df)
    return placed.drop("_z"), total


def last_not_above(z: np.ndarray, ids: np.ndarray, first_z: np.ndarray, first_id: np.ndarray) -> np.ndarray:
    """The last place of the sorted keys (first_z, first_id) that is not above each (z, ids)."""
    lo, hi = np.searchsorted(first_z, z, "left"), np.searchsorted(first_z, z, "right")
    while (open_ := lo < hi).any():
        mid = (lo + hi) // 2
        right = open_ & (first_id[np.where(open_, mid, 0)] <= ids)
        lo, hi = np.where(right, mid + 1, lo), np.where(open_ & ~right, mid, hi)
    return lo - 1


def level_sizes(n: int, M: int) -> list[int]:
    """Numbers of nodes by level, leaves first, up to one root; evenly filled, so nodes are at least half full."""
    out = [max(1, math.ceil(n / M))]
    while out[-1] > 1:
        out.append(math.ceil(out[-1] / M))
    return out


def share(rank: Column, total: int, groups: int) -> Column:
    """The group of a rank when `total` ranks are dealt evenly to consecutive groups."""
    return F.floor(rank * F.lit(groups) / F.lit(max(total, 1))).cast("long")


def build_spatial(df: DataFrame, m: int = 10, M: int = 50) -> Tree:
    """Nodes with rectangles; between m and M entries each, the root aside."""
    return _build(df, m, M, None)


def build_envelope(df: DataFrame, m: int = 10, M: int = 50, k: int = 2) -> Tree:
    """Nodes with rectangles and k envelopes of the series below, clustered bottom-up."""
    return _build(df, m, M, k)


def _build(df: DataFrame, m: int, M: int, k: int | None) -> Tree:
    _check_entries(m, M)
    (df,) = checked(df)
    placed, n, box = _ranked(df.select("id", "x", "y"))
    leaves = level_sizes(n, M)[0]
    if box is None:
        return _stacked(df.withColumn("leaf", F.lit(0).cast("long")), leaves, M, k)
    first = placed.groupBy(share(F.col("_rank"), n, leaves).alias("leaf")).agg(F.min(F.struct("_z", "id")).alias("f")).select("leaf", "f.*").collect()  # one narrow row a leaf
    first_z, first_id = (np.array([r[c] for r in sorted(first)], np.int64) for c in (1, 2))

    def leaf_of(z: pa.Array, ids: pa.Array) -> pa.Array:
        return pa.array(last_not_above(z.to_numpy(), ids.to_numpy(), first_z, first_id).astype(np.int64))

    members = df.withColumn("leaf", F.arrow_udf(leaf_of, "long")(curve_code(F.col("x"), F.col("y"), box), "id"))
    return _stacked(members, leaves, M, k)


def _check_entries(m: int, M: int) -> None:
    if not 2 <= 2 * m <= M + 1:
        raise ValueError("m must be at most half of M")


def _stacked(members: DataFrame, leaves: int, M: int, k: int | None) -> Tree:
    """The tree over `members`, whose leaves have numbers from 0 on in order of the curve; levels above are dealt evenly."""
    sizes = [leaves, *(level_sizes(leaves, M) if leaves > 1 else [])]
    box = [F.min("xmin").alias("xmin"), F.min("ymin").alias("ymin"), F.max("xmax").alias("xmax"), F.max("ymax").alias("ymax")]
    points = members.select(F.col("leaf").alias("node"), F.col("x").alias("xmin"), F.col("y").alias("ymin"), F.col("x").alias("xmax"), F.col("y").alias("ymax"), F.lit(1).cast("long").alias("n_obj"), *(["id", "series"] if k else []))
    levels, below = [], points
    for level, groups in enumerate(sizes):
        if k is None:
            made = below.groupBy("node").agg(F.sum("n_obj").alias("n_obj"), *box)
        else:
            made = below.groupBy("node").applyInArrow(_summary(k, level == 0), "node long, n_obj long, xmin double, ymin double, xmax double, ymax double, bands array<struct<lo:array<double>,hi:array<double>>>")
        made = written(made.withColumn("level", F.lit(level)), f"level-{level}")
        up = sizes[level + 1] if level + 1 < len(sizes) else None
        levels.append(made.withColumn("parent", share(F.col("node"), groups, up) if up else F.lit(ROOT).cast("long")))
        if up:
            below = levels[-1].drop("node", "level").withColumnRenamed("parent", "node")
    nodes = None
    for level, part in enumerate(levels):
        # node numbers are unique over levels: the level is in the high bits
        tagged = part.select(
            (F.col("node") + (level << 50)).alias("node"), F.when(F.col("parent") == ROOT, F.lit(ROOT)).otherwise(F.col("parent") + ((level + 1) << 50)).cast("long").alias("parent"),
            "level", F.lit(level == 0).alias("is_leaf"), "n_obj", "xmin", "ymin", "xmax", "ymax", *(["bands"] if k else []),
        )
        nodes = tagged if nodes is None else nodes.unionByName(tagged)
    return Tree("envelope" if k else "spatial", nodes, members, len(sizes))


def maintained(tree: Tree, adds: DataFrame, deletes: DataFrame, m: int = 10, M: int = 50, k: int = 2) -> Tree:
    """A spatial or envelope tree after deletes (ids) and adds (new or changed objects), in one batch.

    A new object goes down from the root to the child whose rectangle grows least (then the smaller, then the first),
    level by level for all of them at once. Leaves with fewer than m objects are dissolved and their objects go down
    again; leaves with more than M are split along their longer side into even parts. Objects of other leaves stay
    where they are; the levels above the leaves, a small part of the tree, are packed anew.
    """
    _check_entries(m, M)
    if tree.kind == "symbol":
        raise ValueError("words of a symbol tree do not change: build it anew from upsert()")
    (adds,) = checked(adds)
    gone = deletes.select("id").unionByName(adds.select("id")).distinct()
    own = tree.members.select("leaf", "id", "x", "y", "series").join(gone, "id", "left_anti")
    fill = own.groupBy("leaf").agg(F.count(F.lit(1)).alias("n"))
    thin = written(fill.where(F.col("n") < m).select("leaf"), "thin-leaves")
    steady = own.join(thin, "leaf", "left_anti")
    if steady.isEmpty():
        return _build(adds.select("id", "x", "y", "series").unionByName(own.select("id", "x", "y", "series")), m, M, k if tree.kind == "envelope" else None)
    left = tree.nodes.where("is_leaf").join(thin, F.col("node") == F.col("leaf"), "left_anti").join(steady.select(F.col("leaf").alias("node")).distinct(), "node", "left_semi")
    # an inner node without a leaf left leads nowhere
    known, level = left.select("node", "parent", "level", "xmin", "ymin", "xmax", "ymax"), left.select(F.col("parent").alias("node")).distinct()
    for _ in range(tree.height - 1):
        inner = written(tree.nodes.join(level, "node", "left_semi").select("node", "parent", "level", "xmin", "ymin", "xmax", "ymax"), "live-nodes")
        known, level = known.unionByName(inner), inner.select(F.col("parent").alias("node")).distinct()
    known = written(known, "routes")
    moving = adds.select("id", "x", "y", "series").unionByName(own.join(thin, "leaf", "left_semi").select("id", "x", "y", "series"))
    moving = written(moving, "moving")
    routed = _routed(moving.select("id", "x", "y"), known, tree.height)
    members = steady.unionByName(moving.join(routed, "id").select("leaf", "id", "x", "y", "series"))
    members = written(_split(written(members, "routed-members"), M), "split-members")
    centres = members.groupBy("leaf", "piece").agg(F.avg("x").alias("x"), F.avg("y").alias("y"), F.count(F.lit(1)).alias("id"))
    order, leaves = ranked(centres.withColumn("id", F.xxhash64("leaf", "piece")))
    numbered = members.join(order.select("leaf", "piece", F.col("_rank").alias("number")), ["leaf", "piece"])
    return _stacked(written(numbered.select("id", "x", "y", "series", F.col("number").alias("leaf")), "members"), leaves, M, k if tree.kind == "envelope" else None)


def _routed(points: DataFrame, nodes: DataFrame, height: int) -> DataFrame:
    """(id, leaf) of points (id, x, y): level by level the child that grows least."""
    front = points.withColumn("node", F.lit(ROOT).cast("long"))
    for level in range(height - 1, -1, -1):
        child = nodes.where(F.col("level") == level).select(F.col("parent").alias("node"), F.col("node").alias("child"), "xmin", "ymin", "xmax", "ymax")
        wide = (F.greatest("xmax", "x") - F.least("xmin", "x")) * (F.greatest("ymax", "y") - F.least("ymin", "y"))
        area = (F.col("xmax") - F.col("xmin")) * (F.col("ymax") - F.col("ymin"))
        best = F.min(F.struct((wide - area).alias("growth"), area.alias("area"), "child")).alias("best")
        front = front.join(child, "node").groupBy("id", "x", "y").agg(best).select("id", "x", "y", F.col("best.child").alias("node"))
    return front.select("id", F.col("node").alias("leaf"))


def _split(members: DataFrame, M: int) -> DataFrame:
    """`members` with piece: 0, or in leaves of over M objects the part of an even split along the longer side."""

    def work(key, table):
        x, y, ids = (table.column(c).to_numpy() for c in ("x", "y", "id"))
        order = np.lexsort((ids, x if np.ptp(x) >= np.ptp(y) else y))
        piece = np.empty(len(ids), np.int32)
        piece[order] = np.arange(len(ids)) * -(-len(ids) // M) // len(ids)
        return table.select(["id"]).append_column("piece", pa.array(piece))

    full = members.groupBy("leaf").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > M).select("leaf")
    parts = members.join(full, "leaf", "left_semi").select("leaf", "id", "x", "y").groupBy("leaf").applyInArrow(work, "id long, piece int")
    return members.join(parts, "id", "left").withColumn("piece", F.coalesce("piece", F.lit(0)))


def _summary(k: int, leaf: bool):
    def work(key, table):
        lows = table.column("id" if leaf else "xmin").to_numpy()
        order = np.argsort(lows, kind="stable")
        if leaf:
            s = matrix(table.column("series"))[order]
            lo = hi = s
        else:
            flat = [b for r in table.column("bands").to_pylist() for b in r]
            lo, hi = np.array([b["lo"] for b in flat]), np.array([b["hi"] for b in flat])
        bands = [{"lo": a, "hi": b} for a, b in envelopes.np_bands(lo, hi, k)]
        pick = lambda c, f: float(f(table.column(c).to_numpy()))
        kind = pa.list_(pa.struct([("lo", pa.list_(pa.float64())), ("hi", pa.list_(pa.float64()))]))
        return pa.table({
            "node": pa.array([key[0].as_py()], pa.int64()), "n_obj": pa.array([int(table.column("n_obj").to_numpy().sum())], pa.int64()),
            "xmin": [pick("xmin", np.min)], "ymin": [pick("ymin", np.min)], "xmax": [pick("xmax", np.max)], "ymax": [pick("ymax", np.max)], "bands": pa.array([bands], kind),
        })
    return work


def build_symbolic(df: DataFrame, n: int, w: int = 8, M: int = 250, max_bits: int = 8) -> Tree:
    """Nodes are words of mixed cardinality; a node with more than M objects splits on the next position in turn.

    An object's symbols, bit by bit and position by position, make one number, its path; a node is a prefix of paths.
    A prefix is a node if its parent is too full, a leaf if it is not, or if its bits are used up (a leaf may then hold
    more). Rounds count the prefixes of the next ROUND_BITS lengths of objects in nodes that are still too full.
    """
    bits = w * max_bits
    if bits > 64:
        raise ValueError("w * max_bits is at most 64")
    (df,) = checked(df)

    def coded(series: pa.Array) -> pa.Array:
        words = symbols.np_words(symbols.np_paa(matrix(series), w), max_bits) if len(series) else np.zeros((0, w), int)
        # the first bit of 64 turned over, so that signed numbers sort as paths do
        return pa.array(((symbols.np_paths(words, max_bits) << np.uint64(64 - bits)) ^ np.uint64(1 << 63)).view(np.int64))

    coded_df = df.select("id", "x", "y", "series").withColumn("path", F.arrow_udf(coded, "long")("series"))
    objects = written(coded_df.select("path"), "paths")
    # a node's key: the least path under it, and its length
    least = lambda length: F.expr(f"CASE WHEN {length} >= 64 THEN path ELSE path & shiftleft(-1L, 64 - {length}) END")
    made, live, length = [], objects, w
    while True:
        ahead = [length] if length == w else list(range(length, min(bits, length + ROUND_BITS - 1) + 1))
        counts = live.select("path", F.explode(F.array(*[F.lit(k) for k in ahead])).alias("len")).withColumn("prefix", least("len")).groupBy("len", "prefix").agg(F.count(F.lit(1)).alias("n_obj"))
        counts = written(counts, "prefixes")
        level = counts.where(F.col("len") == length)
        for k in ahead:
            made.append(level)
            if k < ahead[-1]:
                full = level.where(F.col("n_obj") > M).select(F.col("prefix").alias("up"))
                below = counts.where(F.col("len") == k + 1)
                level = below.join(F.broadcast(full) if full.count() <= FEW_NODES else full, _up("prefix", k) == F.col("up"), "left_semi")
        length = ahead[-1] + 1
        full = level.where(F.col("n_obj") > M).select(F.col("prefix").alias("up"))
        few = full.count()
        if not few or length > bits:
            break
        live = live.join(F.broadcast(full) if few <= FEW_NODES else full, _up("path", length - 1) == F.col("up"), "left_semi")
    found = made[0]
    for level in made[1:]:
        found = found.unionByName(level)
    found = written(found, "symbol-prefixes")
    name = lambda length, p: F.concat_ws(":", length, F.conv(F.hex(p.bitwiseXOR(F.lit(-(1 << 63)))), 16, 10))
    leaf = (F.col("n_obj") <= M) | (F.col("len") == bits)

    def geometry(batches):
        for batch in batches:
            length, path = batch.column("len").to_numpy().astype(np.int64), batch.column("prefix").to_numpy().astype(np.int64).view(np.uint64)
            shifted = (path ^ np.uint64(1 << 63)) >> np.uint64(64 - bits)
            lo, hi = symbols.np_prefix_intervals(shifted, length, w, max_bits) if len(path) else (np.zeros((0, w)),) * 2
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(list(lo), pa.list_(pa.float64())), pa.array(list(hi), pa.list_(pa.float64()))], [*batch.schema.names, "lo", "hi"])

    up = F.expr("prefix & shiftleft(-1L, 65 - len)")
    parent = F.when(F.col("len") == w, F.lit("root")).otherwise(name(F.col("len") - 1, up))
    below = found.select(name(F.col("len"), F.col("prefix")).alias("node"), parent.alias("parent"), (F.col("len") - w + 1).alias("depth"), leaf.alias("is_leaf"), "n_obj", "len", "prefix")
    below = below.mapInArrow(geometry, "node string, parent string, depth int, is_leaf boolean, n_obj long, len int, prefix long, lo array<double>, hi array<double>")
    everything = F.array(*[F.lit(float("-inf"))] * w), F.array(*[F.lit(float("inf"))] * w)
    root = found.where(F.col("len") == w).agg(F.sum("n_obj").alias("n_obj")).where("n_obj is not null").select(F.lit("root").alias("node"), F.lit(None).cast("string").alias("parent"), F.lit(0).alias("depth"), F.lit(False).alias("is_leaf"), "n_obj", F.lit(0).alias("len"), F.lit(-(1 << 63)).cast("long").alias("prefix"), everything[0].alias("lo"), everything[1].alias("hi"))
    nodes = written(root.unionByName(below), "symbol-nodes")
    members = _leaf_of(coded_df, nodes.where("is_leaf").select(F.col("prefix").alias("path"), F.col("node").alias("leaf")))
    height = 1 + (nodes.agg(F.max("depth")).first()[0] or 0)
    return Tree("symbol", nodes.drop("len", "prefix"), members, height)


#: Nodes up to which a set of them is broadcast.
FEW_NODES = 200_000


def _up(column: str, length: int) -> Column:
    """The least path under the prefix of `length` bits."""
    return F.col(column).bitwiseAND(F.lit(-1 << (64 - length) if length < 64 else -1))


def _leaf_of(objects: DataFrame, leaves: DataFrame) -> DataFrame:
    """Objects with their leaf: the last one whose first path is not above theirs."""
    marks = sorted((r.path, r.leaf) for r in leaves.collect())  # one narrow row a leaf
    first, names = np.array([p for p, _ in marks], np.int64), pa.array([n for _, n in marks], pa.string())

    def leaf_of(path: pa.Array) -> pa.Array:
        return names.take(pa.array(np.searchsorted(first, path.to_numpy(), "right") - 1))

    return objects.select("id", "x", "y", "series", F.arrow_udf(leaf_of, "string")("path").alias("leaf"))


def statistics(tree: Tree) -> DataFrame:
    """Nodes, objects and fill by level (spatial, envelope) or depth (symbol)."""
    level = "level" if "level" in tree.nodes.columns else "depth"
    return tree.nodes.groupBy(F.col(level).alias("level"), "is_leaf").agg(F.count(F.lit(1)).alias("nodes"), F.sum("n_obj").alias("objects"), F.min("n_obj").alias("least"), F.max("n_obj").alias("most"))


def upsert(df: DataFrame, adds: DataFrame, deletes: DataFrame) -> DataFrame:
    """The objects after deletes (ids) and adds (new or changed objects); `maintained` does the same to a tree."""
    gone = deletes.select("id").unionByName(adds.select("id")).distinct()
    return df.join(gone, "id", "left_anti").unionByName(adds)
