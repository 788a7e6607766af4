"""Near-duplicate documents: ProbMinHash signatures, banding, exact verification, connected classes.

Signatures. A text's distinct five-word shingles weigh 1 each, so that the similarity that is banded is the one that
is verified, however often a shingle repeats. Each shingle sends arrivals of a Poisson process whose
rate is its weight, seeded by the shingle alone, to random components; a component keeps the shingle of its first
arrival. Arrivals stop once they are later than every component's first one. Two texts agree in a component with
probability equal to their probability Jaccard similarity, at equal weights the Jaccard similarity of their shingle
sets. Signatures are cut into bands; texts that share a band
are candidates.

Verification. Candidates form groups (connected over shared bands); within a group texts are linked where the Jaccard
similarity of their shingle sets is `THRESHOLD` or more, found by a breadth-first walk that stops comparing a text
once its class is known, so no list of pairs exists. A group too large for one task is cut into blocks: each
block is walked with the group's most central texts beside it; what is not yet in the group's main class is then
compared with every block, in chunks. So every candidate link is found, whatever the group's size.

Copies. Nodes are distinct texts (by MD5), so a text with any number of copies is compared once.

Result: every row with class_id, the smallest doc_id of its class. Defined results: null and empty texts are equal;
texts under five words are one shingle, texts without words none (only equal texts join them); a class without any
id has a null class_id; repeated rows share a class; an empty table gives no rows; other columns are not read.
"""
from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SMALL_ROWS, join_stats, stats_size, text_or_empty, written, written_with

SHINGLE_WORDS = 5
THRESHOLD = 0.8
#: A pair of similarity 0.8 shares no band with probability 5e-6.
BANDS, ROWS = 40, 6
#: Shingles that one verification task takes; larger groups are cut into blocks.
BLOCK_SHINGLES = 2_000_000
_POSITION = np.random.default_rng(41).integers(1, 1 << 62, 4096, np.uint64) | np.uint64(1)
_SPACES = np.isin(np.arange(256), np.frombuffer(b" \t\n\r\x0b\x0c", np.uint8))


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def word_hashes(raw: bytes) -> np.ndarray:
    """A 64-bit hash of each word (run of bytes that are not ASCII white space)."""
    b = np.frombuffer(raw, np.uint8)
    space = _SPACES[b]
    starts = np.flatnonzero(~space & np.concatenate(([True], space[:-1]))) if len(b) else np.zeros(0, np.int64)
    if not len(starts):
        return np.zeros(0, np.uint64)
    b, space, first = b[starts[0] :], space[starts[0] :], starts - starts[0]
    place = np.arange(len(b)) - np.repeat(first, np.diff(np.append(first, len(b))))
    value = np.where(space, np.uint64(0), (b.astype(np.uint64) + np.uint64(1)) * _POSITION[place & 4095])
    return _mix(np.add.reduceat(value, first))


def shingles(raw: bytes, words: int = SHINGLE_WORDS) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct 64-bit shingle hashes of a text and how often each occurs."""
    w = word_hashes(raw)
    if not len(w):
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    k = min(words, len(w))
    h = np.full(len(w) - k + 1, k, np.uint64)
    for j in range(k):
        h = _mix(h * np.uint64(0x9E3779B97F4A7C15) + w[j : len(w) - k + 1 + j])
    return np.unique(h, return_counts=True)


def signature(items: np.ndarray, weights: np.ndarray, components: int = BANDS * ROWS) -> np.ndarray:
    """For each component, the item whose arrival came first; items are not empty."""
    first, owner = np.full(components, np.inf), np.zeros(components, np.uint64)
    live, clock, rate, k = items, np.zeros(len(items)), weights.astype(np.float64), 0
    expected = components * (math.log(components) + 1)
    while len(live):
        turns = int(min(64, max(1, expected / len(live) / 3)))
        seed = live[:, None] + np.arange(k + 1, k + turns + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        u = _mix(seed)
        wait = -np.log(((u >> np.uint64(11)).astype(np.float64) + 0.5) * 2.0**-53) / rate[:, None]
        times = clock[:, None] + np.cumsum(wait, axis=1)
        to = (_mix(u ^ np.uint64(0xD6E8FEB86659FD93)) % np.uint64(components)).astype(np.int64)
        t, c, w = times.ravel(), to.ravel(), np.repeat(live, turns)
        before = first.copy()
        np.minimum.at(first, c, t)
        won = (t == first[c]) & (t < before[c])
        owner[c[won]] = w[won]
        clock, k = times[:, -1], k + turns
        on = clock < first.max()
        live, clock, rate = live[on], clock[on], rate[on]
    return owner


def band_hashes(items: np.ndarray, bands: int = BANDS, rows: int = ROWS) -> np.ndarray:
    s = signature(items, np.ones(len(items)), bands * rows).reshape(bands, rows)
    h = np.arange(1, bands + 1, dtype=np.uint64) * np.uint64(0xA24BAED4963EE407)
    for k in range(rows):
        h = _mix(h * np.uint64(0x9E3779B97F4A7C15) + s[:, k])
    return h.view(np.int64)


def _keyed(docs: DataFrame) -> DataFrame:
    """d, a row's carrier id (doc_id or a hash), the text's MD5 as key, and the text's bytes."""
    t = docs.select(F.col("doc_id").cast("long").alias("d"), text_or_empty().cast("binary").alias("t"))
    return t.select("d", F.coalesce("d", F.xxhash64("t")).alias("carrier"), F.unhex(F.md5("t")).alias("key"), "t")


def signed(docs: DataFrame) -> DataFrame:
    """d, carrier, key, n (shingles) and bands; bands are null for a text that its task has met before and for texts without words."""

    def work(batches):
        met: set[bytes] = set()
        for batch in batches:
            n, bands = [], []
            for key, t in zip(batch.column("key").to_pylist(), batch.column("t").to_pylist()):
                items = () if key in met else shingles(t)[0]
                met.add(key)
                n.append(len(items))
                bands.append(band_hashes(items) if len(items) else None)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("d", "carrier", "key")), pa.array(n, pa.int64()), pa.array(bands, pa.list_(pa.int64()))], ["d", "carrier", "key", "n", "bands"])

    return _keyed(docs).mapInArrow(work, "d long, carrier long, key binary, n long, bands array<long>")


def components(edges: DataFrame, name: str = "components") -> DataFrame:
    """(key, label): the smallest key connected to each key of the written table `edges` (u, v), by large-star and small-star rounds.

    A node's least neighbour is looked up with `join_stats`, so the edges of a hub stay where they are and only the
    hub's one row moves.
    """
    edges = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where(F.col("u") != F.col("v")).distinct()
    edges, before = written(edges, name), None

    def with_least(rows: DataFrame) -> DataFrame:
        least = rows.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("degree"))
        least, size = written_with(least, f"{name}-least", *stats_size("u", "degree"))
        return join_stats(rows, least, "u", "degree", "left", size)

    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = with_least(both).where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.least("u", "m").alias("v"))
        large = written(large.where(F.col("u") != F.col("v")).distinct(), f"{name}-large")
        small = with_least(large)
        small = small.where(F.col("v") != F.col("m")).select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(large.groupBy("u").agg(F.min("v").alias("v")))
        edges, state = written_with(small.distinct(), name, F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(30,0)")).alias("hash"))
        if state == before:
            break
        before = state
    return edges.select(F.col("u").alias("key"), F.col("v").alias("label")).unionByName(edges.select(F.col("v").alias("key"), F.col("v").alias("label")).distinct())


def candidate_groups(table: DataFrame) -> DataFrame:
    """(key, label, carrier, n, score) of texts that share a band with another text; score counts band-mates. `table`: `signed`, written.

    A bucket that a large share of all texts is in meets its texts by broadcast, so no bucket is one task's work.
    """
    buckets = table.where(F.col("bands").isNotNull()).select("key", F.explode("bands").alias("bucket"))
    shared = buckets.groupBy("bucket").agg(F.min("key").alias("low"), F.max("key").alias("high"), F.count(F.lit(1)).alias("mates")).where(F.col("low") < F.col("high"))
    shared, size = written_with(shared.drop("high"), "buckets", *stats_size("bucket", "mates"))
    met = join_stats(buckets, shared, "bucket", "mates", "inner", size).groupBy("key", "low").agg(F.sum("mates").alias("mates"))
    met = written(met, "bands")
    groups = components(met.select(F.col("key").alias("u"), F.col("low").alias("v")), "candidates")
    scores = met.groupBy("key").agg(F.sum("mates").alias("score"))
    texts = table.groupBy("key").agg(F.min("carrier").alias("carrier"), F.max("n").alias("n"))
    return groups.join(scores, "key").join(texts, "key").select("key", "label", "carrier", "n", "score")


def links(sets: list[np.ndarray], order: list[int], threshold: float = THRESHOLD, asking: np.ndarray | None = None, known: list | None = None) -> list[tuple[int, int]]:
    """A spanning forest of the graph that links sets of Jaccard similarity `threshold` or more.

    With `asking` (a mask) only links of asking sets to others count: one for each asking set and each class of
    `known` that it reaches.
    """
    sizes = np.array([len(s) for s in sets])
    flat = np.concatenate(sets) if sets else np.zeros(0, np.uint64)
    _, local = np.unique(flat, return_inverse=True)
    ends = np.cumsum(sizes)
    mark, out = np.zeros(int(local.max(initial=-1)) + 1, bool), []

    def similar(i: int, among: np.ndarray, items: np.ndarray, starts: np.ndarray) -> np.ndarray:
        own = local[ends[i] - sizes[i] : ends[i]]
        mark[own] = True
        common = np.add.reduceat(mark[items], starts) if len(starts) else np.zeros(0, np.int64)
        mark[own] = False
        return common >= threshold * (sizes[i] + sizes[among] - common) - 1e-9

    def gathered(among: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        starts = np.concatenate(([0], np.cumsum(sizes[among])[:-1])) if len(among) else np.zeros(0, np.int64)
        at = np.arange(int(sizes[among].sum())) - np.repeat(starts - (ends[among] - sizes[among]), sizes[among])
        return local[at], starts.astype(np.int64)

    if asking is not None:
        others = np.flatnonzero(~asking & (sizes > 0))
        items, starts = gathered(others)
        for i in np.flatnonzero(asking & (sizes > 0)):
            reached = {known[j]: int(j) for j in others[similar(i, others, items, starts)] if known[j] != known[i]}
            out += [(int(i), j) for j in reached.values()]
        return out
    alive = np.array([i for i in order if sizes[i]], np.int64)
    items, starts = gathered(alive)
    free = np.ones(len(alive), bool)
    place = {int(i): k for k, i in enumerate(alive)}
    for root in alive.tolist():
        k = place.get(root)
        if k is None or not free[k]:
            continue
        free[k] = False
        queue = [root]
        while queue:
            i = queue.pop()
            if free.sum() < 0.7 * len(alive):
                alive = alive[free]
                items, starts = gathered(alive)
                free, place = np.ones(len(alive), bool), {int(j): p for p, j in enumerate(alive)}
            if not len(alive):
                break
            for p in np.flatnonzero(similar(i, alive, items, starts) & free).tolist():
                free[p] = False
                out.append((i, int(alive[p])))
                queue.append(int(alive[p]))
    return out


def _walk(threshold: float):
    def work(key, table):
        keys, score = table.column("key").to_pylist(), table.column("score").to_pylist()
        sets = [np.frombuffer(x, np.uint64) for x in table.column("items").to_pylist()]
        asking = np.array(table.column("asking").to_pylist(), bool)
        order = sorted(range(len(keys)), key=lambda i: (-score[i], keys[i]))
        found = links(sets, order, threshold, asking if asking.any() else None, table.column("class").to_pylist())
        return pa.table({"u": pa.array([keys[i] for i, _ in found], pa.binary()), "v": pa.array([keys[j] for _, j in found], pa.binary())})

    return work


def verified(docs: DataFrame, groups: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """(u, v): links that connect exactly what the links of candidates connect. `groups`: `candidate_groups`, written."""
    sizes = groups.groupBy("label").agg(F.sum("n").alias("size"), F.count(F.lit(1)).alias("texts"), F.max(F.struct("score", "key")).alias("central"))
    sizes = written(sizes.select("label", "size", "texts", F.col("central.key").alias("central"), F.ceil(F.col("size") / BLOCK_SHINGLES).cast("int").alias("blocks")), "group-sizes")
    placed = join_stats(groups, sizes, "label", "texts")

    def cut(batches):
        for batch in batches:
            items = pa.array([shingles(t)[0].tobytes() for t in batch.column("t").to_pylist()], pa.binary())
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in names), items], [*names, "items"])

    names = ["key", "label", "score", "central", "blocks"]
    texts = _keyed(docs).select("carrier", "key", "t").join(placed.drop("texts", "size", "n").hint("shuffle_hash"), ["carrier", "key"]).select(*names, "t")
    schema = "key binary, label binary, score long, central binary, blocks int, items binary"
    members = written(texts.mapInArrow(cut, schema), "members").withColumn("block", F.pmod(F.xxhash64("key"), F.col("blocks")).cast("int"))
    # a repeated row with the same id brings a text twice: harmless, as equal sets are linked to each other
    members = members.withColumn("asking", F.lit(False)).withColumn("class", F.col("key"))
    single, large = members.where("blocks = 1"), members.where("blocks > 1")
    central = large.where(F.col("key") == F.col("central")).withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    first = large.where(F.col("key") != F.col("central")).unionByName(central)
    pairs = written(single.unionByName(first).groupBy("label", "block").applyInArrow(_walk(threshold), "u binary, v binary"), "links")
    if large.isEmpty():
        return pairs
    # what the central texts have not brought into a large group's main class meets every block of the group
    classes = components(pairs.where(F.col("u").isNotNull()), "classes").select("key", F.col("label").alias("class"))
    classed = written(large.drop("class").select("key", "label", "score", "blocks", "block", "items").join(classes, "key", "left").withColumn("class", F.coalesce("class", "key")), "classed")
    main = classed.groupBy("label", "class").agg(F.count(F.lit(1)).alias("m")).groupBy("label").agg(F.max(F.struct("m", "class")).alias("main"), F.sum("m").alias("texts"))
    main = written(main.select("label", F.col("main.class").alias("main"), "texts"), "main-classes")
    rest = join_stats(classed, main, "label", "texts").where(F.col("class") != F.col("main")).drop("main", "texts")
    chunks = rest.groupBy("label").agg(F.sum(F.octet_length("items")).alias("b"))
    chunks = written(main.select("label", "texts").join(chunks, "label").select("label", "texts", F.ceil(F.col("b") / (8 * BLOCK_SHINGLES)).cast("int").alias("chunks")), "chunks")
    asking = join_stats(rest, chunks, "label", "texts", "inner").select("key", "label", "score", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"), F.pmod(F.xxhash64("key", F.lit(1)), F.col("chunks")).cast("int").alias("chunk"), "items", "class", F.lit(True).alias("asking"))
    asked = join_stats(classed, chunks, "label", "texts", "inner").select("key", "label", "score", "block", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)).alias("chunk"), "items", "class", F.lit(False).alias("asking"))
    more = asking.unionByName(asked).groupBy("label", "block", "chunk").applyInArrow(_walk(threshold), "u binary, v binary")
    return pairs.unionByName(written(more, "more-links"))


def _labelled(docs: DataFrame, threshold: float) -> tuple[DataFrame, DataFrame]:
    """The written `signed` rows, and the (key, label) of linked texts."""
    table = written(signed(docs), "signatures")
    groups = written(candidate_groups(table), "groups")
    return table, components(verified(docs, groups, threshold), "verified")


def classes(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id and class_id of every row."""
    table, labels = _labelled(docs, threshold)
    own = table.groupBy("key").agg(F.min("d").alias("low"), F.count(F.lit(1)).alias("rows"))
    own = written(own.join(labels, "key", "left").select("key", F.coalesce("label", "key").alias("label"), "low", "rows"), "texts")
    # only classes of two rows or more need their id looked up; a lone row is its own class
    least = own.groupBy("label").agg(F.min("low").alias("class_id"), F.sum("rows").alias("size"), F.count(F.lit(1)).alias("texts")).where("size > 1")
    least, size = written_with(least.drop("size"), "classes", *stats_size("label", "texts"))
    looked_up = join_stats(own, least, "label", "texts", "inner", size).select("key", "class_id", "rows", F.lit(True).alias("found"))
    looked_up, size = written_with(looked_up, "class-ids", *stats_size("key", "rows"))
    out = join_stats(table.select("d", "key"), looked_up, "key", "rows", "left", size)
    return out.select(F.col("d").alias("doc_id"), F.when(F.col("found"), F.col("class_id")).otherwise(F.col("d")).alias("class_id"))


def one_of_each(docs: DataFrame) -> DataFrame:
    """The rows whose doc_id is their class's smallest; of rows that repeat a doc_id, and of classes without any id, all stay."""
    ids = classes(docs).where(F.col("doc_id") == F.col("class_id")).select(F.col("doc_id").alias("__keep")).distinct()
    return docs.join(ids.hint("shuffle_hash"), F.col("doc_id").cast("long") == F.col("__keep"), "left_semi").unionByName(docs.where(F.col("doc_id").isNull()))


def one_row_of_each(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """Exactly one row of each class: by smallest doc_id (nulls last), then text hash, then the other columns.

    A row is found by doc_id and text, so neither repeats of an id nor rows without one bring a second row of a class.
    Rows that equal in both are reduced by an aggregation, which combines copies before they are dealt out.
    """
    table, labels = _labelled(docs, threshold)
    counted = table.groupBy("key", "d").agg(F.count(F.lit(1)).alias("rows"))
    least = counted.groupBy("key").agg(F.min(F.struct(F.col("d").isNull().alias("none"), "d", "rows")).alias("least"))
    placed = least.join(labels, "key", "left").select(F.coalesce("label", "key").alias("label"), F.struct("least.none", "least.d", "key", "least.rows").alias("least"))
    kept = placed.groupBy("label").agg(F.min("least").alias("least")).select(F.col("least.d").alias("__d"), F.col("least.key").alias("__key"), F.col("least.rows").alias("__rows"))
    kept = written(kept, "kept")
    keyed = docs.withColumn("__text_key", F.unhex(F.md5(text_or_empty().cast("binary"))))
    single = kept.where("__rows = 1 AND __d IS NOT NULL").hint("shuffle_hash")
    out = keyed.join(single, (F.col("__text_key") == F.col("__key")) & (F.col("doc_id").cast("long") == F.col("__d")), "left_semi").select(*docs.columns)
    several = kept.where("__rows > 1 OR __d IS NULL")
    n = several.count()
    if not n:
        return out
    # copies first become one row, so no text is hot in the join
    if n <= SMALL_ROWS:
        keyed = keyed.join(F.broadcast(several.select(F.col("__key").alias("__text_key"))), "__text_key", "left_semi")
    rest = keyed.groupBy("__text_key", F.col("doc_id").cast("long").alias("__id")).agg(F.min(F.struct(*docs.columns)).alias("__row"))
    rest = rest.join(several, (F.col("__text_key") == F.col("__key")) & F.col("__id").eqNullSafe(F.col("__d")), "left_semi")
    return out.unionByName(rest.select("__row.*"))
