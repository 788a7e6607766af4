"""The index of one block's objects: a packed tree in NumPy arrays, its joint descent, and its stored form."""
from __future__ import annotations

import io
from dataclasses import dataclass

import numpy as np

from ..functions import envelopes, symbols
from ..model import slack

METHODS = ("spatial", "symbolic", "envelope")
#: Objects a leaf holds at most: nodes of rectangles are small, leaves of words large.
CAPACITY = {"spatial": 50, "envelope": 50, "symbolic": 250}
#: Children of a node of words.
WORD_FANOUT = 16
#: Numbers that one step of the descent has in memory for envelopes, about.
STEP_VALUES = 4_000_000


@dataclass
class LocalIndex:
    """Leaf i has the objects order[starts[i]:starts[i + 1]]; levels go from the leaves up to one root.

    A level has `child` (where each node's children begin in the level below), `box` (n, 4), and `lo`, `hi`: (n, k,
    length) envelopes, or (n, w) value intervals of words.
    """

    method: str
    order: np.ndarray
    starts: np.ndarray
    levels: list[dict]

    @classmethod
    def build(cls, x: np.ndarray, y: np.ndarray, series: np.ndarray, method: str, M: int | None = None, k: int = 2, w: int = 8, bits: int = 8) -> LocalIndex:
        M = M or CAPACITY[method]
        if not len(x):
            return cls(method, np.zeros(0, np.int64), np.zeros(1, np.int64), [])
        if method == "symbolic":
            means = symbols.np_paa(series, min(w, series.shape[1]))
            words = symbols.np_words(means, bits)
            path = symbols.np_paths(words, bits)
            order = np.argsort(path, kind="stable")
            starts = _prefix_leaves(path[order], M, words.shape[1] * bits)
        else:
            slabs = max(1, round((len(x) / M) ** 0.5))
            slab = np.empty(len(x), np.int64)
            slab[np.argsort(x, kind="stable")] = np.arange(len(x)) * slabs // len(x)
            order = np.lexsort((y, slab))
            leaves = -(-len(x) // M)
            starts = np.arange(leaves + 1) * len(x) // leaves
        leaf = {"child": starts, "box": np.column_stack([f.reduceat(v[order], starts[:-1]) for f, v in ((np.minimum, x), (np.minimum, y), (np.maximum, x), (np.maximum, y))])}
        if method == "symbolic":
            lo_t, hi_t = symbols.interval_table(bits)
            leaf |= {"lo": lo_t[np.minimum.reduceat(words[order], starts[:-1])], "hi": hi_t[np.maximum.reduceat(words[order], starts[:-1])]}
        elif method == "envelope":
            leaf |= _bands([(series[order[a:b]],) * 2 for a, b in zip(starts, starts[1:])], k)
        levels = [leaf]
        while len(levels[-1]["box"]) > 1:
            levels.append(_above(levels[-1], WORD_FANOUT if method == "symbolic" else M, method, k))
        return cls(method, order, starts, levels)

    def rows(self, leaf: int) -> np.ndarray:
        return self.order[self.starts[leaf] : self.starts[leaf + 1]]

    def to_bytes(self) -> bytes:
        out = io.BytesIO()
        np.savez(out, method=np.array(self.method), order=self.order, starts=self.starts, **{f"{n}-{i}": v for i, level in enumerate(self.levels) for n, v in level.items()})
        return out.getvalue()

    @classmethod
    def from_bytes(cls, raw: bytes) -> LocalIndex:
        with np.load(io.BytesIO(raw), allow_pickle=False) as f:
            levels: list[dict] = []
            for name in sorted((n for n in f.files if "-" in n), key=lambda n: int(n.split("-")[1])):
                part, i = name.split("-")
                if int(i) == len(levels):
                    levels.append({})
                levels[int(i)][part] = f[name]
            return cls(str(f["method"]), f["order"], f["starts"], levels)


def _prefix_leaves(paths: np.ndarray, M: int, bits: int) -> np.ndarray:
    """Where leaves begin in sorted paths: a range of over M paths with a common prefix is split at its next bit, while there is one."""
    starts, todo = [], [(0, len(paths), 0)]
    while todo:
        a, b, depth = todo.pop()
        if b - a <= M or depth == bits:
            starts.append(a)
            continue
        bit = np.uint64(1) << np.uint64(bits - 1 - depth)
        cut = a + int(np.searchsorted((paths[a:b] & bit) != 0, True))
        todo += [(p, q, depth + 1) for p, q in ((cut, b), (a, cut)) if q > p]
    return np.array([*sorted(starts), len(paths)], np.int64)


def _bands(bounds: list[tuple[np.ndarray, np.ndarray]], k: int) -> dict:
    """k envelopes around each group of (lower, upper) series; a group with fewer clusters repeats its last one."""
    lo, hi = [], []
    for group in bounds:
        made = envelopes.np_bands(*group, k)
        made += [made[-1]] * (k - len(made))
        lo.append([a for a, _ in made])
        hi.append([b for _, b in made])
    return {"lo": np.array(lo), "hi": np.array(hi)}


def _above(level: dict, fanout: int, method: str, k: int) -> dict:
    n = len(level["box"])
    nodes = -(-n // fanout)
    child = np.arange(nodes + 1) * n // nodes
    low, high = (f.reduceat(level["box"][:, c], child[:-1]) for f, c in ((np.minimum, slice(0, 2)), (np.maximum, slice(2, 4))))
    out = {"child": child, "box": np.concatenate((low, high), 1)}
    if method == "symbolic":
        out |= {"lo": np.minimum.reduceat(level["lo"], child[:-1]), "hi": np.maximum.reduceat(level["hi"], child[:-1])}
    elif method == "envelope":
        length = level["lo"].shape[2]
        out |= _bands([tuple(level[c][a:b].reshape(-1, length) for c in ("lo", "hi")) for a, b in zip(child, child[1:])], k)
    return out


def _near(a: dict, b: dict, i: np.ndarray, j: np.ndarray, method: str, eps_sp: float, eps_ts: float, n: int, scale: float) -> np.ndarray:
    """Which of the node pairs (i, j) may hold a match."""
    if method == "symbolic":
        gap = np.maximum(0, np.maximum(a["lo"][i] - b["hi"][j], b["lo"][j] - a["hi"][i]))
        return np.sqrt((gap**2 * np.array(symbols.segment_lengths(n, a["lo"].shape[1]), float)).sum(1)) <= slack(eps_ts)
    p, q = a["box"][i], b["box"][j]
    gx = np.maximum(0, np.maximum(p[:, 0] - q[:, 2], q[:, 0] - p[:, 2]))
    gy = np.maximum(0, np.maximum(p[:, 1] - q[:, 3], q[:, 1] - p[:, 3]))
    keep = np.hypot(gx, gy) <= slack(eps_sp)
    if method == "envelope":
        live = np.flatnonzero(keep)
        step = max(1, STEP_VALUES // (a["lo"].shape[1] * b["lo"].shape[1] * n))
        for s in range(0, len(live), step):
            part = live[s : s + step]
            keep[part] = bands_gap(a["lo"][i[part]], a["hi"][i[part]], b["lo"][j[part]], b["hi"][j[part]]) * scale <= slack(eps_ts)
    return keep


def bands_gap(lo1: np.ndarray, hi1: np.ndarray, lo2: np.ndarray, hi2: np.ndarray) -> np.ndarray:
    """For rows of (k, length) envelopes: the least norm of gaps over pairs of envelopes."""
    gap = np.maximum(0, np.maximum(lo1[:, :, None] - hi2[:, None], lo2[:, None] - hi1[:, :, None]))
    return np.sqrt((gap**2).sum(-1)).min(axis=(1, 2))


def joint_descent(a: LocalIndex, b: LocalIndex, eps_sp: float, eps_ts: float, n: int, bound: str = "norm") -> tuple[np.ndarray, np.ndarray]:
    """Leaf pairs that may hold a match, from the roots down; the higher tree goes first, so unequal heights meet at the leaves."""
    if not a.levels or not b.levels:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    la, lb, scale = len(a.levels) - 1, len(b.levels) - 1, envelopes.scale(bound, n)
    i = j = np.zeros(1, np.int64)
    while True:
        keep = _near(a.levels[la], b.levels[lb], i, j, a.method, eps_sp, eps_ts, n, scale)
        i, j = i[keep], j[keep]
        if not la and not lb or not len(i):
            return (i, j) if len(i) else (i[:0], j[:0])
        down_a, down_b = la >= lb, lb >= la
        if down_a:
            i, j = _children(a.levels[la]["child"], i, j)
            la -= 1
        if down_b:
            j, i = _children(b.levels[lb]["child"], j, i)
            lb -= 1


def _children(child: np.ndarray, own: np.ndarray, other: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    count = child[own + 1] - child[own]
    first = np.repeat(child[own] - (np.cumsum(count) - count), count)
    return first + np.arange(int(count.sum())), np.repeat(other, count)
