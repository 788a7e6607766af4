"""Symbolic series: segment means, equiprobable symbols, words of mixed cardinality, and their lower bounds."""
from __future__ import annotations

from statistics import NormalDist

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

INF = float("inf")


def segment_bounds(n: int, w: int) -> list[tuple[int, int]]:
    """w near-equal half-open segments of n positions; lengths differ by one where w does not divide n."""
    return [(j * n // w, (j + 1) * n // w) for j in range(w)]


def segment_lengths(n: int, w: int) -> list[int]:
    return [b - a for a, b in segment_bounds(n, w)]


def paa(series, n: int, w: int) -> Column:
    """Segment means."""
    def of(s: Column) -> Column:
        return F.array(*[F.aggregate(F.slice(s, a + 1, b - a), F.lit(0.0), lambda t, v: t + v) / (b - a) for a, b in segment_bounds(n, w)])
    return F.transform(F.array(series), of)[0]


def breakpoints(symbols: int) -> list[float]:
    """The symbols - 1 values that cut a standard normal distribution into equally likely parts."""
    d = NormalDist()
    return [d.inv_cdf(k / symbols) for k in range(1, symbols)]


def sax_word(means, bits: int) -> Column:
    """The symbol of each mean: the number of breakpoints not above it."""
    cuts = F.array(*[F.lit(v) for v in breakpoints(1 << bits)])
    return F.transform(means, lambda m: F.size(F.filter(cuts, lambda c: c <= m)))


def coarsen(word, from_bits: int, to_bits: int) -> Column:
    """The word at a lower cardinality: trailing bits go."""
    return F.transform(word, lambda s: F.shiftright(s, from_bits - to_bits))


def interval_table(bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Lower and upper value of each symbol of 2^bits."""
    cuts = np.array(breakpoints(1 << bits))
    return np.concatenate(([-INF], cuts)), np.concatenate((cuts, [INF]))


def word_interval(word, bits: int) -> tuple[Column, Column]:
    """The value intervals of a word, which make words of any cardinalities comparable."""
    lo, hi = interval_table(bits)
    table = lambda t: F.array(*[F.lit(float(v)) for v in t])
    return F.transform(word, lambda s: F.get(table(lo), s)), F.transform(word, lambda s: F.get(table(hi), s))


def promote(symbol: int, bits: int, to_bits: int) -> tuple[int, int]:
    """First and last symbol of the higher cardinality that a symbol stands for."""
    d = to_bits - bits
    return symbol << d, ((symbol + 1) << d) - 1


def paa_bound(a, b, n: int, w: int) -> Column:
    """A lower bound of the series' distance from their segment means."""
    lengths = F.array(*[F.lit(float(v)) for v in segment_lengths(n, w)])
    squares = F.zip_with(F.zip_with(a, b, lambda p, q: (p - q) * (p - q)), lengths, lambda v, l: v * l)
    return F.sqrt(F.aggregate(squares, F.lit(0.0), lambda s, v: s + v))


# ---- NumPy blocks -------------------------------------------------------------------------------------------------


def np_paa(series: np.ndarray, w: int) -> np.ndarray:
    return np.stack([series[:, a:b].mean(axis=1) for a, b in segment_bounds(series.shape[1], w)], 1)


def np_words(means: np.ndarray, bits: int) -> np.ndarray:
    return np.searchsorted(np.array(breakpoints(1 << bits)), means, side="right")


def np_paths(words: np.ndarray, bits: int) -> np.ndarray:
    """Bits of a word, most significant first, position by position in turn, in one 64-bit number (w * bits <= 64)."""
    out = np.zeros(len(words), np.uint64)
    for b in range(bits - 1, -1, -1):
        for j in range(words.shape[1]):
            out = (out << np.uint64(1)) | ((words[:, j] >> b) & 1).astype(np.uint64)
    return out


def np_prefix_intervals(path: np.ndarray, length: np.ndarray, w: int, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, w) value intervals of path prefixes: position j has one bit for each full turn and one more if the last turn reached it."""
    lo_t, hi_t = interval_table(bits)
    have = length[:, None] // w + (np.arange(w) < (length % w)[:, None])
    sym = np.zeros((len(path), w), np.int64)
    for b in range(bits):
        for j in range(w):
            at = b * w + j
            bit = (path >> np.uint64(w * bits - 1 - at)).astype(np.int64) & 1
            use = at < length
            sym[:, j] = np.where(use, sym[:, j] * 2 + bit, sym[:, j])
    free = bits - have
    return lo_t[sym << free], hi_t[((sym + 1) << free) - 1]
