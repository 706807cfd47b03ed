"""Validity bitmasks: packing, ranks by several policies, selection and algebra, in numpy and as Columns.

Words are 64-bit, little-endian in bits, kept as BIGINT; kernels view them as unsigned.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

BLOCK = 64  # words between milestones


def pack(offsets: np.ndarray, n_cells: int) -> np.ndarray:
    bits = np.zeros(-(-n_cells // 64) * 64, dtype=np.uint8)
    bits[offsets] = 1
    return np.packbits(bits, bitorder="little").view("<u8")


def unpack(words: np.ndarray, n_cells: int) -> np.ndarray:
    """Offsets of the set bits."""
    return np.flatnonzero(np.unpackbits(np.ascontiguousarray(words, dtype="<u8").view(np.uint8), bitorder="little")[:n_cells])


def popcount(words: np.ndarray) -> int:
    return int(np.bitwise_count(words.view(np.uint64)).sum())


def rank_naive(words: np.ndarray, pos: int) -> tuple[int, int]:
    """Set bits before pos, counted from the first word each time, and how many words were counted."""
    full, rest = divmod(pos, 64)
    total = sum(int(w).bit_count() for w in words[:full].tolist())
    if rest:
        total += (int(words[full]) & (1 << rest) - 1).bit_count()
    return total, full + bool(rest)


def scan(words: np.ndarray, n_cells: int) -> tuple[np.ndarray, np.ndarray]:
    """Offset and rank of every valid cell, the count carried along."""
    at = unpack(words, n_cells)
    return at, np.arange(len(at))


def milestones(words: np.ndarray) -> np.ndarray:
    """Set bits before each block of 64 words."""
    counts = np.bitwise_count(words.view(np.uint64)).astype(np.int64)
    return np.r_[0, np.cumsum(np.add.reduceat(counts, np.arange(0, len(counts), BLOCK)))][:-1].astype(np.int32) if len(counts) else np.zeros(0, np.int32)


def rank_vectorised(words: np.ndarray, positions: np.ndarray, marks: np.ndarray | None = None) -> np.ndarray:
    """Ranks of many positions at once; with milestones no rank counts more than a block of words."""
    w = words.view(np.uint64)
    counts = np.bitwise_count(w).astype(np.int64)
    full, rest = positions >> 6, (positions & 63).astype(np.uint64)
    tail = np.bitwise_count(w[np.minimum(full, len(w) - 1)] & ((np.uint64(1) << rest) - np.uint64(1))).astype(np.int64)
    if marks is None:
        return np.r_[0, np.cumsum(counts)][full] + tail
    starts = full // BLOCK * BLOCK
    span = np.arange(BLOCK)
    at = np.minimum(starts[:, None] + span, len(w) - 1)
    inside = starts[:, None] + span < full[:, None]
    return marks[np.minimum(full // BLOCK, len(marks) - 1)] + (counts[at] * inside).sum(axis=1) + tail


def select(words: np.ndarray, k: int) -> int:
    """Offset of the k-th valid cell (from 0)."""
    counts = np.cumsum(np.bitwise_count(words.view(np.uint64)).astype(np.int64))
    word = int(np.searchsorted(counts, k, side="right"))
    left = k - (int(counts[word - 1]) if word else 0)
    bits = np.flatnonzero(np.unpackbits(words[word : word + 1].view(np.uint8), bitorder="little"))
    return word * 64 + int(bits[left])


def words_touched(policy: str, pos: int) -> int:
    words = -(-pos // 64)
    return {"naive": words, "vectorised": -(-words // 4), "milestone": min(words, words % BLOCK or BLOCK)}[policy]


# ---- two levels ------------------------------------------------------------------------------------


def to_super(words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Upper mask of the words that aren't zero, and those words."""
    some = np.flatnonzero(words)
    return pack(some, max(len(words), 1)), words[some]


def super_of(off: np.ndarray, n_cells: int) -> tuple[np.ndarray, np.ndarray]:
    """The same from sorted offsets, without the words that are zero."""
    off = np.asarray(off, dtype=np.int64)
    words = off >> 6
    first = np.flatnonzero(np.r_[True, words[1:] != words[:-1]]) if len(off) else np.zeros(0, np.int64)
    bits = np.uint64(1) << (off & 63).astype(np.uint64)
    return pack(words[first], max(-(-n_cells // 64), 1)), np.bitwise_or.reduceat(bits, first) if len(first) else np.zeros(0, "<u8")


def from_super(upper: np.ndarray, words: np.ndarray, n_cells: int) -> np.ndarray:
    out = np.zeros(-(-n_cells // 64), dtype="<u8")
    out[unpack(upper, len(out))] = words
    return out


def rank_super(upper: np.ndarray, words: np.ndarray, pos: int) -> int:
    word, rest = divmod(pos, 64)
    before = int(rank_vectorised(upper, np.array([word]))[0])
    total = popcount(words[:before]) if before else 0
    if rest and word // 64 < len(upper) and int(upper[word // 64]) >> word % 64 & 1:
        total += (int(words[before]) & (1 << rest) - 1).bit_count()
    return total


def box_mask(lengths: list[int], lo: list[int], hi: list[int]) -> np.ndarray:
    """The mask of a box inside one chunk; the first dimension varies fastest."""
    grid = np.ones([1] * len(lengths), dtype=bool)
    for k, n in enumerate(lengths):
        side = (np.arange(n) >= lo[k]) & (np.arange(n) <= hi[k])
        grid = grid & side.reshape([-1 if j == len(lengths) - 1 - k else 1 for j in range(len(lengths))])
    flat = np.broadcast_to(grid, list(reversed(lengths))).ravel()
    return pack(np.flatnonzero(flat), len(flat))


# ---- Columns ---------------------------------------------------------------------------------------


def and_(a: Column | str, b: Column | str) -> Column:
    return F.zip_with(a, b, lambda x, y: x.bitwiseAND(y))


def or_(a: Column | str, b: Column | str) -> Column:
    return F.zip_with(a, b, lambda x, y: F.coalesce(x, F.lit(0).cast("long")).bitwiseOR(F.coalesce(y, F.lit(0).cast("long"))))


def andnot(a: Column | str, b: Column | str) -> Column:
    return F.zip_with(a, b, lambda x, y: x.bitwiseAND(F.bitwise_not(y)))


def popcount_words(words: Column | str) -> Column:
    return F.aggregate(words, F.lit(0).cast("long"), lambda a, w: a + F.bit_count(w))


def rank_column(words: Column, pos: Column) -> Column:
    """Rank by counting all words before pos: for point lookups that stay in the JVM."""
    full = F.call_function("div", pos.cast("long"), F.lit(64).cast("long")).cast("int")
    rest = F.pmod(pos, F.lit(64)).cast("int")
    part = F.get(words, full)
    low = F.when(rest > 0, F.bit_count(part.bitwiseAND(F.bitwise_not(F.call_function("shiftleft", F.lit(-1).cast("long"), rest))))).otherwise(F.lit(0))
    return popcount_words(F.slice(words, 1, full)) + low
