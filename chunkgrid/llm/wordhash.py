"""Hashes of the words of texts, from their bytes: no string is made for a word.

A word is a maximal run of bytes other than space and U+0009 to U+000D; A-Z counts as a-z. Its hash is a sum
of random values of its bytes, weighted by place, then mixed.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Bytes that are hashed at once, about.
PIECE = 1 << 20
_PLACES = 1 << 12
_draw = np.random.Generator(np.random.PCG64(20240229))
_BYTE = _draw.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_PLACE = _draw.integers(1, 1 << 63, _PLACES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_GAP = np.zeros(256, dtype=bool)
_GAP[[0x20, *range(0x09, 0x0E)]] = True
_CASED = _BYTE.copy()
_BYTE[_GAP] = 0
_BYTE[ord("A") : ord("Z") + 1] = _BYTE[ord("a") : ord("z") + 1]
_M = np.uint64(0xD6E8FEB86659FD93)


def mixed(h: np.ndarray, by: np.uint64) -> np.ndarray:
    with np.errstate(over="ignore"):
        h = (h ^ (h >> np.uint64(31))) * by
        return h ^ (h >> np.uint64(29))


def _words(buf: np.ndarray, begins: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words in buf, where a text (and so a word) ends at each of begins; and each word's start."""
    if not len(buf):
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    inside = ~_GAP[buf]
    fresh = inside.copy()
    fresh[1:] &= ~inside[:-1]
    first = begins[(begins > 0) & (begins < len(buf))]
    fresh[first] = inside[first]
    starts = np.flatnonzero(fresh)
    if not len(starts):
        return np.zeros(0, np.uint64), starts
    return _hashed(_BYTE[buf], starts, int(np.diff(np.r_[starts, len(buf)]).max())), starts


def _hashed(values: np.ndarray, starts: np.ndarray, longest: int) -> np.ndarray:
    """Hashes of the words at starts from the values of the bytes, which are 0 outside words."""
    at = np.arange(starts[0], len(values)) - np.repeat(starts, np.diff(np.r_[starts, len(values)]))
    values = values[starts[0] :]
    with np.errstate(over="ignore"):
        if longest > _PLACES:  # a word beyond the table: its places are numbers of two digits
            values = values * _PLACE[at % _PLACES] * mixed(_PLACE[(at // _PLACES) % _PLACES] + (at // _PLACES).astype(np.uint64), _M)
        else:
            values = values * _PLACE[np.minimum(at, _PLACES - 1)]
        return mixed(mixed(np.add.reduceat(values, starts - starts[0]), _M), _M)


def cased_words(buf: np.ndarray, inside: np.ndarray, begins: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and hash, as they are written, of the words of texts: runs of bytes that are inside; texts begin at begins."""
    none = np.zeros(0, np.int64)
    if not inside.any():
        return none, none, np.zeros(0, np.uint64)
    fresh = inside.copy()
    fresh[1:] &= ~inside[:-1]
    first = begins[(begins > 0) & (begins < len(buf))]
    fresh[first] = inside[first]
    starts = np.flatnonzero(fresh)
    last = inside.copy()
    last[:-1] &= ~inside[1:] | fresh[1:]
    stops = np.flatnonzero(last) + 1
    values = _CASED[buf]
    values[~inside] = 0
    return starts, stops, _hashed(values, starts, int((stops - starts).max()))


def pieces(buf: np.ndarray) -> Iterator[np.ndarray]:
    """A long text in pieces, each but the first beginning with the space that ends a word."""
    at = 0
    while len(buf) - at > 2 * PIECE:
        to = at + PIECE
        while True:
            gap = np.flatnonzero(buf[to : to + PIECE] == 0x20)
            if len(gap):
                to += int(gap[0])
                break
            to = min(len(buf), to + PIECE)
            if to >= len(buf):
                break
        yield buf[at:to]
        at = to
    yield buf[at:]


def text_runs(texts: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """The bytes of runs of texts in order, of about PIECE or one text, and where each text begins (one more than texts)."""
    wide = pa.types.is_large_string(texts.type)
    if texts.null_count:
        texts = texts.fill_null("")
    _, ends, data = texts.buffers()
    ends = np.frombuffer(ends, dtype=np.int64 if wide else np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64) if len(texts) else np.zeros(1, np.int64)
    buf = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    k = 0
    while k < len(texts):
        to = min(max(k + 1, int(np.searchsorted(ends, ends[k] + PIECE, side="right")) - 1), len(texts))
        yield buf[ends[k] : ends[to]], ends[k : to + 1] - ends[k]
        k = to


def word_hashes(texts: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For runs of texts in order: the hashes of their words, and where each text's begin (one more than texts).

    Null and empty texts have no words. Memory is bounded by PIECE, but for the hashes of one long text.
    """
    for buf, begins in text_runs(texts):
        if len(begins) == 2 and len(buf) > 2 * PIECE:
            hashes = np.concatenate([_words(x, np.zeros(0, np.int64))[0] for x in pieces(buf)])
            yield hashes, np.array([0, len(hashes)])
        else:
            hashes, starts = _words(buf, begins)
            yield hashes, np.searchsorted(starts, begins)
