"""Chunk modes: dense, sparse, super-sparse and offset encodings of one chunk, their sizes and the choice."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F

from . import bitmask

DENSE, SPARSE, SUPER, OFFSET = 0, 1, 2, 3
MODES = {"dense": DENSE, "sparse": SPARSE, "super": SUPER, "offset": OFFSET}
DENSE_FROM = 0.5


def encode(off: np.ndarray, values: np.ndarray | None, n_cells: int, mode: int) -> dict:
    """The stored columns of a chunk; values None keeps the mask alone (an unweighted graph)."""
    row = {"mode": mode, "n_cells": n_cells, "n_valid": len(off), "words": None, "upper": None, "milestones": None, "offsets": None, "payload": values}
    if mode == DENSE:
        row["words"] = bitmask.pack(off, n_cells)
        if values is not None:
            row["payload"] = np.zeros(n_cells, dtype=values.dtype)
            row["payload"][off] = values
    elif mode == SPARSE:
        words = bitmask.pack(off, n_cells)
        row |= {"words": words, "milestones": bitmask.milestones(words)}
    elif mode == SUPER:
        row["upper"], row["words"] = bitmask.super_of(off, n_cells)
    else:  # no mask is made: the chunk may be far larger than what it holds
        row["offsets"] = off.astype(np.int32)
    return row


def decode(row: dict) -> tuple[np.ndarray, np.ndarray | None]:
    """Offsets of valid cells and their values."""
    n, payload = row["n_cells"], row["payload"]
    if row["mode"] == OFFSET:
        return np.asarray(row["offsets"]), None if payload is None else np.asarray(payload)
    words = np.asarray(row["words"], dtype=np.int64).view(np.uint64)
    if row["mode"] == SUPER:
        words = bitmask.from_super(np.asarray(row["upper"], dtype=np.int64).view(np.uint64), words, n)
    off = bitmask.unpack(words, n)
    if payload is None:
        return off, None
    payload = np.asarray(payload)
    return off, payload[off] if row["mode"] == DENSE else payload


# ---- many chunks at once: masks as the rows of a matrix of words --------------------------------------


def words_matrix(lists: pa.Array, n_cells: int) -> np.ndarray:
    """Lists of mask words as rows; a null list is a row of zeros."""
    width = -(-n_cells // 64)
    out = np.zeros((len(lists), width), dtype=np.uint64)
    held = np.asarray(lists.is_valid())
    out[held] = lists.flatten().to_numpy(zero_copy_only=False).view(np.uint64).reshape(-1, width)
    return out


def mask_matrix(batch: pa.RecordBatch, n_cells: int, prefix: str = "") -> np.ndarray:
    """The masks of a batch of chunks of any mode, a row of words each."""
    modes = batch[f"{prefix}mode"].to_numpy()
    width = -(-n_cells // 64)
    out = np.zeros((len(modes), width), dtype=np.uint64)
    plain = modes <= SPARSE
    words, upper, offsets = batch[f"{prefix}words"], batch[f"{prefix}upper"], batch[f"{prefix}offsets"]
    if plain.any():
        out[plain] = words.filter(pa.array(plain)).flatten().to_numpy().view(np.uint64).reshape(-1, width)
    for k in np.flatnonzero(modes == SUPER).tolist():
        out[k] = bitmask.from_super(upper[k].values.to_numpy().view(np.uint64), words[k].values.to_numpy().view(np.uint64), n_cells)
    few = modes == OFFSET
    if few.any():
        lists = offsets.filter(pa.array(few))
        bits = np.zeros((int(few.sum()), width * 64), dtype=np.uint8)
        bits[np.repeat(np.arange(len(bits)), lists.value_lengths().to_numpy()), lists.flatten().to_numpy()] = 1
        out[few] = np.packbits(bits, axis=1, bitorder="little").view(np.uint64)
    return out


def unpacked(masks: np.ndarray) -> np.ndarray:
    """The bits of all rows, one after the other."""
    return np.unpackbits(np.ascontiguousarray(masks).view(np.uint8).ravel(), bitorder="little").view(bool)


def packed(bits: np.ndarray, shape: tuple[int, int]) -> np.ndarray:
    return np.packbits(bits, bitorder="little").view(np.uint64).reshape(shape)


def packed_payload(batch: pa.RecordBatch, masks: np.ndarray, prefix: str = "") -> np.ndarray:
    """The values of the valid cells of all chunks, in order; dense chunks lose their empty cells."""
    lists = batch[f"{prefix}payload"]
    flat = lists.flatten().to_numpy(zero_copy_only=False)
    dense = batch[f"{prefix}mode"].to_numpy() == DENSE
    if not dense.any():
        return flat
    lengths = lists.value_lengths().to_numpy()
    keep = np.ones(len(flat), dtype=bool)
    begins = np.r_[0, np.cumsum(lengths)]
    for k in np.flatnonzero(dense).tolist():
        keep[begins[k] : begins[k + 1]] = unpacked(masks[k : k + 1])[: lengths[k]]
    return flat[keep]


def slices(batch: pa.RecordBatch, n_cells: int, prefixes: tuple[str, ...] = ("",)) -> Iterator[pa.RecordBatch]:
    """Few enough chunks at a time that their bits, if unpacked, take a few megabytes; listed offsets need no bits."""
    listed = bool(prefixes) and all(np.isin(batch[f"{p}mode"].to_numpy(), (OFFSET,)).all() for p in prefixes)
    step = 4096 if listed else max(1, (1 << 22) // n_cells)
    for k in range(0, batch.num_rows, step):
        yield batch.slice(k, step)


def cells_of(batch: pa.RecordBatch, n_cells: int, prefix: str = "") -> tuple[np.ndarray, np.ndarray, np.ndarray | None]:
    """Row in the batch, offset and value (None without a payload) of every valid cell, in order."""
    modes = batch[f"{prefix}mode"].to_numpy()
    names = batch.schema.names
    if (modes == OFFSET).all():  # no mask is needed where offsets are listed
        lists = batch[f"{prefix}offsets"]
        at, off = np.repeat(np.arange(len(modes)), lists.value_lengths().to_numpy()), lists.flatten().to_numpy().astype(np.int64)
        return at, off, batch[f"{prefix}payload"].flatten().to_numpy() if f"{prefix}payload" in names else None
    masks = mask_matrix(batch, n_cells, prefix)
    found = np.flatnonzero(unpacked(masks))
    width = masks.shape[1] * 64
    return found // width, found % width, packed_payload(batch, masks, prefix) if f"{prefix}payload" in names else None


# ---- access: one value by rank, or a scan over all ------------------------------------------------------


def access(wanted: int, n_valid: int, mode: int) -> str:
    """How to reach the values of some cells: by rank at random, or by a scan that carries the count along.

    A rank counts up to a block of words (sparse) or searches the list (offset); a scan passes each valid cell once.
    """
    if mode == DENSE:
        return "direct"
    steps = {SPARSE: bitmask.BLOCK // 8, SUPER: bitmask.BLOCK // 4, OFFSET: 8}[mode]
    return "random" if wanted * steps < n_valid else "scan"


def values_at(row: dict, at: np.ndarray) -> np.ndarray:
    """The values of valid cells at sorted offsets, by the access that their number calls for."""
    payload, mode = np.asarray(row["payload"]), row["mode"]
    how = access(len(at), row["n_valid"], mode)
    if how == "direct":
        return payload[at]
    if how == "scan":
        off, values = decode(row)
        return values[np.searchsorted(off, at)]
    if mode == OFFSET:
        return payload[np.searchsorted(np.asarray(row["offsets"]), at)]
    words = np.asarray(row["words"], dtype=np.int64).view(np.uint64)
    if mode == SUPER:
        upper = np.asarray(row["upper"], dtype=np.int64).view(np.uint64)
        return payload[[bitmask.rank_super(upper, words, int(p)) for p in at]]
    return payload[bitmask.rank_vectorised(words, at, np.asarray(row["milestones"]))]


def sizes(n: Column, valid: Column, nonzero_words: Column, width: int) -> dict[str, Column]:
    """Bytes of a chunk in each mode."""
    words = F.call_function("div", (n + 63).cast("long"), F.lit(64).cast("long"))
    blocks = F.call_function("div", (words + 63).cast("long"), F.lit(64).cast("long"))
    return {
        "dense": n * width + words * 8,
        "sparse": valid * width + words * 8 + blocks * 4,
        "super": valid * width + blocks * 8 + nonzero_words * 8,
        "offset": valid * width + valid * 4,
    }


def choose_mode(n: Column, valid: Column, nonzero_words: Column, width: int) -> Column:
    """Dense from half full on, for direct access; else whatever takes fewest bytes."""
    s = sizes(n, valid, nonzero_words, width)
    least = F.least(s["sparse"], s["super"], s["offset"])
    return (
        F.when(valid >= n * DENSE_FROM, F.lit(DENSE)).when(least == s["sparse"], F.lit(SPARSE)).when(least == s["super"], F.lit(SUPER)).otherwise(F.lit(OFFSET))
    )
