"""ChunkedArray: metadata, one table of chunks for each attribute, and one mask of bits that operators narrow lazily.

A chunk is (chunk_id, mask, payload): the payload holds the valid cells in the order of their offsets, so a
cell's value lies at the rank of its bit. Subarray ANDs the mask of a range, Filter clears bits, joins AND or OR the
masks of equal chunk ids; a payload is touched only when its attribute is asked for, by the ranks of the bits left.

Lazy: operators only note the range and the conditions; mask() makes one mask table for all attributes. Eager: every
operator rewrites the chunks of every attribute, as without a shared mask.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chunkgrid.functions import bitmask, chunk, mapper
from chunkgrid.plans.spec import ArraySpec
from chunkgrid.sources import ingest
from chunkgrid.sources.store import checkpointing

Predicate = Callable[[np.ndarray], np.ndarray]
_COMPARE = {"<": np.less, "<=": np.less_equal, ">": np.greater, ">=": np.greater_equal, "=": np.equal, "<>": np.not_equal}
_KINDS = {"long": (np.int64, pa.int64()), "double": (np.float64, pa.float64()), "int": (np.int32, pa.int32())}
_MASK = ["mode", "words", "upper", "offsets"]


def predicate(attr: str, condition: str | Predicate) -> Predicate:
    """A vectorised test from comparisons with numbers, joined by and; a function of an array stays as it is."""
    if callable(condition):
        return condition
    tests = []
    for part in re.split(r"\s+and\s+", condition.strip()):
        found = re.fullmatch(rf"{re.escape(attr)}\s*(<=|>=|<>|<|>|=)\s*(-?[0-9.]+(?:e-?[0-9]+)?)", part)
        if not found:
            raise ValueError(f"not a comparison of {attr} with a number: {part}")
        number = found[2]
        tests.append((_COMPARE[found[1]], float(number) if "." in number or "e" in number else int(number)))
    return lambda values: np.logical_and.reduce([test(values, number) for test, number in tests])


class _Boxes:
    """Range masks of chunks: none for a chunk inside the box, cached by the part of it that the box leaves."""

    def __init__(self, spec: ArraySpec, lo: dict[str, int], hi: dict[str, int]) -> None:
        self.spec, self.lo, self.hi, self.cache = spec, lo, hi, {}

    def narrow(self, ids: np.ndarray, masks: np.ndarray) -> None:
        """ANDs each chunk's mask, a row, with its part of the box."""
        names = [d.name for d in self.spec.dims]
        if not any(n in self.lo or n in self.hi for n in names):
            return
        lows, highs, stride = [], [], 1
        for d in self.spec.dims:
            first = ids // stride % d.chunks * d.chunk_len + d.start
            lows.append(np.clip(self.lo.get(d.name, d.start) - first, 0, d.chunk_len))
            highs.append(np.clip(self.hi.get(d.name, d.start + d.size - 1) - first, -1, d.chunk_len - 1))
            stride *= d.chunks
        for k, part in enumerate(zip(*lows, *highs, strict=True)):
            if part not in self.cache:
                if len(self.cache) > 4096:
                    self.cache.clear()
                lengths, n = [d.chunk_len for d in self.spec.dims], len(names)
                self.cache[part] = bitmask.box_mask(lengths, [int(x) for x in part[:n]], [int(x) for x in part[n:]])
            masks[k] &= self.cache[part]


@dataclass(frozen=True)
class ChunkedArray:
    spec: ArraySpec
    attrs: dict[str, DataFrame]
    lo: dict[str, int] = field(default_factory=dict)
    hi: dict[str, int] = field(default_factory=dict)
    conditions: dict[str, list[str | Predicate]] = field(default_factory=dict)
    shared: DataFrame | None = None
    lazy_mask: bool = True

    @staticmethod
    def of(cells: DataFrame, spec: ArraySpec, lazy_mask: bool = True, mode: str = "auto") -> ChunkedArray:
        """A column store: the chunks of each attribute, from cells."""
        return ChunkedArray(spec, {a: ingest.to_chunks(cells.select(*spec.names, a).where(F.col(a).isNotNull()), spec, a, mode) for a, _ in spec.attrs}, lazy_mask=lazy_mask)

    @staticmethod
    def stored(tables: dict[str, DataFrame], spec: ArraySpec, lazy_mask: bool = True) -> ChunkedArray:
        """Over chunk tables that are stored already, one for each attribute."""
        return ChunkedArray(spec, dict(tables), lazy_mask=lazy_mask)

    def attr(self, name: str) -> DataFrame:
        return self.attrs[name]

    def subarray(self, lo: dict[str, int], hi: dict[str, int]) -> ChunkedArray:
        """Boxes of consecutive calls are intersected before any plan exists."""
        new = replace(self, lo=self.lo | {k: max(v, self.lo.get(k, v)) for k, v in lo.items()}, hi=self.hi | {k: min(v, self.hi.get(k, v)) for k, v in hi.items()})
        return new if self.lazy_mask else new._rewritten()

    def filter(self, attr: str, condition: str | Predicate) -> ChunkedArray:
        """condition: comparisons of the attribute with numbers, or a function from its values to booleans; all of them must hold."""
        predicate(attr, condition)
        new = replace(self, conditions=self.conditions | {attr: [*self.conditions.get(attr, []), condition]})
        return new if self.lazy_mask else new._rewritten()

    def with_mask(self, mask: DataFrame) -> ChunkedArray:
        """The same attributes under a mask table (chunk_id, words), such as another array's mask()."""
        return replace(self, shared=mask.select("chunk_id", "words"))

    def chunks_touched(self) -> list[tuple[int, int]]:
        return mapper.chunks_in_box(self.spec, self.lo, self.hi)

    def _table(self, attr: str) -> DataFrame:
        """An attribute's chunks, of which the scan leaves out those that the box doesn't touch."""
        table = self.attrs[attr]
        return table.where(mapper.in_runs(F.col("chunk_id"), self.chunks_touched())) if self.lo or self.hi else table

    # ---- masks ------------------------------------------------------------------------------------------

    def mask(self) -> DataFrame:
        """chunk_id, n_valid, words of the valid cells: reads only the attributes that conditions name; empty chunks go."""
        out = None
        for attr in self.conditions or [next(iter(self.attrs))]:
            one = self._scan([attr], [], self._words, self.shared if out is None else None).select("chunk_id", "words")
            if out is None:
                out = one
            else:
                other = one.select(F.col("chunk_id").alias("_id"), F.col("words").alias("_words"))
                out = out.join(other, F.col("chunk_id") == F.col("_id")).select("chunk_id", bitmask.and_("words", "_words").alias("words"))
        return out.withColumn("n_valid", bitmask.popcount_words("words").cast("int")).where("n_valid > 0").select("chunk_id", "n_valid", "words")

    @staticmethod
    def _words(ids: np.ndarray, masks: np.ndarray, values: dict[str, np.ndarray]) -> pa.RecordBatch:
        some = masks.any(axis=1)
        held = masks[some]
        offsets = pa.array(np.arange(len(held) + 1, dtype=np.int32) * masks.shape[1], pa.int32())
        return pa.RecordBatch.from_arrays([pa.array(ids[some], pa.int64()), pa.ListArray.from_arrays(offsets, pa.array(held.view(np.int64).ravel(), pa.int64()))], ["chunk_id", "words"])

    def _joined(self, read: list[str], names: list[str], mask: DataFrame | None) -> DataFrame:
        """Chunks of equal ids side by side: t<k>_ columns for each attribute read, and the words of a mask table."""
        out = None
        for k, attr in enumerate(read):
            payload = ["payload"] if attr in names or attr in self.conditions else []
            one = self._table(attr).select(F.col("chunk_id").alias(f"t{k}_id"), *[F.col(c).alias(f"t{k}_{c}") for c in [*_MASK, *payload]])
            out = one.withColumnRenamed("t0_id", "chunk_id") if out is None else out.join(one, F.col("chunk_id") == F.col(f"t{k}_id")).drop(f"t{k}_id")
        if mask is not None:
            out = out.join(mask.select(F.col("chunk_id").alias("m_id"), F.col("words").alias("m_words")), F.col("chunk_id") == F.col("m_id")).drop("m_id")
        return out

    def _scan(self, read: list[str], names: list[str], emit: Callable, mask: DataFrame | None = None, schema: str = "chunk_id long, words array<long>") -> DataFrame:
        """emit(ids, masks, values of names in the order of the set bits) for the chunks of the attributes read, under mask."""
        spec, n = self.spec, self.spec.cells_per_chunk
        tests = {a: [predicate(a, c) for c in cs] for a, cs in self.conditions.items() if a in read}
        lo, hi, masked = self.lo, self.hi, mask is not None

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            boxes = _Boxes(spec, lo, hi)
            for batch in batches:
                for part in chunk.slices(batch, n, ()):
                    ids = part["chunk_id"].to_numpy()
                    own = [chunk.mask_matrix(part, n, f"t{k}_") for k in range(len(read))]
                    left = own[0].copy()
                    for m in own[1:]:
                        left &= m
                    if masked:
                        left &= part["m_words"].flatten().to_numpy().view(np.uint64).reshape(len(ids), -1)
                    boxes.narrow(ids, left)
                    held = {}
                    for k, attr in enumerate(read):
                        if attr in tests or attr in names:
                            held[attr] = (chunk.unpacked(own[k]), chunk.packed_payload(part, own[k], f"t{k}_"))
                    for attr, conditions in tests.items():
                        bits, values = held[attr]
                        keep = np.logical_and.reduce([t(values) for t in conditions])
                        bits = bits.copy()
                        bits[bits] = keep
                        left &= chunk.packed(bits, left.shape)
                    chosen = chunk.unpacked(left)
                    # the value of a cell left lies at the rank of its bit in the attribute's own mask
                    values = {a: held[a][1][chosen[held[a][0]]] for a in names}
                    out = emit(ids, left, values)
                    if out.num_rows:
                        yield out

        return self._joined(read, names, mask).mapInArrow(run, schema)

    def _under(self, names: list[str]) -> DataFrame | None:
        """The mask table that conditions on other attributes make; those on names are tested in the same pass."""
        others = {a: c for a, c in self.conditions.items() if a not in names}
        if not others:
            return self.shared
        return replace(self, conditions=others).mask()

    # ---- results ----------------------------------------------------------------------------------------

    def chunks(self, *names: str) -> DataFrame:
        """chunk_id, n_valid, words and, for each name, the payload of the cells left."""
        kinds = dict(self.spec.attrs)

        def emit(ids: np.ndarray, masks: np.ndarray, values: dict[str, np.ndarray]) -> pa.RecordBatch:
            counts = np.bitwise_count(masks).sum(axis=1).astype(np.int32)
            some = counts > 0
            offsets = pa.array(np.r_[0, np.cumsum(counts[some])].astype(np.int32), pa.int32())
            held = masks[some]
            words = pa.ListArray.from_arrays(pa.array(np.arange(len(held) + 1, dtype=np.int32) * masks.shape[1], pa.int32()), pa.array(held.view(np.int64).ravel(), pa.int64()))
            lists = [pa.ListArray.from_arrays(offsets, pa.array(values[a], _KINDS[kinds[a]][1])) for a in names]
            return pa.RecordBatch.from_arrays([pa.array(ids[some], pa.int64()), pa.array(counts[some], pa.int32()), words, *lists], ["chunk_id", "n_valid", "words", *names])

        return self._scan(list(names), list(names), emit, self._under(list(names)), "chunk_id long, n_valid int, words array<long>, " + ", ".join(f"{a} array<{kinds[a]}>" for a in names))

    def materialize(self, *names: str) -> DataFrame:
        """The cells left, with their coordinates and the asked attributes."""
        kinds = dict(self.spec.attrs)

        def emit(ids: np.ndarray, masks: np.ndarray, values: dict[str, np.ndarray]) -> pa.RecordBatch:
            cid, off = find(ids, masks)
            return pa.RecordBatch.from_arrays([pa.array(cid, pa.int64()), pa.array(off.astype(np.int32)), *[pa.array(values[a], _KINDS[kinds[a]][1]) for a in names]], ["chunk_id", "off", *names])

        find = _place_finder()
        cells = self._scan(list(names) or [next(iter(self.attrs))], list(names), emit, self._under(list(names)), "chunk_id long, off int" + "".join(f", {a} {kinds[a]}" for a in names))
        return cells.select(*mapper.coords(self.spec, F.col("chunk_id"), F.col("off")), *names)

    def aggregate(self, by: dict[str, int], attr: str | None = None) -> DataFrame:
        """Each dimension of by, div its number, with n and (attr) total of the cells left: summed inside chunks, then across."""
        spec, names = self.spec, [attr] if attr else []
        kind = dict(spec.attrs)[attr] if attr else None
        read = names or list(self.conditions)[:1] or [next(iter(self.attrs))]
        rest = replace(self, conditions={a: c for a, c in self.conditions.items() if a in read})
        dims = []
        chunk_stride = cell_stride = 1
        for d in spec.dims:
            if d.name in by:
                dims.append((d, chunk_stride, cell_stride, by[d.name]))
            chunk_stride *= d.chunks
            cell_stride *= d.chunk_len
        find = _place_finder()

        def emit(ids: np.ndarray, masks: np.ndarray, values: dict[str, np.ndarray]) -> pa.RecordBatch:
            cid, off = find(ids, masks)
            keys = [((cid // cs % d.chunks) * d.chunk_len + off // os % d.chunk_len + d.start) // g for d, cs, os, g in dims]
            group = np.zeros(len(off), dtype=np.int64)
            for key in keys:
                group = group * (int(key.max() - key.min()) + 1 if len(key) else 1) + (key - key.min() if len(key) else key)
            _, first, which = np.unique(group, return_index=True, return_inverse=True)
            counts = np.bincount(which, minlength=len(first)).astype(np.int64)
            columns, labels = [pa.array(k[first], pa.int64()) for k in keys], [d.name for d, *_ in dims]
            if attr:
                total = np.zeros(len(first), dtype=_KINDS[kind][0])
                np.add.at(total, which, values[attr])
                columns.append(pa.array(total, _KINDS[kind][1]))
                labels.append("total")
            return pa.RecordBatch.from_arrays([*columns, pa.array(counts, pa.int64())], [*labels, "n"])

        schema = "".join(f"{d.name} long, " for d, *_ in dims) + (f"total {kind}, " if attr else "") + "n long"
        part = rest._scan(read, names, emit, self._under(read), schema)
        return part.groupBy(*[d.name for d, *_ in dims]).agg(*([F.sum("total").alias("total")] if attr else []), F.sum("n").alias("n"))

    def cell(self, name: str, at: dict[str, int]) -> DataFrame:
        """The value of one cell (no row where there is none): one chunk is read, its rank counted by generated code."""
        cid = off = 0
        chunk_stride = cell_stride = 1
        for d in self.spec.dims:
            pos = at[d.name] - d.start
            cid, off = cid + pos // d.chunk_len * chunk_stride, off + pos % d.chunk_len * cell_stride
            chunk_stride, cell_stride = chunk_stride * d.chunks, cell_stride * d.chunk_len
        box = replace(self, lo={d: v for d, v in at.items()}, hi=dict(at), lazy_mask=True)
        table = box.chunks(name).where(F.col("chunk_id") == cid)
        valid = F.bit_get(F.get("words", F.lit(off // 64)), F.lit(off % 64)) == 1
        return table.where(valid).select(*[F.lit(at[d.name]).cast("long").alias(d.name) for d in self.spec.dims], F.get(name, bitmask.rank_column(F.col("words"), F.lit(off)).cast("int")).alias(name))

    def _rewritten(self) -> ChunkedArray:
        """Every attribute's chunks written anew under the mask; the next operator reads these."""
        first = next(iter(self.attrs.values()))
        checkpointing(first.sparkSession)
        whole = self.chunks(*self.attrs).checkpoint()
        none = F.lit(None)
        tables = {
            a: whole.select("chunk_id", F.lit(chunk.SPARSE).alias("mode"), "n_valid", "words", none.cast("array<long>").alias("upper"), none.cast("array<int>").alias("offsets"), F.col(a).alias("payload"))
            for a in self.attrs
        }
        return ChunkedArray(self.spec, tables, lazy_mask=False)

    def join(self, other: ChunkedArray, how: str = "and") -> DataFrame:
        """and: cells valid in both; or: in either, the absent side null. Chunks of equal ids meet, their masks are ANDed or ORed."""
        spec = self.spec.join(other.spec)
        mine = [a for a, _ in self.spec.attrs]
        theirs = dict(zip([a for a, _ in other.spec.attrs], [a for a, _ in spec.attrs[len(mine) :]], strict=True))
        left = self.chunks(*mine).select(F.col("chunk_id").alias("l_id"), F.col("words").alias("l_words"), *[F.col(a).alias(f"l_{a}") for a in mine])
        right = other.chunks(*theirs).select(F.col("chunk_id").alias("r_id"), F.col("words").alias("r_words"), *[F.col(a).alias(f"r_{a}") for a in theirs])
        met = left.join(right, F.col("l_id") == F.col("r_id"), "inner" if how == "and" else "full").withColumn("chunk_id", F.coalesce("l_id", "r_id"))
        n, kinds = self.spec.cells_per_chunk, dict(self.spec.attrs) | {theirs[a]: k for a, k in other.spec.attrs}
        sides = [("l_", mine, mine), ("r_", list(theirs), list(theirs.values()))]
        find = _place_finder()

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for part in chunk.slices(batch, n, ()):
                    ids = part["chunk_id"].to_numpy()
                    masks = [chunk.words_matrix(part[f"{p}words"], n) for p, _, _ in sides]
                    both = masks[0] & masks[1] if how == "and" else masks[0] | masks[1]
                    cid, off = find(ids, both)
                    bits, columns = chunk.unpacked(both), []
                    for (prefix, names, _), mask in zip(sides, masks, strict=True):
                        own = chunk.unpacked(mask)
                        held = own[bits]
                        for a in names:
                            values = part[f"{prefix}{a}"].flatten().to_numpy()[bits[own]]
                            full = np.zeros(len(held), dtype=values.dtype)
                            full[held] = values
                            columns.append(pa.array(full, mask=~held))
                    if len(off):
                        yield pa.RecordBatch.from_arrays([pa.array(cid, pa.int64()), pa.array(off.astype(np.int32)), *columns], ["chunk_id", "off", *[x for _, _, out in sides for x in out]])

        out = [x for _, _, names in sides for x in names]
        cells = met.mapInArrow(run, "chunk_id long, off int, " + ", ".join(f"{a} {kinds[a]}" for a in out))
        return cells.select(*mapper.coords(self.spec, F.col("chunk_id"), F.col("off")), *out)

    def apply(self, name: str, expr: Column, *inputs: str) -> DataFrame:
        return self.materialize(*inputs).withColumn(name, expr)


def _place_finder() -> Callable[[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]:
    """Chunk id and offset of every set bit, as a function that carries no DataFrame to the executors."""

    def find(ids: np.ndarray, masks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = np.flatnonzero(chunk.unpacked(masks))
        width = masks.shape[1] * 64
        return ids[at // width], at % width

    return find
