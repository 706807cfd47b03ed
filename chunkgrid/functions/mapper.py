"""Coordinates to chunk ids and offsets and back, as Column arithmetic that stays inside generated code."""

from __future__ import annotations

import itertools

from pyspark.sql import Column
from pyspark.sql import functions as F

from chunkgrid.plans.spec import ArraySpec


def _whole(a: Column, b: int) -> Column:
    """Exact integer quotient of a value that isn't negative."""
    return F.call_function("div", a.cast("long"), F.lit(b).cast("long"))


def chunk_id(spec: ArraySpec, coords: dict[str, Column] | None = None) -> Column:
    """Sum of each dimension's chunk index times the numbers of chunks before it."""
    out, stride = F.lit(0).cast("long"), 1
    for d in spec.dims:
        pos = (coords or {}).get(d.name, F.col(d.name)).cast("long") - F.lit(d.start)
        out = out + _whole(pos, d.chunk_len) * F.lit(stride).cast("long")
        stride *= d.chunks
    return out


def offset(spec: ArraySpec, coords: dict[str, Column] | None = None) -> Column:
    """Place of a cell inside its chunk; the first dimension varies fastest here too."""
    out, stride = F.lit(0).cast("long"), 1
    for d in spec.dims:
        pos = (coords or {}).get(d.name, F.col(d.name)).cast("long") - F.lit(d.start)
        out = out + F.pmod(pos, F.lit(d.chunk_len).cast("long")) * F.lit(stride).cast("long")
        stride *= d.chunk_len
    return out.cast("int")


def coords(spec: ArraySpec, cid: Column, off: Column) -> list[Column]:
    """The inverse of chunk_id and offset."""
    out, chunk_stride, cell_stride = [], 1, 1
    for d in spec.dims:
        q = F.pmod(_whole(cid, chunk_stride), F.lit(d.chunks).cast("long"))
        r = F.pmod(_whole(off.cast("long"), cell_stride), F.lit(d.chunk_len).cast("long"))
        out.append((q * F.lit(d.chunk_len).cast("long") + r + F.lit(d.start)).alias(d.name))
        chunk_stride *= d.chunks
        cell_stride *= d.chunk_len
    return out


def chunks_in_box(spec: ArraySpec, lo: dict[str, int], hi: dict[str, int]) -> list[tuple[int, int]]:
    """Runs (first id, last id) of the chunks that a box touches: one run for each combination of the outer chunk indexes."""
    ranges = []
    for d in spec.dims:
        a = max(lo.get(d.name, d.start), d.start) - d.start
        b = min(hi.get(d.name, d.start + d.size - 1), d.start + d.size - 1) - d.start
        if b < a:
            return []
        ranges.append((a // d.chunk_len, b // d.chunk_len))
    strides = list(itertools.accumulate((d.chunks for d in spec.dims), lambda s, k: s * k, initial=1))
    runs = []
    for outer in itertools.product(*[range(a, b + 1) for a, b in reversed(ranges[1:])]):
        base = sum(q * strides[k + 1] for k, q in enumerate(reversed(outer)))
        runs.append((base + ranges[0][0], base + ranges[0][1]))
    merged: list[tuple[int, int]] = []
    for a, b in sorted(runs):
        if merged and merged[-1][1] + 1 == a:
            merged[-1] = (merged[-1][0], b)
        else:
            merged.append((a, b))
    return merged


def in_runs(column: Column, runs: list[tuple[int, int]], most: int = 1000) -> Column:
    """A predicate that parquet can prune by; beyond most runs only their outer bounds are said.

    Halves are joined to halves: a chain of hundreds of ORs is too deep for the stack of the thread that plans it.
    """
    if not runs:
        return F.lit(False)
    if len(runs) > most:
        return column.between(runs[0][0], runs[-1][1])
    tests = [column.between(a, b) if a != b else column == a for a, b in runs]
    while len(tests) > 1:
        tests = [tests[k] | tests[k + 1] if k + 1 < len(tests) else tests[k] for k in range(0, len(tests), 2)]
    return tests[0]


def in_box(lo: dict[str, int], hi: dict[str, int]) -> Column:
    out = F.lit(True)
    for name in lo:
        out = out & F.col(name).between(lo[name], hi[name])
    return out
