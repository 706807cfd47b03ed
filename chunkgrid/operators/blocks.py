"""Matrices and vectors as chunks: products that are driven by the cells' bits, on either side, without dense blocks.

A matrix is chunks of cells with dimensions row and col, each with its chunk length; a vector is dense chunks of as many entries.
A product meets chunks by their contracted block index alone. Where both sides are stored in buckets of that
index nothing moves before the reduce.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chunkgrid.functions import bitmask, chunk
from chunkgrid.plans.array import ChunkedArray
from chunkgrid.plans.spec import ArraySpec, DimSpec
from chunkgrid.sources import ingest

_FIELDS = ["mode", "words", "upper", "offsets", "payload"]
#: Products that a task expands at once.
PRODUCTS = 1 << 20
#: Side of the square pieces of a Gram matrix that a task sums whole: 32 MB of sums.
TILE = 2048


def matrix_spec(rows: int, cols: int, size: int | tuple[int, int] = 128, kind: str = "long") -> ArraySpec:
    """Rows 0 .. rows - 1 and columns 0 .. cols - 1; rows vary fastest inside a chunk and between chunks."""
    high, wide = size if isinstance(size, tuple) else (size, size)
    return ArraySpec((DimSpec("row", 0, rows, high), DimSpec("col", 0, cols, wide)), (("v", kind),), zero_is_null=True).validate()


def _div(a: str | Column, b: int) -> Column:
    return F.call_function("div", F.col(a) if isinstance(a, str) else a, F.lit(b).cast("long"))


def vector_blocks(x: DataFrame, n: int, size: int) -> DataFrame:
    """b and x_ columns: the chunks of a vector given as (idx, v), dense where it is, else by mask or offsets."""
    kind = "long" if x.schema["v"].dataType.simpleString() == "bigint" else "double"
    spec = ArraySpec((DimSpec("idx", 0, n, size),), (("v", kind),))
    return ingest.to_chunks(x, spec, "v").select(F.col("chunk_id").alias("b"), *[F.col(c).alias(f"x_{c}") for c in _FIELDS])


def _looked_up(part: pa.RecordBatch, size: int, at: np.ndarray, inner: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Which of the places (row of part, place in its vector piece) have an entry, and those entries."""
    if (part["x_mode"].to_numpy() == chunk.DENSE).all():
        hit = chunk.unpacked(chunk.mask_matrix(part, size, "x_")).reshape(part.num_rows, -1)[at, inner]
        return hit, part["x_payload"].flatten().to_numpy().reshape(part.num_rows, -1)[at[hit], inner[hit]]
    x_at, x_off, x = chunk.cells_of(part, size, "x_")
    held, wanted = x_at * size + x_off, at * size + inner
    found = np.minimum(np.searchsorted(held, wanted), max(len(held) - 1, 0))
    hit = held[found] == wanted if len(held) else np.zeros(len(wanted), dtype=bool)
    return hit, x[found[hit]] if len(held) else x


def _summed(key: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sums by key, whole numbers exactly."""
    order = np.argsort(key, kind="stable")
    key, values = key[order], values[order]
    first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]]) if len(key) else np.zeros(0, np.int64)
    return key[first], np.add.reduceat(values, first) if len(first) else values


@dataclass(frozen=True)
class Matrix:
    """chunks: chunk_id, mode, words, upper, offsets, payload. br, bc: the block indexes, as columns.

    by_row, by_col: the same chunks stored in buckets of br or bc, for products that contract it.
    """

    spec: ArraySpec
    chunks: DataFrame
    by_row: DataFrame | None = None
    by_col: DataFrame | None = None

    @staticmethod
    def of(cells: DataFrame, rows: int, cols: int, size: int | tuple[int, int] = 128, mode: str = "auto") -> Matrix:
        kind = "long" if cells.schema["v"].dataType.simpleString() == "bigint" else "double"
        spec = matrix_spec(rows, cols, size, kind)
        return Matrix(spec, located(ingest.to_chunks(ingest.valid_only(cells.select("row", "col", "v"), spec), spec, "v", mode), spec))

    @property
    def lengths(self) -> tuple[int, int]:
        return self.spec.dims[0].chunk_len, self.spec.dims[1].chunk_len

    @property
    def kind(self) -> str:
        return self.spec.attrs[0][1]

    def cells(self) -> DataFrame:
        return ingest.to_cells(self.chunks.select("chunk_id", "mode", "n_cells", "n_valid", "words", "upper", "milestones", "offsets", "payload"), self.spec, "v").select("row", "col", "v")

    def times(self, x: DataFrame) -> DataFrame:
        """M x as (idx, v); x: (idx, v). Chunks meet the vector's piece of their columns."""
        return self._vector(self.by_col if self.by_col is not None else self.chunks, vector_blocks(x, self.spec.dims[1].size, self.lengths[1]), "bc")

    def under(self, x: DataFrame) -> DataFrame:
        """x' M as (idx, v): the same chunks, never transposed, meet the vector's piece of their rows."""
        return self._vector(self.by_row if self.by_row is not None else self.chunks, vector_blocks(x, self.spec.dims[0].size, self.lengths[0]), "br")

    def _vector(self, chunks: DataFrame, pieces: DataFrame, along: str) -> DataFrame:
        n, (high, wide), kind = self.spec.cells_per_chunk, self.lengths, self.kind
        met = chunks.select("br", "bc", *_FIELDS).join(pieces, F.col(along) == F.col("b"))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for part in chunk.slices(batch, n, ("", "x_")):
                    at, off, values = chunk.cells_of(part, n)
                    r, c = off % high, off // high
                    hit, x = _looked_up(part, wide, at, c) if along == "bc" else _looked_up(part, high, at, r)
                    at, r, c, values = at[hit], r[hit], c[hit], values[hit]
                    outer = part["br"].to_numpy()[at] * high + r if along == "bc" else part["bc"].to_numpy()[at] * wide + c
                    key, sums = _summed(outer, values * x)
                    yield pa.RecordBatch.from_arrays([pa.array(key, pa.int64()), pa.array(sums, pa.int64() if kind == "long" else pa.float64())], ["idx", "v"])

        return met.mapInArrow(run, f"idx long, v {kind}").groupBy("idx").agg(F.sum("v").alias("v"))

    def transposed(self) -> Matrix:
        """Each chunk by itself is turned and renumbered; nothing moves between tasks."""
        n, (high, wide) = self.spec.cells_per_chunk, self.lengths
        rows, cols = self.spec.dims
        spec = replace(self.spec, dims=(replace(cols, name="row"), replace(rows, name="col")))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for part in chunk.slices(batch, n):
                    at, off, values = chunk.cells_of(part, n)
                    turned = off % high * wide + off // high
                    order = np.lexsort((turned, at))
                    at, turned, values = at[order], turned[order], values[order]
                    edges = np.searchsorted(at, np.arange(part.num_rows + 1))
                    modes = part["mode"].to_pylist()
                    made = [chunk.encode(turned[a:b], values[a:b], n, m) for a, b, m in zip(edges[:-1], edges[1:], modes, strict=True)]
                    longs = lambda key: pa.array([None if r[key] is None else r[key].view(np.int64) for r in made], pa.list_(pa.int64()))  # noqa: B023, E731
                    ints = lambda key: pa.array([None if r[key] is None else r[key].astype(np.int32) for r in made], pa.list_(pa.int32()))  # noqa: B023, E731
                    columns = {
                        "words": longs("words"), "upper": longs("upper"), "milestones": ints("milestones"), "offsets": ints("offsets"),
                        "payload": pa.array([r["payload"] for r in made], part.schema.field("payload").type), "br": part["bc"], "bc": part["br"],
                        "chunk_id": pa.array(part["bc"].to_numpy() + part["br"].to_numpy() * spec.dims[0].chunks, pa.int64()),
                    }
                    yield pa.RecordBatch.from_arrays([columns.get(c, part[c]) for c in part.schema.names], part.schema.names)

        turn = lambda f: None if f is None else f.mapInArrow(run, f.schema)
        return Matrix(spec, turn(self.chunks), turn(self.by_col), turn(self.by_row))

    def matmul(self, other: Matrix, local: bool = True) -> DataFrame:
        """row, col, v of the product, without zeros. local: from tables that are stored by the contracted block, else both sides are shuffled."""
        left = self.by_col if local and self.by_col is not None else self.chunks
        right = other.by_row if local and other.by_row is not None else other.chunks
        if self.lengths[1] != other.lengths[0] or self.spec.dims[1].size != other.spec.dims[0].size:
            raise ValueError("the contracted dimensions do not conform")
        return _products(left, right, self.spec, "long" if self.kind == other.kind == "long" else "double", other.spec)

    def gram(self, local: bool = True) -> DataFrame:
        """M' M: chunks of one row block meet, each pair of column blocks once; the mirrored half is written along.

        local: a result of at least as many pieces as there are shuffle partitions is summed piece by piece, so that
        chunks move and not products; a smaller one from chunks that are stored by row block.
        """
        held = self.by_row if local and self.by_row is not None else self.chunks
        tiles = -(-self.spec.dims[1].chunks // max(1, TILE // self.lengths[1]))
        if local and self.lengths[1] <= TILE and tiles * (tiles + 1) // 2 >= int(held.sparkSession.conf.get("spark.sql.shuffle.partitions")):
            return _gram_tiles(held, self.spec, self.kind)
        return _products(held, held, self.spec, self.kind, gram=True)


def located(chunks: DataFrame, spec: ArraySpec) -> DataFrame:
    """Chunks with their block indexes."""
    k = spec.dims[0].chunks
    return chunks.withColumn("br", F.pmod(F.col("chunk_id"), F.lit(k).cast("long"))).withColumn("bc", _div("chunk_id", k))


def _products(left: DataFrame, right: DataFrame, spec: ArraySpec, kind: str, other: ArraySpec | None = None, gram: bool = False) -> DataFrame:
    """Pairs of chunks that meet in the contracted block; only where both have a bit a product is made, and sums leave a batch once."""
    n, m = spec.cells_per_chunk, (other or spec).cells_per_chunk
    (high, wide), (o_high, o_wide) = ([d.chunk_len for d in x.dims] for x in (spec, other or spec))
    key = "br" if gram else "bc"
    # where rows of the result and columns of it begin
    out_high, out_wide = (wide, wide) if gram else (high, o_wide)
    one = left.select("br", "bc", *_FIELDS)
    two = right.select(F.col("br").alias("o_br"), F.col("bc").alias("o_bc"), *[F.col(c).alias(f"o_{c}") for c in _FIELDS])
    met = one.join(two, (F.col(key) == F.col("o_br")) & (F.col("bc") <= F.col("o_bc") if gram else F.lit(True)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in chunk.slices(batch, n + m, ("", "o_")):
                of_row, of_col = part["bc" if gram else "br"].to_numpy() * out_high, part["o_bc"].to_numpy() * out_wide
                apart = part["bc"].to_numpy() != part["o_bc"].to_numpy()
                if (part["mode"].to_numpy() == chunk.DENSE).all() and (part["o_mode"].to_numpy() == chunk.DENSE).all():
                    yield from _dense(part, (high, wide), (o_high, o_wide), of_row, of_col, kind, gram, apart)
                    continue
                at, off, v = chunk.cells_of(part, n)
                o_at, o_off, w = chunk.cells_of(part, m, "o_")
                # rows vary fastest: a cell's place is row + column * height
                inner, row = (off % high, off // high) if gram else (off // high, off % high)
                o_inner, col = o_off % o_high, o_off // o_high
                mine, theirs = at * o_high + inner, o_at * o_high + o_inner
                order = np.argsort(theirs, kind="stable")
                theirs, col, w = theirs[order], col[order], w[order]
                first, last = np.searchsorted(theirs, mine, "left"), np.searchsorted(theirs, mine, "right")
                count = last - first
                begin = np.r_[0, np.cumsum(count)]
                start = 0
                while start < len(mine):  # a bounded number of products at once
                    stop = max(start + 1, int(np.searchsorted(begin, begin[start] + PRODUCTS, "right")) - 1)
                    c, k = count[start:stop], np.arange(start, stop)
                    k = np.repeat(k, c)
                    if len(k):
                        o = np.repeat(first[start:stop], c) + np.arange(len(k)) - np.repeat(begin[start:stop] - begin[start], c)
                        i, j = of_row[at[k]] + row[k], of_col[at[k]] + col[o]
                        yield from _partial(i, j, v[k] * w[o], kind, gram, apart[at[k]])
                    start = stop

    return met.mapInArrow(run, f"row long, col long, v {kind}").groupBy("row", "col").agg(F.sum("v").alias("v")).where("v <> 0")


def _gram_tiles(held: DataFrame, spec: ArraySpec, kind: str) -> DataFrame:
    """M' M by square pieces: the chunks of two stretches of columns meet in one task, which adds up all their row blocks.

    Only pairs of stretches that share a row block are formed. A sum is made once and never leaves as a partial one;
    a task holds one piece and the cells of one row block of its two stretches.
    """
    n, (high, wide) = spec.cells_per_chunk, (d.chunk_len for d in spec.dims)
    blocks = max(1, TILE // wide)
    side = blocks * wide
    one = held.select("br", "bc", *_FIELDS).withColumn("t", _div("bc", blocks))
    seen = one.select("br", "t").distinct()
    pairs = seen.select("br", F.col("t").alias("g")).join(seen.select(F.col("br").alias("o_br"), F.col("t").alias("h")), (F.col("br") == F.col("o_br")) & (F.col("g") <= F.col("h"))).select("g", "h").distinct()
    lefts = one.join(pairs, F.col("t") == F.col("g")).withColumn("right", F.lit(0))
    rights = one.join(pairs.where("g < h"), F.col("t") == F.col("h")).withColumn("right", F.lit(1))
    count = 4 * int(held.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = lefts.unionByName(rights).drop("t").repartition(count, "g", "h").sortWithinPartitions("g", "h", "br", "right")
    number, products = np.int64 if kind == "long" else np.float64, PRODUCTS

    def multiply(tile: np.ndarray, a: tuple[np.ndarray, ...], b: tuple[np.ndarray, ...]) -> None:
        (r, i, v), (q, j, w) = a, b
        per_row = np.bincount(q, minlength=high)
        count = per_row[r]
        total = int(count.sum())
        bound = float(np.abs(v).max(initial=0)) * float(np.abs(w).max(initial=0)) * high
        if total * 400 > high * side * side and (bound < 1 << 53 if kind == "long" else np.isfinite(bound)):
            left, right = np.zeros((high, side)), np.zeros((high, side))
            left[r, i], right[q, j] = v, w
            whole = left.T @ right
            tile += (np.rint(whole) if kind == "long" else whole).astype(number).ravel()
            return
        order = np.argsort(q, kind="stable")
        j, w = j[order], w[order]
        first, begin = np.r_[0, np.cumsum(per_row)][r], np.r_[0, np.cumsum(count)]
        start = 0
        while start < len(r):  # a bounded number of products at once
            stop = max(start + 1, int(np.searchsorted(begin, begin[start] + products, "right")) - 1)
            c = count[start:stop]
            k = np.repeat(np.arange(start, stop), c)
            o = np.repeat(first[start:stop] - (begin[start:stop] - begin[start]), c) + np.arange(len(k))
            np.add.at(tile, i[k] * side + j[o], v[k] * w[o])
            start = stop

    def emit(tile: np.ndarray, g: int, h: int) -> Iterator[pa.RecordBatch]:
        found = np.flatnonzero(tile)
        for k in range(0, len(found), products // 2):
            at = found[k : k + products // 2]
            i, j, v = pa.array(at // side + g * side), pa.array(at % side + h * side), pa.array(tile[at])
            yield pa.RecordBatch.from_arrays([i, j, v], ["row", "col", "v"])
            if g < h:
                yield pa.RecordBatch.from_arrays([j, i, v], ["row", "col", "v"])

    def cells(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[tuple[int, ...], tuple[np.ndarray, ...]]]:
        """(g, h, row block, right) and the row, column and value of cells that stand together; one key may come in several parts."""
        for batch in batches:
            for part in chunk.slices(batch, n):
                keys = np.stack([part[c].to_numpy().astype(np.int64) for c in ("g", "h", "br", "right")], axis=1)
                base = np.where(keys[:, 3] == 1, keys[:, 1], keys[:, 0]) * blocks
                at, off, v = chunk.cells_of(part, n)
                r, i = off % high, off // high + (part["bc"].to_numpy() - base)[at] * wide
                edges = np.r_[0, np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1, len(keys)]
                cuts = np.searchsorted(at, edges)
                for e, a, b in zip(edges[:-1].tolist(), cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                    yield tuple(keys[e].tolist()), (r[a:b], i[a:b], v[a:b])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tile: np.ndarray | None = None
        now: tuple[int, ...] | None = None
        sides: tuple[list, list] = ([], [])

        def close() -> None:
            """The row block is whole: its products are added."""
            a, b = ([np.concatenate(x) for x in zip(*s, strict=True)] if s else None for s in sides)
            if now[0] == now[1]:
                multiply(tile, a, a)
            elif a and b:
                multiply(tile, a, b)
            for s in sides:
                s.clear()

        for key, held_cells in cells(batches):
            if now is None or key[:3] != now:
                if now is not None:
                    close()
                if now is None or key[:2] != now[:2]:
                    if now is not None:
                        yield from emit(tile, *now[:2])
                    tile = np.zeros(side * side, dtype=number)
                now = key[:3]
            sides[key[3]].append(held_cells)
        if now is not None:
            close()
            yield from emit(tile, *now[:2])

    return dealt.mapInArrow(run, f"row long, col long, v {kind}")


def _dense(part: pa.RecordBatch, shape: tuple[int, int], o_shape: tuple[int, int], of_row: np.ndarray, of_col: np.ndarray, kind: str, gram: bool, apart: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Chunks that are dense on both sides are multiplied whole; results of one place are added before they leave."""
    left, right = (part[c].flatten().to_numpy().reshape(part.num_rows, s[1], s[0]) for c, s in (("payload", shape), ("o_payload", o_shape)))
    # doubles hold whole sums exactly, and multiply faster, as long as these stay below 2 ** 53
    small = kind == "double" or float(np.abs(left).max(initial=0)) * float(np.abs(right).max(initial=0)) * o_shape[0] * part.num_rows < 1 << 53
    left, right = (x.astype(float) if small else x for x in (left, right))
    sums: dict[tuple[int, int, bool], np.ndarray] = {}
    for k in range(part.num_rows):
        place = (int(of_row[k]), int(of_col[k]), bool(apart[k]))
        # a chunk lies as columns of rows: its array is the matrix turned
        one = (left[k] if gram else left[k].T) @ right[k].T
        sums[place] = sums[place] + one if place in sums else one
    for (row, col, far), s in sums.items():
        i, j = np.nonzero(s)
        v = s[i, j] if kind == "double" or not small else np.rint(s[i, j]).astype(np.int64)
        if len(v):
            yield from _partial(i + row, j + col, v, kind, gram, np.full(len(v), far))


def _partial(i: np.ndarray, j: np.ndarray, v: np.ndarray, kind: str, gram: bool, apart: np.ndarray) -> Iterator[pa.RecordBatch]:
    order = np.lexsort((j, i))
    i, j, v, apart = i[order], j[order], v[order], apart[order]
    first = np.flatnonzero(np.r_[True, (i[1:] != i[:-1]) | (j[1:] != j[:-1])])
    i, j, v, apart = i[first], j[first], np.add.reduceat(v, first), apart[first]
    if gram:  # pairs of different column blocks stand for their mirror images too
        i, j, v = np.r_[i, j[apart]], np.r_[j, i[apart]], np.r_[v, v[apart]]
    yield pa.RecordBatch.from_arrays([pa.array(i, pa.int64()), pa.array(j, pa.int64()), pa.array(v, pa.int64() if kind == "long" else pa.float64())], ["row", "col", "v"])



def elementwise(a: Matrix, b: Matrix, op: str) -> DataFrame:
    """add and sub: cells valid in either side, by OR of the masks; product: those valid in both, by AND. Zeros go."""
    one, two = (ChunkedArray.stored({"v": m.chunks}, m.spec) for m in (a, b))
    if op == "product":
        return one.join(two, "and").select("row", "col", (F.col("v") * F.col("v_r")).alias("v")).where("v <> 0")
    zero = F.lit(0)
    sum_ = F.coalesce("v", zero) + F.coalesce("v_r", zero) * (1 if op == "add" else -1)
    return one.join(two, "or").select("row", "col", sum_.alias("v")).where("v <> 0")


def both_valid(a: Matrix, b: Matrix) -> DataFrame:
    """candidates: cells of a; performed: products that the AND of the masks leaves of them. No payload is read."""
    one, two = (ChunkedArray.stored({"v": m.chunks}, m.spec).mask() for m in (a, b))
    other = two.select(F.col("chunk_id").alias("o_id"), F.col("words").alias("o_words"))
    met = one.join(other, F.col("chunk_id") == F.col("o_id"), "left")
    shared = F.when(F.col("o_words").isNull(), F.lit(0)).otherwise(bitmask.popcount_words(bitmask.and_("words", "o_words")))
    return met.agg(F.sum("n_valid").alias("candidates"), F.sum(shared).cast("long").alias("performed"))
