"""Cells to chunks and back: fold duplicates, deal by chunk, encode; readers and sinks around that."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from chunkgrid.functions import chunk, mapper
from chunkgrid.plans.spec import ArraySpec

FOLDS = {"sum": F.sum, "avg": F.avg, "min": F.min, "max": F.max, "first": F.min}
CHUNKS = "chunk_id long, mode int, n_cells int, n_valid int, words array<long>, upper array<long>, milestones array<int>, offsets array<int>"
_KINDS = {"long": (np.int64, pa.int64()), "double": (np.float64, pa.float64()), "int": (np.int32, pa.int32())}


def fold_cells(cells: DataFrame, spec: ArraySpec, fold: str = "sum") -> DataFrame:
    """One row a cell: repeated coordinates are folded by a partial aggregate, before anything is packed."""
    attrs = [a for a, _ in spec.attrs]
    if fold == "error":
        told = cells.groupBy(*spec.names).agg(F.count("*").alias("_n"), *[F.min(a).alias(a) for a in attrs])
        return told.withColumn("_n", F.when(F.col("_n") > 1, F.raise_error(F.lit("a cell occurs twice"))).otherwise(F.col("_n"))).drop("_n")
    return cells.groupBy(*spec.names).agg(*[FOLDS[fold](a).alias(a) for a in attrs])


def valid_only(cells: DataFrame, spec: ArraySpec, policy: str = "mask", sentinel: float | None = None) -> DataFrame:
    """Rows whose value counts: by mask all but NULL; NaN and a sentinel are the encodings it is compared with."""
    for a, t in spec.attrs:
        keep = F.col(a).isNotNull()
        if t in ("double", "float"):
            keep = keep & ~F.isnan(a)
        if policy == "sentinel":
            keep = keep & (F.col(a) != F.lit(sentinel))
        if spec.zero_is_null:
            keep = keep & (F.col(a) != 0)
        cells = cells.where(keep)
    return cells


def addressed(cells: DataFrame, spec: ArraySpec) -> DataFrame:
    return cells.withColumn("chunk_id", mapper.chunk_id(spec)).withColumn("off", mapper.offset(spec))


def to_chunks(cells: DataFrame, spec: ArraySpec, attr: str | None, mode: str = "auto", partitions: int | None = None) -> DataFrame:
    """One row a chunk of an attribute, or of the mask alone (attr None). Empty chunks never come to be.

    One shuffle of narrow rows by chunk id; a chunk's rows then stream through the encoder, so a task
    holds one chunk and one batch at a time.
    """
    kind = dict(spec.attrs).get(attr, "long") if attr else None
    narrow = addressed(cells, spec).select("chunk_id", "off", *([F.col(attr).cast(kind).alias("value")] if attr else []))
    dealt = narrow.repartition(partitions, "chunk_id") if partitions else narrow.repartition("chunk_id")
    n, width = spec.cells_per_chunk, {"long": 8, "double": 8, "int": 4, None: 0}[kind]
    schema = CHUNKS + (f", payload array<{kind}>" if attr else "")
    fixed = None if mode == "auto" else chunk.MODES[mode]

    def pick(off: np.ndarray) -> int:
        if fixed is not None:
            return fixed
        words, nonzero = -(-n // 64), len(np.unique(off >> 6))
        blocks = -(-words // 64)
        if len(off) >= n * chunk.DENSE_FROM:
            return chunk.DENSE
        costs = (len(off) * width + words * 8 + blocks * 4, len(off) * width + blocks * 8 + nonzero * 8, len(off) * (width + 4))
        return 1 + int(np.argmin(costs))

    def emit(rows: list[tuple[int, np.ndarray, np.ndarray | None]]) -> pa.RecordBatch:
        made = [chunk.encode(off, values, n, pick(off)) for _, off, values in rows]
        ints = lambda key, t: pa.array([None if r[key] is None else r[key].view(np.int64) if t == pa.int64() else r[key] for r in made], pa.list_(t))
        columns = [
            pa.array([c for c, _, _ in rows], pa.int64()), pa.array([r["mode"] for r in made], pa.int32()), pa.array([n] * len(made), pa.int32()), pa.array([r["n_valid"] for r in made], pa.int32()),
            ints("words", pa.int64()), ints("upper", pa.int64()), ints("milestones", pa.int32()), ints("offsets", pa.int32()),
        ]
        names = [x.split()[0] for x in CHUNKS.split(", ")]
        if attr:
            columns.append(pa.array([r["payload"] for r in made], pa.list_(_KINDS[kind][1])))
            names.append("payload")
        return pa.RecordBatch.from_arrays(columns, names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        for batch in batches:
            held.append(tuple(batch[c].to_numpy() for c in batch.schema.names))
            ids = held[-1][0]
            if len(ids) and sum(len(h[0]) for h in held) >= 20_000 and ids[0] != ids[-1]:
                parts = [np.concatenate(x) for x in zip(*held, strict=True)]
                cut = int(np.searchsorted(parts[0], parts[0][-1]))
                yield emit(_groups([p[:cut] for p in parts]))
                held = [tuple(p[cut:] for p in parts)]
        if held and sum(len(h[0]) for h in held):
            yield emit(_groups([np.concatenate(x) for x in zip(*held, strict=True)]))

    return dealt.sortWithinPartitions("chunk_id", "off").mapInArrow(run, schema)


def _groups(parts: list[np.ndarray]) -> list[tuple[int, np.ndarray, np.ndarray | None]]:
    edges = np.r_[0, np.flatnonzero(np.diff(parts[0])) + 1, len(parts[0])]
    return [(int(parts[0][a]), parts[1][a:b], parts[2][a:b] if len(parts) > 2 else None) for a, b in zip(edges[:-1], edges[1:], strict=True) if b > a]


def chunk_rows(batch: pa.RecordBatch) -> Iterator[dict]:
    names = batch.schema.names
    for k in range(batch.num_rows):
        yield {c: (batch[c][k].values.to_numpy(zero_copy_only=False) if isinstance(batch[c][k], pa.ListScalar) and batch[c][k].is_valid else batch[c][k].as_py()) for c in names}


def to_cells(chunks: DataFrame, spec: ArraySpec, attr: str | None) -> DataFrame:
    """The valid cells of chunks, with their coordinates."""
    kind = dict(spec.attrs).get(attr, "long")
    has = attr is not None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in chunk_rows(batch):
                off, values = chunk.decode(row | ({} if has else {"payload": None}))
                columns = [pa.array(np.full(len(off), row["chunk_id"]), pa.int64()), pa.array(off.astype(np.int32), pa.int32())]
                yield pa.RecordBatch.from_arrays(columns + ([pa.array(values, _KINDS[kind][1])] if has else []), ["chunk_id", "off"] + ([attr] if has else []))

    flat = chunks.mapInArrow(run, "chunk_id long, off int" + (f", {attr} {kind}" if has else ""))
    return flat.select("chunk_id", "off", *mapper.coords(spec, F.col("chunk_id"), F.col("off")), *([attr] if has else []))


def with_overlap(cells: DataFrame, spec: ArraySpec) -> DataFrame:
    """Cells by every chunk that holds them: their own (halo 0) and those within the overlap of a side (halo 1).

    The copies are made once, at ingest; neighbourhood operators then need no exchange.
    """
    base = addressed(cells, spec)
    out = base.withColumn("home", F.col("chunk_id"))
    for d in spec.dims:
        if not d.overlap:
            out = out.withColumn(f"q_{d.name}", F.call_function("div", (F.col(d.name) - d.start).cast("long"), F.lit(d.chunk_len).cast("long")))
            continue
        pos = (F.col(d.name) - F.lit(d.start)).cast("long")
        first = F.greatest(F.lit(0).cast("long"), F.call_function("div", F.greatest(pos - d.overlap, F.lit(0)).cast("long"), F.lit(d.chunk_len).cast("long")))
        last = F.least(F.lit(d.chunks - 1).cast("long"), F.call_function("div", pos + d.overlap, F.lit(d.chunk_len).cast("long")))
        out = out.withColumn(f"q_{d.name}", F.explode(F.sequence(first, last)))
    cid, stride = F.lit(0).cast("long"), 1
    for d in spec.dims:
        cid, stride = cid + F.col(f"q_{d.name}") * F.lit(stride).cast("long"), stride * d.chunks
    return out.withColumn("chunk_id", cid).withColumn("halo", (F.col("chunk_id") != F.col("home")).cast("int")).drop("home", "off", *[f"q_{d.name}" for d in spec.dims])


def from_binary(spark: SparkSession, path: str, decode: Callable[[bytes], pa.Table], schema: str) -> DataFrame:
    """Cells from files of a gridded format, by the caller's decoder; each file is read where its task runs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for content in batch["content"].to_pylist():
                yield from decode(content).to_batches()

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(run, schema)


def save(cells: DataFrame, spec: ArraySpec, path: str, slab: str | None = None) -> None:
    """Addressed cells as Parquet sorted by chunk id, with the metadata beside them; slab: a dimension to partition by."""
    ordered = addressed(cells, spec).repartition("chunk_id").sortWithinPartitions("chunk_id", "off")
    writer = ordered.write.mode("overwrite")
    (writer.partitionBy(slab) if slab else writer).parquet(f"{path}/cells")
    ordered.sparkSession.createDataFrame([(spec.to_json(),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/spec")


def load(spark: SparkSession, path: str) -> tuple[DataFrame, ArraySpec]:
    return spark.read.parquet(f"{path}/cells"), ArraySpec.from_json(spark.read.text(f"{path}/spec").first()[0])


def mask_of(cells: DataFrame, spec: ArraySpec) -> DataFrame:
    """The native bitmap encoding: one BINARY of 4 KiB for 32,768 consecutive cell numbers."""
    number = mapper.chunk_id(spec) * F.lit(spec.cells_per_chunk).cast("long") + mapper.offset(spec) + 1
    return cells.select(number.alias("v")).groupBy(F.bitmap_bucket_number("v").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("v")).alias("bits"))


def nonzero_words(off: Column) -> Column:
    return F.count_distinct(F.call_function("div", off.cast("long"), F.lit(64).cast("long")))


def with_offsets(chunks: DataFrame) -> DataFrame:
    """Sparse chunks whose list of offsets is smaller than their mask get that instead."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch["n_cells"][0].as_py() if batch.num_rows else 1
            for part in (batch.slice(k, 64) for k in range(0, batch.num_rows, 64)):
                modes, valid = part["mode"].to_numpy(), part["n_valid"].to_numpy()
                small = (modes == chunk.SPARSE) & (valid * 4 < -(-n // 64) * 8)
                masks = chunk.mask_matrix(part, n)
                rows = masks[small]
                bits = chunk.unpacked(rows)
                at = np.flatnonzero(bits) % (rows.shape[1] * 64)
                lengths = np.where(small, valid, 0)
                keep = lambda name: part[name].is_valid().to_numpy(zero_copy_only=False) & ~small  # noqa: B023, E731
                cleared = {c: pa.array([x if k else None for x, k in zip(part[c].to_pylist(), keep(c), strict=True)], part[c].type) for c in ("words", "milestones")}
                begins = np.r_[0, np.cumsum(lengths)].astype(np.int32)
                offsets = pa.ListArray.from_arrays(pa.array(begins, pa.int32()), pa.array(at.astype(np.int32)), mask=pa.array(~small))
                old = part["offsets"]
                offsets = offsets if not old.is_valid().to_numpy(zero_copy_only=False).any() else pa.array([a if a is not None else b for a, b in zip(offsets.to_pylist(), old.to_pylist(), strict=True)], old.type)
                columns = {**{c: part[c] for c in part.schema.names}, **cleared, "mode": pa.array(np.where(small, chunk.OFFSET, modes), pa.int32()), "offsets": offsets}
                yield pa.RecordBatch.from_arrays([columns[c] for c in part.schema.names], part.schema.names)

    return chunks.mapInArrow(run, chunks.schema)


def rechunked(chunks: DataFrame, spec: ArraySpec, new: ArraySpec, attr: str, mode: str = "auto") -> DataFrame:
    """The same array in chunks of other lengths: one exchange of its cells."""
    return to_chunks(to_cells(chunks, spec, attr), new, attr, mode)


def stored_bytes(chunks: DataFrame, width: int = 8) -> DataFrame:
    """chunk_id and the bytes that each chunk holds: mask words, upper mask, milestones, offsets and payload."""
    size = lambda c, w: F.coalesce(F.when(F.col(c).isNotNull(), F.size(c)), F.lit(0)).cast("long") * w
    payload = size("payload", width) if "payload" in chunks.columns else F.lit(0).cast("long")
    return chunks.select("chunk_id", "n_valid", (size("words", 8) + size("upper", 8) + size("milestones", 4) + size("offsets", 4) + payload).alias("bytes"))
