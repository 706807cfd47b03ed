"""Graphs as bit-only adjacency chunks (rows are destinations), and PageRank in four forms."""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgrid.functions import chunk
from chunkgrid.plans.spec import ArraySpec, DimSpec
from chunkgrid.sources import ingest
from chunkgrid.sources.store import checkpointing

#: Vertices a side of a chunk, and entries of a block of ranks.
BLOCK = 512


def adjacency_spec(n: int, block: int = 128) -> ArraySpec:
    return ArraySpec((DimSpec("dst", 0, n, block), DimSpec("src", 0, n, block)), ()).validate()


def from_edges(edges: DataFrame, n: int, mode: str = "auto", block: int = 128) -> DataFrame:
    """Chunks of bits: no payload for an unweighted graph."""
    return ingest.to_chunks(edges.select("src", "dst"), adjacency_spec(n, block), None, mode)


def weighted(edges: DataFrame, n: int, mode: str = "auto") -> DataFrame:
    """The fallback with a payload, for edges with a weight w."""
    spec = adjacency_spec(n)
    return ingest.to_chunks(edges.select("src", "dst", "w"), ArraySpec(spec.dims, (("w", "double"),)), "w", mode)


def out_weight(edges: DataFrame) -> DataFrame:
    """src, w: the reciprocal of the out-degree."""
    return edges.groupBy("src").agg((F.lit(1.0) / F.count("*")).alias("w"))


def transition(edges: DataFrame) -> DataFrame:
    return edges.join(out_weight(edges), "src").select(F.col("dst").alias("row"), F.col("src").alias("col"), F.col("w").alias("v"))


def pagerank(edges: DataFrame, n: int, form: str = "bits", alpha: float = 0.85, iters: int = 20, tol: float | None = None, dangling: str = "drop", mode: str = "auto", log: list | None = None) -> DataFrame:
    """v, rank after iters rounds of p <- alpha * A'(w o p) + (1 - alpha) / n; tol ends it earlier.

    bits: the column constants are moved into the vector, so the matrix is bits and no product is made with
    it. weighted: the transition matrix as triples. join: contributions by joining links with ranks. triplet: an edge
    view with both ends' values, remade each round. Vectors are tables at any size: Spark sends one to every task
    only where it finds it small. dangling: drop, or uniform to spread it over all vertices.
    """
    if form != "bits":
        return _by_joins(edges, n, form, alpha, iters, tol, dangling, log)
    return _by_bits(adjacency(edges, n, mode=mode), out_weight(edges), n, alpha, iters, tol, dangling, log)


def adjacency(edges: DataFrame, n: int, block: int = BLOCK, mode: str = "auto") -> DataFrame:
    """Chunks of bits with their block indexes bd, bs; callers store them in buckets of bs."""
    k = adjacency_spec(n, block).dims[0].chunks
    chunks = ingest.to_chunks(edges.select("src", "dst"), adjacency_spec(n, block), None, mode)
    return chunks.select("mode", "words", "upper", "offsets", F.pmod("chunk_id", F.lit(k).cast("long")).alias("bd"), F.call_function("div", F.col("chunk_id"), F.lit(k).cast("long")).alias("bs"))


def pagerank_on(chunks: DataFrame, weights: DataFrame, n: int, alpha: float = 0.85, iters: int = 20, tol: float | None = None, dangling: str = "drop", log: list | None = None) -> DataFrame:
    """The form bits over chunks of adjacency() that are stored already."""
    return _by_bits(chunks, weights, n, alpha, iters, tol, dangling, log)


def _by_bits(chunks: DataFrame, weights: DataFrame, n: int, alpha: float, iters: int, tol: float | None, dangling: str, log: list | None, block: int = BLOCK) -> DataFrame:
    """Ranks as blocks of a table: each round the chunks meet the scaled vector's block of their sources.

    A task adds what its chunks give to a block of destinations before that leaves; the blocks' sums meet the
    old state in one exchange. No vector is on the driver. A round's plan is written out with every fifth, or with
    every one where its change, its time or the dangling rank is asked for.
    """
    spark = chunks.sparkSession
    checkpointing(spark)
    n_cells = block * block
    blocks = -(-n // block)
    dense = ingest.to_chunks(weights.select(F.col("src").alias("idx"), F.col("w").alias("v")), ArraySpec((DimSpec("idx", 0, n, block),), (("v", "double"),)), "v", "dense")
    zeros = F.array_repeat(F.lit(0.0), block)
    start = F.transform(F.sequence(F.lit(0), F.lit(block - 1)), lambda i: F.when(F.col("b") * block + i < n, F.lit(1 / n)).otherwise(F.lit(0.0)))
    every = spark.range(blocks).select(F.col("id").alias("b"))
    state = every.join(dense.select(F.col("chunk_id").alias("wb"), F.col("payload").alias("w")), F.col("b") == F.col("wb"), "left").select("b", F.coalesce("w", zeros).alias("w"), start.alias("p"), F.lit(0.0).alias("moved"))
    state, kept = state.checkpoint(), []

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for part in chunk.slices(batch, n_cells):
                at, off, _ = chunk.cells_of(part, n_cells)
                q = part["q"].flatten().to_numpy()
                found, which = np.unique(part["bd"].to_numpy(), return_inverse=True)
                got = np.bincount(which[at] * block + off % block, weights=q[at * block + off // block], minlength=len(found) * block).reshape(-1, block)
                for k, b in enumerate(found.tolist()):
                    if b in sums:
                        sums[b] += got[k]
                    else:
                        sums[b] = got[k]
            if len(sums) * block > 1 << 21:  # a task holds so many sums at most
                yield emit(sums)
                sums = {}
        if sums:
            yield emit(sums)

    def emit(sums: dict[int, np.ndarray]) -> pa.RecordBatch:
        flat = np.concatenate(list(sums.values()))
        lists = pa.ListArray.from_arrays(pa.array(np.arange(len(sums) + 1, dtype=np.int32) * block, pa.int32()), pa.array(flat))
        return pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int64()), lists], ["bd", "y"])

    def update(base: float):  # noqa: ANN202
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            # rows of a block come together, its state first
            now: list = [None, None, None, None]

            def done() -> pa.RecordBatch:
                b, w, p, y = now
                new = np.where(np.arange(b * block, (b + 1) * block) < n, alpha * y + base, 0.0)
                return pa.RecordBatch.from_arrays([pa.array([b], pa.int64()), pa.array([w]), pa.array([new]), pa.array([float(np.abs(new - p).sum())])], ["b", "w", "p", "moved"])

            for batch in batches:
                y = batch["y"].flatten().to_numpy().reshape(-1, block)
                w, p = (batch[c].flatten().to_numpy().reshape(-1, block) for c in ("w", "p"))
                of_state = 0
                for k, (b, first) in enumerate(zip(batch["b"].to_pylist(), batch["first"].to_pylist(), strict=True)):
                    if first:
                        if now[0] is not None:
                            yield done()
                        now = [b, w[of_state].copy(), p[of_state].copy(), np.zeros(block)]
                        of_state += 1
                    else:
                        now[3] += y[k - of_state]
            if now[0] is not None:
                yield done()

        return run

    none = F.lit(None).cast("array<double>")
    for step in range(1, iters + 1):
        began = time.time()
        base = (1 - alpha) / n
        if dangling == "uniform":
            lost = F.aggregate(F.zip_with("w", "p", lambda w, p: F.when(w == 0, p).otherwise(F.lit(0.0))), F.lit(0.0), lambda a, v: a + v)
            base += alpha * (state.agg(F.sum(lost)).first()[0] or 0.0) / n
        q = state.select(F.col("b").alias("qb"), F.zip_with("w", "p", lambda w, p: w * p).alias("q"))
        sums = chunks.join(q, F.col("bs") == F.col("qb")).select("mode", "words", "upper", "offsets", "bd", "q").mapInArrow(add, "bd long, y array<double>")
        rows = state.select("b", F.lit(True).alias("first"), "w", "p", none.alias("y")).unionByName(sums.select(F.col("bd").alias("b"), F.lit(False).alias("first"), none.alias("w"), none.alias("p"), "y"))
        state = rows.repartition("b").sortWithinPartitions("b", F.col("first").desc()).mapInArrow(update(base), "b long, w array<double>, p array<double>, moved double")
        if tol is not None or log is not None or dangling == "uniform" or step % 5 == 0 or step == iters:
            state = state.checkpoint()
            while kept:
                kept.pop().unpersist()
        else:  # read by the next round's sums and by its state
            state = state.persist(StorageLevel.MEMORY_AND_DISK)
            kept.append(state)
        if log is not None:
            log.append(time.time() - began)
        if tol is not None and state.agg(F.sum("moved")).first()[0] < tol:
            break
    return state.select("b", F.posexplode("p").alias("i", "rank")).select((F.col("b") * block + F.col("i")).alias("v"), "rank").where(F.col("v") < n)


def _by_joins(edges: DataFrame, n: int, form: str, alpha: float, iters: int, tol: float | None, dangling: str, log: list | None) -> DataFrame:
    """Ranks stay distributed; every fifth round is checkpointed to the shared folder, so lineage stays short."""
    spark = edges.sparkSession
    checkpointing(spark)
    links = (transition(edges) if form == "weighted" else edges.join(edges.groupBy(F.col("src").alias("s")).agg(F.count("*").alias("deg")), F.col("src") == F.col("s")).drop("s")).persist(StorageLevel.MEMORY_AND_DISK)
    links.count()
    ranks = spark.range(n).select(F.col("id").alias("v"), F.lit(1 / n).alias("rank"))
    everyone = spark.range(n).select(F.col("id").alias("v"))
    out_of = edges.select(F.col("src").alias("v")).distinct().persist()
    for step in range(1, iters + 1):
        began = time.time()
        if form == "weighted":
            got = links.withColumnRenamed("v", "w").join(ranks, F.col("col") == F.col("v")).groupBy(F.col("row").alias("to")).agg(F.sum(F.col("w") * F.col("rank")).alias("y"))
        elif form == "triplet":
            ends = links.join(ranks, F.col("src") == F.col("v")).withColumnRenamed("rank", "src_rank").drop("v").join(ranks, F.col("dst") == F.col("v")).withColumnRenamed("rank", "dst_rank").drop("v")
            got = ends.groupBy(F.col("dst").alias("to")).agg(F.sum(F.col("src_rank") / F.col("deg")).alias("y"))
        else:
            got = links.join(ranks, F.col("src") == F.col("v")).groupBy(F.col("dst").alias("to")).agg(F.sum(F.col("rank") / F.col("deg")).alias("y"))
        lost = F.lit(0.0)
        if dangling == "uniform":
            lost = F.lit(ranks.join(out_of, "v", "left_anti").agg(F.sum("rank")).first()[0] or 0.0)
        before = ranks
        ranks = everyone.join(got, F.col("v") == F.col("to"), "left").select("v", (F.coalesce("y", F.lit(0.0)) * alpha + (1 - alpha) / n + lost * alpha / n).alias("rank"))
        if step % 5 == 0 or tol is not None:
            ranks = ranks.checkpoint()
        if tol is not None:
            change = ranks.join(before.withColumnRenamed("rank", "old"), "v").agg(F.sum(F.abs(F.col("rank") - F.col("old")))).first()[0]
            if change < tol:
                break
        if log is not None:
            ranks = ranks.persist()
            ranks.count()
            log.append(time.time() - began)
    return ranks


def mode_sizes(edges: DataFrame, n: int) -> DataFrame:
    """mode, chunks, bytes of the adjacency as each chunk chooses."""
    chunks = from_edges(edges, n)
    size = F.coalesce(F.size("words"), F.lit(0)) * 8 + F.coalesce(F.size("upper"), F.lit(0)) * 8 + F.coalesce(F.size("offsets"), F.lit(0)) * 4
    return chunks.groupBy("mode").agg(F.count("*").alias("chunks"), F.sum("n_valid").cast("long").alias("edges"), F.sum(size).cast("long").alias("bytes"))
