"""Gradient descent on row chunks: full, single-sample and mini-batch; three forms of the update."""

from __future__ import annotations

import math
import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel, TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

LINKS: dict[str, Callable[[np.ndarray], np.ndarray]] = {
    "sigmoid": lambda z: 1 / (1 + np.exp(-np.clip(z, -700, 700))),
    "identity": lambda z: z,
}
#: Weights, which every task gets, take 256 MB at most.
FEATURES_MOST = 1 << 25
CHUNK = "chunk_id long, p_id int, r_id int, parts int, rows array<long>, row_at array<int>, cols array<int>, vals array<double>, y array<double>"


def training_chunks(cells: DataFrame, labels: DataFrame, rows_per_chunk: int = 64, partitions: int = 4) -> DataFrame:
    """Row chunks, numbered where they lie: id = partitions * count in the partition + partition, so numbers need no exchange.

    Gathering a row's cells and dealing rows to partitions are exchanges, once, before training.

    cells: row, col, v; labels: row, y. Ids are unique and tell partition and count back by mod and div.
    """
    sparse = cells.groupBy("row").agg(F.sort_array(F.collect_list(F.struct("col", F.col("v").cast("double").alias("v")))).alias("e"))
    rows = labels.join(sparse, "row", "left").select("row", F.col("y").cast("double").alias("y"), F.coalesce(F.transform("e", lambda x: x["col"].cast("int")), F.array().cast("array<int>")).alias("cols"), F.coalesce(F.transform("e", lambda x: x["v"]), F.array().cast("array<double>")).alias("vals"))
    dealt = rows.repartition(partitions, "row").sortWithinPartitions("row")

    def number(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, count = TaskContext.get().partitionId(), 0
        held: list[pa.RecordBatch] = []

        def emit(table: pa.Table, count: int) -> pa.RecordBatch:
            lengths = np.array([len(x) for x in table["cols"]], dtype=np.int64)
            flat = lambda c: np.concatenate([np.asarray(x.values) for x in table[c]]) if table.num_rows else np.zeros(0)
            one = lambda x, t: pa.array([x], pa.list_(t))
            return pa.RecordBatch.from_arrays(
                [pa.array([partitions * count + part], pa.int64()), pa.array([part], pa.int32()), pa.array([count], pa.int32()), pa.array([partitions], pa.int32()), one(table["row"].to_numpy(), pa.int64()),
                 one(np.repeat(np.arange(table.num_rows), lengths).astype(np.int32), pa.int32()), one(flat("cols").astype(np.int32), pa.int32()), one(flat("vals").astype(float), pa.float64()), one(table["y"].to_numpy(), pa.float64())],
                [x.split()[0] for x in CHUNK.split(", ")],
            )

        for batch in batches:
            held.append(batch)
            table = pa.Table.from_batches(held)
            while table.num_rows >= rows_per_chunk:
                yield emit(table.slice(0, rows_per_chunk).combine_chunks(), count)
                count, table = count + 1, table.slice(rows_per_chunk)
            held = table.combine_chunks().to_batches()
        if held and sum(b.num_rows for b in held):
            yield emit(pa.Table.from_batches(held), count)

    return dealt.mapInArrow(number, CHUNK)


def sampled(chunks: DataFrame, step: int, every: int, seed: int = 0) -> DataFrame:
    """Chunks of one step, one of every so many at random: from an id come its partition and its count there, by which
    that partition draws for itself, so nothing moves. The same seed and step draw the same chunks.

    In each run of `every` counts exactly one is drawn, so that the share is kept in every partition.
    """
    r, p = F.call_function("div", F.col("chunk_id"), F.col("parts").cast("long")), F.pmod(F.col("chunk_id"), F.col("parts"))
    run = F.call_function("div", r, F.lit(every).cast("long"))
    return chunks.where(F.pmod(r, F.lit(every)) == F.pmod(F.xxhash64(F.lit(seed), F.lit(step), p, run), F.lit(every)))


@dataclass
class Fit:
    weights: np.ndarray
    steps: int
    seconds: list[float] = field(default_factory=list)


def _gradient(chunks: DataFrame, x: np.ndarray, link: str) -> tuple[np.ndarray, int]:
    """Fused kernel: residuals of a chunk's rows and their product with the chunk, on its left; the vector's
    orientation is metadata alone. Each task sends one partial gradient.
    """
    sent = chunks.sparkSession.sparkContext.broadcast(x)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w, h = sent.value, LINKS[link]
        g, n = np.zeros(len(w)), 0
        for batch in batches:
            for k in range(batch.num_rows):
                at, cols, vals, y = (batch[c][k].values.to_numpy() for c in ("row_at", "cols", "vals", "y"))
                r = h(np.bincount(at, weights=vals * w[cols], minlength=len(y))) - y
                g += np.bincount(cols, weights=vals * r[at], minlength=len(w))
                n += len(y)
        if n:
            some = np.flatnonzero(g)
            yield pa.RecordBatch.from_arrays([pa.array(np.r_[some, -1], pa.int64()), pa.array(np.r_[g[some], float(n)], pa.float64())], ["j", "g"])

    got = chunks.mapInArrow(run, "j long, g double").groupBy("j").agg(F.sum("g").alias("g")).toArrow()
    j, g = got["j"].to_numpy(), got["g"].to_numpy()
    out = np.zeros(len(x))
    out[j[j >= 0]] = g[j >= 0]
    sent.unpersist()
    return out, int(g[j < 0].sum())


def _cells_of(chunks: DataFrame) -> DataFrame:
    flat = chunks.select(F.inline(F.arrays_zip(F.transform("row_at", lambda a: F.get("rows", a)).alias("row"), F.col("cols").alias("col"), F.col("vals").alias("v"))))
    return flat.toDF("row", "col", "v")


def _gradient_by_plans(chunks: DataFrame, x: np.ndarray, link: str, update: str) -> tuple[np.ndarray, int]:
    """The update as separate plans. transpose: M is transposed (all its cells move) and multiplied on its right;
    vtm: M stays and the residual vector is transposed, physically, and multiplied on its left.
    """
    spark = chunks.sparkSession
    m = _cells_of(chunks)
    w = spark.createDataFrame(pa.table({"j": pa.array(np.arange(len(x)), pa.int64()), "w": pa.array(x)}))
    labels = chunks.select(F.inline(F.arrays_zip(F.col("rows").alias("row"), F.col("y").alias("y")))).toDF("row", "y")
    z = m.join(F.broadcast(w), F.col("col") == F.col("j")).groupBy(F.col("row").alias("zr")).agg(F.sum(F.col("v") * F.col("w")).alias("z"))
    h = (lambda c: F.lit(1.0) / (F.lit(1.0) + F.exp(-c))) if link == "sigmoid" else (lambda c: c)
    r = labels.join(z, F.col("row") == F.col("zr"), "left").select(F.col("row").alias("i"), (h(F.coalesce("z", F.lit(0.0))) - F.col("y")).alias("r"))
    if update == "transpose":
        moved = m.select(F.col("col").alias("t_row"), F.col("row").alias("t_col"), "v").repartition("t_row", "t_col")
        g = moved.join(r, F.col("t_col") == F.col("i")).groupBy(F.col("t_row").alias("j")).agg(F.sum(F.col("v") * F.col("r")).alias("g"))
    else:
        turned = r.repartition("i")
        g = m.join(turned, F.col("row") == F.col("i")).groupBy(F.col("col").alias("j")).agg(F.sum(F.col("v") * F.col("r")).alias("g"))
    got = g.toArrow()
    out = np.zeros(len(x))
    out[got["j"].to_numpy()] = got["g"].to_numpy()
    return out, labels.count()


def fit(chunks: DataFrame, features: int, batch: str | int = "all", step: float = 0.6, tol: float = 1e-4, max_iter: int = 20, link: str = "sigmoid", update: str = "vtm_meta", normalize: str = "mean", combine: str = "gradient", step_rule: str = "fixed", seed: int = 0) -> Fit:
    """Weights by gradient steps until the change is below tol or max_iter steps are done.

    batch: all, or every how many chunks one is drawn each step (1 chunk of so many; rows_per_chunk 1 makes it
    single-sample). combine model: each partition descends by itself and the weights are averaged once.
    normalize: mean divides by the rows used, sum does not.
    """
    if features > FEATURES_MOST:
        raise ValueError(f"{features} features: weights are held by every task, so at most {FEATURES_MOST} are taken")
    x, squares = np.zeros(features), np.zeros(features)
    done = Fit(x, 0)
    if combine == "model":
        return _average(chunks, features, step, max_iter, link, normalize)
    for t in range(max_iter):
        began = time.time()
        used = chunks if batch == "all" else sampled(chunks, t, int(batch), seed)
        g, n = _gradient(used, x, link) if update == "vtm_meta" else _gradient_by_plans(used, x, link, update)
        if n:
            g = g / n if normalize == "mean" else g
            squares += g * g
            change = step * (g / (np.sqrt(squares) + 1e-8) if step_rule == "adagrad" else g)
            x = x - change
            if math.sqrt(float((change * change).sum())) < tol:
                done.steps = t + 1
                break
        done.steps = t + 1
        done.seconds.append(time.time() - began)
    done.weights = x
    return done


def _average(chunks: DataFrame, features: int, step: float, steps: int, link: str, normalize: str) -> Fit:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        h, x, rows = LINKS[link], np.zeros(features), 0
        held = [tuple(batch[c][k].values.to_numpy() for c in ("row_at", "cols", "vals", "y")) for batch in batches for k in range(batch.num_rows)]
        rows = sum(len(c[3]) for c in held)
        for _ in range(steps if held else 0):
            g = np.zeros(features)
            for at, cols, vals, y in held:
                r = h(np.bincount(at, weights=vals * x[cols], minlength=len(y))) - y
                g += np.bincount(cols, weights=vals * r[at], minlength=features)
            x -= step * (g / rows if normalize == "mean" else g)
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(features), pa.int64()), pa.array(x * rows), pa.array(np.full(features, float(rows)))], ["j", "g", "n"])

    out = np.zeros(features)
    got = chunks.mapInArrow(run, "j long, g double, n double").groupBy("j").agg((F.sum("g") / F.sum("n")).alias("g")).toArrow()
    out[got["j"].to_numpy()] = got["g"].to_numpy()
    return Fit(out, steps)


def predict(chunks: DataFrame, weights: np.ndarray) -> DataFrame:
    """row, y, score (z) of every row."""
    sent = chunks.sparkSession.sparkContext.broadcast(weights)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                rows, at, cols, vals, y = (batch[c][k].values.to_numpy() for c in ("rows", "row_at", "cols", "vals", "y"))
                z = np.bincount(at, weights=vals * sent.value[cols], minlength=len(y))
                yield pa.RecordBatch.from_arrays([pa.array(rows, pa.int64()), pa.array(y), pa.array(z)], ["row", "y", "score"])

    return chunks.mapInArrow(run, "row long, y double, score double")


def cached(chunks: DataFrame) -> DataFrame:
    kept = chunks.persist(StorageLevel.MEMORY_AND_DISK)
    kept.count()
    return kept
