"""Vector search in blocks: exact top-k by segment statistics, and a forest of random-projection trees.

Both deal vectors into packed blocks of bounded size. Query blocks meet candidate blocks by block number;
a pair of blocks gives at most k rows a query, and the best k of these are the answer. A lost task is
recomputed from its two blocks.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common

QUERY_BLOCK = 2048
CANDIDATE_BLOCK = 8192
BLOCK = "block long, n int, width int, ids binary, rows binary"


def usable(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """vec_id and vector (double), without null ids, null or empty vectors and null or non-finite components."""
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("vector"))
    wrong = F.exists("vector", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return rows.where("vec_id is not null and size(vector) > 0").where(~wrong)


def packed(vectors: DataFrame, rows_a_block: int, width: int, numbered: bool = False) -> DataFrame:
    """Rows to blocks of at most rows_a_block rows of doubles, padded with zeros to width components.

    numbered: the block number is the partition's, and each partition is one block (repartition first).
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        number, ids, rows, held = TaskContext.get().partitionId(), [], [], 0
        for batch in batches:
            column = batch["vector"]
            lengths = np.diff(np.asarray(column.offsets))
            flat = np.asarray(column.flatten(), dtype="<f8")
            if batch.num_rows and (lengths == width).all():
                matrix = flat.reshape(-1, width)
            else:
                matrix = np.zeros((batch.num_rows, width))
                matrix[np.repeat(np.arange(batch.num_rows), lengths), np.concatenate([np.arange(n) for n in lengths] or [np.zeros(0, int)])] = flat
            ids.append(np.asarray(batch["vec_id"], dtype="<i8"))
            rows.append(matrix)
            held += batch.num_rows
            while held >= rows_a_block and not numbered:
                all_ids, all_rows = np.concatenate(ids), np.concatenate(rows)
                yield _block(number, all_ids[:rows_a_block], all_rows[:rows_a_block])
                ids, rows, held = [all_ids[rows_a_block:]], [all_rows[rows_a_block:]], held - rows_a_block
        if held:
            yield _block(number, np.concatenate(ids), np.concatenate(rows))

    return vectors.select("vec_id", "vector").mapInArrow(run, BLOCK)


def _block(number: int, ids: np.ndarray, rows: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(
        [pa.array([number], pa.int64()), pa.array([len(ids)], pa.int32()), pa.array([rows.shape[1]], pa.int32()), pa.array([ids.tobytes()], pa.binary()), pa.array([np.ascontiguousarray(rows).tobytes()], pa.binary())],
        ["block", "n", "width", "ids", "rows"],
    )


def _unpacked(n: int, width: int, ids: bytes, rows: bytes) -> tuple[np.ndarray, np.ndarray]:
    return np.frombuffer(ids, dtype="<i8"), np.frombuffer(rows, dtype="<f8").reshape(n, width)


def _meet(queries: DataFrame, candidates: DataFrame, blocks: int, match: Callable, schema: str) -> DataFrame:
    """match(query block, candidate block) for each pair of blocks, joined on the query block's number.

    Candidate blocks are dealt out in groups, and each query block is sent to every group, so that few
    query blocks still keep all tasks busy. A group's number comes from its blocks' content: a lost task
    finds the same pairs again.
    """
    tasks = common.shuffle_partitions(queries.sparkSession)
    groups = max(1, -(-tasks // blocks))
    numbers = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))
    sent = candidates.select(
        numbers(blocks).alias("block"), F.pmod(F.xxhash64("ids"), F.lit(groups)).alias("part"), *[F.col(c).alias(f"c_{c}") for c in ("n", "width", "ids", "rows")],
    )
    asked = queries.withColumn("part", numbers(groups))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                yield match({c: batch[c][k].as_py() for c in batch.schema.names})

    count = min(blocks * groups, 4 * tasks)
    return sent.repartition(count, "block", "part").join(asked.repartition(count, "block", "part"), ["block", "part"]).mapInArrow(run, schema)


def _best(found: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _query_blocks(queries: DataFrame, width: int) -> tuple[DataFrame, int]:
    """Queries by their id, once each, in numbered blocks of about QUERY_BLOCK rows; of a repeated id the least vector asks."""
    single = queries.groupBy("vec_id").agg(F.min("vector").alias("vector"))
    blocks = max(1, math.ceil(single.count() / QUERY_BLOCK))
    return packed(single.repartition(blocks, "vec_id") if blocks > 1 else single.coalesce(1), 0, width, numbered=True), blocks


# ---- exact ----------------------------------------------------------------------------------------


def _levels(width: int) -> list[int]:
    """Numbers of segments, coarse to fine."""
    return [s for s in (1, 4, 16) if s <= width]


def segment_statistics(rows: np.ndarray, segments: int) -> np.ndarray:
    """Means and deviations of the segments, scaled by the root of their length.

    For two vectors the dot product of these is at least their inner product: in each segment that is
    length * (product of means) + (inner product of the rests), and by Cauchy-Schwarz the rests give at
    most length * (product of deviations). As |q - x|^2 = |q|^2 + |x|^2 - 2qx, this is the lower bound on
    the distance, said of the product.
    """
    n, width = rows.shape
    length = -(-width // segments)
    padded = np.zeros((n, segments * length))
    padded[:, :width] = rows
    cut = padded.reshape(n, segments, length)
    return np.concatenate([cut.mean(axis=2), cut.std(axis=2)], axis=1) * math.sqrt(length)


def _exact_match(k: int, only_other: bool = True) -> Callable:
    def match(row: dict) -> pa.RecordBatch:
        q_ids, q = _unpacked(row["n"], row["width"], row["ids"], row["rows"])
        c_ids, c = _unpacked(row["c_n"], row["c_width"], row["c_ids"], row["c_rows"])
        levels = [(segment_statistics(q, s), segment_statistics(c, s)) for s in _levels(q.shape[1])]
        scale = np.abs(q).max(initial=0) * np.abs(c).max(initial=0) * q.shape[1]
        fits = scale < 2**53  # then doubles hold every product and sum exactly
        if scale >= 2**62:
            raise OverflowError("an inner product of these vectors may not fit 64 bits")
        exact_c = c if fits else c.astype(np.int64)
        slack = 1e-9 * max(scale, 1.0)
        out_q, out_v, out_s = [], [], []
        fine_q, fine_c = levels[-1]
        for a in range(len(q_ids)):
            query = q[a] if fits else q[a].astype(np.int64)
            mine = c_ids != q_ids[a]
            # a first threshold: the true scores of those with the highest fine bounds in a slice
            seed = np.flatnonzero(mine[:1024])
            if len(seed) > 4 * k:
                seed = seed[np.argpartition(-(fine_c[seed] @ fine_q[a]), 4 * k)[: 4 * k]]
            tried = exact_c[seed] @ query
            least = np.sort(tried)[-k] if len(tried) >= k else -np.inf
            left = np.flatnonzero(mine)
            for s_q, s_c in levels:
                left = left[(s_c if len(left) == len(c_ids) else s_c[left]) @ s_q[a] >= least - slack]
            scores = exact_c[left] @ query
            if len(left) > k:
                least = np.partition(scores, len(scores) - k)[len(scores) - k]
                some = scores >= least
                left, scores = left[some], scores[some]
            order = np.lexsort((c_ids[left], -scores))[:k]
            out_q.append(np.full(len(order), q_ids[a]))
            out_v.append(c_ids[left[order]])
            out_s.append(scores[order].astype(np.int64))
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(x), pa.int64()) for x in (out_q, out_v, out_s)], ["query_id", "vec_id", "score"])

    return match


def exact_top_k(vectors: DataFrame, is_query: F.Column, k: int = 5, scale: int = 256, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score: each query's k largest inner products of floor(scale * x), ties to smaller ids.

    is_query is a condition on vec_id. A row with the query's own id is never its candidate; a repeated
    query id is asked once; fewer candidates than k give fewer rows; no usable vectors give none.
    """
    good = usable(vectors, id_col, vector_col)
    whole = good.select("vec_id", F.transform("vector", lambda x: F.floor(x * F.lit(float(scale))).cast("double")).alias("vector"))
    width = whole.agg(F.max(F.size("vector"))).first()[0] or 1
    queries, blocks = _query_blocks(whole.where(is_query), width)
    found = _meet(queries, packed(whole, CANDIDATE_BLOCK, width), blocks, _exact_match(k), "query_id long, vec_id long, score long")
    return _best(found, k)


# ---- approximate ----------------------------------------------------------------------------------


@dataclass(frozen=True)
class Forest:
    """Complete binary trees: normals (trees, nodes, width + 1) and offsets (trees, nodes); reach: largest norm."""

    normals: np.ndarray
    offsets: np.ndarray
    depth: int
    reach: float

    def lifted(self, rows: np.ndarray, query: bool) -> np.ndarray:
        """One component more, with which all candidates have the same length: then nearest is the largest product."""
        extra = np.zeros(len(rows)) if query else np.sqrt(np.maximum(self.reach**2 - (rows * rows).sum(axis=1), 0))
        if query:
            norms = np.sqrt((rows * rows).sum(axis=1, keepdims=True))
            rows = rows / np.where(norms > 0, norms, 1) * self.reach
        return np.concatenate([rows, extra[:, None]], axis=1).astype(np.float32)

    def leaves(self, rows: np.ndarray) -> np.ndarray:
        """(trees, rows): the leaf of each row in each tree."""
        lifted, first = self.lifted(rows, query=False), (1 << self.depth) - 1
        out = np.empty((len(self.normals), len(rows)), dtype=np.int32)
        for t in range(len(self.normals)):
            node = np.zeros(len(rows), dtype=np.int64)
            for _ in range(self.depth):
                side = np.einsum("ij,ij->i", lifted, self.normals[t][node]) > self.offsets[t][node]
                node = 2 * node + 1 + side
            out[t] = node - first
        return out

    def probes(self, margins: np.ndarray, sizes: np.ndarray, wanted: float) -> list[int]:
        """Leaves (tree << depth | leaf) of one query, from one queue over all trees.

        A branch that the query isn't on costs the square of its distance to the plane, on top of what the
        node cost; the cheapest comes next, until the leaves taken hold wanted rows.
        """
        first = (1 << self.depth) - 1
        queue = [(0.0, t, 0) for t in range(len(margins))]
        out, held = [], 0
        while queue and held < wanted:
            cost, t, node = heapq.heappop(queue)
            row = margins[t]
            while node < first:
                m = row[node]
                right = m > 0
                heapq.heappush(queue, (cost + m * m, t, 2 * node + 2 - right))
                node = 2 * node + 1 + right
            leaf = node - first
            out.append(t << self.depth | leaf)
            held += sizes[t][leaf]
        return out


def grow_forest(sample: np.ndarray, trees: int, depth: int, reach: float, seed: int = 7) -> Forest:
    """Each node splits its sample rows at the median along a random direction."""
    rng = np.random.default_rng(seed)
    nodes, width = (1 << depth) - 1, sample.shape[1] + 1
    forest = Forest(np.empty((trees, nodes, width), np.float32), np.zeros((trees, nodes), np.float32), depth, reach)
    lifted = forest.lifted(sample, query=False)
    for t in range(trees):
        normals = rng.standard_normal((nodes, width)).astype(np.float32)
        forest.normals[t] = normals / np.linalg.norm(normals, axis=1, keepdims=True)
        at = np.zeros(len(lifted), dtype=np.int64)
        for level in range(depth):
            along = np.einsum("ij,ij->i", lifted, forest.normals[t][at])
            order = np.lexsort((along, at))
            starts = np.searchsorted(at[order], np.arange((1 << level) - 1, (2 << level)))
            for k in range(1 << level):
                a, b = starts[k], starts[k + 1]
                if b > a:
                    forest.offsets[t, (1 << level) - 1 + k] = along[order[(a + b) // 2]]
            at = 2 * at + 1 + (along > forest.offsets[t][at])
    return forest


def approximate_top_k(vectors: DataFrame, is_query: F.Column, k: int = 20, trees: int = 24, depth: int = 10, probe: float = 0.5, at_least: int = 16_384, sample_rows: int = 8192, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score: about the k largest inner products of each query, scored exactly.

    The trees are grown on at most sample_rows rows (least hash of the id); every row is indexed. probe:
    the rows of the leaves that a query visits over all trees, rows in several trees counted as often, as a
    share of all rows, but at_least rows at any rate. Zero vectors take no part; else as for exact_top_k.
    """
    good = usable(vectors, id_col, vector_col).where(F.exists("vector", lambda x: x != 0))
    width, reach, total = good.agg(F.max(F.size("vector")), F.max(F.aggregate("vector", F.lit(0.0), lambda a, x: a + x * x)), F.count("*")).first()
    schema = "query_id long, vec_id long, score double"
    width, reach = width or 1, math.sqrt(reach or 1.0)
    drawn = [r.vector for r in good.orderBy(F.xxhash64("vec_id"), "vec_id").limit(sample_rows).select("vector").collect()]
    sample = np.zeros((len(drawn), width))
    for a, v in enumerate(drawn):
        sample[a, : len(v)] = v
    depth = max(1, min(depth, int(math.log2(max(total, 2)) - 3)))
    forest = good.sparkSession.sparkContext.broadcast(grow_forest(sample, trees, depth, reach))
    blocks = packed(good, CANDIDATE_BLOCK, width)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = np.zeros((trees, 1 << depth), dtype=np.int64)
        for batch in batches:
            for b in range(batch.num_rows):
                _, rows = _unpacked(*(batch[c][b].as_py() for c in ("n", "width", "ids", "rows")))
                leaves = forest.value.leaves(rows)
                for t in range(trees):
                    sums[t] += np.bincount(leaves[t], minlength=1 << depth)
        t, leaf = np.nonzero(sums)
        yield pa.RecordBatch.from_arrays([pa.array(t << depth | leaf, pa.int64()), pa.array(sums[t, leaf], pa.int64())], ["leaf", "n"])

    sizes = np.zeros(trees << depth, dtype=np.int64)  # trees * 2^depth numbers, whatever the data
    for r in blocks.mapInArrow(count, "leaf long, n long").groupBy("leaf").agg(F.sum("n").alias("n")).collect():
        sizes[r.leaf] = r.n
    held = good.sparkSession.sparkContext.broadcast(sizes.reshape(trees, 1 << depth))

    def probe_lists(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grown, known = forest.value, held.value
        flat = grown.normals.reshape(-1, grown.normals.shape[2])
        for batch in batches:
            for b in range(batch.num_rows):
                _, q = _unpacked(*(batch[c][b].as_py() for c in ("n", "width", "ids", "rows")))
                visits = np.zeros((len(q), trees << depth), dtype=bool)
                for a in range(0, len(q), 128):
                    margins = (grown.lifted(q[a : a + 128], query=True) @ flat.T).reshape(-1, trees, (1 << depth) - 1) - grown.offsets
                    for k in range(len(margins)):
                        visits[a + k, grown.probes(margins[k].tolist(), known, max(probe * total, at_least))] = True
                bits = pa.array([np.packbits(visits, axis=1).tobytes()], pa.binary())
                one = batch.slice(b, 1)
                yield pa.RecordBatch.from_arrays([*one.columns, bits], [*one.schema.names, "visits"])

    def match(row: dict) -> pa.RecordBatch:
        grown = forest.value
        q_ids, q = _unpacked(row["n"], row["width"], row["ids"], row["rows"])
        c_ids, c = _unpacked(row["c_n"], row["c_width"], row["c_ids"], row["c_rows"])
        visits = np.frombuffer(row["visits"], dtype=np.uint8).reshape(len(q_ids), -1)
        at = grown.leaves(c) + (np.arange(trees, dtype=np.int32) << depth)[:, None]
        out_q, out_v, out_s = [], [], []
        for a in range(len(q_ids)):
            chosen = np.unpackbits(visits[a])[: trees << depth].view(bool)
            seen = chosen[at].any(axis=0)
            seen &= c_ids != q_ids[a]
            left = np.flatnonzero(seen)
            scores = c[left] @ q[a]
            if len(left) > 2 * k:  # whatever can't be among the best k by rounding either
                floor = np.partition(scores, len(scores) - k)[len(scores) - k]
                left = left[scores >= floor - 1e-9 * (abs(floor) + 1)]
            scores = np.array([math.fsum(c[x] * q[a]) for x in left])
            best = np.lexsort((c_ids[left], -scores))[:k]
            out_q.append(np.full(len(best), q_ids[a]))
            out_v.append(c_ids[left[best]])
            out_s.append(scores[best])
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(out_q), pa.int64()), pa.array(np.concatenate(out_v), pa.int64()), pa.array(np.concatenate(out_s), pa.float64())], ["query_id", "vec_id", "score"])

    queries, n_blocks = _query_blocks(good.where(is_query), width)
    probed = queries.mapInArrow(probe_lists, BLOCK + ", visits binary")
    return _best(_meet(probed, blocks, n_blocks, match, schema), k)


def op9_segment_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of embeddings whose id is divisible by 50 against all others, 5 best each."""
    return exact_top_k(common.table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0, 5)


OP9_SQL = """
with v as (
    select vec_id, list_transform(embedding, lambda x: cast(floor(256 * cast(x as double)) as bigint)) as e from embeddings
    where embedding is not null and len(embedding) > 0 and list_bool_and(list_transform(embedding, lambda x: x is not null and isfinite(x)))
), pairs as (
    select q.vec_id as query_id, c.vec_id, cast(list_sum(list_transform(list_zip(q.e, c.e), lambda p: p[1] * p[2])) as bigint) as score
    from v q join v c on q.vec_id <> c.vec_id where q.vec_id % 50 = 0
)
select query_id, cast(rank as integer) as rank, vec_id, score
from (select *, row_number() over (partition by query_id order by score desc, vec_id) as rank from pairs) where rank <= 5
"""


def op10_projection_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of embeddings whose id is divisible by 20 against all others, about the 20 nearest each."""
    return approximate_top_k(common.table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0, 20)
