"""Array operators on cells: focal windows, polygons, user aggregates, running values."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from chunkgrid.plans.spec import ArraySpec
from chunkgrid.sources import ingest


def within_polygon(vertices: list[tuple[float, float]], x: str = "x", y: str = "y") -> Column:
    """Ray casting over a literal list of edges; the bounding box comes first, for pruning."""
    px, py = F.col(x).cast("double"), F.col(y).cast("double")
    crossings = F.lit(0)
    for (x1, y1), (x2, y2) in zip(vertices, vertices[1:] + vertices[:1], strict=True):
        if y1 != y2:
            crossings = crossings + F.when(((F.lit(y1) > py) != (F.lit(y2) > py)) & (px < (F.lit(x2) - F.lit(x1)) * (py - F.lit(y1)) / (F.lit(y2) - F.lit(y1)) + F.lit(x1)), 1).otherwise(0)
    xs, ys = [v[0] for v in vertices], [v[1] for v in vertices]
    return px.between(min(xs), max(xs)) & py.between(min(ys), max(ys)) & (F.pmod(crossings, F.lit(2)) == 1)


def focal_by_overlap(cells: DataFrame, spec: ArraySpec, attr: str, radius: int) -> DataFrame:
    """Sum and count over the square window of each cell, chunk by chunk from halo copies: no neighbour exchange."""
    if any(d.overlap and d.overlap < radius for d in spec.dims) or not any(d.overlap for d in spec.dims):
        raise ValueError("the overlap is smaller than the radius")
    moved = [d.name for d in spec.dims if d.overlap]
    still = [d.name for d in spec.dims if not d.overlap]
    held = ingest.with_overlap(cells.select(*spec.names, attr), spec).repartition("chunk_id").sortWithinPartitions("chunk_id")

    def window(parts: dict[str, np.ndarray]) -> pa.RecordBatch:
        out: list[np.ndarray] = []
        ids = parts["chunk_id"]
        edges = np.r_[0, np.flatnonzero(np.diff(ids)) + 1, len(ids)]
        axes = [*still, *moved]
        pad = [0] * len(still) + [radius] * len(moved)
        for a, b in zip(edges[:-1], edges[1:], strict=True):
            c = {k: v[a:b] for k, v in parts.items()}
            # dimensions without overlap are axes of the grid too, but no window reaches along them
            base = [int(c[d].min()) - p for d, p in zip(axes, pad, strict=True)]
            shape = [int(c[d].max()) - base[k] + pad[k] + 1 for k, d in enumerate(axes)]
            at = tuple(c[d] - base[k] for k, d in enumerate(axes))
            sums, counts = np.zeros(shape, dtype=np.int64), np.zeros(shape, dtype=np.int64)
            sums[at], counts[at] = c[attr], 1
            for axis in range(len(still), len(axes)):
                sums, counts = _box_sum(sums, axis, radius), _box_sum(counts, axis, radius)
            own = c["halo"] == 0
            mine = tuple(x[own] for x in at)
            out.append(np.stack([*[c[d][own] for d in axes], sums[mine], counts[mine]]))
        whole = np.concatenate(out, axis=1) if out else np.zeros((len(spec.names) + 2, 0), dtype=np.int64)
        return pa.RecordBatch.from_arrays([pa.array(r, pa.int64()) for r in whole], [*axes, "sum", "n"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held_rows: list[pa.RecordBatch] = []
        for batch in batches:
            held_rows.append(batch)
            table = pa.Table.from_batches(held_rows)
            ids = table["chunk_id"].to_numpy()
            if len(ids) > 50_000 and ids[0] != ids[-1]:
                cut = int(np.searchsorted(ids, ids[-1]))
                yield window({k: table[k].to_numpy()[:cut] for k in table.column_names})
                held_rows = table.slice(cut).combine_chunks().to_batches()
        if held_rows:
            table = pa.Table.from_batches(held_rows)
            yield window({k: table[k].to_numpy() for k in table.column_names})

    return held.mapInArrow(run, ", ".join(f"{d} long" for d in [*still, *moved]) + ", sum long, n long")


def _box_sum(a: np.ndarray, axis: int, radius: int) -> np.ndarray:
    out = a.copy()
    for k in range(1, radius + 1):
        ahead, behind = [slice(None)] * a.ndim, [slice(None)] * a.ndim
        ahead[axis], behind[axis] = slice(k, None), slice(None, -k)
        out[tuple(behind)] += a[tuple(ahead)]
        out[tuple(ahead)] += a[tuple(behind)]
    return out


def focal_by_exchange(cells: DataFrame, names: list[str], over: list[str], attr: str, radius: int) -> DataFrame:
    """The same without halo copies: each cell is sent to its neighbours' coordinates and summed there."""
    sent = cells.select(*names, F.col(attr).alias("value"))
    for d in over:
        sent = sent.withColumn(d, F.explode(F.sequence(F.col(d) - radius, F.col(d) + radius)))
    around = sent.groupBy(*names).agg(F.sum("value").alias("sum"), F.count("*").alias("n"))
    return cells.select(*names).join(around, names)


# ---- Aggregator --------------------------------------------------------------------------------------


class ArrayAggregate:
    """Four user functions over numpy: init(groups), accumulate(state, group, values), merge(state, group, states), evaluate(state).

    State is a dict of arrays with one entry a group. Each task accumulates its own rows, so only states
    are exchanged, one a task and group; they are merged by group in batches.
    """

    def __init__(self, init: Callable, accumulate: Callable, merge: Callable, evaluate: Callable, fields: list[str]) -> None:
        self.init, self.accumulate, self.merge, self.evaluate, self.fields = init, accumulate, merge, evaluate, fields

    def aggregate(self, cells: DataFrame, dims: list[str], attr: str) -> DataFrame:
        keys = ", ".join(f"{d} long" for d in dims)
        state_schema = keys + ", " + ", ".join(f"{f} double" for f in self.fields)

        def states(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                if batch.num_rows:
                    key = np.stack([batch[d].to_numpy() for d in dims], axis=1)
                    groups, at = np.unique(key, axis=0, return_inverse=True)
                    state = self.init(len(groups))
                    self.accumulate(state, at.ravel(), batch[attr].to_numpy().astype(float))
                    yield pa.RecordBatch.from_arrays([*[pa.array(groups[:, k], pa.int64()) for k in range(len(dims))], *[pa.array(state[f], pa.float64()) for f in self.fields]], [*dims, *self.fields])

        def final(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            # states come in the order of their groups: all groups but a batch's last are whole
            held: list[pa.Table] = []

            def evaluated(table: pa.Table) -> pa.RecordBatch:
                key = np.stack([table[d].to_numpy() for d in dims], axis=1)
                groups, at = np.unique(key, axis=0, return_inverse=True)
                state = self.init(len(groups))
                self.merge(state, at.ravel(), {f: table[f].to_numpy() for f in self.fields})
                return pa.RecordBatch.from_arrays([*[pa.array(groups[:, k], pa.int64()) for k in range(len(dims))], pa.array(self.evaluate(state), pa.float64())], [*dims, "value"])

            def merged(table: pa.Table) -> pa.Table:
                state = self.init(1)
                self.merge(state, np.zeros(table.num_rows, dtype=np.int64), {f: table[f].to_numpy() for f in self.fields})
                return pa.table({**{d: table[d][:1] for d in dims}, **{f: pa.array(state[f], pa.float64()) for f in self.fields}})

            for batch in batches:
                if not batch.num_rows:
                    continue
                table = pa.concat_tables([*held, pa.Table.from_batches([batch])])
                key = np.stack([table[d].to_numpy() for d in dims], axis=1)
                cut = len(key) - int((key == key[-1]).all(axis=1).sum())
                if cut:
                    yield evaluated(table.slice(0, cut))
                held = [merged(table.slice(cut))]
            if held:
                yield evaluated(held[0])

        return cells.select(*dims, attr).mapInArrow(states, state_schema).repartition(*dims).sortWithinPartitions(*dims).mapInArrow(final, keys + ", value double")


def geometric_mean() -> ArrayAggregate:
    def add(state: dict, at: np.ndarray, values: np.ndarray) -> None:
        np.add.at(state["s"], at, np.log(values))
        np.add.at(state["n"], at, 1)

    def merge(state: dict, at: np.ndarray, others: dict) -> None:
        np.add.at(state["s"], at, others["s"])
        np.add.at(state["n"], at, others["n"])

    return ArrayAggregate(lambda k: {"s": np.zeros(k), "n": np.zeros(k)}, add, merge, lambda s: np.exp(s["s"] / s["n"]), ["s", "n"])


# ---- Accumulator ---------------------------------------------------------------------------------------


def _line(names: list[str], direction: dict[str, int]) -> tuple[list[Column], Column]:
    """Keys of the line a cell lies on, and its place on it."""
    lead = next(d for d in names if direction.get(d))
    step = direction[lead]
    keys = [F.col(d) if not direction.get(d) else F.col(d) * step - F.col(lead) * direction[d] for d in names if d != lead]
    return keys, F.col(lead) * (1 if step > 0 else -1)


#: Running functions: how a stretch is summed up, and how what came before meets it. A user's own is such a pair.
RUNNING: dict[str, tuple[Callable[[Column], Column], Callable[[Column, Column], Column]]] = {
    "sum": (F.sum, lambda a, b: F.coalesce(a, F.lit(0)) + b), "max": (F.max, F.greatest), "min": (F.min, F.least),
}


def accumulate(cells: DataFrame, spec: ArraySpec, attr: str, direction: dict[str, int], mode: str = "sync", rounds: int = 1, how: str | tuple[Callable, Callable] = "sum") -> DataFrame:
    """Running values along a direction, in two passes: the value of each chunk's stretch, then a local scan.

    sync carries the values of all earlier stretches; async those of the last rounds ones only, as after so
    many boundary exchanges (0: each stretch by itself; as many as there are chunks: the same as sync). how: a name
    in RUNNING, or a pair of an aggregate that is associative and a function that joins two of its values.
    """
    total, meet = RUNNING[how] if isinstance(how, str) else how
    keys, place = _line(spec.names, direction)
    lead = next(d for d in spec.names if direction.get(d))
    dim = spec.dim(lead)
    stretch = F.call_function("div", (F.col(lead) - dim.start).cast("long"), F.lit(dim.chunk_len).cast("long")) * (1 if direction[lead] > 0 else -1)
    rows = cells.select(*spec.names, attr, *[k.alias(f"_k{n}") for n, k in enumerate(keys)], place.alias("_at"), stretch.alias("_q"))
    line = [f"_k{n}" for n in range(len(keys))]
    totals = rows.groupBy(*line, "_q").agg(total(F.col(attr)).alias("_total"))
    reach = Window.unboundedPreceding if mode == "sync" else -rounds
    earlier = Window.partitionBy(*line).orderBy("_q").rangeBetween(reach, -1) if reach != 0 else None
    carry = total(F.col("_total")).over(earlier) if earlier is not None else F.lit(None).cast(cells.schema[attr].dataType)
    carried = totals.select(*[F.col(c).alias(f"t{c}") for c in [*line, "_q"]], carry.alias("_carry"))
    inside = Window.partitionBy(*line, "_q").orderBy("_at").rowsBetween(Window.unboundedPreceding, 0)
    scanned = rows.withColumn("_local", total(F.col(attr)).over(inside))
    on = [F.col(c) == F.col(f"t{c}") for c in [*line, "_q"]]
    running = F.when(F.col("_carry").isNull(), F.col("_local")).otherwise(meet(F.col("_carry"), F.col("_local")))
    return scanned.join(carried, on).select(*spec.names, running.alias("running"))


# ---- forms -----------------------------------------------------------------------------------------------


def concat(cells: DataFrame, other: DataFrame, along: str, by: int) -> DataFrame:
    return cells.unionByName(other.withColumn(along, F.col(along) + by))

