"""Array workloads: ids, modes, masks, the five raster queries and their baselines, aggregation, running values."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chunkgrid.functions import bitmask, chunk, mapper
from chunkgrid.operators import arrays, baselines
from chunkgrid.plans.array import ChunkedArray
from chunkgrid.plans.spec import ArraySpec, DimSpec
from chunkgrid.sources import datasets, ingest
from chunkgrid.sources.datasets import BOUND_SQL, BOX_HI, BOX_LO, CHUNK_SQL, OCEAN_SQL, OFF_SQL, SKY_K_SQL, SKY_SQL, density_bound, sky, sky_array, sky_spec
from chunkgrid.workloads.registry import query

WITH = f"with {SKY_SQL}, {SKY_K_SQL}, a as (select *, {CHUNK_SQL} as chunk_id, {OFF_SQL} as off from sky, k)"
IN_BOX = "x between 10 and 150 and y between 2 and 60"
N = 128 * 128


# ---- ids ------------------------------------------------------------------------------------------------


@query("mapper_chunk_ids", f"{WITH} select img, y, x, chunk_id from a")
def _(s: SparkSession, d: str) -> DataFrame:
    return sky(s, d).select("img", "y", "x", mapper.chunk_id(sky_spec(s, d)).alias("chunk_id"))


@query("mapper_offsets", f"{WITH} select img, y, x, off from a")
def _(s: SparkSession, d: str) -> DataFrame:
    return sky(s, d).select("img", "y", "x", mapper.offset(sky_spec(s, d)).alias("off"))


@query("mapper_roundtrip", f"with {SKY_SQL} select img, y, x from sky")
def _(s: SparkSession, d: str) -> DataFrame:
    spec = sky_spec(s, d)
    return ingest.addressed(sky(s, d), spec).select(*mapper.coords(spec, F.col("chunk_id"), F.col("off"))).select("img", "y", "x")


@query("box_chunks", f"{WITH} select chunk_id, count(*) as n_valid from a where {IN_BOX} group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    spec = sky_spec(s, d)
    cells = ingest.addressed(sky(s, d), spec).where(mapper.in_runs(F.col("chunk_id"), mapper.chunks_in_box(spec, BOX_LO, BOX_HI)))
    return cells.where(mapper.in_box(BOX_LO, BOX_HI)).groupBy("chunk_id").agg(F.count("*").alias("n_valid"))


@query("spec_roundtrip", "select (select max(p_partkey) from part) // 128 + 1 as kx, (select max(s_suppkey) from supplier) // 128 + 1 as ky, 7 as kimg")
def _(s: SparkSession, d: str) -> DataFrame:
    spec = ArraySpec.from_json(sky_spec(s, d).to_json())
    return s.range(1).select(*[F.lit(spec.dim(n).chunks).cast("long" if n != "img" else "int").alias(f"k{n}") for n in ("x", "y", "img")])


# ---- ingest and modes -----------------------------------------------------------------------------------


@query("ingest_sky_chunks", f"{WITH} select chunk_id, cast(count(*) as integer) as n_valid, cast(sum(g) as bigint) as total from a group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    chunks = ingest.to_chunks(sky(s, d), sky_spec(s, d), "g", "sparse")
    return chunks.select("chunk_id", "n_valid", F.aggregate("payload", F.lit(0).cast("long"), lambda a, v: a + v).alias("total"))


@query("empty_chunks_dropped", f"{WITH} select 7 * max(kx * ky) as possible, count(distinct chunk_id) as stored from a")
def _(s: SparkSession, d: str) -> DataFrame:
    spec = sky_spec(s, d)
    possible = np.prod([x.chunks for x in spec.dims])
    return ingest.to_chunks(sky(s, d), spec, None, "sparse").agg(F.lit(int(possible)).cast("long").alias("possible"), F.count("*").alias("stored"))


@query("attr_projection", f"with {SKY_SQL} select img, cast(sum(z) as bigint) as z from sky group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    return sky_array(s, d).aggregate({"img": 1}, "z").select("img", F.col("total").alias("z"))


@query("pack_unpack", f"with {SKY_SQL} select img, y, x, u from sky")
def _(s: SparkSession, d: str) -> DataFrame:
    spec = sky_spec(s, d)
    return ingest.to_cells(ingest.to_chunks(sky(s, d), spec, "u"), spec, "u").select("img", "y", "x", "u")


@query("mode_histogram", f"""{WITH}, c as (select chunk_id, count(*) as v, count(distinct off // 64) as w1 from a group by 1),
    b as (select *, v * 8 + {N} // 8 + 16 as sp, v * 8 + 32 + w1 * 8 as su, v * 12 as o from c)
    select case when v >= {N} * 0.5 then 0 when sp <= su and sp <= o then 1 when su <= o then 2 else 3 end as mode, count(*) as chunks, cast(sum(v) as bigint) as valid from b group by 1""")
def _(s: SparkSession, d: str) -> DataFrame:
    return ingest.to_chunks(sky(s, d), sky_spec(s, d), "g").groupBy("mode").agg(F.count("*").alias("chunks"), F.sum("n_valid").cast("long").alias("valid"))


@query("chunk_bytes_by_mode", f"""{WITH}, c as (select chunk_id, count(*) as v, count(distinct off // 64) as w1 from a group by 1)
    select count(*) as chunks, cast(sum(v) as bigint) as valid, cast(sum({N} * 8 + {N} // 8) as bigint) as dense, cast(sum(v * 8 + {N} // 8 + 16) as bigint) as sparse,
    cast(sum(v * 8 + 32 + w1 * 8) as bigint) as super, cast(sum(v * 12) as bigint) as "offset" from c""")
def _(s: SparkSession, d: str) -> DataFrame:
    """Bytes of the chunks themselves, encoded in each mode."""
    spec, cells = sky_spec(s, d), sky(s, d).select("img", "y", "x", "g")
    out = None
    for mode in chunk.MODES:
        held = ingest.stored_bytes(ingest.to_chunks(cells, spec, "g", mode))
        one = held.agg(F.count("*").alias("chunks"), F.sum("n_valid").cast("long").alias("valid"), F.sum("bytes").cast("long").alias(mode))
        out = one if out is None else out.join(one, ["chunks", "valid"])
    return out


@query("offset_conversion", f"{WITH}, c as (select chunk_id, count(*) as v from a group by 1) select v * 4 < {N} // 8 as converted, count(*) as chunks from c group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    per = ingest.with_offsets(ingest.to_chunks(sky(s, d), sky_spec(s, d), None, "sparse"))
    return per.groupBy((F.col("mode") == chunk.OFFSET).alias("converted")).agg(F.count("*").alias("chunks"))


def _points(mode: str):  # noqa: ANN202
    """Values of a thousand cells, by the access that each chunk's mode and number of wanted cells call for."""

    def run(s: SparkSession, d: str) -> DataFrame:
        spec = sky_spec(s, d)
        wanted = ingest.addressed(datasets.table(s, d, "lineitem").where("l_orderkey < 1000").select((F.year("l_shipdate") - 1995).cast("long").alias("img"), F.col("l_suppkey").alias("y"), F.col("l_partkey").alias("x")).distinct(), spec)
        keys = wanted.groupBy("chunk_id").agg(F.sort_array(F.collect_list("off")).alias("want"))
        chunks = ingest.to_chunks(sky(s, d), spec, "g", mode).join(keys, "chunk_id")

        def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for row in ingest.chunk_rows(batch):
                    at = np.asarray(row["want"])
                    values = chunk.values_at(row, at)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), row["chunk_id"]), pa.int64()), pa.array(at.astype(np.int32)), pa.array(values, pa.int64())], ["chunk_id", "off", "g"])

        return chunks.mapInArrow(look, "chunk_id long, off int, g long")

    return run


_POINTS_SQL = f"{WITH}, w as (select distinct year(l_shipdate) - 1995 as img, l_suppkey as y, l_partkey as x from lineitem where l_orderkey < 1000) select chunk_id, off, g from a semi join w using (img, y, x)"
for _mode in chunk.MODES:
    query(f"mode_{_mode}_point", _POINTS_SQL)(_points(_mode))


@query("point_lookup", f"with {SKY_SQL} select img, y, x, g from sky where img = 2 and y between 3 and 9 and x between 100 and 140")
def _(s: SparkSession, d: str) -> DataFrame:
    """Point access that stays in the JVM: rank by bit_count over the mask's words."""
    spec = sky_spec(s, d)
    lo, hi = {"img": 2, "y": 3, "x": 100}, {"img": 2, "y": 9, "x": 140}
    wanted = ingest.addressed(s.range(100, 141).select(F.col("id").alias("x")).withColumn("y", F.explode(F.sequence(F.lit(3).cast("long"), F.lit(9).cast("long")))).withColumn("img", F.lit(2).cast("long")), spec)
    chunks = sky_array(s, d).subarray(lo, hi).chunks("g").select(F.col("chunk_id").alias("cid"), "words", F.col("g").alias("payload"))
    hit = wanted.join(chunks, F.col("chunk_id") == F.col("cid"))
    word, bit = F.get("words", F.call_function("div", F.col("off").cast("long"), F.lit(64).cast("long")).cast("int")), F.pmod(F.col("off"), F.lit(64))
    return hit.where(F.bit_get(word, bit) == 1).select("img", "y", "x", F.get("payload", bitmask.rank_column(F.col("words"), F.col("off")).cast("int")).alias("g"))


@query("point_cell", f"with {SKY_SQL} select img, y, x, g from sky where img = 2 and y = 5 and x = (select min(x) from sky where img = 2 and y = 5)")
def _(s: SparkSession, d: str) -> DataFrame:
    """One cell by its coordinates; where it lies is asked of the mask first."""
    a = sky_array(s, d)
    first = a.subarray({"img": 2, "y": 5}, {"img": 2, "y": 5}).materialize().agg(F.min("x")).first()[0]
    return a.cell("g", {"img": 2, "y": 5, "x": first}).select("img", "y", "x", "g")


def _ranks(policy: str):  # noqa: ANN202
    def run(s: SparkSession, d: str) -> DataFrame:
        chunks = ingest.to_chunks(sky(s, d), sky_spec(s, d), None, "sparse")

        def go(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for row in ingest.chunk_rows(batch):
                    words = row["words"].view(np.uint64)
                    at, pos = bitmask.scan(words, row["n_cells"])
                    if policy == "naive":
                        pos = np.array([bitmask.rank_naive(words, int(p))[0] for p in at], dtype=np.int64)
                    elif policy == "vectorised":
                        pos = bitmask.rank_vectorised(words, at)
                    elif policy == "milestone":
                        pos = bitmask.rank_vectorised(words, at, row["milestones"])
                    elif policy == "select":
                        at = np.array([bitmask.select(words, int(k)) for k in pos], dtype=np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), row["chunk_id"]), pa.int64()), pa.array(at.astype(np.int32)), pa.array(pos, pa.int64())], ["chunk_id", "off", "rank"])

        return chunks.mapInArrow(go, "chunk_id long, off int, rank long")

    return run


for _name, _policy in (("rank_naive", "naive"), ("scan_delta", "delta"), ("rank_vectorised", "vectorised"), ("rank_milestone", "milestone"), ("select_kth", "select")):
    query(_name, f"{WITH} select chunk_id, off, row_number() over (partition by chunk_id order by off) - 1 as rank from a")(_ranks(_policy))


def _touched(cells: DataFrame, spec: ArraySpec) -> DataFrame:
    w = F.call_function("div", (F.col("off") + 63).cast("long"), F.lit(64).cast("long"))
    rows = ingest.addressed(cells, spec).select(w.alias("w"))
    rest = F.pmod(F.col("w"), F.lit(64))
    return rows.agg(F.sum("w").alias("naive"), F.sum(F.call_function("div", F.col("w") + 3, F.lit(4).cast("long"))).alias("vectorised"), F.sum(F.least(F.col("w"), F.when(rest == 0, 64).otherwise(rest))).cast("long").alias("milestone"))


@query("words_touched", f"""{WITH}, r as (select off, (off + 63) // 64 as w from a)
    select cast(sum(w) as bigint) as naive, cast(sum((w + 3) // 4) as bigint) as vectorised, cast(sum(least(w, case when w % 64 = 0 then 64 else w % 64 end)) as bigint) as milestone from r""")
def _(s: SparkSession, d: str) -> DataFrame:
    return _touched(sky(s, d), sky_spec(s, d))


@query("popcount_words", f"{WITH} select chunk_id, count(*) as bits from a group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    return ingest.to_chunks(sky(s, d), sky_spec(s, d), None, "sparse").select("chunk_id", bitmask.popcount_words("words").alias("bits"))


@query("native_bitmap_count", f"{WITH} select (chunk_id * {N} + off) // 32768 + 1 as bucket, count(*) as set_bits from a group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    return ingest.mask_of(sky(s, d), sky_spec(s, d)).select("bucket", F.bitmap_count("bits").alias("set_bits"))


def _two_masks(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Masks of 2 KB a chunk, which Spark takes for 24 bytes: they are merged, as it would send them to the driver and every task."""
    spec, cells = sky_spec(s, d), sky(s, d)
    left = ingest.to_chunks(cells.where("u >= 30"), spec, None, "sparse").select("chunk_id", "words")
    return left, ingest.to_chunks(cells.where("r >= 5"), spec, None, "sparse").select("chunk_id", F.col("words").alias("other")).hint("merge")


@query("mask_and", f"{WITH} select chunk_id, count(*) as bits from a where u >= 30 and r >= 5 group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    left, right = _two_masks(s, d)
    return left.join(right, "chunk_id").select("chunk_id", bitmask.popcount_words(bitmask.and_("words", "other")).alias("bits")).where("bits > 0")


@query("mask_or", f"{WITH} select chunk_id, count(*) as bits from a where u >= 30 or r >= 5 group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    left, right = _two_masks(s, d)
    zero = F.array().cast("array<bigint>")
    return left.join(right, "chunk_id", "full").select("chunk_id", bitmask.popcount_words(bitmask.or_(F.coalesce("words", zero), F.coalesce("other", zero))).alias("bits"))


@query("mask_andnot", f"{WITH} select chunk_id, count(*) as bits from a where u >= 30 and not r >= 5 group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    left, right = _two_masks(s, d)
    none = F.transform("words", lambda w: F.lit(0).cast("long"))
    return left.join(right, "chunk_id", "left").select("chunk_id", bitmask.popcount_words(bitmask.andnot("words", F.coalesce("other", none))).alias("bits")).where("bits > 0")


@query("ingest_fold", "select year(l_shipdate) - 1995 as img, l_suppkey as y, l_partkey as x, max(cast(l_quantity as bigint)) as u from lineitem group by 1, 2, 3")
def _(s: SparkSession, d: str) -> DataFrame:
    """Repeated coordinates are folded before anything is packed."""
    spec = sky_spec(s, d)
    rows = datasets.table(s, d, "lineitem").select((F.year("l_shipdate") - 1995).cast("long").alias("img"), F.col("l_suppkey").alias("y"), F.col("l_partkey").alias("x"), F.col("l_quantity").cast("long").alias("u"))
    one = ArraySpec(spec.dims, (("u", "long"),))
    return ingest.to_cells(ingest.to_chunks(ingest.fold_cells(rows, one, "max"), one, "u"), one, "u").select("img", "y", "x", "u")


@query("mode_choice", f"""{WITH}, c as (select chunk_id, count(*) as v, count(distinct off // 64) as w1 from a group by 1),
    b as (select *, v * 8 + {N} // 8 + 16 as sp, v * 8 + 32 + w1 * 8 as su, v * 12 as o from c)
    select chunk_id, case when v >= {N} * 0.5 then 0 when sp <= su and sp <= o then 1 when su <= o then 2 else 3 end as mode from b""")
def _(s: SparkSession, d: str) -> DataFrame:
    """The choice as a Column, from counts alone, before any chunk is made."""
    per = ingest.addressed(sky(s, d), sky_spec(s, d)).groupBy("chunk_id").agg(F.count("*").alias("v"), ingest.nonzero_words(F.col("off")).alias("w1"))
    return per.select("chunk_id", chunk.choose_mode(F.lit(N).cast("long"), F.col("v"), F.col("w1"), 8).alias("mode"))


@query("zero_is_null", f"with {SKY_SQL} select img, count(*) as n from sky where r <> 0 group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    spec = sky_spec(s, d)
    matrix = ArraySpec(spec.dims, (("r", "long"),), zero_is_null=True)
    return ingest.valid_only(sky(s, d), matrix).groupBy("img").agg(F.count("*").alias("n"))


@query("null_policy_compare", f"with {OCEAN_SQL} select count(*) as cells, count(*) as by_mask, count(*) as by_nan, count(*) filter (chl <> 20) as by_sentinel from ocean")
def _(s: SparkSession, d: str) -> DataFrame:
    """The mask never confuses a value with its absence; a sentinel loses the cells that equal it."""
    cells = datasets.ocean(s, d)
    spec = ArraySpec((DimSpec("lon", 0, 1 << 20, 64), DimSpec("lat", 0, 144, 64), DimSpec("t", 0, 64, 1)), (("chl", "double"),))
    count = lambda f: f.agg(F.count("*").alias("n"))
    by = [count(cells), count(ingest.valid_only(cells, spec)), count(ingest.valid_only(cells.withColumn("chl", F.nanvl("chl", F.lit(float("nan")))), spec, "nan")), count(ingest.valid_only(cells, spec, "sentinel", 20.0))]
    out = by[0].withColumnRenamed("n", "cells")
    for name, f in zip(("by_mask", "by_nan", "by_sentinel"), by[1:], strict=True):
        out = out.join(f.withColumnRenamed("n", name))
    return out


@query("chl_threshold", f"with {OCEAN_SQL} select t, count(*) as n from ocean where chl > 20 group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    spec = ArraySpec((DimSpec("lon", 0, 1 << 20, 64), DimSpec("lat", 0, 144, 64), DimSpec("t", 0, 64, 1)), (("chl", "double"),))
    return ChunkedArray.of(datasets.ocean(s, d), spec).filter("chl", "chl > 20").materialize("chl").groupBy("t").agg(F.count("*").alias("n"))


# ---- operators and the shared mask ------------------------------------------------------------------------


def _array(s: SparkSession, d: str, lazy: bool = True) -> ChunkedArray:
    return sky_array(s, d, lazy)


@query("subarray_count", f"with {SKY_SQL} select img, count(*) as n from sky where {IN_BOX} group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    return _array(s, d).subarray(BOX_LO, BOX_HI).aggregate({"img": 1}).select("img", "n")


@query("filter_band", f"with {SKY_SQL} select img, y, x, u from sky where u >= 60")
def _(s: SparkSession, d: str) -> DataFrame:
    return _array(s, d).filter("u", "u >= 60").materialize("u").select("img", "y", "x", "u")


def _halves(s: SparkSession, d: str) -> tuple[ChunkedArray, ChunkedArray]:
    spec, cells = sky_spec(s, d), sky(s, d)
    one = lambda a, where: ChunkedArray.of(cells.where(where).select("img", "y", "x", a), ArraySpec(spec.dims, ((a, "long"),)))
    return one("u", "u >= 30"), one("r", "r >= 5")


@query("and_join", f"with {SKY_SQL} select img, y, x, u, r from sky where u >= 30 and r >= 5")
def _(s: SparkSession, d: str) -> DataFrame:
    a, b = _halves(s, d)
    return a.join(b, "and").select("img", "y", "x", "u", "r")


@query("or_join", f"with {SKY_SQL} select img, y, x, case when u >= 30 then u end as u, case when r >= 5 then r end as r from sky where u >= 30 or r >= 5")
def _(s: SparkSession, d: str) -> DataFrame:
    a, b = _halves(s, d)
    return a.join(b, "or").select("img", "y", "x", "u", "r")


@query("join_attr_union", f"with {SKY_SQL} select img, y, x, u, u as u_r from sky where u >= 30 and u < 60")
def _(s: SparkSession, d: str) -> DataFrame:
    a, _ = _halves(s, d)
    return a.join(a.filter("u", "u < 60"), "and").select("img", "y", "x", "u", "u_r")


_CHAIN = f"with {SKY_SQL} select img, y, x, g, z from sky where {IN_BOX} and x <= 120 and u >= 30 and r >= 5 and r < 40"


def _chain(lazy: bool):  # noqa: ANN202
    def run(s: SparkSession, d: str) -> DataFrame:
        a = _array(s, d, lazy).subarray(BOX_LO, BOX_HI).filter("u", "u >= 30").filter("r", "r >= 5").subarray({"x": 0}, {"x": 120}).filter("r", "r < 40")
        return a.materialize("g", "z").select("img", "y", "x", "g", "z")

    return run


query("lazy_mask_chain", _CHAIN)(_chain(True))
query("eager_mask_chain", _CHAIN)(_chain(False))


@query("mask_materialize", f"with {SKY_SQL} select img, cast(sum(g) as bigint) as g from sky where {IN_BOX} and u >= 30 group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    """The mask of one attribute is made a table and laid on another."""
    a = _array(s, d)
    return a.with_mask(a.subarray(BOX_LO, BOX_HI).filter("u", "u >= 30").mask()).aggregate({"img": 1}, "g").select("img", F.col("total").alias("g"))


@query("apply_expr", f"with {SKY_SQL} select img, y, x, g // z as mean_g from sky")
def _(s: SparkSession, d: str) -> DataFrame:
    return _array(s, d).apply("mean_g", F.call_function("div", F.col("g"), F.col("z")), "g", "z").select("img", "y", "x", "mean_g")


_FOCAL = f"with {SKY_SQL} select a.img, a.y, a.x, cast(sum(b.z) as bigint) as sum, count(*) as n from sky a join sky b on a.img = b.img and b.y between a.y - 1 and a.y + 1 and b.x between a.x - 1 and a.x + 1 group by 1, 2, 3"


@query("focal_mean", _FOCAL)
def _(s: SparkSession, d: str) -> DataFrame:
    return arrays.focal_by_overlap(sky(s, d).select("img", "y", "x", "z"), sky_spec(s, d, overlap=1), "z", 1).select("img", "y", "x", "sum", "n")


@query("focal_exchange", _FOCAL)
def _(s: SparkSession, d: str) -> DataFrame:
    return arrays.focal_by_exchange(sky(s, d), ["img", "y", "x"], ["x", "y"], "z", 1).select("img", "y", "x", "sum", "n")


@query("overlap_cells", f"""{WITH}, q as (select *, unnest(range(greatest(x - 1, 0) // 128, least((x + 1) // 128, kx - 1) + 1)) as qx from a),
    q2 as (select *, unnest(range(greatest(y - 1, 0) // 128, least((y + 1) // 128, ky - 1) + 1)) as qy from q)
    select qx + qy * kx + img * kx * ky as chunk_id, count(*) as cells, cast(sum(case when qx + qy * kx + img * kx * ky <> chunk_id then 1 else 0 end) as bigint) as halo from q2 group by 1""")
def _(s: SparkSession, d: str) -> DataFrame:
    held = ingest.with_overlap(sky(s, d).select("img", "y", "x"), sky_spec(s, d, overlap=1))
    return held.groupBy("chunk_id").agg(F.count("*").alias("cells"), F.sum("halo").cast("long").alias("halo"))


@query("rechunk", f"with {SKY_SQL}, k as (select (select max(p_partkey) from part) // 32 + 1 as kx, (select max(s_suppkey) from supplier) // 32 + 1 as ky) select x // 32 + (y // 32) * kx + img * kx * ky as chunk_id, count(*) as n_valid from sky, k group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    spec = sky_spec(s, d)
    return ingest.rechunked(sky_array(s, d).attr("z"), spec, spec.rechunk({"x": 32, "y": 32}), "z").select("chunk_id", F.col("n_valid").cast("long").alias("n_valid"))


@query("slice_time", f"with {OCEAN_SQL} select lon // 16 as qx, lat // 16 as qy, count(*) as n from ocean where t = 1 group by 1, 2")
def _(s: SparkSession, d: str) -> DataFrame:
    return datasets.ocean(s, d).where("t = 1").groupBy(datasets.whole_div(F.col("lon"), 16).alias("qx"), datasets.whole_div(F.col("lat"), 16).alias("qy")).agg(F.count("*").alias("n"))


@query("concat_arrays", f"with {OCEAN_SQL} select t, count(*) as n from (select t from ocean where t < 2 union all select t - 2 + 4 from ocean where t >= 2) group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    o = datasets.ocean(s, d)
    return arrays.concat(o.where("t < 2"), o.where("t >= 2").withColumn("t", F.col("t") - 2), "t", 4).groupBy("t").agg(F.count("*").alias("n"))


# ---- the five raster queries, without and with a range, ours and the baselines' ---------------------------


POLYGON = [(10.5, 5.5), (140.5, 8.5), (120.5, 55.5), (70.5, 30.5), (20.5, 58.5)]
_Q = {
    "q1_avg": "select img, cast(sum(g) as double) / count(*) as avg_g, count(*) as n from {src} group by 1",
    "q2_regrid": "select img, y // 3 as gy, x // 3 as gx, cast(sum(g) as double) / count(*) as avg_g, count(*) as n from {src} group by 1, 2, 3",
    "q3_cond_avg": "select img, cast(sum(g) as double) / count(*) as avg_g, count(*) as n from {src} where u >= 30 group by 1",
    "q4_select": "select img, y, x, g from {src} where r >= 5 and g > 5000000",
    "q5_density": "select img, y // 16 as by, x // 16 as bx, count(*) as n from {src} group by 1, 2, 3 having count(*) > {bound}",
}


def _oracle(q: str, ranged: bool) -> str:
    return f"with {SKY_SQL}, boxed as (select * from sky where {IN_BOX}) " + _Q[q].format(src="boxed" if ranged else "sky", bound=BOUND_SQL)


def _mean(a: ChunkedArray, by: dict[str, int], names: dict[str, str]) -> DataFrame:
    return a.aggregate(by, "g").select(*[F.col(d).alias(n) for d, n in names.items()], (F.col("total").cast("double") / F.col("n")).alias("avg_g"), "n")


def _dense_bins(a: ChunkedArray, more_than: int) -> DataFrame:
    return a.aggregate({"img": 1, "y": 16, "x": 16}).where(F.col("n") > more_than).select("img", F.col("y").alias("by"), F.col("x").alias("bx"), "n")


def _run(q: str, a: ChunkedArray, bound: int) -> DataFrame:
    if q == "q1_avg":
        return _mean(a, {"img": 1}, {"img": "img"})
    if q == "q2_regrid":
        return _mean(a, {"img": 1, "y": 3, "x": 3}, {"img": "img", "y": "gy", "x": "gx"})
    if q == "q3_cond_avg":
        return _mean(a.filter("u", "u >= 30"), {"img": 1}, {"img": "img"})
    if q == "q4_select":
        return a.filter("r", "r >= 5").filter("g", "g > 5000000").materialize("g").select("img", "y", "x", "g")
    return _dense_bins(a, bound)


def _register(q: str, ranged: bool) -> None:
    suffix = "_range" if ranged else ""

    def ours(s: SparkSession, d: str) -> DataFrame:
        a = _array(s, d)
        return _run(q, a.subarray(BOX_LO, BOX_HI) if ranged else a, density_bound(s, d) if q == "q5_density" else 0)

    query(q + suffix, _oracle(q, ranged))(ours)
    number = q[:2]
    query(f"base_dense_{number}{suffix}", _oracle(q, ranged))(lambda s, d: baselines.dense(s, d, q, ranged))
    query(f"base_sql_{number}{suffix}", _oracle(q, ranged))(lambda s, d: baselines.plain_sql(s, d, _oracle(q, ranged)))


for _name in _Q:
    for _ranged in (False, True):
        _register(_name, _ranged)
query("base_tile_q2", _oracle("q2_regrid", False))(lambda s, d: baselines.tile_regrid(s, d, 3))


@query("q4_polygon_geom", f"with {SKY_SQL}, e(x1, y1, x2, y2) as (values " + ", ".join(f"({a[0]}, {a[1]}, {b[0]}, {b[1]})" for a, b in zip(POLYGON, POLYGON[1:] + POLYGON[:1], strict=True)) + """),
    hits as (select img, y, x, g, count(*) filter ((y1 > y) <> (y2 > y) and x < (x2 - x1) * (y - y1) / (y2 - y1) + x1) as c from sky, e group by all) select img, y, x, g from hits where c % 2 = 1""")
def _(s: SparkSession, d: str) -> DataFrame:
    return sky(s, d).where(arrays.within_polygon([(float(a), float(b)) for a, b in POLYGON])).select("img", "y", "x", "g")


def _masked_density(k: int, lazy: bool):  # noqa: ANN202
    def run(s: SparkSession, d: str) -> DataFrame:
        a = _array(s, d, lazy)
        for band in datasets.BANDS[:k]:
            a = a.filter(band, f"{band} >= 1")
        return _dense_bins(a, density_bound(s, d))

    return run


for _k in range(1, 6):
    _sql = f"with {SKY_SQL} select img, y // 16 as by, x // 16 as bx, count(*) as n from sky where " + " and ".join(f"{b} >= 1" for b in datasets.BANDS[:_k]) + f" group by 1, 2, 3 having count(*) > {BOUND_SQL}"
    query(f"q5_lazy_k{_k}", _sql)(_masked_density(_k, True))
    query(f"q5_eager_k{_k}", _sql)(_masked_density(_k, False))


@query("chunk_sweep_sizes", f"""with {OCEAN_SQL}, w(w) as (values (16), (32), (64), (128), (256), (512), (1000)), c as (select w, lon // w as qx, lat // w as qy, count(*) as v, cast(sum(s) as bigint) as s from ocean, w where t = 1 group by 1, 2, 3)
    select w, count(*) as chunks, cast(sum(v) as bigint) as valid, cast(sum(w * w * 8 + (w * w + 63) // 64 * 8) as bigint) as dense, cast(sum(v * 8 + (w * w + 63) // 64 * 8 + ((w * w + 63) // 64 + 63) // 64 * 4) as bigint) as sparse from c group by 1""")
def _(s: SparkSession, d: str) -> DataFrame:
    """Chunks and bytes by chunk length: dense grows with it, sparse hardly."""
    out = None
    slab = datasets.ocean(s, d).where("t = 1")
    for w in (16, 32, 64, 128, 256, 512, 1000):
        per = slab.groupBy(datasets.whole_div(F.col("lon"), w).alias("qx"), datasets.whole_div(F.col("lat"), w).alias("qy")).agg(F.count("*").alias("v"))
        sizes = chunk.sizes(F.lit(w * w).cast("long"), F.col("v"), F.lit(0).cast("long"), 8)
        one = per.agg(F.lit(w).alias("w"), F.count("*").alias("chunks"), F.sum("v").alias("valid"), F.sum(sizes["dense"]).cast("long").alias("dense"), F.sum(sizes["sparse"]).cast("long").alias("sparse"))
        out = one if out is None else out.unionByName(one)
    return out


# ---- aggregation and running values -----------------------------------------------------------------------


@query("agg_udaf_geomean", f"with {SKY_SQL} select img, round(exp(avg(ln(g))), 3) as value from sky group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    return arrays.geometric_mean().aggregate(sky(s, d).where("g > 0"), ["img"], "g").select("img", F.round("value", 3).alias("value"))


@query("agg_by_dim", f"with {SKY_SQL} select y, cast(sum(g) as bigint) as s, min(g) as lo, max(g) as hi, count(*) as n, round(var_pop(z), 6) as var_z, median(u) as mid_u from sky group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    return sky(s, d).groupBy("y").agg(F.sum("g").alias("s"), F.min("g").alias("lo"), F.max("g").alias("hi"), F.count("*").alias("n"), F.round(F.var_pop("z"), 6).alias("var_z"), F.median("u").alias("mid_u"))


@query("agg_all", f"with {SKY_SQL} select cast(sum(u) as bigint) as u, cast(sum(g) as bigint) as g, count(*) as n from sky")
def _(s: SparkSession, d: str) -> DataFrame:
    return sky(s, d).agg(F.sum("u").alias("u"), F.sum("g").alias("g"), F.count("*").alias("n"))


@query("agg_scalar", f"with {SKY_SQL} select cast(sum(g) as double) / count(*) as avg_g, count(*) as n from sky where {IN_BOX}")
def _(s: SparkSession, d: str) -> DataFrame:
    return _array(s, d).subarray(BOX_LO, BOX_HI).materialize("g").agg((F.sum("g").cast("double") / F.count("*")).alias("avg_g"), F.count("*").alias("n"))


_SYNC = f"with {SKY_SQL} select img, y, x, cast(sum(z) over (partition by img, y order by x rows unbounded preceding) as bigint) as running from sky"


@query("accumulate_sync", _SYNC)
def _(s: SparkSession, d: str) -> DataFrame:
    return arrays.accumulate(sky(s, d), sky_spec(s, d), "z", {"x": 1}).select("img", "y", "x", "running")


_ASYNC = f"""with {SKY_SQL}, t as (select img, y, x // 128 as q, sum(z) as total from sky group by 1, 2, 3),
    l as (select img, y, x, x // 128 as q, sum(z) over (partition by img, y, x // 128 order by x rows unbounded preceding) as local from sky),
    r as (select l.img, l.y, l.x, cast(local + coalesce(total, 0) as bigint) as running from l left join t on l.img = t.img and l.y = t.y and t.q = l.q - 1)"""


@query("accumulate_async_r1", _ASYNC + " select * from r")
def _(s: SparkSession, d: str) -> DataFrame:
    return arrays.accumulate(sky(s, d), sky_spec(s, d), "z", {"x": 1}, "async", 1).select("img", "y", "x", "running")


@query("accumulate_error", _ASYNC + f", f as ({_SYNC.replace(f'with {SKY_SQL}', '')}) select max(abs(f.running - r.running)) as worst, count(*) as n from r join f using (img, y, x)")
def _(s: SparkSession, d: str) -> DataFrame:
    spec, cells = sky_spec(s, d), sky(s, d)
    full = arrays.accumulate(cells, spec, "z", {"x": 1})
    part = arrays.accumulate(cells, spec, "z", {"x": 1}, "async", 1).withColumnRenamed("running", "near")
    return full.join(part, ["img", "y", "x"]).agg(F.max(F.abs(F.col("running") - F.col("near"))).alias("worst"), F.count("*").alias("n"))


@query("accumulate_diagonal", f"with {SKY_SQL} select img, y, x, cast(sum(z) over (partition by img, y - x order by x rows unbounded preceding) as bigint) as running from sky")
def _(s: SparkSession, d: str) -> DataFrame:
    return arrays.accumulate(sky(s, d), sky_spec(s, d), "z", {"x": 1, "y": 1}).select("img", "y", "x", "running")


@query("accumulate_reversed", f"with {SKY_SQL} select img, y, x, cast(sum(z) over (partition by img, y order by x desc rows unbounded preceding) as bigint) as running from sky")
def _(s: SparkSession, d: str) -> DataFrame:
    return arrays.accumulate(sky(s, d), sky_spec(s, d), "z", {"x": -1}).select("img", "y", "x", "running")


@query("accumulate_max", f"with {SKY_SQL} select img, y, x, max(u) over (partition by img, y order by x rows unbounded preceding) as running from sky")
def _(s: SparkSession, d: str) -> DataFrame:
    """Another running function: the largest value so far."""
    return arrays.accumulate(sky(s, d), sky_spec(s, d), "u", {"x": 1}, how="max").select("img", "y", "x", "running")


@query("density_measure", f"{WITH} select img, count(*) as valid, (max(kx) * 0 + (select max(p_partkey) + 1 from part) * (select max(s_suppkey) + 1 from supplier)) as cells from a group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    spec = sky_spec(s, d)
    return sky(s, d).groupBy("img").agg(F.count("*").alias("valid"), F.lit(spec.dim("x").size * spec.dim("y").size).cast("long").alias("cells"))
