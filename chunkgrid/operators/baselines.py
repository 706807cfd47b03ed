"""Competitors re-expressed: dense arrays, tiles cut to the query's grid, plain SQL on a cell table."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chunkgrid.functions import mapper
from chunkgrid.sources import ingest
from chunkgrid.sources.datasets import BANDS, BOX_HI, BOX_LO, density_bound, sky, sky_spec
from chunkgrid.sources.store import work_root


def dense(spark: SparkSession, sf_dir: str, q: str, ranged: bool) -> DataFrame:
    """Every chunk as full grids of doubles with NaN for what is missing, all bands, and no shared mask.

    A range only filters after whole chunks are read, as there is no mask to narrow.
    """
    spec = sky_spec(spark, sf_dir)
    n, side = spec.cells_per_chunk, spec.dims[0].chunk_len
    kx, ky = spec.dims[0].chunks, spec.dims[1].chunks
    cells = ingest.addressed(sky(spark, sf_dir), spec).groupBy("chunk_id").agg(*[F.collect_list(c).alias(c) for c in ("off", *BANDS)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[tuple[np.ndarray, ...]] = []
            for row in ingest.chunk_rows(batch):
                grids = {}
                for b in BANDS:
                    grids[b] = np.full(n, np.nan)
                    grids[b][row["off"]] = row[b]
                cid = row["chunk_id"]
                off = np.arange(n)
                x, y = off % side + cid % kx * side, off // side + cid // kx % ky * side
                keep = ~np.isnan(grids["g"])
                if ranged:
                    keep &= (x >= BOX_LO["x"]) & (x <= BOX_HI["x"]) & (y >= BOX_LO["y"]) & (y <= BOX_HI["y"])
                with np.errstate(invalid="ignore"):
                    if q == "q3_cond_avg":
                        keep &= grids["u"] >= 30
                    elif q == "q4_select":
                        keep &= (grids["r"] >= 5) & (grids["g"] > 5000000)
                out.append((np.full(int(keep.sum()), cid // (kx * ky)), y[keep], x[keep], grids["g"][keep].astype(np.int64)))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c), pa.int64()) for c in zip(*out, strict=True)], ["img", "y", "x", "g"])

    left = cells.mapInArrow(run, "img long, y long, x long, g long")
    mean = [(F.sum("g").cast("double") / F.count("*")).alias("avg_g"), F.count("*").alias("n")]
    div = lambda c, g: F.call_function("div", F.col(c), F.lit(g).cast("long"))
    if q == "q2_regrid":
        return left.groupBy("img", div("y", 3).alias("gy"), div("x", 3).alias("gx")).agg(*mean)
    if q == "q4_select":
        return left
    if q == "q5_density":
        return left.groupBy("img", div("y", 16).alias("by"), div("x", 16).alias("bx")).agg(F.count("*").alias("n")).where(F.col("n") > density_bound(spark, sf_dir))
    return left.groupBy("img").agg(*mean)


def tile_regrid(spark: SparkSession, sf_dir: str, g: int) -> DataFrame:
    """Tiles as large as the target grid: each answer is one tile's own."""
    spec = sky_spec(spark, sf_dir).rechunk({"x": g, "y": g})
    cells = sky(spark, sf_dir).select("img", "y", "x", "g").withColumn("tile", mapper.chunk_id(spec))
    per = cells.groupBy("tile").agg((F.sum("g").cast("double") / F.count("*")).alias("avg_g"), F.count("*").alias("n"))
    img, y, x = (mapper.coords(spec, F.col("tile"), F.lit(0))[k] for k in (2, 1, 0))
    div = lambda c: F.call_function("div", c, F.lit(g).cast("long"))
    return per.select(img.alias("img"), div(y).alias("gy"), div(x).alias("gx"), "avg_g", "n")


def plain_sql(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    """A relational cell table, queried afresh from its files with whatever Catalyst pushes down."""
    for name in ("lineitem", "part", "supplier"):
        spark.read.parquet(f"{sf_dir}/{name}.parquet").createOrReplaceTempView(name)
    body = sql.replace("//", " div ").replace("year(l_shipdate) - 1995 as img", "cast(year(l_shipdate) - 1995 as bigint) as img")
    return spark.sql(body)


# ---- column-compressed matrices and the library's ---------------------------------------------------------


def _columns(m: DataFrame) -> DataFrame:
    """col, rows, vals: one compressed column a row."""
    held = m.groupBy("col").agg(F.sort_array(F.collect_list(F.struct("row", "v"))).alias("e"))
    return held.select("col", F.transform("e", lambda x: x["row"]).alias("rows"), F.transform("e", lambda x: x["v"]).alias("vals"))


def csc_mv(m: DataFrame, x: DataFrame) -> DataFrame:
    """M x: each compressed column is scaled by its entry and scattered over the rows."""
    vec = x.select(F.col("idx").alias("k"), F.col("v").alias("w"))
    met = _columns(m).join(vec, F.col("col") == F.col("k"))
    return met.select(F.inline(F.transform(F.arrays_zip("rows", "vals"), lambda e: F.struct(e["rows"].alias("idx"), (e["vals"] * F.col("w")).alias("p"))))).groupBy("idx").agg(F.sum("p").alias("v"))


def csc_vm(x: DataFrame, m: DataFrame) -> DataFrame:
    """x' M: the entries of a compressed column meet the vector by row and are gathered again."""
    vec = x.select(F.col("idx").alias("k"), F.col("v").alias("w"))
    flat = _columns(m).select("col", F.inline(F.transform(F.arrays_zip("rows", "vals"), lambda e: F.struct(e["rows"].alias("row"), e["vals"].alias("v")))))
    return flat.join(vec, F.col("row") == F.col("k")).groupBy(F.col("col").alias("idx")).agg(F.sum(F.col("v") * F.col("w")).alias("v"))


def library_gram(spark: SparkSession, m: DataFrame, width: int) -> DataFrame:
    """The library's Gram matrix of rows; width squared numbers reach the driver, so it must be small."""
    from pyspark.mllib.linalg import Vectors
    from pyspark.mllib.linalg.distributed import RowMatrix

    if width > 4096:
        raise ValueError("a Gram matrix on the driver: too many columns")
    rows = m.groupBy("row").agg(F.sort_array(F.collect_list(F.struct("col", "v"))).alias("e"))
    g = RowMatrix(rows.select("e").rdd.map(lambda r: Vectors.sparse(width, [(x["col"], float(x["v"])) for x in r["e"]]))).computeGramianMatrix().toArray()
    i, j = np.nonzero(np.ones_like(g))
    return spark.createDataFrame(pa.table({"row": pa.array(i, pa.int64()), "col": pa.array(j, pa.int64()), "v": pa.array(np.rint(g[i, j]).astype(np.int64))}))


def library_matmul(spark: SparkSession, a, b) -> DataFrame:  # noqa: ANN001
    """The library's BlockMatrix product of two matrices; entries come back as doubles and are rounded to whole numbers."""
    from pyspark.mllib.common import callMLlibFunc
    from pyspark.mllib.linalg.distributed import BlockMatrix, CoordinateMatrix

    side, together = 1024, 8
    (high, inner), (_, wide) = ([d.size for d in m.spec.dims] for m in (a, b))
    # the library holds all products of a task, dense: four blocks of the result by eight contracted ones, 256 MB
    tasks = -(-(-(-high // side) * -(-wide // side)) // 4)

    def there(m):  # noqa: ANN001, ANN202
        rows, cols = (d.size for d in m.spec.dims)
        entries = m.cells().select(F.col("row").alias("i"), F.col("col").alias("j"), F.col("v").cast("double").alias("value"))
        # entries go to the library and back as rows: pickled one by one they would fill Python workers beside its blocks
        return CoordinateMatrix(callMLlibFunc("createCoordinateMatrix", entries.repartition(tasks), rows, cols), rows, cols).toBlockMatrix(side, side)

    multiplied = there(a)._java_matrix_wrapper.call("multiply", there(b)._java_matrix_wrapper._java_model, -(-inner // (side * together)))
    product = BlockMatrix(multiplied, side, side).toCoordinateMatrix()
    entries = callMLlibFunc("getMatrixEntries", product._java_matrix_wrapper._java_model)
    return entries.where("value <> 0").select(F.col("i").alias("row"), F.col("j").alias("col"), F.round("value").cast("long").alias("v"))


def library_logistic(spark: SparkSession, train: DataFrame, test: DataFrame, max_iter: int, tol: float) -> DataFrame:
    """test with the predictions of the library's logistic regression on train; both have label and features.

    The model predicts as saved and loaded again: a fitted one takes its summary to the tasks and with it the session,
    which can't be sent any more once it has had a job tag or an observation, as any other query may give it.
    """
    from pyspark.ml.classification import LogisticRegression, LogisticRegressionModel

    path = f"{work_root(spark)}/chunkgrid-{spark.sparkContext.applicationId}/models/{uuid.uuid4().hex}"
    LogisticRegression(maxIter=max_iter, tol=tol).fit(train).write().save(path)
    return LogisticRegressionModel.load(path).transform(test)
