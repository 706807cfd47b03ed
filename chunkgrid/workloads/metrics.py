"""Measures: time with ingest left out, bytes moved and exchanges of a plan, step times, time to a fixed accuracy, sizes of what is stored.

    python -m chunkgrid.workloads.metrics /root/testdata/sf0.01
"""

from __future__ import annotations

import json
import re
import sys
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chunkgrid.operators import sgd
from chunkgrid.sources import datasets, ingest
from chunkgrid.sources.store import stored
from chunkgrid.workloads import matrices
from chunkgrid.workloads.registry import QUERIES

DID_NOT_FINISH = -1.0


def ingested(spark: SparkSession, sf_dir: str) -> float:
    """Writes every stored table that queries read; the seconds it took, which no other measure holds."""
    began = time.time()
    for band in datasets.sky_array(spark, sf_dir).attrs.values():
        band.schema  # noqa: B018
    for name in datasets.MATRICES:
        datasets.matrix(spark, sf_dir, name)
        for side in ("row", "col"):
            datasets.matrix_vector(spark, sf_dir, name, side)
    for name in datasets.GRAPHS:
        datasets.graph_chunks(spark, sf_dir, name)
    return time.time() - began


def seconds(make: Callable[[], DataFrame], runs: int = 1) -> float:
    """The least wall-clock time of some runs of the whole result, or the mark of one that did not finish."""
    best = None
    for _ in range(runs):
        began = time.time()
        try:
            make().write.format("noop").mode("overwrite").save()
        except Exception as e:
            print(f"did not finish: {str(e)[:200]}", file=sys.stderr)
            return DID_NOT_FINISH
        took = time.time() - began
        best = took if best is None else min(best, took)
    return round(best, 3)


def exchanges(frame: DataFrame) -> dict[str, int]:
    """How often a plan moves rows: by hash or range, to every task, and through Python."""
    plan = frame._jdf.queryExecution().executedPlan().toString()
    return {"exchange": len(re.findall(r"(?<!Broadcast)Exchange (?:hash|range|Round|Single)", plan)), "broadcast": len(re.findall(r"BroadcastExchange", plan)), "python": len(re.findall(r"MapInArrow|InArrow ", plan))}


def pagerank_steps(spark: SparkSession, sf_dir: str, rounds: int = 10) -> dict[str, list[float]]:
    """Seconds of each round by graph and form."""
    out = {}
    for name in datasets.GRAPHS:
        for form in ("bits", "join", "triplet"):
            log: list[float] = []
            matrices.graph_ranks(spark, sf_dir, name, form, iters=rounds, log=log)
            out[f"{name} {form}"] = [round(x, 3) for x in log]
    return out


def time_to_accuracy(spark: SparkSession, sf_dir: str, target: float = 0.9, step: float = 0.6, tol: float = 1e-4, most: int = 100) -> dict[str, dict[str, float]]:
    """Seconds and steps until held-out accuracy reaches the target, ours by updates and the library's by its iterations; ingest is cached before."""
    train, test = (matrices.doc_chunks(spark, sf_dir, test=t) for t in (False, True))
    out = {}

    def right(weights) -> float:  # noqa: ANN001
        told = sgd.predict(test, weights).agg(F.avg(((F.col("score") > 0) == (F.col("y") == 1)).cast("double"))).first()[0]
        return float(told or 0)

    for update in ("vtm_meta", "vtm", "transpose"):
        for steps in (1, 2, 5, 10, 20, 50, most):
            began = time.time()
            fit = sgd.fit(train, matrices.D, step=step, tol=tol, max_iter=steps, update=update)
            took = time.time() - began
            reached = right(fit.weights)
            if reached >= target or fit.steps < steps:
                break
            if took > 120:
                break
        out[update] = {"seconds": round(took, 3), "steps": fit.steps, "accuracy": round(reached, 4)}
    began = time.time()
    row = QUERIES["base_ml_logreg"](spark, sf_dir).first()
    out["library"] = {"seconds": round(time.time() - began, 3), "steps": 20, "accuracy": round(row.n_correct / row.n_test, 4)}
    return out


def partitions_sweep(spark: SparkSession, sf_dir: str, counts: tuple[int, ...] = (1, 2, 4, 8, 16), steps: int = 3) -> dict[int, float]:
    """Seconds of some steps by the number of partitions that hold the training chunks."""
    out = {}
    for parts in counts:
        chunks = matrices.doc_chunks(spark, sf_dir, partitions=parts)
        began = time.time()
        sgd.fit(chunks, matrices.D, max_iter=steps, tol=0)
        out[parts] = round(time.time() - began, 3)
        chunks.unpersist()
    return out


def chunk_length_sweep(spark: SparkSession, sf_dir: str, lengths: tuple[int, ...] = (16, 32, 64, 128, 256, 512, 1000)) -> dict[str, dict[str, float]]:
    """Seconds of a scan and bytes held by chunk length, as dense chunks, as sparse ones and as each chunk chooses."""
    slab = datasets.ocean(spark, sf_dir).where("t = 1").select("lon", "lat", F.col("s").alias("v"))
    width = datasets.table(spark, sf_dir, "events").agg(F.max("user_id")).first()[0] + 1
    out = {}
    for w in lengths:
        spec = datasets.ArraySpec((datasets.DimSpec("lon", 0, width, w), datasets.DimSpec("lat", 0, 144, min(w, 144))), (("v", "long"),))
        for mode in ("dense", "sparse", "auto"):
            chunks = stored(spark, sf_dir, f"sweep_{w}_{mode}", lambda: ingest.to_chunks(slab, spec, "v", mode))  # noqa: B023
            took = seconds(lambda: datasets.ChunkedArray.stored({"v": chunks}, spec).subarray({"lon": 0}, {"lon": width // 2}).filter("v", "v > 0").aggregate({"lat": 16}, "v"))  # noqa: B023
            held = ingest.stored_bytes(chunks).agg(F.sum("bytes"), F.count("*")).first()
            out[f"{w} {mode}"] = {"seconds": took, "bytes": held[0], "chunks": held[1]}
    return out


def shuffled(spark: SparkSession, sf_dir: str) -> dict[str, dict[str, int]]:
    """Exchanges of products, with and without stored co-partitioned tables, and of the vector forms."""
    names = ("matmul_local", "matmul_shuffle", "coo_matmul", "mxv_m_supp_part", "vtxm_m_supp_part", "vtxm_by_transpose_m_supp_part", "coo_vtxm_m_supp_part")
    return {n: exchanges(QUERIES[n](spark, sf_dir)) for n in names}


def main(sf_dir: str) -> None:
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    print(json.dumps({"ingest_seconds": round(ingested(spark, sf_dir), 1)}), flush=True)
    for measure in (shuffled, chunk_length_sweep, pagerank_steps, time_to_accuracy, partitions_sweep):
        print(json.dumps({measure.__name__: measure(spark, sf_dir)}), flush=True)


if __name__ == "__main__":
    main(sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.01")
