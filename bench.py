"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]: one JSON line."""

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

RASTER = ("q1_avg", "q2_regrid", "q3_cond_avg", "q4_select", "q5_density")
HEADLINE = (
    *(f"{q}{r}" for q in RASTER for r in ("", "_range")), *(f"base_{kind}_{q[:2]}{r}" for kind in ("dense", "sql") for q in RASTER for r in ("", "_range")), "base_tile_q2",
    *(f"q5_{kind}_k{k}" for kind in ("lazy", "eager") for k in (1, 3, 5)), "chunk_sweep_sizes",
    *(f"{kind}{form}_{m}" for m in ("m_supp_part", "m_order_part", "m_emb") for kind in ("", "coo_", "csc_") for form in ("mxv", "vtxm")), "vtxm_by_transpose_m_supp_part", "mxv_m_stretch",
    "matmul_local", "matmul_shuffle", "coo_matmul", "lib_matmul", "mtm_m_emb", "coo_gram", "csc_mtm",
    "pagerank_bitmask", "pagerank_weighted", "base_pagerank_join", "base_pagerank_triplet", "pagerank_bitmask_g_cust_part",
    "gd_logistic", "sgd_transpose_form", "sgd_opt1", "sgd_opt2", "sgd_accuracy", "base_ml_logreg",
)


def main() -> None:
    from pyspark.sql import SparkSession

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = (
        SparkSession.builder.master(f"local[{os.environ.get('BENCH_CPUS', '8')}]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from chunkgrid.workloads import QUERIES

    from chunkgrid.workloads import metrics

    QUERIES["agg_all"](spark, sf_dir).collect()  # warm-up
    # what is ingested is stored before any query is timed
    ingest = round(metrics.ingested(spark, sf_dir), 3)
    print("ingest", ingest, file=sys.stderr, flush=True)
    took, failed = {}, {}
    for name in HEADLINE:
        began = time.time()
        try:
            QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
            took[name] = round(time.time() - began, 3)
        except Exception as e:  # did not finish: said so, and the others still count
            failed[name] = str(e)[:200]
        print(name, round(time.time() - began, 1), file=sys.stderr, flush=True)
        spark.catalog.clearCache()
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "ingest_seconds": ingest, "sf": sf_dir.rsplit("sf", 1)[-1]} | ({"did_not_finish": failed} if failed else {})))


if __name__ == "__main__":
    main()
