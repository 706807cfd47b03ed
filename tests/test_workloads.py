"""Some workloads against their SQL on the smallest tables, the golden average, plans, and what may import what."""

import ast
import importlib
import inspect
import math
import os
import re
from pathlib import Path

import pytest

SF = "/root/testdata/sf0.001"
ROOT = Path(__file__).parent.parent
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no test tables here")


def _plain(v):
    return float(f"{v:.9g}") if isinstance(v, float) and not math.isnan(v) else v


@pytest.mark.parametrize("name", ["q1_avg_range", "q2_regrid", "q4_polygon_geom", "q5_density_range", "lazy_mask_chain", "focal_mean", "accumulate_diagonal", "rank_milestone", "native_bitmap_count", "mxv_m_supp_part", "pr_transition", "win_session"])
def test_against_sql(spark, name):
    import duckdb

    from chunkgrid.workloads import ORACLES, QUERIES

    con = duckdb.connect()
    for p in Path(SF).glob("*.parquet"):
        con.execute(f"create view {p.stem} as select * from '{p}'")
    frame = QUERIES[name](spark, SF)
    columns = sorted(frame.columns)
    got = sorted((tuple(_plain(r[c]) for c in columns) for r in frame.collect()), key=repr)
    told = con.execute(ORACLES[name])
    names = [d[0] for d in told.description]
    assert sorted(names) == columns
    assert got == sorted((tuple(_plain(dict(zip(names, r, strict=True))[c]) for c in columns) for r in told.fetchall()), key=repr)


WHOLE = ["rank_naive", "scan_delta", "rank_vectorised", "rank_milestone", "select_kth", "words_touched", "sink_roundtrip", "udtf_cells"]


@pytest.mark.parametrize("name", WHOLE)
def test_whole_table(spark, name):
    from chunkgrid.sources.datasets import sky
    from chunkgrid.workloads import QUERIES

    test_against_sql(spark, name)
    if name != "words_touched":
        assert QUERIES[name](spark, SF).count() == sky(spark, SF).count()


def test_golden_average(spark):
    import __spark_entry__ as entry

    row = entry.entry(spark).first()
    assert row.n == 2763 and abs(row.avg_g - 6450516.601158162) < 1e-6


def test_box_is_pushed_down(spark):
    from chunkgrid.functions import mapper
    from chunkgrid.sources import datasets, ingest

    spec = datasets.sky_spec(spark, SF)
    path = f"/tmp/checkpoints/test-{os.getpid()}"
    ingest.save(datasets.sky(spark, SF), spec, path)
    cells, loaded = ingest.load(spark, path)
    assert loaded == spec
    plan = cells.where(mapper.in_runs(cells["chunk_id"], mapper.chunks_in_box(spec, datasets.BOX_LO, datasets.BOX_HI)))._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [" in plan and "chunk_id" in plan.split("PushedFilters: ")[1].split("]")[0]


def test_only_the_entry_knows_the_pipeline_operators():
    for p in (ROOT / "chunkgrid").rglob("*.py"):
        if "llm" not in p.parts:
            assert not re.search(r"chunkgrid\.llm|from \.*llm|corpus_pipeline", p.read_text()), p


def test_array_queries_read_stored_chunks(spark):
    from chunkgrid.workloads import QUERIES

    for name in ("q1_avg_range", "q2_regrid", "q3_cond_avg", "q4_select", "q5_density_range"):
        plan = QUERIES[name](spark, SF)._jdf.queryExecution().executedPlan().toString()
        assert "words" in plan and "payload" in plan or "q5" in name and "words" in plan, name
        assert "l_partkey" not in plan, name
        if name.endswith("_range"):
            assert "chunk_id" in plan.split("PushedFilters: ")[1].split("]")[0], name


def test_gram_matrix_of_triples(spark):
    test_against_sql(spark, "coo_mtm")


def test_names_taken_from_modules_exist():
    """A query's lambda finds out only when it runs that a function is gone."""
    for p in [*(ROOT / "chunkgrid").rglob("*.py"), *ROOT.glob("*.py")]:
        tree, modules = ast.parse(p.read_text()), {}
        for n in ast.walk(tree):
            if isinstance(n, ast.ImportFrom) and not n.level and (n.module or "").split(".")[0] == "chunkgrid":
                home = importlib.import_module(n.module)
                for a in n.names:
                    if not hasattr(home, a.name):
                        importlib.import_module(f"{n.module}.{a.name}")
                    if inspect.ismodule(getattr(home, a.name)):
                        modules[a.asname or a.name] = getattr(home, a.name)
        for n in ast.walk(tree):
            if isinstance(n, ast.Attribute) and isinstance(n.value, ast.Name) and n.value.id in modules:
                assert hasattr(modules[n.value.id], n.attr), f"{p}:{n.lineno} {n.value.id}.{n.attr}"


def test_library_baseline_after_tags_and_observations(spark):
    """Both stay in the session, which must not be sent to tasks then."""
    from pyspark.sql import Observation
    from pyspark.sql import functions as F

    from chunkgrid.workloads import QUERIES

    own = spark.newSession()
    own.addTag("before")
    own.clearTags()
    seen = Observation("rows")
    own.range(3).observe(seen, F.count("*").alias("n")).collect()
    assert seen.get == {"n": 3}
    (row,) = QUERIES["base_ml_logreg"](own, SF).collect()
    assert row.n_test == own.read.parquet(f"{SF}/documents.parquet").where("doc_id % 5 = 0").count()
    assert row.n_correct > 0.9 * row.n_test


def test_masks_are_not_broadcast(spark):
    """Spark takes a list of words for one word: it would send gigabytes of masks to the driver and every task."""
    from chunkgrid.workloads import QUERIES

    own = spark.newSession()
    own.conf.set("spark.sql.autoBroadcastJoinThreshold", "100m")
    for name in ("mask_and", "mask_andnot"):
        assert "Broadcast" not in QUERIES[name](own, SF)._jdf.queryExecution().executedPlan().toString(), name
        test_against_sql(spark, name)


def test_library_product_without_pickling(spark):
    from chunkgrid.workloads import QUERIES

    test_against_sql(spark, "lib_matmul")
    lines = QUERIES["lib_matmul"](spark, SF)._jdf.queryExecution().toRdd().toDebugString()
    assert "PythonRDD" not in lines


def test_gram_stores_row_blocks_alone(spark):
    from chunkgrid.workloads import QUERIES

    own = spark.newSession()
    own.conf.set("spark.sql.shuffle.partitions", "3")
    QUERIES["mtm_m_follow"](own, SF)
    names = [t.name for t in own.catalog.listTables() if t.name.startswith("cg_m_follow_by") and t.name.endswith("_3")]
    assert [n.split("_")[4] for n in names] == ["row"]
    test_against_sql(own, "mtm_m_follow")
