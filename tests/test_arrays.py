"""Array operators on small literal arrays."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from chunkgrid.functions import mapper
from chunkgrid.operators import arrays, blocks, graph, linalg, sgd
from chunkgrid.plans.array import ChunkedArray
from chunkgrid.plans.spec import ArraySpec, DimSpec
from chunkgrid.sources import ingest

SPEC = ArraySpec((DimSpec("x", -3, 8, 3, 1), DimSpec("y", 0, 8, 4, 1)), (("v", "long"),))


@pytest.fixture(scope="module")
def cells(spark):
    rng = np.random.default_rng(1)
    rows = [(int(x) - 3, int(y), int(x * 10 + y)) for x in range(8) for y in range(8) if rng.random() < 0.7]
    return spark.createDataFrame(rows, "x long, y long, v long").cache()


def _rows(df, *names):
    return sorted(tuple(r[n] for n in names) for r in df.collect())


def test_ids_round_trip(cells):
    there = ingest.addressed(cells, SPEC)
    assert _rows(there.select(*mapper.coords(SPEC, F.col("chunk_id"), F.col("off"))), "x", "y") == _rows(cells, "x", "y")


@pytest.mark.parametrize("mode", ["auto", "dense", "sparse", "super", "offset"])
def test_pack_unpack(cells, mode):
    back = ingest.to_cells(ingest.to_chunks(cells, SPEC, "v", mode), SPEC, "v")
    assert _rows(back, "x", "y", "v") == _rows(cells, "x", "y", "v")


def test_empty_array(spark):
    none = spark.createDataFrame([], "x long, y long, v long")
    assert ingest.to_chunks(none, SPEC, "v").count() == 0


def test_lazy_is_eager(cells):
    for lazy in (True, False):
        a = ChunkedArray.of(cells, SPEC, lazy).subarray({"x": -2, "y": 1}, {"x": 3, "y": 6}).filter("v", "v > 20").subarray({"x": -1}, {"x": 9})
        assert _rows(a.materialize("v"), "x", "y", "v") == [t for t in _rows(cells, "x", "y", "v") if -1 <= t[0] <= 3 and 1 <= t[1] <= 6 and t[2] > 20]


def test_focal_both_ways(cells):
    near = _rows(arrays.focal_by_overlap(cells, SPEC, "v", 1), "x", "y", "sum", "n")
    assert near == _rows(arrays.focal_by_exchange(cells, ["x", "y"], ["x", "y"], "v", 1), "x", "y", "sum", "n")


@pytest.mark.parametrize("direction", [{"x": 1}, {"y": 1}, {"x": 1, "y": 1}, {"x": -1}])
def test_async_reaches_sync(cells, direction):
    full = _rows(arrays.accumulate(cells, SPEC, "v", direction), "x", "y", "running")
    assert full == _rows(arrays.accumulate(cells, SPEC, "v", direction, "async", 8), "x", "y", "running")
    if len(direction) == 1:
        assert full != _rows(arrays.accumulate(cells, SPEC, "v", direction, "async", 0), "x", "y", "running")


@pytest.mark.parametrize("mode", ["auto", "dense", "sparse", "super", "offset"])
@pytest.mark.parametrize("size", [4, (3, 5)])
def test_matrix_products(spark, mode, size):
    rng = np.random.default_rng(2)
    a, b = rng.integers(-3, 4, (9, 7)), rng.integers(0, 4, (7, 5))
    frame = lambda m: spark.createDataFrame([(int(i), int(j), int(m[i, j])) for i, j in zip(*np.nonzero(m))], "row long, col long, v long")
    told = lambda m: sorted((int(i), int(j), int(m[i, j])) for i, j in zip(*np.nonzero(m)))
    one = blocks.Matrix.of(frame(a), 9, 7, size, mode)
    other = blocks.Matrix.of(frame(b), 7, 5, size if isinstance(size, int) else (5, 2), mode)
    assert _rows(one.cells(), "row", "col", "v") == told(a)
    assert _rows(one.matmul(other), "row", "col", "v") == told(a @ b)
    assert _rows(one.gram(), "row", "col", "v") == told(a.T @ a) == _rows(linalg.gram(frame(a)).where("v <> 0"), "row", "col", "v")
    assert _rows(one.transposed().cells(), "row", "col", "v") == told(a.T)
    x = spark.createDataFrame([(j, j + 2) for j in range(7) if j != 3], "idx long, v long")
    dense = np.array([j + 2 if j != 3 else 0 for j in range(7)])
    hit = (a != 0) @ (dense != 0) > 0
    assert dict(_rows(one.times(x), "idx", "v")) == {i: int(v) for i, v in enumerate(a @ dense) if hit[i]}
    assert dict(_rows(one.transposed().under(x), "idx", "v")) == {i: int(v) for i, v in enumerate(a @ dense) if hit[i]}
    c = rng.integers(0, 3, (9, 7))
    second = blocks.Matrix.of(frame(c), 9, 7, size, mode)
    for op, want in (("add", a + c), ("sub", a - c), ("product", a * c)):
        assert _rows(blocks.elementwise(one, second, op), "row", "col", "v") == told(want)
    both = blocks.both_valid(one, second).first()
    assert both.candidates == (a != 0).sum() and both.performed == ((a != 0) & (c != 0)).sum()


def test_pagerank_forms(spark):
    edges = spark.createDataFrame([(0, 1), (1, 2), (2, 0), (3, 0), (3, 4)], "src long, dst long")  # 4 dangles, 5 stands alone
    for dangling in ("drop", "uniform"):
        got = [[r.rank for r in graph.pagerank(edges, 6, form, iters=8, dangling=dangling).orderBy("v").collect()] for form in ("bits", "weighted", "join", "triplet")]
        assert np.allclose(got, got[0])
        if dangling == "uniform":
            assert abs(sum(got[0]) - 1) < 1e-9


def test_update_forms_agree(spark):
    rng = np.random.default_rng(3)
    x = (rng.random((40, 6)) < 0.5).astype(float)
    cells = spark.createDataFrame([(int(i), int(j), 1.0) for i, j in zip(*np.nonzero(x))], "row long, col long, v double")
    y = spark.createDataFrame([(i, int(x[i, 0] + x[i, 1] > 0.5)) for i in range(40)], "row long, y int")
    chunks = sgd.cached(sgd.training_chunks(cells, y, 4, 3))
    fits = [sgd.fit(chunks, 6, max_iter=3, tol=0, update=u).weights for u in ("vtm_meta", "vtm", "transpose")]
    assert np.allclose(fits[0], fits[1]) and np.allclose(fits[0], fits[2])
    ids = chunks.select("chunk_id", "p_id", "r_id", "parts").collect()
    assert len({r.chunk_id for r in ids}) == len(ids) and all(r.chunk_id % r.parts == r.p_id and r.chunk_id // r.parts == r.r_id for r in ids)


@pytest.mark.parametrize("mode", ["auto", "dense", "sparse", "super", "offset"])
def test_masks_on_chunks_of_any_mode(cells, mode):
    two = ArraySpec(SPEC.dims, (("v", "long"), ("w", "long")))
    both = cells.withColumn("w", F.when(F.col("v") % 3 != 0, F.col("v") * 2))
    a = ChunkedArray.of(both, two, mode=mode).filter("w", "w >= 20 and w < 100").subarray({"x": -2}, {"x": 2})
    want = [(x, y, v, 2 * v) for x, y, v in _rows(cells, "x", "y", "v") if v % 3 and 20 <= 2 * v < 100 and -2 <= x <= 2]
    assert _rows(a.materialize("v", "w"), "x", "y", "v", "w") == want
    assert _rows(a.materialize("v"), "x", "y", "v") == [t[:3] for t in want]
    assert sum(r.n_valid for r in a.mask().collect()) == len(want)
    assert _rows(a.filter("v", lambda v: v % 2 == 0).aggregate({"x": 1}, "v"), "x", "total") == sorted(
        (x, sum(t[2] for t in want if t[0] == x and t[2] % 2 == 0)) for x in {t[0] for t in want if t[2] % 2 == 0})
    assert _rows(ChunkedArray.of(cells, SPEC, mode=mode).with_mask(a.mask()).materialize("v"), "x", "y", "v") == [t[:3] for t in want]


def test_joins_of_masks(cells):
    left, right = ChunkedArray.of(cells, SPEC).filter("v", "v > 30"), ChunkedArray.of(cells, SPEC).filter("v", "v < 50")
    rows = _rows(cells, "x", "y", "v")
    assert _rows(left.join(right, "and"), "x", "y", "v", "v_r") == [(x, y, v, v) for x, y, v in rows if 30 < v < 50]
    assert _rows(left.join(right, "or").fillna(-1), "x", "y", "v", "v_r") == [(x, y, v if v > 30 else -1, v if v < 50 else -1) for x, y, v in rows]


def test_cell_and_conditions(cells):
    a = ChunkedArray.of(cells, SPEC)
    x, y, v = _rows(cells, "x", "y", "v")[7]
    assert _rows(a.cell("v", {"x": x, "y": y}), "x", "y", "v") == [(x, y, v)]
    with pytest.raises(ValueError, match="comparison"):
        a.filter("v", "v like 'x'")


def test_focal_leaves_dimensions_without_overlap_apart(spark):
    spec = ArraySpec((DimSpec("x", 0, 6, 3, 1), DimSpec("img", 0, 4, 2)), (("v", "long"),))
    cells = spark.createDataFrame([(x, i, 10 * i + x) for x in range(6) for i in range(4) if (x + i) % 4], "x long, img long, v long")
    got = _rows(arrays.focal_by_overlap(cells, spec, "v", 1), "x", "img", "sum", "n")
    assert got == _rows(arrays.focal_by_exchange(cells, ["x", "img"], ["x"], "v", 1), "x", "img", "sum", "n")


def test_rechunk_and_offsets(cells):
    chunks = ingest.to_chunks(cells, SPEC, "v", "sparse")
    new = SPEC.rechunk({"x": 8, "y": 2})
    assert _rows(ingest.to_cells(ingest.rechunked(chunks, SPEC, new, "v"), new, "v"), "x", "y", "v") == _rows(cells, "x", "y", "v")
    few = ingest.to_chunks(cells.where("v > 70"), SPEC.rechunk({"x": 32, "y": 32}), "v", "sparse")
    small = ingest.with_offsets(few)
    assert {r.mode for r in small.collect()} == {3}
    assert _rows(ingest.to_cells(small, SPEC.rechunk({"x": 32, "y": 32}), "v"), "x", "y", "v") == [t for t in _rows(cells, "x", "y", "v") if t[2] > 70]


def test_access_follows_mode_and_number():
    from chunkgrid.functions import bitmask, chunk

    rng = np.random.default_rng(4)
    off = np.sort(rng.choice(16384, 3000, replace=False))
    values = rng.integers(0, 99, 3000)
    assert [chunk.access(2, 3000, m) for m in range(4)] == ["direct", "random", "random", "random"]
    assert [chunk.access(2000, 3000, m) for m in range(4)] == ["direct", "scan", "scan", "scan"]
    for mode in range(4):
        row = chunk.encode(off, values, 16384, mode)
        row = {k: v.view(np.int64) if k in ("words", "upper") and v is not None else v for k, v in row.items()}
        for some in (np.array([5, 700, 2999]), np.arange(0, 3000, 2)):
            assert (chunk.values_at(row, off[some]) == values[some]).all()
    assert bitmask.words_touched("milestone", 64 * 65) == 1


def test_many_runs_of_chunks(spark):
    """A box that leaves out most of one dimension is many runs; the predicate must not be as deep as they are many."""
    ids = spark.range(5000).withColumnRenamed("id", "chunk_id")
    for count in (1, 2, 7, 999, 1000):
        runs = [(5 * k, 5 * k + (k % 2)) for k in range(count)]
        got = [r.chunk_id for r in ids.where(mapper.in_runs(F.col("chunk_id"), runs)).orderBy("chunk_id").collect()]
        assert got == [c for a, b in runs for c in range(a, b + 1)]


@pytest.mark.parametrize("dense", [False, True])
@pytest.mark.parametrize("kind", ["long", "double"])
def test_gram_by_pieces(spark, monkeypatch, dense, kind):
    """Large results are summed where they are made: no exchange stands above the products, and every sum is right."""
    monkeypatch.setattr(blocks, "TILE", 8)
    rng = np.random.default_rng(5)
    m = rng.integers(-9, 10, (23, 45)) * (1 if dense else rng.random((23, 45)) < 0.15)
    m[:, 20:30] = 0
    rows = [(int(i), int(j), m[i, j].item() if kind == "long" else float(m[i, j])) for i, j in zip(*np.nonzero(m), strict=True)]
    a = blocks.Matrix.of(spark.createDataFrame(rows, f"row long, col long, v {kind}").repartition(3), 23, 45, 4)
    g = m.T @ m
    told = sorted((int(i), int(j), float(g[i, j])) for i, j in zip(*np.nonzero(g), strict=True))
    out = a.gram()
    assert sorted((r.row, r.col, float(r.v)) for r in out.collect()) == told
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "HashAggregate" not in plan.split("MapInArrow")[0]
    assert sorted((r.row, r.col, float(r.v)) for r in a.gram(local=False).collect()) == told
