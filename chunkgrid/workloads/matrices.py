"""Matrix, graph and learning workloads, with their baselines."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chunkgrid.operators import baselines, blocks, graph, linalg, sgd
from chunkgrid.sources import datasets, ingest
from chunkgrid.sources.datasets import GRAPH_SQL, MATRIX_SQL, VECTOR_SQL, VERTICES_SQL
from chunkgrid.workloads.registry import query

M1, M2 = MATRIX_SQL["m_supp_part"], MATRIX_SQL["m_follow"]


def _vector(m: DataFrame, side: str) -> DataFrame:
    return m.select(F.col(side).alias("idx")).distinct().withColumn("v", datasets.vector_value(F.col("idx")))


# ---- element-wise -----------------------------------------------------------------------------------


_B = "b as (select row, col, v * 2 as w from m where v % 3 <> 0)"
_ELEMENT = {
    "mat_add": ("add", f"with {M1}, {_B} select * from (select row, col, cast(coalesce(v, 0) + coalesce(w, 0) as bigint) as v from m full join b using (row, col)) where v <> 0"),
    "mat_sub": ("sub", f"with {M1}, {_B} select * from (select row, col, cast(coalesce(v, 0) - coalesce(w, 0) as bigint) as v from m full join b using (row, col)) where v <> 0"),
    "mat_hadamard": ("product", f"with {M1}, {_B} select row, col, v * w as v from m join b using (row, col)"),
}


def _two(s: SparkSession, d: str) -> tuple[blocks.Matrix, blocks.Matrix]:
    a = datasets.matrix(s, d, "m_supp_part")
    rows, cols = (x.size for x in a.spec.dims)
    return a, blocks.Matrix.of(a.cells().where("v % 3 <> 0").withColumn("v", F.col("v") * 2), rows, cols, a.lengths)


for _name, (_op, _sql) in _ELEMENT.items():
    query(_name, _sql)(lambda s, d, op=_op: blocks.elementwise(*_two(s, d), op))
query("mat_scale", f"with {M1} select row, col, v * 7 as v from m")(lambda s, d: linalg.scale(datasets.matrix(s, d, "m_supp_part").cells(), 7))
query("transpose", f"with {M1} select col as row, row as col, v from m")(lambda s, d: datasets.matrix(s, d, "m_supp_part").transposed().cells())


@query("vec_transpose_noop", f"with {M1} select distinct col as idx, {VECTOR_SQL.format('col')} as v from m")
def _(s: SparkSession, d: str) -> DataFrame:
    vec = linalg.Vec(_vector(datasets.m_supp_part(s, d), "col"))
    return vec.T.T.rows


# ---- products ------------------------------------------------------------------------------------------


_MATMUL = f"with {M1}, f as (select row as k, col as col2, v as w from ({M2[6:-1]})) select row, col2 as col, cast(sum(v * w) as bigint) as v from m join f on col = k group by 1, 2"
for _strategy in ("shuffle", "local"):
    query(f"matmul_{_strategy}", _MATMUL)(lambda s, d, st=_strategy: datasets.matrix(s, d, "m_supp_part").matmul(datasets.matrix(s, d, "m_follow"), st == "local"))
query("matmul_broadcast", _MATMUL)(lambda s, d: linalg.broadcast_matmul(datasets.m_supp_part(s, d), datasets.m_follow(s, d)))
query("coo_matmul", _MATMUL)(lambda s, d: linalg.coo_matmul(datasets.m_supp_part(s, d), datasets.m_follow(s, d)))
query("matmul_minplus", _MATMUL.replace("cast(sum(v * w) as bigint)", "min(v + w)"))(lambda s, d: linalg.coo_matmul(datasets.m_supp_part(s, d), datasets.m_follow(s, d), lambda x, y: x + y, F.min))


def _vector_products(name: str) -> None:
    make, sql = datasets.MATRICES[name], MATRIX_SQL[name]
    mx = f"with {sql} select row as idx, cast(sum(v * {VECTOR_SQL.format('col')}) as bigint) as v from m group by 1"
    xm = f"with {sql} select col as idx, cast(sum(v * {VECTOR_SQL.format('row')}) as bigint) as v from m group by 1"
    query(f"mxv_{name}", mx)(lambda s, d: datasets.matrix(s, d, name).times(datasets.matrix_vector(s, d, name, "col")))
    query(f"vtxm_{name}", xm)(lambda s, d: datasets.matrix(s, d, name).under(datasets.matrix_vector(s, d, name, "row")))
    query(f"coo_mxv_{name}", mx)(lambda s, d: linalg.coo_mv(make(s, d), datasets.matrix_vector(s, d, name, "col")))
    query(f"coo_vtxm_{name}", xm)(lambda s, d: linalg.coo_vm(datasets.matrix_vector(s, d, name, "row"), make(s, d)))


    query(f"csc_mxv_{name}", mx)(lambda s, d: baselines.csc_mv(make(s, d), datasets.matrix_vector(s, d, name, "col")))
    query(f"csc_vtxm_{name}", xm)(lambda s, d: baselines.csc_vm(datasets.matrix_vector(s, d, name, "row"), make(s, d)))
    query(f"vtxm_by_transpose_{name}", xm)(lambda s, d: datasets.matrix(s, d, name).transposed().times(datasets.matrix_vector(s, d, name, "row")))


for _name in datasets.MATRICES:
    _vector_products(_name)


def _gram_sql(name: str) -> str:
    return f"with {MATRIX_SQL[name]} select a.col as row, b.col as col, cast(sum(a.v * b.v) as bigint) as v from m a join m b on a.row = b.row group by 1, 2"


for _name in ("m_supp_part", "m_emb", "m_follow", "m_order_part", "m_stretch"):
    query(f"mtm_{_name}", _gram_sql(_name))(lambda s, d, n=_name: datasets.matrix(s, d, n, by_col=False).gram())
query("coo_gram", _gram_sql("m_emb"))(lambda s, d: linalg.gram(datasets.m_emb(s, d)))
query("coo_mtm", _gram_sql("m_emb"))(lambda s, d: linalg.coo_matmul(linalg.transpose(m := datasets.m_emb(s, d)), m))


@query("mxv_offsets", f"with {M2} select row as idx, cast(sum(v * {VECTOR_SQL.format('col')}) as bigint) as v from m group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    """M x on chunks whose masks were changed for offset arrays, as for matrices that don't change."""
    m = datasets.matrix(s, d, "m_follow")
    rows, cols = (x.size for x in m.spec.dims)
    return blocks.Matrix.of(m.cells(), rows, cols, 128, "offset").times(datasets.matrix_vector(s, d, "m_follow", "col"))


@query("products_avoided", f"with {M1}, {_B} select (select count(*) from m) as candidates, count(*) as performed from m join b using (row, col)")
def _(s: SparkSession, d: str) -> DataFrame:
    return blocks.both_valid(*_two(s, d))


# ---- graphs ---------------------------------------------------------------------------------------------


for _name, (_make, _) in datasets.GRAPHS.items():
    query(f"pr_out_weight_{_name}", f"with {GRAPH_SQL[_name]} select src, round(1.0::double / count(*), 9) as w from g group by 1")(lambda s, d, mk=_make: graph.out_weight(mk(s, d)).withColumn("w", F.round("w", 9)))


@query("graph_chunks", f"with {GRAPH_SQL['g_part']} select src, dst from g")
def _(s: SparkSession, d: str) -> DataFrame:
    n = datasets.vertices(s, d, "g_part")
    return ingest.to_cells(graph.from_edges(datasets.g_part(s, d), n), graph.adjacency_spec(n), None).select("src", "dst")


@query("graph_weighted", f"with {GRAPH_SQL['g_part']}, o as (select src, count(*) as n from g group by 1) select g.src, dst, round(1.0::double / n, 9) as w from g join o using (src)")
def _(s: SparkSession, d: str) -> DataFrame:
    n = datasets.vertices(s, d, "g_part")
    edges = graph.transition(datasets.g_part(s, d)).select(F.col("row").alias("dst"), F.col("col").alias("src"), F.col("v").alias("w"))
    spec = graph.ArraySpec(graph.adjacency_spec(n).dims, (("w", "double"),))
    return ingest.to_cells(graph.weighted(edges, n), spec, "w").select("src", "dst", F.round("w", 9).alias("w"))


@query("pr_transition", f"with {GRAPH_SQL['g_part']}, o as (select src, count(*) as n from g group by 1) select dst as row, src as col, round(1.0::double / n, 9) as v from g join o using (src)")
def _(s: SparkSession, d: str) -> DataFrame:
    return graph.transition(datasets.g_part(s, d)).withColumn("v", F.round("v", 9))


query("graph_mode_sizes")(lambda s, d: graph.mode_sizes(datasets.g_part(s, d), datasets.vertices(s, d, "g_part")))
query("graph_bits_vs_weights", f"with {GRAPH_SQL['g_part']}, c as (select dst // 128 as bd, src // 128 as bs, count(*) as v from g group by 1, 2) select cast(sum(2048) as bigint) as mask_bytes, cast(sum(2048 + v * 8) as bigint) as weighted_bytes from c")(
    lambda s, d: graph.from_edges(datasets.g_part(s, d), datasets.vertices(s, d, "g_part"), "sparse").agg(F.sum(F.size("words") * 8).cast("long").alias("mask_bytes"), F.sum(F.size("words") * 8 + F.col("n_valid") * 8).cast("long").alias("weighted_bytes"))
)


def pagerank_sql(name: str, rounds: int = 20) -> str:
    """Unrolled rounds; a vertex without in-edges keeps the base term."""
    out = f"with {GRAPH_SQL[name]}, n as (select {VERTICES_SQL[name]} as n), o as materialized (select src, 1.0::double / count(*) as w from g group by 1), vs as materialized (select unnest(range(n)) as v from n), p0 as materialized (select v, 1.0::double / n as rank from vs, n)"
    for k in range(1, rounds + 1):
        out += f", p{k} as materialized (select vs.v, coalesce(y, 0) * 0.85 + 0.15 / n as rank from vs cross join n left join (select dst, sum(rank * w) as y from g join o on g.src = o.src join p{k - 1} on v = g.src group by 1) s on s.dst = vs.v)"
    return out + f" select v, round(rank, 9) as rank from p{rounds}"


def _ranks(name: str, form: str):  # noqa: ANN202
    return lambda s, d: graph_ranks(s, d, name, form).select("v", F.round("rank", 9).alias("rank"))


def graph_ranks(s: SparkSession, d: str, name: str, form: str, **options) -> DataFrame:  # noqa: ANN003
    """PageRank over stored edges, or for bits over stored chunks in buckets of their source block."""
    n, edges = datasets.vertices(s, d, name), datasets.graph(s, d, name)
    if form == "bits":
        return graph.pagerank_on(datasets.graph_chunks(s, d, name), graph.out_weight(edges), n, **options)
    return graph.pagerank(edges, n, form, **options)


for _name in ("g_part", "g_supp", "g_cust_part"):
    query("pagerank_bitmask" if _name == "g_part" else f"pagerank_bitmask_{_name}", pagerank_sql(_name))(_ranks(_name, "bits"))
for _form, _name in (("weighted", "pagerank_weighted"), ("join", "base_pagerank_join"), ("triplet", "base_pagerank_triplet")):
    query(_name, pagerank_sql("g_part"))(_ranks("g_part", _form))


@query("topk_rank", f"select * from ({pagerank_sql('g_supp')}) order by rank desc, v limit 10")
def _(s: SparkSession, d: str) -> DataFrame:
    return _ranks("g_supp", "bits")(s, d).orderBy(F.col("rank").desc(), "v").limit(10)


# ---- gradient descent -------------------------------------------------------------------------------------


D = 256
_DOC = "dm as materialized (select distinct doc_id as row, cast(('0x' || substr(md5(w), 1, 4)) as bigint) % 256 as col from (select doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) as w from documents)), y as (select doc_id as row, case when lang = 'en' then 1 else 0 end as y from documents)"


def sgd_sql(steps: int, h: str = "1 / (1 + exp(-z))", rows: str = "true", last: str = "select j, round(w, 6) as w from w{k}") -> str:
    out = f"with {_DOC}, t as materialized (select * from y where {rows}), n as (select count(*) as n from t), w0 as (select unnest(range({D})) as j, 0.0::double as w)"
    for k in range(1, steps + 1):
        out += f", r{k} as materialized (select t.row, {h} - y as r from t join (select t.row, coalesce(sum(w), 0) as z from t left join dm on dm.row = t.row left join w{k - 1} on j = col group by 1) zz using (row))"
        out += f", w{k} as materialized (select j, w - 0.6 * coalesce(g, 0) / n as w from w{k - 1} cross join n left join (select col, sum(r) as g from dm join r{k} using (row) group by 1) gg on col = j)"
    return out + " " + last.format(k=steps)


def doc_chunks(s: SparkSession, d: str, test: bool | None = None, partitions: int = 4, rows_per_chunk: int = 64) -> DataFrame:
    y, m = datasets.y_lang(s, d), datasets.m_doc(s, d, D).withColumn("v", F.lit(1.0))
    if test is not None:
        y = y.where((F.col("row") % 5 == 0) if test else (F.col("row") % 5 != 0))
    return sgd.cached(sgd.training_chunks(m, y, rows_per_chunk, partitions))


def _weights(s: SparkSession, fit: sgd.Fit) -> DataFrame:
    return s.createDataFrame(pa.table({"j": pa.array(np.arange(len(fit.weights)), pa.int64()), "w": pa.array(np.round(fit.weights, 6) + 0.0)}))


for _name, _update in (("gd_logistic", "vtm_meta"), ("sgd_opt2", "vtm_meta"), ("sgd_opt1", "vtm"), ("sgd_transpose_form", "transpose")):
    query(_name, sgd_sql(3))(lambda s, d, u=_update: _weights(s, sgd.fit(doc_chunks(s, d), D, max_iter=3, tol=0, update=u)))
query("sgd_least_squares", sgd_sql(3, "z").replace("0.6 *", "0.01 *"))(lambda s, d: _weights(s, sgd.fit(doc_chunks(s, d), D, max_iter=3, tol=0, link="identity", step=0.01)))
query("sgd_minibatch")(lambda s, d: _weights(s, sgd.fit(doc_chunks(s, d), D, batch=2, max_iter=10)))
query("sgd_single")(lambda s, d: _weights(s, sgd.fit(doc_chunks(s, d, rows_per_chunk=1), D, batch=64, max_iter=10)))
query("sgd_parallel")(lambda s, d: _weights(s, sgd.fit(doc_chunks(s, d), D, combine="model", max_iter=10)))
query("sgd_adagrad")(lambda s, d: _weights(s, sgd.fit(doc_chunks(s, d), D, step=0.1, step_rule="adagrad", max_iter=10)))


@query("sgd_chunk_ids", "select true as ids_unique, true as inverse_holds, (select count(*) from documents) as n_rows")
def _(s: SparkSession, d: str) -> DataFrame:
    """What holds for the ids whatever the partitions: unique, and mod and div give partition and count back."""
    c = doc_chunks(s, d, partitions=3)
    inverse = (F.pmod(F.col("chunk_id"), F.col("parts")) == F.col("p_id")) & (F.call_function("div", F.col("chunk_id"), F.col("parts").cast("long")) == F.col("r_id"))
    return c.agg((F.count("*") == F.count_distinct("chunk_id")).alias("ids_unique"), F.bool_and(inverse).alias("inverse_holds"), F.sum(F.size("rows")).alias("n_rows"))


@query("sgd_sample_chunks", "select true as known_ids, true as repeatable, true as steps_differ, true as share_kept")
def _(s: SparkSession, d: str) -> DataFrame:
    """What holds for random draws: ids exist, one seed draws the same, steps draw differently, one of four or the rest of a run is drawn."""
    c = doc_chunks(s, d, rows_per_chunk=4)
    draw = lambda step: sgd.sampled(c, step, 4, seed=7).select("chunk_id")
    one, again, next_ = draw(0), draw(0), draw(1)
    per = c.groupBy("p_id").agg(F.count("*").alias("n")).agg(F.sum(F.floor(F.col("n") / 4)).alias("low"), F.sum(F.ceil(F.col("n") / 4)).alias("high"))
    count = lambda f, name: f.agg(F.count("*").alias(name))
    told = count(one.join(c, "chunk_id", "left_anti"), "unknown").join(count(one.join(again, "chunk_id", "full").where(one["chunk_id"].isNull() | again["chunk_id"].isNull()), "apart")).join(count(one.join(next_, "chunk_id", "left_anti"), "changed")).join(count(one, "drawn")).join(per)
    return told.select((F.col("unknown") == 0).alias("known_ids"), (F.col("apart") == 0).alias("repeatable"), (F.col("changed") > 0).alias("steps_differ"), F.col("drawn").between(F.col("low"), F.col("high")).alias("share_kept"))


@query("sgd_accuracy", sgd_sql(5, rows="row % 5 <> 0", last="select count(*) as n_test, cast(sum(case when (z > 0) = (y = 1) then 1 else 0 end) as bigint) as n_correct from (select y.row, any_value(y) as y, coalesce(sum(w), 0) as z from y left join dm on dm.row = y.row left join w{k} on j = col where y.row % 5 = 0 group by 1)"))
def _(s: SparkSession, d: str) -> DataFrame:
    fit = sgd.fit(doc_chunks(s, d, test=False), D, max_iter=5, tol=0)
    told = sgd.predict(doc_chunks(s, d, test=True), fit.weights)
    return told.agg(F.count("*").alias("n_test"), F.sum(((F.col("score") > 0) == (F.col("y") == 1)).cast("long")).alias("n_correct"))


@query("sgd_plant_accuracy")
def _(s: SparkSession, d: str) -> DataFrame:
    cells = datasets.table(s, d, "embeddings").select(F.col("vec_id").alias("row"), F.posexplode("embedding").alias("col", "v"))
    y = datasets.y_plant(s, d)
    part = lambda t: sgd.cached(sgd.training_chunks(cells.where(t), y.where(t)))
    fit = sgd.fit(part("row % 5 <> 0"), 64, max_iter=100)
    return sgd.predict(part("row % 5 = 0"), fit.weights).agg(F.count("*").alias("n_test"), F.sum(((F.col("score") > 0) == (F.col("y") == 1)).cast("long")).alias("n_correct"))


@query("base_ml_logreg")
def _(s: SparkSession, d: str) -> DataFrame:
    """The library's logistic regression on the same features."""
    from pyspark.ml.functions import array_to_vector

    m = datasets.m_doc(s, d, D).groupBy("row").agg(F.collect_set("col").alias("on"))
    rows = datasets.y_lang(s, d).join(m, "row", "left").select("row", F.col("y").cast("double").alias("label"), array_to_vector(F.transform(F.sequence(F.lit(0), F.lit(D - 1)), lambda j: F.coalesce(F.array_contains("on", j.cast("long")), F.lit(False)).cast("double"))).alias("features"))
    told = baselines.library_logistic(s, rows.where("row % 5 <> 0"), rows.where("row % 5 = 0"), 20, 1e-4)
    return told.agg(F.count("*").alias("n_test"), F.sum((F.col("prediction") == F.col("label")).cast("long")).alias("n_correct"))


@query("csc_mtm", _gram_sql("m_emb"))
def _(s: SparkSession, d: str) -> DataFrame:
    """The library's Gram matrix of rows; its result is columns squared, which must stay few."""
    return baselines.library_gram(s, datasets.m_emb(s, d), 64)


@query("lib_matmul", _MATMUL)
def _(s: SparkSession, d: str) -> DataFrame:
    """The library's distributed matrix in blocks, from the same cells."""
    a, b = datasets.matrix(s, d, "m_supp_part"), datasets.matrix(s, d, "m_follow")
    return baselines.library_matmul(s, a, b)
