"""The arrays, matrices, graphs and training sets that the given tables carry, as cells; and the same in SQL."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from chunkgrid.operators import blocks
from chunkgrid.operators import graph as graphs
from chunkgrid.plans.array import ChunkedArray
from chunkgrid.plans.spec import ArraySpec, DimSpec
from chunkgrid.sources import ingest
from chunkgrid.sources.store import stored

BANDS = ("u", "g", "r", "i", "z")
BOX_LO, BOX_HI = {"x": 10, "y": 2}, {"x": 150, "y": 60}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def whole_div(a: Column, b: int) -> Column:
    return F.call_function("div", a.cast("long"), F.lit(b).cast("long"))


# ---- sky: images of five bands ----------------------------------------------------------------------


def sky(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem")
    return rows.groupBy(
        (F.year("l_shipdate") - 1995).cast("long").alias("img"), F.col("l_suppkey").alias("y"), F.col("l_partkey").alias("x"),
    ).agg(
        F.sum(F.col("l_quantity").cast("long")).alias("u"), F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("g"),
        F.sum(F.round(F.col("l_discount") * 100).cast("long")).alias("r"), F.sum(F.round(F.col("l_tax") * 100).cast("long")).alias("i"), F.count("*").alias("z"),
    )


SKY_SQL = """sky as (
    select year(l_shipdate) - 1995 as img, l_suppkey as y, l_partkey as x, cast(sum(cast(l_quantity as bigint)) as bigint) as u,
        cast(sum(cast(round(l_extendedprice * 100) as bigint)) as bigint) as g, cast(sum(cast(round(l_discount * 100) as bigint)) as bigint) as r,
        cast(sum(cast(round(l_tax * 100) as bigint)) as bigint) as i, count(*) as z
    from lineitem group by 1, 2, 3)"""
SKY_K_SQL = "k as (select (select max(p_partkey) from part) // 128 + 1 as kx, (select max(s_suppkey) from supplier) // 128 + 1 as ky)"
CHUNK_SQL = "x // 128 + (y // 128) * kx + img * kx * ky"
OFF_SQL = "cast(x % 128 + (y % 128) * 128 as integer)"


def sky_spec(spark: SparkSession, sf_dir: str, chunk: int = 128, overlap: int = 0) -> ArraySpec:
    """Extents from the dimension tables, so that no pass over the cells is needed."""
    nx = table(spark, sf_dir, "part").agg(F.max("p_partkey")).first()[0] + 1
    ny = table(spark, sf_dir, "supplier").agg(F.max("s_suppkey")).first()[0] + 1
    return ArraySpec((DimSpec("x", 0, nx, chunk, overlap), DimSpec("y", 0, ny, chunk, overlap), DimSpec("img", 0, 7, 1)), tuple((b, "long") for b in BANDS)).validate()


def sky_array(spark: SparkSession, sf_dir: str, lazy: bool = True) -> ChunkedArray:
    """The sky's chunks, one stored table for each band."""
    spec = sky_spec(spark, sf_dir)
    chunks = lambda b: ingest.to_chunks(sky(spark, sf_dir).select(*spec.names, b), spec, b)
    return ChunkedArray.stored({b: stored(spark, sf_dir, f"sky_{b}", lambda b=b: chunks(b)) for b in BANDS}, spec, lazy)


def density_bound(spark: SparkSession, sf_dir: str) -> int:
    """A tenth above the lines that a bin of 16 x 16 cells gets on average, so that some bins pass at any scale."""
    spec = sky_spec(spark, sf_dir)
    return table(spark, sf_dir, "lineitem").count() * 256 * 11 // (10 * 7 * spec.dim("x").size * spec.dim("y").size)


BOUND_SQL = "(select count(*) * 256 * 11 from lineitem) // (70 * (select max(p_partkey) + 1 from part) * (select max(s_suppkey) + 1 from supplier))"


# ---- ocean: eight-day means ---------------------------------------------------------------------------


def ocean(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "events")
    day = F.date_diff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date"))
    return rows.groupBy(
        F.col("user_id").alias("lon"), whole_div(F.hour("ts") * 60 + F.minute("ts"), 10).alias("lat"), whole_div(day, 8).alias("t"),
    ).agg(F.sum(F.round(F.col("value") * 100).cast("long")).alias("s"), F.count("*").alias("n")).withColumn("chl", F.col("s") / F.col("n") / 100)


OCEAN_SQL = """ocean as (
    select user_id as lon, (hour(ts) * 60 + minute(ts)) // 10 as lat, date_diff('day', date '2024-01-01', cast(ts as date)) // 8 as t,
        cast(sum(cast(round(value * 100) as bigint)) as bigint) as s, count(*) as n, sum(cast(round(value * 100) as bigint)) / count(*) / 100 as chl
    from events group by 1, 2, 3)"""


# ---- matrices: row, col, v ------------------------------------------------------------------------------


def m_supp_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy(F.col("l_suppkey").alias("row"), F.col("l_partkey").alias("col")).agg(F.sum(F.col("l_quantity").cast("long")).alias("v"))


def m_order_part(spark: SparkSession, sf_dir: str, stretch: int = 1) -> DataFrame:
    keys = [(F.col("l_orderkey") * stretch).alias("row"), (F.col("l_partkey") * stretch).alias("col")]
    return table(spark, sf_dir, "lineitem").groupBy(*keys).agg(F.sum(F.col("l_quantity").cast("long")).alias("v"))


def m_emb(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Embeddings in thousandths, whole numbers, so that sums are exact."""
    rows = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("row"), F.posexplode("embedding").alias("col", "f"))
    return rows.select("row", F.col("col").cast("long").alias("col"), F.round(F.col("f").cast("double") * 1000).cast("long").alias("v"))


def _consecutive(spark: SparkSession, sf_dir: str, key: str) -> DataFrame:
    """Keys on lines n and n + 1 of one order; every line of a repeated number pairs with every next one."""
    rows = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", F.col(key).alias("k"))
    after = rows.select(F.col("l_orderkey").alias("o2"), (F.col("l_linenumber") - 1).alias("n2"), F.col("k").alias("k2"))
    return rows.join(after, (F.col("l_orderkey") == F.col("o2")) & (F.col("l_linenumber") == F.col("n2"))).select(F.col("k").alias("src"), F.col("k2").alias("dst"))


def m_follow(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _consecutive(spark, sf_dir, "l_partkey").groupBy(F.col("dst").alias("row"), F.col("src").alias("col")).agg(F.count("*").alias("v"))


MATRIX_SQL = {
    "m_supp_part": "m as (select l_suppkey as row, l_partkey as col, cast(sum(cast(l_quantity as bigint)) as bigint) as v from lineitem group by 1, 2)",
    "m_order_part": "m as (select l_orderkey as row, l_partkey as col, cast(sum(cast(l_quantity as bigint)) as bigint) as v from lineitem group by 1, 2)",
    "m_stretch": "m as (select l_orderkey * 4096 as row, l_partkey * 4096 as col, cast(sum(cast(l_quantity as bigint)) as bigint) as v from lineitem group by 1, 2)",
    "m_emb": "m as (select vec_id as row, cast(j - 1 as bigint) as col, cast(round(cast(embedding[j] as double) * 1000) as bigint) as v from embeddings, range(1, 65) as s(j))",
    "m_follow": "m as (select b.l_partkey as row, a.l_partkey as col, count(*) as v from lineitem a join lineitem b on a.l_orderkey = b.l_orderkey and b.l_linenumber = a.l_linenumber + 1 group by 1, 2)",
}
MATRICES = {
    "m_supp_part": m_supp_part, "m_order_part": m_order_part, "m_stretch": lambda s, d: m_order_part(s, d, 4096), "m_emb": m_emb, "m_follow": m_follow,
}


def _extent(spark: SparkSession, sf_dir: str, name: str) -> tuple[int, int]:
    """Rows and columns, from the dimension tables."""
    top = lambda t, c: table(spark, sf_dir, t).agg(F.max(c)).first()[0] + 1
    parts = lambda: top("part", "p_partkey")
    return {
        "m_supp_part": lambda: (top("supplier", "s_suppkey"), parts()), "m_order_part": lambda: (top("orders", "o_orderkey"), parts()),
        "m_stretch": lambda: (top("orders", "o_orderkey") * 4096, parts() * 4096), "m_emb": lambda: (top("embeddings", "vec_id"), 64), "m_follow": lambda: (parts(), parts()),
    }[name]()


#: Chunk lengths: square where both sides are contracted, wide where rows are many and nearly empty.
MATRIX_CHUNKS = {"m_supp_part": (512, 512), "m_follow": (512, 512), "m_order_part": (512, 1 << 15), "m_stretch": (4096, 1 << 18), "m_emb": (128, 64)}


def matrix(spark: SparkSession, sf_dir: str, name: str, by_col: bool = True) -> blocks.Matrix:
    """The chunks of a matrix, stored in buckets of row blocks and, unless nothing contracts columns, also of column blocks."""
    rows, cols = _extent(spark, sf_dir, name)
    spec = blocks.matrix_spec(rows, cols, MATRIX_CHUNKS[name])
    build = lambda: blocks.Matrix.of(MATRICES[name](spark, sf_dir), rows, cols, MATRIX_CHUNKS[name]).chunks
    by_row = stored(spark, sf_dir, f"{name}_by_row", build, "br")
    return blocks.Matrix(spec, by_row, by_row, stored(spark, sf_dir, f"{name}_by_col", lambda: by_row, "bc") if by_col else None)


def matrix_vector(spark: SparkSession, sf_dir: str, name: str, side: str) -> DataFrame:
    """idx, v: a stored vector with an entry for each row or column that has a cell."""
    cells = lambda: MATRICES[name](spark, sf_dir).select(F.col(side).alias("idx")).distinct().withColumn("v", vector_value(F.col("idx")))
    return stored(spark, sf_dir, f"{name}_x_{side}", cells, "idx")


def vector_value(j: Column) -> Column:
    """Deterministic entries in place of random ones."""
    return F.pmod(j * 7919, F.lit(101)).cast("long")


VECTOR_SQL = "(({0} * 7919) % 101)"


# ---- graphs: src, dst --------------------------------------------------------------------------------------


def g_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _consecutive(spark, sf_dir, "l_partkey").where("src <> dst").distinct()


def g_supp(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _consecutive(spark, sf_dir, "l_suppkey").where("src <> dst").distinct()


def g_cust_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    shift = table(spark, sf_dir, "customer").count()
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    return table(spark, sf_dir, "orders").join(lines, F.col("o_orderkey") == F.col("l_orderkey")).select(F.col("o_custkey").alias("src"), (F.col("l_partkey") + shift).alias("dst")).distinct()


GRAPH_SQL = {
    "g_part": "g as (select distinct a.l_partkey as src, b.l_partkey as dst from lineitem a join lineitem b on a.l_orderkey = b.l_orderkey and b.l_linenumber = a.l_linenumber + 1 where a.l_partkey <> b.l_partkey)",
    "g_supp": "g as (select distinct a.l_suppkey as src, b.l_suppkey as dst from lineitem a join lineitem b on a.l_orderkey = b.l_orderkey and b.l_linenumber = a.l_linenumber + 1 where a.l_suppkey <> b.l_suppkey)",
    "g_cust_part": "g as (select distinct o_custkey as src, l_partkey + (select count(*) from customer) as dst from orders join lineitem on o_orderkey = l_orderkey)",
}
GRAPHS = {"g_part": (g_part, "part"), "g_supp": (g_supp, "supplier"), "g_cust_part": (g_cust_part, "customer+part")}


def vertices(spark: SparkSession, sf_dir: str, graph: str) -> int:
    """Vertices are numbered from 0 to this, in any graph."""
    sizes = {t: table(spark, sf_dir, t).count() for t in GRAPHS[graph][1].split("+")}
    return sum(sizes.values())


def graph(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The stored edges of a graph."""
    return stored(spark, sf_dir, name, lambda: GRAPHS[name][0](spark, sf_dir), "src")


def graph_chunks(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The stored adjacency chunks of a graph, in buckets of their source block."""
    return stored(spark, sf_dir, f"{name}_bits", lambda: graphs.adjacency(graph(spark, sf_dir, name), vertices(spark, sf_dir, name)), "bs")


VERTICES_SQL = {"g_part": "(select count(*) from part)", "g_supp": "(select count(*) from supplier)", "g_cust_part": "((select count(*) from customer) + (select count(*) from part))"}


# ---- training sets -------------------------------------------------------------------------------------------


def m_doc(spark: SparkSession, sf_dir: str, features: int = 256) -> DataFrame:
    """row, col: binary token features of documents."""
    runs = F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))))
    rows = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("row"), runs.alias("w"))
    return rows.select("row", F.pmod(F.conv(F.substring(F.md5("w"), 1, 4), 16, 10).cast("long"), F.lit(features)).alias("col")).distinct()


def y_lang(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").select(F.col("doc_id").alias("row"), (F.col("lang") == "en").cast("long").alias("y"))


def y_plant(spark: SparkSession, sf_dir: str) -> DataFrame:
    """1 where a fixed linear form of the embedding is positive."""
    form = F.aggregate(F.transform("embedding", lambda e, j: e.cast("double") * (F.pmod(j * 7919, F.lit(101)) / 101.0 - 0.5)), F.lit(0.0), lambda a, x: a + x)
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("row"), (form > 0).cast("long").alias("y"))
