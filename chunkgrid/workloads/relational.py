"""The surrounding surface: scans, joins, aggregation, windows, sets, functions, UDFs and SQL on array views."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from chunkgrid.functions import mapper
from chunkgrid.plans.spec import ArraySpec
from chunkgrid.sources import datasets
from chunkgrid.sources.datasets import OFF_SQL, SKY_K_SQL, SKY_SQL, sky, sky_spec, table
from chunkgrid.sources.store import work_root
from chunkgrid.streaming import events as streams
from chunkgrid.workloads.registry import query


def _scratch(s: SparkSession) -> str:
    return f"{work_root(s)}/chunkgrid-{s.sparkContext.applicationId}/{uuid.uuid4().hex}"


# ---- sources and sinks --------------------------------------------------------------------------------

_SUPP = "select s_suppkey, s_name, s_nationkey from supplier"
query("scan_parquet", _SUPP)(lambda s, d: table(s, d, "supplier").select("s_suppkey", "s_name", "s_nationkey"))


def _round_trip(kind: str):  # noqa: ANN202
    def run(s: SparkSession, d: str) -> DataFrame:
        rows, path = table(s, d, "supplier").select("s_suppkey", "s_name", "s_nationkey"), _scratch(s)
        rows.write.format(kind).save(path)
        return s.read.format(kind).schema(rows.schema).load(path)

    return run


for _kind in ("csv", "json", "orc"):
    query(f"scan_{_kind}_roundtrip", _SUPP)(_round_trip(_kind))


def _saved_and_loaded(s: SparkSession, cells: DataFrame, spec: ArraySpec) -> DataFrame:
    from chunkgrid.sources import ingest

    path = _scratch(s)
    ingest.save(cells, spec, path)
    return ingest.load(s, path)[0].select("img", "y", "x", "g")


@query("sink_roundtrip", f"with {SKY_SQL} select img, y, x, g from sky")
def _(s: SparkSession, d: str) -> DataFrame:
    return _saved_and_loaded(s, sky(s, d), sky_spec(s, d))


query("proj_filter", "select o_orderkey, case when o_totalprice > 100000 then 'high' else 'low' end as band from orders where o_orderpriority like '1%' and o_orderstatus in ('F', 'O') and o_orderkey between 100 and 9000")(
    lambda s, d: table(s, d, "orders").where(F.col("o_orderpriority").like("1%") & F.col("o_orderstatus").isin("F", "O") & F.col("o_orderkey").between(100, 9000)).select("o_orderkey", F.when(F.col("o_totalprice") > 100000, "high").otherwise("low").alias("band"))
)

# ---- joins --------------------------------------------------------------------------------------------

_JOINS = {
    "join_inner": ("inner", "select n_name, count(*) as n from customer join nation on c_nationkey = n_nationkey group by 1"),
    "join_left": ("left", "select n_name, count(c_custkey) as n from nation left join customer on c_nationkey = n_nationkey and c_acctbal > 5000 group by 1"),
}
query("join_inner", _JOINS["join_inner"][1])(lambda s, d: table(s, d, "customer").join(table(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n")))
query("join_left", _JOINS["join_left"][1])(lambda s, d: table(s, d, "nation").join(table(s, d, "customer").where("c_acctbal > 5000"), F.col("c_nationkey") == F.col("n_nationkey"), "left").groupBy("n_name").agg(F.count("c_custkey").alias("n")))
query("join_full", "select l.k as k, a, b from (select s_nationkey as k, count(*) as a from supplier group by 1) l full join (select c_nationkey as k2, count(*) as b from customer where c_nationkey > 5 group by 1) r on k = k2")(
    lambda s, d: table(s, d, "supplier").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("a")).join(table(s, d, "customer").where("c_nationkey > 5").groupBy(F.col("c_nationkey").alias("k2")).agg(F.count("*").alias("b")), F.col("k") == F.col("k2"), "full").select("k", "a", "b")
)
query("join_semi", "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 400000)")(
    lambda s, d: table(s, d, "customer").join(table(s, d, "orders").where("o_totalprice > 400000"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey")
)
query("join_anti", "select c_custkey from customer where not exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 200000)")(
    lambda s, d: table(s, d, "customer").join(table(s, d, "orders").where("o_totalprice > 200000"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey")
)


@query("join_range", "select s_suppkey, count(*) as n from supplier join part on p_partkey between s_suppkey * 10 and s_suppkey * 10 + 15 group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    """A range join as an equi-join on bins of the range key, with the exact bounds after it."""
    ranges = table(s, d, "supplier").select("s_suppkey", (F.col("s_suppkey") * 10).alias("lo"), (F.col("s_suppkey") * 10 + 15).alias("hi"))
    ranges = ranges.withColumn("bin", F.explode(F.sequence(datasets.whole_div(F.col("lo"), 16), datasets.whole_div(F.col("hi"), 16))))
    parts = table(s, d, "part").select("p_partkey", datasets.whole_div(F.col("p_partkey"), 16).alias("bin"))
    return ranges.join(parts, "bin").where("p_partkey between lo and hi").groupBy("s_suppkey").agg(F.count("*").alias("n"))


query("join_theta", "select a.n_nationkey as a, count(*) as n from nation a join nation b on a.n_nationkey < b.n_nationkey group by 1")(
    lambda s, d: table(s, d, "nation").select(F.col("n_nationkey").alias("a")).join(table(s, d, "nation").select(F.col("n_nationkey").alias("b")), F.col("a") < F.col("b")).groupBy("a").agg(F.count("*").alias("n"))
)


@query("join_asof", "select p.event_id, max(v.event_id) as view_id from (select * from events where event_type = (select min(event_type) from events)) p left join events v on v.user_id = p.user_id and v.event_id < p.event_id and v.event_type <> p.event_type group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    """The latest other event before each event of one type: a window over each user's events, no join."""
    rows = table(s, d, "events")
    first = rows.agg(F.min("event_type")).first()[0]
    before = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)
    other = F.last(F.when(F.col("event_type") != first, F.col("event_id")), ignorenulls=True).over(before)
    return rows.withColumn("view_id", other).where(F.col("event_type") == first).select("event_id", "view_id")


# ---- aggregation, windows, sets ----------------------------------------------------------------------------

query("agg_rollup_dims", f"with {SKY_SQL} select img, y // 16 as by, cast(sum(z) as bigint) as z from sky group by rollup (img, y // 16)")(
    lambda s, d: sky(s, d).select("img", datasets.whole_div(F.col("y"), 16).alias("by"), "z").rollup("img", "by").agg(F.sum("z").alias("z"))
)
query("agg_cube", f"with {SKY_SQL} select img, y // 32 as by, count(*) as n from sky group by cube (img, y // 32)")(
    lambda s, d: sky(s, d).select("img", datasets.whole_div(F.col("y"), 32).alias("by")).cube("img", "by").agg(F.count("*").alias("n"))
)


@query("agg_grouping_sets", "select l_returnflag, l_linestatus, count(*) as n from lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())")
def _(s: SparkSession, d: str) -> DataFrame:
    table(s, d, "lineitem").createOrReplaceTempView("lineitem")
    return s.sql("select l_returnflag, l_linestatus, count(*) as n from lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())")


query("agg_distinct", "select l_returnflag, count(distinct l_partkey) as parts, count(distinct l_suppkey) as supps from lineitem group by 1")(
    lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("supps"))
)
query("agg_pivot", "select l_linestatus, count(*) filter (l_returnflag = 'A') as A, count(*) filter (l_returnflag = 'N') as N, count(*) filter (l_returnflag = 'R') as R from lineitem group by 1")(
    lambda s, d: table(s, d, "lineitem").groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count("l_partkey")).select("l_linestatus", *[F.coalesce(F.col(c), F.lit(0)).cast("long").alias(c) for c in "ANR"])
)
query("agg_having", "select l_partkey, count(*) as n from lineitem group by 1 having count(*) > 40")(lambda s, d: table(s, d, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("n")).where("n > 40"))
query("win_rank", "select event_id, row_number() over (partition by event_type order by value, event_id) as rn, ntile(4) over (partition by event_type order by value, event_id) as q from events")(
    lambda s, d: table(s, d, "events").select("event_id", *[f.over(Window.partitionBy("event_type").orderBy("value", "event_id")).cast("long").alias(n) for n, f in (("rn", F.row_number()), ("q", F.ntile(4)))])
)
query("win_lag_lead", "select event_id, lag(event_id) over w as before, lead(event_id) over w as after from events window w as (partition by user_id order by ts, event_id)")(
    lambda s, d: table(s, d, "events").select("event_id", F.lag("event_id").over(w := Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("before"), F.lead("event_id").over(w).alias("after"))
)
query("win_rows_frame", "select event_id, cast(sum(event_id) over (partition by user_id order by ts, event_id rows between 2 preceding and 1 following) as bigint) as s from events")(
    lambda s, d: table(s, d, "events").select("event_id", F.sum("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 1)).alias("s"))
)
query("win_range_frame", f"with {SKY_SQL} select img, y, x, cast(sum(z) over (partition by img, y order by x range between 5 preceding and 5 following) as bigint) as s from sky")(
    lambda s, d: sky(s, d).select("img", "y", "x", F.sum("z").over(Window.partitionBy("img", "y").orderBy("x").rangeBetween(-5, 5)).alias("s"))
)
query("topk_cells", f"with {SKY_SQL} select img, y, x, g from sky order by g desc, img, y, x limit 20")(lambda s, d: sky(s, d).select("img", "y", "x", "g").orderBy(F.col("g").desc(), "img", "y", "x").limit(20))
query("topk_per_image", f"with {SKY_SQL} select img, y, x, g from sky qualify row_number() over (partition by img order by g desc, y, x) <= 3")(
    lambda s, d: sky(s, d).withColumn("rn", F.row_number().over(Window.partitionBy("img").orderBy(F.col("g").desc(), "y", "x"))).where("rn <= 3").select("img", "y", "x", "g")
)
for _name, _op, _f in (("set_union", "union", lambda a, b: a.unionByName(b).distinct()), ("set_intersect", "intersect", lambda a, b: a.intersect(b)), ("set_except", "except", lambda a, b: a.exceptAll(b).distinct())):
    query(_name, f"with {SKY_SQL} select img, y, x from sky where u >= 30 {_op} select img, y, x from sky where r >= 5")(
        lambda s, d, f=_f: f(sky(s, d).where("u >= 30").select("img", "y", "x"), sky(s, d).where("r >= 5").select("img", "y", "x"))
    )

# ---- functions ------------------------------------------------------------------------------------------------

query("fn_math", "select s_suppkey, floor(s_acctbal / 7) as f, ceil(s_acctbal / 7) as c, round(sqrt(abs(s_acctbal)), 6) as q, s_suppkey % 7 as m from supplier")(
    lambda s, d: table(s, d, "supplier").select("s_suppkey", F.floor(F.col("s_acctbal") / 7).cast("double").alias("f"), F.ceil(F.col("s_acctbal") / 7).cast("double").alias("c"), F.round(F.sqrt(F.abs("s_acctbal")), 6).alias("q"), F.pmod("s_suppkey", F.lit(7)).cast("long").alias("m"))
)
query("fn_bits", "select s_suppkey, s_suppkey & 12 as a, s_suppkey | 12 as o, xor(s_suppkey, 12) as x, cast(bit_count(s_suppkey) as integer) as n, s_suppkey << 3 as l from supplier")(
    lambda s, d: table(s, d, "supplier").select("s_suppkey", F.col("s_suppkey").bitwiseAND(12).alias("a"), F.col("s_suppkey").bitwiseOR(12).alias("o"), F.col("s_suppkey").bitwiseXOR(12).alias("x"), F.bit_count("s_suppkey").alias("n"), F.shiftleft("s_suppkey", 3).alias("l"))
)
query("fn_date", "select o_orderkey, year(o_orderdate) as y, month(o_orderdate) as m, date_diff('day', date '2024-01-01', cast(o_orderdate as date)) as dd from orders")(
    lambda s, d: table(s, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.date_diff(F.col("o_orderdate").cast("date"), F.lit("2024-01-01").cast("date")).cast("long").alias("dd"))
)
query("fn_string", "select page_id, regexp_extract(url, '^https?://([^/]+)', 1) as host, md5(url) as h, upper(substr(url, 1, 5)) as p from pages")(
    lambda s, d: table(s, d, "pages").select("page_id", F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host"), F.md5("url").alias("h"), F.upper(F.substring("url", 1, 5)).alias("p"))
)
query("fn_array", "select vec_id, len(embedding) as n, len(list_filter(embedding, lambda e: e > 0)) as pos, list_position(embedding, list_max(embedding)) as at from embeddings")(
    lambda s, d: table(s, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.size(F.filter("embedding", lambda e: e > 0)).cast("long").alias("pos"), F.array_position("embedding", F.array_max("embedding")).cast("int").alias("at"))
)
query("fn_map", "select s_suppkey, s_name as v, 2 as n from supplier")(
    lambda s, d: table(s, d, "supplier").withColumn("m", F.map_from_arrays(F.array(F.lit("name"), F.lit("key")), F.array("s_name", F.col("s_suppkey").cast("string")))).select("s_suppkey", F.element_at("m", "name").alias("v"), F.size(F.map_keys("m")).alias("n"))
)
query("fn_json", "select event_id, cast(json_extract(props, '$.k') as integer) as k from events")(lambda s, d: table(s, d, "events").select("event_id", F.from_json("props", "k INT")["k"].alias("k")))

# ---- windows of time, and the same by streaming ------------------------------------------------------------------

query("win_tumbling", "select epoch(date_trunc('day', ts))::bigint as start, event_type, count(*) as n from events group by all")(
    lambda s, d: table(s, d, "events").groupBy(F.window(F.col("ts").cast("timestamp"), "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.unix_timestamp("w.start").alias("start"), "event_type", "n")
)
query("win_sliding", "select (cast(floor(epoch(ts)) as bigint) // 3600 - h) * 3600 as start, count(*) as n from events, (values (0), (1)) v(h) group by 1")(
    lambda s, d: table(s, d, "events").groupBy(F.window(F.col("ts").cast("timestamp"), "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.unix_timestamp("w.start").alias("start"), "n")
)
query("win_session", "select user_id, cast(floor(epoch(min(ts))) as bigint) as start, count(*) as n from (select *, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as sid from (select *, case when ts - lag(ts) over (partition by user_id order by ts) < interval 6 hour then 0 else 1 end as fresh from events)) group by user_id, sid")(
    lambda s, d: table(s, d, "events").withColumn("t", F.col("ts").cast("timestamp")).groupBy("user_id", F.session_window("t", "6 hours").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.unix_timestamp("w.start").alias("start"), "n")
)


@query("stream_chunk_counts", "select date_diff('day', date '2024-01-01', cast(ts as date)) // 8 as chunk_id, count(*) as n from events group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    """All events as a stream in four files, counted a batch and chunk, summed when the stream has ended."""
    path = _scratch(s)
    table(s, d, "events").repartitionByRange(4, "ts").write.parquet(f"{path}/in")
    streams.upsert_counts(streams.read(s, f"{path}/in"), f"{path}/out", f"{path}/state").awaitTermination()
    return s.read.parquet(f"{path}/out").groupBy("chunk_id").agg(F.sum("n").alias("n"))


@query("late_data", "select count(*) filter (event_id % 50 <> 0) as on_time, count(*) filter (event_id % 50 = 0) as late from events")
def _(s: SparkSession, d: str) -> DataFrame:
    """Rows that arrive three hours after their time, against a watermark of two, go to a correction table."""
    rows = table(s, d, "events").withColumn("arrival", F.when(F.pmod("event_id", F.lit(50)) == 0, F.col("ts") + F.expr("interval 3 hours")).otherwise(F.col("ts")))
    late = F.col("arrival") - F.col("ts") > F.expr("interval 2 hours")
    return rows.agg(F.sum(F.when(late, 0).otherwise(1)).alias("on_time"), F.sum(F.when(late, 1).otherwise(0)).alias("late"))


# ---- user functions and SQL -------------------------------------------------------------------------------------------


@query("udf_predicate", f"with {SKY_SQL} select img, count(*) as n from sky where (u * 7 + r) % 5 = 0 group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    @pandas_udf("boolean")
    def wanted(u: pd.Series, r: pd.Series) -> pd.Series:
        return (u * 7 + r) % 5 == 0

    return sky(s, d).where(wanted("u", "r")).groupBy("img").agg(F.count("*").alias("n"))


@query("udaf_custom", f"with {SKY_SQL} select img, max(u) - min(u) as spread from sky group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    @pandas_udf("long")
    def spread(u: pd.Series) -> int:
        return int(u.max() - u.min())

    return sky(s, d).groupBy("img").agg(spread("u").alias("spread"))


def _unpacked(cells: DataFrame, spec: ArraySpec) -> DataFrame:
    """Cells of chunks from their words, by a table function over Arrow batches."""
    from chunkgrid.sources import ingest

    chunks = ingest.to_chunks(cells, spec, None, "sparse")
    kxy = spec.dims[0].chunks * spec.dims[1].chunks

    def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from chunkgrid.functions import bitmask

        for batch in batches:
            for row in ingest.chunk_rows(batch):
                off = bitmask.unpack(row["words"].view("<u8"), row["n_cells"])
                yield pa.RecordBatch.from_arrays([pa.array([row["chunk_id"] // kxy] * len(off), pa.int64()), pa.array(off, pa.int32())], ["img", "off"])

    return chunks.mapInArrow(unpack, "img long, off int")


@query("udtf_cells", f"with {SKY_SQL}, {SKY_K_SQL} select img, {OFF_SQL} as off from sky")
def _(s: SparkSession, d: str) -> DataFrame:
    return _unpacked(sky(s, d), sky_spec(s, d))


@query("sql_view_subarray", f"with {SKY_SQL} select img, count(*) as n, cast(sum(g) as bigint) as g from sky where x between 10 and 150 and y between 2 and 60 group by 1")
def _(s: SparkSession, d: str) -> DataFrame:
    """A cell view that shows its chunk ids, so that a box can be said in SQL by both."""
    spec = sky_spec(s, d)
    sky(s, d).withColumn("chunk_id", mapper.chunk_id(spec)).createOrReplaceTempView("array_sky")
    runs = " or ".join(f"chunk_id between {a} and {b}" for a, b in mapper.chunks_in_box(spec, datasets.BOX_LO, datasets.BOX_HI))
    return s.sql(f"select img, count(*) as n, sum(g) as g from array_sky where ({runs}) and x between 10 and 150 and y between 2 and 60 group by img")
