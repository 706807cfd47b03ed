"""The corpus pipeline: toxicity, near duplicates, repeated substrings, secrets, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; its result is written as Parquet and read
again as the next stage's docs. All but the last keep the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chunkgrid.llm import common, ngram_join, packing, secrets, substrings, toxicity


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score 0.5 or more go; null and empty texts have no hits and stay, as does a document without an id.

    Repeated rows score alike and go or stay together; no labels at all leave the terms known beforehand.
    """
    rows = _apart(docs)
    model = toxicity.fit(rows, common.table(spark, sf_dir, "labels"))
    return _back(toxicity.score(rows, model, keep=rows.columns).where("score < 0.5"), docs)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group by 5-word n-grams and a similarity of 0.8 the document with the smallest id stays.

    Null and empty texts link with nothing and stay. Of rows with one id and one text a single one stays; rows
    without an id are told apart by their texts alone.
    """
    rows = _apart(docs)
    groups = ngram_join.link_components(rows, ngram_join.Rule(5, 80, 100))
    kept = groups.where("component_id = doc_id").select(F.col("doc_id").alias("_kept")).distinct()
    named = rows.join(kept, F.col("doc_id") == F.col("_kept"), "left_semi")
    if not rows.groupBy("doc_id").count().where("doc_id is not null and count > 1").isEmpty():
        named = named.dropDuplicates(["doc_id", "text"])
    return _back(named.unionByName(rows.where("doc_id is null").dropDuplicates(["text"])), docs)


def drop_repeated_substrings(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words in repeated windows of 35 go; a text that keeps all its words, a null one too, stays as it is.

    Repeated rows are copies of each other and lose their words alike.
    """
    rows = _apart(docs)
    rest = substrings.removed(rows, keep=rows.columns)
    return _back(rest.withColumn("text", F.when(F.col("n_removed") > 0, F.col("kept")).otherwise(F.col("text"))), docs, changed=True)


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Found secrets become [secret]; null and empty texts stay as they are, repeated rows change alike."""
    found = secrets.scan(_apart(docs), secrets.train(spark))
    return _back(found.withColumn("text", F.col("redacted")), docs, changed=True)


def pack_windows(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces in windows of 2048 tokens; null and empty texts are their end id, repeated rows are packed each."""
    from chunkgrid import _tokenizer_assets

    return packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


def _apart(docs: DataFrame) -> DataFrame:
    """docs with every column but the id and the text under a name that no operator uses."""
    return docs.select(*[F.col(f"`{c}`").alias(c if c in ("doc_id", "text") else f"_own_{k}") for k, c in enumerate(docs.columns)])


def _back(rows: DataFrame, docs: DataFrame, changed: bool = False) -> DataFrame:
    """The columns of docs under their names again; where texts have changed n_chars follows them."""
    own = [F.col(c if c in ("doc_id", "text") else f"_own_{k}").alias(c) for k, c in enumerate(docs.columns)]
    out = rows.select(*own)
    if changed and "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return out


STAGES = [
    ("toxicity", drop_toxic),
    ("ngram_jaccard", drop_near_duplicates),
    ("substring_dedup", drop_repeated_substrings),
    ("secret_scan", redact_secrets),
    ("packing", pack_windows),
]

#: No SQL says tokenising or super-k-mer buckets over whole tables; tests/llm compares with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = common.materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
