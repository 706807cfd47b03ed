"""Shared helpers of the training-data operators: tables, work folders and word rules."""

from __future__ import annotations

import ctypes
import re
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The white space between words, and the letters that lower-casing touches.
WORD_GAP = " \t\n\x0b\x0c\r"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"

_LOWER_MAP = str.maketrans(UPPER, LOWER)
_ODD_GAP = re.compile("[\x1c-\x1f\x85\xa0  -     　]")
_WORD = re.compile(r"[^\x20\x09-\x0D]+")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, by any path Spark can read."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_lower(text: str) -> str:
    return text.translate(_LOWER_MAP) if not text.isascii() else text.lower()


def words_of(text: str | None) -> list[str]:
    """Maximal runs of characters other than space and U+0009 to U+000D; null has none."""
    if not text:
        return []
    if _ODD_GAP.search(text):  # str.split() also cuts at these
        return _WORD.findall(text)
    return text.split()


def lower_column(text: Column) -> Column:
    """A-Z to a-z, all else unchanged."""
    return F.translate(text, UPPER, LOWER)


def work_root(spark: SparkSession) -> str:
    """The shared folder for intermediate tables: spark.checkpoint.dir, else the one set for this session.

    With neither, a session in one process (local) gets one of its own; on a cluster it is an error.
    """
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir("/tmp/checkpoints")
        root = spark.sparkContext.getCheckpointDir()
    return root.rstrip("/")


def materialise(df: DataFrame, label: str) -> DataFrame:
    """Write df as a table in the shared work folder and read it back: lineage ends here.

    The table survives lost executors. It stays until drop_table() or clear_work() is called, since
    results are lazy and may read it later.
    """
    spark = df.sparkSession
    path = f"{work_root(spark)}/chunkgrid-{spark.sparkContext.applicationId}/{label}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._work_path = path
    return out


def _delete(spark: SparkSession, path: str) -> None:
    jvm = spark._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def drop_table(df: DataFrame) -> None:
    """Delete a table that materialise() wrote, once nothing lazy reads it any more."""
    path = getattr(df, "_work_path", None)
    if path:
        _delete(df.sparkSession, path)


def clear_work(spark: SparkSession) -> None:
    """Delete all intermediate tables of this application."""
    _delete(spark, f"{work_root(spark)}/chunkgrid-{spark.sparkContext.applicationId}")


def give_back() -> None:
    """Freed memory of this process goes back to the system, as far as the C library can."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], rows: int | None = None) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """run, a function for mapInArrow, whose worker gives back what the task has freed: workers live on through later stages.

    rows: so many rows of a batch reach run at once, where it has no use for more; what it yields is as small then.
    """

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches if rows is None else (b.slice(k, rows) for b in batches for k in range(0, b.num_rows, rows)))
        finally:
            give_back()

    return whole


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def bitmap_of(df: DataFrame, column: str, bits: int) -> "np.ndarray":
    """A bitmap of 2**bits bits with the bit of each value of a long column set, as unsigned 64-bit words.

    At most 2**(bits - 6) rows reach the driver, whatever the data.
    """
    import numpy as np

    low = f"({column} & {(1 << bits) - 1})"
    words = df.groupBy(F.expr(f"cast(shiftright({low}, 6) as int)").alias("slot")).agg(F.expr(f"bit_or(shiftleft(1L, cast({low} & 63 as int)))").alias("bits"))
    out = np.zeros(1 << (bits - 6), dtype=np.int64)
    held = words.toArrow()
    out[held["slot"].to_numpy()] = held["bits"].to_numpy()
    return out.view(np.uint64)


def in_bitmap(bitmap: "np.ndarray", values: "np.ndarray") -> "np.ndarray":
    """Which of some unsigned 64-bit values have their bit set."""
    import numpy as np

    low = values & np.uint64(len(bitmap) * 64 - 1)
    return (bitmap[low >> np.uint64(6)] >> (low & np.uint64(63))) & np.uint64(1) > 0
