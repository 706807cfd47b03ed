"""Matrices as triples (row, col, v): the forms that products of chunks are compared with, and semirings."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: A vector is broadcast up to so many entries (64 MB), and joined by block beyond.
BROADCAST_MOST = 1 << 23


@dataclass(frozen=True)
class Vec:
    """idx, v and an orientation that transposing only flips."""

    rows: DataFrame
    orientation: str = "column"

    @property
    def T(self) -> Vec:  # noqa: N802
        return replace(self, orientation="row" if self.orientation == "column" else "column")


def scale(a: DataFrame, k: int) -> DataFrame:
    return a.select("row", "col", (F.col("v") * k).alias("v"))


def transpose(m: DataFrame) -> DataFrame:
    """M' on triples: only the names change places."""
    return m.select(F.col("col").alias("row"), F.col("row").alias("col"), "v")


def coo_matmul(a: DataFrame, b: DataFrame, mul: Callable[[Column, Column], Column] = lambda x, y: x * y, add: Callable[[Column], Column] = F.sum) -> DataFrame:
    """Triples joined on the contracted index and reduced: any semiring whose addition Spark aggregates."""
    right = b.select(F.col("row").alias("k"), F.col("col").alias("out"), F.col("v").alias("w"))
    return a.join(right, F.col("col") == F.col("k")).groupBy("row", F.col("out").alias("col")).agg(add(mul(F.col("v"), F.col("w"))).alias("v"))


def broadcast_matmul(a: DataFrame, b: DataFrame, most: int = BROADCAST_MOST) -> DataFrame:
    """The right side's triples go to every task, if a count finds them few enough; else both sides are joined."""
    return coo_matmul(a, F.broadcast(b) if b.count() <= most else b)


def coo_mv(m: DataFrame, x: DataFrame) -> DataFrame:
    """M x on triples: join on the column, sum by row."""
    vec = x.select(F.col("idx").alias("k"), F.col("v").alias("w"))
    return m.join(vec, F.col("col") == F.col("k")).groupBy(F.col("row").alias("idx")).agg(F.sum(F.col("v") * F.col("w")).alias("v"))


def coo_vm(x: DataFrame, m: DataFrame) -> DataFrame:
    """x' M on triples: join on the row, sum by column."""
    vec = x.select(F.col("idx").alias("k"), F.col("v").alias("w"))
    return m.join(vec, F.col("row") == F.col("k")).groupBy(F.col("col").alias("idx")).agg(F.sum(F.col("v") * F.col("w")).alias("v"))


def gram(m: DataFrame) -> DataFrame:
    """M' M on triples: the upper triangle by a self-join on the row, then mirrored."""
    right = m.select(F.col("row").alias("k"), F.col("col").alias("col2"), F.col("v").alias("w"))
    upper = m.join(right, (F.col("row") == F.col("k")) & (F.col("col") <= F.col("col2"))).groupBy("col", "col2").agg(F.sum(F.col("v") * F.col("w")).alias("v"))
    mirrored = upper.where("col <> col2").select(F.col("col2").alias("row"), "col", "v")
    return upper.select(F.col("col").alias("row"), F.col("col2").alias("col"), "v").unionByName(mirrored)
