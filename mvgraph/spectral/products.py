"""A very tall matrix times a tiny one: the shuffled baseline, the broadcast form, and the form by rows; what each moves."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Cells of the small matrix that are broadcast at most.
SMALL_CELLS = 4_000_000


def dot(vector: Column, weights) -> Column:
    """Inner product of an array column with constants."""
    parts = F.zip_with(vector, F.array(*(F.lit(float(w)) for w in weights)), lambda a, b: a * b)
    return F.aggregate(parts, F.lit(0.0), lambda s, x: s + x)


def two_stage(a: DataFrame, b: DataFrame) -> DataFrame:
    """(row, col, val) of the product of COO matrices: meet at A's column and B's row by a shuffle, then sum. As many keys as B has rows."""
    met = a.select(F.col("row"), F.col("col").alias("k"), F.col("val").alias("x")).hint("merge").join(b.select(F.col("row").alias("k"), F.col("col"), F.col("val").alias("y")), "k")
    return met.groupBy("row", "col").agg(F.sum(F.col("x") * F.col("y")).alias("val"))


def broadcast_product(a: DataFrame, b: DataFrame) -> DataFrame:
    """The same with B, its cells counted first, sent to every task: only partial sums are shuffled."""
    if b.count() > SMALL_CELLS:
        return two_stage(a, b)
    met = a.select("row", F.col("col").alias("k"), F.col("val").alias("x")).join(F.broadcast(b.select(F.col("row").alias("k"), F.col("col"), F.col("val").alias("y"))), "k")
    return met.groupBy("row", "col").agg(F.sum(F.col("x") * F.col("y")).alias("val"))


def by_rows(rows: DataFrame, b: np.ndarray, vec: str = "vec") -> DataFrame:
    """(id, vec): each row of A, held as an array, times B. Nothing is shuffled."""
    return rows.select("id", F.array(*(dot(F.col(vec).cast("array<double>"), b[:, j]) for j in range(b.shape[1]))).alias("vec"))


def coo(rows: DataFrame, item: str, vector: str) -> DataFrame:
    """COO cells of rows that hold arrays."""
    return rows.select(F.col(item).alias("row"), F.posexplode(vector).alias("col", "val")).select("row", F.col("col").cast("long"), F.col("val").cast("double"))


def product_cost(a: DataFrame, b: DataFrame, product: DataFrame | None = None) -> dict[str, dict[str, int]]:
    """Elements read, written and sent by the two methods, by the counting model: a, b, c nonzeros of A, B, AB; t joined pairs."""
    left = a.groupBy(F.col("col").alias("k")).agg(F.count(F.lit(1)).alias("x"))
    right = b.groupBy(F.col("row").alias("k")).agg(F.count(F.lit(1)).alias("y"))
    n = {"a": left.agg(F.sum("x")).first()[0] or 0, "b": right.agg(F.sum("y")).first()[0] or 0}
    t = left.join(right, "k").agg(F.sum(F.col("x") * F.col("y"))).first()[0] or 0
    c = (product if product is not None else broadcast_product(a, b)).count()
    s = n["a"] + n["b"]
    return {
        "two_stage": {"disk_read": 2 * (s + t), "disk_write": c + s + 2 * t, "network": s + t, "intermediate": t},
        "broadcast": {"disk_read": s + t, "disk_write": c + t, "network": t, "intermediate": t},
    }
