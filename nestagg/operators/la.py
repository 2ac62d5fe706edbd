"""Linear algebra on dictionaries: vectors (idx, val), matrices (row, col, val), dense rows (row, vals).

Absent entries are zero.  Sums over keys drop nothing but keep no explicit zeros
unless an operand has them; the matrix-vector product keeps the row domain of
its matrix, also for rows without entries.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.layout import arrange


def vec_add(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("idx", "val").unionByName(b.select("idx", "val")).groupBy("idx").agg(F.sum("val").alias("val"))


def vec_scale(a: DataFrame, by: float) -> DataFrame:
    return a.select("idx", (F.col("val") * F.lit(float(by))).alias("val"))


def vec_sub(a: DataFrame, b: DataFrame) -> DataFrame:
    return vec_add(a, vec_scale(b, -1.0))


def dot(a: DataFrame, b: DataFrame) -> DataFrame:
    b = b.select(F.col("idx").alias("j"), F.col("val").alias("w"))
    return a.join(b, F.col("idx") == F.col("j")).agg(F.coalesce(F.sum(F.col("val") * F.col("w")), F.lit(0.0)).alias("val"))


def outer(a: DataFrame, b: DataFrame) -> DataFrame:
    b = b.select(F.col("idx").alias("col"), F.col("val").alias("w"))
    return a.crossJoin(b).select(F.col("idx").alias("row"), "col", (F.col("val") * F.col("w")).alias("val"))


def mat_add(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("row", "col", "val").unionByName(b.select("row", "col", "val")).groupBy("row", "col").agg(F.sum("val").alias("val"))


def mat_scale(a: DataFrame, by: float) -> DataFrame:
    return a.select("row", "col", (F.col("val") * F.lit(float(by))).alias("val"))


def hadamard(a: DataFrame, b: DataFrame) -> DataFrame:
    b = b.select(F.col("row").alias("r"), F.col("col").alias("c"), F.col("val").alias("w"))
    return a.join(b, (F.col("row") == F.col("r")) & (F.col("col") == F.col("c"))).select("row", "col", (F.col("val") * F.col("w")).alias("val"))


def transpose(a: DataFrame) -> DataFrame:
    return a.select(F.col("col").alias("row"), F.col("row").alias("col"), "val")


def matvec(a: DataFrame, v: DataFrame, rows: DataFrame | None = None, layout: str = "auto") -> DataFrame:
    """(row, val); ``rows`` is the matrix's row domain where it has rows without entries."""
    w = arrange(v.select(F.col("idx").alias("j"), F.col("val").alias("w")), ("j",), layout)
    if rows is None:
        # the row domain is that of the entries: a left join keeps rows that meet no entry of the vector
        return a.join(w, F.col("col") == F.col("j"), "left").groupBy("row").agg(F.coalesce(F.sum(F.col("val") * F.col("w")), F.lit(0.0)).alias("val"))
    got = a.join(w, F.col("col") == F.col("j")).groupBy(F.col("row").alias("r")).agg(F.sum(F.col("val") * F.col("w")).alias("val"))
    return rows.select("row").join(got, F.col("row") == F.col("r"), "left").select("row", F.coalesce("val", F.lit(0.0)).alias("val"))


def vecmat(v: DataFrame, a: DataFrame) -> DataFrame:
    return matvec(transpose(a), v).select(F.col("row").alias("col"), "val")


def matvec_rows(a: DataFrame, weights: list[float]) -> DataFrame:
    """Dense rows against a vector that travels as a literal: no shuffle."""
    w = F.array(*[F.lit(float(x)) for x in weights])
    return a.select("row", F.aggregate(F.zip_with("vals", w, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, x: s + x).alias("val"))


def matmul(a: DataFrame, b: DataFrame, layout: str = "auto") -> DataFrame:
    b = arrange(b.select(F.col("row").alias("k"), F.col("col").alias("c"), F.col("val").alias("w")), ("k",), layout)
    return a.join(b, F.col("col") == F.col("k")).groupBy("row", F.col("c").alias("col")).agg(F.sum(F.col("val") * F.col("w")).alias("val"))


def gram(a: DataFrame) -> DataFrame:
    """X'X of a sparse matrix: the order-2 moments of its rows (upper half)."""
    b = a.select(F.col("row").alias("r"), F.col("col").alias("j"), F.col("val").alias("w"))
    return a.join(b, (F.col("row") == F.col("r")) & (F.col("col") <= F.col("j"))).groupBy(F.col("col").alias("i"), "j").agg(F.sum(F.col("val") * F.col("w")).alias("val"))


def gram_wide(rows: DataFrame) -> DataFrame:
    """X'X of dense rows (key, vals) in one pass: each task adds up the products of its batches, a grouped sum joins the tasks."""
    import numpy as np
    import pyarrow as pa

    def run(batches):
        total = None
        for b in batches:
            lists = b.column(1)
            size = lists.value_lengths().to_numpy(zero_copy_only=False)
            if not len(size):
                continue
            x = lists.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(size), -1)
            total = x.T @ x if total is None else total + x.T @ x
        if total is not None:
            i, j = np.triu_indices(total.shape[0])
            yield pa.RecordBatch.from_arrays([pa.array(i.astype(np.int32)), pa.array(j.astype(np.int32)), pa.array(total[i, j])], names=["i", "j", "v"])

    return rows.mapInArrow(run, "i int, j int, v double").groupBy("i", "j").agg(F.sum("v").alias("val"))


def row_sums(a: DataFrame) -> DataFrame:
    return a.groupBy("row").agg(F.sum("val").alias("val"))


def col_sums(a: DataFrame) -> DataFrame:
    return a.groupBy("col").agg(F.sum("val").alias("val"))


def trace(a: DataFrame) -> DataFrame:
    return a.where(F.col("row") == F.col("col")).agg(F.coalesce(F.sum("val"), F.lit(0.0)).alias("val"))


def frobenius(a: DataFrame) -> DataFrame:
    return a.agg(F.sqrt(F.coalesce(F.sum(F.col("val") * F.col("val")), F.lit(0.0))).alias("val"))
