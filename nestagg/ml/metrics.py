"""Accuracy measures: by moments, and by a scan of the training relation."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.catalog import MULT, FeatureQuery
from . import fm
from .tensors import Moments


def from_moments(m: Moments, model: fm.Model) -> dict[str, float]:
    half = fm.loss(m, model.w_lin, model.w_fac)
    n = max(m.count, 1)
    return {"loss": half / n, "rmse": float(np.sqrt(max(2 * half / n, 0)))}


def r2_from_moments(m: Moments, model: fm.Model, label_mean: float) -> float:
    spread = m.momy0 - m.count * label_mean**2
    return 1 - 2 * fm.loss(m, model.w_lin, model.w_fac) / spread if spread > 0 else float("nan")


def by_scan(query: FeatureQuery, model: fm.Model) -> DataFrame:
    """One row (n, loss, rmse, r2); the query's features are as the model was trained on them."""
    plain = fm.Model(model.features, model.w_lin, model.w_fac)
    q = query.joined().withColumn("e", fm.prediction(plain) - F.col(query.label))
    w, y = F.col(MULT), F.col(query.label).cast("double")
    sums = q.agg(F.sum(w).alias("n"), F.sum(w * F.col("e") * F.col("e")).alias("ee"), F.sum(w * y).alias("y"), F.sum(w * y * y).alias("yy"))
    return sums.select(F.col("n").cast("long").alias("n"), (F.col("ee") / 2 / F.col("n")).alias("loss"), F.sqrt(F.col("ee") / F.col("n")).alias("rmse"), (1 - F.col("ee") / (F.col("yy") - F.col("y") * F.col("y") / F.col("n"))).alias("r2"))


def agreement(a: fm.Model, b: fm.Model) -> float:
    """Largest absolute difference of any parameter."""
    return float(max(np.abs(a.w_lin - b.w_lin).max(initial=0), np.abs(a.w_fac - b.w_fac).max(initial=0)))
