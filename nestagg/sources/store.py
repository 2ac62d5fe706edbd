"""What training leaves behind, kept for reuse: moments, models and views.

Moments and models are a few numbers and go into one JSON row of a text table, so
any file system that Spark reaches will do; a view is a table of its own size.
"""

from __future__ import annotations

import json
import re
import tempfile
import uuid
from dataclasses import asdict

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from ..ml.features import Scaling
from ..ml.fm import Model
from ..ml.tensors import Moments


def new_folder(spark: SparkSession, name: str) -> str:
    """A path of our own in the folder that driver and executors share; only local sessions may have none."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not re.fullmatch(r"local(\[[^]]*\])?", spark.sparkContext.master):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    return f"{(named or 'file://' + tempfile.mkdtemp(prefix='nestagg-')).rstrip('/')}/nestagg/{name}-{uuid.uuid4().hex}"


def _plain(x):
    return x.tolist() if isinstance(x, np.ndarray) else x


def _write(spark: SparkSession, path: str, kind: str, fields: dict) -> None:
    spark.createDataFrame([(json.dumps({"kind": kind, **{k: _plain(v) for k, v in fields.items()}}),)], "value string").coalesce(1).write.mode("overwrite").text(path)


def _read(spark: SparkSession, path: str, kind: str) -> dict:
    fields = json.loads(spark.read.text(path, wholetext=True).first()["value"])
    if fields.pop("kind") != kind:
        raise ValueError(f"{path!r} holds no {kind}")
    return fields


def save_model(spark: SparkSession, model: Model, path: str) -> None:
    _write(spark, path, "model", asdict(model))


def load_model(spark: SparkSession, path: str) -> Model:
    f = _read(spark, path, "model")
    n = len(f["features"])
    scaling = Scaling(**f.pop("scaling")) if f["scaling"] else f.pop("scaling")
    shapes = {"features": tuple(f["features"]), "w_lin": np.array(f["w_lin"], float), "w_fac": np.array(f["w_fac"], float).reshape(n, -1 if n and f["w_fac"] and f["w_fac"][0] else 0)}
    return Model(**{**f, **shapes, "scaling": scaling})


def save_moments(spark: SparkSession, moments: Moments, path: str) -> None:
    _write(spark, path, "moments", asdict(moments))


def load_moments(spark: SparkSession, path: str) -> Moments:
    f = _read(spark, path, "moments")
    arrays = {k: np.array(f[k], float) for k in ("mom1", "mom2", "mom3", "mom4", "momy1", "momy2") if f[k] is not None}
    return Moments(**{**f, **arrays, "features": tuple(f["features"])})


def save_view(view: DataFrame, path: str) -> None:
    view.write.mode("overwrite").parquet(path)


def load_view(spark: SparkSession, path: str, schema=None) -> DataFrame:
    return (spark.read.schema(schema) if schema is not None else spark.read).parquet(path)
