"""Windowed and running moments of an event stream.

Moments are sums, so windows need only the engine's own aggregation state, late
rows past the watermark are dropped, and a running total is a stored row to which
each batch adds its own.  ``events.ts`` has no time zone; watermarks need one, so
it is read as UTC.
"""

from __future__ import annotations


from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..ml.tensors import from_values
from ..plans import batch as B


def event_time(df: DataFrame, column: str = "ts") -> DataFrame:
    return df.withColumn(column, F.col(column).cast("timestamp"))


def _sums(features: dict[str, str], batch: list[B.Monomial]):
    out = []
    for m in batch:
        value = F.lit(1).cast("double")
        for v, e in m:
            for _ in range(e):
                value = value * F.expr(features[v]).cast("double")
        out.append(F.sum(value).alias(B.name(m)))
    return out


def window_moments(sdf: DataFrame, features: dict[str, str], *, window: str = "1 day", slide: str | None = None, watermark: str = "1 day", by: tuple[str, ...] = (), degree: int = 2) -> DataFrame:
    """Moments up to ``degree`` for each tumbling or sliding window (and group)."""
    batch = B.moments(tuple(features), degree, None, "all")
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return event_time(sdf).withWatermark("ts", watermark).groupBy(w.alias("w"), *by).agg(*_sums(features, batch)).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *by, *[F.col(f"`{B.name(m)}`") for m in batch])


def session_moments(sdf: DataFrame, features: dict[str, str], *, gap: str = "6 hours", watermark: str = "1 day", by: str = "user_id", degree: int = 2) -> DataFrame:
    batch = B.moments(tuple(features), degree, None, "all")
    return event_time(sdf).withWatermark("ts", watermark).groupBy(F.session_window("ts", gap).alias("w"), by).agg(*_sums(features, batch)).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), by, *[F.col(f"`{B.name(m)}`") for m in batch])


def join_view(sdf: DataFrame, view: DataFrame, key: str, view_key: str) -> DataFrame:
    """A stream against a stored dimension view: the static side is the memo."""
    return sdf.join(view.withColumnRenamed(view_key, "__k"), F.col(key) == F.col("__k")).drop("__k")


def maintain(sdf: DataFrame, path: str, features: dict[str, str], checkpoint: str, *, label: str | None = None, degree: int = 2):
    """Running global moments in a table at ``path``: one row for each batch, keyed by batch id.

    A batch that is run again after a failure overwrites its own row, so nothing is counted twice.
    """
    batch = B.moments(tuple(f for f in features if f != label), degree, label, "linear" if degree == 2 else "fm")

    def add(df: DataFrame, batch_id: int) -> None:
        row = df.agg(*[F.coalesce(s, F.lit(0.0)).alias(f"m{i}") for i, s in enumerate(_sums(features, batch))])
        row.withColumn("batch_id", F.lit(batch_id)).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return sdf.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).outputMode("append")


def current(spark, path: str, features: tuple[str, ...], label: str | None = None, degree: int = 2):
    """The running moments as tensors, ready for retraining."""
    batch = B.moments(features, degree, label, "linear" if degree == 2 else "fm")
    row = spark.read.option("basePath", path).parquet(f"{path}/batch=*").agg(*[F.sum(f"m{i}").alias(f"m{i}") for i in range(len(batch))]).first()
    return from_values({m: float(row[f"m{i}"] or 0) for i, m in enumerate(batch)}, features, label, degree)


def batch_twin(events: DataFrame, kind: str) -> DataFrame:
    """The same windows over a static table, with integer sums."""
    e = events.select("event_type", "user_id", F.col("ts").cast("timestamp").alias("ts"), F.floor("value").cast("long").alias("v"))
    w = {"tumbling": F.window("ts", "1 day"), "sliding": F.window("ts", "2 days", "1 day"), "session": F.session_window("ts", "6 hours")}[kind]
    by = "user_id" if kind == "session" else "event_type"
    got = e.groupBy(w.alias("w"), by).agg(F.count(F.lit(1)).cast("long").alias("n"), F.sum("v").alias("v"), F.sum(F.col("v") * F.col("v")).alias("vv"))
    return got.select(F.col("w.start").cast("timestamp_ntz").alias("start"), by, "n", "v", "vv")


