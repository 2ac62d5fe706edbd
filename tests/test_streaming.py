"""Streams give what their batch twins give; running moments count every batch once."""

import pytest
from pyspark.sql import functions as F

from nestagg.ml import fm
from nestagg.plans import batch as B
from nestagg.streaming import moments as S

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def files(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("events"))
    e = spark.read.parquet(f"{SF}/events.parquet").withColumn("v", F.floor("value").cast("long"))
    e.repartition(3).write.mode("overwrite").parquet(path)
    return path, e


def stream(spark, files, shape, name):
    path, e = files
    sdf = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(path)
    q = shape(sdf).writeStream.format("memory").queryName(name).outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination(120)
    return spark.table(name)


def rows(df, *cols):
    return sorted(tuple(r[c] for c in cols) for r in df.collect())


@pytest.mark.parametrize("kind,options", [("tumbling", {}), ("sliding", {"window": "2 days", "slide": "1 day"})])
def test_windows(spark, files, kind, options):
    got = stream(spark, files, lambda s: S.window_moments(s, {"v": "v"}, watermark="60 days", by=("event_type",), **options), f"w_{kind}")
    got = got.select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", F.col("`1`").cast("long").alias("n"), F.col("v").cast("long").alias("v"), F.col("`v^2`").cast("long").alias("vv"))
    assert rows(got, "start", "event_type", "n", "v", "vv") == rows(S.batch_twin(files[1], kind), "start", "event_type", "n", "v", "vv")


def test_sessions(spark, files):
    got = stream(spark, files, lambda s: S.session_moments(s, {"v": "v"}, watermark="60 days"), "w_session")
    got = got.select(F.col("start").cast("timestamp_ntz").alias("start"), "user_id", F.col("`1`").cast("long").alias("n"), F.col("v").cast("long").alias("v"))
    assert rows(got, "start", "user_id", "n", "v") == rows(S.batch_twin(files[1], "session"), "start", "user_id", "n", "v")


def test_running_moments_and_static_view(spark, files, tmp_path):
    path, e = files
    sdf = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(path)
    view = spark.read.parquet(f"{SF}/customer.parquet").select("c_custkey", "c_nationkey")
    joined = S.join_view(sdf, view, "user_id", "c_custkey")
    q = S.maintain(joined, f"{tmp_path}/m", {"n": "c_nationkey", "v": "v"}, f"{tmp_path}/c", label="v").trigger(availableNow=True).start()
    q.awaitTermination(120)
    m = S.current(spark, f"{tmp_path}/m", ("n",), "v")
    want = e.join(view, F.col("user_id") == F.col("c_custkey")).agg(F.count("*").alias("n"), F.sum("c_nationkey").alias("s"), F.sum(F.col("c_nationkey") * F.col("v")).alias("sv"), F.sum(F.col("v") * F.col("v")).alias("vv")).first()
    assert (m.count, m.mom1[0], m.momy1[0], m.momy0) == (want["n"], want["s"], want["sv"], want["vv"])
    w, _, _, _ = fm.descend(m, m.mom1 * 0.0, (m.mom1 * 0.0)[:, None][:, :0], learning_rate=1e-3, max_iter=5)
    assert w.shape == (1,) and B.name(()) == "1"
