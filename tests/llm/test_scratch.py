import pytest

from nestagg.llm import scratch


class Session:
    """As much of a session on a cluster as the look-up touches."""

    def __init__(self, spark, master, folder):
        self.conf = type("Conf", (), {"get": staticmethod(lambda name, default=None: folder)})
        none = type("None_", (), {"isDefined": staticmethod(lambda: False)})
        jvm = type("Sc", (), {"getCheckpointDir": staticmethod(lambda: none)})
        self.sparkContext = type("Context", (), {"master": master, "_jsc": type("J", (), {"sc": staticmethod(lambda: jvm)}), "setCheckpointDir": staticmethod(lambda x: None)})


def test_a_cluster_needs_a_shared_folder(spark):
    for master in ("yarn", "spark://host:7077", "local-cluster[3,2,1024]", "k8s://x"):
        with pytest.raises(RuntimeError):
            scratch.shared_dir(Session(spark, master, None))
        assert scratch.shared_dir(Session(spark, master, "hdfs://a/b/")) == "hdfs://a/b"
    for master in ("local", "local[8]", "local[*]", "local[2,3]"):
        assert scratch.shared_dir(Session(spark, master, None)).startswith("file:/")


def test_tables_come_and_go(spark):
    held = scratch.Scratch(spark)
    t = held.keep(spark.range(5), "t")
    assert t.count() == 5
    held.drop("t", "unknown")
    with pytest.raises(Exception):
        spark.read.parquet(t.inputFiles()[0]).count()
