"""Kept models and moments; counters of a run."""

import numpy as np
import pytest

from nestagg import cost
from nestagg import workloads as W
from nestagg.ml import fm, linreg, tensors
from nestagg.plans import batch as B
from nestagg.plans import views as V
from nestagg.sources import store

SF = "/root/testdata/sf0.001"


def test_models_and_moments_come_back_equal(spark, tmp_path):
    q = W.feature_query(spark, SF, "h0e")
    for name, model in (("fm", fm.fit(q, rank=2, max_iter=3)), ("lin", linreg.fit(q, solver="normal")), ("raw", fm.fit(q, rank=1, max_iter=1, scale=False, learning_rate=1e-9))):
        path = str(tmp_path / name)
        store.save_model(spark, model, path)
        back = store.load_model(spark, path)
        assert back.w_lin.tolist() == model.w_lin.tolist() and back.w_fac.shape == model.w_fac.shape and back.w_fac.tolist() == model.w_fac.tolist()
        assert (back.features, back.scaling, back.label, back.history, back.iterations) == (model.features, model.scaling, model.label, model.history, model.iterations)
    for need in ("fm", "linear"):
        m = tensors.compute(q, need)
        path = str(tmp_path / need)
        store.save_moments(spark, m, path)
        back = store.load_moments(spark, path)
        assert np.array_equal(back.mom2, m.mom2) and (back.mom4 is None) == (m.mom4 is None) and back.count == m.count
        assert fm.loss(back, np.ones(4), np.zeros((4, 0))) == fm.loss(m, np.ones(4), np.zeros((4, 0)))
    with pytest.raises(ValueError):
        store.load_model(spark, str(tmp_path / "linear"))


def test_views_come_back_equal(spark, tmp_path):
    view = spark.createDataFrame([(1, 2.0), (2, None)], "k long, v double")
    store.save_view(view, str(tmp_path / "v"))
    assert sorted(store.load_view(spark, str(tmp_path / "v"), view.schema).collect(), key=str) == sorted(view.collect(), key=str)


def test_counters_tell_pushed_from_joined(spark):
    q = W.feature_query(spark, SF, "h3")
    batch = B.moments(q.features, 2, q.label, "linear")
    joined, pushed = (cost.shuffled(V.execute(q, batch, strategy=s)) for s in ("join", "pushed"))
    rows = sum(n.frame.count() for n in q.root.walk())
    assert 0 < joined["scanned_rows"] <= rows and 0 < pushed["scanned_rows"] <= rows
    assert pushed["shuffle_rows"] > 0 and pushed["shuffle_bytes"] > 0
