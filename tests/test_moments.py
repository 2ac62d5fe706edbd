"""View trees, tensors and training against literal computation."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from nestagg.ml import baselines, features, fm, linreg, metrics, params, tensors
from nestagg.plans import batch as B
from nestagg.plans import layout as L
from nestagg.plans import views as V
from nestagg.sources import Catalog, FeatureQuery, Node
from nestagg import workloads as W

SF = "/root/testdata/sf0.001"


def micro(spark, sales=None, stores=None, items=None, unique=True):
    sales = [(1, 1, 2), (1, 2, 1), (2, 1, 3), (2, 1, 3)] if sales is None else sales
    s = spark.createDataFrame(sales, "item long, store long, units long")
    r = spark.createDataFrame([(1, 10), (2, 20)] if stores is None else stores, "store long, city long")
    i = spark.createDataFrame([(1, 5), (2, 7)] if items is None else items, "item long, price long")
    kids = [Node("items", i, {"p": "price"}, ("item",), ("item",), unique=unique), Node("stores", r, {"c": "city"}, ("store",), ("store",), unique=unique)]
    return FeatureQuery(Node("sales", s, {"i": "item", "s": "store", "u": "units"}, children=kids), ("i", "s", "c", "p"), "u")


def values(query, batch, **how):
    row = V.execute(query, batch, **how).first()
    return {B.name(m): float(row[f"m{k}"]) for k, m in enumerate(batch)}


def test_counts_of_the_batch():
    fs = ("a", "b", "c", "d")
    assert len(B.moments(fs, 4)) == 70
    fm_batch = B.moments(fs, 4, None, "fm")
    assert [sum(B.degree(m) == d for m in fm_batch) for d in range(5)] == [1, 4, 10, 16, 19]
    assert len(B.chunk(fm_batch, 20)) == 3


@pytest.mark.parametrize("strategy", ["join", "pushed", "trie", "trie_explicit"])
@pytest.mark.parametrize("exact", [False, True])
def test_worked_example(spark, strategy, exact):
    q = micro(spark)
    got = values(q, B.moments(q.features, 4, "u", "all"), strategy=strategy, exact=exact)
    want = {"1": 4, "i": 6, "s": 5, "c": 50, "p": 24, "i^2": 10, "i*s": 7, "c*i": 70, "i*p": 38, "i*u": 15, "c*s": 70, "p*s": 29, "s*u": 10, "c^2": 700, "c*p": 290, "c*u": 100, "p^2": 148, "p*u": 57, "u^2": 23, "c^2*p": 3900, "c*p*s": 390, "p^3": 936, "c*i*p*s": 530, "c^2*p^2": 22300, "c^4": 190000, "p^4": 6052}
    assert {k: got[k] for k in want} == want


EDGES = {
    "empty fact": dict(sales=[]),
    "missing dimension key": dict(sales=[(1, 1, 2), (9, 1, 5), (1, 9, 5)]),
    "unused dimension key": dict(stores=[(1, 10), (2, 20), (3, 30)]),
    "duplicate dimension keys": dict(stores=[(1, 10), (1, 11), (2, 20)], items=[(1, 5), (1, 6), (2, 7)], unique=False),
    "null feature and key": dict(sales=[(1, 1, None), (None, 1, 4), (2, 1, 3)], stores=[(1, 10), (2, None)]),
    "single row": dict(sales=[(2, 2, 7)]),
}


@pytest.mark.parametrize("case", list(EDGES))
def test_edges_agree_with_the_join(spark, case):
    q = micro(spark, **EDGES[case])
    batch = B.moments(q.features, 3, "u", "all")
    want = values(q, batch, strategy="join")
    for strategy in ("pushed", "trie", "trie_explicit"):
        assert values(q, batch, strategy=strategy) == want
    if case == "empty fact":
        assert set(want.values()) == {0.0}


def test_multiplicities_scale_and_split(spark):
    q = micro(spark)
    batch = B.moments(q.features, 2, "u", "linear")
    q.root.mult = "3"
    thrice = values(q, batch)
    q.root.mult = None
    assert thrice == {k: 3 * v for k, v in values(q, batch).items()}
    a, b = micro(spark, sales=[(1, 1, 2), (1, 2, 1)]), micro(spark, sales=[(2, 1, 3), (2, 1, 3)])
    va, vb = values(a, batch), values(b, batch)
    assert values(q, batch) == {k: va[k] + vb[k] for k in va}
    q.root.mult = "0"
    assert set(values(q, batch).values()) == {0.0}


@pytest.mark.parametrize("name", ["h0e", "h1", "h2", "h3"])
def test_strategies_agree_on_workloads(spark, name):
    q = W.feature_query(spark, SF, name)
    batch = B.moments(q.features, 2, q.label, "linear")
    want = values(q, batch, strategy="join")
    for strategy in ("pushed", "trie", "trie_explicit"):
        assert values(q, batch, strategy=strategy) == want
    order = [c.name for c in reversed(q.root.children)]
    assert values(q, batch, strategy="trie", order=order) == want


def test_layouts_show_in_the_plan(spark):
    q = W.feature_query(spark, SF, "h0e")
    batch = B.moments(q.features, 2, q.label, "linear")
    seen = {}
    for kind in L.KINDS:
        df = V.execute(q, batch, layout=kind)
        plan = df._jdf.queryExecution().executedPlan().toString()
        seen[kind] = plan
        assert "CartesianProduct" not in plan and "NestedLoop" not in plan
    assert "BroadcastHashJoin" in seen["hash"] and "SortMergeJoin" in seen["sorted"] and ":leaf" in seen["tree"] and "SortMergeJoin" in seen["tree"]
    with pytest.raises(ValueError):
        V.execute(q, batch, layout="heap")


def test_each_relation_is_scanned_once(spark):
    q = W.feature_query(spark, SF, "h2")
    plan = V.execute(q, B.moments(q.features, 2, q.label, "linear"))._jdf.queryExecution().sparkPlan().toString()
    assert plan.count("FileScan") == sum(1 for _ in q.root.walk())


def test_owner_errors(spark):
    q = micro(spark)
    with pytest.raises(ValueError):
        FeatureQuery(q.root, ("nothing",), None)
    q.root.children[0].features["c"] = "price"
    with pytest.raises(ValueError):
        FeatureQuery(q.root, ("i",), None)


def test_one_step_of_the_machine(spark):
    """The hand-computed single steps: order, label and gradient form each change them."""
    s = spark.createDataFrame([(1, 1, 2), (1, 2, 1), (2, 1, 3), (2, 1, 3)], "item long, store long, units long")
    q = FeatureQuery(Node("sales", s, {"i": "item", "s": "store", "u": "units"}), ("s", "i"), "u")
    m = tensors.compute(q, "fm")
    table = {
        ("exact", True, "sequential"): ([0.0982, 0.1478], [0.1264608, 0.2132304]),
        ("exact", True, "simultaneous"): ([0.0982, 0.1478], [0.13148, 0.21574]),
        ("exact", False, "sequential"): ([-0.0018, -0.0022], [0.0995608, 0.1997804]),
        ("exact", False, "simultaneous"): ([-0.0018, -0.0022], [0.09948, 0.19974]),
        ("as_printed", True, "sequential"): ([0.0982, 0.1478], [0.232304, 0.332304]),
        ("as_printed", True, "simultaneous"): ([0.0982, 0.1478], [0.2574, 0.3574]),
        ("as_printed", False, "sequential"): ([-0.0018, -0.0022], [0.097804, 0.197804]),
        ("as_printed", False, "simultaneous"): ([-0.0018, -0.0022], [0.0974, 0.1974]),
    }
    for (form, labelled, order), (lin, fac) in table.items():
        w, v, _, _ = fm.descend(m, np.zeros(2), np.array([[0.1], [0.2]]), learning_rate=0.01, max_iter=1, normalize="none", omega_gradient=form, labelled=labelled, update_order=order)
        assert w == pytest.approx(lin, abs=1e-12) and v.ravel() == pytest.approx(fac, abs=1e-12)


def test_gradient_is_the_numeric_one():
    rnd = np.random.default_rng(4)
    x, y = rnd.normal(size=(50, 4)), rnd.normal(size=50)
    fs = ("a", "b", "c", "d")
    vals = {m: float(np.prod([(y if v == "y" else x[:, fs.index(v)]) ** e for v, e in m] or [np.ones(50)], axis=0).sum()) for m in B.moments(fs, 4, "y", "fm")}
    m = tensors.from_values(vals, fs, "y", 4)
    w, v = rnd.normal(size=4), rnd.normal(size=(4, 2))

    def loss(w, v):
        e = x @ w + 0.5 * (((x @ v) ** 2).sum(1) - ((x**2) @ (v**2)).sum(1)) - y
        return 0.5 * (e**2).sum()

    assert fm.loss(m, w, v) == pytest.approx(loss(w, v))
    p = fm._pair_products(v, np.ones((4, 4)))
    g_w, off = fm.residual1(m, w, p, True), 1 - np.eye(4)
    g_v = (fm.residual2(m, w, p, True) * off) @ v
    eps = 1e-6
    for i in range(4):
        d = np.eye(4)[i] * eps
        assert g_w[i] == pytest.approx((loss(w + d, v) - loss(w - d, v)) / 2 / eps, rel=1e-5)
        for k in range(2):
            dv = np.zeros((4, 2))
            dv[i, k] = eps
            assert g_v[i, k] == pytest.approx((loss(w, v + dv) - loss(w, v - dv)) / 2 / eps, rel=1e-4)
    printed = (fm.residual2(m, w, p, True) * off).sum(axis=1)
    assert not np.allclose(printed, g_v[:, 0])


def test_moments_equal_scans_equal_dense_descent(spark):
    q = W.feature_query(spark, SF, "h0e")
    opts = dict(rank=2, learning_rate=0.05, max_iter=3)
    for order in ("sequential", "simultaneous"):
        a = fm.fit(q, update_order=order, **opts)
        b = baselines.iterate_over_join(q, update_order=order, **opts)
        assert metrics.agreement(a, b) < 1e-9
        z, _ = features.standardize(q)
        rows = baselines.pandas_extract(z)
        w, v = baselines.numpy_bgd(rows, q.features, q.label, *params.init(4, 2), learning_rate=0.05, max_iter=3, update_order=order)
        assert np.abs(a.w_lin - w).max() < 1e-9 and np.abs(a.w_fac - v).max() < 1e-9


def test_linear_regression_solvers_agree(spark):
    q, truth = W.planted_query(spark, SF)
    normal = linreg.fit(q, solver="normal", scale=False)
    assert normal.w_lin == pytest.approx(truth[0], abs=1e-9)
    bgd = linreg.fit(q, scale=False, learning_rate=0.3, max_iter=500)
    assert bgd.w_lin == pytest.approx(truth[0], abs=1e-6)
    assert list(baselines.mllib_linreg(q).coefficients) == pytest.approx(truth[0], abs=1e-6)
    shifted = linreg.fit(q, solver="normal", scale=False, fit_intercept=True)
    assert shifted.features[-1] == "one" and shifted.w_lin[-1] == pytest.approx(0, abs=1e-6)


def test_machine_recovers_planted_interactions(spark):
    q, truth = W.planted_query(spark, SF, interactions=True)
    model = fm.fit(q, rank=2, scale=False, learning_rate=0.1, max_iter=2000, keep_history=True)
    assert model.history[-1] < 1e-6 < model.history[0] and model.history == sorted(model.history, reverse=True)
    assert model.w_lin == pytest.approx(truth[0], abs=1e-3)
    scan = metrics.by_scan(q, model).first()
    assert scan["r2"] > 0.9999
    early = fm.fit(q, rank=2, scale=False, learning_rate=0.1, max_iter=2000, tol=1e-3)
    assert early.iterations < 2000


def test_real_signal(spark):
    q = W.feature_query(spark, "/root/testdata/sf0.01", "h5")
    z, _ = features.standardize(q)
    model = linreg.fit(q, solver="normal")
    assert metrics.by_scan(z, model).first()["r2"] > 0.3


def test_degenerate_machines(spark):
    q = micro(spark)
    flat = fm.fit(q, rank=2, init="zeros", max_iter=3)
    assert not flat.w_fac.any()
    wide = fm.fit(q, rank=6, max_iter=2)
    assert wide.w_fac.shape == (4, 6)
    one = FeatureQuery(q.root, ("p",), "u")
    assert fm.fit(one, rank=1, max_iter=2).w_fac.shape == (1, 1)
    assert fm.fit(q, rank=1, max_iter=1, max_entries=1).iterations == 1  # falls back to scans


def test_prediction_forms_agree(spark):
    x = spark.createDataFrame([(1, 2, 3, 4)], "a int, b int, c int, d int")
    m = fm.Model(("a", "b", "c", "d"), np.ones(4), np.ones((4, 1)))
    assert fm.predict(x, m).first()["prediction"] == 45
    q = W.feature_query(spark, SF, "h0e")
    model = fm.fit(q, rank=3, max_iter=2)
    rows = q.joined().limit(50)
    a, b = fm.predict(rows, model).collect(), fm.predict_batches(rows, model).collect()
    assert sorted(r.prediction for r in a) == pytest.approx(sorted(r.prediction for r in b))
    lit = sum(model.w_lin[i] * 1.0 for i in range(0))
    assert lit == 0
    z = [(a[0][f] - model.scaling.mean[f]) / model.scaling.sd[f] for f in model.features]
    want = sum(w * v for w, v in zip(model.w_lin, z)) + sum(model.w_fac[i] @ model.w_fac[j] * z[i] * z[j] for i, j in itertools.combinations(range(4), 2))
    assert a[0].prediction == pytest.approx(want * model.scaling.sd["u"] + model.scaling.mean["u"])


def test_catalog_sources(spark, tmp_path):
    c = Catalog(spark)
    c.from_dict("d", {(("a", 1), ("b", 2)): 3})
    assert c.relation("d").first()["_mult"] == 3
    c.from_array("v", np.array([1.0, 0.0]))
    assert c.size("v") == 2
    spark.createDataFrame([(1, "x")], "a int, b string").write.csv(f"{tmp_path}/c")
    assert c.read("c", "csv", f"{tmp_path}/c", "a int, b string").first()["b"] == "x"
    spark.createDataFrame([(1, "x")], "a int, b string").write.orc(f"{tmp_path}/o")
    assert c.read("o", "orc", f"{tmp_path}/o").count() == 1
    c.relation("v", keys=("idx",))
    assert c.is_unique("v", ("idx",))


def test_both_routes_of_a_fit_honour_every_option(spark):
    q = W.feature_query(spark, SF, "h0e")
    common = {"rank": 2, "learning_rate": 0.05, "max_iter": 3}
    for options in (
        {}, {"tol": 10.0}, {"l2": 0.1}, {"normalize": "none", "learning_rate": 1e-6}, {"update_order": "simultaneous"}, {"omega_gradient": "as_printed", "learning_rate": 0.005},
        {"keep_history": True}, {"no_pairs": ("c",)}, {"no_pairs": ("c",), "omega_gradient": "as_printed", "learning_rate": 0.005}, {"target": None}, {"scale": False, "learning_rate": 1e-9},
    ):
        a = fm.fit(q, **{**common, **options})
        b = fm.fit(q, max_entries=0, **{**common, **options})
        assert np.allclose(a.w_lin, b.w_lin, rtol=1e-7, atol=1e-9) and np.allclose(a.w_fac, b.w_fac, rtol=1e-7, atol=1e-9), options
        assert a.iterations == b.iterations and np.allclose(a.history, b.history, rtol=1e-7)
    with pytest.raises(ValueError):
        fm.fit(q, max_entries=0, normalize="sum")
    with pytest.raises(TypeError):
        fm.fit(q, max_entries=0, unknown=1)


def test_a_wide_model_takes_the_scan_route(spark):
    rng = np.random.default_rng(3)
    fs = tuple(f"x{i}" for i in range(25))
    rows = [[float(v) for v in r] for r in rng.normal(size=(40, 26))]
    df = spark.createDataFrame(rows, ", ".join(f"{c} double" for c in (*fs, "y")))
    q = FeatureQuery(Node("wide", df, {**{f: f for f in fs}, "y": "y"}), fs, "y")
    given = (np.zeros(25), 0.1 * rng.normal(size=(25, 2)))
    got = fm.fit(q, rank=2, scale=False, init="given", given=given, learning_rate=0.05, max_iter=2)
    want = baselines.numpy_bgd(df.toPandas(), fs, "y", *given, learning_rate=0.05, max_iter=2)
    assert np.allclose(got.w_lin, want[0]) and np.allclose(got.w_fac, want[1])


def test_wide_batches_are_computed_in_parts(spark):
    q = W.feature_query(spark, SF, "h0e")
    batch = B.moments(q.features, 4, q.label, "fm")
    whole = V.execute(q, batch).first()
    for width in (1, 7, len(batch) - 1):
        assert V.execute(q, batch[:20], width=width).first().asDict() == {f"m{i}": whole[i] for i in range(20)}
    grouped = sorted(map(tuple, V.execute(q, batch[:9], group_by=("c",)).collect()))
    assert sorted(map(tuple, V.execute(q, batch[:9], group_by=("c",), width=4).collect())) == grouped


def test_order_and_levels_follow_sizes(spark):
    for name in ("h1", "h2", "h3"):
        q = W.feature_query(spark, SF, name)
        batch = B.moments(q.features, 2, q.label, "linear")
        want = V.execute(q, batch, strategy="join", exact=True).first()
        assert V.execute(q, batch, exact=True).first() == want
        assert V.execute(q, batch, exact=True, group_by=()).first() == want
    plan = V.execute(W.feature_query(spark, SF, "h1"), [B.monomial("mo", "z")])._jdf.queryExecution().optimizedPlan().toString()
    assert "k:l_partkey" not in "".join(x for x in plan.splitlines() if "Aggregate [" in x)


def test_choice_of_a_layout():
    assert L.choose(10, 3) == "hash" and L.choose(10**9, 3) == "auto" and L.choose(10**9, 3, stored_sorted=True) == "sorted"


def test_leaves_by_halving(spark):
    cuts = [3, 7, 7.5, 20]
    got = spark.range(25).select(L.leaf(F.col("id"), cuts).alias("x")).collect()
    assert [r.x for r in got] == [sum(c <= i for c in cuts) for i in range(25)]
    assert spark.range(1).select(L.leaf(F.col("id"), []).alias("x")).first().x == 0


def test_mainstream_baselines(spark):
    from nestagg import workloads

    got = {r.monomial: r.value for r in workloads.queries()["baseline_two_step"](spark, SF).collect()}
    want = {r.monomial: r.value for r in workloads.queries()["ablation_trie"](spark, SF).collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) <= 1e-9 * max(1, abs(want[k])) for k in want)
    mse = {r.learner: r.mse for r in workloads.queries()["baseline_fm_losses"](spark, SF).collect()}
    assert mse["moments"] <= mse["constant"] + 1e-9 and mse["moments"] <= mse["two_step_mllib"] + 1e-3


def test_stored_nested_relation(spark):
    from nestagg.sources import catalog

    df = spark.createDataFrame([(i % 7, i % 3, i) for i in range(100)], "a int, b int, c int")
    catalog.write_trie(df, "nested_rel", ["a", "b"], buckets=4)
    try:
        t = spark.table("nested_rel")
        assert sorted(map(tuple, t.collect())) == sorted(map(tuple, df.collect()))
        plan = t.groupBy("a").count()._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan
    finally:
        spark.sql("drop table nested_rel")
