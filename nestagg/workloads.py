"""Feature-extraction queries over the given tables, and the queries that run every method on them.

H0   the running example: lineitem as sales, supplier as stores, part as items
H0e  the same join with small integer features, so that every sum is exact in a double
H1   a deeper star with orders; H2 a snowflake (nation and region twice); H3 many-to-many
H4   a wide dense matrix; H5 documents with a real signal
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .ml import baselines, features, fm, linreg, metrics, tensors
from .plans import batch as B
from .plans import views as V
from .sources.catalog import MULT, FeatureQuery, Node, read_table
from .sources.store import new_folder

# (features, label, SQL select list in the features' order plus label, SQL FROM clause)
SQL_QUERIES: dict[str, tuple[tuple[str, ...], str, dict[str, str], str]] = {
    "h0": (
        ("i", "s", "c", "p"), "u",
        {"i": "l_partkey", "s": "l_suppkey", "c": "s_nationkey", "p": "CAST(round(p_retailprice * 10) AS BIGINT)", "u": "CAST(l_quantity AS BIGINT)"},
        "lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN part ON l_partkey = p_partkey",
    ),
    "h0e": (
        ("ln", "sk", "c", "z"), "u",
        {"ln": "l_linenumber", "sk": "l_suppkey % 10", "c": "s_nationkey", "z": "p_size", "u": "CAST(l_quantity AS BIGINT)"},
        "lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN part ON l_partkey = p_partkey",
    ),
    "h1": (
        ("ln", "z", "pr", "sn", "rg", "mo"), "u",
        {"ln": "l_linenumber", "z": "p_size", "pr": "CAST(round(p_retailprice * 10) AS BIGINT) - 9000", "sn": "s_nationkey", "rg": "n_regionkey", "mo": "month(o_orderdate)", "u": "CAST(l_quantity AS BIGINT)"},
        "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey",
    ),
    "h2": (
        ("ln", "z", "mo", "sn", "sr", "cn", "cr", "cb", "sb"), "u",
        {"ln": "l_linenumber", "z": "p_size", "mo": "month(o_orderdate)", "sn": "s_nationkey", "sr": "ns.n_regionkey", "cn": "c_nationkey", "cr": "nc.n_regionkey", "cb": "CAST(floor(c_acctbal / 1000) AS BIGINT)", "sb": "CAST(floor(s_acctbal / 1000) AS BIGINT)", "u": "CAST(l_quantity AS BIGINT)"},
        "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation nc ON c_nationkey = nc.n_nationkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ns ON s_nationkey = ns.n_nationkey",
    ),
    "h3": (
        ("cb", "op", "k"), "u",
        {"cb": "CAST(floor(c_acctbal / 1000) AS BIGINT)", "op": "CAST(floor(o_totalprice / 10000) AS BIGINT)", "k": "CAST(json_extract_string(props, '$.k') AS BIGINT)", "u": "CAST(floor(value) AS BIGINT)"},
        "customer JOIN orders ON o_custkey = c_custkey JOIN events ON user_id = c_custkey",
    ),
}


def _part_supplier(t, sup: dict, part: dict) -> list[Node]:
    return [
        Node("part", t("part"), part, ("p_partkey",), ("l_partkey",), unique=True),
        Node("supplier", t("supplier"), sup, ("s_suppkey",), ("l_suppkey",), unique=True),
    ]


def feature_query(spark: SparkSession, sf_dir: str, name: str) -> FeatureQuery:
    t = lambda x: read_table(spark, sf_dir, x)
    unit = "cast(l_quantity as bigint)"
    if name == "h0":
        root = Node("lineitem", t("lineitem"), {"i": "l_partkey", "s": "l_suppkey", "u": unit}, children=_part_supplier(t, {"c": "s_nationkey"}, {"p": "cast(round(p_retailprice * 10) as bigint)"}))
    elif name == "h0e":
        root = Node("lineitem", t("lineitem"), {"ln": "l_linenumber", "sk": "l_suppkey % 10", "u": unit}, children=_part_supplier(t, {"c": "s_nationkey"}, {"z": "p_size"}))
    elif name == "h1":
        ps = _part_supplier(t, {"sn": "s_nationkey"}, {"z": "p_size", "pr": "cast(round(p_retailprice * 10) as bigint) - 9000"})
        ps[1].children = [Node("nation", t("nation"), {"rg": "n_regionkey"}, ("n_nationkey",), ("s_nationkey",), unique=True)]
        root = Node("lineitem", t("lineitem"), {"ln": "l_linenumber", "u": unit}, children=[Node("orders", t("orders"), {"mo": "month(o_orderdate)"}, ("o_orderkey",), ("l_orderkey",), unique=True), *ps])
    elif name == "h2":
        nation = lambda f, k: Node(f"nation_{f}", t("nation"), {f: "n_regionkey"}, ("n_nationkey",), (k,), unique=True)
        ps = _part_supplier(t, {"sn": "s_nationkey", "sb": "cast(floor(s_acctbal / 1000) as bigint)"}, {"z": "p_size"})
        ps[1].children = [nation("sr", "s_nationkey")]
        cust = Node("customer", t("customer"), {"cn": "c_nationkey", "cb": "cast(floor(c_acctbal / 1000) as bigint)"}, ("c_custkey",), ("o_custkey",), [nation("cr", "c_nationkey")], unique=True)
        orders = Node("orders", t("orders"), {"mo": "month(o_orderdate)"}, ("o_orderkey",), ("l_orderkey",), [cust], unique=True)
        root = Node("lineitem", t("lineitem"), {"ln": "l_linenumber", "u": unit}, children=[orders, *ps])
    elif name == "h3":
        root = Node(
            "customer", t("customer"), {"cb": "cast(floor(c_acctbal / 1000) as bigint)"},
            children=[
                Node("orders", t("orders"), {"op": "cast(floor(o_totalprice / 10000) as bigint)"}, ("o_custkey",), ("c_custkey",)),
                Node("events", t("events"), {"k": "cast(get_json_object(props, '$.k') as bigint)", "u": "cast(floor(value) as bigint)"}, ("user_id",), ("c_custkey",)),
            ],
        )
    elif name == "h5":
        docs = t("documents").select("doc_id", F.length("text").alias("nc"), F.size(F.split("text", r"\s+")).alias("nw"), F.size(F.array_distinct(F.split("text", r"\s+"))).alias("nd"))
        root = Node("labels", t("labels"), {"y": "quality"}, children=[Node("documents", docs, {"nc": "nc", "nw": "nw", "dr": "cast(nd as double) / greatest(nw, 1)"}, ("doc_id",), ("doc_id",), unique=True)])
        return FeatureQuery(root, ("nc", "nw", "dr"), "y")
    else:
        raise ValueError(f"unknown workload {name!r}")
    fs, label, *_ = SQL_QUERIES[name]
    return FeatureQuery(root, fs, label)


def planted(spark: SparkSession, sf_dir: str, interactions: bool = False, strategy_rows: bool = True) -> tuple[DataFrame, tuple[str, ...], tuple]:
    """Standardised H0e rows with a label computed from known parameters: for accuracy tests only."""
    q, _ = features.standardize(feature_query(spark, sf_dir, "h0e"))
    a = (0.5, -0.3, 0.2, 0.1)
    v = ((0.3, -0.2), (0.4, 0.1), (-0.2, 0.3), (0.1, 0.2))
    y = sum((F.lit(w) * F.col(f) for w, f in zip(a, q.features, strict=True)), F.lit(0.0))
    if interactions:
        for i, f in enumerate(q.features):
            for j in range(i + 1, 4):
                y = y + F.lit(sum(v[i][k] * v[j][k] for k in range(2))) * F.col(f) * F.col(q.features[j])
    return q.joined().withColumn("y", y), q.features, (a, v)


def planted_query(spark: SparkSession, sf_dir: str, interactions: bool = False) -> tuple[FeatureQuery, tuple]:
    rows, fs, truth = planted(spark, sf_dir, interactions)
    return FeatureQuery(Node("planted", rows, {**{f: f for f in fs}, "y": "y"}, mult=MULT), fs, "y"), truth


# --- oracle SQL -----------------------------------------------------------


def sql_monomial(m: B.Monomial, cast: str) -> str:
    return " * ".join(f"CAST({v} AS {cast})" for v, e in m for _ in range(e)) or f"CAST(1 AS {cast})"


def sql_batch(name: str, batch: list[B.Monomial], cast: str = "DOUBLE") -> str:
    """(monomial, value) straight over the join: shares nothing with the view plans."""
    _, _, exprs, source = SQL_QUERIES[name]
    cols = ", ".join(f"{e} AS {v}" for v, e in exprs.items())
    sums = ", ".join(f"coalesce(sum({sql_monomial(m, cast)}), 0)::DOUBLE AS m{i}" for i, m in enumerate(batch))
    rows = " UNION ALL ".join(f"SELECT '{B.name(m)}' AS monomial, m{i} AS value FROM r" for i, m in enumerate(batch))
    return f"WITH q AS (SELECT {cols} FROM {source}), r AS MATERIALIZED (SELECT {sums} FROM q) {rows}"


def _scaled_cte(name: str, need_label: bool = True) -> str:
    fs, label, exprs, source = SQL_QUERIES[name]
    cols = ", ".join(f"CAST({e} AS DOUBLE) AS {v}" for v, e in exprs.items())
    use = [*fs, label]
    stat = ", ".join(f"sum({v}) / count(*) AS mu_{v}, sqrt(sum({v} * {v}) / count(*) - (sum({v}) / count(*)) * (sum({v}) / count(*))) AS sd_{v}" for v in use)
    z = ", ".join(f"({v} - mu_{v}) / (CASE WHEN sd_{v} > 1e-12 THEN sd_{v} ELSE 1 END) AS {v}" for v in use)
    return f"q AS (SELECT {cols} FROM {source}), st AS (SELECT {stat} FROM q), z AS MATERIALIZED (SELECT {z} FROM q, st)"


def _mom_cte(fs, label, degree: int) -> tuple[str, Callable]:
    """A one-row table of means of products, and a function that names its columns."""
    from itertools import combinations_with_replacement as cwr

    col = lambda *v: "e_" + "_".join(sorted(v)) if v else "1"
    want = [c for d in range(2, degree + 1) for c in cwr(fs, d)]
    want += [(label, *c) for d in range(0, degree // 2 + 1) for c in cwr(fs, d)] + [(label, label)]
    sums = ", ".join(f"sum({' * '.join(c)}) / count(*) AS {col(*c)}" for c in dict.fromkeys(tuple(sorted(c)) for c in want))
    return f"mo AS MATERIALIZED (SELECT {sums} FROM z)", col


def sql_linreg(name: str, rate: float, iters: int) -> str:
    fs, label, *_ = SQL_QUERIES[name]
    mom, col = _mom_cte(fs, label, 2)
    step = ", ".join(f"w_{f} - {rate} * ({' + '.join(f'{col(f, g)} * w_{g}' for g in fs)} - {col(f, label)})" for f in fs)
    init = ", ".join(f"0.0::DOUBLE AS w_{f}" for f in fs)
    out = " UNION ALL ".join(f"SELECT '{f}' AS param, round(w_{f}, 6) + 0.0 AS value FROM fin" for f in fs)
    return f"WITH RECURSIVE {_scaled_cte(name)}, {mom}, it AS (SELECT 0 AS k, {init} UNION ALL SELECT k + 1, {step} FROM it, mo WHERE k < {iters}), fin AS (SELECT * FROM it WHERE k = {iters}) {out}"


def _sql_fm_parts(fs, label, rank, col, labelled=True, w="w_"):
    pp = {(g, h): "(" + " + ".join(f"v_{g}_{k} * v_{h}_{k}" for k in range(rank)) + ")" for i, g in enumerate(fs) for h in fs[i + 1 :]}
    a = lambda f: " + ".join([*[f"{w}{g} * {col(f, g)}" for g in fs], *[f"{p} * {col(f, g, h)}" for (g, h), p in pp.items()]]) + (f" - {col(f, label)}" if labelled else "")
    b = lambda f, g, w_="n_": " + ".join([*[f"{w_}{h} * {col(f, g, h)}" for h in fs], *[f"{p} * {col(f, g, h, k)}" for (h, k), p in pp.items()]]) + (f" - {col(f, g, label)}" if labelled else "")
    return a, b


def sql_fm(name: str, rank: int, rate: float, iters: int, *, labelled: bool = True, as_printed: bool = False) -> str:
    """The descent as a recursion over one row of parameters, from the update algebra alone; sequential order: the
    factors' step reads the new linear parameters of an inner select."""
    fs, label, *_ = SQL_QUERIES[name]
    mom, col = _mom_cte(fs, label, 4)
    a, b = _sql_fm_parts(fs, label, rank, col, labelled)
    n = len(fs)
    w0 = ", ".join(f"0.0::DOUBLE AS w_{f}" for f in fs)
    v0 = ", ".join(f"0.1 * sin(12.9898 * ({i * rank + k} + 1) + 4.1414 * 1) AS v_{f}_{k}" for i, f in enumerate(fs) for k in range(rank))
    new_w = ", ".join(f"w_{f} - {rate} * ({a(f)}) AS n_{f}" for f in fs)
    # one named column for each pair's residual keeps the text short
    res = ", ".join(f"({b(fs[i], fs[j])}) AS b_{fs[i]}_{fs[j]}" for i in range(n) for j in range(i + 1, n))
    bb = lambda f, g: f"b_{f}_{g}" if fs.index(f) < fs.index(g) else f"b_{g}_{f}"
    weight = lambda g, k: "1.0" if as_printed else f"v_{g}_{k}"
    new_v = ", ".join(f"v_{f}_{k} - {rate} * ({' + '.join(f'{bb(f, g)} * {weight(g, k)}' for g in fs if g != f)})" for f in fs for k in range(rank))
    state_v = ", ".join(f"v_{f}_{k}" for f in fs for k in range(rank))
    step = f"SELECT k + 1, {', '.join(f'n_{f}' for f in fs)}, {new_v} FROM (SELECT k, {', '.join(f'n_{f}' for f in fs)}, {state_v}, {res} FROM (SELECT k, {new_w}, {state_v}, mo.* FROM it, mo WHERE k < {iters}))"
    out = " UNION ALL ".join([*[f"SELECT 'lin:{f}' AS param, round(w_{f}, 6) + 0.0 AS value FROM fin" for f in fs], *[f"SELECT 'fac:{f}:{k}' AS param, round(v_{f}_{k}, 6) + 0.0 AS value FROM fin" for f in fs for k in range(rank)]])
    return f"WITH RECURSIVE {_scaled_cte(name)}, {mom}, it AS (SELECT 0 AS k, {w0}, {v0} UNION ALL {step}), fin AS (SELECT * FROM it WHERE k = {iters}) {out}"


# --- queries --------------------------------------------------------------


def param_rows(spark: SparkSession, model: fm.Model, kind: str) -> DataFrame:
    if kind == "lin":
        rows = [(f, round(float(model.w_lin[i]), 6) + 0.0) for i, f in enumerate(model.features)]
    else:
        rows = [(f"lin:{f}", round(float(model.w_lin[i]), 6) + 0.0) for i, f in enumerate(model.features)]
        rows += [(f"fac:{f}:{k}", round(float(model.w_fac[i, k]), 6) + 0.0) for i, f in enumerate(model.features) for k in range(model.w_fac.shape[1])]
    return spark.createDataFrame(rows, "param string, value double")


def _moments(name: str, batch_of, **how):
    def run(spark, sf_dir):
        q = feature_query(spark, sf_dir, name)
        b = batch_of(q)
        return V.to_long(V.execute(q, b, **how), b)

    return run


def _order(q, d):
    from itertools import combinations_with_replacement as cwr

    return list(dict.fromkeys(B.monomial(*c) for c in cwr(q.features, d)))


def _rung(name: str):
    def run(spark, sf_dir):
        q = feature_query(spark, sf_dir, "h0e")
        return baselines.rung(name, q, LADDER_BATCH(q))

    return run


def LADDER_BATCH(q) -> list[B.Monomial]:
    return B.moments(q.features, 2, q.label, "linear")


def _pair(strategy: str, which=("c", "p")):
    def run(spark, sf_dir):
        q = feature_query(spark, sf_dir, "h0")
        batch = [B.monomial("c", "c"), B.monomial("c", "p")] if which == "both" else [B.monomial(*which)]
        return V.to_long(V.execute(q, batch, strategy=strategy, exact=True), batch)

    return run


def _mom2_dynamic(spark, sf_dir):
    q = feature_query(spark, sf_dir, "h0e")
    return baselines.dynamic_fields(q, _order(q, 2)).select("monomial", (F.col("value") + F.lit(0.0)).alias("value"))


def _unrolled(spark, sf_dir):
    """Unrolled entries, still reading features out of a map by literal name."""
    q = feature_query(spark, sf_dir, "h0e")
    pairs = [c for v in q.features for c in (F.lit(v), F.col(v).cast("double"))]
    rows = q.joined().select(F.create_map(*pairs).alias("x"), MULT)
    batch = _order(q, 2)
    aggs = []
    for i, m in enumerate(batch):
        value = F.col(MULT).cast("double")
        for v, e in m:
            for _ in range(e):
                value = value * F.element_at("x", v)
        aggs.append(F.sum(value).alias(f"m{i}"))
    return V.to_long(rows.agg(*aggs), batch)


def _linreg(name, rate, iters):
    def run(spark, sf_dir):
        return param_rows(spark, linreg.fit(feature_query(spark, sf_dir, name), learning_rate=rate, max_iter=iters), "lin")

    return run


def _linreg_normal(name):
    def run(spark, sf_dir):
        model = linreg.fit(feature_query(spark, sf_dir, name), solver="normal")
        return param_rows(spark, model, "lin")

    return run


def _fm(rank, rate, iters, **options):
    def run(spark, sf_dir):
        return param_rows(spark, fm.fit(feature_query(spark, sf_dir, "h0e"), rank=rank, learning_rate=rate, max_iter=iters, **options), "fm")

    return run


_FIXED_LIN = (0.5, -0.25, 0.125, 0.0625)
_FIXED_FAC = ((0.5, -0.25), (0.25, 0.5), (-0.5, 0.25), (0.125, -0.125))


def _fixed_model(q) -> fm.Model:
    return fm.Model(q.features, np.array(_FIXED_LIN), np.array(_FIXED_FAC), None, q.label)


def _fm_predict(spark, sf_dir):
    q = feature_query(spark, sf_dir, "h0e")
    got = fm.predict(q.joined(), _fixed_model(q))
    return got.groupBy(*q.features).agg(F.count(F.lit(1)).cast("long").alias("n"), F.max("prediction").alias("prediction"))


def _sql_fm_predict() -> str:
    fs, _, exprs, source = SQL_QUERIES["h0e"]
    lin = " + ".join(f"{w} * {f}" for w, f in zip(_FIXED_LIN, fs, strict=True))
    inter = " + ".join(f"{sum(a * b for a, b in zip(_FIXED_FAC[i], _FIXED_FAC[j], strict=True))} * {fs[i]} * {fs[j]}" for i in range(4) for j in range(i + 1, 4))
    cols = ", ".join(f"{e} AS {v}" for v, e in exprs.items())
    return f"WITH q AS (SELECT {cols} FROM {source}) SELECT {', '.join(fs)}, count(*)::BIGINT AS n, max(CAST({lin} + {inter} AS DOUBLE)) AS prediction FROM q GROUP BY {', '.join(fs)}"


def _fm_loss(spark, sf_dir):
    """The loss of fixed parameters by moments and by a scan of the join."""
    q = feature_query(spark, sf_dir, "h0e")
    m = tensors.compute(q, "fm")
    model = _fixed_model(q)
    scan = metrics.by_scan(q, model).select(F.lit("scan").alias("how"), F.round("loss", 4).alias("loss"))
    return spark.createDataFrame([("moments", round(metrics.from_moments(m, model)["loss"], 4))], "how string, loss double").unionByName(scan)


def _sql_fm_loss() -> str:
    fs, label, exprs, source = SQL_QUERIES["h0e"]
    lin = " + ".join(f"{w} * {f}" for w, f in zip(_FIXED_LIN, fs, strict=True))
    inter = " + ".join(f"{sum(a * b for a, b in zip(_FIXED_FAC[i], _FIXED_FAC[j], strict=True))} * {fs[i]} * {fs[j]}" for i in range(4) for j in range(i + 1, 4))
    cols = ", ".join(f"{e} AS {v}" for v, e in exprs.items())
    return f"WITH q AS (SELECT {cols} FROM {source}), l AS (SELECT round(sum((CAST({lin} + {inter} AS DOUBLE) - {label}) * (CAST({lin} + {inter} AS DOUBLE) - {label})) / 2 / count(*), 4) AS loss FROM q) SELECT 'moments' AS how, loss FROM l UNION ALL SELECT 'scan', loss FROM l"


def _training_relation(spark, sf_dir):
    """The dictionary of the three-relation join: record to multiplicity."""
    q = feature_query(spark, sf_dir, "h0")
    return q.joined().groupBy("i", "s", "c", "p", "u").agg(F.sum(MULT).cast("long").alias("mult"))


def _onehot(spark, sf_dir):
    return features.onehot_moments(feature_query(spark, sf_dir, "h0e"), ("ln", "c"))


def _sql_onehot() -> str:
    _, label, exprs, source = SQL_QUERIES["h0e"]
    cols = ", ".join(f"{e} AS {v}" for v, e in exprs.items())
    one = lambda a, b: f"SELECT '{a}' AS a, CAST({a} AS VARCHAR) AS a_value, '{b}' AS b, CAST({b} AS VARCHAR) AS b_value, count(*)::BIGINT AS n, sum(CAST(u AS DOUBLE)) AS label_sum FROM q GROUP BY {a}, {b}"
    return f"WITH q AS (SELECT {cols} FROM {source}) " + " UNION ALL ".join(one(a, b) for a, b in (("ln", "ln"), ("ln", "c"), ("c", "c")))


def _sql_normal_h5() -> str:
    """Standardised variables turn the normal equations into correlations; three unknowns by determinants."""
    fs = ("nc", "nw", "dr")
    pairs = [(a, b) for i, a in enumerate((*fs, "y")) for b in (*fs, "y")[i + 1 :]]
    r = lambda a, b: "1" if a == b else f"{a}_{b}" if (a, b) in pairs else f"{b}_{a}"

    def det(columns):
        m = [[r(f, c) for c in columns] for f in fs]
        return "(" + " + ".join(f"{m[0][i]} * ({m[1][j]} * {m[2][k]} - {m[1][k]} * {m[2][j]})" for i, j, k in ((0, 1, 2), (1, 2, 0), (2, 0, 1))) + ")"

    solved = " UNION ALL ".join(f"SELECT '{f}' AS param, round({det([*fs[:i], 'y', *fs[i + 1 :]])} / {det(fs)}, 6) AS value FROM c" for i, f in enumerate(fs))
    return (
        r"WITH w AS (SELECT doc_id, length(text) AS nc, string_split_regex(text, '[ \t\n\x0B\f\r]+') AS words FROM documents), "
        "q AS (SELECT nc::DOUBLE AS nc, len(words)::DOUBLE AS nw, len(list_distinct(words))::DOUBLE / greatest(len(words), 1) AS dr, quality::DOUBLE AS y FROM labels JOIN w USING (doc_id)), "
        f"c AS (SELECT {', '.join(f'corr({a}, {b}) AS {a}_{b}' for a, b in pairs)} FROM q) {solved}"
    )


def _correlation(spark, sf_dir):
    return features.correlation(feature_query(spark, sf_dir, "h0e")).select("f", "g", F.round("corr", 6).alias("corr"))


def _sql_correlation() -> str:
    fs, _, exprs, source = SQL_QUERIES["h0e"]
    cols = ", ".join(f"{e} AS {v}" for v, e in exprs.items())
    rows = " UNION ALL ".join(f"SELECT '{f}' AS f, '{g}' AS g, round(corr({f}, {g}), 6) AS corr FROM q" for i, f in enumerate(fs) for g in fs[i:])
    return f"WITH q AS (SELECT {cols} FROM {source}) {rows}"


def _group_moments(spark, sf_dir):
    q = feature_query(spark, sf_dir, "h0e")
    batch = B.moments(("ln", "z"), 2, "u", "linear")
    return V.to_long(V.execute(FeatureQuery(q.root, ("ln", "z"), "u"), batch, group_by=("c",)), batch, keep=("c",))


def _sql_group_moments() -> str:
    _, _, exprs, source = SQL_QUERIES["h0e"]
    cols = ", ".join(f"{e} AS {v}" for v, e in exprs.items())
    batch = B.moments(("ln", "z"), 2, "u", "linear")
    return f"WITH q AS (SELECT {cols} FROM {source}) " + " UNION ALL ".join(f"SELECT c, '{B.name(m)}' AS monomial, sum({sql_monomial(m, 'DOUBLE')}) AS value FROM q GROUP BY c" for m in batch)


def _gram_wide(spark, sf_dir):
    from .operators import la

    return la.gram_wide(read_table(spark, sf_dir, "embeddings").select("vec_id", "embedding")).select("i", "j", F.round("val", 4).alias("val"))


def _two_step(spark, sf_dir):
    q = feature_query(spark, sf_dir, "h0e")
    return baselines.two_step_batch(q, LADDER_BATCH(q), new_folder(spark, "training-relation"))


def _fm_losses(spark, sf_dir):
    return baselines.compare_fm(feature_query(spark, sf_dir, "h0e"), new_folder(spark, "training-relation"))


_FM = lambda q: B.moments(q.features, 4, q.label, "fm")
_ALL4 = lambda q: B.moments(q.features, 4, None, "all")


def _static(name: str) -> FeatureQuery:
    """Features and label only, for building batches without a session."""

    class Stub:
        features, label = SQL_QUERIES[name][0], SQL_QUERIES[name][1]

    return Stub()


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    out = {
        "db_training_relation": _training_relation,
        "opt_mom_cp": _pair("pushed", ("c", "p")),
        "opt_mom_cc": _pair("pushed", ("c", "c")),
        "opt_pair_unfused": _pair("pushed_unfused", "both"),
        "opt_pair_fused": _pair("pushed", "both"),
        "opt_pair_trie": _pair("trie_explicit", "both"),
        "opt_pair_trie_hoisted": _pair("trie", "both"),
        "mom2_dynamic": _mom2_dynamic,
        "mom2_unrolled": _unrolled,
        "mom2_static": _moments("h0e", lambda q: _order(q, 2), strategy="join"),
        **{f"mom{d}_h0": _moments("h0", lambda q, d=d: _order(q, d), exact=True) for d in (2, 3, 4)},
        "mom_batch_h0e": _moments("h0e", _FM),
        "mom_batch_h1": _moments("h1", _FM),
        "mom_batch_h2": _moments("h2", lambda q: B.moments(q.features, 2, q.label, "linear")),
        "mom_batch_h3": _moments("h3", _FM),
        "mom_all_h0e": _moments("h0e", _ALL4),
        **{f"layout_{k}": _moments("h0e", LADDER_BATCH, layout=k) for k in ("hash", "tree", "sorted")},
        **{f"ablation_{k}": _rung(k) for k in baselines.LADDER},
        "ablation_iterate_over_join": lambda s, d: param_rows(s, baselines.iterate_over_join(feature_query(s, d, "h0e"), rank=2, learning_rate=0.05, max_iter=3), "fm"),
        "baseline_two_step": _two_step,
        "baseline_fm_losses": _fm_losses,
        "linreg_bgd_h0e": _linreg("h0e", 0.3, 20),
        "linreg_bgd_h1": _linreg("h1", 0.3, 20),
        "linreg_normal_h0e": _linreg_normal("h0e"),
        "linreg_normal_h1": _linreg_normal("h1"),
        "linreg_normal_h5": _linreg_normal("h5"),
        "fm_predict_h0e": _fm_predict,
        "fm_bgd_h0e_r2": _fm(2, 0.05, 5),
        "fm_bgd_h0e_r4": _fm(4, 0.05, 5),
        "fm_bgd_as_printed": _fm(2, 0.005, 3, target=None, omega_gradient="as_printed"),
        "fm_loss_h0e": _fm_loss,
        "onehot_moments_h0e": _onehot,
        "op_corr_from_moments": _correlation,
        "op_group_moments": _group_moments,
        "la_gram_wide": _gram_wide,
    }
    return out


def oracle_sql() -> dict[str, str]:
    cp, cc = B.monomial("c", "p"), B.monomial("c", "c")
    both = [cc, cp]
    h = _static
    fs, label, exprs, source = SQL_QUERIES["h0"]
    ladder = sql_batch("h0e", LADDER_BATCH(h("h0e")))
    return {
        "db_training_relation": f"SELECT {', '.join(f'{exprs[v]} AS {v}' for v in (*fs, label))}, count(*)::BIGINT AS mult FROM {source} GROUP BY ALL",
        "opt_mom_cp": sql_batch("h0", [cp], "HUGEINT"),
        "opt_mom_cc": sql_batch("h0", [cc], "HUGEINT"),
        **{k: sql_batch("h0", both, "HUGEINT") for k in ("opt_pair_unfused", "opt_pair_fused", "opt_pair_trie", "opt_pair_trie_hoisted")},
        **{k: sql_batch("h0e", _order(h("h0e"), 2)) for k in ("mom2_dynamic", "mom2_unrolled", "mom2_static")},
        **{f"mom{d}_h0": sql_batch("h0", _order(h("h0"), d), "HUGEINT") for d in (2, 3, 4)},
        "mom_batch_h0e": sql_batch("h0e", _FM(h("h0e"))),
        "mom_batch_h1": sql_batch("h1", _FM(h("h1"))),
        "mom_batch_h2": sql_batch("h2", B.moments(h("h2").features, 2, "u", "linear")),
        "mom_batch_h3": sql_batch("h3", _FM(h("h3"))),
        "mom_all_h0e": sql_batch("h0e", _ALL4(h("h0e"))),
        **{f"layout_{k}": ladder for k in ("hash", "tree", "sorted")},
        **{f"ablation_{k}": ladder for k in baselines.LADDER},
        "baseline_two_step": ladder,
        "ablation_iterate_over_join": sql_fm("h0e", 2, 0.05, 3),
        "linreg_bgd_h0e": sql_linreg("h0e", 0.3, 20),
        "linreg_bgd_h1": sql_linreg("h1", 0.3, 20),
        "linreg_normal_h0e": sql_linreg("h0e", 0.3, 400),
        "linreg_normal_h1": sql_linreg("h1", 0.3, 400),
        "linreg_normal_h5": _sql_normal_h5(),
        "fm_predict_h0e": _sql_fm_predict(),
        "fm_bgd_h0e_r2": sql_fm("h0e", 2, 0.05, 5),
        "fm_bgd_h0e_r4": sql_fm("h0e", 4, 0.05, 5),
        "fm_bgd_as_printed": sql_fm("h0e", 2, 0.005, 3, labelled=False, as_printed=True),
        "fm_loss_h0e": _sql_fm_loss(),
        "onehot_moments_h0e": _sql_onehot(),
        "op_corr_from_moments": _sql_correlation(),
        "op_group_moments": _sql_group_moments(),
        "la_gram_wide": "WITH e AS (SELECT vec_id, unnest(embedding)::DOUBLE AS val, generate_subscripts(embedding, 1) - 1 AS j FROM embeddings) SELECT a.j::INTEGER AS i, b.j::INTEGER AS j, round(sum(a.val * b.val), 4) AS val FROM e a JOIN e b ON a.vec_id = b.vec_id AND a.j <= b.j GROUP BY a.j, b.j",
    }


