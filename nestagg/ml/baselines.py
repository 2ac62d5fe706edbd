"""What the moment programs are compared with.

The mainstream route materialises the training set and hands it to a separate
learner; the unoptimised program scans the join once for every iteration.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import batch as B
from ..plans import views as V
from ..sources.catalog import MULT, FeatureQuery
from . import fm
from .features import scaling_of, standardize


def two_step(query: FeatureQuery, path: str) -> DataFrame:
    """Materialise the training relation as a table and read it back."""
    query.joined().write.mode("overwrite").parquet(path)
    return query.root.frame.sparkSession.read.parquet(path)


def pandas_extract(query: FeatureQuery, max_rows: int = 1_000_000):
    """The training relation in a minimal engine: frames pulled to the driver and merged there.  Small inputs only."""

    def build(n, tag):
        cols = sorted({*n.key, *[c for ch in n.children for c in ch.parent_key]})
        df = n.frame.select(*[F.col(c).alias(f"{tag}.{c}") for c in cols], *[F.expr(e).alias(f) for f, e in n.features.items()], (F.expr(n.mult) if n.mult else F.lit(1)).alias(f"{tag}.{MULT}"))
        if df.count() > max_rows:
            raise ValueError(f"{n.name} has more than {max_rows} rows; this baseline is for small inputs")
        out = df.toPandas()
        for k, ch in enumerate(n.children):
            sub = f"{tag}_{k}"
            right = build(ch, sub)
            out = out.merge(right, left_on=[f"{tag}.{c}" for c in ch.parent_key], right_on=[f"{sub}.{c}" for c in ch.key])
            out[f"{tag}.{MULT}"] = out[f"{tag}.{MULT}"] * out[f"{sub}.{MULT}"]
        return out

    out = build(query.root, "r")
    return out[[*query.variables, f"r.{MULT}"]].rename(columns={f"r.{MULT}": MULT}).dropna()


def numpy_bgd(rows, features: tuple[str, ...], label: str, w_lin, w_fac, *, learning_rate: float, max_iter: int, update_order: str = "sequential", l2: float = 0.0):
    """Dense descent over collected rows; the exact reference for parameters."""
    x, y = rows[list(features)].to_numpy(float), rows[label].to_numpy(float)
    m = rows[MULT].to_numpy(float) if MULT in rows else np.ones(len(x))
    n = m.sum()

    def error(wl, wf):
        return x @ wl + 0.5 * (((x @ wf) ** 2).sum(1) - ((x**2) @ (wf**2)).sum(1)) - y

    for _ in range(max_iter):
        new = w_lin - learning_rate * (x.T @ (m * error(w_lin, w_fac)) / n + l2 * w_lin)
        e = m * error(new if update_order == "sequential" else w_lin, w_fac)
        grad = (x.T @ (e[:, None] * (x @ w_fac)) - ((x**2).T @ e)[:, None] * w_fac) / n
        w_lin, w_fac = new, w_fac - learning_rate * (grad + l2 * w_fac)
    return w_lin, w_fac


def _scan(q: DataFrame, model: fm.Model, labelled: bool, update: str, printed: bool = False) -> tuple[float, np.ndarray]:
    """(count, sums) of one scan: the ``linear`` or ``factors`` update, or half the squared residuals (``loss``).

    Predictions have the form that is linear in features times rank; features without pairs have factors of zero.
    """
    x = {f: F.col(f).cast("double") for f in model.features}
    fac, r = model.w_fac, model.w_fac.shape[1]
    error = fm.prediction(model, x) - (F.col(model.label).cast("double") if labelled else F.lit(0.0))
    df = q.withColumn("e", error)
    e = F.col(MULT) * F.col("e")
    if update == "loss":
        aggs = [F.sum(e * F.col("e") / 2)]
    elif update == "linear":
        aggs = [F.sum(e * x[f]) for f in model.features]
    elif printed:  # every latent dimension gets the same step, without the other feature's factor
        paired = [f for i, f in enumerate(model.features) if fac[i].any()]
        df = df.withColumn("all", sum((x[f] for f in paired), F.lit(0.0)))
        aggs = [F.sum(e * x[f] * (F.col("all") - x[f])) if f in paired else F.sum(F.lit(0.0)) for f in model.features for _ in range(r)]
    else:
        df = df.select("*", *[sum((F.lit(float(fac[i, k])) * x[f] for i, f in enumerate(model.features)), F.lit(0.0)).alias(f"s{k}") for k in range(r)])
        aggs = [F.sum(e * x[f] * (F.col(f"s{k}") - F.lit(float(fac[i, k])) * x[f])) for i, f in enumerate(model.features) for k in range(r)]
    row = df.agg(F.sum(MULT).alias("n"), *[a.alias(f"a{i}") for i, a in enumerate(aggs)]).first()
    return float(row["n"] or 0), np.array([float(row[f"a{i}"] or 0) for i in range(len(aggs))])


def iterate_over_join(
    query: FeatureQuery, *, rank: int = 4, scale: bool = True, init: str = "hash", given=None, seed: int = 1, learning_rate: float = 0.1, max_iter: int = 100, tol: float | None = None, l2: float = 0.0,
    normalize: str = "count", update_order: str = "sequential", omega_gradient: str = "exact", keep_history: bool = False, no_pairs: tuple[str, ...] = (), target: str | None = "label", cache: bool = False,
) -> fm.Model:
    """The program before any rewriting: the join is scanned in every iteration (twice where the second update sees
    the first one's result).  State is a few numbers on the driver.  Options and their defaults are ``fm.descend``'s."""
    fm.check_options(update_order, omega_gradient, normalize)
    scaling = None
    if scale:
        query, scaling = standardize(query, scaling_of(query))
    q = query.joined()
    if cache:
        q = q.persist()
    w_lin, w_fac = fm.start(query.features, rank, init, seed, given, no_pairs)
    free = np.array([f not in no_pairs for f in query.features], float)[:, None]
    labelled = target is not None and query.label is not None
    model = lambda a, b: fm.Model(query.features, a, b, None, query.label)
    share = lambda n: 1 / max(n, 1) if normalize == "count" else 1.0
    history, done = [], 0
    for done in range(1, max_iter + 1):  # noqa: B007
        n, g = _scan(q, model(w_lin, w_fac), labelled, "linear")
        new_lin, new_fac = w_lin - learning_rate * (g * share(n) + l2 * w_lin), w_fac
        if rank:
            n, g = _scan(q, model(new_lin if update_order == "sequential" else w_lin, w_fac), labelled, "factors", omega_gradient == "as_printed")
            new_fac = w_fac - learning_rate * (g.reshape(w_fac.shape) * share(n) * free + l2 * w_fac)
        change = max(np.abs(new_lin - w_lin).max(initial=0), np.abs(new_fac - w_fac).max(initial=0))
        w_lin, w_fac = new_lin, new_fac
        if keep_history:
            n, g = _scan(q, model(w_lin, w_fac), True, "loss")
            history.append(float(g[0] * share(n)))
        if tol is not None and change < tol:
            break
    if cache:
        q.unpersist()
    return fm.Model(query.features, w_lin, w_fac, scaling, query.label, history, done)


def mllib_linreg(query: FeatureQuery, fit_intercept: bool = False):
    """The engine's own learner over the materialised relation: the stand-in for a mainstream package."""
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.regression import LinearRegression

    q = VectorAssembler(inputCols=list(query.features), outputCol="x").transform(query.joined().select(*query.variables, F.col(MULT).cast("double").alias("w")))
    return LinearRegression(featuresCol="x", labelCol=query.label, weightCol="w", fitIntercept=fit_intercept, solver="normal").fit(q)


def mllib_fm(query: FeatureQuery, rank: int, max_iter: int = 50, step: float = 0.1, rows: DataFrame | None = None):
    """The engine's factorization machine over the materialised relation (``rows``, where a table of it is at hand);
    its start and step rule differ, so losses are compared, not parameters."""
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.regression import FMRegressor

    rows = query.joined() if rows is None else rows
    q = VectorAssembler(inputCols=list(query.features), outputCol="x").transform(rows.select(*query.variables))
    return FMRegressor(featuresCol="x", labelCol=query.label, factorSize=rank, solver="gd", miniBatchFraction=1.0, fitIntercept=False, maxIter=max_iter, stepSize=step, seed=1).fit(q)


def two_step_batch(query: FeatureQuery, batch: list[B.Monomial], path: str) -> DataFrame:
    """(monomial, value) over the training relation as a stored table."""
    q = two_step(query, path)
    aggs = [F.coalesce(F.sum(F.expr(" * ".join([f"cast({MULT} as double)", *[f"cast(`{v}` as double)" for v, e in m for _ in range(e)]]))), F.lit(0.0)).alias(f"m{i}") for i, m in enumerate(batch)]
    return V.to_long(q.agg(*aggs), batch)


def squared_error(rows: DataFrame, prediction, label: str) -> float:
    """Mean of the squared residuals."""
    return float(rows.agg(F.avg((prediction - F.col(label)) * (prediction - F.col(label)))).first()[0] or 0.0)


def compare_fm(query: FeatureQuery, path: str, rank: int = 2, max_iter: int = 20) -> DataFrame:
    """(learner, mse): the mainstream route, which stores the training relation and hands it to the engine's learner,
    against the moment program, on the same standardised rows and iterations; ``constant`` predicts the mean."""
    scaled, _ = standardize(query, scaling_of(query))
    rows = two_step(scaled, path)
    theirs = mllib_fm(scaled, rank, max_iter, rows=rows)
    from pyspark.ml.feature import VectorAssembler

    guess = theirs.transform(VectorAssembler(inputCols=list(query.features), outputCol="x").transform(rows))
    ours = fm.fit(scaled, rank=rank, scale=False, learning_rate=0.1, max_iter=max_iter)
    found = [("constant", squared_error(rows, F.lit(0.0), query.label)), ("two_step_mllib", squared_error(guess, F.col("prediction"), query.label)), ("moments", squared_error(rows, fm.prediction(ours), query.label))]
    return rows.sparkSession.createDataFrame(found, "learner string, mse double")


# --- the ladder between the program as written and the default method ------


def per_aggregate(query: FeatureQuery, batch: list[B.Monomial]) -> DataFrame:
    """Memoised, but one query over the join for each aggregate."""
    q = query.joined()
    out = None
    for m in batch:
        value = F.col(MULT).cast("double")
        for v, e in m:
            for _ in range(e):
                value = value * F.col(v).cast("double")
        one = q.agg(F.coalesce(F.sum(value), F.lit(0.0)).alias("value")).select(F.lit(B.name(m)).alias("monomial"), "value")
        out = one if out is None else out.unionByName(one)
    return out


def dynamic_fields(query: FeatureQuery, batch: list[B.Monomial]) -> DataFrame:
    """One pass over the join with features looked up by name in a map, as before specialisation."""
    q = query.joined()
    pairs = [c for v in query.variables for c in (F.lit(v), F.col(v).cast("double"))]
    q = q.select(F.create_map(*pairs).alias("x"), MULT)
    names = [F.array(*[F.lit(v) for v, e in m for _ in range(e)]).cast("array<string>") for m in batch]
    table = q.select(MULT, "x", F.explode(F.array(*[F.struct(F.lit(B.name(m)).alias("monomial"), n.alias("fs")) for m, n in zip(batch, names, strict=True)])).alias("t"))
    value = F.aggregate("t.fs", F.col(MULT).cast("double"), lambda acc, f: acc * F.element_at(F.col("x"), f))
    return table.groupBy(F.col("t.monomial").alias("monomial")).agg(F.sum(value).alias("value"))


LADDER = ("per_aggregate", "dynamic_fields", "fused_over_join", "pushdown_unfused", "pushdown_fused", "trie", "trie_explicit")


def rung(name: str, query: FeatureQuery, batch: list[B.Monomial], layout: str = "auto") -> DataFrame:
    """(monomial, value) through one rung of the ladder."""
    if name == "per_aggregate":
        return per_aggregate(query, batch)
    if name == "dynamic_fields":
        return dynamic_fields(query, batch)
    strategy = {"fused_over_join": "join", "pushdown_unfused": "pushed_unfused", "pushdown_fused": "pushed", "trie": "trie", "trie_explicit": "trie_explicit"}[name]
    return V.to_long(V.execute(query, batch, strategy=strategy, layout=layout), batch)
