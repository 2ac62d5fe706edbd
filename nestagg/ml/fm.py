"""Degree-2 factorization machines by batch gradient descent over moment tensors.

Prediction: the weighted features plus, for each pair of features f < g, the inner
product of their factors times both values.

The printed form of the updates and the correct one differ; both are here:

* ``target``: the label to fit (default), or None for the printed form, whose
  residual is the prediction alone.
* ``omega_gradient``: ``exact`` (default) weighs a pair's residual with the other
  feature's factor, as the chain rule gives; ``as_printed`` leaves that out, so
  every latent dimension gets the same step.
* ``update_order``: ``sequential`` (default, as printed): the factors see the new
  linear parameters; ``simultaneous``: both see the old ones.
* ``learning_rate``, ``normalize`` (``count`` or ``none``), ``l2``, ``tol`` and
  ``max_iter``: the printed setting is 1, ``none``, 0, None and a fixed count.

A feature named in ``no_pairs`` (an intercept) takes no part in interactions.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.catalog import FeatureQuery
from . import params as P
from .features import Scaling, scaling_of, standardize
from .tensors import Moments, compute


@dataclass
class Model:
    features: tuple[str, ...]
    w_lin: np.ndarray
    w_fac: np.ndarray
    scaling: Scaling | None = None
    label: str | None = None
    history: list[float] = field(default_factory=list)
    iterations: int = 0


def _pair_products(w_fac: np.ndarray, pairs: np.ndarray) -> np.ndarray:
    """Inner products of the factors of f < g (zero elsewhere); both updates read this table."""
    return np.triu(w_fac @ w_fac.T, 1) * pairs


def residual1(m: Moments, w_lin, p, labelled: bool) -> np.ndarray:
    out = m.mom2 @ w_lin
    if m.mom3 is not None:
        out = out + np.einsum("gh,fgh->f", p, m.mom3)
    return out - m.momy1 if labelled else out


def residual2(m: Moments, w_lin, p, labelled: bool) -> np.ndarray:
    out = np.einsum("h,fgh->fg", w_lin, m.mom3) + np.einsum("hk,fghk->fg", p, m.mom4)
    return out - m.momy2 if labelled else out


def loss(m: Moments, w_lin: np.ndarray, w_fac: np.ndarray, pairs: np.ndarray | None = None) -> float:
    """Half the sum of squared residuals, from the moments alone."""
    n = len(w_lin)
    p = _pair_products(w_fac, np.ones((n, n)) if pairs is None else pairs)
    out = w_lin @ m.mom2 @ w_lin + m.momy0 - 2 * (w_lin @ m.momy1)
    if m.mom3 is not None:
        out += 2 * np.einsum("f,gh,fgh->", w_lin, p, m.mom3) + np.einsum("fg,hk,fghk->", p, p, m.mom4) - 2 * np.einsum("fg,fg->", p, m.momy2)
    return 0.5 * float(out)


def check_options(update_order: str, omega_gradient: str, normalize: str) -> None:
    if update_order not in ("sequential", "simultaneous") or omega_gradient not in ("exact", "as_printed") or normalize not in ("count", "none"):
        raise ValueError("unknown option of the descent")


def start(features: tuple[str, ...], rank: int, init: str, seed: int, given: tuple | None, no_pairs: tuple[str, ...]) -> tuple[np.ndarray, np.ndarray]:
    """First parameters; a feature without pairs has factors of zero, and keeps them."""
    w_lin, w_fac = P.init(len(features), rank, init, seed, given)
    return w_lin, w_fac * np.array([f not in no_pairs for f in features], float)[:, None]


def descend(
    m: Moments, w_lin: np.ndarray, w_fac: np.ndarray, *, learning_rate: float = 0.1, max_iter: int = 100, tol: float | None = None, l2: float = 0.0, normalize: str = "count",
    update_order: str = "sequential", omega_gradient: str = "exact", labelled: bool = True, pairs: np.ndarray | None = None, keep_history: bool = False,
) -> tuple[np.ndarray, np.ndarray, int, list[float]]:
    """The loop: it reads the tensors, never the data."""
    check_options(update_order, omega_gradient, normalize)
    n, r = w_fac.shape
    pairs = np.ones((n, n)) if pairs is None else pairs
    off = (1 - np.eye(n)) * pairs
    if normalize == "count":
        m = m.scaled(1 / max(m.count, 1))
    history, done = [], 0
    for done in range(1, max_iter + 1):  # noqa: B007
        p = _pair_products(w_fac, pairs)
        new_lin = w_lin - learning_rate * (residual1(m, w_lin, p, labelled) + l2 * w_lin)
        if r and m.mom4 is not None:
            b = residual2(m, new_lin if update_order == "sequential" else w_lin, p, labelled) * off
            step = b @ w_fac if omega_gradient == "exact" else np.repeat(b.sum(axis=1)[:, None], r, axis=1)
            new_fac = w_fac - learning_rate * (step + l2 * w_fac)
        else:
            new_fac = w_fac
        change = max(np.abs(new_lin - w_lin).max(initial=0), np.abs(new_fac - w_fac).max(initial=0))
        w_lin, w_fac = new_lin, new_fac
        if keep_history:
            history.append(loss(m, w_lin, w_fac, pairs))
        if tol is not None and change < tol:
            break
    return w_lin, w_fac, done, history


def pair_mask(features: tuple[str, ...], no_pairs: tuple[str, ...] = ()) -> np.ndarray:
    free = np.array([f not in no_pairs for f in features], float)
    return np.outer(free, free)


def fit(
    query: FeatureQuery, *, rank: int = 4, scale: bool = True, target: str | None = "label", init: str = "hash", given: tuple | None = None, seed: int = 1, strategy: str = "auto", layout: str = "auto",
    no_pairs: tuple[str, ...] = (), max_entries: int = 20000, **descent,
) -> Model:
    """Train over the query's join.  ``strategy='auto'`` takes the moments where the batch is small enough, else a scan
    of the join in each iteration, with the same options and the same model; every name of ``plans.views.STRATEGIES``
    forces the moments that way."""
    n = len(query.features)
    if strategy == "auto" and n**4 // 24 + n**3 > max_entries:
        from .baselines import iterate_over_join

        return iterate_over_join(query, rank=rank, scale=scale, init=init, given=given, seed=seed, no_pairs=no_pairs, target=target, **descent)
    how = {"strategy": "trie" if strategy == "auto" else strategy, "layout": layout}
    scaling = None
    if scale:
        query, scaling = standardize(query, scaling_of(query, **how))
    m = compute(query, "fm", **how)
    w_lin, w_fac = start(query.features, rank, init, seed, given, no_pairs)
    w_lin, w_fac, k, history = descend(m, w_lin, w_fac, labelled=target is not None and query.label is not None, pairs=pair_mask(query.features, no_pairs), **descent)
    return Model(query.features, w_lin, w_fac, scaling, query.label, history, k)


def prediction(model: Model, columns: dict[str, Column] | None = None) -> Column:
    """The prediction as one expression, linear in features times rank: for each latent dimension half of
    (sum)^2 minus the sum of squares.  Parameters travel as literals."""
    cols = columns or {f: F.col(f) for f in model.features}
    x = {f: cols[f].cast("double") if model.scaling is None else (cols[f].cast("double") - model.scaling.mean[f]) / model.scaling.sd[f] for f in model.features}
    out = F.lit(0.0)
    for i, f in enumerate(model.features):
        out = out + F.lit(float(model.w_lin[i])) * x[f]
    for k in range(model.w_fac.shape[1]):
        total, squares = F.lit(0.0), F.lit(0.0)
        for i, f in enumerate(model.features):
            part = F.lit(float(model.w_fac[i, k])) * x[f]
            total, squares = total + part, squares + part * part
        out = out + F.lit(0.5) * (total * total - squares)
    return out


def predict(df: DataFrame, model: Model, name: str = "prediction") -> DataFrame:
    value = prediction(model)
    if model.scaling is not None and model.label in model.scaling.mean:
        value = value * model.scaling.sd[model.label] + model.scaling.mean[model.label]
    return df.withColumn(name, value)


def predict_batches(df: DataFrame, model: Model, name: str = "prediction") -> DataFrame:
    """As ``predict``, in Arrow batches: for models whose expression would outgrow the code generator."""
    import pyarrow as pa

    names = [df.columns.index(f) for f in model.features]
    mean = np.array([model.scaling.mean[f] if model.scaling else 0.0 for f in model.features])
    sd = np.array([model.scaling.sd[f] if model.scaling else 1.0 for f in model.features])
    back = (model.scaling.sd[model.label], model.scaling.mean[model.label]) if model.scaling and model.label in model.scaling.mean else (1.0, 0.0)
    w_lin, w_fac = model.w_lin, model.w_fac

    def run(batches):
        for b in batches:
            x = (np.stack([b.column(i).to_numpy(zero_copy_only=False).astype(float) for i in names], 1) - mean) / sd
            y = x @ w_lin + 0.5 * (((x @ w_fac) ** 2).sum(1) - ((x**2) @ (w_fac**2)).sum(1))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(y * back[0] + back[1])], names=[*b.schema.names, name])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields) + f", `{name}` double"
    return df.mapInArrow(run, schema)
