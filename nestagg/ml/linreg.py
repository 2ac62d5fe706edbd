"""Linear regression: the linear component of the factorization machine, from order-2 moments."""

from __future__ import annotations

import numpy as np

from ..sources.catalog import FeatureQuery
from . import fm
from . import params as P
from .features import scaling_of, standardize, with_intercept
from .tensors import Moments, compute


def solve_normal(m: Moments, l2: float = 0.0) -> np.ndarray:
    n = m.mom2.shape[0]
    return np.linalg.lstsq(m.mom2 + l2 * max(m.count, 1) * np.eye(n), m.momy1, rcond=None)[0]


def fit(query: FeatureQuery, *, solver: str = "bgd", scale: bool = True, fit_intercept: bool = False, strategy: str = "trie", layout: str = "auto", l2: float = 0.0, given=None, **descent) -> fm.Model:
    """``bgd`` descends on the moments; ``normal`` solves the normal equations (the accuracy reference)."""
    how = {"strategy": strategy, "layout": layout}
    scaling = None
    if scale:
        query, scaling = standardize(query, scaling_of(query, **how))
    if fit_intercept:
        query = with_intercept(query)
        if scaling:
            scaling.mean["one"], scaling.sd["one"] = 0.0, 1.0
    m = compute(query, "linear", **how)
    n = len(query.features)
    none = np.zeros((n, 0))
    if solver == "normal":
        w, k, history = solve_normal(m, l2), 0, []
    else:
        start = P.init(n, 0, "given", given=(given, [])) if given is not None else (np.zeros(n), none)
        w, _, k, history = fm.descend(m, start[0], none, l2=l2, labelled=query.label is not None, **descent)
    return fm.Model(query.features, w, none, scaling, query.label, history, k)
