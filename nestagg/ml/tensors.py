"""Moment tensors on the driver: a few small arrays, whatever the size of the join."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Row

from ..plans import batch as B
from ..plans import views as V
from ..sources.catalog import FeatureQuery


@dataclass
class Moments:
    """Sums over the training relation.  Entries the batch left out are zero."""

    features: tuple[str, ...]
    label: str | None
    count: float
    mom1: np.ndarray
    mom2: np.ndarray
    mom3: np.ndarray | None
    mom4: np.ndarray | None
    momy0: float
    momy1: np.ndarray
    momy2: np.ndarray

    def scaled(self, by: float) -> Moments:
        arr = lambda a: None if a is None else a * by
        return Moments(self.features, self.label, self.count * by, arr(self.mom1), arr(self.mom2), arr(self.mom3), arr(self.mom4), self.momy0 * by, arr(self.momy1), arr(self.momy2))

    def __add__(self, other: Moments) -> Moments:
        arr = lambda a, b: None if a is None else a + b
        return Moments(
            self.features, self.label, self.count + other.count, self.mom1 + other.mom1, self.mom2 + other.mom2, arr(self.mom3, other.mom3), arr(self.mom4, other.mom4),
            self.momy0 + other.momy0, self.momy1 + other.momy1, self.momy2 + other.momy2,
        )


def from_values(values: dict[B.Monomial, float], features: tuple[str, ...], label: str | None, max_degree: int) -> Moments:
    n = len(features)
    get = lambda *v: float(values.get(B.monomial(*v), 0.0))

    def fill(d):
        out = np.zeros((n,) * d)
        for idx in np.ndindex(*out.shape):
            out[idx] = get(*[features[i] for i in idx])
        return out

    y = (label,) if label else ()
    momy1 = np.array([get(f, *y) if y else 0.0 for f in features])
    momy2 = np.array([[get(f, g, *y) if y else 0.0 for g in features] for f in features])
    return Moments(features, label, get(), fill(1), fill(2), fill(3) if max_degree > 2 else None, fill(4) if max_degree > 3 else None, get(label, label) if y else 0.0, momy1, momy2)


def from_row(row: Row, batch: list[B.Monomial], features: tuple[str, ...], label: str | None, max_degree: int) -> Moments:
    return from_values({m: float(row[f"m{i}"]) for i, m in enumerate(batch)}, features, label, max_degree)


def compute(query: FeatureQuery, need: str, **how) -> Moments:
    """One Spark job: the batch of a model over the query's join tree."""
    degree = 4 if need == "fm" else 2
    batch = B.moments(query.features, degree, query.label, need)
    return from_row(V.execute(query, batch, **how).first(), batch, query.features, query.label, degree)
