"""Scaling of features inside their own relations, and one-hot moments."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import batch as B
from ..plans import views as V
from ..sources.catalog import FeatureQuery


@dataclass
class Scaling:
    mean: dict[str, float]
    sd: dict[str, float]


def scaling_of(query: FeatureQuery, **how) -> Scaling:
    """Mean and deviation of every variable over the join, from one batch of degree 2 pushed below it."""
    batch = [(), *[B.monomial(v) for v in query.variables], *[B.monomial(v, v) for v in query.variables]]
    row = V.execute(query, batch, **how).first()
    n, k = float(row["m0"]) or 1.0, len(query.variables)
    mean = {v: float(row[f"m{i + 1}"]) / n for i, v in enumerate(query.variables)}
    sd = {v: max(float(row[f"m{i + 1 + k}"]) / n - mean[v] ** 2, 0.0) ** 0.5 for i, v in enumerate(query.variables)}
    return Scaling(mean, {v: s if s > 1e-12 else 1.0 for v, s in sd.items()})


def standardize(query: FeatureQuery, scaling: Scaling | None = None, *, label: bool = True, **how) -> tuple[FeatureQuery, Scaling]:
    """The query over (x - mean) / sd.  The change is made in each feature's own relation; raw high moments are
    never shifted afterwards, which would cancel their leading digits."""
    scaling = scaling or scaling_of(query, **how)
    change = {}
    for n in query.root.walk():
        for f, e in n.features.items():
            if f in query.features or (label and f == query.label):
                change[f] = f"((cast(({e}) as double) - {scaling.mean[f]!r}D) / {scaling.sd[f]!r}D)"
    return query.with_features(change), scaling


def with_intercept(query: FeatureQuery, name: str = "one") -> FeatureQuery:
    """The query with a feature that is 1 on every row."""
    root = query.with_features({}).root
    root.features[name] = "1"
    return FeatureQuery(root, (*query.features, name), query.label)


def onehot_moments(query: FeatureQuery, categories: tuple[str, ...]) -> DataFrame:
    """Sparse order-2 moments of one-hot features: (a, a_value, b, b_value, n, label_sum) for the pairs that occur.

    The entry for two categories is a count by their values, pushed below the join as a grouped batch.
    """
    parts = []
    label = [B.monomial(query.label)] if query.label else []
    for i, a in enumerate(categories):
        for b in categories[i:]:
            group = (a,) if a == b else (a, b)
            got = V.execute(query, [(), *label], strategy="trie", group_by=group)
            parts.append(got.select(F.lit(a).alias("a"), F.col(a).cast("string").alias("a_value"), F.lit(b).alias("b"), F.col(b).cast("string").alias("b_value"), F.col("m0").cast("long").alias("n"), (F.col("m1") if label else F.lit(None)).cast("double").alias("label_sum")))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def correlation(query: FeatureQuery, **how) -> DataFrame:
    """(f, g, corr) of all feature pairs from the order-2 batch."""
    batch = B.moments(query.features, 2, None, "linear")
    at = {m: F.col(f"m{i}").cast("double") for i, m in enumerate(batch)}
    row = V.execute(query, batch, **how)
    n = at[()]
    cells = []
    for i, f in enumerate(query.features):
        for g in query.features[i:]:
            a, b = at[B.monomial(f)], at[B.monomial(g)]
            cov = n * at[B.monomial(f, g)] - a * b
            va, vb = n * at[B.monomial(f, f)] - a * a, n * at[B.monomial(g, g)] - b * b
            cells.append(F.struct(F.lit(f).alias("f"), F.lit(g).alias("g"), (cov / F.sqrt(va * vb)).alias("corr")))
    return row.select(F.explode(F.array(*cells)).alias("e")).select("e.*")


