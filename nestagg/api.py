"""The public surface in one place."""

from __future__ import annotations

import contextlib
import io

from pyspark.sql import DataFrame

from .ml import baselines, fm, linreg, tensors
from .plans import batch, layout, views
from .sources.catalog import Catalog, FeatureQuery, Node


def moments(query: FeatureQuery, degree: int = 2, need: str = "all", **how) -> DataFrame:
    """(monomial, value) of a query's moments."""
    b = batch.moments(query.features, degree, query.label, need)
    return views.to_long(views.execute(query, b, **how), b)


def inspect(df: DataFrame, mode: str = "formatted") -> str:
    """The physical plan, or with ``codegen`` the code generated for it."""
    out = io.StringIO()
    with contextlib.redirect_stdout(out):
        df.explain(mode=mode)
    return out.getvalue()


__all__ = ["Catalog", "FeatureQuery", "Node", "baselines", "fm", "inspect", "layout", "linreg", "moments", "tensors"]
