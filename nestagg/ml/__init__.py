"""Models trained from moment tensors: linear regression and degree-2 factorization machines."""

from . import features, fm, linreg, metrics, params, tensors

__all__ = ["features", "fm", "linreg", "metrics", "params", "tensors"]
