"""Initial parameters; no random generator, so runs agree everywhere."""

from __future__ import annotations

import numpy as np


def init(n: int, rank: int, kind: str = "hash", seed: int = 1, given: tuple | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(linear, factors).  ``zeros`` for the factors is a stationary point of the exact gradient."""
    if kind == "given":
        return np.array(given[0], float), np.array(given[1], float).reshape(n, rank)
    if kind == "zeros":
        return np.zeros(n), np.zeros((n, rank))
    if kind == "hash":
        cells = np.arange(n * rank, dtype=float).reshape(n, rank)
        return np.zeros(n), 0.1 * np.sin(12.9898 * (cells + 1) + 4.1414 * seed)
    raise ValueError(f"unknown initialisation {kind!r}")
