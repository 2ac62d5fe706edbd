"""Aggregate batches: which sums of products over the join are needed.

A monomial is a sorted tuple of (variable, exponent); the empty one is the count.
Tensor entries that agree up to order are one monomial, and entries that no
parameter update reads are left out.
"""

from __future__ import annotations

from itertools import combinations, combinations_with_replacement

Monomial = tuple[tuple[str, int], ...]


def monomial(*variables: str) -> Monomial:
    return tuple(sorted({v: variables.count(v) for v in variables}.items()))


def degree(m: Monomial) -> int:
    return sum(e for _, e in m)


def name(m: Monomial) -> str:
    return "*".join(f"{v}^{e}" if e > 1 else v for v, e in m) or "1"


def moments(features: tuple[str, ...], max_degree: int, label: str | None = None, need: str = "all") -> list[Monomial]:
    """The batch of a model.

    ``all``: every monomial of the features up to ``max_degree`` (with a label,
    also the label against every monomial of degree 2 or less, and its square).
    ``linear``: count, orders 1 and 2, label against orders 0 and 1.
    ``fm``: what the degree-2 model's updates and its loss read.
    """
    fs = tuple(features)
    out: dict[Monomial, None] = {(): None}
    if need == "all":
        for d in range(1, max_degree + 1):
            for c in combinations_with_replacement(fs, d):
                out[monomial(*c)] = None
    elif need == "linear":
        for d in (1, 2):
            for c in combinations_with_replacement(fs, d):
                out[monomial(*c)] = None
    elif need == "fm":
        for f in fs:
            out[monomial(f)] = None
        for c in combinations_with_replacement(fs, 2):
            out[monomial(*c)] = None
        for f in fs:
            for g, h in combinations(fs, 2):
                out[monomial(f, g, h)] = None
        pairs = list(combinations(fs, 2))
        for p, q in combinations_with_replacement(pairs, 2):
            out[monomial(*p, *q)] = None
    else:
        raise ValueError(f"unknown need {need!r}")
    if label:
        with_label = [(), *[(f,) for f in fs]]
        if need in ("all", "fm"):
            with_label += list(combinations_with_replacement(fs, 2)) if need == "all" else list(combinations(fs, 2))
        for c in with_label:
            out[monomial(label, *c)] = None
        out[monomial(label, label)] = None
    return list(out)


def restrict(m: Monomial, variables) -> Monomial:
    """The part of a monomial over some variables: its share in one relation."""
    return tuple((v, e) for v, e in m if v in variables)


def split(m: Monomial, owner: dict[str, str]) -> dict[str, Monomial]:
    out: dict[str, list] = {}
    for v, e in m:
        out.setdefault(owner[v], []).append((v, e))
    return {r: tuple(x) for r, x in out.items()}


def chunk(batch: list[Monomial], width: int) -> list[list[Monomial]]:
    """Parts of a wide batch, so that one aggregate stays within the code generator's limits."""
    return [batch[i : i + width] for i in range(0, len(batch), width)]
