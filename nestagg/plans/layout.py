"""Physical dictionaries: how a keyed view is held and probed.

``hash``: a broadcast hash table where the view's size is within the bound, a
shuffled one beyond.  ``sorted``: both sides sorted by key and merged, which
spills safely at any size.  ``tree``: an ordered dictionary of two levels,
separators on top and leaves sorted by key below; both sides find their leaf by
the separators and meet leaf by leaf, in order.  ``auto``: ``choose`` decides by
how the view is stored and by its size, and where the size is not known to be
small, the engine's cost model does with run-time statistics.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

KINDS = ("auto", "hash", "tree", "sorted")
BROADCAST_BYTES = 32 << 20
#: Times that rows may take more bytes in memory than in their files.
COMPRESSION = 16


def estimated_bytes(df: DataFrame) -> int:
    """The optimiser's size of a plan: an upper bound from file sizes for scans and aggregates over them."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def fits_broadcast(df: DataFrame, limit: int = BROADCAST_BYTES) -> bool:
    return estimated_bytes(df) <= limit


def estimated_rows(df: DataFrame) -> int:
    """Rows by file sizes and column widths, without a job; what compression saves is counted as missing rows."""
    return max(1, estimated_bytes(df) // (8 + df._jdf.schema().defaultSize()))


def choose(rows: int, columns: int, *, stored_sorted: bool = False, limit: int = BROADCAST_BYTES) -> str:
    """A layout for a view of about so many rows and columns: merge what is stored sorted by key, hash what is small
    even if its files were compressed well, and leave the rest to statistics at run time."""
    if stored_sorted:
        return "sorted"
    return "hash" if rows * (8 + 8 * columns) * COMPRESSION <= limit else "auto"


def arrange(view: DataFrame, key: tuple[str, ...], kind: str = "auto", limit: int = BROADCAST_BYTES) -> DataFrame:
    """The view with what its layout asks of the join that probes it."""
    if kind not in KINDS:
        raise ValueError(f"layout {kind!r} is none of {KINDS}")
    if kind == "hash":
        return view.hint("broadcast" if fits_broadcast(view, limit) else "shuffle_hash")
    if kind in ("sorted", "tree"):
        return view.hint("merge")
    return view


def separators(view: DataFrame, key: str, leaves: int = 64) -> list:
    """At most ``leaves - 1`` keys that cut a view with one numeric key into leaves of about equal size."""
    shares = [i / leaves for i in range(1, leaves)]
    row = view.agg(F.percentile_approx(F.col(f"`{key}`"), shares).alias("s")).first()
    return sorted(set(row["s"] or []))


def leaf(key: Column, cuts: list) -> Column:
    """The leaf that holds a key (how many separators are at or below it), found by halving: six comparisons for 64 leaves."""

    def half(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(key < F.lit(cuts[mid]), half(lo, mid)).otherwise(half(mid + 1, hi))

    return half(0, len(cuts))
