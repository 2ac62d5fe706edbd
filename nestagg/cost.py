"""Cost measures: formulas before running, counters after."""

from __future__ import annotations

import re
import time
from collections.abc import Callable
from math import comb

from pyspark.sql import DataFrame

from .plans import batch as B
from .plans import views as V
from .sources.catalog import FeatureQuery


def formulas(n: int, degree: int, fact: int, dims: list[int], joined: int, first_level: int, iterations: int, rank: int) -> dict[str, float]:
    """Multiplications of each plan for n features, moments up to a degree, relation sizes and iterations."""
    entries = comb(n + degree, degree)
    product = fact
    for d in dims:
        product *= d
    return {
        "literal_nested_loops": product * entries,
        "join_per_aggregate": joined * degree * entries,
        "join_one_pass": joined * entries,
        "pushed_fused": fact * entries + sum(dims) * (degree + 1),
        "trie_hoisted": fact * comb(2 + degree, degree) + first_level * entries,
        "scan_each_iteration": iterations * joined * n * rank,
        "moment_descent": fact * entries + iterations * n**degree,
    }


def scans(df: DataFrame) -> int:
    """Scans of files in a plan."""
    return len(re.findall(r"FileScan|Scan parquet|BatchScan|LocalTableScan|Scan ExistingRDD", df._jdf.queryExecution().sparkPlan().toString()))


def plan_size(df: DataFrame) -> dict[str, int]:
    text = df._jdf.queryExecution().executedPlan().toString()
    return {"nodes": text.count("\n"), "exchanges": len(re.findall(r"\bExchange\b|BroadcastExchange", text)), "joins": len(re.findall(r"Join\b", text)), "chars": len(text)}


def shuffled(df: DataFrame) -> dict[str, int]:
    """Runs a query and adds up what its exchanges wrote and what its scans read, from the engine's own counters."""
    df.collect()
    out = {"shuffle_bytes": 0, "shuffle_rows": 0, "scanned_rows": 0}
    waiting, seen = [df._jdf.queryExecution().executedPlan()], set()
    while waiting:
        plan = waiting.pop()
        kind, uid = plan.getClass().getSimpleName(), plan.id()
        if uid in seen:
            continue
        seen.add(uid)
        if kind == "AdaptiveSparkPlanExec":
            waiting.append(plan.executedPlan())
        elif kind.endswith("QueryStageExec"):
            waiting.append(plan.plan())
        elif kind == "ReusedExchangeExec":
            continue
        metric = lambda name: plan.metrics().apply(name).value() if plan.metrics().contains(name) else 0  # noqa: B023, E731
        if kind == "ShuffleExchangeExec":
            out["shuffle_bytes"] += metric("shuffleBytesWritten")
            out["shuffle_rows"] += metric("shuffleRecordsWritten")
        elif kind in ("FileSourceScanExec", "BatchScanExec"):
            out["scanned_rows"] += metric("numOutputRows")
        kids = plan.children()
        waiting += [kids.apply(i) for i in range(kids.size())]
    return out


def view_sizes(query: FeatureQuery, batch: list[B.Monomial]) -> dict[str, tuple[int, int]]:
    """Rows and columns of each node's view, and of the join."""
    out = {}
    for n in query.root.walk():
        if n is query.root:
            continue
        df, names, _ = V.view_of(n, batch, "pushed", "auto", "double", {})
        out[n.name] = (df.count(), len(names))
    out["join"] = (query.joined().count(), len(query.variables))
    return out


def lookups(query: FeatureQuery, child: str) -> dict[str, int]:
    """Look-ups of one child's view: a row each without nesting, a key each with it."""
    node = next(c for c in query.root.children if c.name == child)
    return {"flat": query.root.frame.count(), "nested": query.root.frame.select(*node.parent_key).distinct().count()}


def timeit(run: Callable[[], object], repeats: int = 3) -> float:
    """Median of warm runs, in seconds."""
    run()
    took = []
    for _ in range(repeats):
        t = time.perf_counter()
        run()
        took.append(time.perf_counter() - t)
    return sorted(took)[len(took) // 2]
