"""View trees: aggregate batches pushed below a join.

Every node of the join tree gets one view: keyed by the attributes it shares with
its parent, with one column for each distinct share that the batch's monomials
have in the node's subtree (the empty share is the count).  All columns of a view
are computed in one aggregate, so each relation is scanned once.

Strategies, each a step of the same ladder and all with equal results:

``join``            the join in full, then one aggregate
``pushed_unfused``  views of its own for each aggregate
``pushed``          fused views, all joined to a node's rows before one aggregate
``trie``            a node's children one after another, the one of most keys first,
                    summing away what the children still to come do not need, so
                    the work of an outer level is done once for each of its keys;
                    a level whose keys are about as many as its rows is left out,
                    and the next child joins the rows as they are
``trie_explicit``   as ``trie``, after nesting the node's rows by all join attributes
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.catalog import MULT, FeatureQuery, Node
from . import batch as B
from . import layout as L

STRATEGIES = ("trie", "trie_explicit", "pushed", "pushed_unfused", "join")
EXACT = "decimal(38,0)"
#: A level of a trie is summed where it has at most one key for so many rows.
REDUCES = 4
#: Monomials of one aggregate; a wider batch is computed in parts.
WIDTH = 1000


# Expressions are built as SQL text and parsed once each: a batch of hundreds of products would otherwise
# cost the driver more round trips than the job takes.


def _local(m: B.Monomial, cols: dict[str, str], kind: str) -> str | None:
    parts = [f"cast({cols[v]} as {kind})" for v, e in m for _ in range(e)]
    return " * ".join(parts) if parts else None


def _times(*parts: str | None) -> str:
    return " * ".join(p for p in parts if p is not None)


def _names(shares: list[B.Monomial], tag: str) -> dict[B.Monomial, str]:
    return {m: f"{tag}_{i}" for i, m in enumerate(shares)}


def _shares(batch: list[B.Monomial], variables) -> list[B.Monomial]:
    return list(dict.fromkeys(B.restrict(m, variables) for m in batch))


def _rows(n: Node, batch: list[B.Monomial], groups: dict[str, str], used: set[str]) -> DataFrame:
    """A node's rows: join columns, the features the batch reads, group attributes, multiplicity; nulls drop the row."""
    feats = {f: e for f, e in n.features.items() if f in used}
    columns = sorted({*n.key, *[c for ch in n.children for c in ch.parent_key]})
    df = n.frame.select(
        *[F.col(c).alias(f"k:{c}") for c in columns],
        *[F.expr(e).alias(f"f:{f}") for f, e in feats.items()],
        *[F.expr(n.features[g]).alias(f"g:{g}") for g in groups if g in n.features],
        (F.expr(n.mult) if n.mult else F.lit(1)).alias(MULT),
    )
    keys = [f"`k:{c}`" for c in columns]
    return df.dropna(subset=[k.strip("`") for k in keys] + [f"f:{f}" for f in feats]) if keys or feats else df


def _sum(product: str, kind: str, name: str) -> Column:
    return F.expr(f"cast(sum({product}) as {kind}) as `{name}`")


def view_of(n: Node, batch: list[B.Monomial], strategy: str, layout: str, kind: str, groups: dict[str, str], order: list[str] | None = None, top: bool = False) -> tuple[DataFrame, dict[B.Monomial, str], list[str]]:
    """(view, column of each share, group columns) of a node and all below it."""
    below = n.subtree()
    used = {v for m in batch for v, _ in m}
    shares = _shares(batch, below)
    rows = _rows(n, batch, groups, used)
    children = list(n.children)
    many = {c.name: L.estimated_rows(c.frame.select(*c.key)) for c in children}
    if order:
        children.sort(key=lambda c: order.index(c.name) if c.name in order else len(order))
    elif strategy == "trie":
        children.sort(key=lambda c: -many[c.name])
    own_rows = L.estimated_rows(n.frame.select(*sorted({a for c in children for a in c.parent_key}))) if children else 0
    own_keys = [f"k:{c}" for c in n.key]
    local = {f: f"`f:{f}`" for f in n.features if f in used}
    #: features whose value is a join column of this node: they can wait for a later level
    resident = {f: e for f, e in n.features.items() if f in used and e in rows_columns(rows)}
    group_cols = [c for c in rows.columns if c.startswith("g:")]
    nested = strategy in ("trie", "trie_explicit") and bool(children)

    def level(df, done_before, names_before, waiting_before, joined, keys, tag, last):
        """One aggregate: previous columns x local features due now x the columns of the children joined since."""
        waiting = {f for f in waiting_before if not last and f in resident and f"k:{resident[f]}" in keys}
        due = {f for f in waiting_before if f not in waiting}
        done = done_before | due | {x for _, vs in joined for x in vs}
        target = _shares(batch, done)
        cols = {f: f"`k:{resident[f]}`" if names_before is not None and f in resident else local[f] for f in due}
        names = _names(target, tag)
        base = f"cast({MULT} as {kind})"
        aggs = []
        for m in target:
            prev = base if names_before is None else names_before[B.restrict(m, done_before)]
            part = _times(prev, _local(B.restrict(m, due), cols, kind), *[names_of[B.restrict(m, vs)] for names_of, vs in joined])
            aggs.append(_sum(part, kind, names[m]))
        out = df.groupBy(*[F.col(f"`{k}`") for k in keys]).agg(*aggs) if keys else df.agg(*aggs)
        return out, done, names, waiting

    # nodes without children, or all children joined first
    views = []
    for i, ch in enumerate(children):
        v, names, gs = view_of(ch, batch, strategy, layout, kind, groups, order)
        views.append((ch, v.toDF(*[f"c{i}:{c}" if c.startswith("k:") else c if c.startswith("g:") else f"c{i}_{c}" for c in v.columns]), {m: f"c{i}_{c}" for m, c in names.items()}, gs))

    def attach(df, i, ch, v):
        on = [F.col(f"`k:{a}`") == F.col(f"`c{i}:k:{b}`") for a, b in zip(ch.parent_key, ch.key, strict=True)]
        if layout == "tree" and len(ch.key) == 1 and dict(v.dtypes)[f"c{i}:k:{ch.key[0]}"] in ("int", "bigint", "double"):
            cuts = L.separators(v, f"c{i}:k:{ch.key[0]}")
            v = v.withColumn(f"c{i}:leaf", L.leaf(F.col(f"`c{i}:k:{ch.key[0]}`"), cuts))
            on.insert(0, L.leaf(F.col(f"`k:{ch.parent_key[0]}`"), cuts) == F.col(f"`c{i}:leaf`"))
        kind_of = L.choose(many[ch.name], len(v.columns), stored_sorted=ch.stored_sorted) if layout == "auto" else layout
        v = L.arrange(v, tuple(f"`c{i}:k:{b}`" for b in ch.key), kind_of)
        return df.join(v, on)

    waiting = set(local)
    if not nested:
        df = rows
        child_part: list[tuple[dict, set]] = []
        for i, (ch, v, names, gs) in enumerate(views):
            df = attach(df, i, ch, v)
            child_part.append((names, ch.subtree()))
            group_cols = [*group_cols, *gs]
        out_names = _names(shares, "v")
        base = f"cast({MULT} as {kind})"
        exprs = []
        for m in shares:
            parts = [names[B.restrict(m, vs)] for names, vs in child_part]
            exprs.append((m, _times(base, _local(B.restrict(m, set(local)), local, kind), *parts)))
        keys = [*own_keys, *group_cols]
        if n.unique and not views and not group_cols and own_keys:
            return df.select(*[F.col(f"`{k}`") for k in own_keys], *[F.expr(f"cast({e} as {kind}) as `{out_names[m]}`") for m, e in exprs]), out_names, group_cols
        aggs = [_sum(e, kind, out_names[m]) for m, e in exprs]
        out = df.groupBy(*[F.col(f"`{k}`") for k in keys]).agg(*aggs) if keys else df.agg(*aggs)
        return out, out_names, group_cols

    df, done, names = rows, set(), None
    if strategy == "trie_explicit":
        keys = sorted({*own_keys, *group_cols, *[f"k:{c}" for ch in children for c in ch.parent_key]})
        df, done, names, waiting = level(df, done, names, waiting, [], keys, "t", False)
    held_names: list[tuple[dict, set]] = []  # children joined since the last level
    for i, (ch, v, cnames, gs) in enumerate(views):
        df = attach(df, i, ch, v)
        group_cols = [*group_cols, *gs]
        held_names.append((cnames, ch.subtree()))
        last = i == len(views) - 1
        later = [c for c, *_ in views[i + 1 :]]
        rest = {f"k:{c}" for x in later for c in x.parent_key}
        if strategy == "trie" and not last and not _reduces([*later, *([n] if own_keys else [])], many, own_rows, group_cols):
            continue
        keys = list(dict.fromkeys([*own_keys, *group_cols, *sorted(rest)]))
        df, done, names, waiting = level(df, done, names, waiting, held_names, keys, "v" if last else f"l{i}", last)
        held_names = []
    return df, {m: names[m] for m in shares}, group_cols


def _reduces(keyed_by: list[Node], many: dict[str, int], rows: int, group_cols: list[str]) -> bool:
    """Whether the keys that meet these nodes are far fewer than the rows, as far as sizes tell."""
    if group_cols or any(x.name not in many for x in keyed_by):
        return True
    keys = 1
    for x in keyed_by:
        keys *= many[x.name]
    return keys * REDUCES <= rows


def rows_columns(df: DataFrame) -> set[str]:
    return {c[2:] for c in df.columns if c.startswith("k:")}


def over_join(query: FeatureQuery, batch: list[B.Monomial], kind: str = "double", group_by: tuple[str, ...] = ()) -> DataFrame:
    """The batch over the materialised join: the reference every strategy must equal."""
    q = query.joined()
    cols = {v: f"`{v}`" for v in query.root.subtree()}
    aggs = [_sum(_times(f"cast({MULT} as {kind})", _local(m, cols, kind)), kind, f"m{i}") for i, m in enumerate(batch)]
    return q.groupBy(*group_by).agg(*aggs) if group_by else _zeros(q.agg(*aggs), kind)


def _zeros(df: DataFrame, kind: str) -> DataFrame:
    """A sum over nothing is zero."""
    return df.selectExpr(*[f"coalesce({c}, cast(0 as {kind})) as {c}" for c in df.columns])


def execute(
    query: FeatureQuery, batch: list[B.Monomial], *, strategy: str = "trie", layout: str = "auto", exact: bool = False, group_by: tuple[str, ...] = (), order: list[str] | None = None, width: int = WIDTH
) -> DataFrame:
    """One row with columns m0, m1, ... for the batch's monomials in order (one row a group with ``group_by``).

    A batch of more than ``width`` monomials is computed in parts, so that no
    aggregate outgrows the code generator; their rows are then put side by side.
    """
    if strategy not in STRATEGIES:
        raise ValueError(f"strategy {strategy!r} is none of {STRATEGIES}")
    kind = EXACT if exact else "double"
    if len(batch) > width:
        parts, at = [], 0
        for some in B.chunk(batch, width):
            one = execute(query, some, strategy=strategy, layout=layout, exact=exact, group_by=group_by, order=order, width=width)
            parts.append(one.select(*[F.col(g) for g in group_by], *[F.col(f"m{i}").alias(f"m{at + i}") for i in range(len(some))]))
            at += len(some)
        side = lambda a, b: a.join(b.toDF(*[f"p:{c}" if c in group_by else c for c in b.columns]), [a[g].eqNullSafe(F.col(f"`p:{g}`")) for g in group_by]).drop(*[f"p:{g}" for g in group_by])
        return reduce(side if group_by else (lambda a, b: a.crossJoin(b)), parts)  # ungrouped parts are one row each
    if strategy == "join":
        return over_join(query, batch, kind, group_by)
    if strategy == "pushed_unfused":
        if group_by:
            raise ValueError("grouped batches are fused")
        one = [execute(query, [m], strategy="pushed", layout=layout, exact=exact).withColumnRenamed("m0", f"m{i}") for i, m in enumerate(batch)]
        return reduce(lambda a, b: a.crossJoin(b), one)  # one row each
    groups = {g: g for g in group_by}
    df, names, group_cols = view_of(query.root, batch, strategy, layout, kind, groups, order, top=True)
    out = df.select(*[F.col(f"`g:{g}`").alias(g) for g in group_by], *[F.expr(f"{names[m]} as m{i}") for i, m in enumerate(batch)])
    return out if group_by else _zeros(out, kind)


def to_long(df: DataFrame, batch: list[B.Monomial], keep: tuple[str, ...] = ()) -> DataFrame:
    """(monomial, value) rows of an executed batch."""
    cells = ", ".join(f"'{B.name(m)}', cast(m{i} as double)" for i, m in enumerate(batch))
    return df.selectExpr(*[f"`{k}`" for k in keep], f"stack({len(batch)}, {cells}) as (monomial, value)")
