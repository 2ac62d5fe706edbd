"""Lowering of programs to DataFrames.

Shapes that are understood: nests of sums over relations (and over levels of
nested ones) with products of multiplicities, comparisons, look-ups and values;
one-entry dictionaries (grouping); records (several sums in one pass); tables over
a relation's rows (row domain kept); lets of views; sums and scalings of those.
Equality factors between fields of two relations become join keys, other
comparisons filters: the engine's optimiser would keep the product form as a
cross join.  Anything else is a ``LoweringProblem``, never a silent fallback.

A lowered dictionary is a DataFrame with its key columns and value columns; a
scalar or a record is one row.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..ir import nodes as N
from ..ir.nodes import Expr
from ..rewrite.aggregates import peephole
from ..rewrite.highlevel import normalize
from ..sources.catalog import MULT, Catalog


class LoweringProblem(NotImplementedError):
    pass


@dataclass
class Lowered:
    """``keys`` of each level (none for a scalar), ``values`` (field names, or a single ``value``)."""

    frame: DataFrame
    keys: list[str]
    values: list[str]
    #: plain keys instead of records, or several levels of keys
    scalar_key: bool = False
    depth: int = 1


class Lowering:
    def __init__(self, catalog: Catalog, nested: dict[str, tuple[str, ...]] | None = None, layout: str = "auto"):
        self.catalog, self.layout = catalog, layout
        #: dictionaries with plain keys: name -> (key columns of its levels, value column)
        self.nested = nested or {}
        self.views: dict[str, Lowered] = {}
        self.exprs: dict[str, Expr] = {}

    # -- entry points
    def run(self, e: Expr) -> Lowered:
        if e.op == "let":
            return self._let(e)
        if e.op == "build":
            return self._build(e)
        if e.op == "add":
            return self._merge([self.run(x) for x in N.addends(normalize(e))])
        if e.op == "neg":
            got = self.run(e.kids[0])
            return Lowered(got.frame.select(*got.keys, *[(-F.col(v)).alias(v) for v in got.values]), got.keys, got.values, got.scalar_key)
        if e.op == "mul" and any(k.op == "const" for k in e.kids):
            by, d = (e.kids[0], e.kids[1]) if e.kids[0].op == "const" else (e.kids[1], e.kids[0])
            if not any(x.op == "sum" for x in d.walk()):
                got = self.run(d)
                return Lowered(got.frame.select(*got.keys, *[(F.lit(by.attr) * F.col(v)).alias(v) for v in got.values]), got.keys, got.values, got.scalar_key, got.depth)
        if e.op == "var" and e.attr in self.views:
            return self.views[e.attr]
        if e.op == "var" and e.attr in self.nested:
            *keys, value = self.nested[e.attr]
            df = self.catalog.relation(e.attr).select(*keys, F.col(value).alias("value"))
            return Lowered(df, list(keys), ["value"], True, len(keys))
        return self._sum(e)

    def _let(self, e: Expr) -> Lowered:
        v = e.kids[0]
        if v.op in ("rec", "const", "get", "var", "setlit", "rng") and not (v.op == "var" and v.attr in self.views):
            return self.run(N.substitute(e.kids[1], e.attr, v))
        inner = Lowering(self.catalog, self.nested, self.layout)
        inner.views = {**self.views, e.attr: self.run(v)}
        return inner.run(e.kids[1])

    def _merge(self, parts: list[Lowered]) -> Lowered:
        first = parts[0]
        if any(p.keys != first.keys or p.values != first.values for p in parts):
            raise LoweringProblem("a sum of dictionaries with different keys")
        df = reduce(lambda a, b: a.unionByName(b), [p.frame for p in parts])
        aggs = [F.sum(v).alias(v) for v in first.values]
        out = df.groupBy(*first.keys).agg(*aggs) if first.keys else df.agg(*aggs)
        return Lowered(out, first.keys, first.values, first.scalar_key)

    def _build(self, e: Expr) -> Lowered:
        """A table over a dictionary's keys: the sum grouped by the key, with the key domain kept."""
        d = e.kids[0]
        if d.op != "dom" or d.kids[0].op != "var" or d.kids[0].attr not in self.nested:
            raise LoweringProblem("tables are lowered over the rows of a nested dictionary")
        name = d.kids[0].attr
        key = self.nested[name][0]
        body = e.kids[1]
        grouped = N.sum_(e.attr, d, N.single(N.record(**{key: N.var(e.attr)}), body)) if body.op != "sum" else None
        if grouped is None:
            inner, path = body, []
            while inner.op == "sum":
                path.append(inner)
                inner = inner.kids[1]
            out = N.single(N.record(**{key: N.var(e.attr)}), inner)
            for s in reversed(path):
                out = N.sum_(s.attr, s.kids[0], out)
            grouped = N.sum_(e.attr, d, out)
        got = self._sum(grouped, keep_zero=True)
        domain = self.catalog.relation(name).select(F.col(key).alias("__k")).distinct()
        df = domain.join(got.frame, F.col("__k").eqNullSafe(F.col(key)), "left").select(F.col("__k").alias(key), *[c for c in got.keys if c != key], *[F.coalesce(v, F.lit(0)).alias(v) for v in got.values])
        return Lowered(df, got.keys, got.values, True)

    # -- nests of sums
    def _sum(self, e: Expr, keep_zero: bool = False) -> Lowered:
        e = _clean(normalize(peephole(e)))
        if e.op == "add":
            return self._merge([self._sum(x, keep_zero) for x in N.addends(e)])
        if e.op == "neg":
            return self.run(e)
        loops = []
        body = e
        outer_lets: dict[str, Expr] = {}
        while body.op in ("sum", "let"):
            if body.op == "sum":
                loops.append((body.attr, body.kids[0]))
            else:
                outer_lets[body.attr] = body.kids[0]
            body = body.kids[1]
        if not loops:
            raise LoweringProblem(f"no sum over a relation in {e.op}")
        self.rows: dict[str, str] = {}
        self.level: dict[str, tuple[str, int]] = {}
        parts = []
        for p in N.factors(body):
            while p.op == "let":
                outer_lets[p.attr] = p.kids[0]
                p = p.kids[1]
            for q in N.factors(p):
                q, moved = _pull(q)
                parts += [q, *moved]
        filters, values, links, looks = [], [], [], []
        frames: dict[str, DataFrame] = {}
        for x, d in loops:
            self._source(x, d, frames)
        alias = {}
        for n, v in outer_lets.items():
            if v.op == "at" and v.kids[0].op == "var" and v.kids[0].attr in self.views:
                alias[n] = v
            else:
                raise LoweringProblem("only look-ups are bound inside a nest")
        tail: Expr | None = None
        for p in parts:
            if p.op in ("single", "rec"):
                if tail is not None and not (p.op == tail.op == "rec"):
                    raise LoweringProblem("more than one dictionary in a product")
                tail = p if tail is None else N.record(**{f: N.mul(a, b) for f, a, b in zip(p.attr, p.kids, [tail.kids[tail.attr.index(f)] for f in p.attr], strict=True)})
            elif p.op == "cmp":
                (links if p.attr == "==" and self._sides(p) else filters).append(p)
            elif p.op == "at" and p.kids[0].op == "var" and p.kids[1] == N.var(self._loop_of(p)):
                continue  # the multiplicity of a row: a column of its frame
            else:
                values.append(p)
        df, weight = self._join(frames, links)
        looked: dict[Expr, str] = {}
        partial: dict[Expr, list[str]] = {}

        def look(p: Expr) -> None:
            nonlocal df
            if p in looked:
                return
            view = self.views.get(p.kids[0].attr) or self.run(p.kids[0])
            tag = f"u{len(looked)}"
            looked[p] = tag
            given = len(p.kids[1].kids) if p.kids[1].op == "rec" else 1
            if len(view.keys) > given:
                partial[p] = view.keys[given:]
            right = view.frame.select(*[F.col(c).alias(f"{tag}.{c}") for c in [*view.keys, *view.values]])
            key = p.kids[1]
            cols = [self.value(k) for k in key.kids] if key.op == "rec" else [self.value(key)]
            names = list(key.attr) if key.op == "rec" else view.keys[:1]
            on = [c == F.col(f"`{tag}.{n}`") for c, n in zip(cols, names, strict=True)]
            df = df.join(right, on)

        self.looked, self.alias = looked, alias
        for p in [*values, *filters, *([tail] if tail is not None else [])]:
            for n in p.walk():
                target = alias.get(n.attr) if n.op == "var" and n.attr in alias else n
                if target is not None and target.op == "at" and target.kids[0].op == "var" and (target.kids[0].attr in self.views or target.kids[0].attr in self.nested) and not self._is_entry(target):
                    look(target)
        for p in filters:
            df = df.where(self.value(p) != 0)
        scale = reduce(lambda a, b: a * b, [weight, *[self.value(p) for p in values]])
        keys: list[str] = []
        key_cols: list[Column] = []
        depth = 0
        while tail is not None and tail.op == "single":
            depth += 1
            k, tail_next = tail.kids
            if k.op == "rec":
                keys += list(k.attr)
                key_cols += [self.value(x) for x in k.kids]
            else:
                keys.append(f"key{len(keys)}" if k.op != "get" else k.attr)
                key_cols.append(self.value(k))
            tail = tail_next
            if tail.op not in ("single", "rec"):
                scale = scale * self.value(tail)
                tail = None
        for p, left in partial.items():  # a look-up of a whole row: its columns are keys of the result
            keys += left
            key_cols += [F.col(f"`{looked[p]}.{c}`") for c in left]
        fields = {f: self.value(x) for f, x in zip(tail.attr, tail.kids, strict=True)} if tail is not None else {"value": F.lit(1)}
        got = df.select(*[c.alias(n) for c, n in zip(key_cols, keys, strict=True)], *[(scale * v).alias(f) for f, v in fields.items()])
        aggs = [F.sum(f).alias(f) for f in fields]
        if keys:
            out = got.groupBy(*keys).agg(*aggs)
            if not keep_zero:
                out = out.where(reduce(lambda a, b: a | b, [F.col(f) != 0 for f in fields]))
        else:
            out = got.agg(*[F.coalesce(F.sum(f), F.lit(0)).alias(f) for f in fields])
        return Lowered(out, keys, list(fields), False, max(depth + bool(partial), 1))

    def _loop_of(self, p: Expr) -> str:
        """The loop whose row this look-up of a named dictionary is, if it is one."""
        x = p.kids[1].attr if p.kids[1].op == "var" else ""
        at_row = self.rows.get(x) == p.kids[0].attr
        return x if at_row or (x in self.level and self.level[x] == (f"{p.kids[0].attr}@{self.level[x][0].split('@')[1]}", 0)) else "\0"

    def _is_entry(self, p: Expr) -> bool:
        """A look-up of the row that a loop stands on."""
        while p.op == "at":
            if not (p.kids[1].op == "var" and (p.kids[1].attr in self.level or p.kids[1].attr in self.rows)):
                return False
            if p.kids[0].op == "var":
                x = p.kids[1].attr
                return self.rows.get(x) == p.kids[0].attr or (x in self.level and self.level[x][0].split("@")[0] == p.kids[0].attr)
            p = p.kids[0]
        return False

    def _source(self, x: str, d: Expr, frames: dict[str, DataFrame]) -> None:
        if d.op != "dom":
            raise LoweringProblem("loops run over dictionaries; unroll static sets first")
        target, path = d.kids[0], []
        while target.op == "at":
            path.append(target.kids[1])
            target = target.kids[0]
        if target.op != "var":
            raise LoweringProblem("loops run over named dictionaries")
        name = target.attr
        if path:
            up = path[0].attr if path[0].op == "var" else None
            if up not in self.level:
                raise LoweringProblem("a level is entered through its parent's loop")
            self.level[x] = (self.level[up][0], self.level[up][1] + 1)
            return
        if name in self.views:
            v = self.views[name]
            df = v.frame
            if v.depth > 1 or v.scalar_key:
                if v.depth != len(v.keys):
                    raise LoweringProblem("levels with several key fields")
                frame = f"{name}@{x}"
                frames[frame] = df.select(*[F.col(c).alias(f"{x}.{i}") for i, c in enumerate(v.keys)], F.col(v.values[0]).alias(f"{x}.{MULT}"))
                self.level[x] = (frame, 0)
                self._levels = {**getattr(self, "_levels", {}), frame: (x, v.keys)}
                return
            frames[x] = df.select(*[F.col(c).alias(f"{x}.{c}") for c in v.keys], F.col(v.values[0]).alias(f"{x}.{MULT}"))
            self.rows[x] = name
            return
        if name in self.nested:
            *keys, value = self.nested[name]
            frame = f"{name}@{x}"
            frames[frame] = self.catalog.relation(name).select(*[F.col(c).alias(f"{x}.{i}") for i, c in enumerate(keys)], F.col(value).alias(f"{x}.{MULT}"))
            self.level[x] = (frame, 0)
            self._levels = {**getattr(self, "_levels", {}), frame: (x, [])}
            return
        df = self.catalog.relation(name)
        mult = F.col(MULT) if MULT in df.columns else F.lit(1)
        frames[x] = df.select(*[F.col(c).alias(f"{x}.{c}") for c in df.columns if c != MULT], mult.cast("long").alias(f"{x}.{MULT}"))
        self.rows[x] = name

    def _sides(self, p: Expr) -> bool:
        vs = [{v for v in N.free(k) if v in self.rows} for k in p.kids]
        return all(len(v) == 1 for v in vs) and vs[0] != vs[1]

    def _join(self, frames: dict[str, DataFrame], links: list[Expr]) -> tuple[DataFrame, Column]:
        names = list(frames)
        df, done, left = frames[names[0]], {names[0]}, list(links)
        rest = names[1:]
        while rest:
            pick = next((n for n in rest if any(n in N.free(p) and (N.free(p) & done) for p in left)), rest[0])
            on = [p for p in left if pick in N.free(p) and N.free(p) <= done | {pick}]
            left = [p for p in left if p not in on]
            cond = [self._plain(p.kids[0]) == self._plain(p.kids[1]) for p in on]
            df = df.join(frames[pick], cond) if cond else df.crossJoin(frames[pick])
            done.add(pick)
            rest.remove(pick)
        for p in left:
            df = df.where(self._plain(p.kids[0]) == self._plain(p.kids[1]))
        weight = [F.col(f"`{n.split('@')[-1]}.{MULT}`") for n in names]
        return df, reduce(lambda a, b: a * b, weight)

    def _plain(self, e: Expr) -> Column:
        self.looked, self.alias = getattr(self, "looked", {}), getattr(self, "alias", {})
        return self.value(e)

    def value(self, e: Expr) -> Column:
        k = e.kids
        match e.op:
            case "const":
                return F.lit(e.attr)
            case "add":
                return self.value(k[0]) + self.value(k[1])
            case "mul":
                return self.value(k[0]) * self.value(k[1])
            case "neg":
                return -self.value(k[0])
            case "cmp":
                a, b = self.value(k[0]), self.value(k[1])
                c = {"==": a == b, "!=": a != b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b}[e.attr]
                return c.cast("int")
            case "cond":
                return F.when(self.value(k[0]) != 0, self.value(k[1])).otherwise(self.value(k[2]))
            case "get":
                if k[0].op == "var" and k[0].attr in self.rows:
                    return F.col(f"`{k[0].attr}.{e.attr}`")
                if k[0].op == "var" and k[0].attr in self.level:
                    frame, depth = self.level[k[0].attr]
                    return F.col(f"`{frame.split('@')[1]}.{depth}`")
                src = self.alias.get(k[0].attr) if k[0].op == "var" else k[0]
                if src in self.looked:
                    return F.col(f"`{self.looked[src]}.{e.attr}`")
            case "var":
                if e.attr in self.level:
                    frame, depth = self.level[e.attr]
                    return F.col(f"`{frame.split('@')[1]}.{depth}`")
            case "at":
                if e in self.looked:
                    name = e.kids[0].attr
                    v = self.views.get(name)
                    return F.col(f"`{self.looked[e]}.{v.values[0] if v else 'value'}`")
                if self._is_entry(e):
                    return F.lit(1)
        raise LoweringProblem(f"cannot lower {e.op} here")


def _pull(e: Expr) -> tuple[Expr, list[Expr]]:
    """The value of a one-entry dictionary as factors beside it, where equalities are found."""
    if e.op != "single":
        return e, []
    k, v = e.kids
    if v.op == "single":
        inner, moved = _pull(v)
        return N.single(k, inner), moved
    return (e, []) if v.op == "rec" else (N.single(k, N.lit(1)), N.factors(v))


def _clean(e: Expr) -> Expr:
    """Lets of records inline; a conditional with a zero branch is a factor."""

    def rule(x: Expr) -> Expr | None:
        if x.op == "let" and x.kids[0].op in ("rec", "const", "var", "get"):
            return N.substitute(x.kids[1], x.attr, x.kids[0])
        if x.op == "cond" and x.kids[2].op == "const" and x.kids[2].attr == 0:
            return N.mul(x.kids[0], x.kids[1])
        if x.op == "mul" and x.kids[1].op == "mul":
            return N.mul(N.mul(x.kids[0], x.kids[1].kids[0]), x.kids[1].kids[1])
        return None

    return N.rewrite(e, rule)


def lower(e: Expr, catalog: Catalog, nested: dict[str, tuple[str, ...]] | None = None, layout: str = "auto") -> DataFrame:
    return Lowering(catalog, nested, layout).run(e).frame
