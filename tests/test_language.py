"""The language: evaluation, types, rewrites, lowering, front ends."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from nestagg import interp as I
from nestagg import programs, repl, samples
from nestagg.frontend import la, sql
from nestagg.ir import nodes as N
from nestagg.ir import parse, parse_program, to_latex, to_text
from nestagg.ir.parser import SyntaxProblem
from nestagg.ir.types import TypeProblem
from nestagg.operators.lower import LoweringProblem, lower
from nestagg.rewrite import highlevel, pipeline, specialize
from nestagg.sources import Catalog

ROWS = dict(
    sales=[dict(item=1, store=1, units=2), dict(item=1, store=2, units=1), dict(item=2, store=1, units=3), dict(item=2, store=1, units=3)],
    stores=[dict(store=1, city=10), dict(store=2, city=20)],
    items=[dict(item=1, price=5), dict(item=2, price=7)],
)
ENV = {n: I.relation(r) for n, r in ROWS.items()}
Q = I.run(parse(samples.JOIN), ENV)
A, V2, W2 = {0: {0: 1.0, 2: 2.0}, 1: {}, 2: {1: 3.0, 2: 4.0}}, {0: 1.0, 1: 2.0, 2: 3.0}, {0: 1.0, 1: 1.0, 2: 1.0}
B2 = {0: {0: 1.0, 1: 2.0}, 1: {0: 3.0, 1: 4.0}, 2: {0: 5.0, 1: 6.0}}


def plain(v):
    if isinstance(v, I.Record):
        return {n: plain(x) for n, x in v.items}
    if isinstance(v, dict):
        return {(k.name if isinstance(k, I.Field) else k): plain(x) for k, x in v.items()}
    return pytest.approx(v)


def test_join_program():
    assert Q == I.run(parse(samples.JOIN_CONDITIONAL), ENV)
    assert sorted(Q.values()) == [1, 1, 2]
    assert I.run(samples.moment("city", "price"), ENV) == 290 and I.run(samples.moment("city", "city"), ENV) == 700


def test_zero_rules():
    assert I.run(parse("sum x in dom(sales): {|x.store -> 0 * x.units|}"), ENV) == {}
    got = I.run(parse(samples.MATVEC), {"A": A, "v": V2})
    assert got == {0: 7.0, 1: 0, 2: 18.0}  # the empty row stays
    assert I.run(parse("v(99)"), {"v": V2}) == 0


def test_text_form_round_trips():
    for t in samples.ALL.values():
        e = parse(t)
        assert parse(to_text(e)) == e and to_latex(e)
    for p in (samples.linear_regression(("a", "b")), samples.factorization_machine(("a", "b"), 2, [[1, 2], [3, 4]])):
        assert parse_program(to_text(p)) == p
    for bad in ("sum x in", "1 +", "{a = }", "x y", "§"):
        with pytest.raises(SyntaxProblem):
            parse(bad)


def test_types():
    ok = repl.eval_text("sum x in dom(sales): sales(x) * {|{s = x.store} -> {n = 1, u = x.units}|}", ENV)
    assert ok["type"] == "{s: num} -> {n: any, u: num}" or "u: num" in ok["type"]
    for bad in ("nothing", "sales.item", "sum x in sales: 1", "sales + 1", "(sum x in dom(sales): x.price)", "{a = 1} * {b = 1}", "sales(1)", "1['f']"):
        with pytest.raises(TypeProblem):
            repl.eval_text(bad, ENV)
    assert repl.eval_text("state n = 1; repeat 5 { n = n * 2; } return n", {})["value"] == 32


@pytest.mark.parametrize("label", ["units", None])
def test_training_stages_keep_the_value(label):
    p = samples.linear_regression(("item", "store", "city", "price"), 3, 0.0001, label)
    stages = pipeline.training_stages(p, {"Q"})
    want = I.run(p, {"Q": Q})
    counts = {}
    for name, q in stages:
        got, ops = I.counted(q, {"Q": Q})
        assert plain(want) == plain(got) or {k: v for k, v in plain(got).items()} == plain(want), name
        counts[name] = ops
    scans = [sum(1 for _, x in q.updates for n in x.walk() if n == N.dom(N.var("Q"))) for _, q in stages]
    assert scans[0] > 0 and scans[-1] == 0  # the data is read before the loop only
    assert counts["factorize"]["mul"] < counts["normalize"]["mul"] and counts["static_access"]["dynamic"] == 0
    assert len(dict(stages)["hoist"].lets) > len(p.lets)


@pytest.mark.parametrize("exact", [True, False])
def test_machine_stages_keep_the_value(exact):
    p = samples.factorization_machine(("store", "item"), 1, [[0.1], [0.2]], exact=exact)
    want = {"w": {"store": 0.0982, "item": 0.1478}, "v": {"store": {1: 0.1264608}, "item": {1: 0.2132304}} if exact else {"store": {1: 0.232304}, "item": {1: 0.332304}}}
    for name, q in pipeline.training_stages(p, {"Q"}):
        got = I.run(q, {"Q": Q})
        assert plain(got) == {k: {a: (pytest.approx(b) if not isinstance(b, dict) else {c: pytest.approx(d) for c, d in b.items()}) for a, b in v.items()} for k, v in want.items()} or _close(got, want), name


def _close(got, want):
    flat = lambda v: {(k.name if isinstance(k, I.Field) else k): flat(x) for k, x in (v.items() if isinstance(v, dict) else v.items)} if isinstance(v, (dict, I.Record)) else round(v, 9)
    return flat(got) == {k: {a: (b if not isinstance(b, dict) else b) for a, b in v.items()} for k, v in want.items()}


def test_aggregate_stages_keep_the_value_and_shrink():
    stages = pipeline.aggregate_stages({"cp": samples.moment("city", "price"), "cc": samples.moment("city", "city")}, ("store", "item"))
    steps = []
    for _, e in stages:
        it = I.Interpreter()
        got = {k: it.run(x, ENV) for k, x in e.items()} if isinstance(e, dict) else dict(it.run(e, ENV).items)
        assert got == {"cp": 290, "cc": 700}
        steps.append(it.steps)
    assert steps[4] < steps[3] and steps[5] < steps[4]  # views, then one fused set of them
    rows = pipeline.trace(stages)
    assert {r[0] for r in rows} >= {"fuse_producer", "peephole", "memo_views", "fuse", "nest", "hoist"}


@settings(max_examples=40, deadline=None)
@given(st.recursive(st.sampled_from(["2", "3", "x.units", "x.store", "y.city"]), lambda s: st.tuples(s, st.sampled_from(["+", "*", "-"]), s).map(lambda t: f"({t[0]} {t[1]} {t[2]})"), max_leaves=6))
def test_random_sums(body):
    e = parse(f"sum x in dom(sales): sum y in dom(stores): sales(x) * (x.store == y.store) * {body}")
    want = I.run(e, ENV)
    n = highlevel.normalize(e)
    assert I.run(n, ENV) == want
    assert I.run(highlevel.schedule(n, {"sales"}), ENV) == want
    assert I.run(highlevel.factorize(n), ENV) == want
    assert parse(to_text(n)) is not None


def test_unrolling():
    e = parse("sum i in [|1 .. 4|]: i * i")
    assert I.run(specialize.unroll(e), {}) == 30
    r = specialize.static_access(specialize.unroll(parse("build f in [|'a', 'b'|]: x[f] * 2")))
    assert r.op == "rec" and I.run(r, {"x": I.record(a=1, b=5)}) == I.record(a=2, b=10)


def test_capture_is_avoided():
    e = N.substitute(parse("sum x in dom(d): y * d(x)"), "y", N.var("x"))
    assert I.run(e, {"d": {1: 10, 2: 20}, "x": 3}) == 90


@pytest.fixture(scope="module")
def cat(spark):
    c = Catalog(spark)
    for n, r in ROWS.items():
        c.from_df(n, spark.createDataFrame(r))
    c.from_array("A", np.array([[1, 0, 2.0], [0, 0, 0], [0, 3, 4]]))
    c.from_array("B", np.array([[1, 2.0], [3, 4], [5, 6]]))
    c.from_array("v", np.array([1.0, 2, 3]))
    c.from_array("w", np.array([1.0, 1, 1]))
    return c


NESTED = {"A": ("row", "col", "val"), "B": ("row", "col", "val"), "v": ("idx", "val"), "w": ("idx", "val")}


def flatten(v, keys=()):
    """An interpreted value as rows of keys and a value."""
    if not isinstance(v, dict):
        return {keys: v}
    out = {}
    for k, x in v.items():
        out |= flatten(x, (*keys, *([x for _, x in k.items] if isinstance(k, I.Record) else [k])))
    return out


@pytest.mark.parametrize("name", ["join", "join_conditional", "group", "filter", "dot", "vec_add", "scale", "transpose", "matmul", "matvec"])
def test_lowering_equals_evaluation(cat, name):
    env = {**ENV, "A": A, "B": B2, "v": V2, "w": W2}
    want = flatten(I.run(parse(samples.ALL[name]), env))
    df = lower(parse(samples.ALL[name]), cat, NESTED)
    cols = sorted(df.columns[:-1]) if name.startswith(("join", "group")) else df.columns[:-1]
    got = {tuple(r[c] for c in cols): r["value"] for r in df.collect()}
    want = {k: v for k, v in want.items() if v != 0}
    assert {k: v for k, v in got.items() if v != 0} == want


def test_no_cross_join_after_lowering(cat):
    plan = lower(parse(samples.JOIN), cat)._jdf.queryExecution().optimizedPlan().toString()
    assert "Join Cross" not in plan and plan.count("Join Inner") == 2
    with pytest.raises(LoweringProblem):
        lower(parse("sum i in [|1 .. 3|]: i"), cat)


def test_stages_lower_to_equal_results(cat):
    for name, e in programs.stages():
        for k, x in e.items() if isinstance(e, dict) else [("", e)]:
            row = lower(x, cat).first()
            assert (row["value"] == {"cp": 290, "cc": 700}[k]) if k else (row["cp"], row["cc"]) == (290, 700), name


def test_front_ends(cat):
    schema = {n: list(r[0]) for n, r in ROWS.items()}
    q = "SELECT city, SUM(units * price) AS rev, COUNT(*) AS n FROM sales JOIN stores ON sales.store = stores.store JOIN items ON sales.item = items.item WHERE units >= 1 GROUP BY city"
    t = sql.translate(q, schema)
    value = {k["city"]: v for k, v in I.run(t.program, ENV).items()}
    assert value == {10: I.record(rev=52, n=3), 20: I.record(rev=5, n=1)}
    assert {(r.city, r.rev, r.n) for r in sql.run(q, cat, schema).collect()} == {(10, 52, 3), (20, 5, 1)}
    assert any("GROUP BY" in s for s, _ in t.provenance)
    for bad in ("SELECT x FROM sales", "SELECT city FROM stores", "SELECT SUM(units / 2) AS a FROM sales", "DELETE FROM sales", "SELECT COUNT(*) FROM nowhere"):
        with pytest.raises((sql.SqlProblem, IndexError)):
            sql.translate(bad, schema)
    kinds = {"A": "matrix", "B": "matrix", "v": "vector", "w": "vector"}
    env = {"A": A, "B": B2, "v": V2, "w": W2}
    for text, want in (("A @ v", {0: 7.0, 1: 0, 2: 18.0}), ("v @ w", 6.0), ("2 * v + w", {0: 3.0, 1: 5.0, 2: 7.0}), ("v @ A", {0: 1.0, 1: 9.0, 2: 14.0})):
        e, _, prov = la.translate(text, kinds)
        assert I.run(e, env) == want and prov
    for bad in ("A + v", "v'", "A * B", "zz", "A @", "(A"):
        with pytest.raises(la.LaProblem):
            la.translate(bad, kinds)


def test_interpreter_is_bounded(monkeypatch):
    monkeypatch.setattr(I, "LIMIT", 100)
    with pytest.raises(OverflowError):
        I.run(parse("sum i in [|1 .. 1000|]: i"), {})
