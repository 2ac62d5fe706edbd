"""An interactive loop: read a program, check it, evaluate it, show the value and its typeset form."""

from __future__ import annotations

from . import interp, samples
from .ir import parse, parse_program, to_latex
from .ir.types import FIELD, NUM, TEXT, T, check_program, infer, mapping, rec


def type_of(v) -> T:
    if isinstance(v, interp.Record):
        return rec(**{n: type_of(x) for n, x in v.items})
    if isinstance(v, interp.Field):
        return FIELD
    if isinstance(v, dict):
        if not v:
            return mapping(T("any"), T("any"))
        k, x = next(iter(v.items()))
        return mapping(type_of(k), type_of(x))
    return TEXT if isinstance(v, str) else NUM


def show(v) -> str:
    if isinstance(v, interp.Record):
        return "{" + ", ".join(f"{n} = {show(x)}" for n, x in v.items) + "}"
    if isinstance(v, interp.Field):
        return f"'{v.name}'"
    if isinstance(v, dict):
        return "{|" + "; ".join(f"{show(k)} -> {show(x)}" for k, x in v.items()) + "|}"
    return repr(v)


def eval_text(text: str, env: dict) -> dict:
    """value, type, latex and shown text of an expression or a program over ``env``."""
    types = {n: type_of(v) for n, v in env.items()}
    if text.lstrip().startswith(("state", "repeat")):
        p = parse_program(text)
        kind = check_program(p, types)
        return {"value": (v := interp.run(p, env)), "type": str(kind), "shown": show(v), "latex": None}
    e = parse(text)
    kind = infer(e, types)
    return {"value": (v := interp.run(e, env)), "type": str(kind), "shown": show(v), "latex": to_latex(e)}


def main(env: dict | None = None) -> None:
    """``:samples`` lists programs, ``:q`` leaves."""
    env = env or {}
    while True:
        try:
            line = input("> ").strip()
        except EOFError:
            return
        if line == ":q":
            return
        if line == ":samples":
            for n, t in samples.ALL.items():
                print(n, ":", " ".join(t.split()))
            continue
        if line:
            try:
                out = eval_text(line, env)
                print(out["shown"], ":", out["type"])
            except Exception as e:  # a wrong program must not end the loop
                print(type(e).__name__, e)


if __name__ == "__main__":
    main()
