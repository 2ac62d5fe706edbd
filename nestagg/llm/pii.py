"""Personal data by candidate gradient boosting, in SQL functions only.

High-recall generators propose spans (they may overlap), format and context
features describe each, boosted trees give a score, and a calibrated threshold
for each kind selects what is redacted.  Spans of the strict patterns always
stay; the trees decide about the rest: numbers written as cards that fail the
check digit, phones without a plus, addresses spelled with "at" and "dot", the
longer internet addresses.

Everything that touches documents is a column expression, evaluated in the row:
no shuffle, no Python.  Positions come from one pattern used twice: the matches,
and what lies between them.  The trees are fitted once for each process on a
generated, labelled set of bounded size (``TRAINING_ROWS``), since the tables
have no span labels; its features come from the same column expressions.

Nulls and ties: a null text is empty and has no spans; a null id is kept;
repeated rows get equal results; spans are ordered by kind, then start.  An
empty table gives an empty result.
"""

from __future__ import annotations

import json
import random
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

KINDS = ("email", "ip", "card", "phone")
#: Rows of the generated training set.
TRAINING_ROWS = 6000
PRECISION = 0.97

# Strict patterns.  A look-behind keeps the scan linear on long runs, and an open-ended group never gives back what it
# took (a group that may would hold a frame of the stack for each round); what matches is unchanged.
_EMAIL_HEAD = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++"
BASE = {
    "email": _EMAIL_HEAD + r"@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++(?:\.[0-9]+)(?:\.[0-9]+)(?:\.[0-9]+)",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
_BYTE = r"0*(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])"
# High-recall generators.
LOOSE = {
    "email": r"(?i)(?<![a-z0-9._%+-])[a-z0-9._%+-]{1,64}+(?:\x20?[(\[{]at[)\]}]\x20?|\x20at\x20|\x20?@\x20?)[a-z0-9-]{1,63}(?:(?:\x20?[(\[{]dot[)\]}]\x20?|\x20dot\x20|\.)[a-z0-9-]{2,63}){1,4}",
    "ip": r"(?<![0-9A-Fa-f:])(?:[0-9A-Fa-f]{1,4}:){2,7}(?::?[0-9A-Fa-f]{1,4}){1,5}(?![0-9A-Fa-f:])",
    "card": r"(?<![0-9])[0-9](?:[\x20._/-]{0,2}[0-9]){12,18}(?![0-9])",
    "phone": r"(?<![0-9A-Za-z.,+])[(]?(?:00|0|[1-9])[0-9]{0,4}[)]?(?:[\x20./-]{0,2}[(]?[0-9]{2,5}[)]?){1,5}(?![0-9A-Za-z])",
}
_HINTS = {
    "email": r"(?i)(?:e-?mail|contact|write|correo|kontakt|courriel|@|reach)",
    "ip": r"(?i)(?:\bip\b|host|server|addr|gateway|ping|connect|login)",
    "card": r"(?i)(?:card|visa|credit|debit|account|amex|tarjeta|karte|carte|pay|mastercard)",
    "phone": r"(?i)(?:phone|call|tel|fax|mobile|cell|whatsapp|tfno|telefon|contact|sms|dial)",
}
_ADVERSE = r"(?i)(?:isbn|version|order|invoice|serial|item|sku|page|vol|\bv|no\.|#|\$|€|£|id)[\x20:=.]*$"
_DATE = r"^(?:[0-9]{4}[-/.][0-9]{1,2}[-/.][0-9]{1,2}|[0-9]{1,2}[-/.][0-9]{1,2}[-/.](?:[0-9]{4}|[0-9]{2})|[0-9]{4}\x20?-\x20?[0-9]{4})$"
CONTEXT = 28
#: Elements of a block of running values; code points of a piece of text.  Powers of two.
BLOCK, PIECE = 128, 512


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once for the row: a name inside lambdas is otherwise computed for each element."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def running(items: Column, init: Column, combine: Callable[[Column, Column], Column]) -> Column:
    """Inclusive running values of an int array.

    Arrays grow by copying, so they grow in blocks; the blocks' last values are carried on.
    """

    def in_blocks(v):
        many = F.shiftright(F.size(v) + (BLOCK - 1), BLOCK.bit_length() - 1)
        parts = F.transform(F.filter(F.sequence(F.lit(0), many), lambda i: i < many), lambda i: F.slice(v, i * BLOCK + 1, F.lit(BLOCK)))
        grow = lambda acc, x: F.concat(acc, F.array(combine(F.coalesce(F.get(acc, F.size(acc) - 1), init), x)))
        inner = F.transform(parts, lambda p: F.aggregate(p, F.array().cast("array<int>"), grow))
        return let(inner, lambda b: let(F.transform(b, lambda p: F.get(p, F.size(p) - 1)), lambda t: carried(b, t)))

    def carried(blocks, tails):
        before = lambda i: F.aggregate(F.slice(tails, F.lit(1), i), init, combine)
        return F.flatten(F.transform(blocks, lambda p, i: let(before(i), lambda h: F.transform(p, lambda x: combine(h, x)))))

    return let(items, in_blocks)


def first_at_least(values: Column, x: Column) -> Column:
    """How many of the ascending values lie below ``x``, by halving."""
    zero = F.struct(F.lit(0).alias("lo"), F.size(values).alias("hi"))

    def halve(acc, _):
        mid = F.shiftright(acc["lo"] + acc["hi"], 1)
        low = F.get(values, mid) < x
        return F.when(acc["lo"] < acc["hi"], F.struct(F.when(low, mid + 1).otherwise(acc["lo"]).alias("lo"), F.when(low, acc["hi"]).otherwise(mid).alias("hi"))).otherwise(acc)

    return F.aggregate(F.sequence(F.lit(0), F.ceil(F.log2(F.size(values) + 1)).cast("int")), zero, halve, lambda acc: acc["lo"])


def text_pieces(text: Column) -> Column:
    """The text in pieces of ``PIECE`` code points, so that a cut far inside does not count through all that is before it."""
    return F.regexp_extract_all(text, F.lit(f"(?s).{{1,{PIECE}}}"), F.lit(0))


def cut_out(pieces: Column, start: Column, end: Column) -> Column:
    """Code points [start, end) of the text whose pieces these are."""
    bits = PIECE.bit_length() - 1
    first = F.shiftright(start, bits)
    some = F.array_join(F.slice(pieces, first + 1, F.shiftright(end, bits) - first + 1), "")
    return F.substring(some, start % PIECE + 1, end - start)


def matches(text: Column, pattern: str, kind: str) -> Column:
    """array<struct<kind, start, end, s>> of the leftmost non-overlapping matches; code points, end exclusive."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    gaps = F.split(text, pattern, -1)
    pairs = F.filter(F.arrays_zip(gaps.alias("gap"), found.alias("hit")), lambda x: x["hit"].isNotNull())

    def placed(p):
        ends = running(F.transform(p, lambda x: F.length(x["gap"]) + F.length(x["hit"])), F.lit(0), lambda a, b: a + b)
        one = lambda x, end: F.struct(F.lit(kind).alias("kind"), (end - F.length(x["hit"])).alias("start"), end.alias("end"), x["hit"].alias("s"))
        return let(ends, lambda e: F.transform(p, lambda x, i: one(x, F.get(e, i))))

    return let(pairs, placed)


def digits(s: Column) -> Column:
    return F.regexp_replace(s, "[^0-9]", "")


def luhn(number: Column) -> Column:
    """Whether a string of digits passes the check-digit sum."""
    rev = F.reverse(number)
    places = F.when(F.length(number) > 0, F.sequence(F.lit(1), F.length(number))).otherwise(F.array().cast("array<int>"))

    def add(acc, i):
        d = F.substring(rev, i, F.lit(1)).cast("int")
        twice = d * 2
        return acc + F.when(i % 2 == 1, d).otherwise(twice - F.when(twice > 9, 9).otherwise(0))

    return F.aggregate(places, F.lit(0), add) % 10 == 0


def _strict(kind: str, s: Column) -> Column:
    n = F.length(digits(s))
    if kind == "ip":
        return s.rlike(rf"^{_BYTE}(?:\.{_BYTE}){{3}}$")
    if kind == "card":
        return n.between(13, 19) & F.coalesce(luhn(F.when(n.between(13, 19), digits(s))), F.lit(False))
    if kind == "phone":
        return n.between(9, 15)
    return F.lit(True)


def _none() -> Column:
    return F.array().cast("array<struct<kind:string,start:int,end:int,s:string>>")


def _guard(kind: str, text: Column) -> Column:
    """A cheap test without which the kind's patterns cannot match."""
    if kind == "email":
        return F.instr(text, "@") > 0
    return text.rlike("[0-9]") if kind != "phone" else F.instr(text, "+") > 0


def base_spans(text: Column) -> Column:
    """All strict spans, by kind as listed, then start."""


    def of(k):
        return F.when(_guard(k, text), F.filter(matches(text, BASE[k], k), lambda c: _strict(k, c["s"]))).otherwise(_none())

    return F.concat(*[of(k) for k in KINDS])


def candidate_spans(text: Column) -> Column:
    guards = {
        "email": (F.instr(text, "@") > 0) | text.rlike(r"(?i)[(\[{\x20]dot[)\]}\x20]"),
        "ip": text.rlike(r"[0-9A-Fa-f]:"),
        "card": text.rlike(r"[0-9]"),
        "phone": text.rlike(r"[0-9]"),
    }
    return F.concat(*[F.when(guards[k], matches(text, LOOSE[k], k)).otherwise(_none()) for k in KINDS])


def span_features(c: Column, pieces: Column) -> dict[str, Column]:
    """Format and context of one candidate; plain numbers."""
    s, kind = c["s"], c["kind"]
    num = digits(s)
    before = cut_out(pieces, F.greatest(c["start"] - CONTEXT, F.lit(0)), c["start"])
    after = cut_out(pieces, c["end"], c["end"] + 3)
    flag = lambda x: F.coalesce(x.cast("int"), F.lit(0))
    hint = F.coalesce(*[F.when(kind == k, flag(before.rlike(_HINTS[k]))) for k in KINDS], F.lit(0))
    return {
        "kind": F.coalesce(*[F.when(kind == k, F.lit(i)) for i, k in enumerate(KINDS)]),
        "digits": F.length(num),
        "length": F.length(s),
        "apart": F.length(F.regexp_replace(s, "[0-9A-Za-z]", "")),
        "luhn": flag(F.when(F.length(num).between(13, 19), luhn(num))),
        "parens": flag(s.rlike(r"\(")),
        "groups": F.size(F.regexp_extract_all(s, F.lit("[0-9]+"), F.lit(0))),
        "last_group": F.length(F.regexp_extract(s, "([0-9]+)[^0-9]*$", 1)),
        "longest": F.coalesce(F.array_max(F.transform(F.regexp_extract_all(s, F.lit("[0-9]+"), F.lit(0)), lambda g: F.length(g))), F.lit(0)),
        "zero_first": flag(num.rlike("^0")),
        "hint": hint,
        "adverse": flag(before.rlike(_ADVERSE)),
        "date": flag(s.rlike(_DATE)),
        "at_sign": flag(s.rlike("@")),
        "spelled": F.size(F.regexp_extract_all(F.lower(s), F.lit(r"[(\[{]?\b(?:at|dot)\b[)\]}]?"), F.lit(0))),
        "bracketed": flag(s.rlike(r"(?i)[(\[{](?:at|dot)[)\]}]")),
        "known_end": flag(F.lower(s).rlike(r"[.\x20)\]}](?:com|org|net|edu|gov|io|de|fr|es|uk|eu|info)$")),
        "colons": F.length(F.regexp_replace(s, "[^:]", "")),
        "dots": F.length(F.regexp_replace(s, "[^.]", "")),
        "glued": flag(before.rlike(r"[A-Za-z0-9_=\"'/.,:-]$")),
        "follows": flag(after.rlike(r"^[A-Za-z0-9_%/\"']|^[.,][0-9]")),
    }


@dataclass
class Trees:
    """Boosted depth-limited trees with a logistic calibration and a threshold for each kind."""

    names: list[str]
    trees: list[dict] = field(default_factory=list)
    slope: float = 1.0
    shift: float = 0.0
    cuts: dict[str, float] = field(default_factory=dict)

    def margin(self, x: np.ndarray) -> np.ndarray:
        def walk(t, rows):
            if "v" in t:
                out = np.full(len(rows), t["v"])
                return out
            out = np.empty(len(rows))
            left = x[rows, t["f"]] <= t["c"]
            out[left], out[~left] = walk(t["l"], rows[left]), walk(t["r"], rows[~left])
            return out

        rows = np.arange(len(x))
        return sum((walk(t, rows) for t in self.trees), np.zeros(len(x)))

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-(self.slope * self.margin(x) + self.shift)))

    def column(self, values: dict[str, Column]) -> Column:
        """The calibrated probability as an expression over feature columns."""

        def walk(t):
            if "v" in t:
                return F.lit(float(t["v"]))
            return F.when(values[self.names[t["f"]]] <= F.lit(float(t["c"])), walk(t["l"])).otherwise(walk(t["r"]))

        total = F.lit(0.0)
        for t in self.trees:
            total = total + walk(t)
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-(F.lit(self.slope) * total + F.lit(self.shift))))


def boost(x: np.ndarray, y: np.ndarray, names: list[str], *, rounds: int = 24, depth: int = 4, rate: float = 0.3, l2: float = 1.0) -> Trees:
    """Second-order boosting of the logistic loss with exact splits over the few distinct values."""
    model = Trees(names)
    margin = np.zeros(len(x))

    def grow(rows, g, h, level):
        leaf = {"v": -rate * g[rows].sum() / (h[rows].sum() + l2)}
        if level == depth or len(rows) < 20:
            return leaf
        base = g[rows].sum() ** 2 / (h[rows].sum() + l2)
        best = (1e-6, None, None)
        for f in range(x.shape[1]):
            v = x[rows, f]
            order = np.argsort(v, kind="stable")
            gs, hs, vs = np.cumsum(g[rows][order]), np.cumsum(h[rows][order]), v[order]
            k = np.flatnonzero(vs[1:] > vs[:-1])
            if not len(k):
                continue
            gain = gs[k] ** 2 / (hs[k] + l2) + (gs[-1] - gs[k]) ** 2 / (hs[-1] - hs[k] + l2) - base
            j = int(np.argmax(gain))
            if gain[j] > best[0]:
                best = (gain[j], f, (vs[k[j]] + vs[k[j] + 1]) / 2)
        if best[1] is None:
            return leaf
        left = x[rows, best[1]] <= best[2]
        return {"f": best[1], "c": best[2], "l": grow(rows[left], g, h, level + 1), "r": grow(rows[~left], g, h, level + 1)}

    for _ in range(rounds):
        p = 1 / (1 + np.exp(-margin))
        tree = grow(np.arange(len(x)), p - y, np.maximum(p * (1 - p), 1e-6), 0)
        model.trees.append(tree)
        margin += Trees(names, [tree]).margin(x)
    return model


def calibrate(model: Trees, x: np.ndarray, y: np.ndarray, precision: float = PRECISION) -> Trees:
    """Fit slope and shift on held-out rows and set each kind's lowest threshold of the wanted precision."""
    m = model.margin(x)
    a, b = 1.0, 0.0
    for _ in range(30):
        p = 1 / (1 + np.exp(-(a * m + b)))
        w = np.maximum(p * (1 - p), 1e-6)
        g = np.array([((p - y) * m).sum() + 1e-3 * (a - 1), (p - y).sum()])
        hess = np.array([[(w * m * m).sum() + 1e-3, (w * m).sum()], [(w * m).sum(), w.sum() + 1e-3]])
        a, b = np.array([a, b]) - np.linalg.solve(hess, g)
    model.slope, model.shift = float(a), float(b)
    p = model.probability(x)
    kind = x[:, model.names.index("kind")]
    for i, k in enumerate(KINDS):
        own = kind == i
        order = np.argsort(-p[own], kind="stable")
        hit = np.cumsum(y[own][order]) / np.arange(1, own.sum() + 1)
        good = np.flatnonzero(hit >= precision)
        model.cuts[k] = max(0.5, float(p[own][order][good[-1]])) if len(good) else 1.1
    return model


def training_texts(n: int = TRAINING_ROWS, seed: int = 20) -> list[tuple[str, str, int]]:
    """(text, kind, label): one planted string in made-up prose; label 1 where it is personal data."""
    r = random.Random(seed)
    pick, d = r.choice, lambda k: "".join(r.choice("0123456789") for _ in range(k))
    word = lambda: "".join(pick(("an", "the", "ti", "on", "er", "le", "qu", "sch", "ment", "ou", "ra", "do")) for _ in range(r.randrange(1, 5)))
    host = lambda: f"{word()}{pick(('', d(1)))}"
    end = lambda: pick(("com", "org", "net", "de", "fr", "es", "io"))

    def card():
        sep = pick(("", "", "", " ", "-"))
        x = d(16)
        return sep.join(x[i : i + 4] for i in (0, 4, 8, 12)) if sep else pick((x, x, x, d(15), d(14), d(13)))

    good = {
        "email": [lambda: f"{word()} at {host()} dot {end()}", lambda: f"{word()} [at] {host()} [dot] {end()}", lambda: f"{word()}(at){host()}(dot){end()}", lambda: f"{word()}.{word()}@{host()}.{end()}", lambda: f"{word()} @ {host()}.{end()}", lambda: f"{word()} [at] {host()}.{end()}"],
        "ip": [lambda: ":".join(f"{r.randrange(65536):x}" for _ in range(8)), lambda: f"fe80::{r.randrange(65536):x}:{r.randrange(65536):x}:{r.randrange(65536):x}", lambda: f"2001:db8:{r.randrange(65536):x}::{r.randrange(65536):x}"],
        "card": [card, card, card, lambda: d(4) + "." + d(4) + "." + d(4) + "." + d(4)],
        "phone": [lambda: f"({d(3)}) {d(3)}-{d(4)}", lambda: f"{d(3)}-{d(3)}-{d(4)}", lambda: f"0{d(3)} {d(3)} {d(3)}", lambda: f"1 ({d(3)}) {d(3)}-{d(4)}", lambda: f"{d(3)}.{d(3)}.{d(4)}", lambda: f"0{d(2)}/{d(7)}", lambda: f"00{d(2)} {d(3)} {d(3)} {d(3)}"],
    }
    bad = {
        "email": [lambda: f"{word()} at {word()}.{word()}", lambda: f"look at {word()}. {word()}", lambda: f"{word()} at {word()} dot {word()}", lambda: f"{word()} @ {d(2)}.{d(2)}"],
        "ip": [lambda: f"{d(2)}:{d(2)}:{d(2)}", lambda: f"{d(1)}:{d(2)}:{d(2)}", lambda: f"{d(2)}:{d(2)}:{d(2)}:{d(2)}"],
        "card": [lambda: f"{d(3)}.{d(3)}.{d(3)}.{d(3)}.{d(3)}", lambda: " ".join(d(2) for _ in range(8)), lambda: " ".join(d(1) for _ in range(14)), lambda: f"978-{d(1)}-{d(4)}-{d(4)}-{d(1)}", lambda: f"0.{d(15)}", lambda: f'"{d(17)}"', lambda: f"{d(4)} {d(4)} {d(3)} {d(2)} {d(1)} {d(1)}"],
        "phone": [lambda: f"{r.randrange(1900, 2030)}-{r.randrange(10, 13)}-{r.randrange(10, 29)}", lambda: f"{r.randrange(1900, 2030)}-{r.randrange(1900, 2030)}", lambda: f"{d(2)}.{d(2)}.{r.randrange(1900, 2030)}", lambda: f"{r.randrange(1, 9)} 000 000", lambda: d(r.randrange(4, 9)), lambda: f"{d(1)}.{d(2)}", lambda: f"{d(2)} {d(2)}", lambda: f"{r.randrange(10, 99)} {d(3)}", lambda: f"{d(16)}", lambda: f"{d(4)} {d(4)} {d(4)} {d(4)}", lambda: f"{d(3)} {d(3)} {d(3)} {d(3)} {d(3)}", lambda: f"{d(2)}-{d(2)}"],
    }
    leads = {
        "email": ("e-mail ", "contact ", "write to "), "ip": ("host ", "server ", "IP "), "card": ("card ", "visa ", "credit card: "), "phone": ("call ", "tel. ", "phone: ", "fax "),
    }
    out = []
    for i in range(n):
        kind = KINDS[i % 4]
        label = int(r.random() < 0.5)
        s = pick((good if label else bad)[kind])()
        lead = pick(leads[kind]) if r.random() < (0.4 if label else 0.1) else (pick(("order ", "version ", "ISBN ", "item no. ", "$", "page ")) if not label and r.random() < 0.4 else "")
        prose = lambda k: " ".join(word() for _ in range(k))
        out.append((f"{prose(r.randrange(1, 8))} {lead}{s}{pick((' ', ' ', '. ', ', '))}{prose(3)}", kind, label if label else 0))
    return out


_FITTED: dict[int, Trees] = {}


def fitted(spark: SparkSession, rows: int = TRAINING_ROWS) -> Trees:
    """The trees, fitted once for each process; features come from the expressions that score documents."""
    if rows not in _FITTED:
        data = json.dumps([{"text": t, "kind": k, "label": y} for t, k, y in training_texts(rows)])
        table = spark.range(1).select(F.explode(F.from_json(F.lit(data), "array<struct<text:string,kind:string,label:int>>")).alias("r")).select("r.*")
        table = table.withColumn("c", F.explode(candidate_spans(F.col("text")))).where("c.kind = kind")
        feats = span_features(F.col("c"), text_pieces(F.col("text")))
        got = table.select("label", *[v.alias(k) for k, v in feats.items()]).collect()  # bounded by the training set
        names = list(feats)
        x = np.array([[float(r[k] if k != "label" else 0) for k in names] for r in got])
        y = np.array([float(r["label"]) for r in got])
        part = np.arange(len(y)) % 3 == 2
        _FITTED[rows] = calibrate(boost(x[~part], y[~part], names), x[part], y[part])
    return _FITTED[rows]


def find_spans(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", trees: Trees | None = None) -> DataFrame:
    """Adds ``base_spans`` and ``all_spans`` (array<struct<kind,start,end,s>>) to (doc_id, text)."""
    trees = trees or fitted(docs.sparkSession)
    rows = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    found = with_spans(rows, F.col("text"), trees)
    return found.select("doc_id", "text", F.col(_own("base")).alias("base_spans"), F.col(_own("every")).alias("all_spans"))


def _own(name: str) -> str:
    return f"__pii_{name}"


def _rank(kind: Column) -> Column:
    return F.coalesce(*[F.when(kind == n, F.lit(i)) for i, n in enumerate(KINDS)])


def _reach(spans: Column) -> Column:
    """The furthest end so far, for spans in order of their start."""
    return running(F.transform(spans, lambda c: c["end"]), F.lit(0), lambda a, b: F.greatest(a, b))


def _meets(a: Column, b: Column) -> Column:
    return (a["start"] < b["end"]) & (b["start"] < a["end"])


def _beats(a: Column, b: Column) -> Column:
    return (a["p"] > b["p"]) | ((a["p"] == b["p"]) & ((a["start"] < b["start"]) | ((a["start"] == b["start"]) & (a["rank"] < b["rank"]))))


def with_spans(rows: DataFrame, text: Column, trees: Trees) -> DataFrame:
    """``rows`` with the strict spans and, with them, all that the trees select; each by kind as listed, then start.

    What overlaps what is found by halving in spans sorted by start, so the work
    grows with the spans and not with their square.  Each step is a column, and
    reads earlier ones through ``let``: merged with them, it still computes them once.
    """
    cut = lambda k: F.coalesce(*[F.when(k == n, F.lit(float(trees.cuts[n]))) for n in KINDS])
    plain = lambda c: F.struct(c["kind"].alias("kind"), c["start"].alias("start"), c["end"].alias("end"), c["s"].alias("s"))
    held = lambda name, body: let(F.col(_own(name)), body)

    def scored(c, pieces):
        feats = span_features(c, pieces)
        p = let(F.struct(*[v.alias(n) for n, v in feats.items()]), lambda f: trees.column({n: f[n] for n in feats}))
        return F.struct(c["start"].alias("start"), _rank(c["kind"]).alias("rank"), c["end"].alias("end"), c["kind"].alias("kind"), c["s"].alias("s"), p.alias("p"))

    # strict spans first: what they meet needs no score
    apart = lambda c, starts, reach: F.coalesce(F.get(reach, first_at_least(starts, c["end"]) - 1), F.lit(0)) <= c["start"]
    in_order = lambda b: F.array_sort(F.transform(b, lambda x: F.struct(x["start"].alias("start"), x["end"].alias("end"))))
    # of candidates that overlap, the one of the highest score stays, then the earliest
    nearby = lambda c, good, starts, lo: F.slice(good, lo + 1, F.greatest(first_at_least(starts, c["end"]) - lo, F.lit(0)))
    wins = lambda c, good, starts, reach: ~let(first_at_least(reach, c["start"] + 1), lambda lo: F.exists(nearby(c, good, starts, lo), lambda o: _meets(c, o) & _beats(o, c)))
    ordered = lambda e: F.transform(F.array_sort(F.transform(e, lambda c: F.struct(_rank(c["kind"]).alias("o"), c["start"].alias("start"), c["end"].alias("end"), c["kind"].alias("kind"), c["s"].alias("s")))), plain)
    starts_of = lambda name: held(name, lambda o: F.transform(o, lambda c: c["start"]))
    steps = {
        "base": base_spans(text),
        "candidates": candidate_spans(text),
        "strict": held("base", in_order),
        "strict_starts": starts_of("strict"),
        "strict_reach": held("strict", _reach),
        "free": held("strict_starts", lambda s: held("strict_reach", lambda r: held("candidates", lambda cs: F.filter(cs, lambda c: apart(c, s, r))))),
        "pieces": F.when(F.size(_own("free")) > 0, text_pieces(text)).otherwise(F.array().cast("array<string>")),
        "scored": held("pieces", lambda p: held("free", lambda cs: F.transform(cs, lambda c: scored(c, p)))),
        "good": held("scored", lambda cs: F.array_sort(F.filter(cs, lambda c: c["p"] >= cut(c["kind"])))),
        "good_starts": starts_of("good"),
        "good_reach": held("good", _reach),
        "won": held("good_starts", lambda s: held("good_reach", lambda r: held("good", lambda g: F.filter(g, lambda c: wins(c, g, s, r))))),
        "every": held("won", lambda w: held("base", lambda b: ordered(F.concat(b, F.transform(w, plain))))),
    }
    for name, value in steps.items():
        rows = rows.withColumn(_own(name), value)
    return rows.drop(*[_own(name) for name in steps if name not in ("base", "every")])


def span_text(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda c: F.concat_ws(":", c["kind"], c["start"].cast("string"), c["end"].cast("string"))), ",")


def redact(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", trees: Trees | None = None) -> DataFrame:
    """``docs`` with every selected span of its text replaced by its kind in brackets; spans that touch the same characters become one."""
    trees = trees or fitted(docs.sparkSession)
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    held = lambda name, body: let(F.col(_own(name)), body)
    by_start = lambda e: F.array_sort(F.transform(e, lambda c: F.struct(c["start"].alias("start"), (-c["end"]).alias("back"), c["end"].alias("end"), c["kind"].alias("kind"))))
    done = lambda reach, i: F.coalesce(F.get(reach, i - 1), F.lit(0))
    mark = lambda c: F.concat(F.lit("["), F.upper(c["kind"]), F.lit("]"))
    part = lambda c, i, reach, p: F.when(c["start"] < done(reach, i), "").otherwise(F.concat(cut_out(p, done(reach, i), c["start"]), mark(c)))
    joined = lambda o, reach, p: F.concat(F.array_join(F.transform(o, lambda c, i: part(c, i, reach, p)), ""), cut_out(p, done(reach, F.size(o)), F.length(text)))
    rows = with_spans(docs, text, trees)
    rows = rows.withColumn(_own("order"), held("every", by_start)).withColumn(_own("ends"), held("order", _reach))
    clean = held("order", lambda o: F.when(F.size(o) > 0, held("ends", lambda reach: let(text_pieces(text), lambda p: joined(o, reach, p)))))
    return rows.withColumn(text_col, F.coalesce(clean, F.col(text_col))).select(*docs.columns)


def op5_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contract query: personal data in all ``documents``; the counts are of the strict spans."""
    found = find_spans(spark.read.parquet(f"{sf_dir}/documents.parquet"))

    def count(k):
        return F.size(F.filter("base_spans", lambda c: c["kind"] == k)).cast("long").alias(f"n_{k}")

    return found.select("doc_id", *[count(k) for k in KINDS], F.sha2(span_text(F.col("base_spans")).cast("binary"), 256).alias("base_sha256"), span_text(F.col("all_spans")).alias("spans"))
