import hashlib
import random
import re

import pytest

from nestagg.llm import pii as P

PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def luhn(s):
    t = 0
    for i, c in enumerate(reversed(s)):
        d = int(c) * (1 + i % 2)
        t += d - 9 if d > 9 else d
    return t % 10 == 0


def brute(text):
    out = []
    for k, p in PATTERNS.items():
        for m in re.finditer(p, text or ""):
            ds = re.sub("[^0-9]", "", m.group())
            ok = {"email": True, "ip": all(int(x) <= 255 for x in m.group().split(".")) if k == "ip" else 0, "card": 13 <= len(ds) <= 19 and luhn(ds), "phone": 9 <= len(ds) <= 15}[k]
            if ok:
                out.append((k, m.start(), m.end()))
    return out


def joined(spans):
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


TEXTS = [
    None, "", "a@b.c_d@e.f g@h", "x.y+z%w@mail0.example.com, q@@b.c a@b. c@d.e.f", "1.2.3.4.5.6.7.8 256.1.1.1 0255.1.2.3 1.2.3", "+1 (535) 555-5412 and +49 30 1234 5678 9999 9999", "4111 1111 1111 1111 4111-1111-1111-1112 4111111111111111",
    "é" * 50 + " me@you.org 😀😀 10.0.0.1 " + "ñ" * 10, "1" * 5000, "1 " * 3000, "a" * 30000 + "@", "a" * 3000 + "@b.cd", "+" * 50 + "12345678901", "+1 +2 +34567890123+4567890123", "4 1 1 1 1 1 1 1 1 1 1 1 1 1 1 1",
]


def test_strict_spans_match_brute_force(spark):
    rnd = random.Random(9)
    texts = TEXTS + ["".join(rnd.choice("a1@.+- (9b\n%") for _ in range(rnd.randrange(200))) for _ in range(400)]
    df = spark.createDataFrame([(i, t, 0) for i, t in enumerate(texts)], "doc_id long, text string, spans int")
    got = {r.doc_id: joined((s.kind, s.start, s.end) for s in r.base_spans) for r in P.find_spans(df).collect()}
    assert got == {i: joined(brute(t)) for i, t in enumerate(texts)}


#: Long texts and how many strict spans they hold.
HOSTILE = {
    "labels": ("a@b" + ".c" * 500_000, 1),
    "local part": ("a" * 1_000_000 + "@b.cd", 1),
    "at signs": ("a@" * 300_000, 0),
    "dots": ("1." * 400_000, 100_000),
    "digits": ("7" * 1_000_000, 0),
    "plus signs": ("+1" * 400_000 + "(" * 200_000, 0),
    "groups": ("+1 2" + " 3" * 300_000, 0),
    "spelled": ("me at home dot " * 30_000, 0),
    "colons": ("a:b" * 300_000, 0),
    "wide": ("😀" * 250_000 + " me@you.org +1 535 555 5412", 2),
}


@pytest.mark.parametrize("name", HOSTILE)
def test_long_hostile_texts(spark, name):
    text, n = HOSTILE[name]
    row = P.find_spans(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    assert len(row.base_spans) == n
    assert all(text[s.start : s.end] == s.s for s in row.all_spans)


def test_time_is_linear_in_the_spans(spark):
    import time

    def took(n):
        text = " ".join(f"or call ({i % 900 + 100}) {i % 900 + 100}-{i % 9000 + 1000}, +49 30 {i % 9000 + 1000} 5678" for i in range(n // 2))
        df = spark.createDataFrame([(1, text)], "doc_id long, text string")
        began = time.time()
        row = P.find_spans(df).first()
        assert len(row.all_spans) == n // 2 * 2 and len(row.base_spans) == n // 2
        out = P.redact(df).first().text
        assert out.count("[PHONE]") == len(row.all_spans) and "535" not in out.replace("[PHONE]", "")[:50]
        return time.time() - began

    took(100)
    few, many = took(1000), took(10000)
    assert many < 15 * max(few, 0.5)


def test_digests_on_the_tables(spark):
    d = "/root/testdata/sf0.01"
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{d}/documents.parquet").collect()}
    for r in P.op5_pii(spark, d).collect():
        want = brute(texts[r.doc_id])
        assert r.base_sha256 == hashlib.sha256(joined(want).encode()).hexdigest()
        assert (r.n_email, r.n_ip, r.n_card, r.n_phone) == tuple(sum(k == x for k, _, _ in want) for x in P.KINDS)
        assert set(joined(want).split(",")) - {""} <= set(r.spans.split(","))


def test_trees_select_and_leave_alone(spark):
    found = ["reach me at (535) 555-5412 today", "card 4111 1111 1111 1112 thanks", "write to john [at] mail [dot] com please", "host 2001:db8:85a3:8d3:1319:8a2e:370:7348 is up", "the number 0445617099674829 onor"]
    clean = ["in 1999-2004 it rose by 3.14 percent", "on 2024-05-17 at noon", "version 2.0. of it", "it took 12:30:45 hours", "we look at things. and more", "10 000 000 people", "nothing here at all", "chapter 12, page 345"]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(found + clean)], "doc_id long, text string")
    got = {r.doc_id: r.all_spans for r in P.find_spans(df).collect()}
    assert [len(got[i]) for i in range(len(found))] == [1] * len(found)
    assert not [got[i] for i in range(len(found), len(found + clean)) if got[i]]
    out = {r.doc_id: r.text for r in P.redact(df).collect()}
    assert out[0] == "reach me at [PHONE] today" and out[len(found)] == clean[0]


def test_expression_equals_the_trees(spark):
    trees = P.fitted(spark)
    rows = spark.createDataFrame([(t,) for t, _, _ in P.training_texts(200, seed=5)], "text string")
    from pyspark.sql import functions as F

    c = rows.withColumn("c", F.explode(P.candidate_spans(F.col("text"))))
    feats = P.span_features(F.col("c"), P.text_pieces(F.col("text")))
    import numpy as np

    got = c.select(trees.column(feats).alias("p"), *[v.alias(k) for k, v in feats.items()]).collect()
    x = np.array([[float(r[n]) for n in trees.names] for r in got])
    assert np.abs(trees.probability(x) - np.array([r.p for r in got])).max() < 1e-9


def test_plan_has_no_python(spark):
    plan = P.op5_pii(spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", plan)
    assert P.find_spans(spark.createDataFrame([], "doc_id long, text string")).count() == 0


@pytest.mark.parametrize("n,ok", [("4111111111111111", True), ("4111111111111112", False), ("0" * 13, True)])
def test_luhn(spark, n, ok):
    from pyspark.sql import functions as F

    assert spark.range(1).select(P.luhn(F.lit(n)).alias("x")).first().x == ok
