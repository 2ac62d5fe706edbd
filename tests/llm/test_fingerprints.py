import hashlib
import random
import re
import unicodedata

import pytest
import xxhash
from pyspark.sql import functions as F

from nestagg.llm import fingerprints as P

SPACE = "[\\s\x0b\x85\xa0       　 ]+"


def form(t):
    t = unicodedata.normalize("NFKC", t or "")
    t = unicodedata.normalize("NFKC", t.lower())
    return re.sub(SPACE, " ", t).strip(" ")


def brute(docs):
    key = lambda d: hashlib.sha256(f"{'' if d[0] is None else d[0]}|{d[1] or ''}".encode()).digest()
    rank = lambda d: (d[0] is not None, d[0] or 0, key(d))
    order = sorted({key(d): d for d in docs}.values(), key=rank)
    place = {key(d): k for k, d in enumerate(order)}
    out = []
    for d in docs:
        i, t = d[0], d[1] or ""
        nxt = order[(place[key(d)] + 1) % len(order)][1] or ""
        q = len(t) // 4
        e = t[: len(t) - q] + nxt[:q]
        out.append((str(i), len(t), hashlib.sha256(e.encode()).hexdigest(), float(form(t) == form(e)), float(form(t) == form(nxt))))
    return sorted(out)


@pytest.mark.parametrize("gap", [1, 37, 1000003])
def test_edits_and_order(spark, gap):
    rnd = random.Random(gap)
    docs = [(i * gap + rnd.randrange(gap), "".join(rnd.choice("aB é\nß") for _ in range(rnd.randrange(40)))) for i in range(150)]
    docs += [(docs[4][0], "twice"), (None, None), (10**12, ""), (10**12 + 1, " "), (10**12 + 2, "x" * 50000)]
    df = spark.createDataFrame([(i, t, 0) for i, t in docs], "doc_id long, text string, n_chars int").repartition(5)
    got = sorted((str(r.doc_id), r.n_chars, r.edited_sha256, r.near_edited, r.near_next) for r in P.edited_texts(df).collect())
    assert got == brute(docs)


def test_many_rows_of_one_and_of_no_id(spark):
    docs = [(None, f"text {i % 40} {'z' * (i % 7)}") for i in range(200)] + [(5, "same text here")] * 60 + [(5, f"other {i}") for i in range(30)] + [(6, None), (6, "")]
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(3)
    got = sorted((str(r.doc_id), r.n_chars, r.edited_sha256, r.near_edited, r.near_next) for r in P.edited_texts(df).collect())
    assert got == brute(docs)


def test_equal_hashes_of_own_and_edited_forms_are_told_apart(spark, monkeypatch):
    monkeypatch.setattr(P, "wide_hash", lambda c: F.substring(F.md5(c.cast("binary")), 1, 1))
    rnd = random.Random(8)
    docs = [(i, "".join(rnd.choice("ab ") for _ in range(rnd.randrange(9)))) for i in range(120)]
    rows = {r.doc_id: r for r in P.edited_texts(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    prints = {}
    for k, (i, t) in enumerate(docs):
        e = t[: len(t) - len(t) // 4] + docs[(k + 1) % len(docs)][1][: len(t) // 4]
        prints.setdefault(rows[i].fingerprint, set()).add(form(t))
        prints.setdefault(rows[i].edited_fingerprint, set()).add(form(e))
    forms = {f for x in prints.values() for f in x}
    assert all(len(x) == 1 for x in prints.values()) and len(forms) == len(prints) > 16


@pytest.mark.parametrize("limit", [0, P.BROADCAST_BYTES])
def test_keys_broadcast_or_not(spark, monkeypatch, limit):
    monkeypatch.setattr(P, "BROADCAST_BYTES", limit)
    docs = [(i, "copy of one" if i % 3 else f"own {i}") for i in range(60)]
    got = sorted((str(r.doc_id), r.n_chars, r.edited_sha256, r.near_edited, r.near_next) for r in P.edited_texts(spark.createDataFrame(docs, "doc_id long, text string")).collect())
    assert got == brute(docs)


def test_canonical_forms(spark):
    texts = ["", "  A\tb\n\nC ", "éa", "éa", "ÉA", "ﬁn", "fin", "Ａ１", "a1", "Straße", "STRASSE", "x y", "x y", "Ⅷ", "viii", "가", "가"]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    got = {r.doc_id: r.f for r in df.select("doc_id", P.canonical(F.col("text")).alias("f")).collect()}
    assert got == {i: form(t) for i, t in enumerate(texts)}
    prints = {r.doc_id: r.fingerprint for r in P.fingerprint_texts(df).collect()}
    for i, a in enumerate(texts):
        for j, b in enumerate(texts):
            assert (prints[i] == prints[j]) == (form(a) == form(b))


def test_colliding_forms_stay_apart(spark):
    df = spark.createDataFrame([("h", "one"), ("h", "two"), ("h", "two"), ("k", "one"), ("k", "one")], "hash string, form string")
    got = P.collisions(df).collect()
    assert len(got) == 1 and got[0].hash == "h" and got[0].ordinal == 1


def test_hash_is_xxhash(spark):
    x = spark.range(1).select(P.wide_hash(F.lit("abc")).alias("h")).first().h
    seed = xxhash.xxh64_intdigest(b"left", 42)
    assert x[:16] == f"{xxhash.xxh64_intdigest(b'abc', seed):016x}"


def test_plan_has_no_python_and_empty_table(spark):
    plan = P.op6_fingerprints(spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", plan)
    assert P.edited_texts(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    one = P.edited_texts(spark.createDataFrame([(1, "abcdefgh")], "doc_id long, text string")).first()
    assert one.near_next == 1.0 and one.edited_sha256 == hashlib.sha256(b"abcdefab").hexdigest()
