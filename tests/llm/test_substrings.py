import hashlib
import random
import re

import pytest

from nestagg.llm import substrings as S


def brute(docs, width=50):
    words = {k: re.findall(r"[^\x20\x09-\x0D]+", t or "") for k, (i, t) in enumerate(docs)}
    first = {}
    for k, (i, _) in enumerate(docs):
        for p in range(len(words[k]) - width + 1):
            key = tuple(words[k][p : p + width])
            first[key] = min(first.get(key, i), i)
    out = []
    for k, (i, _) in enumerate(docs):
        w = words[k]
        gone = set()
        for p in range(len(w) - width + 1):
            if first[tuple(w[p : p + width])] < i:
                gone |= set(range(p, p + width))
        kept = [x for j, x in enumerate(w) if j not in gone]
        out.append((i, len(w), len(gone), hashlib.sha256(" ".join(kept).encode()).hexdigest()))
    return sorted(out)


def test_cover_is_perfect():
    assert {(a - b) % S.PERIOD for a in S.COVER for b in S.COVER} == set(range(S.PERIOD))


def test_against_brute_force(spark):
    rnd = random.Random(11)
    word = lambda: f"w{rnd.randrange(40)}"
    passages = [[word() for _ in range(n)] for n in (49, 50, 51, 80, 200)]
    docs = []
    for i in range(120):
        w = []
        for _ in range(rnd.randrange(0, 4)):
            w += [word() for _ in range(rnd.randrange(0, 70))]
            if rnd.random() < 0.6:
                p = rnd.choice(passages)
                a = rnd.randrange(0, 6)
                w += p[a:] if rnd.random() < 0.5 else p
        docs.append((i * 3, rnd.choice([" ", "\n", "  "]).join(w)))
    docs += [(1000, docs[5][1]), (1001, docs[5][1]), (1002, docs[6][1] + " x"), (1003, ""), (1004, None), (1005, "a " * 49), (1006, "a " * 49), (1007, "a " * 400), (1008, "a " * 90)]
    df = spark.createDataFrame([(i, t, i) for i, t in docs], "doc_id long, text string, id long").repartition(5)
    got = sorted((r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in S.repeated_passages(df).collect())
    assert got == brute(docs)
    assert sum(r[2] for r in got) > 1000


def test_edges(spark):
    df = spark.createDataFrame([(1, "a b"), (1, "a b"), (None, "x " * 60), (4, "x " * 60)], "doc_id long, text string")
    got = sorted(((r.doc_id, r.n_words, r.n_removed) for r in S.repeated_passages(df).collect()), key=str)
    assert got == sorted([(1, 2, 0), (1, 2, 0), (None, 60, 0), (4, 60, 60)], key=str)
    assert S.repeated_passages(df.limit(0)).count() == 0
    with pytest.raises(ValueError):
        S.repeated_passages(df, width=10)
