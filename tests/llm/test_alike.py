import random
from itertools import combinations

import corpus_pipeline as C
import pytest
from nestagg.llm import alike


def slow_set(text):
    w = "".join(c.lower() if c.isascii() else c for c in text or "").split()
    return {" ".join(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def slow_groups(texts, at=0.8):
    sets, up = [slow_set(t) for t in texts], list(range(len(texts)))
    for i, j in combinations(range(len(sets)), 2):
        u = len(sets[i] | sets[j])
        if up[i] != up[j] and (not u or len(sets[i] & sets[j]) >= at * u - 1e-9):
            a, b = sorted((up[i], up[j]))
            up = [a if x == b else x for x in up]
    return up


def variants(seed, n):
    rnd = random.Random(seed)
    texts = [None, "", "one two", "One  two", "a b c d e"]
    for _ in range(n):
        words = [f"w{rnd.randrange(3000)}" for _ in range(rnd.randrange(60, 200))]
        texts.append(" ".join(words))
        for _ in range(3):
            v = list(words)
            for i in rnd.sample(range(len(v)), rnd.randrange(1, 6)):
                v[i] = f"x{rnd.randrange(3000)}"
            texts.append(" ".join(v))
    return texts


@pytest.mark.parametrize("block", [300, 1 << 18])
def test_groups_against_all_pairs(spark, block):
    texts = variants(3, 30)
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(5)
    want = slow_groups(texts)
    assert 5 < len(set(want)) < len(texts) - 20
    kept = alike.keep_one_each(df, block=block).collect()
    assert sorted(r.doc_id for r in kept) == sorted(set(want))


def test_stage_links_pairs_at_eight_tenths(spark):
    d = "/root/testdata/sf0.001"
    docs = C.quality_filter(spark, spark.read.parquet(f"{d}/documents.parquet"), d)
    rows = sorted((r.doc_id, r.text) for r in docs.collect())
    want = {rows[g][0] for g in slow_groups([t for _, t in rows])}
    kept = [r.doc_id for r in C.near_duplicates(spark, docs, d).collect()]
    assert sorted(kept) == sorted(want) and 177 not in kept  # 0.83 to document 1, more than four bits apart


def test_rows_that_repeat_ids(spark):
    a, b, c = variants(5, 3)[5::4]
    rows = [(5, a), (5, b), (3, a + " more"), (7, c), (7, c), (None, c + " end"), (None, "only this text here without id")]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    kept = sorted(((r.doc_id, r.text) for r in alike.keep_one_each(df).collect()), key=str)
    assert kept == sorted([(3, a + " more"), (5, b), (7, c), rows[-1]], key=str)
    assert alike.keep_one_each(df.limit(0)).count() == 0
