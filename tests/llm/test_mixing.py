import random
import re
from collections import Counter

import pytest

from nestagg.llm import mixing, registry
from tests.oracle import same

WORDS = re.compile(r"[^\x20\x09-\x0D]+")


def sizes(rows):
    out = Counter()
    for _, text, source in rows:
        out[source] += len(WORDS.findall(text or ""))
    return out


def plain_targets(have, weights=(5, 2, 1), share=1.5, most=2):
    """Share by weight; stop at the limit and share the excess again, until none is above."""
    names = sorted((s for s in have if s is not None), key=lambda s: [ord(c) for c in s]) + [s for s in have if s is None]
    weight = {s: weights[i % len(weights)] for i, s in enumerate(names)}
    total, fixed = share * sum(have.values()), {}
    while True:
        left = [s for s in names if s not in fixed]
        room = total - sum(fixed.values())
        want = {s: room * weight[s] / sum(weight[x] for x in left) for s in left}
        above = [s for s in left if want[s] > most * have[s]]
        if not above:
            return {**want, **fixed}
        fixed |= {s: most * have[s] for s in above}


def test_query_equals_sql(spark):
    sf = "/root/testdata/sf0.001"
    assert same(registry.queries()["op1_mix"](spark, sf), registry.oracle_sql()["op1_mix"], sf) == 200


@pytest.mark.parametrize("sources", [["a"], ["a", "b"], ["b", None, "a", "é", "z"], [None], ["x", "", "Z", "a", "b", "c", "d"]])
def test_targets_and_budgets(spark, sources):
    rows = [(i, " ".join(["w"] * (i * 7 % 40)), sources[min(i % 3 * i, len(sources) - 1) if i % 2 else i % len(sources)]) for i in range(300)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(5)
    got = mixing.mix_sources(df).collect()
    have = sizes(rows)
    want = plain_targets(have)
    took = Counter()
    for r in got:
        assert r.target == pytest.approx(want[r.source]) and r.source_size == have[r.source] and 0 <= r.taken <= 2 * r.size
        took[r.source] += r.taken
    assert len(got) == len(rows)
    assert all(took[s] == int(want[s] + 1e-9) for s in want)
    again = mixing.mix_sources(df.repartition(3)).collect()
    assert sorted(map(str, again)) == sorted(map(str, got))
    text_words = Counter()
    mixed = mixing.mixed_rows(df)
    assert mixed.columns == df.columns
    for r in mixed.collect():
        text_words[r.source] += len(WORDS.findall(r.text or ""))
    assert text_words == took + Counter()


def test_nulls_empty_repeats_and_clashing_names(spark):
    rows = [(1, None, "a", 1, "k"), (1, None, "a", 1, "k"), (None, "x y z", "a", 2, "k"), (2, "", None, 3, None), (3, "\u00a0one\u2003word \x0b two", None, 4, "k"), (4, "w " * 90000, "b", 5, "k")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, size int, key string")
    got = mixing.mix_sources(df).collect()
    assert len(got) == 6 and {r.doc_id: r["size"] for r in got} == {1: 0, None: 3, 2: 0, 3: 2, 4: 90000}
    assert mixing.mixed_rows(df).columns == df.columns and mixing.mixed_rows(df).count() > 0
    assert mixing.mix_sources(df.limit(0)).count() == 0 and mixing.mixed_rows(df.limit(0)).count() == 0
    nothing = mixing.mix_sources(df.where("size in (1, 3)")).collect()
    assert [r.taken for r in nothing] == [0, 0, 0]


def test_rows_that_repeat_an_id_share_its_budget(spark):
    rnd = random.Random(5)
    docs = [(i % 40, " ".join("w" for _ in range(rnd.randrange(0, 9))), "abc"[i % 3]) for i in range(240)] + [(None, "x y z", "a")] * 50 + [(7, "p q", None)] * 30 + [(7, "r s", None)] * 3
    df = spark.createDataFrame(docs, "doc_id long, text string, source string")
    size = lambda t: len(t.split())
    want, got = Counter(), Counter()
    for r in mixing.mix_sources(df).collect():
        want[(r.doc_id, r.source, r.size)] += r.taken
    rows = mixing.mixed_rows(df).collect()
    for r in rows:
        got[r.source] += size(r.text)
    total = Counter()
    for (_, source, _), n in want.items():
        total[source] += n
    assert got == total
    have = Counter((i, s, size(t)) for i, t, s in docs)
    most = Counter((r.doc_id, r.source, r.text) for r in rows)
    assert all(n <= 2 * Counter(docs)[(i, t, s)] + 2 * have[(i, s, size(t))] for (i, s, t), n in most.items())


def test_an_id_that_most_rows_share_is_dealt_in_runs(spark, monkeypatch):
    monkeypatch.setattr(mixing, "RUN_ROWS", 7)
    docs = [(None, "x y z", "a")] * 100 + [(4, "p", "a")] * 14 + [(4, "p q", "a")] * 15 + [(i, "w " * (i % 6), "ab"[i % 2]) for i in range(60)]
    df = spark.createDataFrame(docs, "doc_id long, text string, source string").repartition(4)
    got = mixing.mix_sources(df).collect()
    assert Counter((r.doc_id, r.source, r["size"]) for r in got) == Counter((i, s, len((t or "").split())) for i, t, s in docs)
    want = plain_targets(sizes(docs))
    for source in "ab":
        assert sum(r.taken for r in got if r.source == source) == int(want[source] + 1e-9)
    assert all(0 <= r.taken <= 2 * r["size"] for r in got)
    one = Counter(r.cut for r in got if r.doc_id is None)
    assert len([c for c in one if c not in (0, 3)]) <= 1  # at most one row of a group is taken in part
