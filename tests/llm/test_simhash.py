import random
import re
from itertools import combinations

import numpy as np
import pytest
import xxhash

from nestagg.llm import simhash
from nestagg.llm.components import connected_components
from nestagg.llm.scratch import Scratch


def slow_print(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m.group().lower(), text or ""))
    if not words:
        return 0
    sh = [" ".join(words[i : i + 4]) for i in range(max(1, len(words) - 3))]
    hs = [xxhash.xxh64_intdigest(s.encode(), seed=42) for s in sh]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def slow_components(prints, bits=4):
    """prints: list of (id, fp)."""
    up = {i: i for i, _ in prints}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for (i, a), (j, b) in combinations(prints, 2):
        if (a ^ b).bit_count() <= bits:
            a_, b_ = root(i), root(j)
            up[max(a_, b_)] = min(a_, b_)
    return {i: root(i) for i, _ in prints}


def test_triples_cover_every_four_positions():
    t = [set(x) for x in simhash.position_triples()]
    assert len(t) == 20
    assert all(any(x <= set(four) for x in t) for four in combinations(range(8), 4))


def test_fingerprint():
    for text in [None, "", "  ", "A", "a b c", "a b c d", "A B c D e f g H é Ünï x", "w " * 70000, "\x0bx\x0cy\r\nz t u", "the the the the the the"]:
        assert simhash.fingerprint(text) == slow_print(text)


@pytest.mark.parametrize("posting_rows", [3, 1 << 14])
def test_components_against_all_pairs(spark, posting_rows):
    rnd = np.random.default_rng(2)
    centres = rnd.integers(0, 2**64, 12, dtype=np.uint64)
    prints = []
    for i in range(400):
        x = int(centres[i % 12])
        for b in rnd.choice(64, int(rnd.integers(0, 7)), replace=False):
            x ^= 1 << int(b)
        prints.append((1000 - i, x))
    df = spark.createDataFrame([(int(np.array([x], np.uint64).view(np.int64)[0]), i) for i, x in prints], "fp long, node long").groupBy("fp").min("node").toDF("fp", "node")
    sc = Scratch(spark)
    comps = {r.node: r.component for r in connected_components(simhash.near_links(df, sc, posting_rows=posting_rows), sc).collect()}
    want = slow_components(prints)
    for i, x in prints:
        node = min(j for j, y in prints if y == x)
        assert comps.get(node, node) == want[i]


def test_query_rows_and_edges(spark):
    rnd = random.Random(4)
    base = " ".join(f"w{rnd.randrange(50)}" for _ in range(200))
    rows = [(5, base, 1), (3, base, 2), (9, base + " tail", 3), (2, None, 4), (8, "", 5), (8, "", 5), (1, "other text entirely different from that", 6), (None, "zz yy", 7)]
    df = spark.createDataFrame(rows, "doc_id long, text string, fp int")
    got = sorted(((r.doc_id, r.component_id) for r in simhash.near_duplicate_components(df).collect()), key=str)
    want = slow_components([(i if i is not None else -1, slow_print(t)) for i, t, _ in rows])
    for i, c in got:
        if i is not None:
            assert c == want[i]
    kept = {r.doc_id for r in simhash.keep_one_each(df).collect()}
    assert {1, 2}.issubset(kept) and 5 not in kept and 8 not in kept
    assert simhash.near_duplicate_components(df.limit(0)).count() == 0


def test_one_row_of_each_group_stays(spark):
    rnd = random.Random(6)
    long = [" ".join(f"w{rnd.randrange(900)}" for _ in range(300)) for _ in range(5)]
    rows = [(7, long[0], "a"), (7, long[0], "a"), (9, long[0], "b"), (None, long[0], "c")]  # a repeated row, a copy, a copy without an id
    rows += [(None, long[1], "d"), (None, long[1], "d"), (None, long[2], "e"), (4, None, "f"), (5, "", "g"), (6, long[3], None)]
    rows += [(8, long[3], "h"), (3, long[4], "i"), (3, long[4] + " and some more", "i")]
    df = spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, lang string, fp int").repartition(4)
    kept = simhash.keep_one_each(df)
    assert kept.columns == df.columns
    rows = kept.collect()
    assert sorted((r.doc_id for r in rows if r.doc_id is not None and r.doc_id != 3)) == [4, 6, 7]
    assert sorted(r.text for r in rows if r.doc_id is None) == sorted([long[1], long[2]])
    assert {r.doc_id for r in rows} == {3, 4, 6, 7, None}


def test_null_ids_do_not_name_a_component_with_others(spark):
    words = [f"w{i}" for i in range(400)]
    base = " ".join(words)
    apart = {n: (simhash.fingerprint(base) ^ simhash.fingerprint(" ".join(words[:n]))).bit_count() for n in range(330, 400)}
    near = " ".join(words[: next(n for n, bits in apart.items() if 0 < bits <= simhash.BITS_APART)])
    df = spark.createDataFrame([(None, base), (12, near), (15, base + "\n")], "doc_id long, text string")
    assert {r.component_id for r in simhash.near_duplicate_components(df).collect()} == {12}
    df = spark.createDataFrame([(None, base), (12, near)], "doc_id long, text string")
    assert {r.component_id for r in simhash.near_duplicate_components(df).collect()} == {12}
    assert [r.doc_id for r in simhash.keep_one_each(df).collect()] == [12]


def test_texts_that_share_an_id_are_not_linked_by_it(spark):
    rnd = random.Random(8)
    a, b = (" ".join(f"w{rnd.randrange(900)}" for _ in range(300)) for _ in range(2))
    df = spark.createDataFrame([(5, a), (5, b), (3, a + "\n"), (9, b)], "doc_id long, text string").repartition(3)
    assert sorted((r.doc_id, r.component_id) for r in simhash.near_duplicate_components(df).collect()) == [(3, 3), (5, 3), (5, 5), (9, 5)]
    assert sorted((r.doc_id, r.text) for r in simhash.keep_one_each(df).collect()) == [(3, a + "\n"), (5, b)]


def test_tally_and_links_of_a_posting_against_all_pairs():
    rng = np.random.default_rng(4)
    for n, same in ((2, 3), (100, 3), (700, 3), (700, 5), (900, 8), (1500, 2)):
        by = rng.integers(0, 256, (n, 8)).astype(np.uint8)
        by[:, :same] = by[0, :same]
        near = rng.integers(0, n, n // 2)  # some differ by a few bits from another
        by[: n // 2] = by[near]
        for _ in range(3):
            by[np.arange(n), rng.integers(0, 8, n)] ^= (1 << rng.integers(0, 8, n)).astype(np.uint8)
        fp = np.unique(by.view(np.uint64).ravel())
        m = len(fp)
        x = fp[:, None] ^ fp[None, :]
        tally = (x[..., None].view(np.uint8).reshape(m, m, 8) == 0).sum(axis=2)
        assert (simhash.shared_bytes(x) == tally).all()
        for side in (None, rng.integers(0, 2, m)):
            want = {(i, j) for i, j in zip(*np.nonzero(np.triu(tally >= simhash.MIN_MATCHES, 1)), strict=True) if side is None or side[i] != side[j]}
            got = {(min(i, j), max(i, j)) for a, b in simhash._counted_pairs(fp, side) for i, j in zip(a.tolist(), b.tolist(), strict=True)}
            assert got == want
            a, b = simhash._linked_stars(fp, np.arange(m), side)
            up = list(range(m))

            def find(i):
                while up[i] != i:
                    i = up[i]
                return i

            for i, j in zip(*np.nonzero(np.triu(np.bitwise_count(x) <= simhash.BITS_APART, 1)), strict=True):
                if side is None or side[i] != side[j]:
                    ri, rj = find(i), find(j)
                    up[max(ri, rj)] = min(ri, rj)
            star = np.arange(m)
            star[a] = b
            assert star.tolist() == [find(i) for i in range(m)]
