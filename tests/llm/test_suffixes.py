import hashlib
import random
import re
from collections import Counter

import numpy as np
import pytest

from nestagg.llm import suffixes as S


def brute(docs, run=400):
    raw = [(i, (t or "").encode()) for i, t in docs]
    seen = Counter(b[p : p + run] for _, b in raw for p in range(len(b) - run + 1))
    out = []
    for i, b in raw:
        gone = np.zeros(len(b), bool)
        for p in range(len(b) - run + 1):
            if seen[b[p : p + run]] > 1:
                gone[p : p + run] = True
        edge = np.diff(np.concatenate([[0], gone.astype(int), [0]]))
        kept = bytes(np.frombuffer(b, np.uint8)[~gone])
        out.append((str(i), len(b), int(gone.sum()), int((edge == 1).sum()), hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def test_window_least():
    v = np.random.default_rng(1).integers(0, 9, 100).astype(np.uint64)
    for w in (1, 3, 7, 100):
        assert S.window_least(v, w).tolist() == [v[i : i + w].min() for i in range(100 - w + 1)]


def test_merged_transforms_sort_all_suffixes():
    rnd = random.Random(3)
    for _ in range(20):
        strings = [[rnd.randrange(1, 4) for _ in range(rnd.randrange(1, 12))] for _ in range(9)]
        depth = 20
        transforms, ends, own = [], [], []
        for s in range(3):
            mine = strings[s::3]
            suf = sorted(((tuple(t[p:]), k, p) for k, t in enumerate(mine) for p in range(len(t))), key=lambda x: x[0])
            transforms.append(np.array([t[-1] for t in mine] + [mine[k][p - 1] if p else 0 for _, k, p in suf]))
            ends.append(len(mine))
            own.append([()] * len(mine) + [x[0] for x in suf])
        z, block, lcp = S.merge_transforms(transforms, ends, depth)
        at = [0, 0, 0]
        merged = []
        for s in z:
            merged.append(own[s][at[s]])
            at[s] += 1
        m = sum(ends)
        assert merged[m:] == sorted(merged[m:]) or all(a <= b for a, b in zip(merged[m:], merged[m + 1 :]))
        for i in range(m + 1, len(merged)):
            a, b = merged[i - 1], merged[i]
            common = next((k for k, (x, y) in enumerate(zip(a, b)) if x != y), min(len(a), len(b)))
            assert lcp[i] == common
        assert len(set(block.tolist())) == block[-1] + 1


@pytest.mark.parametrize("collection,large", [(1 << 16, 1 << 21), (1000, 3000)])
def test_against_brute_force(spark, collection, large):
    rnd = random.Random(5)
    text = lambda n: "".join(rnd.choice("abcdé ") for _ in range(n))
    passages = [text(n) for n in (360, 399, 400, 401, 700, 1500)]
    docs = []
    for i in range(60):
        parts = []
        for _ in range(rnd.randrange(0, 5)):
            parts.append(text(rnd.randrange(0, 300)))
            if rnd.random() < 0.6:
                p = rnd.choice(passages)
                a = rnd.randrange(0, 9)
                parts.append(p[a:] if rnd.random() < 0.7 else p[: len(p) // 2] + "#" + p[len(p) // 2 :])
        docs.append((i, "".join(parts)))
    docs += [(100, docs[3][1] * 2), (101, docs[4][1]), (102, docs[4][1]), (103, None), (104, ""), (105, "a" * 399), (106, "a" * 2000), (107, "ab" * 450), (108, "xyz" * 150 + passages[4]), (109, passages[4] * 3)]
    df = spark.createDataFrame([(i, t, 1) for i, t in docs], "doc_id long, text string, h int").repartition(4)
    for hot in (S.HOT, 0, 3):
        got = sorted((str(r.doc_id), r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in S.repeated_bytes(df, collection=collection, large=large, hot=hot).collect())
        assert got == brute(docs)


def test_edges(spark):
    t = "".join(random.Random(1).choice("abcdefgh ") for _ in range(500))
    df = spark.createDataFrame([(1, t), (1, t), (None, "x" + t), (None, "short"), (2, "short")], "doc_id long, text string")
    got = sorted((str(r.doc_id), r.n_bytes, r.n_removed) for r in S.repeated_bytes(df).collect())
    assert got == [("1", 500, 500), ("1", 500, 500), ("2", 5, 0), ("None", 5, 0), ("None", 501, 500)]
    assert S.repeated_bytes(df.limit(0)).count() == 0
    with pytest.raises(ValueError):
        S.repeated_bytes(df, run=39)


def test_symbols_are_ranked_in_order():
    rnd = random.Random(6)
    for width in (8, 16, 24, 40):
        raw = bytes(rnd.choice(b"ab\x00\xff") if i % 90 else 7 for i in range(300)) * 2
        got = S.symbol_ranks(np.frombuffer(raw, np.uint8), width)
        spans = [raw[i : i + width] for i in range(len(raw) - width + 1)]
        place = {v: k + 1 for k, v in enumerate(sorted(set(spans)))}
        assert got.tolist() == [place[v] for v in spans]


def test_ranks_beyond_16_bits():
    rng = np.random.default_rng(1)
    key = rng.integers(0, 1 << 20, 5000)
    assert (S.stable_order(key, 1 << 20) == np.argsort(key, kind="stable")).all()


@pytest.mark.parametrize("phase", [None, "each"])
def test_common_prefixes_of_contexts(phase):
    rnd = random.Random(12)
    run, symbol = 80, 16
    passage = bytes(rnd.choice(b"abc") for _ in range(260))
    ctx, place, own = [], [], []
    for _ in range(25):
        lo, q = rnd.randrange(0, 40), 100
        a = bytes(rnd.choice(b"ab") for _ in range(rnd.randrange(0, 20)))
        c = a + passage[lo : lo + rnd.randrange(90, 200)] + bytes(rnd.choice(b"ab") for _ in range(20))
        ctx.append(c)
        place.append(len(a) + q - lo)
        own.append(max(len(c) - run + 1, 0))
    if phase is None:
        got = S.common_prefixes(ctx, place, own, run=run, symbol=symbol, shards=3)
    else:
        parts = [S.common_prefixes(ctx, place, own, run=run, symbol=symbol, shards=3, phase=k) for k in range(symbol)]
        got = [np.max([p[i] for p in parts], axis=0) for i in range(len(ctx))]
    strings = [(i, (x - place[i]) % symbol, x) for i, c in enumerate(ctx) for x in range(len(c) - symbol + 1)]
    for i, c in enumerate(ctx):
        for x in range(own[i]):
            best = 0
            for j, _, y in strings:
                if (j, y) != (i, x):
                    k = 0
                    while k < run // symbol and y + (k + 1) * symbol <= len(ctx[j]) and c[x + k * symbol : x + (k + 1) * symbol] == ctx[j][y + k * symbol : y + (k + 1) * symbol]:
                        k += 1
                    best = max(best, k)
            assert got[i][x] == best


def test_longest_repeat(spark):
    rnd = random.Random(2)
    text = lambda n: "".join(rnd.choice("abcdefghij ") for _ in range(n))
    p = text(700)
    docs = [(1, text(900) + p + text(500)), (2, text(300) + p + text(900)), (3, text(2000)), (4, "short"), (5, "short"), (6, "z" * 300), (7, "z" * 300)]
    got = {r.doc_id: r.longest_repeat for r in S.repeated_bytes(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert got == {1: 400, 2: 400, 3: 0, 4: 0, 5: 0, 6: 300, 7: 300}


def shared_by_documents(docs, least=240, words=50):
    raw = {i: t.encode() for i, t in docs}
    held = {}
    for i, b in raw.items():
        for p in range(len(b) - least + 1):
            held.setdefault(b[p : p + least], set()).add(i)
    out = {}
    for i, b in raw.items():
        mark = np.zeros(len(b) + 1, bool)
        for p in range(len(b) - least + 1):
            if len(held[b[p : p + least]]) > 1:
                mark[p : p + least] = True
        spans = [m.span() for m in re.finditer(rb"[^\x20\x09-\x0D]+", b)]
        most = now = 0
        for k, (s, e) in enumerate(spans):
            joined = k and mark[spans[k - 1][0] : e].all()
            now = now + 1 if joined else int(mark[s:e].all())
            most = max(most, now)
        out[i] = most if most >= words else 0
    return out


@pytest.mark.parametrize("collection,large", [(1 << 16, 1 << 21), (1000, 3000)])
def test_passages_of_fifty_words_that_documents_share(spark, collection, large):
    rnd = random.Random(8)
    text = lambda n: " ".join("".join(rnd.choice("abcdé") for _ in range(rnd.randrange(2, 8))) for _ in range(n))
    passages = [text(n) for n in (45, 50, 51, 53, 56, 60, 70, 110)]
    docs = []
    for i in range(60):
        parts = [text(rnd.randrange(0, 60))]
        if i % 3:
            parts += [passages[i % len(passages)], text(rnd.randrange(0, 60))]
        docs.append((i, " ".join(parts)))
    alone = text(58)
    # a passage that one document repeats is no other document's
    docs += [(100, f"{alone} {text(9)} {alone}"), (101, docs[4][1]), (102, docs[4][1]), (103, ""), (104, text(300)), (105, passages[7][:300]), (106, passages[7][60:360])]
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(4)
    want = shared_by_documents(docs)
    assert 20 < sum(v > 0 for v in want.values()) < 45 and want[100] == 0
    for hot in (S.HOT, 0):
        got = {r.doc_id: (r.shared_words, r.longest_repeat) for r in S.repeated_bytes(df, collection=collection, large=large, hot=hot).collect()}
        assert {i: v[0] for i, v in got.items()} == want
        assert got[100][1] >= 240 and got[104][1] == 0


def test_overlapping_contexts_of_a_document_are_no_repeats():
    rnd = random.Random(4)
    raw = bytes(rnd.choice(b"abcdefgh ") for _ in range(900))
    ctx, own = [raw[0:500], raw[101:601]], [101, 101]
    best, across = S.own_prefixes(ctx, [90, 189], own, [1, 1], [1, 1])
    assert len(best) == 202 and best.max() * S.SYMBOL < S.REPORT and not across.any()
    # the same two in different documents are
    ctx[1] = b"#" + raw[1:500]
    best, across = S.own_prefixes(ctx, [90, 90], own, [1, 2], [1, 2])
    assert across.tolist() == [False] + [True] * 100 + [False] + [True] * 100 and best[1:101].min() * S.SYMBOL >= S.REPORT
