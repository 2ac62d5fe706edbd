import itertools
import random

import numpy as np
import pyarrow as pa
import pytest

from nestagg.llm import packing


def test_unit_tokenizer_matches_the_library():
    from nestagg import _tokenizer_assets as P
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    lib.encode_special_tokens = True
    texts = ["", " ", "a", "Hello world", " lead", "trail ", "two  blanks", "line\nbreak", "\n\nx", "tab\tx y", "é ü ñ çà va", "a b c", "　x  y",
             "<|endoftext|> x", "it's we'll DON'T", "12345 a1b2", "x\x1cy z", "日本語 テキスト", "a" * 500, "%%% ### $$$", "end\n", "b \n c", "\r\nq"]
    rnd = random.Random(3)
    texts += ["".join(rnd.choice("ab é1'.\n ,Z") for _ in range(rnd.randrange(60))) for _ in range(300)]
    arr = pa.array(texts)
    tok = packing.UnitTokenizer(packing.vocabulary_path())
    for limit in (64, 1 << 20):
        for lo, hi, buf, offs in packing.pieces(arr, limit):
            ids, at = tok(buf, offs)
            for i in range(lo, hi):
                assert ids[at[i - lo] : at[i - lo + 1]].tolist() == lib.encode(texts[i], add_special_tokens=False).ids, texts[i]


def test_slots_find_what_was_added():
    rnd = np.random.default_rng(4)
    keys = np.unique(np.concatenate([rnd.integers(1, 1 << 63, 900, np.uint64), np.arange(1, 200, dtype=np.uint64) << np.uint64(40)]))
    slots = packing.Slots(len(keys))
    for part in np.array_split(rnd.permutation(len(keys)), 5):
        assert (slots.find(keys[part]) == -1).all()
        slots.add(keys[part], part.astype(np.int32))
        assert (slots.find(keys[part]) == part).all()
    assert (slots.find(keys) == np.arange(len(keys))).all() and len(slots.find(keys[:0])) == 0


@pytest.mark.parametrize("units, size", [(40, 1 << 26), (1 << 19, 50)])
def test_a_full_cache_starts_anew(monkeypatch, units, size):
    rnd = random.Random(8)
    texts = [" ".join("".join(rnd.choice("abcd") for _ in range(rnd.randrange(1, 7))) for _ in range(rnd.randrange(80))) for _ in range(60)]
    whole = packing.UnitTokenizer(packing.vocabulary_path()).encode
    monkeypatch.setattr(packing, "CACHE_UNITS", units)
    monkeypatch.setattr(packing, "CACHE_BYTES", size)
    tok = packing.UnitTokenizer(packing.vocabulary_path())
    for lo, hi, buf, offs in packing.pieces(pa.array(texts), 300):
        ids, at = tok(buf, offs)
        assert [ids[at[i - lo] : at[i - lo + 1]].tolist() for i in range(lo, hi)] == [whole(texts[i]) for i in range(lo, hi)]


def test_fullest_is_optimal():
    rnd = random.Random(5)
    for _ in range(200):
        counts = {rnd.randrange(1, 30): rnd.randrange(1, 4) for _ in range(rnd.randrange(1, 5))}
        space = rnd.randrange(0, 60)
        got = packing.fullest(counts, space)
        for s in set(got):
            assert got.count(s) <= counts[s]
        items = [s for s, c in counts.items() for _ in range(c)]
        best = max((sum(x) for n in range(len(items) + 1) for x in itertools.combinations(items, n) if sum(x) <= space), default=0)
        assert sum(got) == best


def test_pack_histogram_uses_every_piece():
    rnd = random.Random(7)
    hist = {rnd.randrange(1, 2049): rnd.randrange(1, 50) for _ in range(300)}
    bins = packing.pack_histogram(hist)
    seen = {}
    for times, combo in bins:
        assert sum(combo) <= 2048
        for s in combo:
            seen[s] = seen.get(s, 0) + times
    assert seen == hist
    total = sum(s * c for s, c in hist.items())
    assert sum(t for t, _ in bins) <= 1.02 * total / 2048 + 2


@pytest.mark.parametrize("rows", [[], [(1, None, "x"), (2, "", "y"), (2, "", "y"), (None, "some words here", "z"), (5, "word " * 3000, None)]])
def test_pack_is_gapless(spark, rows):
    df = spark.createDataFrame(rows, "doc_id long, text string, length string")
    out = packing.pack_documents(df).collect()
    by = {}
    for r in out:
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for spans in by.values():
        at = 0
        for off, n in sorted(spans):
            assert off == at
            at += n
        assert at <= 2048
    if rows:
        assert sorted(r.length for r in out if r.doc_id == 5)[-1] == 2048
        assert {r.length for r in out if r.doc_id in (1, 2)} == {1}
        assert sum(r.doc_id == 2 for r in out) == 2
    assert np.unique([r.sequence_id for r in out]).size <= 4


def test_units_of_one_hash_are_told_apart(monkeypatch):
    rnd = random.Random(4)
    texts = [" ".join("".join(rnd.choice("abcdé") for _ in range(rnd.randrange(1, 9))) for _ in range(rnd.randrange(0, 60))) for _ in range(80)] + ["", "  x  y"]
    exact = packing.UnitTokenizer(packing.vocabulary_path())
    (_, _, buf, offs), = packing.pieces(pa.array(texts))
    want = exact(buf, offs)
    hashes = packing.span_hashes
    monkeypatch.setattr(packing, "span_hashes", lambda *a: hashes(*a) % np.uint64(40))
    for long in (packing.LONG_UNIT, 4):
        monkeypatch.setattr(packing, "LONG_UNIT", long)
        got = packing.UnitTokenizer(packing.vocabulary_path())(buf, offs)
        assert (got[0] == want[0]).all() and (got[1] == want[1]).all()
