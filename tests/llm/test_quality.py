import re

import numpy as np
import pyarrow as pa
import pytest

from nestagg.llm import quality as Q

TEXTS = ["", None, "One two, three.", "A A A B B\nline two\nline two\n", "ÀÉ x9 %%% | !!\n\n", "word " * 5000, "\n", "no newline at all"]


def slow(text):
    b = (text or "").encode()
    words = re.findall(rb"[^\x20\x09-\x0D]+", b)
    lines = b.split(b"\n")
    n = len(words)
    sizes = [len(w) for w in words]
    return {
        "log_chars": np.log1p(len(b)),
        "log_words": np.log1p(n),
        "word_len": np.log1p(sum(sizes) / max(n, 1)),
        "upper": np.sqrt(sum(65 <= x <= 90 for x in b) / max(len(b), 1)),
        "same_next": np.sqrt(sum(words[i] == words[i - 1] for i in range(1, n)) / max(n, 1)),
        "same_next2": np.sqrt(sum(words[i] == words[i - 2] for i in range(2, n)) / max(n, 1)),
        "distinct": np.log1p(len(set(words))) - np.log1p(n),
        "lines": np.log1p(len(lines)),
        "line_distinct": len(set(lines)) / len(lines),
    }


@pytest.mark.parametrize("limit", [1, 40, 1 << 20])
def test_statistics(limit):
    rows = np.concatenate([Q.statistics(b, o) for _, _, b, o in Q.pieces(pa.array(TEXTS), limit)])
    assert rows.shape == (len(TEXTS), len(Q.FEATURES)) and np.isfinite(rows).all()
    for i, t in enumerate(TEXTS):
        for name, v in slow(t).items():
            assert rows[i, Q.FEATURES.index(name)] == pytest.approx(v), (t, name)


def test_discriminant_matches_gaussian_densities():
    rnd = np.random.default_rng(1)
    x0, x1 = rnd.normal(size=(500, 3)) * [1, 2, 3] + 1, rnd.normal(size=(900, 3)) - [0, 1, 2]
    m = Q.discriminant(np.array([500.0, 900]), np.stack([x0.sum(0), x1.sum(0)]), np.stack([x0.T @ x0, x1.T @ x1]), to_pooled=0, to_identity=0)
    pts = rnd.normal(size=(20, 3))

    def logpdf(x, data):
        c = np.cov(data.T, bias=True)
        d = x - data.mean(0)
        return -0.5 * np.einsum("ij,jk,ik->i", d, np.linalg.inv(c), d) - 0.5 * np.linalg.slogdet(c)[1]

    odds = logpdf(pts, x1) - logpdf(pts, x0) + np.log(900 / 500)
    assert m.score(pts) == pytest.approx(1 / (1 + np.exp(-odds)))


def test_held_out_accuracy(spark):
    d = "/root/testdata/sf0.1"
    out = Q.op4_quality(spark, d).join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id").where("held_out").collect()
    assert len(out) > 500
    assert np.mean([r.predicted == r.quality for r in out]) > 0.98


def test_edges(spark):
    docs = spark.createDataFrame([(1, None, 1), (None, "x y z", 2), (3, "", 3), (3, "", 3), (4, "w " * 100000, 4)], "doc_id long, text string, score int")
    none = spark.createDataFrame([], "doc_id long, quality int")
    got = Q.classify(docs, none).collect()
    assert len(got) == 5 and {r.score for r in got} == {0.5}
    few = spark.createDataFrame([(1, 1), (3, 0), (4, 1), (4, 1), (3, 1), (2, None)], "doc_id long, quality int")
    assert all(0 <= r.score <= 1 for r in Q.classify(docs, few).collect())
    assert Q.classify(docs.limit(0), few).count() == 0
