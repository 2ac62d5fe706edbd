"""Quality classifier: a regularised quadratic discriminant over document statistics.

Every whole text is turned into a few transformed statistics (lengths, character
classes, repetition of words and lines).  Per class, counts, sums and products
of the labelled rows are added up in the cluster; the driver shrinks the two
covariances towards their pooled one and towards a multiple of the identity and
factors them once.  A score is the logistic of the difference of the two
Gaussian log densities (Mahalanobis distances from the Cholesky factors) plus
the log prior odds.

Nulls and ties: a null or empty text has the statistics of no text and is scored
like any other; a null id has the checksum of the empty text; labels that
disagree for one id count with the larger; without labels of both classes every
score is the prior.  An empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .scratch import Scratch
from .textkit import pieces, span_hashes, word_bounds

FEATURES = (
    "log_chars", "log_words", "word_len", "word_len_sd", "upper", "digit", "sentence", "symbol", "non_ascii",
    "same_next", "same_next2", "distinct", "long_words", "lines", "line_distinct", "words_per_line", "tail_symbol",
)
THRESHOLD = 0.3


def _classes() -> np.ndarray:
    kind = np.zeros(256, np.uint8)
    kind[0x41:0x5B] = 1
    kind[0x30:0x3A] = 2
    for c in b".,":
        kind[c] = 3
    kind[0x80:] = 5
    for c in range(0x21, 0x7F):
        if not kind[c] and not chr(c).isalpha():
            kind[c] = 4
    return kind


_KIND = _classes()


def _per_doc(first: np.ndarray, values: np.ndarray) -> np.ndarray:
    acc = np.concatenate([[0.0], np.cumsum(values, dtype=np.float64)])
    return acc[first[1:]] - acc[first[:-1]]


def _distinct(owner: np.ndarray, key: np.ndarray, docs: int) -> np.ndarray:
    order = np.lexsort((key, owner))
    o, k = owner[order], key[order]
    fresh = np.ones(len(o), bool)
    fresh[1:] = (o[1:] != o[:-1]) | (k[1:] != k[:-1])
    return np.bincount(o[fresh], minlength=docs).astype(np.float64)


def statistics(buf: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """One row of FEATURES for each document of a text piece."""
    docs = len(offs) - 1
    size = np.diff(offs).astype(np.float64)
    s, e, first = word_bounds(buf, offs)
    n = np.diff(first).astype(np.float64)
    owner = np.repeat(np.arange(docs), np.diff(first))
    h = span_hashes(buf, s, e)
    kind = _KIND[buf]
    share = [_per_doc(offs, kind == k) / np.maximum(size, 1) for k in (1, 2, 3, 4, 5)]
    length = (e - s).astype(np.float64)
    some = np.maximum(n, 1)
    mean = _per_doc(first, length) / some
    sd = np.sqrt(np.maximum(_per_doc(first, length**2) / some - mean**2, 0))
    same = np.zeros((2, len(h)))
    for g in (1, 2):
        if len(h) > g:
            same[g - 1, g:] = (h[g:] == h[:-g]) & (owner[g:] == owner[:-g])
    distinct = _distinct(owner, h, docs)
    line_end = np.flatnonzero(buf == 0x0A)
    line_owner = np.searchsorted(offs, line_end, "right") - 1
    ends = np.concatenate([line_end, offs[1:]])
    lo = np.concatenate([line_owner, np.arange(docs)])
    order = np.lexsort((ends, lo))
    ends, lo = ends[order], lo[order]
    begins = np.empty_like(ends)
    begins[1:] = ends[:-1] + 1
    begins[:1] = 0
    head = np.ones(len(lo), bool)
    head[1:] = lo[1:] != lo[:-1]
    begins[head] = offs[lo[head]]
    lines = np.bincount(lo, minlength=docs).astype(np.float64)
    line_distinct = _distinct(lo, span_hashes(buf, begins, np.maximum(ends, begins)), docs)
    tail = _KIND[buf[e - 1]] == 4 if len(e) else np.zeros(0)
    return np.stack(
        [
            np.log1p(size), np.log1p(n), np.log1p(mean), np.log1p(sd), *[np.sqrt(x) for x in share],
            np.sqrt(_per_doc(first, same[0]) / some), np.sqrt(_per_doc(first, same[1]) / some), np.log1p(distinct) - np.log1p(n), np.sqrt(_per_doc(first, length > 14) / some),
            np.log1p(lines), line_distinct / np.maximum(lines, 1), np.log1p(n / np.maximum(lines, 1)), np.sqrt(_per_doc(first, tail) / some),
        ],
        axis=1,
    )


def features(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, x): the statistics of every whole text."""

    def run(batches):
        for b in batches:
            for lo, hi, buf, offs in pieces(b.column(1)):
                x = statistics(buf, offs)
                flat = pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), x.shape[1]).cast(pa.list_(pa.float64()))
                yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, hi - lo), flat], names=["doc_id", "x"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, x array<double>")


def fold(row_id: Column) -> Column:
    return F.crc32(F.coalesce(row_id.cast("string"), F.lit("")).cast("binary")) % 5


@dataclass
class Discriminant:
    """The fitted model: class means, inverse Cholesky factors, log determinants and prior log odds."""

    means: np.ndarray
    whiten: np.ndarray
    log_det: np.ndarray
    log_odds: float

    def score(self, x: np.ndarray) -> np.ndarray:
        d = []
        for k in (0, 1):
            z = (x - self.means[k]) @ self.whiten[k].T
            d.append(-0.5 * (z**2).sum(axis=1) - 0.5 * self.log_det[k])
        return 1 / (1 + np.exp(-np.clip(d[1] - d[0] + self.log_odds, -60, 60)))


def discriminant(n: np.ndarray, s: np.ndarray, q: np.ndarray, *, to_pooled: float = 0.05, to_identity: float = 0.002) -> Discriminant:
    """From per-class counts (2), sums (2, d) and sums of products (2, d, d)."""
    d = s.shape[1]
    if min(n) < 2:
        odds = np.log((n[1] + 1) / (n[0] + 1))
        return Discriminant(np.zeros((2, d)), np.zeros((2, d, d)), np.zeros(2), float(odds))
    means = s / n[:, None]
    cov = q / n[:, None, None] - means[:, :, None] * means[:, None, :]
    pooled = (cov * n[:, None, None]).sum(axis=0) / n.sum()
    scale = np.sqrt(np.maximum(np.diag(pooled), 1e-12))
    whiten, log_det = [], []
    for k in (0, 1):
        c = (1 - to_pooled) * cov[k] + to_pooled * pooled
        c = c / scale[:, None] / scale[None, :]
        c = (1 - to_identity) * c + to_identity * (np.trace(c) / d) * np.eye(d)
        low = np.linalg.cholesky(c)
        whiten.append(np.linalg.inv(low) / scale[None, :])
        log_det.append(2 * np.log(np.diag(low)).sum())
    return Discriminant(means, np.stack(whiten), np.array(log_det), float(np.log(n[1] / n[0])))


def fit(feats: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", label_col: str = "quality") -> Discriminant:
    """Fit on the labelled rows outside the held-out fold; the moments are summed in the cluster."""
    d = len(FEATURES)
    known = labels.where(F.col(label_col).isin(0, 1)).groupBy(F.col(id_col).cast("long").alias("doc_id")).agg(F.max(label_col).cast("int").alias("y"))
    rows = feats.join(known, "doc_id").where(fold(F.col("doc_id")) != 0).select("x", "y")

    def moments(batches):
        n, s, q = np.zeros(2), np.zeros((2, d)), np.zeros((2, d, d))
        for b in batches:
            x = b.column(0).flatten().to_numpy().reshape(-1, d)
            y = b.column(1).to_numpy()
            for k in (0, 1):
                own = x[y == k]
                n[k] += len(own)
                s[k] += own.sum(axis=0)
                q[k] += own.T @ own
        flat = np.concatenate([n, s.ravel(), q.ravel()])
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(flat), dtype=np.int32)), pa.array(flat)], names=["i", "v"])

    total = np.zeros(2 + 2 * d + 2 * d * d)
    for r in rows.mapInArrow(moments, "i int, v double").groupBy("i").agg(F.sum("v").alias("v")).collect():  # one row for each moment
        total[r["i"]] = r["v"]
    return discriminant(total[:2], total[2 : 2 + 2 * d].reshape(2, d), total[2 + 2 * d :].reshape(2, d, d))


def score(feats: DataFrame, model: Discriminant) -> DataFrame:
    d = len(FEATURES)

    def run(batches):
        for b in batches:
            x = b.column(1).flatten().to_numpy().reshape(-1, d)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(model.score(x))], names=["doc_id", "score"])

    return feats.select("doc_id", "x").mapInArrow(run, "doc_id long, score double")


def classify(docs: DataFrame, labels: DataFrame, *, threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> DataFrame:
    """(doc_id, held_out, score, predicted) for every row of ``docs``."""
    feats = Scratch(docs.sparkSession).keep(features(docs, id_col=id_col, text_col=text_col), "quality-stats")
    out = score(feats, fit(feats, labels, label_col=label_col))
    return out.select("doc_id", (fold(F.col("doc_id")) == 0).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contract query: quality of all ``documents``."""
    return classify(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def keep_good(docs: DataFrame, labels: DataFrame, *, threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> DataFrame:
    """The rows of ``docs`` that score at least ``threshold``, with all their columns; nothing but the statistics is shuffled."""
    feats = Scratch(docs.sparkSession).keep(features(docs, id_col=id_col, text_col=text_col), "quality-stats")
    model = fit(feats, labels, label_col=label_col)
    at = docs.columns.index(text_col)

    def run(batches):
        for b in batches:
            good = np.zeros(b.num_rows, bool)
            for lo, hi, buf, offs in pieces(b.column(at)):
                good[lo:hi] = model.score(statistics(buf, offs)) >= threshold
            yield b.filter(pa.array(good))

    return docs.mapInArrow(run, docs.schema)
