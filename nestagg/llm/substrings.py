"""Substring dedup over words with difference-cover anchors.

A difference cover of period v is a set of residues whose differences give every
residue, so for any two positions there is a shift below v that puts both on the
cover.  Two equal runs of 50 words therefore contain, at the same shift, an
anchor of 50 - v + 1 words that starts on a cover position of *both* documents:
only those positions are hashed (6 of 31 here).  Anchors that occur in two or
more documents are then extended: every window that holds such an anchor gets a
128-bit cryptographic digest of its words, and goes when that digest also starts
in a document with a smaller id.  Anchors only propose, so their 64-bit hashes
need no check; what removes words is the digest.

Both look-ups are an aggregate (combined before the shuffle), written and joined
back by hash, so that both sides of the join are plain exchanges: a passage
shared by a third of all documents is split by the engine's skew handling and
pairs of documents are never formed.  Documents that equal an earlier one as a
whole are settled by their digest alone.

Nulls and ties: a null text has no words; a null id counts as smaller than every
other and is returned as null; rows that repeat id and text get the same result;
rows that repeat an id with other texts are separate documents of that id, none
smaller than the other.  An empty table gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .scratch import Scratch
from .textkit import pieces, span_hashes, window_hashes, word_bounds

WINDOW = 50
#: A perfect difference cover: the 30 differences of these residues are 1..30 modulo 31.
PERIOD, COVER = 31, (0, 1, 3, 8, 12, 18)
NULL_ID = -(1 << 63)


def _anchor_rows(width: int):
    mask = np.zeros(PERIOD, bool)
    mask[list(COVER)] = True
    anchor = width - PERIOD + 1

    def run(batches):
        for batch in batches:
            for lo, hi, buf, offs in pieces(batch.column(2)):
                s, e, first = word_bounds(buf, offs)
                n = np.diff(first)
                h = span_hashes(buf, s, e)
                within = np.arange(len(s)) - np.repeat(first[:-1], n)
                fits = within + anchor <= np.repeat(np.where(n >= width, n, 0), n)
                at = np.flatnonzero(fits & mask[within % PERIOD])
                owner = np.repeat(np.arange(lo, hi), n)[at]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(window_hashes(h, anchor, at).view(np.int64)), batch.column(0).take(pa.array(owner)), batch.column(1).take(pa.array(owner)), pa.array(within[at].astype(np.int32))],
                    names=["h", "id", "dg", "pos"],
                )

    return run


def _window_rows(width: int):
    """Digests of the windows that hold a shared anchor; input (id, dg, text, anchors)."""

    def digests(buf, s, e, first, at, owner):
        out, now = [], -1
        for p, d in zip(at.tolist(), owner.tolist(), strict=True):
            if d != now:
                now, lo = d, first[d]
                a, b = s[lo : first[d + 1]], e[lo : first[d + 1]]
                line = b" ".join(buf[x:y].tobytes() for x, y in zip(a.tolist(), b.tolist(), strict=True))
                ends = np.cumsum(b - a + 1)
                begins = (ends - (b - a + 1)).tolist()
                ends = (ends - 1).tolist()
            out.append(hashlib.blake2b(line[begins[p - lo] : ends[p - lo + width - 1]], digest_size=16).digest())
        return np.frombuffer(b"".join(out), np.int64).reshape(-1, 2)

    def run(batches):
        for batch in batches:
            lists = batch.column(3)
            for lo, hi, buf, offs in pieces(batch.column(2)):
                s, e, first = word_bounds(buf, offs)
                n = np.diff(first)
                part = lists.slice(lo, hi - lo)
                pos = part.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
                size = part.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
                d = np.repeat(np.arange(hi - lo), size)
                # window i holds anchor a when i <= a <= i + width - anchor length
                mark = np.zeros(len(s) + 1, np.int32)
                last = n[d] - width
                a, b = np.maximum(pos - (PERIOD - 1), 0), np.minimum(pos, last) + 1
                ok = b > a
                np.add.at(mark, first[:-1][d[ok]] + a[ok], 1)
                np.add.at(mark, first[:-1][d[ok]] + b[ok], -1)
                at = np.flatnonzero(np.cumsum(mark[:-1]) > 0)
                owner = np.searchsorted(first, at, "right") - 1
                h = digests(buf, s, e, first, at, owner)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(h[:, 0]), pa.array(h[:, 1]), batch.column(0).take(pa.array(lo + owner)), batch.column(1).take(pa.array(lo + owner)), pa.array((at - first[owner]).astype(np.int32))],
                    names=["h", "g", "id", "dg", "pos"],
                )

    return run


def _cut_rows(width: int):
    """Input (id, text, whole, starts): word counts and what is left."""

    def run(batches):
        for batch in batches:
            whole, lists = batch.column(2).to_pylist(), batch.column(3)
            texts = batch.column(1).to_pylist()
            words, gone, sha, spans = [], [], [], []
            for i, t in enumerate(texts):
                w = (t or "").encode("utf-8").split()
                cut = np.zeros(len(w) + 1, np.int32)
                if whole[i] and len(w) >= width:
                    cut[0] = 1
                elif lists[i].is_valid:
                    p = lists[i].values.to_numpy()
                    np.add.at(cut, p, 1)
                    np.add.at(cut, p + width, -1)
                drop = np.cumsum(cut[:-1]) > 0
                k = int(drop.sum())
                kept = w if not k else [w[j] for j in np.flatnonzero(~drop).tolist()]
                edge = np.flatnonzero(np.diff(np.concatenate([[0], drop.view(np.int8), [0]])))
                spans.append(edge.tolist())
                words.append(len(w))
                gone.append(k)
                sha.append(hashlib.sha256(b" ".join(kept)).hexdigest())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(words, pa.int64()), pa.array(gone, pa.int64()), pa.array(sha, pa.string()), pa.array(spans, pa.list_(pa.int32()))],
                names=["id", "n_words", "n_removed", "kept_sha256", "spans"],
            )

    return run


def repeated_passages(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", width: int = WINDOW) -> DataFrame:
    """Per row: doc_id, n_words, n_removed, kept_sha256 and spans (flat list of first word, word behind the last)."""
    if width < PERIOD:
        raise ValueError(f"windows must have at least {PERIOD} words")
    spark = docs.sparkSession
    scratch = Scratch(spark)
    rows = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NULL_ID)).alias("id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    rows = rows.withColumn("dg", F.xxhash64("text"))
    # whole documents: all but those of the smallest id of a text go, so they need no anchors extended
    prints = rows.groupBy("dg", F.md5(F.col("text").cast("binary")).alias("m")).agg(F.min("id").alias("low"), F.max("id").alias("high")).where("low < high")
    prints = scratch.keep(prints.groupBy("dg").agg(F.max("low").alias("low"), F.count(F.lit(1)).alias("n")).where("n = 1").drop("n"), "sub-copies")
    anchors = rows.select("id", "dg", "text").mapInArrow(_anchor_rows(width), "h long, id long, dg long, pos int")
    # no anchors of copies that go whole
    anchors = anchors.join(prints, "dg", "left").where("low is null or id <= low").drop("low")
    anchors = scratch.keep(anchors, "sub-anchors")
    # texts that differ under one id are documents of that id: no smaller id, nothing goes
    shared = scratch.keep(anchors.groupBy("h").agg(F.min("id").alias("low"), F.max("id").alias("high")).where("low < high").select("h"), "sub-shared")
    held = scratch.keep(anchors.join(shared, "h", "left_semi").groupBy("id", "dg").agg(F.collect_list("pos").alias("anchors")), "sub-held")
    scratch.drop("sub-anchors", "sub-shared")
    texts = rows.join(held, ["id", "dg"]).select("id", "dg", "text", "anchors")
    windows = scratch.keep(texts.mapInArrow(_window_rows(width), "h long, g long, id long, dg long, pos int"), "sub-windows")
    scratch.drop("sub-held")
    least = windows.groupBy("h", "g").agg(F.min("id").alias("low"), F.max("id").alias("high")).where("low < high").drop("high")
    least = scratch.keep(least, "sub-least")
    starts = windows.join(least, ["h", "g"]).where("id > low").select("id", "dg", "pos").distinct().groupBy("id", "dg").agg(F.collect_list("pos").alias("starts"))
    starts = scratch.keep(starts, "sub-starts")
    scratch.drop("sub-windows", "sub-least")
    final = rows.join(starts, ["id", "dg"], "left").join(prints, "dg", "left")
    final = final.select("id", "text", F.coalesce(F.col("id") > F.col("low"), F.lit(False)).alias("whole"), "starts")
    out = final.mapInArrow(_cut_rows(width), "id long, n_words long, n_removed long, kept_sha256 string, spans array<int>")
    return out.withColumn("doc_id", F.when(F.col("id") != NULL_ID, F.col("id"))).select("doc_id", "n_words", "n_removed", "kept_sha256", "spans")


def op8_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contract query: repeated 50-word windows of all ``documents``."""
    return repeated_passages(spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("spans")


