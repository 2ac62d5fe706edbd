"""SimHash near-duplicates by a byte-position inverted index with count filtering.

A fingerprint has eight bytes.  Two fingerprints that differ in at most four bits
agree in at least four byte positions, so that many shared positional bytes is
the guaranteed minimum of a pair.  Postings of a single positional byte would
hold a 256th of the corpus each; instead the index keys on triples of positions,
chosen so that any four positions contain one of the triples (20 triples do, the
least possible).  A pair with enough matches thus meets in a posting that stands
for three of them.

A posting is indexed again by each further position: a pair is formed only where
it shares a fourth byte, which cuts the pairs of a posting by a factor of some
fifty.  Shared positional bytes are tallied for these pairs, those below the
minimum go, and only what is left is verified by its bit distance.  What leaves a
posting is a star for each linked set, never its pairs.  A posting beyond
``POSTING_ROWS`` is cut into blocks, and pairs of blocks go to tasks of their
own, so no task holds more than two blocks and no pair of blocks is left out.

Nulls and ties: a null or blank text has fingerprint zero and links like any
other; a fingerprint is a node, and the smallest doc_id of a component is only its
label, so different texts under one id are not linked by it.  Rows with a null id
take part in links but do not name a component unless all its ids are null: such
a component has a stand-in from 2**62 on.  What stays of a component is one row,
also where its id repeats or is null.  An empty table gives an empty
result.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .components import connected_components
from .scratch import Scratch
from .textkit import few

BITS_APART = 4
SHINGLE = 4
SEED = 42
MIN_MATCHES = 8 - BITS_APART
#: Rows of a posting beyond which it is worked on in pairs of blocks.
POSTING_ROWS = 1 << 14


def position_triples() -> list[tuple[int, int, int]]:
    """Triples of the eight positions such that any four positions contain one.

    Positions in three parts; a triple inside a part, or two of a part and one of the next.
    """
    part = [0, 0, 0, 1, 1, 1, 2, 2]
    out = []
    for t in combinations(range(8), 3):
        n = [sum(part[i] == g for i in t) for g in range(3)]
        if 3 in n or any(n[g] == 2 and n[(g + 1) % 3] == 1 for g in range(3)):
            out.append(t)
    return out


def _upper_to_lower() -> bytes:
    return bytes(b + 32 if 0x41 <= b <= 0x5A else b for b in range(256))


def fingerprint(text: str | None, words: int = SHINGLE) -> int:
    """The 64-bit fingerprint of one text."""
    tokens = (text or "").encode("utf-8").translate(_LOWER).split()
    if not tokens:
        return 0
    whole = b" ".join(tokens)
    m = len(tokens) - words + 1
    if m <= 1:
        return xxhash.xxh64_intdigest(whole, SEED)
    gaps = np.flatnonzero(np.frombuffer(whole, np.uint8) == 0x20)
    starts = np.concatenate([[0], gaps + 1])[:m].tolist()
    ends = np.concatenate([gaps, [len(whole)]])[words - 1 :].tolist()
    digest = xxhash.xxh64_intdigest
    total = np.zeros(64, np.int64)
    for lo in range(0, m, 65536):
        h = np.fromiter((digest(whole[a:b], SEED) for a, b in zip(starts[lo : lo + 65536], ends[lo : lo + 65536], strict=True)), np.uint64, min(65536, m - lo))
        total += np.unpackbits(h.view(np.uint8), bitorder="little").reshape(-1, 64).sum(axis=0, dtype=np.int64)
    bits = (2 * total > m).astype(np.uint8)
    return int.from_bytes(np.packbits(bits, bitorder="little").tobytes(), "little")


_LOWER = _upper_to_lower()


def fingerprints(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", words: int = SHINGLE) -> DataFrame:
    """(doc_id, fp): fp is the fingerprint as a signed long."""

    def run(batches):
        for b in few(batches):
            fps = np.array([fingerprint(t, words) for t in b.column(1).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps, pa.int64())], names=["doc_id", "fp"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, fp long")


def _with_fingerprint(rows: DataFrame, text_col: str, words: int) -> DataFrame:
    """The rows with their fingerprint in ``__node``."""
    at = rows.columns.index(text_col)

    def run(batches):
        for b in few(batches):
            fps = np.array([fingerprint(t, words) for t in b.column(at).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(fps, pa.int64())], names=[*b.schema.names, "__node"])

    return rows.mapInArrow(run, T.StructType([*rows.schema.fields, T.StructField("__node", T.LongType())]))


_LOW, _HIGH = np.uint64(0x7F7F7F7F7F7F7F7F), np.uint64(0x8080808080808080)
#: Rows up to which a posting's pairs are tallied as one table.
TABLE_ROWS = 256


def shared_bytes(x: np.ndarray) -> np.ndarray:
    """How many of the eight positional bytes two fingerprints share, from their exclusive or."""
    return 8 - np.bitwise_count((((x & _LOW) + _LOW) | x) & _HIGH)


def _counted_pairs(fp: np.ndarray, side: np.ndarray | None):
    """Pairs (i, j) that reach the minimum of shared positional bytes, in chunks; a pair may come more than once."""
    n = len(fp)
    if n <= TABLE_ROWS:
        enough = np.triu(shared_bytes(fp[:, None] ^ fp[None, :]) >= MIN_MATCHES, 1)
        if side is not None:
            enough &= side[:, None] != side[None, :]
        yield np.nonzero(enough)
        return
    by = fp.view(np.uint8).reshape(-1, 8)
    alike = (by == by[0]).all(axis=0)
    # where all rows share the minimum already, one list of all of them does
    lists = [np.zeros(n, np.uint8)] if alike.sum() >= MIN_MATCHES else [by[:, p] for p in np.flatnonzero(~alike)]
    for b in lists:
        order = np.argsort(b, kind="stable")
        b, f = b[order], fp[order]
        for d in range(1, n):
            at = np.flatnonzero(b[d:] == b[:-d])
            if not len(at):
                break
            at = at[shared_bytes(f[at] ^ f[at + d]) >= MIN_MATCHES]
            i, j = order[at], order[at + d]
            if side is not None:
                across = side[i] != side[j]
                i, j = i[across], j[across]
            if len(i):
                yield i, j


def _linked_stars(fp: np.ndarray, node: np.ndarray, side: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """Star links (node, smallest node of its set) of the fingerprints that link; ``side`` keeps to pairs across two blocks."""
    n = len(fp)
    label = np.arange(n)

    def root(i):
        while label[i] != i:
            label[i] = label[label[i]]
            i = label[i]
        return i

    for i, j in _counted_pairs(fp, side):
        near = np.bitwise_count(fp[i] ^ fp[j]) <= BITS_APART
        i, j = i[near], j[near]
        if not len(i):
            continue
        while (label[label] != label).any():
            label[:] = label[label]
        differ = label[i] != label[j]
        if not differ.any():
            continue
        # one link for each pair of sets
        pair = np.unique(np.sort(np.stack([label[i[differ]], label[j[differ]]], 1), axis=1), axis=0)
        for a, b in pair.tolist():
            ra, rb = root(a), root(b)
            if ra != rb:
                label[max(ra, rb)] = min(ra, rb)
    while (label[label] != label).any():
        label[:] = label[label]
    least = np.full(n, np.iinfo(np.int64).max)
    np.minimum.at(least, label, node)
    star = least[label]
    hit = star != node
    return node[hit], star[hit]


def near_links(nodes: DataFrame, scratch: Scratch, *, posting_rows: int = POSTING_ROWS) -> DataFrame:
    """(a, b) links between nodes (fp, node) that connect all pairs at most four bits apart."""
    triples = position_triples()

    def keys(batches):
        for b in batches:
            fp = b.column(0).to_numpy().view(np.uint64)
            by = fp[:, None] >> (np.arange(8, dtype=np.uint64) * np.uint64(8))[None, :] & np.uint64(255)
            ks = [(np.uint64(t << 24) | by[:, p] << np.uint64(16) | by[:, q] << np.uint64(8) | by[:, r]).astype(np.int32) for t, (p, q, r) in enumerate(triples)]
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.concatenate(ks)), pa.array(np.tile(fp.view(np.int64), len(triples))), pa.array(np.tile(b.column(1).to_numpy(), len(triples)))], names=["k", "fp", "node"]
            )

    posted = nodes.select("fp", "node").mapInArrow(keys, "k int, fp long, node long")
    hot = posted.groupBy("k").agg(F.count(F.lit(1)).alias("c")).where(F.col("c") > posting_rows).withColumn("blocks", F.ceil(F.col("c") / posting_rows).cast("int")).drop("c")
    joined = posted.join(hot, "k", "left")
    mine = F.pmod(F.xxhash64("fp"), F.col("blocks").cast("long")).cast("int")
    pairs = F.when(F.col("blocks").isNull(), F.array(F.struct(F.lit(0).alias("i"), F.lit(0).alias("j")))).otherwise(
        F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda o: F.struct(F.least(o, F.col("mine")).alias("i"), F.greatest(o, F.col("mine")).alias("j")))
    )
    dealt = joined.withColumn("mine", F.coalesce(mine, F.lit(0))).withColumn("p", F.explode(pairs)).select("k", F.col("p.i").alias("i"), F.col("p.j").alias("j"), "mine", "fp", "node")
    dealt = dealt.repartition("k", "i", "j").sortWithinPartitions("k", "i", "j")

    def compare(batches):
        held = None

        def settle(k, ij, side, fp, node):
            out_a, out_b = [], []
            same = (k[1:] == k[:-1]) & (ij[1:] == ij[:-1])
            edge = np.flatnonzero(np.concatenate([[True], ~same, [True]]))
            sizes = np.diff(edge)
            for g in np.flatnonzero(sizes > 2):
                s = slice(edge[g], edge[g + 1])
                across = side[s] if len(np.unique(ij[s])) and side[s].min() != side[s].max() else None
                a, b = _linked_stars(fp[s], node[s], across)
                out_a.append(a)
                out_b.append(b)
            two = edge[:-1][sizes == 2]
            if len(two):
                x = fp[two] ^ fp[two + 1]
                enough = shared_bytes(x) >= MIN_MATCHES
                two, x = two[enough], x[enough]
                near = np.bitwise_count(x) <= BITS_APART
                out_a.append(node[two[near]])
                out_b.append(node[two[near] + 1])
            a, b = (np.concatenate(out_a), np.concatenate(out_b)) if out_a else (np.zeros(0, np.int64),) * 2
            return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

        for batch in batches:
            k = batch.column(0).to_numpy()
            ij = batch.column(1).to_numpy().astype(np.int64) << 32 | batch.column(2).to_numpy()
            now = [k, ij, batch.column(3).to_numpy(), batch.column(4).to_numpy().view(np.uint64), batch.column(5).to_numpy()]
            if held is not None:
                now = [np.concatenate([x, y]) for x, y in zip(held, now, strict=True)]
            if not len(now[0]):
                continue
            last = np.flatnonzero((now[0] != now[0][-1]) | (now[1] != now[1][-1]))
            cut = int(last[-1]) + 1 if len(last) else 0
            held = [x[cut:] for x in now]
            if cut:
                yield settle(*[x[:cut] for x in now])
        if held is not None and len(held[0]):
            yield settle(*held)

    return dealt.mapInArrow(compare, "a long, b long")


def near_duplicate_components(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", words: int = SHINGLE, posting_rows: int = POSTING_ROWS, with_root: bool = False) -> DataFrame:
    """(doc_id, fp, component_id) for every row; ``with_root`` adds the fingerprint ``of`` its component."""
    scratch = Scratch(docs.sparkSession)
    prints = scratch.keep(fingerprints(docs, id_col=id_col, text_col=text_col, words=words), "simhash-fp")
    nodes = scratch.keep(prints.groupBy("fp").agg(F.min("doc_id").alias("least")).select("fp", F.col("fp").alias("node"), "least"), "simhash-nodes")
    links = near_links(nodes, scratch, posting_rows=posting_rows)
    comps = connected_components(links, scratch)
    of_print = scratch.keep(nodes.join(comps, "node", "left").select("fp", "least", F.coalesce("component", "node").alias("of")), "simhash-of")
    stand_in = F.lit(1 << 62) + F.shiftrightunsigned(F.xxhash64("of"), 2)
    named = of_print.groupBy("of").agg(F.min("least").alias("least")).select("of", F.coalesce("least", stand_in).alias("component_id"))
    return prints.join(of_print.select("fp", "of"), "fp", "left").join(named, "of", "left").select("doc_id", "fp", "component_id", *(["of"] if with_root else []))


def first_rows(docs: DataFrame, grouped: DataFrame, with_node, id_col: str) -> DataFrame:
    """One row of ``docs`` for each group of ``grouped`` (doc_id, node, grp): smallest id, null ids last, then smallest node.

    ``with_node`` adds ``__node`` to rows of ``docs``; only rows whose id repeats or is null need it.
    """
    rank = F.struct(F.col("doc_id").isNull().alias("last"), F.col("doc_id").alias("doc_id"), F.col("node").alias("node"))
    best = grouped.groupBy("grp").agg(F.min(rank).alias("r")).select(F.col("r.doc_id").alias("__id"), F.col("r.node").alias("__of"))
    rows_of = grouped.groupBy(F.col("doc_id").alias("__of_id")).agg(F.count(F.lit(1)).alias("__rows"))
    best = Scratch(docs.sparkSession).keep(best.join(rows_of, F.col("__id").eqNullSafe(F.col("__of_id"))).drop("__of_id"), "first-rows")
    kept = docs.join(best.where("__rows = 1 and __id is not null"), docs[id_col] == F.col("__id"), "left_semi")
    unsure = best.where("__rows > 1 or __id is null")
    if not unsure.isEmpty():
        rows = with_node(docs.join(unsure, docs[id_col].eqNullSafe(F.col("__id")), "left_semi"))
        rows = rows.join(unsure, rows[id_col].eqNullSafe(F.col("__id")) & (F.col("__node") == F.col("__of")), "left_semi")
        kept = kept.unionAll(rows.dropDuplicates([id_col, "__node"]).drop("__node"))
    return kept


def keep_one_each(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", words: int = SHINGLE) -> DataFrame:
    """One row of ``docs`` for each component: that of the smallest id, null ids last, then of the smallest fingerprint."""
    comps = near_duplicate_components(docs, id_col=id_col, text_col=text_col, words=words, with_root=True)
    comps = Scratch(docs.sparkSession).keep(comps.select("doc_id", F.col("fp").alias("node"), F.col("of").alias("grp")), "simhash-components")
    return first_rows(docs, comps, lambda rows: _with_fingerprint(rows, text_col, words), id_col)


def op7_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contract query: fingerprints and components of all ``documents``."""
    out = near_duplicate_components(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return out.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
