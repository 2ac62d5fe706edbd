"""Near-duplicates by shingle sets: groups linked by pairs at a Jaccard similarity of 0.8 or more.

A text is the set of its word shingles (five words; fewer words are one shingle).
Texts of one set are one node, named by a digest of the set.  Candidates come
from two sides.  SimHash fingerprints of the same shingles, linked at four
differing bits through the byte-position index with count filtering of
``simhash``, bring the closest texts together.  A pair at 0.8 differs by some ten
of 64 bits, beyond what shared byte positions guarantee, so 125 min-wise values
of the set in 25 bands of five bring the rest: nodes that agree in a band hang on
the smallest of them, so a band of any size gives a star and never its pairs.  A
pair at 0.8 misses all bands with probability (1 - 0.8**5)**25, about 5e-5.
Components of the candidate links are then verified: their sets meet in blocks of
some 2 MB, every pair of blocks in one task, and pairs not yet linked there are
compared on the sets themselves, after a bound by size.  So a link is always a
verified pair; a pair may only be missed as above, or where neither another pair
nor a chain of candidates leads to it.

Digests and shingle hashes have 64 bits; among 10**9 different sets 0.03 pairs
with one digest are expected.

Nulls and ties: null and blank texts have the empty set and are one node.  Of a
group the row of the smallest id stays (null ids last, then the smallest digest),
also where ids repeat.  An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .components import connected_components
from .scratch import Scratch
from .simhash import _LOWER, SEED, fingerprint, first_rows, near_links
from .textkit import few

WORDS = 5
ALIKE = 0.8
BANDS, ROWS = 25, 5
#: Bytes of ids up to which every task gets them; beyond, texts meet them in a merge join.
BROADCAST_BYTES = 32 << 20
#: Shingles of a block; a larger component is worked on in pairs of blocks.
BLOCK = 1 << 18
_RND = np.random.default_rng(SEED)
_MUL = _RND.integers(0, 1 << 63, BANDS * ROWS, np.uint64) * np.uint64(2) + np.uint64(1)
_ADD = _RND.integers(0, 1 << 63, BANDS * ROWS, np.uint64)
_MIX = np.uint64(0x9E3779B97F4A7C15)


def shingle_set(text: str | None, words: int = WORDS) -> np.ndarray:
    """The sorted hashes of the distinct shingles of one text."""
    tokens = (text or "").encode("utf-8").translate(_LOWER).split()
    if not tokens:
        return np.zeros(0, np.uint64)
    whole = b" ".join(tokens)
    m = len(tokens) - words + 1
    if m <= 1:
        return np.array([xxhash.xxh64_intdigest(whole, SEED)], np.uint64)
    gaps = np.flatnonzero(np.frombuffer(whole, np.uint8) == 0x20)
    starts = np.concatenate([[0], gaps + 1])[:m].tolist()
    ends = np.concatenate([gaps, [len(whole)]])[words - 1 :].tolist()
    digest = xxhash.xxh64_intdigest
    return np.unique(np.fromiter((digest(whole[a:b], SEED) for a, b in zip(starts, ends, strict=True)), np.uint64, m))


def node_of(hashes: np.ndarray) -> int:
    """The digest of a set, as a signed long."""
    return int(np.uint64(xxhash.xxh64_intdigest(hashes.tobytes(), SEED)).view(np.int64))


def band_keys(hashes: np.ndarray) -> np.ndarray:
    """One signed long for each band; none for the empty set."""
    if not len(hashes):
        return np.zeros(0, np.int64)
    least = np.full(BANDS * ROWS, np.iinfo(np.uint64).max, np.uint64)
    for lo in range(0, len(hashes), 4096):
        np.minimum(least, (hashes[None, lo : lo + 4096] * _MUL[:, None] + _ADD[:, None]).min(axis=1), out=least)
    key = np.arange(1, BANDS + 1, dtype=np.uint64) * _MIX
    for v in (least >> np.uint64(16)).reshape(BANDS, ROWS).T:
        key = (key ^ v) * _MIX
        key ^= key >> np.uint64(29)
    return key.view(np.int64)


def _with_node(rows: DataFrame, text_col: str, words: int) -> DataFrame:
    """The rows with the digest of their set in ``__node``."""
    at = rows.columns.index(text_col)

    def run(batches):
        for b in few(batches):
            ids = [node_of(shingle_set(t, words)) for t in b.column(at).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(ids, pa.int64())], names=[*b.schema.names, "__node"])

    return rows.mapInArrow(run, T.StructType([*rows.schema.fields, T.StructField("__node", T.LongType())]))


def linked(sets: list[np.ndarray], alike: float) -> np.ndarray:
    """For each set the first set of its group, groups being linked by all pairs at ``alike`` or more."""
    n = len(sets)
    label = np.arange(n)
    size = np.array([len(s) for s in sets])
    start = np.concatenate([[0], np.cumsum(size)])
    flat = np.concatenate(sets) if n else np.zeros(0, np.uint64)
    for p in range(n):
        near = np.minimum(size, size[p]) >= alike * np.maximum(size, size[p]) - 1e-9
        j = np.flatnonzero(near & (label != label[p]) & (np.arange(n) > p))
        if not len(j) or not size[p]:
            continue
        at = np.repeat(start[j] - np.concatenate([[0], np.cumsum(size[j])[:-1]]), size[j]) + np.arange(size[j].sum())
        h = flat[at]
        k = np.minimum(np.searchsorted(sets[p], h), size[p] - 1)
        both = np.bincount(np.repeat(np.arange(len(j)), size[j]), weights=sets[p][k] == h, minlength=len(j))
        hit = j[both >= alike * (size[p] + size[j] - both) - 1e-9]
        if len(hit):
            groups = np.unique(np.append(label[hit], label[p]))
            label[np.isin(label, groups)] = groups[0]
    return label


def verified_links(sets: DataFrame, alike: float, block: int = BLOCK) -> DataFrame:
    """(a, b) links between the nodes of each candidate group (grp, node, size, hashes) that connect all its pairs at ``alike`` or more."""
    held = sets.groupBy("grp").agg(F.ceil(F.sum("size") / block).cast("int").alias("blocks"))
    rows = sets.join(held, "grp").withColumn("mine", F.pmod(F.xxhash64("node"), F.col("blocks").cast("long")).cast("int"))
    others = F.filter(F.sequence(F.lit(0), F.col("blocks") - 1), lambda o: (F.col("blocks") == 1) | (o != F.col("mine")))
    pairs = F.transform(others, lambda o: F.struct(F.least(o, F.col("mine")).alias("i"), F.greatest(o, F.col("mine")).alias("j")))
    dealt = rows.withColumn("p", F.explode(pairs)).select("grp", F.col("p.i").alias("i"), F.col("p.j").alias("j"), "node", "hashes")
    dealt = dealt.repartition("grp", "i", "j").sortWithinPartitions("grp", "i", "j", "node")

    def compare(batches):
        now, nodes, sets = None, [], []

        def settle():
            first = np.array(nodes)[linked(sets, alike)]
            a = np.array(nodes)
            hit = a != first
            return pa.RecordBatch.from_arrays([pa.array(a[hit]), pa.array(first[hit])], names=["a", "b"])

        for b in batches:
            for g, i, j, node, hs in zip(*(b.column(c).to_pylist() for c in range(4)), b.column(4), strict=True):
                if (g, i, j) != now:
                    if now is not None:
                        yield settle()
                    now, nodes, sets = (g, i, j), [], []
                nodes.append(node)
                sets.append(hs.values.to_numpy().view(np.uint64))
        if now is not None:
            yield settle()

    return dealt.mapInArrow(compare, "a long, b long")


def _fingerprints(texts: pa.Array, words: int) -> pa.Array:
    return pa.array(np.array([fingerprint(t, words) for t in texts.to_pylist()], np.uint64).view(np.int64))


def _by_fingerprint(nodes: DataFrame, scratch: Scratch) -> DataFrame:
    """(a, b) links that connect nodes whose fingerprints differ in at most four bits."""
    stands = scratch.keep(nodes.groupBy("fp").agg(F.min("node").alias("stand")), "alike-stands")
    equal = nodes.join(stands, "fp").where("node <> stand").select(F.col("node").alias("a"), F.col("stand").alias("b"))
    near = scratch.keep(near_links(stands.select("fp", F.col("fp").alias("node")), scratch), "alike-near")
    a, b = stands.toDF("fa", "sa"), stands.toDF("fb", "sb")
    near = near.join(a, F.col("a") == F.col("fa")).join(b, F.col("b") == F.col("fb"))
    return equal.unionByName(near.select(F.greatest("sa", "sb").alias("a"), F.least("sa", "sb").alias("b")))


def groups(docs: DataFrame, scratch: Scratch, *, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, alike: float = ALIKE, block: int = BLOCK) -> DataFrame:
    """(doc_id, node, grp) for every row: the digest of its set and the group of the set."""

    def prints(batches):
        for b in few(batches):
            sets = [shingle_set(t, words) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([node_of(s) for s in sets], pa.int64()), pa.array([band_keys(s).tolist() for s in sets], pa.list_(pa.int64())), _fingerprints(b.column(1), words)],
                names=["doc_id", "node", "bands", "fp"],
            )

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    rows_printed = scratch.keep(rows.mapInArrow(prints, "doc_id long, node long, bands array<long>, fp long"), "alike-prints")
    # texts of one set may repeat shingles differently; the least fingerprint stands for them
    nodes = scratch.keep(rows_printed.groupBy("node").agg(F.first("bands").alias("bands"), F.min("fp").alias("fp")), "alike-nodes")
    posted = scratch.keep(nodes.select("node", F.explode("bands").alias("k")), "alike-bands")
    centre = posted.groupBy("k").agg(F.min("node").alias("b"), F.max("node").alias("top")).where("b < top").select("k", "b")
    banded = posted.join(scratch.keep(centre, "alike-centres").hint("merge"), "k").where("node <> b").select(F.col("node").alias("a"), "b")
    candidates = scratch.keep(banded.unionByName(_by_fingerprint(nodes.select("node", "fp"), scratch)).distinct(), "alike-candidates")
    maybe = scratch.keep(connected_components(candidates, scratch).toDF("node", "grp"), "alike-maybe")

    def hashes(batches):
        for b in few(batches):
            sets = [shingle_set(t, words) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [pa.array([node_of(s) for s in sets], pa.int64()), pa.array([len(s) for s in sets], pa.int64()), pa.array([s.view(np.int64) for s in sets], pa.list_(pa.int64()))], names=["node", "size", "hashes"]
            )

    # one row for each node in question, found by its id; rows of other sets under that id go by the digest
    one = scratch.keep(rows_printed.groupBy("node").agg(F.min("doc_id").alias("id")).join(maybe, "node", "left_semi").select("id").distinct(), "alike-ids")
    held = one.count() * 8
    texts = rows.join(one.hint("broadcast" if held <= BROADCAST_BYTES else "merge"), F.col("doc_id").eqNullSafe(F.col("id")), "left_semi")
    sets = texts.mapInArrow(hashes, "node long, size long, hashes array<long>").join(maybe, "node").dropDuplicates(["node"])
    links = verified_links(scratch.keep(sets, "alike-sets"), alike, block)
    found = scratch.keep(links, "alike-links")
    comps = connected_components(found, scratch).toDF("node", "grp")
    out = scratch.keep(rows_printed.select("doc_id", "node").join(comps, "node", "left").select("doc_id", "node", F.coalesce("grp", "node").alias("grp")), "alike-groups")
    scratch.drop("alike-ids", "alike-nodes", "alike-centres", "alike-stands", "alike-near", "alike-prints", "alike-bands", "alike-candidates", "alike-maybe", "alike-sets", "alike-links")
    return out


def keep_one_each(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, alike: float = ALIKE, block: int = BLOCK) -> DataFrame:
    """One row of ``docs`` for each group of texts alike."""
    grouped = groups(docs, Scratch(docs.sparkSession), id_col=id_col, text_col=text_col, words=words, alike=alike, block=block)
    return first_rows(docs, grouped, lambda rows: _with_node(rows, text_col, words), id_col)
