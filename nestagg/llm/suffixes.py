"""Suffix-array dedup: repeated byte strings by merging Burrows-Wheeler transforms.

A start position is repeated when the 400 bytes from it also start elsewhere.

Dealing.  In every run of 240 bytes the smallest hash of its 96-byte grams (the
leftmost of equals) is an anchor that equal runs share at the same place.  Each
start position belongs to the anchor of its own run, so equal runs belong to
anchors of equal hash; anchors whose hash occurs once are done.  For the others a
context goes to the tasks of that hash: the 400 bytes (or what is left of the
document) from each start that belongs to the anchor.  Equal contexts are
combined, with a count and their least and greatest document, before the shuffle.

Merging.  A task works through its anchors in collections of bounded size.
Because equal runs lie equally around their anchor, a context is read as strings
of 40-byte symbols, one for each phase that has a start of its own, and 400
bytes are ten symbols.  The collection's strings are dealt to shards; each shard
sorts its own suffixes and keeps only its transform.  The merged order of all
suffixes is then found without sorting them again: an interleave vector that says which shard each row comes
from is refined symbol by symbol, each pass a stable bucket pass over the
transforms in the present order.  A border between rows that first appears in
pass k means a common prefix of k - 1 symbols; rows not parted after ten passes
are a repeated interval, and their starts are repeated.  The longest common
prefix of a document's starts is returned as ``longest_repeat``, in whole
symbols, from 240 bytes on, 400 meaning 400 or more.  A start's own context is
the only one that counts for it, so overlapping contexts of a document are no
repeats.

Passages.  Rows not parted after the symbols of 240 bytes, of two documents at
least, are shared starts.  The bytes that shared starts cover form stretches;
``shared_words`` is the number of whole words of the one that has most, if those
are 50 or more, else 0.  Stretches of different passages that overlap or touch
count as one.

An anchor with more than ``HOT`` distinct contexts is not merged, as they would
have to meet in one task: each of its runs gets a 128-bit digest, and an
aggregate that combines before the shuffle tells which occur again.

Nulls and ties: a null text is empty; a null id is kept; rows that repeat id and
text are repeats of each other, and go whole if they have 400 bytes; documents
that equal another as a whole are settled by their digest, and one of them goes
on as witness for the rest.  All words of such documents are shared.  An empty
table gives an empty result.
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .scratch import Scratch
from .textkit import _BYTE_CODE, _mix, pieces, powers

RUN = 400
#: Bytes of an anchor.  Short grams repeat by chance and deal contexts that share no run.
GRAM = 96
SYMBOL = 40
SHARDS = 4
#: Least common prefix that is reported, and least words of a shared passage.
REPORT = 240
WORDS = 50
#: Bytes of contexts that are merged at once; a larger anchor is merged phase by phase.
COLLECTION = 48 << 10
LARGE = 1 << 21
#: Distinct contexts of an anchor beyond which its runs are settled by an aggregate.
HOT = 4096
#: Contexts that are alone with their hash and need no merge, in a batch.
COPIES = 256
NULL_ID = -(1 << 63)
_PLACE = np.uint64((1 << 28) - 1)
_WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def gram_hashes(buf: np.ndarray, gram: int = GRAM) -> np.ndarray:
    n = len(buf) - gram + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    base = 0x9FB21C651E98DF25
    acc = np.zeros(len(buf) + 1, np.uint64)
    np.cumsum(_BYTE_CODE[buf] * powers(base, len(buf)), out=acc[1:])
    return _mix((acc[gram:] - acc[:-gram]) * powers(pow(base, -1, 1 << 64), n))


def window_least(v: np.ndarray, width: int) -> np.ndarray:
    """Least of v[p : p + width] for every p, by running minima of blocks."""
    n = len(v)
    if n < width:
        return np.zeros(0, v.dtype)
    pad = -n % width
    full = np.concatenate([v, np.full(pad, np.iinfo(v.dtype).max, v.dtype)]).reshape(-1, width)
    head = np.minimum.accumulate(full, axis=1).ravel()
    tail = np.minimum.accumulate(full[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(tail[: n - width + 1], head[width - 1 : n])


def anchors_of(buf: np.ndarray, offs: np.ndarray, run: int = RUN, gram: int = GRAM):
    """(document, hash, anchor, first start, starts) of every anchor; places are within the document."""
    h = gram_hashes(buf, gram)
    if len(buf) < run:
        return (np.zeros(0, np.int64),) * 5
    low = window_least((h >> np.uint64(28) << np.uint64(28)) | np.arange(len(h), dtype=np.uint64), run - gram + 1)
    q = (low & _PLACE).astype(np.int64)
    doc = np.repeat(np.arange(len(offs) - 1), np.diff(offs))[: len(q)]
    fits = np.arange(len(q)) + run <= offs[doc + 1]
    at = np.flatnonzero(fits)
    new = np.ones(len(at), bool)
    new[1:] = (q[at][1:] != q[at][:-1]) | (doc[at][1:] != doc[at][:-1])
    first = at[new]
    size = np.diff(np.concatenate([np.flatnonzero(new), [len(at)]]))
    d = doc[first]
    return d, h[q[first]].view(np.int64), q[first] - offs[d], first - offs[d], size


def stable_order(key: np.ndarray, top: int) -> np.ndarray:
    """Stable order of whole numbers up to ``top``, by one or more bucket passes over 16 bits."""
    order = np.argsort(key.astype(np.uint16), kind="stable")
    shift = 16
    while top >> shift:
        order = order[np.argsort((key[order] >> shift).astype(np.uint16), kind="stable")]
        shift += 16
    return order


def pair_ranks(first: np.ndarray, second: np.ndarray, top: int) -> tuple[np.ndarray, np.ndarray]:
    """(rank, order) of pairs of whole numbers up to ``top``; equal pairs share a rank, ranks start at 1."""
    order = stable_order(second, top)
    order = order[stable_order(first[order], top)]
    f, s = first[order], second[order]
    fresh = np.ones(len(order), np.int64)
    fresh[1:] = (f[1:] != f[:-1]) | (s[1:] != s[:-1])
    rank = np.empty(len(order), np.int64)
    rank[order] = np.cumsum(fresh)
    return rank, order


def symbol_ranks(buf: np.ndarray, width: int, at: np.ndarray | None = None) -> np.ndarray:
    """Order-preserving numbers, from 1, for equal ``width`` bytes at the given places of the buffer (all that fit), by bucket passes over their words."""
    n = len(buf) - width + 1
    if width % 8 or n <= 0:
        raise ValueError("symbols are a multiple of eight bytes and fit into the buffer")
    words = np.lib.stride_tricks.as_strided(buf, (len(buf) - 7, 8), (1, 1))
    eight = np.unique(np.ascontiguousarray(words).view(">u8").ravel().astype(np.uint64), return_inverse=True)[1].astype(np.int64) + 1
    at = np.arange(n) if at is None else at
    order = np.arange(len(at))
    for k in range(width - 8, -1, -8):
        order = order[stable_order(eight[at[order] + k], int(eight.max()))]
    fresh = np.ones(len(at), np.int64)
    fresh[1:] = np.any([np.diff(eight[at[order] + k]) != 0 for k in range(0, width, 8)], axis=0)
    rank = np.empty(len(at), np.int64)
    rank[order] = np.cumsum(fresh)
    return rank


def sort_suffixes(sym: np.ndarray, nxt: np.ndarray, depth: int) -> np.ndarray:
    """Rows of a shard in order of their first ``depth`` symbols, by prefix doubling; nxt is -1 behind a last symbol."""
    n = len(sym)
    top = max(int(sym.max(initial=0)), n)
    rank = np.append(sym.astype(np.int64), 0)
    jump = np.append(nxt, n)
    jump[jump < 0] = n
    order, k = stable_order(rank[:n], top), 1
    while k < depth:
        rank[:n], order = pair_ranks(rank[:n], rank[jump[:n]], top)
        if n and rank[order[-1]] == n:
            break
        jump = jump[jump]
        k *= 2
    return order


def merge_transforms(transforms: list[np.ndarray], ends: list[int], depth: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Interleave several transforms by refinement.

    A transform lists, for each row in suffix order, the symbol before it (0 for
    none); the first ``ends[s]`` rows of shard s are the empty suffixes of its
    strings.  Returns, in merged order, the shard of each row, the number of its
    block (equal first ``depth`` symbols) and the common prefix with the row
    before (``depth`` where it is at least that).
    """
    before = np.concatenate(transforms)
    n, top = len(before), int(before.max(initial=0))
    small = before.astype(np.uint16) if top < 65536 else before.astype(np.uint32)
    z = np.repeat(np.arange(len(transforms), dtype=np.uint8), [len(t) for t in transforms])
    z_ends = np.repeat(np.arange(len(transforms), dtype=np.uint8), ends)
    m = len(z_ends)
    block = np.zeros(n, np.int32)
    lcp = np.full(n, depth, np.int32)
    lcp[:1] = 0
    seen = np.zeros(n, bool)
    seen[:1] = True
    c = np.empty(n, small.dtype)
    border = np.ones(n, bool)
    for k in range(depth):
        c[np.argsort(z, kind="stable")] = small
        order = stable_order(c, top)[m:]
        z = np.concatenate([z_ends, z[order]])
        cs, bs = c[order], block[order]
        border[m + 1 :] = (cs[1:] != cs[:-1]) | (bs[1:] != bs[:-1])
        fresh = border & ~seen
        lcp[fresh] = k
        seen |= fresh
        block = np.cumsum(border, dtype=np.int32) - 1
        if block[-1] == n - 1:
            break
    return z, block, lcp


def merged_starts(contexts: list[bytes], place: list[int], *, run: int = RUN, symbol: int = SYMBOL, shards: int = SHARDS, phase: int | None = None, own: list[int] | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(context, start, common prefix with the row before, in symbols, ``run // symbol`` at most) in merged order.

    ``place`` is where a context's anchor lies in it; a string never crosses contexts.  With ``own``, only the strings
    that have a start below it take part.
    """
    depth = run // symbol
    lengths = np.array([len(c) for c in contexts])
    buf = np.frombuffer(b"".join(contexts), np.uint8)
    if not len(buf) or lengths.max() < symbol:
        return (np.zeros(0, np.int64),) * 3
    offs = np.concatenate([[0], np.cumsum(lengths)])
    at = np.arange(len(buf) - symbol + 1)
    which = np.repeat(np.arange(len(contexts)), lengths)[: len(at)]
    x = at - offs[which]
    string = (x - np.array(place)[which]) % symbol
    keep = x + symbol <= lengths[which]
    if phase is not None:
        keep &= string == phase
    if own is not None:
        keep &= x % symbol < np.array(own)[which]
    keep = np.flatnonzero(keep)
    if not len(keep):
        return (np.zeros(0, np.int64),) * 3
    sym = symbol_ranks(buf, symbol, keep)
    which, x, string = which[keep], x[keep], string[keep]
    string = which * symbol + string
    spot = np.full(len(buf) + symbol, -1, np.int64)
    spot[keep] = np.arange(len(keep))
    nxt = spot[keep + symbol]
    nxt[x + 2 * symbol > lengths[which]] = -1
    prev = np.zeros(len(sym), np.int64)
    has = nxt >= 0
    prev[nxt[has]] = sym[has]
    transforms, ends, rows_of, shard = [], [], [], which % shards
    local = np.full(len(sym) + 1, -1, np.int64)
    for s in range(shards):
        mine = np.flatnonzero(shard == s)
        local[mine] = np.arange(len(mine))
        rows = mine[sort_suffixes(sym[mine], local[nxt[mine]], depth)]
        last = mine[nxt[mine] < 0]  # the empty suffix of each string comes first
        transforms.append(np.concatenate([sym[last], prev[rows]]))
        ends.append(len(last))
        rows_of.append(rows)
    z, _, lcp = merge_transforms(transforms, ends, depth)
    m = sum(ends)
    z, lcp = z[m:], lcp[m:]
    # the k-th row of a shard in the merged order is the k-th of its own order
    merged = np.empty(len(z), np.int64)
    for s in range(shards):
        merged[z == s] = rows_of[s]
    lcp[:1] = 0
    return which[merged], x[merged], lcp


def _per_context(which: np.ndarray, x: np.ndarray, values: np.ndarray, own: list[int]) -> list[np.ndarray]:
    """Values of own starts, dealt to their contexts."""
    cut = np.concatenate([[0], np.cumsum(own)]).astype(np.int64)
    flat = np.zeros(cut[-1], values.dtype)
    flat[cut[which] + x] = values
    return np.split(flat, cut[1:-1])


def common_prefixes(contexts: list[bytes], place: list[int], own: list[int], *, run: int = RUN, symbol: int = SYMBOL, shards: int = SHARDS, phase: int | None = None) -> list[np.ndarray]:
    """For each context and own start, the longest prefix in symbols (``run // symbol`` at most) that it shares with
    another start of its phase, own or not."""
    which, x, lcp = merged_starts(contexts, place, run=run, symbol=symbol, shards=shards, phase=phase)
    best = np.maximum(lcp, np.append(lcp[1:], 0)).astype(np.int32)
    wanted = x < np.array(own)[which]
    return _per_context(which[wanted], x[wanted], best[wanted], own)


def own_prefixes(contexts: list[bytes], place: list[int], own: list[int], low: list[int], high: list[int], *, least: int = REPORT, **how) -> tuple[np.ndarray, np.ndarray]:
    """For the own starts of all contexts, in a row: the longest prefix in symbols shared with another own start, and
    whether their ``least`` bytes are shared by different documents; ``low`` and ``high`` bound those of a context."""
    cut = np.concatenate([[0], np.cumsum(own)]).astype(np.int64)
    best, shared = np.zeros(cut[-1], np.int32), np.zeros(cut[-1], bool)
    which, x, lcp = merged_starts(contexts, place, own=own, **how)
    mine = np.flatnonzero(x < np.array(own)[which])
    if len(mine):
        # common prefix with the own row before: the least over the rows between
        lcp = np.minimum.reduceat(lcp[: mine[-1] + 1], np.concatenate([[0], mine[:-1] + 1]))
        lcp[0] = 0
        which, x = which[mine], x[mine]
        fresh = lcp < least // how.get("symbol", SYMBOL)
        first, block = np.flatnonzero(fresh), np.cumsum(fresh) - 1
        across = np.minimum.reduceat(np.array(low, np.int64)[which], first) != np.maximum.reduceat(np.array(high, np.int64)[which], first)
        best[cut[which] + x] = np.maximum(lcp, np.append(lcp[1:], 0))
        shared[cut[which] + x] = across[block]
    return best, shared


def _anchor_rows(least: int):
    def go(batches):
        for batch in batches:
            for lo, _hi, buf, offs in pieces(batch.column(2)):
                d, h, q, p, n = anchors_of(buf, offs, least)
                owner = pa.array(lo + d)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(h), batch.column(0).take(owner), batch.column(1).take(owner), pa.array(q.astype(np.int32)), pa.array(p.astype(np.int32)), pa.array(n.astype(np.int32))],
                    names=["h", "id", "dg", "q", "p", "n"],
                )

    return go


def _context_rows(run: int):
    """Input (id, dg, text, anchors): the bytes around each anchor."""

    def go(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                raw = (batch.column(2)[i].as_py() or "").encode("utf-8")
                a = batch.column(3)[i].values
                # rows that repeat id and text carry the same anchors more than once
                once = pa.array(np.unique(a.field(2).to_numpy(), return_index=True)[1])
                h, q, p, n = (a.field(k).take(once) for k in range(4))
                ps, ns = p.to_pylist(), n.to_pylist()
                own = pa.array([raw[x : x + k - 1 + run] for x, k in zip(ps, ns, strict=True)], pa.binary())
                one = pa.array(np.full(len(ps), i))
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).take(one), batch.column(1).take(one), p, h, pa.array((q.to_numpy() - p.to_numpy()).astype(np.int32)), n, own], names=["id", "dg", "p", "h", "rel", "own", "ctx"]
                )

    return go


def _intervals(mask: np.ndarray, cut: np.ndarray) -> tuple[pa.ListArray, pa.ListArray]:
    """First places and places behind the last of the runs of a mask, by the parts that ``cut`` bounds."""
    edge = np.zeros(len(mask) + 1, bool)
    edge[cut] = True
    begin, end = mask.copy(), mask.copy()
    begin[1:] &= ~mask[:-1] | edge[1:-1]
    end[:-1] &= ~mask[1:] | edge[1:-1]
    a, b = np.flatnonzero(begin), np.flatnonzero(end) + 1
    part = np.searchsorted(cut, a, side="right") - 1
    offsets = pa.array(np.searchsorted(part, np.arange(len(cut))), pa.int32())
    return tuple(pa.ListArray.from_arrays(offsets, pa.array((v - cut[part]).astype(np.int32))) for v in (a, b))


_FOUND = "h long, rel int, own int, ck string, a array<int>, b array<int>, u array<int>, v array<int>, longest int"


def _merge_rows(run: int, least: int, collection: int, large: int):
    """Input (h, rel, own, ctx, c, low, high) in order of h: of each distinct context the repeated starts (a to b), the
    starts that documents share (u to v) and the longest common prefix."""

    depth = run // SYMBOL

    def found(rows, merge: bool):
        ctx, rel, own, low, high = ([r[k] for r in rows] for k in (3, 1, 2, 5, 6))
        cut = np.concatenate([[0], np.cumsum(own)]).astype(np.int64)
        best, across = np.zeros(cut[-1], np.int32), np.zeros(cut[-1], bool)
        if merge:
            for phase in range(SYMBOL) if sum(map(len, ctx)) > large else (None,):
                got, other = own_prefixes(ctx, rel, own, low, high, least=least, run=run, phase=phase)
                np.maximum(best, got, out=best)
                np.logical_or(across, other, out=across)
        longest = np.maximum.reduceat(best, cut[:-1]) * SYMBOL
        again = best >= depth
        for i, (_, _, n, text, c, lo, hi) in enumerate(rows):
            if c > 1:
                again[cut[i] : cut[i] + n] = np.arange(n) + run <= len(text)
                longest[i] = min(run, len(text)) // SYMBOL * SYMBOL
            if lo != hi:
                across[cut[i] : cut[i + 1]] = True
        lists = [*_intervals(again, cut), *_intervals(across, cut)]
        ck = pa.array([hashlib.md5(t).hexdigest() for t in ctx], pa.string())
        cols = [pa.array([r[0] for r in rows], pa.int64()), *(pa.array(v, pa.int32()) for v in (rel, own)), ck, *lists, pa.array(longest.astype(np.int32))]
        out = pa.RecordBatch.from_arrays(cols, names=["h", "rel", "own", "ck", "a", "b", "u", "v", "longest"])
        # a repeated start or one that documents share has least bytes in common
        return out.filter(pa.array(longest >= least))

    def go(batches):
        group, waiting, copies, size, now = [], [], [], 0, None

        def close():
            nonlocal size
            if len(group) > 1:
                waiting.extend(group)
                size += sum(len(r[3]) for r in group)
            elif group and group[0][4] > 1:
                copies.append(group[0])
            group.clear()

        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if row[0] != now:
                    close()
                    if size >= collection:
                        yield found(waiting, True)
                        waiting, size = [], 0
                    if len(copies) >= COPIES:
                        yield found(copies, False)
                        copies = []
                now = row[0]
                group.append(row)
        close()
        if waiting:
            yield found(waiting, True)
        if copies:
            yield found(copies, False)

    return go


def _run_rows(run: int, least: int):
    """Input (h, rel, own, ctx, c, low, high): a digest of every own run, for each length k in symbols from ``least`` on."""

    def go(batches):
        for batch in batches:
            for h, rel, own, ctx, c, low, high in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                at = [(k, x) for k in range(least, run + 1, SYMBOL) for x in range(max(min(own, len(ctx) - k + 1), 0))]
                g = np.frombuffer(b"".join(hashlib.blake2b(ctx[x : x + k], digest_size=16).digest() for k, x in at), np.int64).reshape(-1, 2)
                same = lambda v, kind: pa.array([v] * len(at), kind)  # noqa: E731, B023
                yield pa.RecordBatch.from_arrays(
                    [same(h, pa.int64()), same(rel, pa.int32()), same(own, pa.int32()), same(hashlib.md5(ctx).hexdigest(), pa.string()), pa.array(g[:, 0]), pa.array(g[:, 1])]
                    + [pa.array([y[j] for y in at], pa.int32()) for j in (0, 1)] + [same(v, pa.int64()) for v in (c, low, high)],
                    names=["h", "rel", "own", "ck", "g1", "g2", "k", "x", "c", "low", "high"],
                )

    return go


def _by_digest(dealt: DataFrame, run: int, least: int, scratch: Scratch) -> DataFrame:
    """What ``_merge_rows`` finds, for contexts of anchors that too many contexts share."""
    runs = dealt.mapInArrow(_run_rows(run, least), "h long, rel int, own int, ck string, g1 long, g2 long, k int, x int, c long, low long, high long")
    runs = scratch.keep(runs, "bytes-hot-runs")
    again = runs.groupBy("k", "g1", "g2").agg(F.sum("c").alias("n"), (F.min("low") != F.max("high")).alias("across")).where("n > 1").drop("n")
    again = scratch.keep(again, "bytes-hot-again")
    starts = lambda when: F.collect_list(F.when(when, F.col("x")))
    hit = runs.join(again, ["k", "g1", "g2"]).groupBy("h", "rel", "own", "ck")
    hit = hit.agg(starts(F.col("k") == run).alias("a"), starts((F.col("k") == least) & F.col("across")).alias("u"), F.max("k").alias("longest"))
    behind = lambda name: F.transform(name, lambda x: x + 1)
    hit = scratch.keep(hit.select("h", "rel", "own", "ck", "a", behind("a").alias("b"), "u", behind("u").alias("v"), "longest"), "bytes-hot")
    scratch.drop("bytes-hot-runs", "bytes-hot-again")
    return hit


def _covered(starts: pa.StructArray, size: int, run: int) -> list[int]:
    """First byte and byte behind the last of every stretch that the runs of these starts cover, flat."""
    mark = np.zeros(size + 1, np.int32)
    np.add.at(mark, starts.field(0).to_numpy(), 1)
    np.add.at(mark, starts.field(1).to_numpy() - 1 + run, -1)
    return np.flatnonzero(np.diff(np.concatenate([[0], (np.cumsum(mark[:-1]) > 0).view(np.int8), [0]]))).tolist()


def whole_words(raw: bytes, a: int, b: int) -> int:
    """Words that lie in raw[a:b] from their first byte to their last."""
    words = [m.span() for m in _WORD.finditer(raw, a, b)]
    cut_first = a > 0 and words and words[0][0] == a and _WORD.match(raw, a - 1, a) is not None
    cut_last = b < len(raw) and words and words[-1][1] == b and _WORD.match(raw, b, b + 1) is not None
    return max(len(words) - bool(cut_first) - bool(cut_last), 0)


def _cut_rows(run: int, least: int, words: int):
    """Input (id, text, whole, starts, shared, longest): byte counts, what is left and what other documents have as well."""

    def go(batches):
        for batch in batches:
            n, gone, spans, sha, edges, longest, passage = [], [], [], [], [], [], []
            for i in range(batch.num_rows):
                raw = (batch.column(1)[i].as_py() or "").encode("utf-8")
                whole, starts, shared = batch.column(2)[i].as_py(), batch.column(3)[i], batch.column(4)[i]
                edge: list[int] = []
                if whole and len(raw) >= run:
                    edge = [0, len(raw)]
                elif starts.is_valid and len(starts):
                    edge = _covered(starts.values, len(raw), run)
                stretch: list[int] = []
                if whole and len(raw) >= least:
                    stretch = [0, len(raw)]
                elif shared.is_valid and len(shared):
                    stretch = _covered(shared.values, len(raw), least)
                at, kept = 0, []
                for a, b in zip(edge[::2], edge[1::2], strict=True):
                    kept.append(raw[at:a])
                    at = b
                kept.append(raw[at:])
                left = b"".join(kept)
                n.append(len(raw))
                gone.append(len(raw) - len(left))
                spans.append(len(edge) // 2)
                sha.append(hashlib.sha256(left).hexdigest())
                edges.append(edge)
                most = min(len(raw), run) if whole else batch.column(5)[i].as_py() or 0
                longest.append(most if most >= least else 0)
                most = max((whole_words(raw, a, b) for a, b in zip(stretch[::2], stretch[1::2], strict=True)), default=0)
                passage.append(most if most >= words else 0)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), *(pa.array(v, pa.int64()) for v in (n, gone, spans)), pa.array(sha, pa.string()), *(pa.array(v, pa.int64()) for v in (longest, passage)), pa.array(edges, pa.list_(pa.int64()))],
                names=["id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "longest_repeat", "shared_words", "spans"],
            )

    return go


def repeated_bytes(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", run: int = RUN, least: int = REPORT, words: int = WORDS, collection: int = COLLECTION, large: int = LARGE, hot: int = HOT
) -> DataFrame:
    """Per row: doc_id, n_bytes, n_removed, n_spans, kept_sha256, longest_repeat, shared_words and spans (flat list of first byte, byte behind the last)."""
    if run % SYMBOL or least % SYMBOL or not GRAM + SYMBOL <= least <= run:
        raise ValueError(f"run and least must be multiples of {SYMBOL}, least at least {GRAM + SYMBOL} and run no less")
    scratch = Scratch(docs.sparkSession)
    rows = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NULL_ID)).alias("id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    rows = rows.withColumn("dg", F.xxhash64("text"))
    prints = rows.groupBy("dg", F.md5(F.col("text").cast("binary")).alias("m")).agg(F.min("id").alias("low"), F.count(F.lit(1)).alias("c"))
    # a digest that two different texts share settles nothing
    prints = prints.groupBy("dg").agg(F.max("low").alias("low"), F.sum("c").alias("c"), F.count(F.lit(1)).alias("texts")).where("c > 1 and texts = 1").select("dg", "low")
    prints = scratch.keep(prints, "bytes-copies")
    anchors = rows.select("id", "dg", "text").mapInArrow(_anchor_rows(least), "h long, id long, dg long, q int, p int, n int")
    anchors = scratch.keep(anchors.join(prints, "dg", "left").where("low is null or id = low").drop("low"), "bytes-anchors")
    # written, so that both sides of the join are plain exchanges and a very common anchor can be split
    often = scratch.keep(anchors.groupBy("h").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("h"), "bytes-often")
    held = scratch.keep(anchors.join(often, "h", "left_semi").groupBy("id", "dg").agg(F.collect_list(F.struct("h", "q", "p", "n")).alias("anchors")), "bytes-held")
    scratch.drop("bytes-anchors", "bytes-often")
    texts = rows.join(held, ["id", "dg"]).select("id", "dg", "text", "anchors")
    contexts = scratch.keep(texts.mapInArrow(_context_rows(run), "id long, dg long, p int, h long, rel int, own int, ctx binary"), "bytes-contexts")
    scratch.drop("bytes-held")
    who = F.xxhash64("id", "dg")
    dealt = contexts.groupBy("h", "rel", "own", "ctx").agg(F.count(F.lit(1)).alias("c"), F.min(who).alias("low"), F.max(who).alias("high"))
    dealt = scratch.keep(dealt, "bytes-dealt")
    many = scratch.keep(dealt.groupBy("h").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > hot).select("h"), "bytes-many")
    found = dealt.join(many, "h", "left_anti").repartition("h").sortWithinPartitions("h").mapInArrow(_merge_rows(run, least, collection, large), _FOUND)
    if not many.isEmpty():
        found = found.unionByName(_by_digest(dealt.join(many, "h", "left_semi"), run, least, scratch))
    found = scratch.keep(found, "bytes-found")
    scratch.drop("bytes-dealt", "bytes-many", "bytes-hot")
    places = contexts.select("id", "dg", "p", "h", "rel", "own", F.md5("ctx").alias("ck")).join(found, ["h", "rel", "own", "ck"])
    placed = lambda a, b: F.zip_with(a, b, lambda x, y: F.struct((x + F.col("p")).alias("a"), (y + F.col("p")).alias("b")))
    places = places.select("id", "dg", "longest", placed("a", "b").alias("s"), placed("u", "v").alias("t"))
    starts = places.groupBy("id", "dg").agg(F.flatten(F.collect_list("s")).alias("starts"), F.flatten(F.collect_list("t")).alias("shared"), F.max("longest").alias("longest"))
    starts = scratch.keep(starts, "bytes-starts")
    scratch.drop("bytes-contexts", "bytes-found")
    final = rows.join(starts, ["id", "dg"], "left").join(prints, "dg", "left")
    final = final.select("id", "text", F.col("low").isNotNull().alias("whole"), "starts", "shared", "longest")
    out = final.mapInArrow(_cut_rows(run, least, words), "id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, longest_repeat long, shared_words long, spans array<long>")
    return out.withColumn("doc_id", F.when(F.col("id") != NULL_ID, F.col("id"))).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "longest_repeat", "shared_words", "spans")


def op10_suffixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contract query: repeated 400-byte strings of all ``documents``."""
    return repeated_bytes(spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("spans")
