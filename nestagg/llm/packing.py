"""Best-fit packing by minimum bin slack.

Documents are tokenised, closed by an end id and, where longer than a sequence,
cut into full pieces behind one shorter first piece.  What packing needs is only
the histogram of piece lengths, which has as many entries as a sequence has
tokens, whatever the corpus holds.  For each bin a bitset subset-sum over the
lengths still available finds the fullest feasible combination around the
largest one left; it is removed as often as the histogram allows.  The resulting
plan is a short list of (length, rank range, first sequence, offset), and each
piece looks itself up by its rank among the pieces of its length.

Nulls and ties: a null text is an empty document (one end id); pieces of one
length are ranked by id and piece, repeated rows in any order; an empty table
gives an empty result.  A null id is kept as null.
"""

from __future__ import annotations

import base64
import re
import zlib
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .scratch import Scratch
from .textkit import pieces, ragged, span_hashes, word_bounds

SEQUENCE = 2048
END_ID = 0
#: Entries of a worker's unit cache, and bytes of units in it; beyond either the cache starts anew.
CACHE_UNITS = 1 << 19
CACHE_BYTES = 1 << 26
#: Bytes of texts that are cut into units at once.
PIECE_BYTES = 1 << 20
#: Bytes from which a unit is compared on its own.
LONG_UNIT = 256
#: Masks of the first 0 to 8 bytes of a little-endian word.
_FIRST = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)
_ODD_SPACE = re.compile("[\x1c-\x1f\x85\xa0  -     　]")


def vocabulary_path(name: str = "byte_bpe_50k.tiktoken") -> str:
    from nestagg import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _words(buf: np.ndarray) -> np.ndarray:
    """The eight bytes from every place of the buffer, as numbers."""
    return np.ndarray((len(buf) - 7,), "<u8", buf, 0, (1,))


class Slots:
    """Keys (not 0) and a number for each, by open addressing: lookups and insertions of many keys at once."""

    def __init__(self, most: int):
        size = 1 << (2 * most - 1).bit_length()
        self.mask = np.uint64(size - 1)
        self.keys, self.numbers = np.zeros(size, np.uint64), np.zeros(size, np.int32)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The number of each key, -1 for a key that is not held."""
        out = np.full(len(keys), -1, np.int64)
        live, slot = np.arange(len(keys)), keys & self.mask
        while len(live):
            held = self.keys[slot]
            hit = held == keys[live]
            out[live[hit]] = self.numbers[slot[hit]]
            on = ~hit & (held != 0)
            live, slot = live[on], (slot[on] + np.uint64(1)) & self.mask
        return out

    def add(self, keys: np.ndarray, numbers: np.ndarray) -> None:
        """Hold different keys that are not held yet."""
        live, slot = np.arange(len(keys)), keys & self.mask
        while len(live):
            free = self.keys[slot] == 0
            self.keys[slot[free]] = keys[live[free]]
            won = self.keys[slot] == keys[live]
            self.numbers[slot[won]] = numbers[live[won]]
            live, slot = live[~won], (slot[~won] + np.uint64(1)) & self.mask


class UnitTokenizer:
    """Byte-level BPE ids of many texts at once.

    The vocabulary's splitting pattern never joins characters across a word and
    the blank behind it, so a text is a row of units: a word with the one blank
    before it, or a single other blank.  Units repeat a lot: each piece of text
    is cut and hashed in numpy, and only units not seen before are encoded.
    Texts with runs of blanks or blanks outside ASCII are encoded whole.
    """

    def __init__(self, path: str):
        import tiktoken
        from nestagg._tokenizer_assets import PATTERN

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.encode = tiktoken.Encoding("units", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_ordinary
        self._reset()

    def _reset(self) -> None:
        self.units = 0
        self.known = Slots(CACHE_UNITS)
        self.ids = np.zeros(1 << 20, np.uint32)
        self.starts = np.zeros(CACHE_UNITS + 1, np.int64)
        # the bytes of every unit, to compare with what its hash finds
        self.bytes = np.zeros(1 << 20, np.uint8)
        self.byte_starts = np.zeros(CACHE_UNITS + 1, np.int64)

    def _learn(self, keys: np.ndarray, units: list[bytes]) -> None:
        """Encode units whose keys are new and different."""
        n, more = self.units, len(units)
        pool = np.frombuffer(b"".join(units), np.uint8)
        lo = int(self.byte_starts[n])
        if lo + len(pool) + 8 > len(self.bytes):
            self.bytes = np.concatenate([self.bytes, np.zeros(max(len(self.bytes) // 2, len(pool) + 8), np.uint8)])
        self.bytes[lo : lo + len(pool)] = pool
        self.byte_starts[n + 1 : n + 1 + more] = lo + np.cumsum([len(u) for u in units])
        encoded = [self.encode(u.decode("utf-8", "replace")) for u in units]
        ids = np.fromiter(chain.from_iterable(encoded), np.uint32)
        used = int(self.starts[n])
        if used + len(ids) > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros(max(len(self.ids) // 2, len(ids)), np.uint32)])
        self.ids[used : used + len(ids)] = ids
        self.starts[n + 1 : n + 1 + more] = used + np.cumsum([len(e) for e in encoded])
        self.known.add(keys, np.arange(n, n + more, dtype=np.int32))
        self.units = n + more

    def _mistaken(self, buf: np.ndarray, start: np.ndarray, end: np.ndarray, unit: np.ndarray) -> np.ndarray:
        """Which of the spans are not the bytes of the unit that their hash found, eight bytes at a time."""
        size, there = end - start, self.byte_starts[unit]
        bad = size != self.byte_starts[unit + 1] - there
        own, known = _words(np.concatenate([buf, np.zeros(8, np.uint8)])), _words(self.bytes)
        live = np.flatnonzero(~bad & (size <= LONG_UNIT))
        at = 0
        while len(live):
            left = size[live] - at
            differ = (own[start[live] + at] ^ known[there[live] + at]) & _FIRST[np.minimum(left, 8)]
            bad[live[differ != 0]] = True
            live = live[left > 8]
            at += 8
        for i in np.flatnonzero(~bad & (size > LONG_UNIT)).tolist():
            bad[i] = (buf[start[i] : end[i]] != self.bytes[there[i] : there[i] + size[i]]).any()
        return bad

    def __call__(self, buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all documents one after another, and offsets by document."""
        starts, ends, first = word_bounds(buf, offs)
        docs = len(offs) - 1
        owner = np.repeat(np.arange(docs), np.diff(first))
        begin = starts.copy()
        led = (starts > offs[owner]) & (buf[np.maximum(starts - 1, 0)] == 0x20)
        begin[led] -= 1
        # blanks that are no word's leading one are units of their own
        covered = np.zeros(len(buf) + 1, np.int32)
        covered[begin] += 1  # no place is begun or ended twice
        covered[ends] -= 1
        alone = np.flatnonzero(np.cumsum(covered[:-1]) == 0)
        u_start = np.concatenate([begin, alone])
        u_end = np.concatenate([ends, alone + 1])
        order = np.argsort(u_start, kind="stable")
        u_start, u_end = u_start[order], u_end[order]
        u_first = np.searchsorted(u_start, offs)
        blank = np.zeros(len(buf) + 1, bool)
        blank[1:] = (buf == 0x20) | ((buf >= 0x09) & (buf <= 0x0D))
        pair = np.flatnonzero(blank[1:-1] & blank[2:]) + 1
        whole = np.zeros(docs, bool)
        if len(pair):
            d = np.searchsorted(offs, pair, "right") - 1
            whole[d[pair > offs[d]]] = True
        raw = buf.tobytes()
        high = np.flatnonzero(buf >= 0x80)
        odd_docs = np.unique(np.searchsorted(offs, np.concatenate([high, np.flatnonzero((buf >= 0x1C) & (buf <= 0x1F))]), "right") - 1)
        for i in odd_docs:
            if not whole[i] and _ODD_SPACE.search(raw[offs[i] : offs[i + 1]].decode("utf-8", "replace")):
                whole[i] = True
        h = span_hashes(buf, u_start, u_end)
        keep = ~np.repeat(whole, np.diff(u_first))
        h, kept_start, kept_end = np.maximum(h[keep], 1), u_start[keep], u_end[keep]
        unit = self.known.find(h)
        new = np.flatnonzero(unit < 0)
        uniq, at, back = np.unique(h[new], return_index=True, return_inverse=True)
        if self.units + len(uniq) > CACHE_UNITS or len(uniq) and self.byte_starts[self.units] > CACHE_BYTES:
            self._reset()
            new = np.arange(len(h))
            uniq, at, back = np.unique(h, return_index=True, return_inverse=True)
        if len(uniq) > CACHE_UNITS:  # one huge document of mostly new words
            whole[:] = True
            keep[:] = False
            kept_start, kept_end, unit = kept_start[:0], kept_end[:0], unit[:0]
        elif len(uniq):
            base, at = self.units, new[at]
            self._learn(uniq, [raw[a:b] for a, b in zip(kept_start[at].tolist(), kept_end[at].tolist(), strict=True)])
            unit[new] = base + back
        wrong = self._mistaken(buf, kept_start, kept_end, unit)
        if wrong.any():  # two units of one hash: their documents are encoded whole
            whole[np.repeat(np.arange(docs), np.diff(u_first))[keep][wrong]] = True
        lens = self.starts[unit + 1] - self.starts[unit]
        ids = self.ids[ragged(self.starts[unit], lens)]
        kept_owner = np.repeat(np.arange(docs), np.diff(u_first))[keep]
        cut = np.concatenate([[0], np.cumsum(np.bincount(kept_owner, lens, docs)).astype(np.int64)])
        if not whole.any():
            return ids, cut
        out = []
        for i in range(docs):
            out.append(np.array(self.encode(raw[offs[i] : offs[i + 1]].decode("utf-8", "replace")), np.uint32) if whole[i] else ids[cut[i] : cut[i + 1]])
        return np.concatenate(out) if out else ids, np.concatenate([[0], np.cumsum([len(x) for x in out])])


def token_pieces(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", length: int = SEQUENCE, end_id: int = END_ID, path: str | None = None) -> DataFrame:
    """One row for each piece: doc_id, piece, start, length, ids_crc32."""
    path = path or vocabulary_path()
    schema = "doc_id long, piece int, start long, length int, ids_crc32 long"

    def run(batches):
        tokens = UnitTokenizer(path)
        for batch in batches:
            for lo, hi, buf, offs in pieces(batch.column(1), PIECE_BYTES):
                ids, at = tokens(buf, offs)
                rows, piece, start, size, crc = [], [], [], [], []
                for i in range(hi - lo):
                    own = np.append(ids[at[i] : at[i + 1]], np.uint32(end_id)).astype("<u4", copy=False)
                    a = 0
                    b = len(own) % length or min(length, len(own))
                    k = 0
                    while a < len(own):
                        rows.append(lo + i)
                        piece.append(k)
                        start.append(a)
                        size.append(b - a)
                        crc.append(zlib.crc32(own[a:b].tobytes()))
                        a, b, k = b, b + length, k + 1
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).take(pa.array(rows, pa.int64())), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(size, pa.int32()), pa.array(crc, pa.int64())],
                    names=["doc_id", "piece", "start", "length", "ids_crc32"],
                )

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, schema)


def fullest(counts: dict[int, int], space: int) -> list[int]:
    """Lengths, with repeats, that add up to the most that fits in ``space``; larger lengths first among equals.

    Bit s of a set says that some choice of the lengths so far adds up to s; a
    length that may be taken m times is added in doubling steps.
    """
    sums, steps = 1, []
    limit = (1 << (space + 1)) - 1
    goal = 1 << space
    for size in sorted((s for s, c in counts.items() if c > 0 and s <= space), reverse=True):
        left, take = min(counts[size], space // size), 1
        while left > 0:
            take = min(take, left)
            steps.append((size, take, sums))
            sums |= (sums << (size * take)) & limit
            left -= take
            take *= 2
        if sums & goal:
            break
    total = sums.bit_length() - 1
    chosen: list[int] = []
    for size, take, before in reversed(steps):
        if not (before >> total) & 1:
            chosen += [size] * take
            total -= size * take
    return sorted(chosen, reverse=True)


def pack_histogram(histogram: dict[int, int], capacity: int = SEQUENCE) -> list[tuple[int, list[int]]]:
    """Bins as (how many, lengths) from {length: how many}.

    Every step fixes the largest length left and fills the rest of the bin with
    the least slack, then repeats that bin while its lengths last, so the number
    of steps follows the number of lengths and not the number of pieces.
    """
    counts = {k: v for k, v in histogram.items() if v > 0}
    bins: list[tuple[int, list[int]]] = []
    while counts:
        top = max(counts)
        counts[top] -= 1
        combo = [top, *fullest(counts, capacity - top)]
        counts[top] += 1
        need: dict[int, int] = {}
        for s in combo:
            need[s] = need.get(s, 0) + 1
        times = min(counts[s] // m for s, m in need.items())
        for s, m in need.items():
            counts[s] -= m * times
            if not counts[s]:
                del counts[s]
        bins.append((times, combo))
    return bins


def lookup_table(bins: list[tuple[int, list[int]]]) -> dict[int, tuple[np.ndarray, ...]]:
    """For each length: rank where a slot group begins, members in a bin, first sequence and first offset, all sorted by rank."""
    rows: dict[int, list[tuple[int, int, int, int]]] = {}
    used: dict[int, int] = {}
    first = 0
    for times, combo in bins:
        at = 0
        i = 0
        while i < len(combo):
            size = combo[i]
            m = combo.count(size)
            rows.setdefault(size, []).append((used.get(size, 0), m, first, at))
            used[size] = used.get(size, 0) + m * times
            at += m * size
            i += m
        first += times
    return {s: tuple(np.array(c, np.int64) for c in zip(*r, strict=True)) for s, r in rows.items()}


def pack(tokens: DataFrame, capacity: int = SEQUENCE) -> DataFrame:
    """Adds sequence_id and offset to rows of (doc_id, piece, start, length, ...).

    ``tokens`` is read twice and should be a stored table.
    """
    spread = F.pmod(F.xxhash64("doc_id", "piece"), F.lit(1024))
    t = tokens.withColumn("__b", spread)
    counts = t.groupBy("length", "__b").agg(F.count(F.lit(1)).alias("__n"))
    ahead = Window.partitionBy("length").orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
    counts = counts.withColumn("__before", F.coalesce(F.sum("__n").over(ahead), F.lit(0)))
    histogram = {r["length"]: r["n"] for r in tokens.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}  # at most ``capacity`` rows
    table = lookup_table(pack_histogram(histogram, capacity))
    inside = Window.partitionBy("length", "__b").orderBy("doc_id", "piece")
    ranked = t.withColumn("__r", F.row_number().over(inside) - 1).join(counts.drop("__n"), ["length", "__b"])
    names = tokens.columns
    ranked = ranked.select(*names, (F.col("__before") + F.col("__r")).cast("long").alias("__rank"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in tokens.schema.fields) + ", sequence_id long, offset long"
    at_len = names.index("length")

    def run(batches):
        for b in batches:
            size, rank = b.column(at_len).to_numpy(), b.column(len(names)).to_numpy()
            seq, off = np.zeros(len(size), np.int64), np.zeros(len(size), np.int64)
            for s in np.unique(size):
                m = size == s
                begin, members, first, at = table[int(s)]
                k = np.searchsorted(begin, rank[m], "right") - 1
                d = rank[m] - begin[k]
                seq[m] = first[k] + d // members[k]
                off[m] = at[k] + (d % members[k]) * s
            yield pa.RecordBatch.from_arrays([*b.columns[: len(names)], pa.array(seq), pa.array(off)], names=[*names, "sequence_id", "offset"])

    return ranked.mapInArrow(run, schema)


def pack_documents(docs: DataFrame, capacity: int = SEQUENCE, **options) -> DataFrame:
    """Tokenise, cut and pack whole documents."""
    tokens = Scratch(docs.sparkSession).keep(token_pieces(docs, length=capacity, **options), "pack-pieces")
    return pack(tokens, capacity)


def op9_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contract query: all ``documents`` in sequences of 2048 tokens."""
    out = pack_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return out.withColumn("length", F.col("length").cast("long"))
