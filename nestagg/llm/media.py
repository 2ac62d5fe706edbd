"""Media columns: payloads in archive files behind a custom data source.

Archives are directories of ``*.mar`` files.  A member is a mark, a small
checked header (id, raw length, stored length) and the stored bytes.  Behind the
members a file lists their offsets in checked pages, and ends in a checked
trailer with their number.  The ``media_archive`` source plans byte ranges over
those files from their sizes alone: a range owns the members that start in it,
and looks them up by halving over the pages, so a file of any size is read by
many tasks and no index is gathered on the driver.  Batches of payloads go
through Arrow.  A member, page or trailer that fails its check is read again by
its own offset, on a fresh handle, without disturbing its neighbours; if it
still fails, the read raises.  Every byte of a file is under a check and every
listed member is returned, so damage never loses a row in silence.  The writer
writes under a hidden name and renames on commit, so a failed task leaves
nothing that a reader would see.

Payloads are stored losslessly as 8-bit greyscale PNG, 64 samples to a row.

Nulls and ties: a null text is an empty one, whose payload is 64 zero bytes; a
null id is kept; repeated rows are members of their own; empty tables give empty
archives, which read as no rows.
"""

from __future__ import annotations

import hashlib
import struct
import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, InputPartition, WriterCommitMessage

from .scratch import new_path

ROW = 64
#: Format constant: begins every member.
SYNC = bytes.fromhex("9e6d41521a0af3c87b05d2e14f98b6a1")
_HEAD = "<qBIII"  # id, id is there, raw length, stored length, checksum of the stored bytes
_HEAD_SIZE = struct.calcsize(_HEAD)
HEAD_BYTES = len(SYNC) + _HEAD_SIZE + 4
#: Offsets of one page of the list, which ends in a checksum; the trailer has the list's place, the members and a checksum.
PAGE = 1024
_TAIL = "<QQ"
TAIL_BYTES = struct.calcsize(_TAIL) + 4 + len(SYNC)
BATCH_BYTES = 8 << 20
SPLIT_BYTES = 16 << 20
TRIES = 3


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def to_png(payload: bytes, level: int = 1) -> bytes:
    """A greyscale PNG of 64 columns; the payload is a positive multiple of 64 bytes."""
    rows = len(payload) // ROW
    raw = np.zeros((rows, ROW + 1), np.uint8)
    raw[:, 1:] = np.frombuffer(payload, np.uint8).reshape(rows, ROW)
    head = struct.pack(">IIBBBBB", ROW, rows, 8, 0, 0, 0, 0)
    return b"\x89PNG\r\n\x1a\n" + _chunk(b"IHDR", head) + _chunk(b"IDAT", zlib.compress(raw.tobytes(), level)) + _chunk(b"IEND", b"")


def from_png(data: bytes) -> bytes:
    """The samples of a PNG as ``to_png`` writes them; every chunk's checksum is verified."""
    if data[:8] != b"\x89PNG\r\n\x1a\n":
        raise ValueError("not a PNG")
    at, packed, rows, width = 8, [], 0, 0
    while at < len(data):
        (n,) = struct.unpack_from(">I", data, at)
        kind, body = data[at + 4 : at + 8], data[at + 8 : at + 8 + n]
        if zlib.crc32(kind + body) != struct.unpack_from(">I", data, at + 8 + n)[0]:
            raise ValueError("PNG chunk fails its checksum")
        if kind == b"IHDR":
            width, rows, depth, colour = struct.unpack(">IIBB", body[:10])
            if depth != 8 or colour != 0:
                raise ValueError("only 8-bit greyscale is stored here")
        elif kind == b"IDAT":
            packed.append(body)
        at += 12 + n
    grid = np.frombuffer(zlib.decompress(b"".join(packed)), np.uint8).reshape(rows, width + 1)
    if grid[:, 0].any():
        raise ValueError("only unfiltered rows are stored here")
    return grid[:, 1:].tobytes()


def pad(raw: bytes) -> bytes:
    return raw + bytes(-len(raw) % ROW or (0 if raw else ROW))


def _store(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri)


def member_bytes(row_id: int | None, raw_len: int, stored: bytes) -> bytes:
    head = struct.pack(_HEAD, row_id or 0, row_id is not None, raw_len, len(stored), zlib.crc32(stored))
    return SYNC + head + struct.pack("<I", zlib.crc32(head)) + stored


def parse_head(block: bytes) -> tuple[int | None, int, int, int] | None:
    """(id, raw length, stored length, checksum) or None where no intact header is."""
    if len(block) < HEAD_BYTES or block[: len(SYNC)] != SYNC:
        return None
    head = block[len(SYNC) : len(SYNC) + _HEAD_SIZE]
    if zlib.crc32(head) != struct.unpack_from("<I", block, len(SYNC) + _HEAD_SIZE)[0]:
        return None
    row_id, there, raw_len, n, crc = struct.unpack(_HEAD, head)
    return (row_id if there else None), raw_len, n, crc


def _again(store, path: str, what: str, offset: int, size: int, check, tries: int = TRIES):
    """``check`` of bytes read on a fresh handle, again until they pass (it gives None where they do not)."""
    why: Exception | None = None
    for _ in range(tries):
        try:
            with store.open_input_file(path) as f:
                f.seek(offset)
                got = check(f.read(size))
            if got is not None:
                return got
            why = OSError(f"{what} at {offset} of {path} fails its check")
        except OSError as e:
            why = e
    raise why


def parse_member(block: bytes) -> tuple[int | None, int, bytes] | None:
    """(id, raw length, stored bytes) of a whole member, or None where it fails its checks."""
    head = parse_head(block[:HEAD_BYTES])
    if head is None or head[2] != len(block) - HEAD_BYTES or zlib.crc32(block[HEAD_BYTES:]) != head[3]:
        return None
    return head[0], head[1], block[HEAD_BYTES:]


def read_member(store, path: str, offset: int, size: int, tries: int = TRIES) -> tuple[int | None, int, bytes]:
    """One member by its offset, read again on a fresh handle when it fails its checks."""
    return _again(store, path, "member", offset, size, parse_member, tries)


def list_bytes(offsets: list[int], at: int) -> bytes:
    """The list of members that begins at ``at``, and the trailer."""
    out = []
    for lo in range(0, len(offsets), PAGE):
        page = np.array(offsets[lo : lo + PAGE], "<u8").tobytes()
        out.append(page + struct.pack("<I", zlib.crc32(page)))
    tail = struct.pack(_TAIL, at, len(offsets))
    return b"".join([*out, tail, struct.pack("<I", zlib.crc32(tail)), SYNC])


class MemberList:
    """The offsets of one file's members, read by page."""

    def __init__(self, store, path: str):
        self.store, self.path = store, path
        self.size = store.get_file_info(path).size
        if self.size < TAIL_BYTES:
            raise OSError(f"{path} is cut short")
        self.at, self.n = _again(store, path, "trailer", self.size - TAIL_BYTES, TAIL_BYTES, self._tail)
        self.pages: dict[int, np.ndarray] = {}

    def _tail(self, block: bytes):
        k = struct.calcsize(_TAIL)
        if len(block) != TAIL_BYTES or block[k + 4 :] != SYNC or zlib.crc32(block[:k]) != struct.unpack_from("<I", block, k)[0]:
            return None
        at, n = struct.unpack(_TAIL, block[:k])
        return (at, n) if at + n * 8 + -(-n // PAGE) * 4 + TAIL_BYTES == self.size else None

    def page(self, k: int) -> np.ndarray:
        if k not in self.pages:
            n = min(PAGE, self.n - k * PAGE)

            def check(block):
                ok = len(block) == 8 * n + 4 and zlib.crc32(block[:-4]) == struct.unpack("<I", block[-4:])[0]
                return np.frombuffer(block[:-4], "<u8").astype(np.int64) if ok else None

            self.pages[k] = _again(self.store, self.path, "page", self.at + k * (8 * PAGE + 4), 8 * n + 4, check)
        return self.pages[k]

    def between(self, lo: int, hi: int):
        """(offset, size) of the members that start in [lo, hi), in order."""
        a, b = 0, -(-self.n // PAGE)
        while a < b:  # the first page whose last member starts at lo or later
            mid = (a + b) // 2
            a, b = (mid + 1, b) if self.page(mid)[-1] < lo else (a, mid)
        before = None
        for k in range(a, -(-self.n // PAGE)):
            for off in self.page(k).tolist():
                if before is not None:
                    yield before, off - before
                before = off if lo <= off < hi else None
                if off >= hi:
                    return
            self.pages.pop(k - 1, None)
        if before is not None:
            yield before, self.at - before


class Ranges(InputPartition):
    def __init__(self, parts: list[tuple[str, int, int]]):
        self.parts = parts


class ArchiveReader(DataSourceReader):
    def __init__(self, options: dict):
        self.uri = options["path"]
        self.split = int(options.get("splitBytes", SPLIT_BYTES))

    def partitions(self):
        from pyarrow import fs

        store, root = _store(self.uri)
        files = [x for x in store.get_file_info(fs.FileSelector(root, recursive=True, allow_not_found=True)) if x.is_file and x.base_name.endswith(".mar") and not x.base_name.startswith(("_", "."))]
        out, now, size = [], [], 0
        for x in sorted(files, key=lambda x: x.path):
            for lo in range(0, x.size, self.split):
                hi = min(lo + self.split, x.size)
                if now and size + hi - lo > self.split:
                    out.append(Ranges(now))
                    now, size = [], 0
                now.append((x.path, lo, hi))
                size += hi - lo
        return [*out, *([Ranges(now)] if now else [])] or [Ranges([])]

    def members(self, store, path: str, lo: int, hi: int):
        """(offset, id, raw length, stored bytes) of the members of a range, read in blocks of neighbours."""
        run: list[tuple[int, int]] = []

        def of(run):
            start = run[0][0]
            try:
                with store.open_input_file(path) as f:
                    f.seek(start)
                    block = f.read(run[-1][0] + run[-1][1] - start)
            except OSError:  # every member is then read on its own
                block = b""
            for off, size in run:
                got = parse_member(block[off - start : off - start + size]) or read_member(store, path, off, size)
                yield off, *got

        for off, size in MemberList(store, path).between(lo, hi):
            if run and off + size - run[0][0] > BATCH_BYTES:
                yield from of(run)
                run = []
            run.append((off, size))
        if run:
            yield from of(run)

    def read(self, partition):
        store, _ = _store(self.uri)
        rows, size = [], 0

        def flush():
            path, off, ids, raw, body = zip(*rows, strict=True)
            return pa.RecordBatch.from_arrays(
                [pa.array(path, pa.string()), pa.array(off, pa.int64()), pa.array(ids, pa.int64()), pa.array(raw, pa.int64()), pa.array(body, pa.binary())],
                names=["archive", "member_offset", "doc_id", "n_bytes", "media"],
            )

        for path, lo, hi in partition.parts:
            for off, row_id, raw, body in self.members(store, path, lo, hi):
                rows.append((path, off, row_id, raw, body))
                size += len(body)
                if size >= BATCH_BYTES:
                    yield flush()
                    rows, size = [], 0
        if rows:
            yield flush()


class Written(WriterCommitMessage):
    def __init__(self, names: list[tuple[str, str]]):
        self.names = names


class ArchiveWriter(DataSourceArrowWriter):
    """Rows of (doc_id, n_bytes, media)."""

    def __init__(self, options: dict):
        self.uri = options["path"]

    def write(self, iterator):
        store, root = _store(self.uri)
        store.create_dir(root, recursive=True)
        name = uuid.uuid4().hex
        hidden, final = f"{root}/_{name}.tmp", f"{root}/{name}.mar"
        with store.open_output_stream(hidden) as f:
            offsets, at = [], 0
            for batch in iterator:
                ids, raw, media = batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)
                for i, n, m in zip(ids, raw, media, strict=True):
                    offsets.append(at)
                    at += f.write(block := member_bytes(i, n, m.as_py())) or len(block)
            f.write(list_bytes(offsets, at))
        return Written([(hidden, final)])

    def commit(self, messages):
        store, _ = _store(self.uri)
        for m in messages:
            for hidden, final in m.names if m else []:
                store.move(hidden, final)

    def abort(self, messages):
        store, _ = _store(self.uri)
        for m in messages:
            for hidden, _ in m.names if m else []:
                store.delete_file(hidden)


class MediaArchive(DataSource):
    @classmethod
    def name(cls):
        return "media_archive"

    def schema(self):
        return "archive string, member_offset long, doc_id long, n_bytes long, media binary"

    def reader(self, schema):
        return ArchiveReader(dict(self.options))

    def writer(self, schema, overwrite):
        return ArchiveWriter(dict(self.options))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(MediaArchive)


def store_texts(docs: DataFrame, path: str, *, id_col: str = "doc_id", text_col: str = "text") -> None:
    """Write every whole text as a member of the archives under ``path``."""

    def encode(batches):
        for b in batches:
            n, media = [], []
            for t in b.column(1):
                raw = (t.as_py() or "").encode("utf-8")
                n.append(len(raw))
                media.append(to_png(pad(raw)))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(media, pa.binary())], names=["doc_id", "n_bytes", "media"])

    register(docs.sparkSession)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    rows.mapInArrow(encode, "doc_id long, n_bytes long, media binary").write.format("media_archive").mode("append").save(path)


def read_archive(spark: SparkSession, path: str, split_bytes: int = SPLIT_BYTES) -> DataFrame:
    register(spark)
    return spark.read.format("media_archive").option("splitBytes", str(split_bytes)).load(path)


def feature(payload: bytes) -> str:
    """A bright/dark map of an 8 x 8 grid, mean, deviation and byte entropy of the samples."""
    grid = np.frombuffer(payload, np.uint8).reshape(-1, ROW)
    rows = np.linspace(0, len(grid), 9).astype(int)
    cols = grid.reshape(len(grid), 8, 8).sum(axis=2, dtype=np.int64)
    acc = np.concatenate([np.zeros((1, 8), np.int64), np.cumsum(cols, axis=0)])
    size = np.maximum(np.diff(rows), 1)[:, None] * 8.0
    cells = (acc[rows[1:]] - acc[rows[:-1]]) / size
    mean = float(grid.mean())
    count = np.bincount(grid.ravel(), minlength=256)
    p = count[count > 0] / grid.size
    dark = np.packbits((cells > mean).ravel()).tobytes().hex()
    sd = float(np.sqrt((count * (np.arange(256) - mean) ** 2).sum() / grid.size))
    return f"{dark}:{mean:.3f}:{sd:.3f}:{float(-(p * np.log2(p)).sum()) + 0.0:.3f}"


def media_features(archive: DataFrame) -> DataFrame:
    """Digests and the feature of every member, from the bytes read back."""
    schema = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"

    def run(batches):
        for b in batches:
            cols = [[] for _ in range(6)]
            for m in b.column(2):
                data = m.as_py()
                payload = from_png(data)
                for c, v in zip(cols, (len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-ROW:]), len(data), hashlib.sha256(data).hexdigest(), feature(payload)), strict=True):
                    c.append(v)
            kinds = (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
            yield pa.RecordBatch.from_arrays(
                [b.column(0), b.column(1), *[pa.array(c, k) for c, k in zip(cols, kinds, strict=True)]],
                names=["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"],
            )

    return archive.select("doc_id", "n_bytes", "media").mapInArrow(run, schema)


def op3_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contract query: every text of ``documents`` stored as media and read back."""
    path = new_path(spark, "media")
    store_texts(spark.read.parquet(f"{sf_dir}/documents.parquet"), path)
    return media_features(read_archive(spark, path))
