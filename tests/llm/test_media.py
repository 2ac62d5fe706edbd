import hashlib
import os
import random
import zlib

import pytest

from nestagg.llm import media as M


def padded(text):
    raw = (text or "").encode()
    n = max(1, -(-len(raw) // 64)) * 64
    return raw + bytes(n - len(raw))


def test_png_round_trip():
    rnd = random.Random(1)
    for n in (64, 128, 640, 64 * 333):
        p = rnd.randbytes(n)
        png = M.to_png(p)
        assert M.from_png(png) == p
        with pytest.raises(ValueError):
            M.from_png(png[:40] + bytes([png[40] ^ 1]) + png[41:])
    assert M.pad(b"") == bytes(64) and len(M.pad(b"x" * 64)) == 64 and len(M.pad(b"x" * 65)) == 128


@pytest.mark.parametrize("split", [50, 700, 1 << 20])
def test_every_member_once_for_any_split(spark, tmp_path, split):
    rnd = random.Random(2)
    rows = [(i, "".join(rnd.choice("abc é\n") for _ in range(rnd.randrange(900)))) for i in range(150)] + [(None, None), (7, "dup"), (7, "dup"), (999, "z" * 100000)]
    df = spark.createDataFrame([(a, b, a) for a, b in rows], "doc_id long, text string, media long").repartition(4)
    M.store_texts(df, f"file://{tmp_path}/a")
    got = M.media_features(M.read_archive(spark, f"file://{tmp_path}/a", split)).collect()
    want = sorted((str(i), len((t or "").encode()), len(padded(t)), hashlib.sha256(padded(t)).hexdigest(), zlib.crc32(padded(t)[-64:])) for i, t in rows)
    assert sorted((str(r.doc_id), r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) for r in got) == want


def archive(n):
    """Bytes of a file of n members, and their offsets."""
    blocks, offsets, at = [], [], 0
    for i in range(n):
        offsets.append(at)
        blocks.append(M.member_bytes(i, 5, bytes([i % 251]) * (i % 7)))
        at += len(blocks[-1])
    return b"".join(blocks) + M.list_bytes(offsets, at), offsets


def read_all(path, split):
    reader = M.ArchiveReader({"path": f"file://{path}", "splitBytes": str(split)})
    return [i for part in reader.partitions() for batch in reader.read(part) for i in batch.column(2).to_pylist()]


def test_any_flipped_bit_raises_and_others_stay_readable(tmp_path, monkeypatch):
    whole, offsets = archive(4)
    p = tmp_path / "x.mar"
    for bit in range(len(whole) * 8):
        bad = bytearray(whole)
        bad[bit // 8] ^= 1 << bit % 8
        p.write_bytes(bytes(bad))
        with pytest.raises(OSError):
            read_all(tmp_path, 1 << 20)
    bad = bytearray(whole)
    bad[offsets[1] + M.HEAD_BYTES - 2] ^= 8
    p.write_bytes(bytes(bad))
    store, _ = M._store(f"file://{tmp_path}")
    ends = [*offsets[1:], M.MemberList(store, str(p)).at]
    assert [M.read_member(store, str(p), offsets[i], ends[i] - offsets[i])[0] for i in (0, 2, 3)] == [0, 2, 3]
    for cut in range(len(whole)):
        p.write_bytes(whole[:cut])
        if cut:
            with pytest.raises(OSError):
                read_all(tmp_path, 1 << 20)


@pytest.mark.parametrize("n,split", [(5000, 1000), (5000, 1 << 20), (2048, 77777), (1, 10)])
def test_members_of_many_pages(tmp_path, n, split):
    (tmp_path / "x.mar").write_bytes(archive(n)[0])
    assert read_all(tmp_path, split) == list(range(n))


def test_a_member_misread_once_is_read_again(tmp_path):
    whole, offsets = archive(3)
    (tmp_path / "x.mar").write_bytes(whole)
    good, _ = M._store(f"file://{tmp_path}")

    class Flaky:
        """The first block of members comes with a header bit flipped."""

        spoiled = 0

        def __getattr__(self, name):
            return getattr(good, name)

        def open_input_file(self, path):
            f, outer = good.open_input_file(path), self

            class File:
                def __enter__(self):
                    return self

                def __exit__(self, *_):
                    f.close()

                def seek(self, x):
                    f.seek(x)

                def read(self, n):
                    got = bytearray(f.read(n))
                    if n > M.HEAD_BYTES * 2 and not outer.spoiled:
                        outer.spoiled = 1
                        got[offsets[1] + 20] ^= 1
                    return bytes(got)

            return File()

    flaky = Flaky()
    reader = M.ArchiveReader({"path": f"file://{tmp_path}"})
    got = [x[1] for x in reader.members(flaky, str(tmp_path / "x.mar"), 0, len(whole))]
    assert got == [0, 1, 2] and flaky.spoiled


def test_failed_writes_leave_nothing(tmp_path):
    w = M.ArchiveWriter({"path": f"file://{tmp_path}/y"})
    import pyarrow as pa

    batch = pa.RecordBatch.from_arrays([pa.array([1]), pa.array([3]), pa.array([b"abc"])], names=["doc_id", "n_bytes", "media"])
    m = w.write(iter([batch]))
    assert all(n.startswith("_") for n in os.listdir(tmp_path / "y"))
    w.abort([m])
    assert os.listdir(tmp_path / "y") == []


def test_empty_table(spark, tmp_path):
    M.store_texts(spark.createDataFrame([], "doc_id long, text string"), f"file://{tmp_path}/e")
    assert M.read_archive(spark, f"file://{tmp_path}/e").count() == 0
