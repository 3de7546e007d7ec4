import hashlib
import zlib

import pytest

from flatjoin.llm import media
from flatjoin.llm.common import shared_dir


def want(doc_id, text):
    raw = (text or "").encode()
    payload = raw + b" " * (max(192, -(-len(raw) // 192) * 192) - len(raw))
    return doc_id, len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:])


def test_image_round_trip():
    for raw in (b"", b"x", bytes(range(256)) * 9, b"y" * 192, b"z" * 193):
        payload = media.padded(raw)
        image = media.encode_png(payload)
        assert media.decode_png(image) == payload and len(payload) % 192 == 0
        width, height = (int.from_bytes(image[16 + 4 * k : 20 + 4 * k]) for k in range(2))
        assert (width, width * height) == (192, len(payload))
    with pytest.raises(ValueError):
        media.decode_png(image[:40] + b"?" + image[41:])


def test_messy_table(messy, empty):
    rows = media.media_columns(messy, range_bytes=5000).collect()
    assert sorted(map(str, (tuple(r)[:5] for r in rows))) == sorted(str(want(r["doc_id"], r["text"])) for r in messy.collect())
    by = {}
    for r in rows:
        by.setdefault(r["payload_sha256"], set()).add((r["media_bytes"], r["media_sha256"], r["feature"]))
    assert all(len(x) == 1 for x in by.values())
    assert media.media_columns(empty).collect() == []


@pytest.mark.parametrize("size", [700, 4096, 1 << 20])
def test_ranges_read_each_member_once(spark, documents, size):
    directory = shared_dir(spark, "ranges")
    n = sum(r["members"] for r in media.pack(documents.limit(60).repartition(2), directory).collect())
    found = media.read_archive(spark, directory, rangeBytes=size).collect()
    assert n == 60 == len({(r["path"], r["offset"]) for r in found}) == len(found) and not any(r["error"] for r in found)


def test_a_broken_member_leaves_the_others(spark, documents):
    directory = shared_dir(spark, "broken")
    written = media.pack(documents.limit(30).coalesce(1), directory).collect()
    path = written[0]["path"]
    good = media.read_archive(spark, directory).orderBy("offset").collect()
    with open(path, "r+b") as f:
        f.seek(good[7]["offset"] + media.SYNC + media.HEAD_SIZE + 3)
        f.write(b"!!!")
        f.seek(good[12]["offset"] + media.SYNC + 4)
        f.write(b"????")
    found = media.read_archive(spark, directory).orderBy("offset").collect()
    assert [k for k, r in enumerate(found) if r["error"]] == [7, 12] and len(found) == 30
    assert found[7]["tries"] == 3
    assert [bytes(r["media"]) for k, r in enumerate(found) if k not in (7, 12)] == [bytes(r["media"]) for k, r in enumerate(good) if k not in (7, 12)]


def test_a_failing_read_is_tried_again(tmp_path):
    directory = str(tmp_path)
    reader = media.MediaReader({"path": directory, "tries": 3})

    class Flaky:
        calls = 0

        def open_input_file(self, path):
            return open_at(path)

    image = media.encode_png(media.padded(b"hello"))
    import struct

    head = struct.pack(media.HEAD, 5, True, 5, len(image), zlib.crc32(image), 0)
    head = head[:-4] + struct.pack("<I", zlib.crc32(head[:-4]))
    body = b"s" * 16 + head + image

    class File:
        def __init__(self, fail):
            self.fail = fail

        def read_at(self, n, at):
            if self.fail:
                self.fail = False
                raise OSError("lost")
            return body[at : at + n]

        def __enter__(self):
            return self

        def __exit__(self, *a):
            return False

    def open_at(path):
        return File(False)

    row, _ = reader._member(Flaky(), File(True), "p", b"s" * 16, 0)
    assert row[2:4] == (5, 5) and row[5] == 2 and row[6] is None and media.decode_png(row[4]).startswith(b"hello")
