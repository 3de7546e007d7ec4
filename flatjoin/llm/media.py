"""Media columns: texts as lossless images in archives, read by a custom Spark data source.

``pack`` writes each payload as an 8-bit grayscale PNG member of an archive file. The source
``media_archive`` plans byte-range partitions over the files of an archive directory, finds
the members that begin in its range by the file's sync marker, streams them as Arrow batches
and retries each member on its own by its offset; a member that stays unreadable becomes a
row with an error, the others are not touched. Files are written under a temporary name and
moved, so a repeated task leaves one file. Paths may name any file system that
``pyarrow.fs`` opens.

Defined cases: a null text is empty and gives one row of spaces; null and repeated ids
are kept; an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from .common import batches_of, raw_texts, shared_dir

WIDTH = 192
SYNC = 16
HEAD = "<qBqIII"  # id, id is set, unpadded bytes, member bytes, member crc, crc of this head
HEAD_SIZE = struct.calcsize(HEAD)
FILE_MAGIC = b"FJMEDIA1"
PNG = b"\x89PNG\r\n\x1a\n"
MEMBER_SCHEMA = (
    "path string, offset bigint, member_id bigint, unpadded bigint, media binary, tries int, error string"
)


# --- the image format -----------------------------------------------------------------------


def _chunk(kind: bytes, data: bytes) -> bytes:
    return struct.pack(">I", len(data)) + kind + data + struct.pack(">I", zlib.crc32(kind + data))


def padded(raw: bytes, width: int = WIDTH) -> bytes:
    return raw.ljust(max(width, -(-len(raw) // width) * width), b" ")


def encode_png(payload: bytes, width: int = WIDTH, level: int = 1) -> bytes:
    """Grayscale image with a sample for each byte, rows unfiltered."""
    rows = len(payload) // width
    grid = np.zeros((rows, width + 1), dtype=np.uint8)
    grid[:, 1:] = np.frombuffer(payload, dtype=np.uint8).reshape(rows, width)
    head = struct.pack(">IIBBBBB", width, rows, 8, 0, 0, 0, 0)
    return PNG + _chunk(b"IHDR", head) + _chunk(b"IDAT", zlib.compress(grid.tobytes(), level)) + _chunk(b"IEND", b"")


def decode_png(media: bytes) -> bytes:
    """The samples of an image that ``encode_png`` made; checks every checksum."""
    if media[:8] != PNG:
        raise ValueError("not a PNG")
    at, data, width = 8, [], 0
    while at < len(media):
        size, kind = struct.unpack_from(">I4s", media, at)
        body = media[at + 8 : at + 8 + size]
        if zlib.crc32(media[at + 4 : at + 8 + size]) != struct.unpack_from(">I", media, at + 8 + size)[0]:
            raise ValueError("checksum of a chunk")
        if kind == b"IHDR":
            width = struct.unpack_from(">I", body)[0]
        elif kind == b"IDAT":
            data.append(body)
        at += 12 + size
    grid = np.frombuffer(zlib.decompress(b"".join(data)), dtype=np.uint8).reshape(-1, width + 1)
    if grid[:, 0].any():
        raise ValueError("filtered rows")
    return grid[:, 1:].tobytes()


def features(payload: bytes) -> str:
    """Mean, deviation and entropy of the samples, and shares of eight equal ranges."""
    count = np.bincount(np.frombuffer(payload, dtype=np.uint8), minlength=256)
    n, at = count.sum(), np.arange(256)
    mean = float(count @ at) / n
    var = max(0.0, float(count @ (at * at)) / n - mean * mean)
    share = count[count > 0] / n
    bits = float(-(share * np.log2(share)).sum())
    bands = count.reshape(8, 32).sum(axis=1)
    return f"mean={mean:.4f};sd={var**0.5:.4f};bits={abs(bits):.4f};bands=" + "/".join(map(str, bands))


# --- archives -----------------------------------------------------------------------------


def _open_fs(uri: str):
    from pyarrow import fs

    if "://" not in uri and not uri.startswith("file:"):
        return fs.LocalFileSystem(), uri
    if uri.startswith("file:"):
        return fs.LocalFileSystem(), "/" + uri[5:].lstrip("/")
    return fs.FileSystem.from_uri(uri)


def pack(df: DataFrame, directory: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Write one archive file for each partition; returns (path, members, bytes) when run."""

    def write(frames):
        import pyarrow as pa
        from pyspark import TaskContext

        task = TaskContext.get()
        store, folder = _open_fs(directory)
        store.create_dir(folder, recursive=True)
        name = f"part-{task.partitionId():06d}.media"
        draft, final = f"{folder}/.{name}.{task.taskAttemptId()}", f"{folder}/{name}"
        sync = hashlib.md5(final.encode()).digest()
        members = size = 0
        with store.open_output_stream(draft) as out:
            out.write(FILE_MAGIC + sync)
            for batch in batches_of(frames):
                ids = batch.column(0).to_pylist()
                for key, raw in zip(ids, raw_texts(batch.column(1)), strict=True):
                    media = encode_png(padded(raw))
                    head = struct.pack(HEAD, key or 0, key is not None, len(raw), len(media), zlib.crc32(media), 0)
                    head = head[:-4] + struct.pack("<I", zlib.crc32(head[:-4]))
                    out.write(sync + head + media)
                    members, size = members + 1, size + len(media)
        if store.get_file_info(final).type.name != "NotFound":
            store.delete_file(final)
        store.move(draft, final)
        yield pa.RecordBatch.from_arrays(
            [pa.array([final]), pa.array([members], pa.int64()), pa.array([size], pa.int64())],
            names=["path", "members", "bytes"],
        )

    chosen = df.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return chosen.mapInArrow(write, "path string, members bigint, bytes bigint")


class ByteRange(InputPartition):
    def __init__(self, path: str, begin: int, end: int):
        self.path, self.begin, self.end = path, begin, end


class MediaReader(DataSourceReader):
    def __init__(self, options: dict):
        self.directory = options["path"]
        self.range_bytes = int(options.get("rangebytes", 16 << 20))
        self.tries = int(options.get("tries", 3))
        self.batch_bytes = int(options.get("batchbytes", 4 << 20))

    def partitions(self) -> list[ByteRange]:
        from pyarrow import fs

        store, folder = _open_fs(self.directory)
        files = store.get_file_info(fs.FileSelector(folder, allow_not_found=True, recursive=True))
        out = []
        for f in sorted(files, key=lambda f: f.path):
            if f.type == fs.FileType.File and f.base_name.endswith(".media") and not f.base_name.startswith("."):
                out += [ByteRange(f.path, b, min(f.size, b + self.range_bytes)) for b in range(0, f.size, self.range_bytes)]
        return out or [ByteRange("", 0, 0)]

    def read(self, partition: ByteRange) -> Iterator:
        import pyarrow as pa

        types = [pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.int32(), pa.string()]
        names = [x.split()[0] for x in MEMBER_SCHEMA.split(", ")]
        rows: list[tuple] = []
        held = 0
        for row in self._members(partition) if partition.path else ():
            rows.append(row)
            held += len(row[4] or b"")
            if held >= self.batch_bytes:
                yield _batch(rows, types, names)
                rows, held = [], 0
        if rows:
            yield _batch(rows, types, names)

    def _members(self, part: ByteRange) -> Iterator[tuple]:
        store, _ = _open_fs(self.directory)
        with store.open_input_file(part.path) as file:
            start = file.read_at(len(FILE_MAGIC) + SYNC, 0)
            if start[: len(FILE_MAGIC)] != FILE_MAGIC:
                yield part.path, 0, None, None, None, 1, "not an archive"
                return
            sync, size = start[len(FILE_MAGIC) :], file.size()
            at = _find(file, sync, max(part.begin, len(start)), part.end, size)
            while at is not None and at < part.end:
                row, length = self._member(store, file, part.path, sync, at)
                yield row
                # A broken head gives no length: go on from the next marker.
                nxt = at + SYNC + HEAD_SIZE + length if length is not None else None
                if nxt is not None and nxt >= size:
                    return
                if nxt is None or bytes(file.read_at(SYNC, nxt)) != sync:
                    nxt = _find(file, sync, at + SYNC, part.end, size)
                at = nxt

    def _member(self, store, file, path: str, sync: bytes, at: int):
        error, length = "", None
        for k in range(self.tries):
            try:
                with store.open_input_file(path) if k else _Kept(file) as f:
                    head = bytes(f.read_at(HEAD_SIZE, at + SYNC))
                    key, is_set, unpadded, length, crc, own = struct.unpack(HEAD, head)
                    if zlib.crc32(head[:-4]) != own:
                        length = None
                        raise ValueError("checksum of a member's head")
                    media = bytes(f.read_at(length, at + SYNC + HEAD_SIZE))
                    if zlib.crc32(media) != crc:
                        raise ValueError("checksum of a member")
                return (path, at, key if is_set else None, unpadded, media, k + 1, None), length
            except (OSError, ValueError, struct.error) as e:
                error = f"{type(e).__name__}: {e}"
        return (path, at, None, None, None, self.tries, error), length


class _Kept:
    """The file that is open already, not closed after a try."""

    def __init__(self, file):
        self.file = file

    def __enter__(self):
        return self.file

    def __exit__(self, *args):
        return False


def _find(file, sync: bytes, begin: int, end: int, size: int, step: int = 1 << 20) -> int | None:
    """First marker that starts in [begin, end)."""
    at = begin
    while at < end:
        data = bytes(file.read_at(min(step + SYNC, size - at), at))
        k = data.find(sync)
        if k >= 0:
            return at + k if at + k < end else None
        at += step
    return None


def _batch(rows, types, names):
    import pyarrow as pa

    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)


class MediaArchive(DataSource):
    @classmethod
    def name(cls) -> str:
        return "media_archive"

    def schema(self) -> str:
        return MEMBER_SCHEMA

    def reader(self, schema) -> MediaReader:
        return MediaReader({k.lower(): v for k, v in self.options.items()})


def read_archive(spark: SparkSession, directory: str, **options) -> DataFrame:
    spark.dataSource.register(MediaArchive)
    reader = spark.read.format("media_archive")
    for k, v in options.items():
        reader = reader.option(k, str(v))
    return reader.load(directory)


FEATURE_SCHEMA = (
    "doc_id bigint, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, "
    "media_bytes bigint, media_sha256 string, feature string"
)


def member_features(members: DataFrame) -> DataFrame:
    """Digests and features of the payloads as read back; an unreadable member raises."""

    def decode(frames):
        import pyarrow as pa

        names = [x.split()[0] for x in FEATURE_SCHEMA.split(", ")]
        types = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
        for batch in frames:
            rows = []
            for key, n, media, error in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if error is not None:
                    raise ValueError(f"unreadable member: {error}")
                payload = decode_png(media)
                rows.append(
                    (key, n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(media), hashlib.sha256(media).hexdigest(), features(payload))
                )
            if rows:
                yield _batch(rows, types, names)

    return members.select("member_id", "unpadded", "media", "error").mapInArrow(decode, FEATURE_SCHEMA)


def media_columns(df: DataFrame, directory: str | None = None, range_bytes: int = 16 << 20) -> DataFrame:
    """Pack the texts of ``documents``, then read them back through the data source."""
    spark = df.sparkSession
    directory = directory or shared_dir(spark, "media")
    pack(df, directory).agg(F.sum("members")).collect()
    return member_features(read_archive(spark, directory, rangeBytes=range_bytes))
