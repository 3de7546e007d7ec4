"""Shared helpers: size estimates, shared-folder paths, vectorised word and window hashing."""

from __future__ import annotations

import ctypes
import functools
import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed odd multipliers of the rolling hashes (any odd 64-bit numbers would do).
#: Estimates from here on say that nothing is known.
UNKNOWN = 1 << 50
BYTE_BASE = 0x9E3779B97F4A7C15
WORD_BASE = 0xC2B2AE3D27D4EB4F
SECOND_BASE = 0xA24BAED4963EE407


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def estimated_bytes(df: DataFrame) -> int:
    """Catalyst's size estimate of a plan (file bytes for a scan).

    Where it knows none (rows made in the session), the texts are summed by a job.
    """
    known = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    if known < UNKNOWN:
        return known
    texts = [F.coalesce(F.octet_length(F.col(f"`{c}`")), F.lit(0)) for c, kind in df.dtypes if kind == "string"]
    return int(df.select(F.sum(functools.reduce(lambda a, b: a + b, texts, F.lit(16).cast("bigint"))).alias("n")).first()["n"] or 0)


def parts_for(df: DataFrame, bytes_each: int, least: int = 8, most: int = 200_000) -> int:
    """How many groups of about ``bytes_each`` the estimated size asks for."""
    return max(least, min(most, -(-estimated_bytes(df) // bytes_each)))


_OWN_DIR: dict[str, str] = {}


def shared_dir(spark: SparkSession, name: str) -> str:
    """A fresh folder below ``spark.checkpoint.dir``, which driver and executors share.

    Where the session names none, a local folder serves a local master alone (tests, a bench); on
    a cluster that is an error.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        made = spark.sparkContext._jsc.sc().getCheckpointDir()
        master = spark.sparkContext.master
        if made.isDefined():
            base = made.get()
        elif master.startswith("local") and not master.startswith("local-cluster"):
            import tempfile

            base = _OWN_DIR.setdefault("dir", f"file://{tempfile.mkdtemp(prefix='flatjoin-')}")
        else:
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """``df`` written to the shared folder and read again: cuts lineage, survives executors."""
    spark = df.sparkSession
    path = shared_dir(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


# --- words and rolling hashes over one byte buffer ---------------------------------------


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser of 64-bit hashes (in place on a copy)."""
    x = x ^ (x >> np.uint64(31))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


@functools.lru_cache(maxsize=8)
def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, dtype=np.uint64)
    out[0] = 1
    return np.multiply.accumulate(out)


def powers(base: int, n: int) -> np.ndarray:
    """base**i mod 2**64 for i < n; the table grows by doubling and is kept per process."""
    return _powers(base, 1 << max(16, int(n).bit_length()))[:n]


def _byte_codes(odd: int) -> np.ndarray:
    return mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(odd))


BYTE_CODES = _byte_codes(0xD6E8FEB86659FD93)
SECOND_CODES = _byte_codes(0xCA5A826395121157)
SPACE = np.zeros(256, dtype=bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True


class Words:
    """Words of several texts in one buffer.

    ``starts``/``ends`` are byte offsets in ``buf``; ``doc`` numbers the text of each word;
    ``first`` gives the first word of each text (``first[d+1]`` ends it).
    """

    def __init__(self, texts: list[bytes], separators: np.ndarray = SPACE):
        self.raw = b" ".join(texts) + b" "
        buf = np.frombuffer(self.raw, dtype=np.uint8)
        inside = ~separators[buf]
        edge = np.flatnonzero(inside[1:] != inside[:-1]) + 1
        if inside[0]:
            edge = np.concatenate(([0], edge))
        self.starts, self.ends = edge[0::2], edge[1::2]
        self.buf = buf
        limits = np.cumsum([0] + [len(t) + 1 for t in texts])
        self.first = np.searchsorted(self.starts, limits)
        self.doc = np.repeat(np.arange(len(texts)), np.diff(self.first))

    def __len__(self) -> int:
        return len(self.starts)

    @functools.cached_property
    def hashes(self) -> np.ndarray:
        """One 64-bit hash for each word; equal words, equal hashes."""
        return self._hashed(BYTE_CODES, BYTE_BASE)

    @functools.cached_property
    def second_hashes(self) -> np.ndarray:
        """Another hash of the bytes themselves, with a base and codes of its own."""
        return self._hashed(SECOND_CODES, SECOND_BASE)

    def _hashed(self, codes: np.ndarray, base: int) -> np.ndarray:
        if not len(self):
            return np.zeros(0, dtype=np.uint64)
        n = len(self.buf)
        acc = np.empty(n + 1, dtype=np.uint64)
        acc[0] = 0
        np.cumsum(codes[self.buf] * powers(base, n), out=acc[1:])
        inverse = pow(base, -1, 1 << 64)
        h = (acc[self.ends] - acc[self.starts]) * powers(inverse, n)[self.starts]
        return mix(h + (self.ends - self.starts).astype(np.uint64))

    def windows(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """(start word, hash) of each run of n words inside one text."""
        return windows(self.hashes, self.doc, n)


def windows(hashes: np.ndarray, doc: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    count = len(hashes) - n + 1
    if count <= 0:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.uint64)
    acc = np.empty(len(hashes) + 1, dtype=np.uint64)
    acc[0] = 0
    np.cumsum(hashes * powers(WORD_BASE, len(hashes)), out=acc[1:])
    inverse = pow(WORD_BASE, -1, 1 << 64)
    h = mix((acc[n:] - acc[:-n]) * powers(inverse, count))
    start = np.flatnonzero(doc[: count] == doc[n - 1 :])
    return start, h[start]


def batches_of(frames, rows: int = 1 << 30, chars: int = 2 << 20, column: str = "text"):
    """Cut an iterator of pyarrow record batches to slices of bounded text size."""
    for batch in frames:
        sizes = batch.column(batch.schema.get_field_index(column))
        import pyarrow.compute as pc

        length = np.asarray(pc.fill_null(pc.binary_length(sizes), 0))
        total = np.cumsum(length)
        at = 0
        while at < len(total):
            before = total[at - 1] if at else 0
            end = int(np.searchsorted(total, before + chars, side="right"))
            end = min(max(end, at + 1), at + rows, len(total))
            yield batch.slice(at, end - at)
            at = end


@functools.lru_cache(maxsize=1)
def _trim():
    try:
        return ctypes.CDLL(None).malloc_trim
    except (OSError, AttributeError):  # another C library
        return lambda pad: 0


def give_back() -> None:
    """Return freed memory to the system: a worker lives on after its task and would keep its peak."""
    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    _trim()(0)


def raw_texts(column) -> list[bytes]:
    """UTF-8 bytes of a pyarrow string column; a null text is empty."""
    import pyarrow as pa

    return [x or b"" for x in column.cast(pa.binary()).to_pylist()]
