"""Substring deduplication over a log-structured fingerprint index.

Fingerprints are winnowed: among the ``ANCHOR``-word runs of every window of ``window``
words the one with the least hash is kept, so equal windows keep equal anchors and each
window belongs to exactly one anchor. The index is a set of immutable runs, one row for each
hash range with its hashes sorted. A batch goes through four steps.

1. *Fingerprint*: the batch's anchors, grouped by hash range before anything is shuffled.
2. *Merge-join*: for each hash range, the sorted hashes of all runs and of the batch are
   merged; an anchor that occurs twice is contested, and goes back to its documents. The
   batch becomes a new run.
3. *Verify*: documents with contested anchors (new ones and, from the store, indexed ones)
   give two independent hashes of every window that belongs to a contested anchor; the
   first place of equal windows in (indexed first, doc_id, start) order stays, every later one
   repeats.
4. *Remove*: the words that repeating windows cover go; windows are judged on the input.

``compact`` merges the runs of a hash range. What a task holds is one document group or one
hash range, both sized from the input; ranges are halved as the index grows. A later batch
reads the index, its own texts and those indexed texts that share an anchor with it. A hash that several documents of one slice share is
known to be contested: those pairs bypass the merge (they lie in ranges below zero), which
sees one of them; in step 3 a group sends only its own first places. So a passage in a third of
all documents adds an entry for each slice or group, not for each document.

Defined cases: a null text has no words; a null id comes after all others; rows with equal
ids are ordered by their text, equal rows by chance (they are alike); texts under ``window`` words
keep everything; an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Words, estimated_bytes, parts_for, raw_texts, shared_dir, windows, written

WINDOW = 20
ANCHOR = 8
GROUP_BYTES = 1 << 20
RANGE_BYTES = 16 << 20
RUN_SCHEMA = "bucket int, run bigint, hashes binary, docs binary"
RESULT_SCHEMA = "doc_id bigint, n_words bigint, n_removed bigint, kept_sha256 string"
LAST_ID = (1 << 63) - 1


def anchors(words: Words, window: int = WINDOW, anchor: int = ANCHOR) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(window starts, anchor hash of each window, indices where the anchor's place changes).

    The least upper half of a hash wins, the leftmost of equal ones: both are the same in
    equal windows. Repeats inside one text have anchors at several places.
    """
    start, h = windows(words.hashes, words.doc, anchor)
    span = window - anchor + 1
    n = len(words) - window + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, np.int64)
    full = np.zeros(len(words), dtype=np.uint64)
    full[start] = h
    ranked = (full & np.uint64(0xFFFFFFFF00000000)) | np.arange(len(full), dtype=np.uint64)
    ok = np.flatnonzero(words.doc[:n] == words.doc[window - 1 :])
    # Least hash of each span by doubling: two overlapping powers of two cover it.
    least, width = ranked, 1
    while width * 2 <= span:
        least = np.minimum(least[: len(least) - width], least[width:])
        width *= 2
    low = np.minimum(least[: len(least) - (span - width)], least[span - width :]) if span > width else least
    place = (low[ok] & np.uint64(0xFFFFFFFF)).astype(np.int64)
    change = np.flatnonzero(np.concatenate(([True], place[1:] != place[:-1]))) if len(ok) else ok
    return ok, full[place], change


def _range_of(h: np.ndarray, ranges: int) -> np.ndarray:
    """Hash range by the upper 32 bits, so that ranges are ordered."""
    return (((h >> np.uint64(32)) * np.uint64(ranges)) >> np.uint64(32)).astype(np.int32)


def _rows(columns: list, schema: str):
    import pyarrow as pa

    kinds = {"int": pa.int32(), "bigint": pa.int64(), "binary": pa.binary(), "string": pa.string()}
    parts = [x.split() for x in schema.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[t]) for c, (_, t) in zip(columns, parts, strict=True)], names=[n for n, _ in parts])


def _documents(table) -> tuple[np.ndarray, list[bytes], np.ndarray]:
    """Ids, texts and null flags of a group in the defined order."""
    ids = table.column("doc_id")
    null = np.asarray(ids.is_null())
    key = np.asarray(ids.fill_null(LAST_ID)).astype(np.int64)
    texts = raw_texts(table.column("text"))
    order = sorted(range(len(key)), key=lambda i: (key[i], texts[i]))
    return key[order], [texts[i] for i in order], null[order]


def _cut(doc_ids: np.ndarray):
    """Start and end of each run of one document."""
    edge = np.flatnonzero(np.concatenate(([True], doc_ids[1:] != doc_ids[:-1], [True]))) if len(doc_ids) else np.zeros(1, np.int64)
    return edge[:-1], edge[1:]


@dataclass
class FingerprintIndex:
    """Runs of an index in a shared folder, and the hash ranges they are cut to."""

    path: str
    ranges: int
    window: int = WINDOW
    anchor: int = ANCHOR
    runs: list[str] = field(default_factory=list)
    bytes_held: int = 0
    cut_to: dict[str, int] = field(default_factory=dict)  # ranges that each run was written with

    def read(self, spark: SparkSession) -> DataFrame | None:
        """All runs at the present ranges: runs written with fewer are cut, which keeps them sorted."""
        out = None
        for ranges in sorted(set(self.cut_to.values())):
            part = spark.read.schema(RUN_SCHEMA).parquet(*(r for r in self.runs if self.cut_to[r] == ranges))
            part = part if ranges == self.ranges else _recut(part, self.ranges)
            out = part if out is None else out.unionByName(part)
        return out

    def grow(self, batch: DataFrame) -> None:
        """Count the batch in, and halve the ranges until each has about ``RANGE_BYTES`` of texts."""
        self.bytes_held += estimated_bytes(batch)
        while self.ranges * 2 * RANGE_BYTES <= self.bytes_held:
            self.ranges *= 2


def _recut(runs: DataFrame, ranges: int) -> DataFrame:
    def cut(frames):
        for batch in frames:
            columns: list[list] = [[], [], [], []]
            for bucket, run, hashes, docs in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                h, d = np.frombuffer(hashes, np.uint64), np.frombuffer(docs, np.int64)
                r = _range_of(h, ranges)
                r = r if bucket >= 0 else -1 - r
                for a, b in zip(*_cut(r)):
                    for c, x in zip(columns, (int(r[a]), run, h[a:b].tobytes(), d[a:b].tobytes())):
                        c.append(x)
            yield _rows(columns, RUN_SCHEMA)

    return runs.mapInArrow(cut, RUN_SCHEMA)


def _keyed(docs: DataFrame, groups: int, side: int = 0) -> DataFrame:
    """Documents by group; the groups of the batch (side 1) come after those of the store."""
    doc_id = F.col("doc_id").cast("bigint")
    key = F.coalesce(doc_id, F.lit(LAST_ID)).cast("string").cast("binary")
    return docs.select((F.crc32(key) % groups + side * groups).cast("int").alias("grp"), doc_id.alias("doc_id"), F.col("text").cast("string").alias("text"))


def _group_of(docs: np.ndarray, groups: int) -> np.ndarray:
    """The group of each id, as ``_keyed`` deals them."""
    distinct, back = np.unique(docs, return_inverse=True)
    return np.array([zlib.crc32(str(d).encode()) % groups for d in distinct.tolist()], dtype=np.int32)[back]


def _fingerprints(keyed: DataFrame, index: FingerprintIndex) -> DataFrame:
    """Sorted distinct (hash, document) pairs by hash range, one row for each slice of texts."""
    ranges, window, anchor = index.ranges, index.window, index.anchor

    def scan(frames):
        from .common import batches_of

        for batch in batches_of(frames):
            ids, texts, _ = _documents(batch)
            words = Words(texts)
            start, own, change = anchors(words, window, anchor)
            if not len(change):
                continue
            h, d = own[change], ids[words.doc[start[change]]]
            order = np.lexsort((d, h))
            h, d = h[order], d[order]
            # An anchor that this slice has several times is contested; the first two tell so.
            same = np.zeros(len(h), dtype=bool)
            same[1:] = (h[1:] == h[:-1]) & (d[1:] == d[:-1])
            twice = np.zeros(len(h), dtype=bool)
            twice[2:] = same[2:] & same[1:-1]
            h, d = h[~twice], d[~twice]
            lead = np.ones(len(h), dtype=bool)
            lead[1:] = h[1:] != h[:-1]
            shared = ~lead
            shared[:-1] |= ~lead[1:]
            # Shared ones first, in ranges below zero, then one of each hash for the merge.
            local = -1 - _range_of(h[shared], ranges)
            r = np.concatenate((local, _range_of(h[lead], ranges)))
            h, d = np.concatenate((h[shared], h[lead])), np.concatenate((d[shared], d[lead]))
            begin, end = _cut(r)
            yield _rows(
                [r[begin], [0] * len(begin), [h[a:b].tobytes() for a, b in zip(begin, end)], [d[a:b].tobytes() for a, b in zip(begin, end)]], RUN_SCHEMA
            )

    return keyed.select("doc_id", "text").mapInArrow(scan, RUN_SCHEMA)


CONTESTED_SCHEMA = "grp int, docs binary, counts binary, hashes binary"


def _by_group(h: np.ndarray, d: np.ndarray, side: np.ndarray, groups: int):
    """(hash, document) pairs packed to one row for each group of documents."""
    g = _group_of(d, groups) + side * np.int32(groups)
    order = np.lexsort((h, d, g))
    h, d, g = h[order], d[order], g[order]
    columns: list[list] = [[], [], [], []]
    for a, b in zip(*_cut(g)):
        p, q = _cut(d[a:b])
        for c, x in zip(columns, (int(g[a]), d[a:b][p].tobytes(), (q - p).astype(np.uint32).tobytes(), h[a:b].tobytes())):
            c.append(x)
    return _rows(columns, CONTESTED_SCHEMA)


def _contested(entries: DataFrame, groups: int) -> DataFrame:
    """Documents with their contested hashes: those that a document of the batch (``run`` 1) has,
    and another document or place too. What only indexed documents share was settled before."""

    def merge(table):
        import pyarrow as pa

        packed = table.column("hashes").to_pylist()
        h = np.concatenate([np.frombuffer(x, np.uint64) for x in packed])
        d = np.concatenate([np.frombuffer(x, np.int64) for x in table.column("docs").to_pylist()])
        side = np.repeat(np.array(table.column("run").to_pylist(), dtype=np.int32), [len(x) // 8 for x in packed])
        order = np.argsort(h, kind="stable")  # the runs are sorted: a merge
        h, d, side = h[order], d[order], side[order]
        begin, end = _cut(h)
        fresh = np.add.reduceat(side, begin) > 0 if len(h) else np.zeros(0, dtype=bool)
        hit = np.repeat(fresh & (end - begin > 1), end - begin)
        return pa.Table.from_batches([_by_group(h[hit], d[hit], side[hit], groups)])

    def known(frames):
        for batch in frames:
            hashes, docs = batch.column("hashes").to_pylist(), batch.column("docs").to_pylist()
            for a in range(0, len(hashes), 256):
                h = np.concatenate([np.frombuffer(x, np.uint64) for x in hashes[a : a + 256]])
                d = np.concatenate([np.frombuffer(x, np.int64) for x in docs[a : a + 256]])
                yield _by_group(h, d, np.ones(len(h), dtype=np.int32), groups)

    found = entries.where("bucket >= 0").groupBy("bucket").applyInArrow(merge, CONTESTED_SCHEMA)
    return found.unionByName(entries.where("bucket < 0 and run = 1").select("hashes", "docs").mapInArrow(known, CONTESTED_SCHEMA))


def _contested_windows(texts, ids, hashes: dict, index_window: int, anchor: int):
    """Words, and the starts of windows whose anchor is contested in their document."""
    words = Words(texts)
    start, own, _ = anchors(words, index_window, anchor)
    pick = np.zeros(len(start), dtype=bool)
    if len(start):
        doc = words.doc[start]
        begin, end = _cut(doc)
        for a, b in zip(begin, end):
            known = hashes.get(int(ids[doc[a]]))
            if known is not None:
                pick[a:b] = np.isin(own[a:b], known, kind="sort")
    return words, start[pick], own[pick]


def _window_keys(words: Words, start: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Two hashes of the windows at ``start`` that share nothing: both begin at the bytes."""
    flat = np.zeros(len(words), dtype=np.int8)
    return windows(words.hashes, flat, window)[1][start], windows(words.second_hashes, flat, window)[1][start]


def _by_doc(table) -> dict[int, np.ndarray]:
    out: dict[int, list] = {}
    for docs, counts, hashes in zip(*(table.column(c).to_pylist() for c in ("docs", "counts", "hashes"))):
        ends = np.cumsum(np.frombuffer(counts, np.uint32))
        h = np.frombuffer(hashes, np.uint64)
        for d, a, b in zip(np.frombuffer(docs, np.int64).tolist(), [0, *ends[:-1].tolist()], ends.tolist()):
            out.setdefault(d, []).append(h[a:b])
    return {d: np.concatenate(x) for d, x in out.items()}


def _local_first(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    """Which windows of a group, given in (document, start) order, are its first of their kind."""
    order = np.lexsort((second, first))  # stable: equal windows keep their order
    lead = np.ones(len(first), dtype=bool)
    lead[1:] = (first[order][1:] != first[order][:-1]) | (second[order][1:] != second[order][:-1])
    out = np.empty(len(first), dtype=bool)
    out[order] = lead
    return out


VERIFY_SCHEMA = "bucket int, grp int, keys binary, seconds binary, docs binary, counts binary"
FLAG_SCHEMA = "grp int, bucket int, flags binary"


def _verify(keyed: DataFrame, contested: DataFrame, index: FingerprintIndex, groups: int) -> DataFrame:
    """For each group and hash range: which contested windows repeat an earlier one.

    Indexed documents (groups below ``groups``) are earlier than the batch, whatever their ids.
    """
    window, anchor, ranges = index.window, index.anchor, index.ranges

    def collect(left, right):
        import pyarrow as pa

        ids, texts, _ = _documents(left)
        known = _by_doc(right)
        words, start, _ = _contested_windows(texts, ids, known, window, anchor)
        out = []
        if len(start):
            first, second = _window_keys(words, start, window)
            lead = _local_first(first, second)
            first, second, doc = first[lead], second[lead], ids[words.doc[start[lead]]]
            r = _range_of(first, ranges)
            order = np.argsort(r, kind="stable")  # within a range the windows keep their order
            first, second, doc, r = first[order], second[order], doc[order], r[order]
            begin, end = _cut(r)
            grp = left.column("grp")[0].as_py()
            columns = [[] for _ in range(6)]
            for a, b in zip(begin, end):
                p, q = _cut(doc[a:b])
                for c, x in zip(columns, (r[a], grp, first[a:b].tobytes(), second[a:b].tobytes(), doc[a:b][p].tobytes(), (q - p).astype(np.uint32).tobytes())):
                    c.append(x)
            out.append(_rows(columns, VERIFY_SCHEMA))
        return pa.Table.from_batches(out, schema=_rows([[]] * 6, VERIFY_SCHEMA).schema)

    def first_places(table):
        import pyarrow as pa

        keys = [np.frombuffer(x, np.uint64) for x in table.column("keys").to_pylist()]
        sizes = [len(k) for k in keys]
        second = np.concatenate([np.frombuffer(x, np.uint64) for x in table.column("seconds").to_pylist()])
        docs = np.concatenate(
            [
                np.repeat(np.frombuffer(d, np.int64), np.frombuffer(c, np.uint32))
                for d, c in zip(table.column("docs").to_pylist(), table.column("counts").to_pylist())
            ]
        )
        key = np.concatenate(keys)
        # Rows of a group are in (doc, start) order and a document is in one group.
        side = np.repeat(np.array(table.column("grp").to_pylist(), dtype=np.int64) >= groups, sizes)
        order = np.lexsort((docs, side, second, key))
        again = np.zeros(len(key), dtype=bool)
        again[1:] = (key[order][1:] == key[order][:-1]) & (second[order][1:] == second[order][:-1])
        flags = np.empty(len(key), dtype=bool)
        flags[order] = again
        cuts = np.split(flags, np.cumsum(sizes)[:-1])
        return pa.Table.from_batches(
            [_rows([table.column("grp").to_pylist(), table.column("bucket").to_pylist(), [np.packbits(x).tobytes() for x in cuts]], FLAG_SCHEMA)]
        )

    gathered = keyed.groupBy("grp").cogroup(contested.groupBy("grp")).applyInArrow(_guard(collect, VERIFY_SCHEMA), VERIFY_SCHEMA)
    return gathered.groupBy("bucket").applyInArrow(first_places, FLAG_SCHEMA)


def _guard(use, schema: str):
    """A cogroup function that gives nothing where the group has no texts."""

    def run(left, right):
        if left.num_rows == 0:
            import pyarrow as pa

            return pa.Table.from_batches([], schema=_rows([[]] * len(schema.split(", ")), schema).schema)
        return use(left, right)

    return run


def _remove(keyed: DataFrame, contested: DataFrame, flags: DataFrame, index: FingerprintIndex) -> DataFrame:
    window, anchor, ranges = index.window, index.anchor, index.ranges
    none = lambda kind, name: F.lit(None).cast(kind).alias(name)
    both = contested.select("*", none("int", "bucket"), none("binary", "flags")).unionByName(
        flags.select("grp", *(none("binary", c) for c in ("docs", "counts", "hashes")), "bucket", "flags")
    )

    def strip(left, right):
        import pyarrow as pa
        import pyarrow.compute as pc

        ids, texts, null = _documents(left)
        is_flag = pc.is_valid(right.column("flags"))
        known = _by_doc(right.filter(pc.invert(is_flag)))
        words, start, _ = _contested_windows(texts, ids, known, window, anchor)
        covered = np.zeros(len(words) + 1, dtype=np.int64)
        if len(start):
            first, second = _window_keys(words, start, window)
            sent = np.flatnonzero(_local_first(first, second))
            r = _range_of(first[sent], ranges)
            order = np.argsort(r, kind="stable")
            r = r[order]
            again = np.ones(len(start), dtype=bool)
            bits = {}
            flagged = right.filter(is_flag)
            for b, x in zip(flagged.column("bucket").to_pylist(), flagged.column("flags").to_pylist()):
                bits[b] = x
            for a, b in zip(*_cut(r)):
                again[sent[order[a:b]]] = np.unpackbits(np.frombuffer(bits[int(r[a])], np.uint8), count=b - a).astype(bool)
            hit = start[again]
            np.add.at(covered, hit, 1)
            np.add.at(covered, hit + window, -1)
        gone = np.cumsum(covered)[:-1] > 0
        total = np.diff(words.first)
        cum = np.concatenate(([0], np.cumsum(gone)))
        removed = cum[words.first[1:]] - cum[words.first[:-1]]
        digests = []
        raw, s, e = words.raw, words.starts, words.ends
        for k in range(len(texts)):
            a, b = words.first[k], words.first[k + 1]
            if removed[k] == 0:
                kept = texts[k].split()
            elif removed[k] == b - a:
                kept = []
            else:
                kept = [raw[s[i] : e[i]] for i in np.flatnonzero(~gone[a:b]) + a]
            digests.append(hashlib.sha256(b" ".join(kept)).hexdigest())
        return pa.Table.from_batches(
            [_rows([[None if z else int(i) for i, z in zip(ids, null)], total, removed, digests], RESULT_SCHEMA)]
        )

    return keyed.groupBy("grp").cogroup(both.groupBy("grp")).applyInArrow(_guard(strip, RESULT_SCHEMA), RESULT_SCHEMA)


def open_index(spark: SparkSession, docs: DataFrame, window: int = WINDOW, anchor: int = ANCHOR, path: str | None = None) -> FingerprintIndex:
    """An empty index whose hash ranges suit documents of this size."""
    if not 0 < anchor <= window:
        raise ValueError("an anchor has 1 to window words")
    return FingerprintIndex(path or shared_dir(spark, "fingerprints"), parts_for(docs, RANGE_BYTES), window, anchor)


def ingest(batch: DataFrame, index: FingerprintIndex, store: DataFrame | None = None, group_bytes: int = GROUP_BYTES) -> DataFrame:
    """Deduplicate a batch against the index and itself, and add the batch as a new run.

    ``store``: the documents that the index holds, asked for only their contested windows;
    needed when the index has runs. The result has the batch's rows alone, whatever ids the store
    has: an indexed document comes before every document of the batch, also one of the same id
    or a smaller one, and is never changed.
    """
    spark = batch.sparkSession
    run = f"{index.path}/run-{uuid.uuid4().hex}"
    groups = parts_for(batch, group_bytes)
    index.grow(batch)
    old = index.read(spark)
    if old is not None and store is None:
        raise ValueError("an index with runs needs its store to verify")
    keyed = _keyed(batch, groups, 1)
    # Pairs known to be contested need no meeting place: a passage that every slice has is spread.
    spread = F.when(F.col("bucket") < 0, F.xxhash64("docs"))
    _fingerprints(keyed, index).repartition(index.ranges, "bucket", spread).sortWithinPartitions("bucket").write.option("compression", "zstd").parquet(run)
    fresh = spark.read.schema(RUN_SCHEMA).parquet(run).withColumn("run", F.lit(1).cast("bigint"))
    index.runs.append(run)
    index.cut_to[run] = index.ranges
    if old is None:
        contested = _contested(fresh, groups)
        flags = _verify(keyed, contested, index, groups)
        return _remove(keyed, contested, flags, index)
    # An indexed document that shared an anchor with others of its slice may still be the one whose
    # window the batch repeats: those entries join the merge, too.
    every = F.when(F.col("bucket") < 0, -1 - F.col("bucket")).otherwise(F.col("bucket")).cast("int")
    old = old.select(every.alias("bucket"), F.lit(0).cast("bigint").alias("run"), "hashes", "docs")
    contested = written(_contested(old.unionByName(fresh), groups), "contested")
    asked = contested.where(F.col("grp") < groups).select("docs").mapInArrow(_ids, "doc_id bigint").distinct()
    # A null id is kept as the last id.
    held = store.select(F.coalesce(F.col("doc_id").cast("bigint"), F.lit(LAST_ID)).alias("_asked"), "doc_id", "text")
    held = held.join(asked.withColumnRenamed("doc_id", "_asked"), "_asked", "left_semi")
    flags = _verify(_keyed(held, groups).unionByName(keyed), contested, index, groups)
    own = F.col("grp") >= groups
    return _remove(keyed, contested.where(own), flags.where(own), index)


def _ids(frames):
    for batch in frames:
        yield _rows([np.concatenate([np.frombuffer(x, np.int64) for x in batch.column(0).to_pylist()] or [np.zeros(0, np.int64)])], "doc_id bigint")


def compact(spark: SparkSession, index: FingerprintIndex) -> None:
    """Merge all runs to one; the old files may go once no reader holds them."""
    if len(index.runs) < 2:
        return

    def merge(table):
        import pyarrow as pa

        h = np.concatenate([np.frombuffer(x, np.uint64) for x in table.column("hashes").to_pylist()])
        d = np.concatenate([np.frombuffer(x, np.int64) for x in table.column("docs").to_pylist()])
        order = np.lexsort((d, h))
        return pa.Table.from_batches([_rows([[table.column("bucket")[0].as_py()], [0], [h[order].tobytes()], [d[order].tobytes()]], RUN_SCHEMA)])

    path = f"{index.path}/compact-{uuid.uuid4().hex}"
    index.read(spark).groupBy("bucket").applyInArrow(merge, RUN_SCHEMA).write.option("compression", "zstd").parquet(path)
    index.runs[:] = [path]
    index.cut_to = {path: index.ranges}


def remove_repeats(docs: DataFrame, window: int = WINDOW, anchor: int = ANCHOR) -> DataFrame:
    """One row per document over a fresh index: the whole table as one batch."""
    return ingest(docs, open_index(docs.sparkSession, docs, window, anchor))
