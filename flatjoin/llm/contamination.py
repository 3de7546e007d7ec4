"""Benchmark decontamination by size-partitioned MinHash containment search.

Benchmark items are sets of five-word shingles. They are partitioned by size, and an item of
a partition is known by its least shingle hashes: as many that a document which contains the
threshold's share of the item must hold one of them (``size - required + 1``, where the
partition's sizes fix what is required), so the search loses no item however long the
document is. Documents holding a signature hash are verified by exact containment of the
item's distinct shingles (64-bit hashes; ``exact_containment`` gives the words' own count).
A text with fewer shingles than the least item of a partition needs skips the partition.

Words: runs of ASCII letters, digits, ``_`` and non-ASCII characters of the lower-cased text.

The benchmark's signatures and shingles go to every task only while their size stays below
``BROADCAST_BYTES``, which is checked; beyond it the same search runs as joins on hashes.

Defined cases: null and short texts: an item or document under five words has no shingle and
never matches, except that an item of one to four words is one shingle of its own length;
an item without words never matches; repeated rows of documents give repeated rows,
repeated items (id and text) are one, and an id's several texts are items each; items with
null ids have no pairs, but ``decontaminate`` searches them too; empty tables give empty
results; other columns are kept by ``decontaminate`` and ignored by ``contamination``.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Words, batches_of, raw_texts

SHINGLE = 5
THRESHOLD = 0.8
BROADCAST_BYTES = 64 << 20
#: Texts are hashed in slices: a task holds some 60 bytes for each byte of a slice, and tables of powers as long.
SLICE_BYTES = 1 << 20
PAIR_SCHEMA = "doc_id bigint, item_id bigint, containment double, shared bigint, item_shingles bigint"

_bytes = np.arange(256)
SEPARATORS = ~(
    ((_bytes >= 48) & (_bytes <= 57)) | ((_bytes >= 65) & (_bytes <= 90)) | ((_bytes >= 97) & (_bytes <= 122)) | (_bytes == 95) | (_bytes >= 128)
)


def lowered(texts) -> list[bytes]:
    """Lower-cased UTF-8 bytes; plain ASCII takes the short way."""
    out = []
    for raw in texts:
        out.append(raw.lower() if raw.isascii() else raw.decode("utf-8", "replace").lower().encode())
    return out


def shingle_words(texts: list[bytes]) -> Words:
    return Words(lowered(texts), SEPARATORS)


class ItemIndex:
    """Items by shingle length and size partition, in sorted arrays; an item is its place in ``items``."""

    def __init__(self, items: list[tuple[int | None, str]], threshold: float = THRESHOLD, n: int = SHINGLE):
        self.threshold, self.n = threshold, n
        self.ids = [i for i, _ in items]
        words = shingle_words([(t or "").encode() for _, t in items])
        self.sizes: dict[int, int] = {}
        parts: dict[tuple[int, int], list[list[np.ndarray]]] = {}
        for k in range(len(items)):
            a, b = words.first[k], words.first[k + 1]
            if a == b:
                continue
            length = min(n, int(b - a))
            hashes = _shingles(words, a, b, length)
            distinct = np.unique(hashes)
            size = len(distinct)
            self.sizes[k] = size
            # Within a partition (sizes 2**(part-1) .. 2**part - 1) the item's own size sets the depth.
            depth = size - required(size, threshold) + 1
            part = parts.setdefault((length, size.bit_length()), [[], [], [], []])
            for column, x in zip(part, (distinct[:depth], np.full(depth, k), distinct, np.full(size, k)), strict=True):
                column.append(x)
        self.lengths = sorted({length for length, _ in parts})
        #: shingle length -> (shingles a text needs at least, signatures, shingles) of each partition by size
        self.partitions: dict[int, list[tuple]] = {x: [] for x in self.lengths}
        for (length, part), (sign, sign_item, every, every_item) in sorted(parts.items()):
            least = required(1 << (part - 1), threshold)
            self.partitions[length].append((least, _sorted_pairs(sign, sign_item), _sorted_pairs(every, every_item)))
        self.filter = {x: np.unique(np.concatenate([sign[0] for _, sign, _ in self.partitions[x]])) for x in self.lengths}

    def search(self, words: Words) -> list[tuple[int, int, int]]:
        """(text number, item, shared shingles) of the texts that contain items."""
        hits = []
        for length in self.lengths:
            start, h = words.windows(length)
            known = self.filter[length]
            at = np.minimum(np.searchsorted(known, h), len(known) - 1)
            found = known[at] == h
            if not found.any():
                continue
            docs = np.unique(words.doc[start[found]])
            for d in docs:
                a, b = np.searchsorted(start, [words.first[d], words.first[d + 1]])
                own = np.unique(h[a:b])
                for least, signature, every in self.partitions[length]:
                    if len(own) < least:
                        break
                    candidates = self._items_of(*signature, own)
                    if not len(candidates):
                        continue
                    for item, count in zip(*np.unique(self._items_of(*every, own), return_counts=True)):
                        if item in candidates and count >= required(self.sizes[int(item)], self.threshold):
                            hits.append((int(d), int(item), int(count)))
        return hits

    @staticmethod
    def _items_of(hashes: np.ndarray, items: np.ndarray, own: np.ndarray) -> np.ndarray:
        low, high = np.searchsorted(hashes, own, "left"), np.searchsorted(hashes, own, "right")
        spans = [items[a:b] for a, b in zip(low[high > low], high[high > low])]
        return np.concatenate(spans) if spans else np.zeros(0, dtype=np.int64)


def required(size: int, threshold: float) -> int:
    """Shingles of an item of this size that a containing document shares at least."""
    return max(1, math.ceil(threshold * size - 1e-9))


def _sorted_pairs(hashes, items):
    if not hashes:
        return np.zeros(0, dtype=np.uint64), np.zeros(0, dtype=np.int64)
    h, i = np.concatenate(hashes), np.concatenate(items).astype(np.int64)
    order = np.lexsort((i, h))
    return h[order], i[order]


def _shingles(words: Words, a: int, b: int, length: int) -> np.ndarray:
    from .common import windows

    return windows(words.hashes[a:b], np.zeros(b - a, dtype=np.int8), length)[1]


def exact_containment(text: str, item: str, n: int = SHINGLE) -> tuple[int, int]:
    """(shared, item's) distinct shingles, on the words themselves."""

    def grams(t: str, k: int) -> set[tuple[bytes, ...]]:
        w = shingle_words([t.encode()])
        words = [w.raw[s:e] for s, e in zip(w.starts, w.ends)]
        return {tuple(words[i : i + k]) for i in range(len(words) - k + 1)}

    w = shingle_words([item.encode()])
    own = grams(item, min(n, len(w))) if len(w) else set()
    return (len(own & grams(text, min(n, len(w)))), len(own)) if own else (0, 0)


def contamination(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """(doc_id, item_id, containment, ...) of every document that contains an item."""
    if not _small(benchmark, broadcast_bytes):
        return _joined_pairs(docs, _item_rows(benchmark).where("item_id is not null"), threshold).drop("row")
    index = docs.sparkSession.sparkContext.broadcast(_index(_item_rows(benchmark).where("item_id is not null"), threshold))

    def scan(frames):
        import pyarrow as pa

        own = index.value
        for batch in batches_of(frames, chars=SLICE_BYTES):
            hits = own.search(shingle_words(raw_texts(batch.column(1)))) if own.lengths else []
            if not hits:
                continue
            ids = batch.column(0)
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([ids[d].as_py() for d, _, _ in hits], pa.int64()),
                    pa.array([own.ids[i] for _, i, _ in hits], pa.int64()),
                    pa.array([c / own.sizes[i] for _, i, c in hits], pa.float64()),
                    pa.array([c for _, _, c in hits], pa.int64()),
                    pa.array([own.sizes[i] for _, i, _ in hits], pa.int64()),
                ],
                names=[x.split()[0] for x in PAIR_SCHEMA.split(", ")],
            )

    chosen = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return chosen.mapInArrow(scan, PAIR_SCHEMA)


def _item_rows(benchmark: DataFrame) -> DataFrame:
    return benchmark.select(F.col("item_id").cast("bigint").alias("item_id"), F.col("text").cast("string").alias("text")).where("text is not null")


def _small(benchmark: DataFrame, limit: int) -> bool:
    """Whether the items' texts, summed, stay below the limit."""
    size = _item_rows(benchmark).agg(F.sum(F.octet_length("text")).alias("n")).first()["n"]
    return (size or 0) <= limit


def _index(items: DataFrame, threshold: float) -> ItemIndex:
    found = {(r["item_id"], r["text"]) for r in items.collect()}
    return ItemIndex(sorted(found, key=lambda x: (x[0] is None, x[0] or 0, x[1])), threshold)


def _joined_pairs(docs: DataFrame, items: DataFrame, threshold: float) -> DataFrame:
    """The same search for a benchmark of any size: joins on shingle hashes; ``row`` names the rows of ``docs``.

    Items of one to four words are searched with their own shingle length.
    """
    row = _row(docs)
    schema = "id bigint, length int, h bigint, rank int, size int"

    def scan(signature: bool):
        def run(frames):
            import pyarrow as pa

            for batch in batches_of(frames, chars=SLICE_BYTES):
                words = shingle_words(raw_texts(batch.column(1)))
                ids = batch.column(0).to_pylist()
                columns: list[list[np.ndarray]] = [[] for _ in range(5)]
                for k in range(batch.num_rows):
                    a, b = int(words.first[k]), int(words.first[k + 1])
                    lengths = ([min(SHINGLE, b - a)] if b > a else []) if signature else [x for x in range(1, SHINGLE + 1) if b - a >= x]
                    for length in lengths:
                        h = np.unique(_shingles(words, a, b, length))
                        for c, x in zip(columns, (np.full(len(h), k), np.full(len(h), length), h.view(np.int64), np.arange(len(h)), np.full(len(h), len(h)))):
                            c.append(x)
                if not columns[0]:
                    continue
                who, length, h, rank, size = (np.concatenate(c) for c in columns)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([ids[k] for k in who], pa.int64()), pa.array(length, pa.int32()), pa.array(h, pa.int64()), pa.array(rank, pa.int32()), pa.array(size, pa.int32())],
                    names=["id", "length", "h", "rank", "size"],
                )

        return run

    named = items.select(F.xxhash64("item_id", "text").alias("id"), "item_id", "text").distinct()
    items = named.select("id", "text").mapInArrow(scan(True), schema)
    rows = docs.select(row.alias("row"), F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"))
    keyed = rows.select("row", "text").mapInArrow(scan(False), schema)
    used = items.select("length").distinct()
    keyed = keyed.join(F.broadcast(used), "length", "left_semi").select(F.col("id").alias("row"), "length", "h", F.col("size").alias("own"))
    need = F.greatest(F.lit(1), F.ceil(F.col("size") * threshold - 1e-9)).cast("int")
    # Size partitions: a text with fewer shingles than a partition's least item needs is not compared to it.
    least = F.greatest(F.lit(1), F.ceil(F.expr("shiftleft(1, length(bin(size)) - 1)") * threshold - 1e-9)).alias("least")
    signed = items.where(F.col("rank") <= F.col("size") - need).select("id", "length", "h", least)
    candidates = keyed.join(signed, ["length", "h"]).where("own >= least").select("row", "id").distinct()
    shared = (
        keyed.join(items, ["length", "h"])
        .groupBy("row", "id")
        .agg(F.count_distinct("h").alias("shared"), F.first("size").cast("bigint").alias("item_shingles"), F.first(need).alias("need"))
        .where("shared >= need")
        .join(candidates, ["row", "id"], "left_semi")
    )
    return shared.join(rows.select("row", "doc_id"), "row").join(named.select("id", "item_id"), "id").select(
        "row", "doc_id", "item_id", (F.col("shared") / F.col("item_shingles")).alias("containment"), "shared", "item_shingles"
    )


def _row(docs: DataFrame):
    return F.xxhash64(docs["doc_id"].cast("bigint"), docs["text"].cast("string"))


def decontaminate(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """``docs`` without the documents that contain an item; each row is judged by its own text."""
    if _small(benchmark, broadcast_bytes):
        index = docs.sparkSession.sparkContext.broadcast(_index(_item_rows(benchmark), threshold))

        @F.pandas_udf("boolean")
        def clean(texts):
            import pandas as pd

            own = index.value
            out = np.ones(len(texts), dtype=bool)
            at = 0
            while at < len(texts) and own.lengths:
                raw, held = [], 0
                while at + len(raw) < len(texts) and (not raw or held < SLICE_BYTES):
                    x = texts.iloc[at + len(raw)]
                    raw.append(x.encode() if isinstance(x, str) else b"")
                    held += len(raw[-1])
                for d, _, _ in own.search(shingle_words(raw)):
                    out[at + d] = False
                at += len(raw)
            return pd.Series(out)

        return docs.where(clean(F.col("text").cast("string")))
    dirty = _joined_pairs(docs, _item_rows(benchmark), threshold).select("row").distinct()
    return docs.join(dirty, _row(docs) == dirty["row"], "left_anti")
