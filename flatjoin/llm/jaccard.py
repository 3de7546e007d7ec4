"""N-gram Jaccard join by chosen paths.

Documents are sets of five-word shingles. Equal sets become one representative. Each
representative is embedded as ``COORDINATES`` MinHash values. A run splits the documents
recursively: a node picks each coordinate with probability ``1 / (similarity * COORDINATES)``
and sends a document to the child of its value there; children of the same path share the
picks, so similar documents stay together. Nodes with few documents are brute-forced, larger
ones split again; after ``DEPTH`` splits what is still large (groups of near copies) is
brute-forced in blocks, so nothing is dropped. The number of runs follows from the target
recall.

Brute force on the embedding gives candidate groups; inside a group the exact Jaccard
similarity of all pairs is computed from the shingle sets, in blocks for large groups. Links
are counted where they are found and only a spanning forest of them is sent on, so the rows
grow with the documents, not with the pairs.

Words: lower-cased runs of characters other than ASCII white space.

Defined cases: a text under five words is one shingle of all its words; a text without words (or null)
has no set, links to nothing and is its own class; ties and repeated rows are copies of each
other; a null id is kept and comes after all others; other columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Words, batches_of, give_back, mix, raw_texts, windows, written
from .components import components
from .contamination import lowered

SHINGLE = 5
SIMILARITY = 0.8
COORDINATES = 64
RECALL = 0.999
DEPTH = 2
NODE_LIMIT = 1500
BLOCK_SHINGLES = 3_000_000
#: A bit map of the rows whose texts are needed is sent to the scan for up to so many rows (64 MB).
FILTER_ROWS = 1 << 24
LAST_ID = (1 << 63) - 1
SET_SCHEMA = "key bigint, tie bigint, d1 bigint, d2 bigint, n bigint, sketch binary"


def runs_for(recall: float, depth: int = DEPTH) -> int:
    """Runs until the target: a run keeps a pair at the threshold with chance 1/(depth+1) at least."""
    return max(1, math.ceil(math.log(1 - recall) / math.log(1 - 1 / (depth + 1))))


def shingle_sets(texts: list[bytes], n: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """(first, hashes): the distinct sorted shingle hashes of each text, side by side."""
    words = Words(lowered(texts))
    start, h = windows(words.hashes, words.doc, n)
    cut = np.searchsorted(start, words.first)
    sets = []
    for k in range(len(texts)):
        a, b = words.first[k], words.first[k + 1]
        if 0 < b - a < n:
            sets.append(windows(words.hashes[a:b], np.zeros(b - a, dtype=np.int8), int(b - a))[1])
        else:
            sets.append(np.unique(h[cut[k] : cut[k + 1]]))
    first = np.concatenate(([0], np.cumsum([len(s) for s in sets]))).astype(np.int64)
    return first, np.concatenate(sets) if sets else np.zeros(0, dtype=np.uint64)


def sketches(first: np.ndarray, h: np.ndarray, coordinates: int = COORDINATES) -> np.ndarray:
    """MinHash matrix (text by coordinate) of non-empty sets."""
    out = np.zeros((len(first) - 1, coordinates), dtype=np.uint32)
    full = np.flatnonzero(np.diff(first) > 0)
    if not len(full):
        return out
    odd = mix(np.arange(1, coordinates + 1, dtype=np.uint64)) | np.uint64(1)
    for j in range(coordinates):
        out[full, j] = np.minimum.reduceat((h * odd[j]) >> np.uint64(32), first[:-1][full]).astype(np.uint32)
    return out


def _batch(columns, schema):
    import pyarrow as pa

    kinds = {"bigint": pa.int64(), "int": pa.int32(), "binary": pa.binary(), "double": pa.float64(), "string": pa.string()}
    parts = [x.split() for x in schema.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[t]) for c, (_, t) in zip(columns, parts, strict=True)], names=[n for n, _ in parts])


def keyed(docs: DataFrame) -> DataFrame:
    text = F.col("text").cast("string")
    return docs.select(F.coalesce(F.col("doc_id").cast("bigint"), F.lit(LAST_ID)).alias("key"), F.xxhash64(text).alias("tie"), text.alias("text"))


def _embed(docs: DataFrame) -> DataFrame:
    def scan(frames):
        for batch in batches_of(frames, chars=2 << 20):
            first, h = shingle_sets(raw_texts(batch.column(2)))
            sizes = np.diff(first)
            a = np.concatenate(([0], np.cumsum(mix(h + np.uint64(0x632BE59BD9B4E019)))))
            b = np.concatenate(([0], np.cumsum(mix(h ^ np.uint64(0x9FB21C651E98DF25)))))
            sketch = sketches(first, h)
            yield _batch(
                [
                    batch.column(0),
                    batch.column(1),
                    (a[first[1:]] - a[first[:-1]]).view(np.int64),
                    (b[first[1:]] - b[first[:-1]]).view(np.int64),
                    sizes,
                    [s.tobytes() for s in sketch],
                ],
                SET_SCHEMA,
            )
        give_back()

    return keyed(docs).mapInArrow(scan, SET_SCHEMA)


def picks(path: np.ndarray, share: float, coordinates: int = COORDINATES) -> np.ndarray:
    """Which coordinates each node picks (matrix node by coordinate)."""
    odd = mix(np.arange(101, 101 + coordinates, dtype=np.uint64)) | np.uint64(1)
    return mix(path[:, None] * odd[None, :] + np.uint64(0x7F4A7C15)) < np.uint64(min(1.0, share) * (2**64 - 1025))


PATH_SCHEMA = "path bigint, rep bigint"


def _split(nodes: DataFrame, similarity: float, runs: int | None) -> DataFrame:
    """Children of (path, rep, sketch) rows; with ``runs`` the roots' children of (rep, sketch)."""
    share = 1 / (similarity * COORDINATES)
    roots = mix(np.arange(1, (runs or 0) + 1, dtype=np.uint64) * np.uint64(0x5851F42D4C957F2D))

    def child(path, coordinate, value):
        return mix(path + mix((coordinate.astype(np.uint64) << np.uint64(32)) | value.astype(np.uint64)))

    def split(frames):
        for batch in frames:
            if not batch.num_rows:
                continue
            rep = np.asarray(batch.column(0))
            sketch = np.frombuffer(b"".join(batch.column(1).to_pylist()), dtype=np.uint32).reshape(-1, COORDINATES)
            paths, reps = [], []
            if runs:
                for root, chosen in zip(roots, picks(roots, share)):
                    for j in np.flatnonzero(chosen):
                        paths.append(child(root, np.full(len(rep), j), sketch[:, j]))
                        reps.append(rep)
            else:
                path = np.asarray(batch.column(2)).view(np.uint64)
                for a in range(0, len(rep), 4096):
                    who, j = np.nonzero(picks(path[a : a + 4096], share))
                    paths.append(child(path[a + who], j, sketch[a + who, j]))
                    reps.append(rep[a + who])
            if paths:
                yield _batch([np.concatenate(paths).view(np.int64), np.concatenate(reps)], PATH_SCHEMA)
        give_back()

    columns = ["rep", "sketch"] + ([] if runs else ["path"])
    return nodes.select(*columns).mapInArrow(split, PATH_SCHEMA)


def forest(n: int, left: np.ndarray, right: np.ndarray, parent: list[int] | None = None) -> list[tuple[int, int]]:
    """Links that join parts not joined before (a spanning forest)."""
    parent = parent if parent is not None else list(range(n))

    def root(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    out = []
    for a, b in zip(left.tolist(), right.tolist()):
        ra, rb = root(a), root(b)
        if ra != rb:
            parent[max(ra, rb)] = min(ra, rb)
            out.append((a, b))
    return out


EDGE_SCHEMA = "a bigint, b bigint"


def _brute(nodes: DataFrame, loose: float) -> DataFrame:
    """Spanning forests of the pairs of each node whose embeddings agree in a ``loose`` share."""
    least = math.ceil(loose * COORDINATES)

    def compare(table):
        import pyarrow as pa

        rep = np.asarray(table.column("rep"))
        m = np.frombuffer(b"".join(table.column("sketch").to_pylist()), dtype=np.uint32).reshape(-1, COORDINATES)
        side = np.asarray(table.column("side"))
        order = np.lexsort((rep,))
        rep, m, side = rep[order], m[order], side[order]
        parent = list(range(len(rep)))
        crossing = side[0] >= 0
        edges = []
        for i in range(len(rep) - 1):
            same = np.flatnonzero((m[i + 1 :] == m[i]).sum(axis=1) >= least) + i + 1
            if crossing:
                same = same[side[same] != side[i]]
            edges += forest(len(rep), np.full(len(same), i), same, parent)
        a = np.array([x for x, _ in edges], dtype=np.int64)
        b = np.array([x for _, x in edges], dtype=np.int64)
        return pa.Table.from_batches([_batch([rep[a], rep[b]], EDGE_SCHEMA)])

    return nodes.groupBy("path", "cell").applyInArrow(compare, EDGE_SCHEMA)


def blocked(rows: DataFrame, blocks) -> DataFrame:
    """Rows dealt to pairs of blocks: ``cell`` names a pair, ``side`` the row's end of it
    (-1 in the pair of a block with itself).

    Every two rows of a group meet in one cell at least; a row goes to as many cells as its
    group has blocks.
    """
    b = F.greatest(F.lit(1), blocks).cast("int")
    own = F.pmod(F.xxhash64("rep"), b).cast("int")
    rows = rows.withColumn("_b", b).withColumn("_own", own)
    other = F.explode(F.sequence(F.lit(0), F.col("_b") - 1)).alias("_other")
    rows = rows.select(*rows.columns, other)
    cell = F.least("_own", "_other") * F.col("_b") + F.greatest("_own", "_other")
    side = F.when(F.col("_own") < F.col("_other"), 0).when(F.col("_own") > F.col("_other"), 1).otherwise(-1)
    return rows.withColumn("cell", cell.cast("int")).withColumn("side", side.cast("int")).drop("_b", "_own", "_other")


def candidate_groups(reps: DataFrame, similarity: float, recall: float, depth: int, limit: int) -> DataFrame:
    """(node, component): groups outside which no pair of the target recall is similar."""
    loose = similarity - 4.5 * math.sqrt(similarity * (1 - similarity) / COORDINATES)
    paths = written(_split(reps, similarity, runs_for(recall, depth)), "paths")
    edges = []
    for level in range(depth + 1):
        counts = paths.groupBy("path").agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("rep")).alias("who")).where("n > 1")
        # Nodes with the same documents are one node.
        kept = counts.groupBy("n", "who").agg(F.min("path").alias("path"))
        kept = written(kept.select("path", "n"), "nodes")
        rows = paths.join(kept, "path").join(reps.select("rep", "sketch"), "rep")
        last = level == depth
        small = rows if last else rows.where(F.col("n") <= limit)
        edges.append(_brute(blocked(small, F.ceil(F.col("n") / limit)), loose))
        if last or not kept.where(F.col("n") > limit).limit(1).count():
            break
        paths = written(_split(rows.where(F.col("n") > limit).select("rep", "sketch", "path"), similarity, None), "paths")
        # A large node whose documents fall apart stays whole in the last level's blocks.
    found = edges[0]
    for e in edges[1:]:
        found = found.unionByName(e)
    return components(found, "candidates")


LINK_SCHEMA = "rep bigint, links bigint, other bigint"


#: Rows of a group's matrix whose links are read off at once, and hashes after whose group memory is given back.
STRIPE, LARGE_GROUP = 64, 1 << 18


def shared_counts(sizes: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    """How many hashes each two sets share (matrix); the sets lie side by side in ``hashes``."""
    n = len(sizes)
    order = np.argsort(hashes, kind="stable")
    who = np.repeat(np.arange(n, dtype=np.int32), sizes)[order]
    ordered = hashes[order]
    del order
    new = np.ones(len(ordered), dtype=bool)
    np.not_equal(ordered[1:], ordered[:-1], out=new[1:])
    del ordered
    keep = ~new
    keep[:-1] |= ~new[1:]  # what one set alone has is left out
    token = np.cumsum(new[keep], dtype=np.int32) - 1
    who = who[keep]
    total = int(token[-1]) + 1 if len(token) else 0
    shared = np.zeros((n, n), dtype=np.float32)
    width = max(256, min(8192, (8 << 20) // max(1, n)))
    for a in range(0, total, width):
        i, j = np.searchsorted(token, [a, a + width])
        part = np.zeros((n, min(width, total - a)), dtype=np.float32)
        part[who[i:j], token[i:j] - a] = 1
        for b in range(0, n, 8 * STRIPE):  # no second matrix of all pairs
            shared[b : b + 8 * STRIPE] += part[b : b + 8 * STRIPE] @ part.T
    return shared


def exact_links(sizes: np.ndarray, hashes: np.ndarray, copies: np.ndarray, side: np.ndarray, similarity: float) -> tuple[np.ndarray, list[tuple[int, int]]]:
    """(links of each set, a spanning forest of them); pairs are read off a stripe of rows at a time."""
    n = len(sizes)
    shared = shared_counts(sizes, hashes)
    links, tree, parent = np.zeros(n, dtype=np.int64), [], list(range(n))
    for a in range(0, n, STRIPE):
        rows = np.arange(a, min(n, a + STRIPE))
        own = shared[a : a + STRIPE]
        # J >= s in whole numbers, safe against rounding of s
        hit = own >= similarity * (sizes[rows, None] + sizes[None, :] - own) - 1e-6
        hit[rows - a, rows] = False
        if side[0] >= 0:  # two blocks, of which one may be empty
            hit &= side[rows, None] != side[None, :]
        links[rows] = hit @ copies
        left, right = np.nonzero(np.triu(hit, a + 1))
        tree += forest(n, left + a, right, parent)
    return links, tree


def _exact(groups: DataFrame, similarity: float) -> DataFrame:
    """Per cell: links of each representative, and the forest of links (``other`` is set)."""

    def compare(table):
        import pyarrow as pa

        rep, order = np.unique(np.asarray(table.column("rep")), return_index=True)  # repeated rows come once
        side = np.asarray(table.column("side"))[order]
        copies = np.asarray(table.column("copies")).astype(np.int64)[order]
        raw = [x for chunk in table.column("hashes").chunks for x in _views(chunk)]
        sizes = np.array([len(raw[i]) for i in order], dtype=np.int64)
        hashes = np.concatenate([raw[i] for i in order])
        del raw, table
        links, tree = exact_links(sizes, hashes, copies, side, similarity)
        some = np.flatnonzero(links)
        a = [rep[i] for i in some] + [rep[i] for i, _ in tree]
        b = [int(links[i]) for i in some] + [0] * len(tree)
        c = [None] * len(some) + [int(rep[j]) for _, j in tree]
        if len(hashes) > LARGE_GROUP:
            del hashes
            give_back()
        return pa.Table.from_batches([_batch([a, b, c], LINK_SCHEMA)])

    return groups.groupBy("component", "cell").applyInArrow(compare, LINK_SCHEMA)


def _views(chunk) -> list[np.ndarray]:
    """The hash arrays of a binary column's chunk, not copied."""
    _, offsets, data = chunk.buffers()
    at = np.frombuffer(offsets, dtype=np.int64 if str(chunk.type) == "large_binary" else np.int32)[chunk.offset : chunk.offset + len(chunk) + 1].tolist()
    return [np.frombuffer(data, dtype=np.uint64, count=(b - a) // 8, offset=a) if b > a else np.zeros(0, dtype=np.uint64) for a, b in zip(at, at[1:])]


def _may_hold(members: DataFrame, most: int = FILTER_ROWS):
    """A test of (key, tie) columns that holds for every row of ``members`` and for few others; None
    beyond ``most`` members.

    One bit in 16 at most is set, so that about one other row in 16 passes.
    """
    n = members.count()
    if n > most:
        return None
    size = 1 << max(6, (16 * n).bit_length())
    place = lambda *columns: F.pmod(F.xxhash64(*columns), F.lit(size))
    own = place("key", "tie")
    word = F.shiftright(own, 6).alias("word")
    bit = F.call_function("shiftleft", F.lit(1).cast("bigint"), (own % 64).cast("int")).alias("bit")
    # Bits come together on the executors: a row for each word of the map, not for each member.
    found = members.select(word, bit).groupBy("word").agg(F.bit_or("bit").alias("bits")).toArrow()
    words = np.zeros(size >> 6, dtype=np.uint64)
    words[np.asarray(found.column("word"))] = np.asarray(found.column("bits")).view(np.uint64)
    shared = members.sparkSession.sparkContext.broadcast(words)

    @F.pandas_udf("boolean")
    def may_hold(places):
        import pandas as pd

        p = places.to_numpy().astype(np.uint64)
        return pd.Series((shared.value[p >> np.uint64(6)] >> (p & np.uint64(63))) & np.uint64(1) == 1)

    return lambda *columns: may_hold(place(*columns))


def _sieve(texts: DataFrame, members: DataFrame, most: int = FILTER_ROWS) -> DataFrame:
    """``texts`` without most of the rows that are not in ``members``, before they are shuffled; the
    join after it is exact. Beyond ``most`` members every row passes."""
    may_hold = _may_hold(members, most)
    return texts.where(may_hold("key", "tie")) if may_hold else texts


def similarity_classes(
    docs: DataFrame, similarity: float = SIMILARITY, recall: float = RECALL, depth: int = DEPTH, limit: int = NODE_LIMIT, block_shingles: int = BLOCK_SHINGLES
) -> DataFrame:
    """(key, tie, class_key, class_tie, n_links, copies) for every row of ``docs``."""
    sets = written(_embed(docs), "sets")
    # One representative for each set; it is named by its least row.
    full = sets.where("n > 0")
    reps = full.groupBy("d1", "d2", "n").agg(F.min(F.struct("key", "tie")).alias("least"), F.count("*").alias("copies"), F.first("sketch").alias("sketch"))
    reps = reps.select(F.xxhash64("d1", "d2", "n").alias("rep"), "least", "copies", "n", "sketch")
    reps = written(reps, "representatives")
    groups = candidate_groups(reps, similarity, recall, depth, limit)
    members = reps.join(groups, reps["rep"] == groups["node"]).select("rep", "component", "copies", "n", "least.key", "least.tie")
    members = written(members, "members")

    def load(frames):
        for batch in batches_of(frames, chars=2 << 20):
            first, h = shingle_sets(raw_texts(batch.column(5)))
            yield _batch(
                [batch.column(0), batch.column(1), batch.column(2), batch.column(3), batch.column(4), [h[a:b].tobytes() for a, b in zip(first, first[1:])]],
                "rep bigint, component bigint, copies bigint, cell int, side int, hashes binary",
            )
        give_back()

    total = members.groupBy("component").agg(F.count("*").alias("members"), F.sum("n").alias("shingles"))
    members = members.drop("n").join(total, "component")  # before the texts come: they move once
    texts = _sieve(keyed(docs), members).join(members.hint("shuffle_hash"), ["key", "tie"]).select("rep", "component", "copies", "text", "members", "shingles")
    texts = blocked(texts, F.greatest(F.ceil(F.col("members") / limit), F.ceil(F.col("shingles") / block_shingles)))
    loaded = texts.select("rep", "component", "copies", "cell", "side", "text").mapInArrow(
        load, "rep bigint, component bigint, copies bigint, cell int, side int, hashes binary"
    )
    links = written(_exact(loaded, similarity), "links")
    classes = components(links.where("other is not null").select(F.col("rep").alias("a"), F.col("other").alias("b")), "classes")
    counted = links.groupBy("rep").agg(F.sum("links").alias("links"))
    of = reps.join(classes, reps["rep"] == classes["node"], "left").join(counted, "rep", "left")
    of = of.select("rep", "least", "copies", F.coalesce("component", "rep").alias("class"), F.coalesce("links", F.lit(0)).alias("links"))
    named = of.groupBy("class").agg(F.min("least").alias("head"))
    of = of.join(named, "class").select("rep", "head", "copies", "links")
    rows = sets.select("key", "tie", "n", F.xxhash64("d1", "d2", "n").alias("rep")).join(of, "rep", "left")
    alone = F.col("n") == 0
    return rows.select(
        "key",
        "tie",
        F.when(alone, F.col("key")).otherwise(F.col("head.key")).alias("class_key"),
        F.when(alone, F.col("tie")).otherwise(F.col("head.tie")).alias("class_tie"),
        F.when(alone, F.lit(0)).otherwise(F.col("links") + F.col("copies") - 1).cast("bigint").alias("n_links"),
    )


def jaccard_join(docs: DataFrame, similarity: float = SIMILARITY, recall: float = RECALL) -> DataFrame:
    """doc_id, class_id (least id of the class) and number of similar rows, for every row."""
    null = lambda c: F.when(F.col(c) != LAST_ID, F.col(c))
    rows = similarity_classes(docs, similarity, recall)
    return rows.select(null("key").alias("doc_id"), null("class_key").alias("class_id"), "n_links")


def keep_one(docs: DataFrame, similarity: float = SIMILARITY, recall: float = RECALL, most: int = FILTER_ROWS) -> DataFrame:
    """``docs`` with the first row of each class; rows without words all stay.

    Only rows that may go are moved with their texts: those that do not head their class, repeated
    heads, and what a bit map of these (up to ``most``) cannot tell from them. The others stay where they are.
    """
    rows = similarity_classes(docs, similarity, recall)
    head = (F.col("key") == F.col("class_key")) & (F.col("tie") == F.col("class_tie"))
    names = rows.groupBy("key", "tie").agg(F.max(head).alias("heads"), F.max("n_links").alias("links"), F.count("*").alias("n"))
    marked = written(names.where("not heads or n > 1 and links > 0").select("key", "tie", "heads"), "marked")
    # The row travels as one struct: no column name of the caller can clash.
    row = F.struct(*(F.col(f"`{c.replace('`', '``')}`") for c in docs.columns))
    tagged = docs.select(F.coalesce(F.col("doc_id").cast("bigint"), F.lit(LAST_ID)).alias("_key"), F.xxhash64(F.col("text").cast("string")).alias("_tie"), row.alias("_row"))
    may_go = _may_hold(marked, most)
    moved = tagged.where(may_go("_key", "_tie")) if may_go else tagged
    first = Window.partitionBy("_key", "_tie").orderBy("_key")
    joined = moved.join(marked.select(F.col("key").alias("_key"), F.col("tie").alias("_tie"), "heads"), ["_key", "_tie"], "left")
    joined = joined.where("heads is null or heads").withColumn("_first", F.row_number().over(first))
    kept = joined.where("heads is null or _first = 1").select("_row")
    if may_go:
        kept = tagged.where(~may_go("_key", "_tie")).select("_row").unionAll(kept)
    return kept.select("_row.*")
