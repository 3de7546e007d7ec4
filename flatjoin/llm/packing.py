"""Packing into optimal length buckets.

A global histogram of text lengths (one row for each length that occurs, so no more rows than the
longest text has words) is gathered; dynamic programming over it picks the bucket boundaries
that minimise the padding, exactly and at every size. Texts then form batches inside their bucket, each within a token budget when every
text is padded to the bucket's length. Batches are numbered inside shards of a bucket, so no
task holds a whole bucket; each shard ends in at most one batch that is not full.

Lengths: white-space words, counted by SQL over the whole text.

Defined cases: a null or empty text has length 0 and is packed in the shortest bucket; a text
longer than the budget is a batch of its own; ties go by id then text; repeated rows are
packed one by one; an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BUCKETS = 16
TOKEN_BUDGET = 65_536
SHARD_DOCS = 20_000


def token_count(text):
    return F.coalesce(F.regexp_count(text.cast("string"), F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("bigint")


def optimal_boundaries(ends: list[int], counts: list[int], buckets: int) -> list[int]:
    """Boundaries (subset of the ascending ``ends``) with the least padding, for at most ``buckets``.

    ``counts`` texts have each length; a bucket costs its boundary times its texts. In each round
    the best split before a boundary is the lowest of lines, one for each earlier split: slopes fall
    and boundaries rise, so a hull of lines answers all in one pass. Whole numbers, no rounding.
    """
    n = len(ends)
    if n == 0:
        return []
    before = [0]
    for c in counts:
        before.append(before[-1] + c)
    best: list[int | None] = [0] + [None] * n
    cuts = []
    for _ in range(min(buckets, n)):
        new: list[int | None] = [0] + [None] * n
        cut = [0] * (n + 1)
        hull: list[tuple[int, int, int]] = []  # slope, intercept, split
        at = 0
        for j in range(1, n + 1):
            if best[j - 1] is not None:
                m, b = -before[j - 1], best[j - 1]
                while len(hull) >= 2:
                    (m1, b1, _), (m2, b2, _) = hull[-2], hull[-1]
                    if (b - b1) * (m1 - m2) <= (b2 - b1) * (m1 - m):
                        hull.pop()
                    else:
                        break
                hull.append((m, b, j - 1))
                at = min(at, len(hull) - 1)
            x = ends[j - 1]
            while at + 1 < len(hull) and hull[at + 1][0] * x + hull[at + 1][1] < hull[at][0] * x + hull[at][1]:
                at += 1
            if hull:
                m, b, k = hull[at]
                new[j], cut[j] = m * x + b + x * before[j], k
        cuts.append(cut)
        best = new
    out, j = [], n
    for cut in reversed(cuts):
        if j == 0:
            break
        out.append(int(ends[j - 1]))
        j = cut[j]
    return sorted(set(out))


def pack_lengths(
    df: DataFrame, buckets: int = BUCKETS, token_budget: int = TOKEN_BUDGET, shard_docs: int = SHARD_DOCS, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """doc_id, n_tokens, bucket, bucket_tokens, shard, batch, slot for every row."""
    sized = df.select(
        F.col(id_col).cast("bigint").alias("doc_id"), token_count(F.col(text_col)).alias("n_tokens"), F.xxhash64(F.col(text_col)).alias("_tie")
    )
    histogram = (
        sized.groupBy("n_tokens").agg(F.count("*").alias("n")).orderBy("n_tokens").collect()
    )
    if not histogram:
        return sized.select(
            "doc_id", "n_tokens", *(F.lit(0).cast("bigint").alias(c) for c in ("bucket", "bucket_tokens", "shard", "batch", "slot"))
        )
    edges = optimal_boundaries([r["n_tokens"] for r in histogram], [r["n"] for r in histogram], buckets)
    inside = [0] * len(edges)
    for r in histogram:
        inside[int(np.searchsorted(edges, r["n_tokens"]))] += r["n"]
    edge = F.array(*map(F.lit, [int(e) for e in edges])).cast("array<bigint>")
    shards = F.array(*(F.lit(max(1, -(-n // shard_docs))) for n in inside)).cast("array<bigint>")
    # Buckets are few: the first boundary that reaches the length.
    bucket = F.lit(len(edges) - 1)
    for k in range(len(edges) - 2, -1, -1):
        bucket = F.when(F.col("n_tokens") <= int(edges[k]), F.lit(k)).otherwise(bucket)
    placed = sized.withColumn("bucket", bucket.cast("bigint"))
    placed = placed.withColumn("bucket_tokens", F.element_at(edge, (F.col("bucket") + 1).cast("int"))).withColumn(
        "shard", F.pmod(F.xxhash64("doc_id", "_tie"), F.element_at(shards, (F.col("bucket") + 1).cast("int")))
    )
    order = Window.partitionBy("bucket", "shard").orderBy("doc_id", "_tie")
    capacity = F.greatest(F.lit(1), F.floor(F.lit(token_budget) / F.greatest("bucket_tokens", F.lit(1)))).cast("bigint")
    rank = (F.row_number().over(order) - 1).cast("bigint")
    return placed.withColumn("_rank", rank).select(
        "doc_id",
        "n_tokens",
        "bucket",
        "bucket_tokens",
        "shard",
        F.floor(F.col("_rank") / capacity).cast("bigint").alias("batch"),
        (F.col("_rank") % capacity).cast("bigint").alias("slot"),
    )
