import itertools
import random
import re
from collections import Counter, defaultdict

from flatjoin.llm import packing


def padding(lengths, edges):
    return sum(next(e for e in edges if e >= n) - n for n in lengths)


def test_boundaries_are_optimal():
    rng = random.Random(3)
    for _ in range(40):
        lengths = [rng.randint(0, 12) for _ in range(rng.randint(1, 30))]
        count = Counter(lengths)
        ends = sorted(count)
        k = rng.randint(1, 4)
        edges = packing.optimal_boundaries(ends, [count[e] for e in ends], k)
        best = min(padding(lengths, [*c, ends[-1]]) for n in range(k) for c in itertools.combinations(ends[:-1], n))
        assert len(edges) <= k and padding(lengths, edges) == best


def test_boundaries_of_a_large_histogram():
    """Against dynamic programming without the hull."""
    rng = random.Random(5)
    ends = sorted(rng.sample(range(20_000), 300))
    counts = [rng.randint(1, 50) for _ in ends]
    edges = packing.optimal_boundaries(ends, counts, 8)
    cost = {(0, 0): 0}
    before = [0, *itertools.accumulate(counts)]
    for b in range(1, 9):
        for j in range(1, len(ends) + 1):
            cost[b, j] = min(cost[b - 1, k] + ends[j - 1] * (before[j] - before[k]) for k in range(j) if (b - 1, k) in cost) if j >= b else float("inf")
    best = min(cost[b, len(ends)] for b in range(1, 9))
    used = sum(c * next(e for e in edges if e >= n) for n, c in zip(ends, counts))
    assert len(edges) == 8 and used == best


def check(df, docs, budget):
    rows = df.collect()
    count = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
    assert sorted((str(r["doc_id"]), r["n_tokens"]) for r in rows) == sorted((str(r["doc_id"]), count(r["text"])) for r in docs.collect())
    batches = defaultdict(list)
    for r in rows:
        assert r["n_tokens"] <= r["bucket_tokens"]
        batches[r["bucket"], r["shard"], r["batch"]].append(r)
    full = Counter()
    for (b, s, _), own in batches.items():
        width = own[0]["bucket_tokens"]
        assert len(own) * width <= budget or len(own) == 1
        assert sorted(r["slot"] for r in own) == list(range(len(own)))
        full[b, s] += len(own) < max(1, budget // max(1, width))
    assert max(full.values(), default=0) <= 1
    return rows


def test_messy_table(messy):
    check(packing.pack_lengths(messy, buckets=4, token_budget=500, shard_docs=5), messy, 500)


def test_given_documents(documents):
    rows = check(packing.pack_lengths(documents), documents, packing.TOKEN_BUDGET)
    edges = sorted({r["bucket_tokens"] for r in rows})
    lengths = [r["n_tokens"] for r in rows]
    one = padding(lengths, [max(lengths)])
    assert len(edges) <= packing.BUCKETS and padding(lengths, edges) < 0.1 * one


def test_empty(empty):
    assert packing.pack_lengths(empty).collect() == []
