from collections import Counter

import numpy as np
import pytest

from flatjoin.llm import jaccard
from flatjoin.llm.components import components


def shingles(text):
    w = (text or "").lower().encode().split()
    return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset({tuple(w)} if w else ())


def brute(rows, similarity=0.8):
    """Counter of (doc_id, class_id, links) over rows (doc_id, text)."""
    rows = [(r, shingles(r[1])) for r in rows]
    n = len(rows)
    parent = list(range(n))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    links = [0] * n
    for i in range(n):
        for j in range(i + 1, n):
            a, b = rows[i][1], rows[j][1]
            if a and b and len(a & b) / len(a | b) >= similarity:
                links[i] += 1
                links[j] += 1
                x, y = root(i), root(j)
                parent[max(x, y)] = min(x, y)
    least = {}
    for i in range(n):
        key = rows[i][0][0]
        own = (key is None, key or 0)
        least[root(i)] = min(own, least.get(root(i), own))
    out = Counter()
    for i in range(n):
        null, key = least[root(i)]
        out[rows[i][0][0], None if null else key, links[i]] += 1
    return out


def pairs(df):
    return [(r["doc_id"], r["text"]) for r in df.collect()]


def test_messy_table(messy):
    rows = [r for r in pairs(messy) if r[0] is not None or r[1]]
    assert Counter(map(tuple, jaccard.jaccard_join(messy).collect())) == brute(rows)


def test_given_documents(documents):
    assert Counter(map(tuple, jaccard.jaccard_join(documents).collect())) == brute(pairs(documents))


def test_large_groups_in_blocks(spark):
    """A group of near copies that no split breaks up, and blocks far smaller than it."""
    base = [f"w{i}" for i in range(200)]
    rows = [(i, " ".join(base[: i * 3] + ["odd" + str(i)] + base[i * 3 + 1 :])) for i in range(40)] + [(100 + i, f"lone {i} " * 9) for i in range(5)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    found = jaccard.similarity_classes(df, limit=7, block_shingles=1500)
    got = Counter((r["key"], r["class_key"], r["n_links"]) for r in found.collect())
    assert got == brute(rows)


def test_one_row_of_each_class_stays(messy, documents):
    for df in (messy, documents):
        kept = jaccard.keep_one(df)
        assert kept.columns == df.columns
        rows = pairs(df)
        want = sum(1 for r in rows if not shingles(r[1])) + len({c for (_, c, _), n in brute([r for r in rows if shingles(r[1])]).items()})
        assert kept.count() == want


def test_kept_rows_are_unchanged_whatever_their_names(spark):
    text = " ".join(f"w{i}" for i in range(30))
    rows = [(1, text, "t1", 7, "x", 1.5), (2, text, "t2", 8, "y", 2.5), (3, "other words " * 9, "t3", 9, "z", 3.5)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, _tie string, _links int, `a.b` string, _key double")
    assert sorted(map(tuple, jaccard.keep_one(df).collect())) == [rows[0], rows[2]]


def test_empty(empty):
    assert jaccard.jaccard_join(empty).collect() == []
    assert jaccard.keep_one(empty).collect() == []


def test_sketches_estimate_the_similarity():
    a = [f"w{i}" for i in range(2000)]
    first, h = jaccard.shingle_sets([" ".join(a).encode(), " ".join(a[200:]).encode()])
    m = jaccard.sketches(first, h)
    sets = set(h[: first[1]].tolist()), set(h[first[1] :].tolist())
    true = len(sets[0] & sets[1]) / len(sets[0] | sets[1])
    assert abs((m[0] == m[1]).mean() - true) < 0.2
    share = np.mean([jaccard.picks(np.arange(2000, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15), 0.1).mean()])
    assert share == pytest.approx(0.1, abs=0.01)


def test_runs_grow_with_the_recall():
    assert jaccard.runs_for(0.9) < jaccard.runs_for(0.999) < jaccard.runs_for(0.999999)


def test_components(spark):
    edges = [(i, i + 1) for i in range(0, 60)] + [(100, 101), (101, 102), (100, 102), (7, 7), (200, 5)]
    got = {(r["node"], r["component"]) for r in components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == {(i, 0) for i in [*range(61), 200]} | {(i, 100) for i in (100, 101, 102)}


def test_a_pair_with_an_empty_block_counts_nothing_again(spark):
    """Two near copies in more blocks than rows: in some runs of words they share a block."""
    for k in range(6):
        words = [f"k{k}w{i}" for i in range(300)]
        rows = [(1, " ".join(words)), (2, " ".join([*words, "more"]))]
        found = jaccard.similarity_classes(spark.createDataFrame(rows, "doc_id bigint, text string"), block_shingles=300)
        assert [r["n_links"] for r in found.collect()] == [1, 1]


def test_the_sieve_passes_every_member_and_few_others(spark):
    rows = spark.range(20_000).selectExpr("id AS key", "xxhash64(id) AS tie", "cast(id AS string) AS text")
    members = rows.where("key % 10 = 0").select("key", "tie")
    passed = {r["key"] for r in jaccard._sieve(rows, members).collect()}
    assert passed >= set(range(0, 20_000, 10)) and len(passed) < 2_000 + 18_000 / 10
    assert jaccard._sieve(rows, members, most=10).count() == 20_000  # too many for the map: all pass
    assert jaccard._sieve(rows, members.limit(0)).count() == 0


def near_copies(n, size, seed=3):
    """Hash sets of near copies and of others, side by side: (sizes, hashes)."""
    rng = np.random.default_rng(seed)
    base = rng.integers(0, 1 << 63, size, dtype=np.uint64)
    sets = [np.unique(np.concatenate((base[k % 7 :], rng.integers(0, 1 << 63, k % 23, dtype=np.uint64)))) for k in range(n)]
    return np.array([len(s) for s in sets]), np.concatenate(sets)


def test_a_large_group_is_compared_in_stripes(spark):
    """Links and forest as of all pairs at once, without a list of the pairs in memory."""
    import tracemalloc

    sizes, hashes = near_copies(1500, 40)
    sets = [set(x.tolist()) for x in np.split(hashes, np.cumsum(sizes)[:-1])]
    copies = np.arange(1500) % 3 + 1
    side = np.arange(1500) % 2
    some = range(0, 1500, 97)
    for own in (side, np.full(1500, -1)):
        links, tree = jaccard.exact_links(sizes, hashes, copies, own, 0.8)
        for i in some:
            similar = [j for j in range(1500) if j != i and (own[0] < 0 or own[i] != own[j]) and len(sets[i] & sets[j]) / len(sets[i] | sets[j]) >= 0.8]
            assert links[i] == copies[similar].sum()
        assert all(len(sets[i] & sets[j]) / len(sets[i] | sets[j]) >= 0.8 for i, j in tree)
    tracemalloc.start()
    jaccard.exact_links(sizes, hashes, copies, np.full(1500, -1), 0.8)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 6 * 1500 * 1500 * 4  # six matrices of all pairs; with all pairs read at once it was over twenty


def test_hash_arrays_are_views_of_the_column():
    import pyarrow as pa

    sets = [np.arange(k, dtype=np.uint64) for k in (3, 0, 5, 1)]
    for kind in (pa.binary(), pa.large_binary()):
        column = pa.array([s.tobytes() for s in sets], kind)
        assert [x.tolist() for x in jaccard._views(column)] == [s.tolist() for s in sets]
        assert [x.tolist() for x in jaccard._views(column[2:])] == [s.tolist() for s in sets[2:]]


def shuffled(df):
    """Bytes that the exchanges of a collected frame wrote."""
    total, nodes = 0, [df._jdf.queryExecution().executedPlan()]
    while nodes:
        node = nodes.pop()
        name = node.getClass().getSimpleName()
        if name == "AdaptiveSparkPlanExec" or name.endswith("QueryStageExec"):
            nodes.append(node.executedPlan() if name == "AdaptiveSparkPlanExec" else node.plan())
            continue
        if node.metrics().contains("shuffleBytesWritten"):
            total += int(node.metrics().apply("shuffleBytesWritten").value())
        nodes += [node.children().apply(i) for i in range(node.children().size())]
    return total


def test_rows_that_stay_are_not_moved(spark):
    """Texts of rows alone in their class go through no exchange; copies and repeated rows are still told apart."""
    rng = np.random.default_rng(5)
    lone = [(i, " ".join(f"{x:x}" for x in rng.integers(0, 1 << 62, 120))) for i in range(400)]
    rows = [*lone, lone[0], lone[0], (900, lone[1][1]), (901, lone[2][1] + " more"), (902, ""), (902, ""), (903, None)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    want = Counter([*lone, (902, ""), (902, ""), (903, None)])
    kept = jaccard.keep_one(df)
    assert Counter(map(tuple, kept.collect())) == want
    assert shuffled(kept) < sum(len(t or "") for _, t in rows) / 3
    assert Counter(map(tuple, jaccard.keep_one(df, most=1).collect())) == want  # too many for the map: all move
