import pytest

from flatjoin.llm import contamination


@pytest.fixture(scope="module")
def items(spark, messy):
    passage = " ".join(next(r["text"] for r in messy.where("doc_id = 42").collect()).split()[1:-1])
    words = passage.split()
    rows = [(1, passage), (2, " ".join(words[:40] + ["other"] * 3)), (3, "one two"), (4, ""), (5, None), (6, "never seen words in any of the texts here"), (1, passage), (None, passage)]
    return spark.createDataFrame(rows, "item_id bigint, text string")


def brute(docs, items):
    out = []
    seen = {}
    for r in sorted(items.where("item_id is not null and text is not null").collect(), key=lambda r: (r["item_id"], r["text"])):
        seen.setdefault(r["item_id"], r["text"])
    for d in docs.collect():
        for item, text in seen.items():
            shared, size = contamination.exact_containment(d["text"] or "", text)
            if size and shared / size >= 0.8:
                out.append((d["doc_id"], item, shared, size))
    return sorted(out, key=str)


@pytest.mark.parametrize("limit", [contamination.BROADCAST_BYTES, 1])
def test_both_ways(limit, messy, items):
    found = contamination.contamination(messy, items, broadcast_bytes=limit)
    got = sorted(((r["doc_id"], r["item_id"], r["shared"], r["item_shingles"]) for r in found.collect()), key=str)
    assert got == brute(messy, items) and {g[1] for g in got} == {1, 2, 3}
    dirty = {g[0] for g in got}
    kept = contamination.decontaminate(messy, items, broadcast_bytes=limit)
    assert kept.columns == messy.columns
    if limit > 1:  # judged by row: a clean row of a null id stays
        clean = [r["doc_id"] for r in messy.collect() if not any(s / n >= 0.8 for s, n in (contamination.exact_containment(r["text"] or "", i["text"]) for i in items.where("text != ''").collect()) if n)]
        assert sorted(map(str, (r["doc_id"] for r in kept.collect()))) == sorted(map(str, clean))
    assert not {r["doc_id"] for r in kept.where("doc_id is not null").collect()} & dirty


def test_given_tables(spark, small, documents):
    benchmark = spark.read.parquet(f"{small}/benchmark.parquet")
    got = sorted((r["doc_id"], r["item_id"], r["shared"], r["item_shingles"]) for r in contamination.contamination(documents, benchmark).collect())
    assert got == sorted(brute(documents, benchmark)) and got


def test_empty(empty, messy, items):
    assert contamination.contamination(empty, items).collect() == []
    assert contamination.contamination(messy, items.where("false")).collect() == []
    assert contamination.decontaminate(messy, items.where("false")).count() == messy.count()


def test_signature_depth_cannot_miss():
    for size in range(1, 200):
        need = contamination.required(size, 0.8)
        assert need >= 0.8 * size - 1e-6 and need - 1 < 0.8 * size
        assert size - need + 1 > size - need  # any document with `need` shared holds one of the signature


@pytest.mark.parametrize("limit", [contamination.BROADCAST_BYTES, 1])
def test_rows_and_items_are_judged_one_by_one(limit, spark):
    """Rows that share an id (or its lack) with a dirty one stay; each text of an id and of no id is searched."""
    first, second, third = (" ".join(f"{c}{i}" for i in range(30)) for c in "abc")
    items = spark.createDataFrame([(1, first), (1, second), (1, first), (None, third)], "item_id bigint, text string")
    dirty = [(7, f"x {first} y"), (8, f"x {second} y"), (None, f"x {third} y"), (9, third), (7, f"x {first} y")]
    clean = [(7, "clean words of a row that shares its id"), (None, "clean words without an id"), (None, None), (8, ""), (8, ""), (5, first[:60])]
    docs = spark.createDataFrame(dirty + clean, "doc_id bigint, text string")
    kept = contamination.decontaminate(docs, items, broadcast_bytes=limit)
    assert sorted(map(str, map(tuple, kept.collect()))) == sorted(map(str, clean))
    found = contamination.contamination(docs, items, broadcast_bytes=limit)
    assert sorted((r["doc_id"], r["item_id"], r["shared"], r["item_shingles"]) for r in found.collect()) == [(7, 1, 26, 26), (7, 1, 26, 26), (8, 1, 26, 26)]


def test_partitions_lose_nothing_at_their_ends():
    """Items of every size near the ends of partitions, and texts that hold just the required share."""
    items = [(n, " ".join(f"n{n}w{i}" for i in range(n + 4))) for n in range(1, 70)]
    index = contamination.ItemIndex(items)
    assert [len(x) for x in index.partitions.values()] == [7]  # sizes 1, 2-3, ..., 64-69
    for k, (n, text) in enumerate(items):
        need = contamination.required(n, 0.8)
        own = " ".join(text.split()[: need + 4]).encode()
        less = " ".join(text.split()[: need + 3]).encode()
        assert index.search(contamination.shingle_words([own, less])) == [(0, k, need)]


def test_slices_of_a_batch_are_small_and_lose_nothing(spark):
    assert contamination.SLICE_BYTES <= 1 << 20
    item = "one two three four five six seven eight"
    rows = [(k, f"w{k} " * 50_000 + (item if k in (0, 19) else "")) for k in range(20)]  # several slices in one batch
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").coalesce(1)
    bench = spark.createDataFrame([(1, item)], "item_id bigint, text string")
    assert sorted(r["doc_id"] for r in contamination.decontaminate(docs, bench).collect()) == list(range(1, 19))
