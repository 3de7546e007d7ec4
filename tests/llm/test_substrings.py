import hashlib
import random
import re
from collections import Counter

from flatjoin.llm import substrings

BLANK = re.compile(r"[^\x20\x09-\x0D]+")


def brute(rows, window):
    """Counter of (doc_id, n_words, n_removed, digest); ids in order, null last."""
    order = sorted(rows, key=lambda r: (r[0] is None, r[0] or 0, (r[1] or "").encode()))
    seen, out = set(), Counter()
    for key, text in order:
        words = BLANK.findall(text or "")
        gone = [False] * len(words)
        for s in range(len(words) - window + 1):
            k = tuple(words[s : s + window])
            if k in seen:
                gone[s : s + window] = [True] * window
            seen.add(k)
        kept = [w for w, g in zip(words, gone) if not g]
        out[key, len(words), sum(gone), hashlib.sha256(" ".join(kept).encode()).hexdigest()] += 1
    return out


def got(df):
    return Counter(map(tuple, df.select("doc_id", "n_words", "n_removed", "kept_sha256").collect()))


def pairs(df):
    return [(r[0], r[1]) for r in df.select("doc_id", "text").collect()]


def test_messy_table(messy):
    assert got(substrings.remove_repeats(messy)) == brute(pairs(messy), 20)


def test_small_tables_of_few_words(spark):
    rng = random.Random(1)
    rows = [(i, " ".join(rng.choice("ab") for _ in range(rng.randint(0, 25)))) for i in range(40)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    assert got(substrings.remove_repeats(df, window=6, anchor=3)) == brute(rows, 6)
    assert got(substrings.remove_repeats(df, window=3, anchor=3)) == brute(rows, 3)


def test_given_documents(documents):
    assert got(substrings.remove_repeats(documents)) == brute(pairs(documents), 20)


def test_batches_against_one_index(spark):
    rng = random.Random(2)
    passage = " ".join(rng.choice("abcdefgh") for _ in range(30))
    texts = [" ".join(rng.choice("abcdefghijklm") for _ in range(40)) + " " + (passage if i % 3 == 0 else "") for i in range(30)]
    rows = list(enumerate(texts))
    frame = lambda part: spark.createDataFrame(part, "doc_id bigint, text string")
    index = substrings.open_index(spark, frame(rows), window=8, anchor=4)
    total = Counter()
    for a in (0, 10, 20):
        store = frame(rows[:a]) if a else None
        total += got(substrings.ingest(frame(rows[a : a + 10]), index, store))
        if a == 10:
            substrings.compact(spark, index)
            assert len(index.runs) == 1
    assert total == brute(rows, 8)
    sorted_runs = index.read(spark).where("bucket >= 0").collect()
    assert all(list(memoryview(r["hashes"]).cast("Q")) == sorted(memoryview(r["hashes"]).cast("Q")) for r in sorted_runs)


def brute_later(store, batch, window):
    """The batch's rows where every window of the store came before."""
    seen = {tuple(w[i : i + window]) for _, t in store for w in [BLANK.findall(t or "")] for i in range(len(w) - window + 1)}
    out = Counter()
    for key, text in sorted(batch, key=lambda r: (r[0] is None, r[0] or 0, (r[1] or "").encode())):
        words = BLANK.findall(text or "")
        gone = [False] * len(words)
        for i in range(len(words) - window + 1):
            k = tuple(words[i : i + window])
            if k in seen:
                gone[i : i + window] = [True] * window
            seen.add(k)
        kept = [w for w, g in zip(words, gone) if not g]
        out[key, len(words), sum(gone), hashlib.sha256(" ".join(kept).encode()).hexdigest()] += 1
    return out


def test_indexed_documents_come_first_whatever_the_ids(spark):
    """Batches with smaller, equal, repeated and null ids; few words, so that anchors clash."""
    rng = random.Random(4)
    text = lambda: " ".join(rng.choice("abc") for _ in range(rng.randint(0, 60)))
    first = [(100 + i, text()) for i in range(25)] + [(None, text())]
    shared = first[3][1]
    second = [(i, text()) for i in range(12)] + [(1, shared), (103, shared), (103, text()), (None, shared), (None, text()), (7, None)]
    third = [(50, second[2][1]), (200, first[5][1] + " " + text())] + [(i, text()) for i in range(100, 110)]
    frame = lambda part: spark.createDataFrame(part, "doc_id bigint, text string")
    index = substrings.open_index(spark, frame(first), window=7, anchor=3)
    assert got(substrings.ingest(frame(first), index)) == brute(first, 7)
    assert got(substrings.ingest(frame(second), index, frame(first))) == brute_later(first, second, 7)
    index.ranges *= 2  # as it does when it grows: older runs are cut on reading
    assert got(substrings.ingest(frame(third), index, frame(first + second))) == brute_later(first + second, third, 7)


def test_ranges_grow_with_the_index(spark, documents):
    index = substrings.open_index(spark, documents)
    before = index.ranges
    index.bytes_held = 5 * before * substrings.RANGE_BYTES
    index.grow(documents)
    assert index.ranges == 4 * before


def test_empty(empty):
    assert substrings.remove_repeats(empty).collect() == []
