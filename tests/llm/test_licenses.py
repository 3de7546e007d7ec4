import re
from collections import Counter

from flatjoin.llm import licenses


def brute(text, threshold=licenses.THRESHOLD):
    units = re.split(r"\r?\n", (text or "").lower())
    units += [p for p in re.split(r"\n[ \t\r]*\n", (text or "").lower()) if "\n" in p]
    units = [u for u in (" ".join(re.findall("[a-z0-9]+", u)) for u in units) if u]
    hits = []
    for u in units:
        w = u.split()
        own = Counter(zip(w, w[1:]))
        for name, t in sorted(licenses.TEMPLATES.items()):
            v = re.findall("[a-z0-9]+", t.lower())
            other = Counter(zip(v, v[1:]))
            dice = 2 * sum((own & other).values()) / max(1, sum(own.values()) + sum(other.values()))
            if dice >= threshold:
                hits.append((-dice, name))
    best = min(hits) if hits else None
    return len(units), len(hits), best and best[1], best and -best[0], ",".join(sorted({h[1] for h in hits}))


TEXTS = [
    None, "", "x", "Released under the MIT License.", "released UNDER the mit   license", "intro\nLicensed under CC BY-NC 4.0.\nmore",
    licenses.TEMPLATES["mit-notice"].replace(" associated", "\nassociated"), "a b\n\n" + licenses.TEMPLATES["gpl-3.0-notice"].replace(", ", ",\n") + "\n\nend",
    "Released under the Old License.", "Licensed under CC BY-SA 4.0. Licensed under CC BY-NC 4.0.", "the license " * 60, "Licensed under the Apache License, Version 2.0." * 3,
    "licen\u017fe mit", "word " * 5000,
]


def test_against_brute_force(spark):
    rows = [*enumerate(TEXTS), (None, TEXTS[3]), (3, TEXTS[3])]
    df = spark.createDataFrame([(*r, "x") for r in rows], "doc_id bigint, text string, _units string")
    found = licenses.scan_licenses(df)
    assert sorted(map(str, map(tuple, found.collect()))) == sorted(str((i, *brute(t))) for i, t in rows)


def test_no_python_on_the_path(documents):
    plan = licenses.scan_licenses(documents)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Exchange" not in plan


def test_given_documents(documents, empty):
    got = {r["doc_id"]: tuple(r)[1:] for r in licenses.scan_licenses(documents).collect()}
    assert got == {r["doc_id"]: brute(r["text"]) for r in documents.collect()}
    assert licenses.scan_licenses(empty).collect() == []


def test_units_at_the_threshold_itself(spark):
    texts = ["Code is released under the MIT License", "This file is licensed under CC BY-NC 4.0"]
    found = licenses.scan_licenses(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string"))
    got = {r["doc_id"]: tuple(r)[1:] for r in found.collect()}
    assert got == {i: brute(t) for i, t in enumerate(texts)} and all(r[1] for r in got.values())


def test_bounds_hold_every_size_that_can_reach_the_threshold():
    for size in range(1, 200):  # 2 * min / (size + n) >= 4 / 5, in whole numbers
        able = [n for n in range(1, 3 * size) if 10 * min(size, n) >= 4 * (size + n)]
        assert licenses.bounds(size, 0.8) == (able[0], able[-1])
