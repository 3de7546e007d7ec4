import random
import re

from flatjoin.llm import urls


def by_regex(glob: bytes, text: bytes) -> bool:
    parts = [b".*" if c == 42 else b"." if c == 63 else re.escape(bytes([c])) for c in glob]
    return re.fullmatch(b"".join(parts), text, re.DOTALL) is not None


def test_automaton_against_regular_expressions():
    rng = random.Random(4)
    globs = [bytes(rng.choice(b"ab*?c") for _ in range(rng.randint(0, 40))) for _ in range(60)] + [b"*" * 5, b"a" * 130]
    texts = [bytes(rng.choice(b"abc") for _ in range(rng.randint(0, 30))) for _ in range(300)] + [b"", b"a" * 130]
    found = urls.GlobAutomaton(globs).run(texts)
    assert [[by_regex(g, t) for g in globs] for t in texts] == found.tolist()


def reference(url):
    if url is None or "://" not in url:
        return "", "", None, "allow"
    rest = url.split("://", 1)[1]
    host = re.match(r"[^/?#]*", rest)[0]
    path = re.match(r"[^?#]*", rest[len(host) :])[0]
    host = re.sub("[A-Z]", lambda m: m[0].lower(), host)
    fits = [r for r in urls.RULES if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path)]
    best = max(fits, key=lambda r: len(r.name), default=None)
    other = any(by_regex(g.encode() + b"*", host.encode()) for g in urls.METHOD_GLOBS)
    return host, path, best and best.name, best.verdict if best else "block" if other else "allow"


CASES = [
    None, "", "no scheme", "http://", "http:///en/", "http://COM/en/", "http://a.example.com/en/7x", "http://example.com/en/8", "http://xexample.com/en/7",
    "ftp://example.NET/de/8?q=/de/", "https://example.net/de/9#x", "http://a.org/es/", "http://a.org/es", "http://org/es/1", "http://a.b?x://c.com/en/",
    "http://foo.org/x.com/en/1", "http://spam-farm.example.info/", "http://a.example.com:80/en/1", "http://É.com/en/ß", "x://a://b.com/en/", "http://a.com/EN/", "http://cheap-pills.example.com/en/7",
    "http://a.com\n/en/",
]


def test_rules(spark):
    rows = [(i, u) for i, u in enumerate(CASES)] + [(None, CASES[4]), (0, CASES[0])]
    found = urls.judge_urls(spark.createDataFrame(rows, "page_id bigint, url string").repartition(2)).collect()
    assert sorted((str(r[0]), *map(str, r[1:5])) for r in found) == sorted((str(i), *map(str, reference(u))) for i, u in rows)


def test_pages(spark, small):
    pages = spark.read.parquet(f"{small}/pages.parquet")
    want = {r["page_id"]: reference(r["url"]) for r in pages.collect()}
    assert {r["page_id"]: tuple(r[1:5]) for r in urls.judge_urls(pages).collect()} == want
    assert urls.judge_urls(pages.where("false")).collect() == []
