import html
import re
import time

from flatjoin.llm import wrappers

PAGE = """<!doctype html><HTML><head><title>t &amp; u</title><style>p{{}}</style><script>if (a<b) document.write("<p>no</p>")</script></head>
<body><header class="site-header"><p>Site name</p></header><nav><ul><li><a href=/a>Home</a><li><a href="/b">About</a></ul></nav>
<div class="cookie-notice">We use cookies</div><aside>Side</aside>
<{tag}><h1>Title &lt;{n}&gt;</h1><p>First &amp; second<br>line {n}<p>Third <b>bold</b>&nbsp;text<!-- gone --> <ul><li>item one</li><li>item {n}</li></ul>
<div class="ad">Buy now</div><form><p>Sign up</p></form><section id="comments"><p>Nice!</p></section></{end}>
<div class="sidebar">More</div><footer>&copy; foot</footer></body></html>"""
WANT = "Title <{n}>\nFirst & second line {n}\nThird bold text\nitem one\nitem {n}"


def text_of(page, pages=None):
    rules = wrappers.infer(pages or [page])[1]
    return "\n".join(wrappers.extract_blocks(page, rules)[0])


def test_article_text():
    for tag in ("article", "main", 'div class="post"'):
        pages = [PAGE.format(tag=tag, end=tag.split()[0], n=n) for n in range(4)]
        for n, page in enumerate(pages):
            assert text_of(page, pages) == WANT.format(n=n)
            if "div" not in tag:
                assert text_of(page) == WANT.format(n=n)


def test_odd_markup():
    text = lambda p: "\n".join(wrappers.extract_blocks(p, None)[0])
    for text in (text, text_of):
        assert text("") == "" and text("<article></article>") == "" and text("no tags at all") == "no tags at all"
        assert text("<article><p>a < b & c &#65;&#x42;</p></article>") == "a < b & c AB"
        assert text("<nav><ul><li>menu</ul><article><p>kept</p></article>") == "kept"
        assert text("<article><p>x<script>var t='</article>';</script>y</p></article><p>out</p>") == "xy"
        assert text("<ARTICLE><P>up</P></ARTICLE>") == "up"
        assert text("<article><!-- <p>no</p> --><p title='a>b'>yes</p>") == "yes"
        assert text("<article>" + "<div>" * 5000 + "deep" + "</div>" * 5000 + "</article>") == "deep"


def test_names_that_only_sound_like_chrome():
    for label in ("social-history", "notice-period", "search-for-truth", "menu-of-the-day", "share-prices"):
        page = f'<article><p>One.</p><div class="{label}"><p>Real article text.</p></div></article>'
        assert text_of(page) == "One.\nReal article text."


def test_template_without_any_known_name():
    """No class names chrome here: what changes and is no link list is the article."""
    make = lambda n: (
        f'<body><div class="x1"><ul>{"".join(f"<li><a href=/{k}{n}>go {k} {n}</a></li>" for k in range(5))}</ul></div><div class="x2">Same words everywhere</div>'
        f'<div class="x3"><h2>Head {n}</h2>{"".join(f"<p>Long text {n} of line {k} that goes on for a while.</p>" for k in range(6))}<div class="x4">Always here</div></div>'
        f'<div class="x5">Short {n}</div></body>'
    )
    pages = [make(n) for n in range(5)]
    for n, page in enumerate(pages):
        assert text_of(page, pages) == "\n".join([f"Head {n}", *(f"Long text {n} of line {k} that goes on for a while." for k in range(6))])
        assert wrappers.extract_blocks(page, wrappers.infer(pages)[1])[2]


def test_chrome_names_on_the_article_itself():
    """The host calls its articles comments: they hold nearly all text, so they stay."""
    pages = [f'<body><nav>m</nav><div class="comments"><p>{"A long report %d. " % n * 20}</p></div><div class="ad">Buy {n}</div></body>' for n in range(4)]
    for n, page in enumerate(pages):
        assert text_of(page, pages) == " ".join([f"A long report {n}."] * 20)


def test_unseen_parts_and_pages_off_the_wrapper():
    pages = [f"<body><article><h1>T {n}</h1><p>body {n}</p></article></body>" for n in range(4)]
    rules = wrappers.infer(pages)[1]
    odd = "<body><article><h1>T</h1><table><tr><td>new part</td></tr></table><section id='comments'><p>Nice</p></section></article></body>"
    assert wrappers.extract_blocks(odd, rules) == (["T", "new part"], "article", True)
    assert wrappers.extract_blocks("<main><p>other</p></main>", rules) == (["other"], "main", False)


def test_long_pages_are_aligned_in_bounded_time():
    pages = ["<div id=c>" + "".join(f"<p>x{n}{k}</p><h{1 + (k + n) % 6}>h</h{1 + (k + n) % 6}>" for k in range(4000)) + "</div>" for n in range(3)]
    began = time.monotonic()
    rules = wrappers.infer(pages)[1]
    assert len(wrappers.extract_blocks(pages[0], rules)[0]) >= 4000
    assert time.monotonic() - began < 30


def test_wrapper_is_union_free():
    pages = [PAGE.format(tag="article", end="article", n=n) for n in (1, 2, 3)]
    pages[1] = pages[1].replace("<aside>Side</aside>", "")
    container, _, pattern = wrappers.infer(pages)
    assert container == "article" and "|" not in pattern
    assert "(<li>" in pattern and ")+" in pattern  # a repeated group
    assert "(<aside>" in pattern and ")?" in pattern  # an optional one
    assert "<h1>#</h1>" in pattern  # a slot
    assert "Site name" in pattern and "Title" not in pattern


def test_container_without_article():
    pages = [f'<body><div class="top">Shop</div><div id="content"><p>{"long text %d " % n * 30}</p></div><div class="end">x</div></body>' for n in range(3)]
    assert wrappers.infer(pages)[0] == "div#content"


def test_hosts_share_a_wrapper(spark):
    rows = [(i, f"http://h{i % 2}.example/p{i}", PAGE.format(tag="main", end="main", n=i) if i % 2 else PAGE.format(tag="article", end="article", n=i)) for i in range(16)]
    rows += [(100, None, None), (101, "http://h0.example/x", ""), (None, "http://h1.example/y", "<article><p>z</p></article>"), (3, rows[3][1], rows[3][2])]
    df = spark.createDataFrame([(*r, "c", "d") for r in rows], "page_id bigint, url string, html string, host string, container string")
    found = wrappers.extract(df).collect()
    assert len(found) == len(rows)
    for r in found:
        want = {100: "", 101: "", None: "z"}.get(r["page_id"], WANT.format(n=r["page_id"]))
        assert r["text"] == want and r["n_chars"] == len(want)
    assert wrappers.extract(df.where("false")).collect() == []


def test_given_pages(spark, small):
    pages = spark.read.parquet(f"{small}/pages.parquet")
    got = {r["page_id"]: r["text"] for r in wrappers.extract(pages).collect()}
    for r in pages.collect():
        inner = re.search("<article>(.*)</article>", r["html"], re.DOTALL)[1]
        blocks = [" ".join(html.unescape(re.sub("<[^>]*>", "", b)).split()) for b in re.split("</?(?:p|h1)>", inner)]
        assert got[r["page_id"]] == "\n".join(b for b in blocks if b)
