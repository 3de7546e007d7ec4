import math
import random
import re
from collections import Counter, defaultdict

import numpy as np
import pytest

from flatjoin.llm import langid


@pytest.fixture(scope="module")
def model():
    return langid.KneserNey({"aa": ["the cat sat on the mat and the dog ran"] * 3, "bb": ["der hund lief und die katze schlief dort"] * 3}, order=3)


def test_probabilities_sum_to_one(model):
    symbols, doc = model.symbols(["the dog sat"])
    known = langid.codes(symbols, doc, 2)[0]
    for context in [*known[:5], 63, 0]:
        grams = (int(context) << langid.BITS) | np.arange(langid.SYMBOLS)
        assert np.allclose(model._values(grams, 3, 2).sum(axis=0), 1.0)


def test_interpolation_by_hand():
    model = langid.KneserNey({"x": ["ab"]}, order=2, discount=0.5)
    a, b = (int(s) for s in model.symbols(["ab"])[0][1:3])
    # "ab" becomes boundary a b boundary: every bigram once, each symbol after one other.
    uni = (1 - 0.5) / 3 + 0.5 * 3 / 3 / langid.SYMBOLS
    assert model._values(np.array([b]), 1, 1)[0, 0] == pytest.approx(uni)
    assert model._values(np.array([(a << langid.BITS) | b]), 2, 1)[0, 0] == pytest.approx(0.5 + 0.5 * uni)
    assert model._values(np.array([(a << langid.BITS) | a]), 2, 1)[0, 0] == pytest.approx(0.5 * uni)


def test_cross_entropy_is_the_mean_log(model):
    count, letters, total = model.sums(["the cat", ""])
    symbols, doc = model.symbols(["the cat"])
    code = langid.codes(symbols, doc, 3)[0]
    want = sum(math.log(model._values(np.array([c]), 3, 2)[0, 0]) for c in code)
    assert total[0, 0] == pytest.approx(want, rel=1e-5) and count[0] == len(code) and letters.tolist() == [6, 0]


def test_held_out_accuracy(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = langid.identify(docs, langid.train(docs)).where("held_out").collect()
    lang = {r["doc_id"]: r["lang"] for r in docs.collect()}
    judged = [r for r in rows if lang[r["doc_id"]] is not None]
    right = sum(r["lang_pred"] == lang[r["doc_id"]] for r in judged)
    assert len(judged) > 200 and right / len(judged) > 0.97
    assert all(0 <= r["score"] <= 1 for r in rows)
    assert sum(r["rejected"] for r in rows) <= 0.02 * len(rows)


def test_messy_table(messy):
    model = langid.train(messy)
    rows = langid.identify(messy, model).collect()
    assert len(rows) == messy.count()
    texts = {}
    for r in messy.collect():
        texts.setdefault(r["doc_id"], []).append(r["text"])
    for r in rows:
        if all(not any(c.isalpha() for c in t or "") for t in texts[r["doc_id"]]):
            assert (r["lang_pred"], r["score"], r["rejected"]) == ("und", 0.0, True)
        else:
            assert r["lang_pred"] in model.langs
    kept = langid.identify(messy, model, keep=True)
    assert kept.columns == messy.columns
    assert sorted(map(str, (r["doc_id"] for r in kept.collect()))) == sorted(str(r["doc_id"]) for r in rows if not r["rejected"])


def test_gibberish_is_rejected(spark, documents):
    rows = [(1, "qzxv jwqk zzxq vvkj " * 40), (2, "日本語の文章です" * 20)]
    found = langid.identify(spark.createDataFrame(rows, "doc_id bigint, text string"), langid.train(documents)).collect()
    assert all(r["rejected"] for r in found)


def test_junk_goes_and_clean_text_stays(spark, documents):
    """Calibrated rejection on a mixed table: other scripts, other languages and noise go, whole
    documents and their sentences stay."""
    junk = [
        "Съешь ещё этих мягких французских булок да выпей чаю",
        "wszystkie ludzkie istoty rodzą się wolne i równe pod względem swej godności i swych praw",
        "xkcd qwrt zzxv pqlmn bvcxz wrtpl kjhgf mnbvc",
        "人人生而自由 在尊严和权利上一律平等",
        "zq9 xx7 kk3 vvw zzp qqj xkq jjx wwz " * 30,
    ]
    clean = [r["text"] for r in documents.where("text is not null").orderBy("doc_id").limit(150).collect()]
    model = langid.train(documents)
    assert all(x[3] for x in model.judge(junk))
    assert not any(x[3] for x in model.judge(clean))
    assert np.all(np.diff(model.limits, axis=1) <= 0)  # longer texts are judged more strictly


def test_without_labels(empty, messy):
    from pyspark.sql import functions as F

    assert langid.identify(empty, langid.train(messy)).collect() == []
    bare = messy.withColumn("lang", F.lit(None).cast("string"))
    assert langid.train(bare) is None and langid.train(empty) is None
    assert {r["lang_pred"] for r in langid.identify(messy, None).collect()} == {"und"}


def test_every_learned_letter_has_its_own_symbol():
    """Scripts of far more letters than one alphabet, which differ in their letters alone."""
    starts = {"latin": 0x61, "greek": 0x3B1, "cyrillic": 0x430, "thai": 0xE01, "han": 0x4E00, "other han": 0x6E00}
    samples = {x: ["".join(chr(a + (i * 7 + k) % (24 if a < 0x4E00 else 3000)) for i in range(4000)) for k in range(3)] for x, a in starts.items()}
    model = langid.KneserNey(samples)
    letters = sorted({c for texts in samples.values() for t in texts for c in t if c.isalpha()})
    assert len(letters) > 6000 and len(set(model.symbols(["".join(letters)])[0].tolist())) == len(letters) + 1
    for x, texts in samples.items():
        lang, score, _, _ = model.judge([texts[1][50:90]])[0]
        assert lang == x and score > 0.9
    code = langid.codes(*model.symbols(["ab"]), 2)[0]
    grams = (int(code[0] >> langid.BITS) << langid.BITS) | np.arange(len(letters) + 2)
    assert np.allclose(model._values(grams, 2, len(samples)).sum(axis=0), 1.0)


def test_every_labelled_language_is_learned(spark):
    rows = [(i * 80 + k, f"{chr(0x4E00 + k) * 3} " * 20, f"l{k}") for k in range(80) for i in range(6)]
    model = langid.train(spark.createDataFrame(rows, "doc_id bigint, text string, lang string"))
    assert len(model.langs) == 80


def test_folding_keeps_letters_apart():
    model = langid.KneserNey({"x": ["iisıſs σς"] * 2}, order=2)
    symbols = lambda t: model.symbols([t])[0].tolist()
    assert symbols("ISΣ") == symbols("isσ") and symbols("i") != symbols("ı") and symbols("s") != symbols("ſ")


class PlainKneserNey:
    """The same model from its definition: strings, dictionaries and one recursion."""

    def __init__(self, texts, letters, size, order, d):
        self.letters, self.size, self.order, self.d = letters, size, order, d
        self.count = {order: Counter(g for t in texts for g in self.grams(t))}
        for n in range(order - 1, 0, -1):
            self.count[n] = Counter(g[1:] for g in self.count[n + 1])  # kinds of symbols before it
        self.after = {n: defaultdict(Counter) for n in self.count}
        for n, grams in self.count.items():
            for g, k in grams.items():
                self.after[n][g[:-1]][g[-1]] += k

    def grams(self, text):
        folded = "".join(c if c in self.letters else "?" if c.isalpha() else " " for c in text.lower())
        folded = re.sub(" +", " ", f" {folded} ")
        return [folded[i : i + self.order] for i in range(len(folded) - self.order + 1)]

    def p(self, gram):
        n = len(gram)
        if not n:
            return 1 / self.size
        seen = self.after[n].get(gram[:-1])
        if not seen:
            return self.p(gram[1:])
        total = sum(seen.values())
        return max(seen[gram[-1]] - self.d, 0) / total + self.d * len(seen) / total * self.p(gram[1:])

    def entropy(self, text):
        grams = self.grams(text)
        return -sum(math.log(self.p(g)) for g in grams) / len(grams)


def test_entropies_and_choices_equal_a_plain_model(documents):
    by_lang = defaultdict(list)
    for r in documents.where("text is not null and lang is not null").orderBy("doc_id").collect():
        by_lang[r["lang"]].append(r["text"])
    fit = {x: texts[:6] for x, texts in by_lang.items()}
    model = langid.KneserNey(fit)
    size = max(langid.SYMBOLS, len(model.alphabet) + 2)
    plain = [PlainKneserNey(fit[x], set(model.alphabet), size, langid.ORDER, 0.75) for x in model.langs]
    rng = random.Random(2)
    texts = [t[a : a + 200] for ts in by_lang.values() for t in ts[6:16] for a in [rng.randrange(max(1, len(t) - 200))]]
    texts += ["ab", "Ünknown λ letters 12,5 ... and MORE", " x1y2z3 " * 20]
    assert len(model.langs) > 2 and len(texts) > 30
    for text, (lang, _, entropy, _) in zip(texts, model.judge(texts), strict=True):
        if len(plain[0].grams(text)) == 0:
            continue
        want = [m.entropy(text) for m in plain]
        assert entropy == pytest.approx(min(want), rel=1e-5)
        if sorted(want)[1] - min(want) > 1e-4:
            assert lang == model.langs[want.index(min(want))]
