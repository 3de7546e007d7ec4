"""Language identification with interpolated Kneser-Ney character models.

Texts become letter symbols: case folded, every run of other characters one boundary. For
each language an order-``ORDER`` model with absolute discounting and continuation counts is
trained; the probabilities of all languages stand side by side under one sorted array of
packed n-gram keys for each order, with a sorted array of contexts for the back-off weights.
A text gets the language of the lowest cross-entropy per symbol. A text is rejected when its
cross-entropy exceeds what a calibration part of the language's sample shows for its length.

Every letter of the sample has its own symbol, and every labelled language its own model.
Training reads a sample of about ``SAMPLE_DOCS`` labelled rows for each language (documented
bound; the broadcast model grows with languages times n-grams); whole texts.
Prediction reads every whole text and nothing but the text.

Defined cases: a null text or one without letters is ``und`` with score 0 and rejected; no
labelled rows: every text is ``und``; null ids are not trained on; repeated rows stay.
"""

from __future__ import annotations

import functools
import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batches_of, give_back

ORDER = 4
BITS = 16  # of a symbol: four fill a key, whose sign then is the first symbol's highest bit
#: Symbols that the lowest order shares the mass among, at least.
SYMBOLS = 64
SAMPLE_DOCS = 400
CODEPOINTS = 0x110000
#: Rejection: calibration texts are cut to pieces of these many n-grams; a text is rejected when its
#: excess over the language's mean is more than ``REJECT_MARGIN`` nats above what all but
#: ``1 - REJECT_QUANTILE`` of the language's own pieces of its length show, and more than the floor.
LADDER = (16, 64, 256, 1024, 4096)
REJECT_QUANTILE, REJECT_MARGIN, REJECT_FLOOR = 0.995, 0.75, 1.25
SCHEMA = "doc_id bigint, held_out boolean, lang_pred string, score double, entropy double, rejected boolean"


@functools.lru_cache(maxsize=1)
def letter_table() -> np.ndarray:
    """Which code points are letters."""
    return np.fromiter((chr(i).isalpha() for i in range(CODEPOINTS)), dtype=bool, count=CODEPOINTS)


@functools.lru_cache(maxsize=1)
def lower_table() -> np.ndarray:
    """Lower case of each code point, where that is one code point."""
    return np.fromiter((ord(c) if len(c := chr(i).lower()) == 1 else i for i in range(CODEPOINTS)), dtype=np.uint32, count=CODEPOINTS)


@functools.lru_cache(maxsize=4)
def symbol_table(alphabet: str) -> np.ndarray:
    """Symbol of each code point: 0 boundary, 1 a letter that was not learned, then the alphabet."""
    if len(alphabet) + 2 > 1 << BITS:
        raise ValueError(f"{len(alphabet)} letters do not fit into symbols of {BITS} bits")
    own = np.ones(CODEPOINTS, dtype=np.uint16)
    own[[ord(c) for c in alphabet]] = np.arange(2, len(alphabet) + 2)
    return np.where(letter_table(), own[lower_table()], np.uint16(0))


def fold(points: np.ndarray, table: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Symbols and their text numbers, runs of boundaries collapsed within a text."""
    symbols = table[points]
    keep = np.ones(len(symbols), dtype=bool)
    keep[1:] = (symbols[1:] != 0) | (symbols[:-1] != 0) | (doc[1:] != doc[:-1])
    return symbols[keep], doc[keep]


def codes(symbols: np.ndarray, doc: np.ndarray, order: int) -> tuple[np.ndarray, np.ndarray]:
    """Packed n-grams that end at each symbol of the same text."""
    n = len(symbols) - order + 1
    if n <= 0:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    code = np.zeros(n, dtype=np.int64)
    for k in range(order):
        code = (code << BITS) | symbols[k : k + n]
    inside = doc[:n] == doc[order - 1 :]
    return code[inside], doc[:n][inside]


class KneserNey:
    """Sorted-array tables for all languages; ``logp`` gives a row of values for each n-gram."""

    def __init__(self, samples: dict[str, list[str]], order: int = ORDER, discount: float = 0.75):
        self.langs = sorted(samples)
        self.order = order
        letters: dict[str, int] = {}
        for texts in samples.values():
            for c in "".join(texts).lower():
                letters[c] = letters.get(c, 0) + 1
        ranked = sorted((c for c in letters if c.isalpha()), key=lambda c: (-letters[c], c))
        self.alphabet = "".join(ranked)
        self.base = 1.0 / max(SYMBOLS, len(ranked) + 2)
        # keys[n], probs[n] by order; contexts[n], weights[n] by the order of the n-gram.
        self.keys: dict[int, np.ndarray] = {}
        self.probs: dict[int, np.ndarray] = {}
        self.contexts: dict[int, np.ndarray] = {}
        self.weights: dict[int, np.ndarray] = {}
        self._train([samples[x] for x in self.langs], discount)
        self.means = np.zeros(len(self.langs))
        self.limits = np.full((len(self.langs), len(LADDER)), REJECT_FLOOR)

    def _train(self, by_lang: list[list[str]], d: float) -> None:
        grams: list[dict[int, tuple[np.ndarray, np.ndarray]]] = []
        for texts in by_lang:
            symbols, doc = self.symbols(texts)
            own = {self.order: np.unique(codes(symbols, doc, self.order)[0], return_counts=True)}
            for n in range(self.order - 1, 0, -1):
                # Continuation counts: distinct symbols that precede the n-gram.
                longer = own[n + 1][0]
                own[n] = np.unique(longer & ((1 << (BITS * n)) - 1), return_counts=True)
            grams.append(own)
        for n in range(1, self.order + 1):
            keys = np.unique(np.concatenate([g[n][0] for g in grams]))
            contexts = np.unique(keys >> BITS)
            weights = np.ones((len(contexts), len(grams)))
            probs = np.zeros((len(keys), len(grams)))
            for j, g in enumerate(grams):
                gram, count = g[n]
                at = np.searchsorted(contexts, gram >> BITS)
                total = np.bincount(at, weights=count, minlength=len(contexts))
                kinds = np.bincount(at, minlength=len(contexts))
                seen = total > 0
                weights[seen, j] = d * kinds[seen] / total[seen]
                probs[np.searchsorted(keys, gram), j] = np.maximum(count - d, 0) / total[at]
            lower = self._values(keys & ((1 << (BITS * (n - 1))) - 1), n - 1, len(grams))
            probs += weights[np.searchsorted(contexts, keys >> BITS)] * lower
            self.keys[n], self.probs[n], self.contexts[n], self.weights[n] = keys, probs, contexts, weights
        self.logs = np.log(self.probs[self.order]).astype(np.float32)

    def _values(self, code: np.ndarray, n: int, width: int) -> np.ndarray:
        """Probabilities of n-grams of order n, seen or not."""
        if n == 0:
            return np.full((len(code), width), self.base)
        keys = self.keys[n]
        at = np.minimum(np.searchsorted(keys, code), max(0, len(keys) - 1))
        found = keys[at] == code if len(keys) else np.zeros(len(code), dtype=bool)
        out = np.empty((len(code), width))
        out[found] = self.probs[n][at[found]]
        if not found.all():
            rest = code[~found]
            contexts = self.contexts[n]
            where = np.minimum(np.searchsorted(contexts, rest >> BITS), max(0, len(contexts) - 1))
            weight = np.ones((len(rest), width))
            if len(contexts):
                known = contexts[where] == rest >> BITS
                weight[known] = self.weights[n][where[known]]
            out[~found] = weight * self._values(rest & ((1 << (BITS * (n - 1))) - 1), n - 1, width)
        return out

    def symbols(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        table = symbol_table(self.alphabet)
        points = np.frombuffer("".join(f" {t} " for t in texts).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
        return fold(points, table, np.repeat(np.arange(len(texts)), [len(t) + 2 for t in texts]))

    def scored(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(letters of each text, text of each n-gram, log-probabilities by n-gram and language)."""
        symbols, doc = self.symbols(texts)
        letters = np.bincount(doc[symbols != 0], minlength=len(texts))
        code, doc = codes(symbols, doc, self.order)
        keys = self.keys[self.order]
        at = np.minimum(np.searchsorted(keys, code), len(keys) - 1)
        logs = self.logs[at]
        missing = np.flatnonzero(keys[at] != code)
        if len(missing):
            distinct, back = np.unique(code[missing], return_inverse=True)
            logs[missing] = np.log(self._values(distinct, self.order, len(self.langs)))[back]
        return letters, doc, logs

    def sums(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(n-grams scored, letters, summed log-probabilities by language) of each text."""
        letters, doc, logs = self.scored(texts)
        count = np.bincount(doc, minlength=len(texts))
        total = np.stack([np.bincount(doc, weights=logs[:, j], minlength=len(texts)) for j in range(len(self.langs))], axis=1)
        return count, letters, total

    def calibrate(self, held: dict[str, list[str]]) -> None:
        """Mean per symbol of each language's own texts, and by length how far its pieces lie above."""
        for j, lang in enumerate(self.langs):
            texts = [t for t in held.get(lang, []) if t]
            _, doc, logs = self.scored(texts) if texts else (None, np.zeros(0, dtype=np.int64), np.zeros((0, len(self.langs))))
            own = -logs[:, j].astype(np.float64)
            if not len(own):
                self.means[j] = -math.log(self.base)
                continue
            self.means[j] = float(own.mean())
            edge = np.flatnonzero(np.concatenate(([True], doc[1:] != doc[:-1], [True])))
            limit = math.inf
            for k, size in enumerate(LADDER):
                pieces = [own[a : a + (b - a) // size * size].reshape(-1, size).mean(axis=1) for a, b in zip(edge, edge[1:]) if b - a >= size]
                if pieces:
                    seen = np.quantile(np.concatenate(pieces) - self.means[j], REJECT_QUANTILE)
                    limit = min(limit, max(REJECT_FLOOR, float(seen) + REJECT_MARGIN))  # longer pieces never vary more
                self.limits[j, k] = limit if limit < math.inf else -math.log(self.base)

    def judge(self, texts: list[str | None]) -> list[tuple[str, float, float | None, bool]]:
        """(language, score, cross-entropy, rejected) of each text."""
        plain = [t or "" for t in texts]
        count, letters, total = self.sums(plain)
        entropy = -total / np.maximum(count, 1)[:, None]
        order = np.argsort(entropy, axis=1, kind="stable")
        out = []
        for i in range(len(plain)):
            if not letters[i]:
                out.append(("und", 0.0, None, True))
                continue
            if not count[i]:  # too short for one n-gram: judge the letters alone
                symbols, doc = self.symbols([plain[i]])
                n = len(symbols)
                code = 0
                for s in symbols:
                    code = (code << BITS) | int(s)
                own = -np.log(self._values(np.array([code]), min(n, self.order), len(self.langs)))[0]
            else:
                own = entropy[i]
            best, second = np.argsort(own, kind="stable")[:2] if len(own) > 1 else (0, 0)
            margin = float(own[second] - own[best]) * min(int(count[i]) or 1, 50)
            score = 1.0 / (1.0 + math.exp(-margin)) if len(own) > 1 else 1.0
            rung = max(0, int(np.searchsorted(LADDER, int(count[i]), side="right")) - 1)
            slack = self.limits[best, rung] * math.sqrt(max(1.0, LADDER[0] / max(1, int(count[i]))))  # below the first rung
            rejected = bool(own[best] > self.means[best] + slack)
            out.append((self.langs[best], score, float(own[best]), rejected))
        return out


def held_out(id_col: str = "doc_id"):
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % 4 == 2


def train(df: DataFrame, sample_docs: int = SAMPLE_DOCS, lang_col: str = "lang") -> KneserNey | None:
    """Model of the labelled rows that are not held out; None where there are none.

    Rows are drawn by a hash of their id, in each language at the rate that gives about
    ``sample_docs``; a fifth of them calibrates.
    """
    labelled = df.select(
        F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col(lang_col).cast("string").alias("lang")
    ).where(F.col("doc_id").isNotNull() & F.col("lang").isNotNull() & ~held_out())
    counts = labelled.groupBy("lang").count().orderBy(F.desc("count"), "lang").collect()
    if not counts:
        return None
    place = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20))
    chosen = F.lit(False)
    for r in counts:
        limit = (1 << 20) if r["count"] <= sample_docs else math.ceil((1 << 20) * sample_docs / r["count"])
        chosen = chosen | ((F.col("lang") == r["lang"]) & (place < limit))
    rows = sorted(labelled.where(chosen & F.col("text").isNotNull()).collect(), key=lambda r: (r["doc_id"], r["lang"], r["text"]))
    fit: dict[str, list[str]] = {}
    held: dict[str, list[str]] = {}
    for k, r in enumerate(rows):
        (held if k % 5 == 4 else fit).setdefault(r["lang"], []).append(r["text"])
    for lang in held:
        fit.setdefault(lang, held[lang])
    if not any(any(c.isalpha() for c in t) for texts in fit.values() for t in texts):
        return None
    model = KneserNey(fit)
    model.calibrate({x: held.get(x) or fit[x] for x in model.langs})
    return model


def identify(df: DataFrame, model: KneserNey | None, keep: bool = False) -> DataFrame:
    """Predictions for every row. ``keep``: the input's columns with the accepted rows only."""
    spark = df.sparkSession
    shared = spark.sparkContext.broadcast(model)

    def judge(frames):
        import pyarrow as pa

        own = shared.value
        for whole in frames:
            for batch in batches_of([whole], chars=1 << 20):
                texts = batch.column(2).to_pylist()
                found = own.judge(texts) if own is not None and texts else [("und", 0.0, None, True)] * len(texts)
                lang, score, entropy, rejected = zip(*found, strict=True) if found else ((), (), (), ())
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0), batch.column(1), pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(entropy, pa.float64()), pa.array(rejected, pa.bool_())],
                    names=[x.split()[0] for x in SCHEMA.split(", ")],
                )

    if keep:

        @F.pandas_udf("boolean")
        def accepted(texts):
            import pandas as pd

            values = [None if x is None or x != x else x for x in texts]
            out = []
            at = 0
            while at < len(values):
                end, held = at, 0
                while end < len(values) and (end == at or held < 1 << 20):
                    held += len(values[end] or "")
                    end += 1
                own = shared.value
                out += [not x[3] for x in own.judge(values[at:end])] if own is not None else [False] * (end - at)
                at = end
            give_back()
            return pd.Series(out, dtype=bool)

        return df.where(accepted(F.col("text").cast("string")))
    chosen = df.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce(held_out(), F.lit(False)).alias("held_out"), F.col("text").cast("string").alias("text"))
    return chosen.mapInArrow(judge, SCHEMA)
