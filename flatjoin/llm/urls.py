"""URL filter: glob rules run as one bit-parallel automaton.

All globs are laid side by side in the bits of a multiword state. A step shifts every
pattern at once, keeps the positions whose byte class fits, and lets ``*`` positions hold
their bit; a column of URLs is simulated together, one step for each byte position. The
state vector's width depends on the rules only.

A rule fits its host and every subdomain and any path that starts with the rule's path, so
it becomes the two globs ``host/path*`` and ``*.host/path*``; the longest fitting rule wins
(ties: the first listed). URLs that no rule fits are judged by the host globs in
``METHOD_GLOBS``; otherwise they are allowed.

Defined cases: a null URL or one without ``://`` has an empty host and path, no rule, and
is allowed; repeated rows stay; other columns are ignored.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


#: Stands between host and path; no UTF-8 text holds this byte.
CUT = b"\xff"


@dataclass(frozen=True)
class UrlRule:
    host: str
    path: str
    verdict: str

    @property
    def name(self) -> str:
        return self.host + self.path

    def globs(self) -> tuple[bytes, bytes]:
        own = self.host.encode() + CUT + self.path.encode() + b"*"
        return own, b"*." + own


# The rules that the contract names.
RULES = (
    UrlRule("com", "/en/", "block"),
    UrlRule("example.com", "/en/7", "allow"),
    UrlRule("net", "/de/", "allow"),
    UrlRule("example.net", "/de/8", "block"),
    UrlRule("org", "/es/", "block"),
)
#: Advertising, betting and spam hosts (host part, then any path).
METHOD_GLOBS = ("*ads-track.*", "*adserver.*", "*free-bets.*", "*cheap-pills.*", "*spam-farm.*", "*casino-*")
SCHEMA = "page_id bigint, host string, path string, rule string, verdict string, glob string"


class GlobAutomaton:
    """Shift-And over many anchored globs (``*``: any bytes, ``?``: one byte) in W words."""

    def __init__(self, globs: list[bytes]):
        items: list[tuple[int | None, bool]] = []  # (byte or None for any, may hold)
        firsts, lasts = [], []
        for glob in globs:
            firsts.append(len(items))
            items.append((-1, False))  # the position before any byte
            for byte in glob:
                if byte == ord("*"):
                    items[-1] = (items[-1][0], True)
                else:
                    items.append((None if byte == ord("?") else byte, False))
            lasts.append(len(items) - 1)
        self.words = max(1, -(-len(items) // 64))
        self.start, self.first, self.hold = (self._bits(x) for x in (firsts, firsts, [i for i, x in enumerate(items) if x[1]]))
        self.step = np.zeros((256, self.words), dtype=np.uint64)
        for i, (byte, _) in enumerate(items):
            if byte is None:
                self.step[:, i // 64] |= np.uint64(1 << (i % 64))
            elif byte >= 0:
                self.step[byte, i // 64] |= np.uint64(1 << (i % 64))
        self.last = lasts

    def _bits(self, places: list[int]) -> np.ndarray:
        out = [0] * self.words
        for i in places:
            out[i // 64] |= 1 << (i % 64)
        return np.array(out, dtype=np.uint64)

    def run(self, texts: list[bytes]) -> np.ndarray:
        """Matrix: which glob (column) matches which whole text (row)."""
        n = len(texts)
        length = np.fromiter(map(len, texts), dtype=np.int64, count=n)
        order = np.argsort(-length, kind="stable")
        begin = np.cumsum(length) - length
        buf = np.frombuffer(b"".join(texts), dtype=np.uint8)
        state = np.tile(self.start, (n, 1))
        ordered, at = begin[order], -length[order]
        for k in range(int(length.max(initial=0))):
            live = int(np.searchsorted(at, -k, side="left"))  # texts longer than k come first
            now = state[:live]
            moved = now << np.uint64(1)
            moved[:, 1:] |= now[:, :-1] >> np.uint64(63)
            moved &= ~self.first
            state[:live] = (moved & self.step[buf[ordered[:live] + k]]) | (now & self.hold)
        out = np.zeros((n, len(self.last)), dtype=bool)
        for j, i in enumerate(self.last):
            out[order, j] = (state[:, i // 64] >> np.uint64(i % 64)) & np.uint64(1)
        return out


def judge_urls(
    df: DataFrame, rules=RULES, globs=METHOD_GLOBS, id_col: str = "page_id", url_col: str = "url"
) -> DataFrame:
    """Host, path, winning rule and verdict of every URL; one pass, no shuffle."""
    ranked = sorted(rules, key=lambda r: -len(r.name))
    patterns = [g for r in ranked for g in r.globs()] + [g.encode() + CUT + b"*" for g in globs]
    automaton = GlobAutomaton(patterns)
    names = np.array([r.name for r in ranked] + [None], dtype=object)
    verdicts = np.array([r.verdict for r in ranked] + ["allow"], dtype=object)
    labels = np.array([*globs, None], dtype=object)

    def judge(frames):
        import pyarrow as pa

        for batch in frames:
            hosts, paths = batch.column(1).to_pylist(), batch.column(2).to_pylist()
            full = automaton.run([h.encode() + CUT + p.encode() for h, p in zip(hosts, paths, strict=True)])
            ours = np.zeros((len(hosts), len(labels)), dtype=bool)
            ours[:, :-1] = full[:, 2 * len(ranked) :] & (np.array([bool(h) for h in hosts])[:, None])
            ours[:, -1] = True
            fits = np.ones((len(hosts), len(ranked) + 1), dtype=bool)
            fits[:, :-1] = full[:, 0 : 2 * len(ranked) : 2] | full[:, 1 : 2 * len(ranked) : 2]
            rule, own = fits.argmax(axis=1), ours.argmax(axis=1)
            verdict = np.where((rule == len(ranked)) & (own < len(globs)), "block", verdicts[rule])
            text = lambda x: pa.array(list(x), pa.string())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), batch.column(2), text(names[rule]), text(verdict), text(labels[own])],
                names=["page_id", "host", "path", "rule", "verdict", "glob"],
            )

    url = F.col(url_col).cast("string")
    rest = F.when(F.instr(url, "://") > 0, F.regexp_extract(url, r"(?s)^.*?://(.*)$", 1)).otherwise(F.lit(""))
    rest = F.coalesce(rest, F.lit(""))
    host = F.regexp_extract(rest, r"^([^/?#]*)", 1)
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    chosen = df.select(F.col(id_col).cast("bigint").alias("page_id"), F.translate(host, upper, lower).alias("host"), path.alias("path"))
    return chosen.mapInArrow(judge, SCHEMA)


def judge_sql(rules=RULES, globs=METHOD_GLOBS) -> str:
    """The same verdicts as SQL over ``pages``: rules by string tests, globs as regular expressions."""
    quote = lambda x: "'" + x.replace("'", "''") + "'"
    listed = ", ".join(f"({quote(r.host)}, {quote(r.path)}, {quote(r.verdict)}, {k})" for k, r in enumerate(rules))
    shapes = ", ".join(f"({quote(g)}, {quote('^' + re.escape(g).replace(re.escape('*'), '.*').replace(re.escape('?'), '.') + '$')}, {k})" for k, g in enumerate(globs))
    return f"""
WITH rules(host, path, verdict, k) AS (VALUES {listed}), shapes(label, expression, k) AS (VALUES {shapes}),
cut AS (SELECT page_id::BIGINT AS page_id, CASE WHEN contains(url, '://') THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages),
parts AS (SELECT row_number() OVER () AS row, page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
  regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM cut),
fits AS (SELECT row, arg_min(r.host || r.path, (-length(r.host || r.path), k)) AS rule, arg_min(r.verdict, (-length(r.host || r.path), k)) AS verdict
  FROM parts p JOIN rules r ON (p.host = r.host OR ends_with(p.host, '.' || r.host)) AND starts_with(p.path, r.path) GROUP BY row),
ours AS (SELECT row, arg_min(label, k) AS held FROM parts JOIN shapes ON host <> '' AND regexp_matches(host, expression, 's') GROUP BY row)
SELECT page_id, host, path, rule, coalesce(verdict, CASE WHEN held IS NULL THEN 'allow' ELSE 'block' END) AS verdict, held AS "glob"
FROM parts LEFT JOIN fits USING (row) LEFT JOIN ours USING (row)"""
