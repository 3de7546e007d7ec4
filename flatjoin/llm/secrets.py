"""Secret scan with multipart credential linking.

Base spans (assignments, access identifiers, long hexadecimal runs) are always reported. On
top, the parts of multipart credentials are collected: identifiers, secret-like strings
and endpoints. An interval join inside each scope (a paragraph) links a secret-like string
to the nearest identifier and endpoint outside itself; a weak candidate that meets no complementary
part is not reported. The scan and the redaction join over the whole scope, unless the caller sets a
``reach`` in code points. Each text is read whole.

Defined cases: a null text is empty; a null id stays null; repeated rows give repeated rows;
an empty table gives an empty table; other columns are ignored by the scan and kept by
``redact``; adjacent and nested spans are merged before redaction.
"""

from __future__ import annotations

import hashlib
import math
import re
from bisect import bisect_left, bisect_right
from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# The base patterns.
ASSIGN = re.compile(
    r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""",
    re.IGNORECASE | re.ASCII,
)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")  # a greedy run is maximal, so this equals runs of 24 and more
LEAST_ASSIGN, LEAST_ACCESS = 6, 20

# Parts of multipart credentials.
IDENTIFIER = re.compile(
    r"""(?:client_?id|account|user(?:name)?|login|access_?key(?:_?id)?)["']?\x20*[:=]\x20*["']?([A-Za-z0-9@+/_.-]{3,})""",
    re.IGNORECASE | re.ASCII,
)
ENDPOINT = re.compile(r"(?:[a-z][a-z0-9+.-]{1,15}://|(?<![\w.-])(?:[a-z0-9-]+\.)+(?:amazonaws|azure|googleapis)\.)[^\s\"'<>]+")
WEAK = re.compile(r"(?<![A-Za-z0-9/+])[A-Za-z0-9/+]{32,}={0,2}(?![A-Za-z0-9/+=])")
SCOPE = re.compile(r"\n\s*\n")
KINDS = ("assign", "access", "hex", "identifier", "weak", "endpoint")
REACH = 400
WEAK_BITS = 3.5

SCHEMA = (
    "doc_id bigint, n_assign bigint, n_access bigint, n_hex bigint, base_sha256 string, "
    "spans string, n_linked bigint, credentials string"
)


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind number, end) of the base spans, leftmost and non-overlapping per kind."""
    found: list[tuple[int, int, int]] = []
    if ":" in text or "=" in text:
        found += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= LEAST_ASSIGN]
    if "AKIA" in text:
        found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= LEAST_ACCESS]
    found += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(found)


def entropy(value: str) -> float:
    """Bits per character."""
    n = len(value)
    return -sum(k / n * math.log2(k / n) for k in Counter(value).values())


def _nearest(own: tuple[int, int], scope: int, points: list[tuple[int, int, int]], reach: int | None) -> int | None:
    """Start of the nearest of the sorted (scope, start, end) points in the same scope, within reach
    if one is set; a point that shares characters with ``own`` is no other part and is passed over."""
    at, end = own
    low = bisect_left(points, (scope, -math.inf if reach is None else at - reach))
    high = bisect_right(points, (scope, math.inf if reach is None else at + reach, math.inf))
    left = right = bisect_left(points, (scope, at))
    left -= 1
    while left >= low and points[left][2] > at:
        left -= 1
    while right < high and points[right][1] < end:
        right += 1
    near = [points[k][1] for k in (left, right) if low <= k < high]
    return min(near, key=lambda p: (abs(p - at), p)) if near else None


def linked_spans(
    text: str, base: list[tuple[int, int, int]], reach: int | None = REACH
) -> tuple[list[tuple[int, int, int]], list[tuple[int, int | None, int | None]]]:
    """Added spans, and the credentials as (secret, identifier, endpoint) starts."""
    ids = [(s, 1, e) for s, k, e in base if k == 1]
    named = [(m.start(), 3, m.end()) for m in IDENTIFIER.finditer(text)] if ("=" in text or ":" in text) else []
    ends = [(m.start(), 5, m.end()) for m in ENDPOINT.finditer(text)] if ("://" in text or "amazonaws" in text or "azure" in text or "googleapis" in text) else []
    if not (ids or named or ends):
        return [], []
    cuts = [m.start() for m in SCOPE.finditer(text)]
    place = lambda s: bisect_right(cuts, s)
    taken = sorted((s, e) for s, k, e in [*base, *ends])
    secrets = [(s, k, e) for s, k, e in base if k in (0, 2)]
    for m in WEAK.finditer(text):
        k = bisect_right(taken, (m.start(), math.inf)) - 1
        if k >= 0 and taken[k][1] > m.start():
            continue
        if entropy(m.group()) >= WEAK_BITS and not m.group().isalpha():
            secrets.append((m.start(), 4, m.end()))
    id_points = sorted((place(s), s, e) for s, _, e in ids)
    name_points = sorted((place(s), s, e) for s, _, e in named)
    end_points = sorted((place(s), s, e) for s, _, e in ends)
    by_start = {s: x for x in [*named, *ends] for s in (x[0],)}
    added: set[tuple[int, int, int]] = set()
    links = []
    for s, k, e in sorted(secrets):
        scope = place(s)
        ident = _nearest((s, e), scope, id_points, reach)
        name = _nearest((s, e), scope, name_points, reach)
        where = _nearest((s, e), scope, end_points, reach)
        # Complementary: an access identifier, or a user name together with an endpoint.
        if ident is None and (name is None or where is None):
            continue
        links.append((s, ident if ident is not None else name, where))
        if k == 4:
            added.add((s, k, e))
        for part in (name if ident is None else None, where):
            if part is not None:
                added.add(by_start[part])
    return sorted(added), links


def _joined(spans) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)


def all_spans(text: str, reach: int | None = REACH):
    base = base_spans(text)
    added, links = linked_spans(text, base, reach)
    return base, sorted([*base, *added]), links


def scan_secrets(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", reach: int | None = None) -> DataFrame:
    """One row per input row with counts, digests, spans and linked credentials; no shuffle."""

    def scan(frames):
        import pyarrow as pa

        names = [x.split()[0] for x in SCHEMA.split(", ")]
        for batch in frames:
            out: list[list] = [[] for _ in names[1:]]
            for text in batch.column(1).to_pylist():
                base, spans, links = all_spans(text or "", reach)
                digest = _joined(base)
                row = [
                    *(sum(k == kind for _, k, _ in base) for kind in range(3)),
                    hashlib.sha256(digest.encode()).hexdigest(),
                    _joined(spans) if len(spans) > len(base) else digest,
                    len(links),
                    ",".join(f"{s}<{'' if i is None else i}<{'' if w is None else w}" for s, i, w in links),
                ]
                for column, x in zip(out, row, strict=True):
                    column.append(x)
            types = [pa.int64()] * 3 + [pa.string()] * 2 + [pa.int64(), pa.string()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), *(pa.array(x, t) for x, t in zip(out, types, strict=True))], names=names
            )

    chosen = df.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return chosen.mapInArrow(scan, SCHEMA)


def redacted(text: str | None, mark: str = "<SECRET>", reach: int | None = None) -> str | None:
    """The text with each reported span (endpoints and names stay) replaced by ``mark``."""
    if not text:
        return text
    _, spans, _ = all_spans(text, reach)
    out, at = [], 0
    for s, k, e in spans:
        if k in (3, 5):
            continue
        if s >= at:
            out += [text[at:s], mark]
        at = max(at, e)
    return "".join([*out, text[at:]]) if out else text


def redact(df: DataFrame, text_col: str = "text", mark: str = "<SECRET>", reach: int | None = None) -> DataFrame:
    """``df`` with the secrets of ``text_col`` masked; all rows and columns stay."""

    @F.pandas_udf("string")
    def mask(texts):
        return texts.map(lambda t: redacted(t, mark, reach), na_action="ignore")

    return df.withColumn(text_col, mask(F.col(text_col)))
