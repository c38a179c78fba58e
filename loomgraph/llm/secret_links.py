"""Secret scan with multipart credential linking.

Parts of a credential are found as intervals of a text (code points, end exclusive):

* base kinds ``assign``, ``access``, ``hex``: reported always;
* weak kinds ``key`` (an unnamed random-looking string), ``user`` (a named account or
  client id) and ``endpoint`` (an address or host that a credential is for): each means
  little alone.

An interval join within scopes links parts: two parts are linked if they are in the
same scope (a stretch without an empty line), at most ``REACH`` code points apart, and
of complementary roles (identifier, secret, endpoint). A weak part is reported only if
it is linked to a part of another role. The join is a sweep over sorted intervals: of each
other role it looks up the part that ends last among those that start before, and the
next to start, which are the nearest on either side, and never forms all pairs.

A text is one row, so the join needs no shuffle. Null and empty texts have no spans;
repeated rows give repeated results.
"""

from __future__ import annotations

import bisect
import hashlib
import math
import re
from collections import Counter

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from loomgraph.llm.common import id_and_text, map_texts
from loomgraph.sources.session import ship

#: Kinds in the order of listing, with the role each has in a credential.
ROLES = {"assign": "secret", "access": "identifier", "hex": "secret", "key": "secret", "user": "identifier", "endpoint": "endpoint"}
KINDS = list(ROLES)
WEAK = ("key", "user", "endpoint")
#: Code points between two linked parts, at most.
REACH = 240
#: Least bits of entropy a character of an unnamed key.
KEY_BITS = 3.5

# fixed values: the base patterns and their least lengths
_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{16,}")
ASSIGN_LEAST, ACCESS_LEAST = 12, 18

_NAMED = re.compile(r"passw|secret|token|api_?key", re.I | re.A)
_KEY = re.compile(r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_-]{24,}={0,2}(?![A-Za-z0-9+/_=-])")
_USER = re.compile(r"""(?:user(?:name)?|login|account|client_?id|access_?key_?id)["']?\x20*[:=]\x20*["']?([A-Za-z0-9_.@-]{3,64})""", re.I | re.A)
_ENDPOINT = re.compile(
    r"""(?:https?|ftps?|s3|jdbc:[a-z]+|postgres(?:ql)?|mysql|mongodb(?:\+srv)?|redis|amqps?)://[^\s"'<>]{3,256}"""
    r"""|(?:host|endpoint|server|url)["']?\x20*[:=]\x20*["']?[A-Za-z0-9.-]+\.[a-z]{2,}(?::\d{2,5})?""",
    re.I | re.A,
)
_GAP = re.compile(r"\n[ \t\r]*\n")

Span = tuple[int, int, str]


def base_spans(text: str) -> list[Span]:
    """Spans of the three base kinds, by start, then kind as listed."""
    out: list[Span] = []
    if (":" in text or "=" in text) and _NAMED.search(text):
        out += [(m.start(), m.end(), "assign") for m in _ASSIGN.finditer(text) if m.end(2) - m.start(2) >= ASSIGN_LEAST]
    if "AKIA" in text:
        out += [(m.start(), m.end(), "access") for m in _ACCESS.finditer(text) if m.end() - m.start() >= ACCESS_LEAST]
    out += [(m.start(), m.end(), "hex") for m in _HEX.finditer(text)]
    return _sorted(out)


def _sorted(spans: list[Span]) -> list[Span]:
    return sorted(spans, key=lambda s: (s[0], KINDS.index(s[2]), s[1]))


def _random_looking(s: str) -> bool:
    if not (any(c.isdigit() for c in s) and any(c.isupper() for c in s) and any(c.islower() for c in s)):
        return False
    n = len(s)
    return -sum(c / n * math.log2(c / n) for c in Counter(s).values()) >= KEY_BITS


def weak_spans(text: str, base: list[Span]) -> list[Span]:
    """Weak candidates that lie outside the named and access parts."""
    out: list[Span] = []
    if ":" in text or "=" in text:
        out += [(m.start(), m.end(), "user") for m in _USER.finditer(text)]
        out += [(m.start(), m.end(), "endpoint") for m in _ENDPOINT.finditer(text)]
    if out or base:  # a key alone is never reported, so it is looked for only beside others
        out += [(m.start(), m.end(), "key") for m in _KEY.finditer(text) if _random_looking(m.group())]
    taken = sorted((b, e) for b, e, _ in base)
    ends = [e for _, e in taken]
    longest = max((e - b for b, e in taken), default=0)
    kept = []
    for s in out:
        at = bisect.bisect_right(ends, s[0])
        if not any(b < s[1] and e > s[0] for b, e in taken[at : at + 1]) and not any(b < s[1] and e > s[0] for b, e in _near(taken, s, longest)):
            kept.append(s)
    return kept


def _near(taken: list[tuple[int, int]], s: Span, longest: int) -> list[tuple[int, int]]:
    return taken[bisect.bisect_left(taken, (s[0] - longest, 0)) : bisect.bisect_left(taken, (s[1], 0))]


def linked(text: str, base: list[Span], weak: list[Span], reach: int = REACH) -> list[tuple[Span, Span]]:
    """(part, nearest part of a complementary role) for every linked part."""
    parts = _sorted([*base, *weak])
    if len({ROLES[k] for _, _, k in parts}) < 2:
        return []
    gaps = [m.start() for m in _GAP.finditer(text)]
    # parts by scope and role, with their starts and the part that ends last up to each
    held: dict[int, dict[str, tuple[list[Span], list[int], list[Span]]]] = {}
    for p in parts:
        own, starts, last = held.setdefault(bisect.bisect_right(gaps, p[0]), {}).setdefault(ROLES[p[2]], ([], [], []))
        own.append(p)
        starts.append(p[0])
        last.append(max(last[-1], p, key=lambda q: q[1]) if last else p)
    out = []
    for p in parts:
        best = None
        for role, (own, starts, last) in held[bisect.bisect_right(gaps, p[0])].items():
            if role == ROLES[p[2]]:
                continue
            at = bisect.bisect_left(starts, p[0])
            for q in [*last[max(0, at - 1) : at], *own[at : at + 1]]:
                apart = max(q[0] - p[1], p[0] - q[1], 0)
                if apart <= reach and (best is None or apart < best[0]):
                    best = (apart, q)
        if best:
            out.append((p, best[1]))
    return out


def scan(text: str, reach: int = REACH) -> tuple[list[Span], list[Span], list[tuple[Span, Span]]]:
    """(base spans, all reported spans, links)."""
    base = base_spans(text)
    weak = weak_spans(text, base)
    links = linked(text, base, weak, reach) if weak or len(base) > 1 else []
    found = {p for p, _ in links}
    return base, _sorted([*base, *(s for s in weak if s in found)]), links


def joined(spans: list[Span]) -> str:
    return ",".join(f"{k}:{b}:{e}" for b, e, k in spans)


SCAN = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("n_assign", T.LongType()),
        T.StructField("n_access", T.LongType()),
        T.StructField("n_hex", T.LongType()),
        T.StructField("base_sha256", T.StringType()),
        T.StructField("spans", T.StringType()),
        T.StructField("n_links", T.LongType()),
    ]
)


def scan_documents(docs: DataFrame, reach: int = REACH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Spans of every document in one pass over the texts."""

    def work(ids, texts):
        rows = []
        for text in texts:
            base, spans, links = scan(text, reach)
            kinds = Counter(k for _, _, k in base)
            rows.append((kinds["assign"], kinds["access"], kinds["hex"], hashlib.sha256(joined(base).encode()).hexdigest(), joined(spans), len(links)))
        columns = list(zip(*rows, strict=True)) if rows else [[]] * 6
        return {"doc_id": ids} | {f.name: list(c) for f, c in zip(SCAN.fields[1:], columns, strict=True)}

    return map_texts(id_and_text(docs, id_col, text_col), SCAN, work)


def redacted(text: str, mark: str = "[secret]") -> str:
    """The text with each secret replaced: named and access parts always, bare hex runs
    and weak parts only where they are linked, as digits alone may be anything."""
    base, spans, links = scan(text)
    sure = {p for p, _ in links} | {s for s in base if s[2] != "hex"}
    out, at = [], 0
    for b, e, _ in (s for s in spans if s in sure and s[2] != "endpoint"):
        if b >= at:
            out += [text[at:b], mark]
        at = max(at, e)
    return "".join([*out, text[at:]]) if out else text


def redact_documents(docs: DataFrame) -> DataFrame:
    """``docs`` with secrets masked in ``text`` and ``n_chars`` set anew where the text
    changed; rows, order of columns and all other values stay. A null text stays null."""
    ship(docs.sparkSession)
    @F.arrow_udf("string")
    def mask(texts: pa.Array) -> pa.Array:
        return pa.array([t if t is None else redacted(t) for t in texts.to_pylist()], pa.string())

    # every text goes through the patterns themselves, so that nothing they find is passed over
    out = docs.withColumn("__redacted__", mask("text"))
    columns = [
        F.col("__redacted__").alias("text") if c == "text" else F.when(F.col("__redacted__").eqNullSafe(F.col("text")), F.col(c)).otherwise(F.length("__redacted__").cast(t)).alias(c) if c == "n_chars" else F.col(c)
        for c, t in docs.dtypes
    ]
    return out.select(*columns)
