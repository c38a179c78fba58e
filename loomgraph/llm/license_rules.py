"""License scan by ordered signature rules.

Rules are regular expressions over the normalised text: A-Z in lower case, words
(letters, digits and everything beyond ASCII) with one blank between. Each rule names
a label, a priority, a weight and keywords; a rule runs only on texts that hold one of
its keywords. Overlapping detections are resolved by priority, then length, then
place: one whose words lie within those of a detection ranked higher is suppressed.

The rules are written by hand (``license_table``): sentences of license texts and notices,
addresses, names with and without versions, abbreviations, and identifiers that mean a
license only behind a word that says so. What stands before a name (a grant, a statement,
a tag) raises the priority and weight of a detection and is part of it. Null and empty
texts have no words and no labels.
"""

from __future__ import annotations

import functools
import re
from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from loomgraph.llm import license_table as table
from loomgraph.llm.common import id_and_text, map_texts

# fixed values: base phrases and their labels
BASE = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}

@dataclass(frozen=True)
class Rule:
    label: str
    pattern: str
    keywords: tuple[str, ...]
    priority: float
    weight: float


def rules() -> list[Rule]:
    """All rules, highest priority first: sentences, addresses, identifiers behind a word,
    names, abbreviations, base phrases; within a table those that come first."""
    tables = [(table.SENTENCES, 700, 1.0), (table.ADDRESSES, 650, 1.0), (table.NAMES, 100, 0.6), (table.SHORT, 60, 0.6)]
    out = [Rule(label, p, tuple(k), top + (len(rows) - at) / (len(rows) + 1), weight) for rows, top, weight in tables for at, (label, p, k) in enumerate(rows)]
    out += [Rule(label, table.AFTER + p, tuple(k), 300 - at / 100, 0.8) for at, (label, p, k) in enumerate(table.IDENTIFIERS)]
    out += [Rule(BASE[p], p, (p,), 50, 0.6) for p in BASE]
    return sorted(out, key=lambda r: (-r.priority, r.label, r.pattern))


_LOWER = bytes(b + 32 if 0x41 <= b <= 0x5A else b for b in range(256))
_TABLE = bytes(b if 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A or b >= 0x80 else 0x20 for b in _LOWER)


def normalised(text: str) -> tuple[bytes, int]:
    """(the words with a blank around each, their number)."""
    words = text.encode("utf-8", "surrogatepass").translate(_TABLE).split()
    return b" " + b" ".join(words) + b" ", len(words)


@functools.lru_cache(maxsize=1)
def _compiled():
    own = [(re.compile(rb"(?<= )(?:" + r.pattern.encode() + rb")(?= )"), tuple(k.encode() for k in r.keywords), r) for r in rules()]
    base = [(b" " + p.encode() + b" ", label, len(p.split())) for p, label in BASE.items()]
    before = [(weight, 100.0 * rank, re.compile(rb" (?:" + p.encode() + rb")$")) for weight, rank, p in table.CONTEXTS]
    return own, base, sorted({k for _, ks, _ in own for k in ks}), before


#: Bytes before a name in which its context is looked for; the longest context is shorter.
CONTEXT = 120


def base_places(norm: bytes) -> list[tuple[int, str]]:
    """(word number, label) wherever a base phrase stands."""
    out = []
    for phrase, label, _ in _compiled()[1]:
        at = norm.find(phrase)
        while at >= 0:
            out.append((at, label))
            at = norm.find(phrase, at + 1)
    if not out:
        return out
    blanks = np.flatnonzero(np.frombuffer(norm, np.uint8) == 0x20)
    return sorted((int(np.searchsorted(blanks, at)), label) for at, label in out)


def detections(norm: bytes, suppress: bool = True) -> list[tuple[int, int, Rule]]:
    """(begin, end, rule) in bytes of the normalised text, after suppression."""
    own, _, keywords, before = _compiled()
    present = {k for k in keywords if k in norm}
    if not present:
        return []
    found = []
    for order, (pattern, gates, rule) in enumerate(own):
        if not present.isdisjoint(gates):
            for m in pattern.finditer(norm):
                begin, end, held = m.start(), m.end(), rule
                if rule.weight < 0.8:
                    lead = norm[max(0, begin - CONTEXT) : begin]
                    for weight, rank, context in before:
                        if (led := context.search(lead)) is not None:
                            held = replace(rule, priority=rank + rule.priority / 1000, weight=weight)
                            begin -= len(lead) - led.start() - 1
                            break
                found.append((-held.priority, begin - end, begin, order, end, held))
    found.sort(key=lambda f: f[:4])
    if not suppress:
        return [(f[2], f[4], f[5]) for f in found]
    return _uncontained([(f[2], f[4], f[5]) for f in found])


def _uncontained(ranked: list[tuple[int, int, Rule]]) -> list[tuple[int, int, Rule]]:
    """Drop what lies within an interval ranked before it.

    Kept intervals are held by start with ends increasing, so that one look-up tells
    whether any of them covers a new one."""
    import bisect

    starts, ends, kept = [], [], []
    for begin, end, rule in ranked:
        at = bisect.bisect_right(starts, begin)
        if at and ends[at - 1] >= end:
            continue
        kept.append((begin, end, rule))
        low = bisect.bisect_left(starts, begin)
        high = low
        while high < len(starts) and ends[high] <= end:
            high += 1
        starts[low:high], ends[low:high] = [begin], [end]
    return sorted(kept, key=lambda k: k[:2])


def score(found: list[tuple[int, int, Rule]]) -> float:
    """1 minus the product of what each distinct label leaves open."""
    best: dict[str, float] = {}
    for _, _, rule in found:
        best[rule.label] = max(best.get(rule.label, 0.0), rule.weight)
    left = 1.0
    for _, w in sorted(best.items()):
        left *= 1 - w * 0.95
    return round(1 - left, 6)


SCAN = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("n_words", T.LongType()),
        T.StructField("n_base", T.LongType()),
        T.StructField("first_word", T.LongType()),
        T.StructField("last_word", T.LongType()),
        T.StructField("base_labels", T.StringType()),
        T.StructField("labels", T.StringType()),
        T.StructField("score", T.DoubleType()),
    ]
)


def scan_text(text: str) -> tuple:
    norm, n = normalised(text)
    base = base_places(norm)
    found = detections(norm)
    base_labels = {label for _, label in base}
    labels = base_labels | {rule.label for _, _, rule in found}
    return n, len(base), base[0][0] if base else None, base[-1][0] if base else None, ",".join(sorted(base_labels)), ",".join(sorted(labels)), score(found)


def scan_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Labels of every document in one pass over the texts."""

    def work(ids, texts):
        columns = list(zip(*map(scan_text, texts), strict=True)) if texts else [[]] * 7
        return {"doc_id": ids} | {f.name: list(c) for f, c in zip(SCAN.fields[1:], columns, strict=True)}

    return map_texts(id_and_text(docs, id_col, text_col), SCAN, work)
