"""Token counts by the whole-token shortcut.

Before any text is read, the driver has each vocabulary string that ends a word encoded
alone by the library. Those that come back as exactly one token are proven: a pre-token
equal to one counts 1 without merging. The proof is made once and sent to the workers; it
is no larger than the vocabulary. All other pre-tokens are merged, each once for a
worker's memory of chunks.

The shortcut takes chunks (between white space) of letters, digits and signs up to
code point 255 only, which the normaliser leaves as they are but for lower case;
everything else goes to the library as it stands. Null and empty texts count 0.
"""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame
from pyspark.sql import types as T

from loomgraph.llm.common import id_and_text, map_texts
from loomgraph.llm.word_bpe import MEMORY_CHARS, MEMORY_CHUNKS, ODD, PARTS, PLAIN, chunk_encoder, library, whole


@functools.lru_cache(maxsize=4)
def proven(path: str) -> frozenset[str]:
    """Strings that the library encodes alone as one token; bounded by the vocabulary."""
    tok = library(path)
    suffix = "</w>"
    byte_of = _byte_letters()
    strings = set()
    for token in tok.get_vocab(with_added_tokens=False):
        if token.endswith(suffix):
            raw = bytes(byte_of[c] for c in token[: -len(suffix)] if c in byte_of)
            try:
                strings.add(raw.decode())
            except UnicodeDecodeError:
                continue
    strings = sorted(s for s in strings if s and PLAIN(s) and s == s.lower() and PARTS.fullmatch(s))
    return frozenset(s for s, e in zip(strings, tok.encode_batch_fast(strings, add_special_tokens=False), strict=True) if len(e.ids) == 1)


def _byte_letters() -> dict[str, int]:
    """Byte-level alphabet: visible bytes stand for themselves, the rest follow from 256."""
    visible = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    out = {chr(b): b for b in visible}
    out |= {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in set(visible))}
    return out


class Counter:
    """Counts tokens of texts; remembers the counts of merged chunks."""

    def __init__(self, path: str, strings: frozenset[str] | None = None):
        self.path, self.proven = path, proven(path) if strings is None else strings
        self.known: dict[str, int] = dict.fromkeys(self.proven, 1)
        self.encoder = chunk_encoder(path)
        self.size = 2 if self.encoder.width == "<u2" else 4

    def _new(self, chunks: set[str]) -> dict[str, int]:
        encoder, size, out, later, merge = self.encoder, self.size, {}, {}, set()
        parts = encoder.parts
        if len(parts) > MEMORY_CHUNKS:
            parts.clear()
        for chunk in chunks:
            own = encoder.split(chunk)
            if own is None:
                out[chunk] = len(encoder.alone(chunk)) // size
                continue
            rest = [x for x in own if x not in self.proven]
            if rest:
                later[chunk] = (len(own) - len(rest), rest)
                merge.update(x for x in rest if x not in parts)
            else:
                out[chunk] = len(own)
        if merge:
            encoder.learn_parts(merge)
        for chunk, (short, rest) in later.items():
            out[chunk] = short + sum([len(parts[x]) for x in rest]) // size
        return out

    def count(self, texts: list[str]) -> list[int]:
        if len(self.known) > MEMORY_CHUNKS + len(self.proven):
            self.known = dict.fromkeys(self.proven, 1)
        known = self.known
        parts, found, new = [t.split() for t in texts], [], set()
        for p in parts:
            found.append(own := list(map(known.get, p)))
            if None in own:
                new.update([c for c, n in zip(p, own, strict=True) if n is None])
        extra = self._new(new) if new else {}
        known.update((c, n) for c, n in extra.items() if len(c) <= MEMORY_CHARS)
        out = []
        for text, p, own in zip(texts, parts, found, strict=True):
            if ODD.search(text):
                out.append(len(whole(text, self.path)))
            else:
                out.append(sum([extra[c] if n is None else n for c, n in zip(p, own, strict=True)] if None in own else own))
        return out


_COUNTERS: dict[str, Counter] = {}


def counter(path: str, strings: frozenset[str] | None = None) -> Counter:
    """A process's own counter for a vocabulary file."""
    if path not in _COUNTERS:
        _COUNTERS[path] = Counter(path, strings)
    return _COUNTERS[path]


COUNTS = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("n_bytes", T.LongType()),
        T.StructField("n_tokens", T.LongType()),
        T.StructField("over_limit", T.BooleanType()),
    ]
)


def count_tokens(docs: DataFrame, path: str, limit: int = 2048, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit) of every document, in one pass."""
    strings = docs.sparkSession.sparkContext.broadcast(proven(path))

    def work(ids, texts):
        n = counter(path, strings.value).count(texts)
        return {
            "doc_id": ids,
            "n_bytes": [len(t) if t.isascii() else len(t.encode("utf-8", "surrogatepass")) for t in texts],
            "n_tokens": n,
            "over_limit": [x > limit for x in n],
        }

    return map_texts(id_and_text(docs, id_col, text_col), COUNTS, work)
