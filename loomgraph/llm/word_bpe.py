"""Encoding by a word-level BPE file, a pre-token at a time.

The file's normaliser and pre-tokeniser never join characters across white space,
and its special strings hold none. So the ids of a text are those of its chunks
between white space, one after the other. Chunks of letters, digits and signs up to
code point 255, which the normaliser leaves alone but for lower case, are split into
pre-tokens by the file's own pattern restricted to these characters. The library
encodes every pre-token once; both levels are remembered. Other chunks, and all chunks
of a file with another pattern, are encoded by the library as they stand. Texts with
the four control characters that Python takes for white space and the library does
not are encoded whole.
"""

from __future__ import annotations

import functools
import json
import os
import re
from collections.abc import Iterable

import numpy as np

#: Chunks (and pre-tokens) that a worker remembers before it starts anew, and the longest of them.
MEMORY_CHUNKS, MEMORY_CHARS = 500_000, 48
#: Pre-tokens encoded as one text.
CALL_PARTS = 256

#: Fixed value: the pattern of the pre-tokens, and what is left of it up to code point 255.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
_LETTERS = "a-zªµºß-öø-ÿ"
_DIGITS = "0-9²³¹¼-¾"
PARTS = re.compile(f"'s|'t|'re|'ve|'m|'ll|'d|[{_LETTERS}]+|[{_DIGITS}]|[^\\s{_LETTERS}{_DIGITS}]+")
PLAIN = re.compile("[!-~¡-ÿ]+").fullmatch
ODD = re.compile("[\x1c-\x1f]")


@functools.lru_cache(maxsize=4)
def library(path: str):
    """The tokenizer of a file, one for each Python worker and thread-free."""
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    os.environ["RAYON_NUM_THREADS"] = "1"
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


def whole(text: str, path: str) -> list[int]:
    """Ids of a text by the library alone."""
    return library(path).encode(text, add_special_tokens=False).ids


class ChunkEncoder:
    """Ids of chunks as bytes of little-endian unsigned 16-bit or 32-bit integers."""

    def __init__(self, path: str):
        self.path, self.known, self.parts = path, {}, {}
        self.library = library(path)
        size = self.library.get_vocab_size(with_added_tokens=True)
        self.width = "<u2" if size < 1 << 16 else "<u4"
        self.specials = [t.content for t in self.library.get_added_tokens_decoder().values()]
        with open(path, encoding="utf-8") as file:
            told = json.load(file)
        suffix = told["model"].get("end_of_word_suffix")
        self.splits = bool(suffix) and PATTERN in {p.get("pattern", {}).get("Regex") for p in (told.get("pre_tokenizer") or {}).get("pretokenizers", [])}
        self.merger = self.library
        if self.splits:
            # pre-tokens are normalised and split already: the library's merges alone are left to do
            told["normalizer"] = None
            steps = [{"type": "WhitespaceSplit"}, {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False}]
            told["pre_tokenizer"] = {"type": "Sequence", "pretokenizers": steps}
            from tokenizers import Tokenizer

            self.merger = Tokenizer.from_str(json.dumps(told))
        self.ends = np.zeros(size, bool)
        if self.splits:
            self.ends[[i for t, i in self.library.get_vocab(with_added_tokens=False).items() if t.endswith(suffix)]] = True

    def alone(self, chunk: str) -> bytes:
        return np.asarray(self.library.encode(chunk, add_special_tokens=False).ids, self.width).tobytes()

    def split(self, chunk: str) -> list[str] | None:
        """Pre-tokens of a chunk, or None if only the library can tell."""
        if self.splits and chunk.isascii():  # most chunks: a word, or a word and a sign
            if chunk.isalpha():
                return [chunk.lower()]
            if len(chunk) > 1 and chunk[-1] in ".,;:!?" and chunk[:-1].isalpha():
                return [chunk[:-1].lower(), chunk[-1]]
        if not self.splits or not PLAIN(chunk) or ("<" in chunk and any(s in chunk for s in self.specials)):
            return None
        return PARTS.findall(chunk.lower())

    def learn_parts(self, parts: set[str]) -> None:
        """Encode pre-tokens that aren't known. They are joined by blanks; as each ends
        with a token that ends a word, and no token before does, the ids part again."""
        parts = list(parts)
        texts = [parts[at : at + CALL_PARTS] for at in range(0, len(parts), CALL_PARTS)]
        size = np.dtype(self.width).itemsize
        for own, found in zip(texts, self.merger.encode_batch_fast([" ".join(t) for t in texts], add_special_tokens=False), strict=True):
            ids = np.asarray(found.ids, np.int64)
            ends = np.flatnonzero(self.ends[ids])
            if len(ends) != len(own) or len(ids) != ends[-1] + 1:
                self.parts.update((x, self.alone(x)) for x in own)
                continue
            packed, begin = ids.astype(self.width).tobytes(), 0
            for x, end in zip(own, ((ends + 1) * size).tolist(), strict=True):
                self.parts[x] = packed[begin:end]
                begin = end

    def learn(self, chunks: Iterable[str]) -> dict[str, bytes]:
        """Ids of chunks that aren't known yet."""
        out, words, signed, split, missing = {}, {}, {}, {}, set()
        known = self.parts
        if len(known) > MEMORY_CHUNKS:
            known.clear()
        for c in chunks if self.splits else ():
            if c.isascii() or PLAIN(c):
                # most chunks are a word, or a word and a sign
                if c.isalpha():
                    words[c] = low = c.lower()
                    if low not in known:
                        missing.add(low)
                    continue
                if c[-1] in ".,;:!?" and c[:-1].isalpha():
                    signed[c] = low = c[:-1].lower()
                    if low not in known:
                        missing.add(low)
                    if c[-1] not in known:
                        missing.add(c[-1])
                    continue
            own = self.split(c)
            if own is None:
                out[c] = self.alone(c)
            else:
                split[c] = own
                missing.update([x for x in own if x not in known])
        if not self.splits:
            return {c: self.alone(c) for c in chunks}
        if missing:
            self.learn_parts(missing)
        for c, low in words.items():
            out[c] = known[low]
        for c, low in signed.items():
            out[c] = known[low] + known[c[-1]]
        for c, own in split.items():
            out[c] = b"".join([known[x] for x in own])
        return out

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of texts, as bytes."""
        known = self.known
        if len(known) > MEMORY_CHUNKS:
            known.clear()
        parts, found, holes, new = [t.split() for t in texts], [], [], set()
        for p in parts:
            found.append(own := list(map(known.get, p)))
            holes.append(at := [i for i, ids in enumerate(own) if ids is None] if None in own else ())
            new.update([p[i] for i in at])
        extra = self.learn(new) if new else {}
        known.update((c, ids) for c, ids in extra.items() if len(c) <= MEMORY_CHARS)
        out = []
        for text, p, own, at in zip(texts, parts, found, holes, strict=True):
            for i in at:
                own[i] = extra[p[i]]
            out.append(self.alone(text) if ODD.search(text) else b"".join(own))
        return out


@functools.lru_cache(maxsize=4)
def chunk_encoder(path: str) -> ChunkEncoder:
    return ChunkEncoder(path)
