"""Byte-level BPE encoding and decoding by a local rank file.

Long texts are cut before encoding, at places where the pre-split pattern is
certain to end one match and begin the next, so that encoding the pieces one by
one gives the ids of the whole text. A place is safe if a character that is not
white space is followed by a blank: no alternative of the pattern holds white
space after something else, and its only look-ahead looks beyond white space.

Nulls and empty texts give no ids. Repeated rows give repeated results.
"""

from __future__ import annotations

import base64
import functools
import hashlib
import re
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from loomgraph.llm.common import id_and_text, map_texts

#: Characters of a piece of a long text, at least.
PIECE_CHARS = 1 << 16

_SAFE = re.compile(r"(?<=[^\s\x1c-\x1f\x85])(?= )")


def pieces(text: str, least: int = PIECE_CHARS) -> Iterator[str]:
    """Cut ``text`` at the first safe place after every ``least`` characters.

    Where a stretch has no safe place the piece grows until there is one: a cut is
    never made elsewhere.
    """
    begin, end = 0, len(text)
    while end - begin > least:
        cut = _SAFE.search(text, begin + least)
        if cut is None or cut.start() >= end:
            break
        yield text[begin : cut.start()]
        begin = cut.start()
    yield text[begin:] if begin else text


@functools.lru_cache(maxsize=4)
def codec(path: str, pattern: str):
    """The encoding of a rank file, one for each Python worker; no special tokens."""
    import tiktoken

    with open(path, "rb") as lines:
        ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
    return tiktoken.Encoding("local", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


def encode(text: str, path: str, pattern: str) -> np.ndarray:
    """Ids of a whole text as little-endian unsigned 32-bit integers."""
    core = codec(path, pattern)._core_bpe
    if len(text) <= PIECE_CHARS:
        return np.frombuffer(_buffer(core, text), "<u4")
    return np.concatenate([np.frombuffer(_buffer(core, piece), "<u4") for piece in pieces(text)])


def _buffer(core, text: str):
    try:
        return core.encode_to_tiktoken_buffer(text, frozenset())
    except UnicodeEncodeError:  # lone surrogates, replaced as the library does
        return core.encode_to_tiktoken_buffer(text.encode("utf-16", "surrogatepass").decode("utf-16", "replace"), frozenset())


def decode(ids: np.ndarray, path: str, pattern: str) -> bytes:
    """The raw bytes that the ids stand for; they need not be whole characters."""
    return codec(path, pattern)._core_bpe.decode_bytes(ids.tolist())


ENCODED = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("ids", T.ArrayType(T.IntegerType()))])
DECODED = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("raw", T.BinaryType())])
DIGEST = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("n_tokens", T.LongType()),
        T.StructField("ids_sha256", T.StringType()),
        T.StructField("decoded_sha256", T.StringType()),
    ]
)


def encode_documents(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, ids) of every document."""

    def work(ids, texts):
        return {"doc_id": ids, "ids": [encode(t, path, pattern).astype(np.int32) for t in texts]}

    return map_texts(id_and_text(docs, id_col, text_col), ENCODED, work)


def decode_documents(encoded: DataFrame, path: str, pattern: str) -> DataFrame:
    """(doc_id, raw) of every row of (doc_id, ids)."""
    from pyspark.sql import functions as F

    def work(ids, lists):
        return {"doc_id": ids, "raw": [decode(np.asarray(x or [], np.uint32), path, pattern) for x in lists]}

    return map_texts(encoded.select(F.col("doc_id"), F.col("ids")), DECODED, work)


def round_trip(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encode, decode again, and give per document the count and both digests.

    Both directions run in one pass, so that ids never leave the worker.
    """

    def work(ids, texts):
        counts, of_ids, of_raw = [], [], []
        for text in texts:
            found = encode(text, path, pattern)
            counts.append(len(found))
            of_ids.append(hashlib.sha256(found).hexdigest())
            of_raw.append(hashlib.sha256(decode(found, path, pattern)).hexdigest())
        return {"doc_id": ids, "n_tokens": counts, "ids_sha256": of_ids, "decoded_sha256": of_raw}

    return map_texts(id_and_text(docs, id_col, text_col), DIGEST, work)
