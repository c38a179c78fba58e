"""Token operators against the libraries themselves."""

import hashlib
import random

import numpy as np
from loomgraph import _tokenizer_assets as P
import pytest

from loomgraph.llm import byte_bpe, token_counts, word_bpe

RANKS, WORDS = P.path("byte_bpe_50k.tiktoken"), P.path("word_bpe_49k.json")
ODD = [
    "",
    " ",
    "\n\n  a\t b c d",
    "a\x1cb \x1d c\x1f!",
    "it's we'll I'M DON'T ''s 'sss' !'s",
    "<|endoftext|> x<|startoftext|>y <|endoftext|",
    "naïve façade Éclair ÀÉÎ ½ ² µ ª º ß İstanbul ΣΑΣ ς ﬁ ǅ",
    "é ́x a ̈",
    "日本語 中文 12345 1a2b 😀👍🏽 ‍ ­ soft­hyphen",
    "x" * 5000 + " " + "9" * 300,
    "%%%### *** a|b <c> $5.00 \x00\x01\x7f\x85y",
]


def _random_texts():
    rng = random.Random(5)
    letters = "abcdefXYZé ñ'\"!?.,<|>\n\t 0123ßµ日́ \x1c😀"
    return ["".join(rng.choice(letters) for _ in range(rng.randrange(1, 400))) for _ in range(200)]


def _reference():
    import base64

    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(RANKS, "rb"))}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_byte_ids_and_raw_bytes(monkeypatch):
    plain = _reference()
    for least in (byte_bpe.PIECE_CHARS, 7, 1):
        monkeypatch.setattr(byte_bpe, "PIECE_CHARS", least)
        monkeypatch.setattr(byte_bpe.pieces, "__defaults__", (least,))
        for text in [*ODD, *_random_texts()]:
            ids = byte_bpe.encode(text, RANKS, P.PATTERN)
            assert ids.tolist() == plain.encode_ordinary(text)
            assert byte_bpe.decode(ids, RANKS, P.PATTERN) == text.encode()


def test_pieces_join_to_the_text():
    for text in [*ODD, *_random_texts(), "ab " * 100_000, " " * 200_000, "a" * 200_000]:
        assert "".join(byte_bpe.pieces(text, 1000)) == text


def test_chunks_give_the_ids_of_the_library():
    encoder = word_bpe.ChunkEncoder(WORDS)
    texts = [*ODD, *_random_texts()]
    got = [np.frombuffer(b, encoder.width).tolist() for b in encoder.encode(texts)]
    assert got == [word_bpe.whole(t, WORDS) for t in texts]
    assert [np.frombuffer(b, encoder.width).tolist() for b in encoder.encode(texts)] == got


def test_shortcut_counts_as_the_library():
    counter = token_counts.Counter(WORDS)
    assert 20_000 < len(counter.proven) < 49_408
    texts = [*ODD, *_random_texts()]
    assert counter.count(texts) == [len(word_bpe.whole(t, WORDS)) for t in texts]


@pytest.fixture(scope="module")
def odd_rows(spark):
    rows = [(i, t, "x") for i, t in enumerate(ODD)] + [(99, None, "y"), (3, ODD[3], "x"), (None, "null id", None)]
    return spark.createDataFrame(rows, "doc_id long, text string, n_tokens string")


def test_round_trip_rows(odd_rows):
    plain = _reference()
    got = sorted(map(tuple, byte_bpe.round_trip(odd_rows, RANKS, P.PATTERN).collect()), key=str)
    want = []
    for i, t, _ in odd_rows.collect():
        ids = np.asarray(plain.encode_ordinary(t or ""), "<u4")
        want.append((i, len(ids), hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest()))
    assert got == sorted(want, key=str)
    assert byte_bpe.round_trip(odd_rows.limit(0), RANKS, P.PATTERN).count() == 0


def test_encode_then_decode(odd_rows):
    encoded = byte_bpe.encode_documents(odd_rows, RANKS, P.PATTERN)
    raw = byte_bpe.decode_documents(encoded, RANKS, P.PATTERN).collect()
    assert sorted((str(r.doc_id), bytes(r.raw)) for r in raw) == sorted((str(r.doc_id), (r.text or "").encode()) for r in odd_rows.collect())


def test_count_rows(odd_rows):
    got = {(r.doc_id, r.n_bytes, r.n_tokens, r.over_limit) for r in token_counts.count_tokens(odd_rows, WORDS, 20).collect()}
    want = {(r.doc_id, len((r.text or "").encode()), n := len(word_bpe.whole(r.text or "", WORDS)), n > 20) for r in odd_rows.collect()}
    assert got == want
    assert token_counts.count_tokens(odd_rows.limit(0), WORDS).count() == 0


def test_documents_as_the_libraries(spark, sf_tiny):
    docs = spark.read.parquet(f"{sf_tiny}/documents.parquet")
    texts = {r.doc_id: r.text for r in docs.collect()}
    plain = _reference()
    for r in byte_bpe.round_trip(docs, RANKS, P.PATTERN).collect():
        assert r.n_tokens == len(plain.encode_ordinary(texts[r.doc_id]))
        assert r.decoded_sha256 == hashlib.sha256(texts[r.doc_id].encode()).hexdigest()
    for r in token_counts.count_tokens(docs, WORDS).collect():
        assert r.n_tokens == len(word_bpe.whole(texts[r.doc_id], WORDS))
