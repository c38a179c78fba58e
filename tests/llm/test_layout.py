"""Sharding and token files against brute force and exact round trips."""

import zlib

import numpy as np
from loomgraph import _tokenizer_assets as P
import pytest

from loomgraph.llm import feistel_shards as fs
from loomgraph.llm import rans, token_files, word_bpe

WORDS = P.path("word_bpe_49k.json")
ROWS = [(5, "b", "x"), (3, "", "x"), (None, "no id", None), (7, None, "y"), (5, "a", "x"), (5, "a", "x"), (-2, "Éa " * 4000, "z"), (9, "one two\nthree", "z")]


@pytest.mark.parametrize("n", [1, 2, 3, 10, 97, 1000, 4096])
def test_permutation(n):
    p = fs.permute(np.arange(n), n, 11)
    assert sorted(p.tolist()) == list(range(n))
    assert fs.permute(p, n, 11, back=True).tolist() == list(range(n))
    assert n < 50 or (p != np.arange(n)).mean() > 0.8
    for row in range(0, n, max(1, n // 7)):
        shard, slot = fs.locate(row, n, 8, 11)
        assert fs.row_at(shard, slot, n, 8, 11) == row


def test_shards(spark):
    df = spark.createDataFrame(ROWS, "doc_id long, text string, size string").repartition(3)
    rows = fs.shard_documents(df, 3).collect()
    assert len(rows) == len(ROWS)
    by = {}
    for r in rows:
        by.setdefault(r.shard, []).append(r.slot)
        assert r.law == "rows" and r.grown_shard is None
    assert all(sorted(v) == list(range(len(v))) for v in by.values())
    assert max(map(len, by.values())) - min(map(len, by.values())) <= 1
    want = sorted((str(i), len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t, _ in ROWS)
    assert sorted((str(r.doc_id), r.size, r.text_crc32) for r in rows) == want
    assert fs.shard_documents(df.limit(0), 3).count() == 0
    # the place of a row follows from its number alone
    order = sorted(rows, key=lambda r: (r.doc_id is not None, r.doc_id or 0, r.size, r.text_crc32))
    for number, r in enumerate(order):
        if r.doc_id != 5:
            assert fs.locate(number, len(rows), 3, 20_240_607) == (r.shard, r.slot)


def test_same_shards_from_another_layout(spark, sf_tiny):
    docs = spark.read.parquet(f"{sf_tiny}/documents.parquet")
    one = {tuple(r) for r in fs.shard_documents(docs).collect()}
    assert one == {tuple(r) for r in fs.shard_documents(docs.repartition(13)).collect()}


def _random_ids(n, seed=1):
    return (np.random.default_rng(seed).zipf(1.3, n) % 5000).astype(np.uint32)


@pytest.mark.parametrize("n,lanes,every", [(0, 4, 2), (1, 4, 2), (7, 4, 1), (1000, 8, 16), (100_000, 64, 100), (4096, 64, 64)])
def test_blocks(n, lanes, every):
    ids = _random_ids(n)
    t = rans.table(rans.quantise(np.bincount(_random_ids(200_000), minlength=5000) + 1, 16).astype("<u4").tobytes(), 16)
    raw = rans.pack(np.array([3, -1]), np.array([n, 0]), ids, t, lanes, every)
    block = rans.unpack(raw, t)
    assert block.decode().tolist() == ids.tolist()
    assert block.doc_ids.tolist() == [3, -1]
    steps = -(-n // lanes)
    for k in range(-(-steps // every)):
        assert block.decode(k).tolist() == ids[k * every * lanes :].tolist()
        assert block.decode(k, 1).tolist() == ids[k * every * lanes : (k + 1) * every * lanes].tolist()
    if n == 100_000:
        assert len(raw) < 0.8 * 2 * n
        for at in (5, 40, len(raw) // 2, len(raw) - 1):
            bad = bytearray(raw)
            bad[at] ^= 4
            with pytest.raises((ValueError, Exception)):
                rans.unpack(bytes(bad), t).decode()


def test_one_symbol_and_many():
    t = rans.table(rans.quantise(np.array([0, 9]), 12).astype("<u4").tobytes(), 12)
    ids = np.ones(500, np.uint32)
    assert rans.unpack(rans.pack(np.array([1]), np.array([500]), ids, t, 8, 4), t).decode().tolist() == ids.tolist()
    f = rans.quantise(np.concatenate([[10**9], np.ones(4000)]), 12)
    assert f.sum() == 4096 and (f > 0).all()


def _expected(rows):
    rows = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    start, out = 0, []
    for i, t, *_ in rows:
        ids = np.asarray([*word_bpe.whole(t or "", WORDS), 2], "<u4")
        out.append((i, start, len(ids), zlib.crc32(ids.tobytes())))
        start += len(ids)
    return out


def test_token_files(spark):
    df = spark.createDataFrame(ROWS, "doc_id long, text string, start string").repartition(4)
    got = [tuple(r) for r in token_files.write_and_read(df, WORDS).collect()]
    assert sorted(got, key=lambda r: r[1]) == _expected(ROWS)
    assert token_files.write_and_read(df.limit(0), WORDS).count() == 0


def test_token_files_of_documents(spark, sf_tiny, tmp_path):
    docs = spark.read.parquet(f"{sf_tiny}/documents.parquet")
    path = token_files.write(docs, WORDS, f"file://{tmp_path}/t", block_tokens=20_000, lanes=16, every=8)
    got = sorted((tuple(r) for r in token_files.read(spark, path).collect()), key=lambda r: r[1])
    assert got == _expected([tuple(r) for r in docs.select("doc_id", "text").collect()])
    assert spark.read.parquet(f"{path}/blocks").count() > 8
