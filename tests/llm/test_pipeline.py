"""The pipeline against its stages restated by brute force."""

import hashlib

import numpy as np
from loomgraph import _tokenizer_assets as P

import corpus_pipeline
from loomgraph.llm import byte_bpe, quality_model, queries, raking, secret_links
from loomgraph.sources.session import stored


def test_stages(spark, sf_tiny):
    docs = spark.read.parquet(f"{sf_tiny}/documents.parquet")
    columns, held = docs.columns, {}
    labels = spark.read.parquet(f"{sf_tiny}/labels.parquet")
    model = quality_model.train(docs, labels)
    before = {r.doc_id: r.asDict() for r in docs.collect()}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_tiny), name)
        assert docs.columns == columns, name
        after = {r.doc_id: r.asDict() for r in docs.collect()}
        assert set(after) <= set(before)
        if name == "quality_rules":
            for i, r in before.items():
                text = quality_model.Text(r["text"])
                n, _, _, _, repeated = text.measures()
                assert (i in after) == (not quality_model.base_failed(n, repeated) and model.probability(text) >= quality_model.KEEP)
        elif name == "near_duplicates":
            held = before
        elif name == "secret_scan":
            assert set(after) == set(before)
            for i, r in after.items():
                assert r["text"] == secret_links.redacted(before[i]["text"])
                assert r["n_chars"] == (before[i]["n_chars"] if r["text"] == before[i]["text"] else len(r["text"]))
        else:
            chances = {r.doc_id: r.kept for r in raking.mix_documents(spark.createDataFrame(list(before.values()), docs.schema)).collect()}
            assert set(after) == {i for i, kept in chances.items() if kept}
        before = after
    assert held
    out = corpus_pipeline.STAGES[-1][1](spark, docs, sf_tiny).collect()
    assert len(out) == len(before)
    for r in out:
        ids = byte_bpe.encode(before[r.doc_id]["text"], P.path("byte_bpe_50k.tiktoken"), P.PATTERN)
        assert (r.n_tokens, r.ids_sha256) == (len(ids), hashlib.sha256(np.asarray(ids, "<u4").tobytes()).hexdigest())
    assert sorted(map(tuple, corpus_pipeline.run(spark, sf_tiny).collect())) == sorted(map(tuple, out))


def test_eleven_queries():
    import __spark_entry__

    names = set(__spark_entry__.queries())
    assert set(queries.QUERIES) | {"pipeline"} <= names and len(queries.QUERIES) == 10
    assert set(__spark_entry__.oracle_sql()) <= names
