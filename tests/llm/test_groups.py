"""Raking, top-k and near-duplicate classes against SQL and brute force."""

import random

import numpy as np
import pytest

from loomgraph.llm import impact_topk, order_minhash, queries, raking


def _duck(folder, sql):
    import duckdb

    con = duckdb.connect()
    for name in ("documents", "embeddings"):
        con.execute(f"create view {name} as select * from '{folder}/{name}.parquet'")
    rel = con.execute(sql)
    names = [c[0] for c in rel.description]
    return names, rel.fetchall()


@pytest.mark.parametrize("name", ["op5_raking", "op7_impact_topk"])
def test_as_sql(spark, name):
    folder = "/root/testdata/sf0.01"
    df = queries.QUERIES[name](spark, folder)
    names, want = _duck(folder, queries.ORACLES[name])
    assert sorted(df.columns) == sorted(names)
    got = sorted((tuple(r) for r in df.select(*names).collect()), key=str)
    assert got == sorted(want, key=str)


def test_raked_marginals(spark, sf_tiny):
    """Every target that can be met is met; nothing is asked of a cell beyond its tokens."""
    docs = spark.read.parquet(f"{sf_tiny}/documents.parquet")
    raked, _ = raking.raked_cells(raking.keyed(docs), keep=0.3)
    rows = raked.collect()
    aim = rows[0]["aim"]
    assert all(0 <= r["weight"] <= r["tokens"] and r["moved"] < 1e-6 for r in rows)
    for d in raking.DIMENSIONS:
        sums = {}
        for r in rows:
            held = sums.setdefault((r[d], r[f"want_{d}"]), [0.0, 0])
            held[0] += r["weight"]
            held[1] += r["tokens"]
        assert abs(sum(want for _, want in sums) - 1) < 1e-9
        for (_, want), (weight, tokens) in sums.items():
            assert abs(weight - min(want * aim, tokens)) < 2e-2 * aim
    assert abs(sum(r["weight"] for r in rows) / aim - 1) < 1e-6


@pytest.mark.parametrize("sf", ["sf0.01", "sf0.1"])
def test_kept_share_at_every_size(spark, sf):
    docs = spark.read.parquet(f"/root/testdata/{sf}/documents.parquet")
    rows = raking.marginals(docs).collect()
    for r in rows:
        if r.tokens > 100_000:  # enough documents for the draw to be near its expectation
            assert abs(r.kept - r.raked) < 0.02 and abs(r.raked - r.target) < 0.02
    kept = raking.mix_documents(docs).selectExpr("sum(if(kept, n_tokens, 0)) / sum(n_tokens)").first()[0]
    assert abs(kept - raking.KEEP) < 0.03
    expected = raking.mix_documents(docs).selectExpr("sum(probability * n_tokens) / sum(n_tokens)").first()[0]
    assert abs(expected - raking.KEEP) < 0.01


def test_many_cells_rake_alike(spark, sf_tiny, monkeypatch):
    docs = raking.keyed(spark.read.parquet(f"{sf_tiny}/documents.parquet"))
    want = {tuple(r[:3]): r.weight for r in raking.raked_cells(docs, rounds=3)[0].select(*raking.DIMENSIONS, "weight").collect()}
    monkeypatch.setattr(raking, "ONE_TASK_CELLS", 0)
    monkeypatch.setattr(raking, "BROADCAST_CELLS", 1)
    got = {tuple(r[:3]): r.weight for r in raking.raked_cells(docs, rounds=3)[0].select(*raking.DIMENSIONS, "weight").collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-6 * max(1, want[k]) for k in want)


def test_raking_rows(spark):
    rows = [(1, "a b", None, "en", 1), (2, None, "s", None, 2), (3, "", "t", "fr", 3), (4, "c | d", "s", "en", 4), (4, "c | d", "s", "en", 4), (None, "x@y", "s", "en", 5)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, lang string, probability int")
    out = raking.mix_documents(df).collect()
    assert len(out) == len(rows) and all(0 <= r.probability <= 1 for r in out)
    assert all(r.kept for r in out if r.probability == 1)
    kept = raking.kept_documents(df)
    assert kept.columns == df.columns
    assert sorted(str(r.doc_id) for r in kept.collect()) == sorted(str(r.doc_id) for r in out if r.kept)
    assert raking.mix_documents(df.limit(0)).count() == 0


def test_given_targets(spark):
    cells = spark.createDataFrame([(a, b, c, n) for a, x in (("s", 9), ("t", 7)) for b, y in (("en", 3), (None, 4)) for c, z in (("u", 4), ("v", 4)) for n in [x * y * z + (a == c)]], "source string, lang string, topic string, tokens long")
    frame = lambda *rows: spark.createDataFrame(list(rows), "value string, share double")
    # shares are made to sum to one over the values that have tokens
    targets = {"source": frame(("s", 1.0), ("t", 1.0), ("none", 7.0)), "lang": frame(("en", 0.25), (None, 0.75)), "topic": frame(("u", 0.6), ("v", 0.4))}
    rows = raking.rake(raking.with_given_targets(cells, targets, 0.5)).collect()
    for d, want in (("source", {"s": 0.5, "t": 0.5}), ("lang", {"en": 0.25, None: 0.75}), ("topic", {"u": 0.6, "v": 0.4})):
        got = {}
        for r in rows:
            got[r[d]] = got.get(r[d], 0) + r["weight"] / r["aim"]
        assert all(abs(got[v] - want[v]) < 1e-4 for v in want)
    for bad in (frame(("none", 1.0)), frame(("s", -1.0), ("t", 2.0))):
        with pytest.raises(ValueError):
            raking.with_given_targets(cells, targets | {"source": bad})


def _plain_top(vectors, k, every):
    sound = [(i, np.floor(256 * np.asarray(v, np.float64))) for i, v in vectors if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    out = []
    for i, q in sound:
        if i % every == 0:
            scored = sorted((-int(sum(a * b for a, b in zip(q, x))), j) for j, x in sound if j != i)[:k]
            out += [(i, r + 1, j, -s) for r, (s, j) in enumerate(scored)]
    return sorted(out)


def test_top_k_rows(spark, monkeypatch):
    rng = np.random.default_rng(3)
    base = rng.normal(0, 0.2, (300, 12)).astype(np.float32)
    base[40:60] = base[40]  # ties
    rows = [(i, [float(x) for x in v], 1) for i, v in enumerate(base)]
    rows += [(300, None, 1), (301, [None] * 12, 1), (302, [float("nan")] * 12, 1), (303, [float("inf")] + [0.0] * 11, 1), (None, [0.1] * 12, 1), (310, [0.5, 0.25], 1), (320, [], 1), (330, [0.0] * 12, 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, score int")
    for block in (4096, 64):
        monkeypatch.setattr(impact_topk, "ROWS", block)
        monkeypatch.setattr(impact_topk, "QUERIES", block)
        from pyspark.sql import functions as F

        got = sorted(tuple(r) for r in impact_topk.top_k(df, F.col("vec_id") % 10 == 0).collect())
        assert got == _plain_top([(i, v) for i, v, _ in rows], 5, 10)
    assert impact_topk.top_k(df.limit(0), F.col("vec_id") % 10 == 0).count() == 0


def test_proof_stops_early():
    rng = np.random.default_rng(4)
    centres = rng.normal(0, 1, (20, 32))
    x = np.repeat(centres, 100, axis=0) + rng.normal(0, 0.1, (2000, 32))
    x = np.floor(256 * x / np.linalg.norm(x, axis=1, keepdims=True))
    segments = impact_topk.Segments(x)
    members, read = segments.search(x[:50], 5, np.zeros((50, 2000), bool), few=40)
    assert read.sum() < 50 * len(segments.parts)
    for q, m in zip(x[:50], members, strict=True):
        assert set(np.lexsort((np.arange(2000), -(x @ q)))[:5]) <= set(m.tolist())


def test_sparse_and_dense_segments(monkeypatch):
    rng = np.random.default_rng(5)
    x = np.floor(rng.normal(0, 60, (700, 20)) * (rng.random((700, 20)) < 0.3))
    for dense in (0.0, 0.25, 2.0):
        monkeypatch.setattr(impact_topk, "DENSE", dense)
        segments = impact_topk.Segments(x)
        score = np.zeros((700, 9))
        for level in range(len(segments.parts)):
            segments.add(level, score, x[:9])
        assert (score == x @ x[:9].T).all()


def test_large_components(spark):
    """Sums beyond 2 ** 53, beyond a long, and rows that differ in the last unit."""
    rng = np.random.default_rng(6)
    rows = [(0, [1e6, 1 / 256]), (1, [1e6, 1 / 256]), (2, [1e6, 2 / 256]), (3, [3e38, 1.0]), (4, [2.9e38, -1.0]), (5, [-3e38, 0.0])]
    rows += [(10 + i, [float(v) for v in 1e6 + rng.integers(0, 3, 2) / 256]) for i in range(300)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    from pyspark.sql import functions as F

    got = [tuple(r) for r in impact_topk.top_k(df, F.col("vec_id") == 1).orderBy("rank").collect()]
    exact = {i: sum(int(np.floor(256 * a)) * int(np.floor(256 * b)) for a, b in zip(rows[1][1], v, strict=True)) for i, v in rows if i != 1}
    want = sorted(exact.items(), key=lambda e: (-min(e[1], 2**63 - 1), e[0]))[:5]
    assert got == [(1, r + 1, i, min(s, 2**63 - 1)) for r, (i, s) in enumerate(want)]
    few = df.where("vec_id < 3")
    got = [tuple(r) for r in impact_topk.top_k(few, F.col("vec_id") == 1).orderBy("rank").collect()]
    assert got == [(1, 1, 2, 65536000000000002), (1, 2, 0, 65536000000000001)]
    shares = impact_topk.top_k(df, F.col("vec_id") == 1, reads=True).first()
    assert 0 <= shares.read <= shares.segments


def _family(rng, size, n, rate, first):
    words = ["w%d" % rng.randrange(5000) for _ in range(n)]
    out = [(first, " ".join(words))]
    for i in range(1, size):
        own = [w if rng.random() > rate else "v%d" % rng.randrange(9999) for w in words]
        out.append((first + i, " ".join(own)))
    return out


def _words(text):
    return order_minhash.word_hashes(order_minhash.words_of(text or ""))


def _quadratic(a, b):
    row = [0] * (len(b) + 1)
    for p in a:
        new = [0]
        for k, q in enumerate(b):
            new.append(row[k] + 1 if p == q else max(row[k + 1], new[k]))
        row = new
    return row[-1] / (len(a) + len(b) - row[-1])


def _plain_classes(rows, same=_quadratic, meet=True):
    """Single linkage over all pairs that agree in a band (or all, if not ``meet``): equal
    words, or 0.8 of all words in a longest common subsequence."""
    w = {i: _words(t).tolist() for i, t in rows}
    keys = {i: set(enumerate(order_minhash.sketch(order_minhash.shingles(_words(t))).tolist())) if w[i] else set() for i, t in rows}
    ids = sorted(w)
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for x, i in enumerate(ids):
        for j in ids[x + 1 :]:
            a, b = w[i], w[j]
            if find(i) == find(j):
                continue
            if a == b or (a and b and min(len(a), len(b)) >= 0.8 * max(len(a), len(b)) and (not meet or keys[i] & keys[j]) and same(a, b) >= 0.8):
                u, v = sorted((find(i), find(j)))
                root[v] = u
    return {i: find(i) for i in ids}


def test_classes_as_brute_force(spark):
    rng = random.Random(8)
    rows = []
    for f in range(12):
        rows += _family(rng, rng.randrange(1, 7), rng.choice([3, 6, 40, 120]), rng.choice([0.0, 0.005, 0.02, 0.1]), 100 * f + 1)
    shared = " ".join("s%d" % i for i in range(60))
    rows += [(2000 + i, shared + " " + " ".join("u%d" % rng.randrange(9999) for _ in range(90))) for i in range(16)]
    rows += [(3000, ""), (3001, None), (3002, "..."), (3003, "One, two!"), (3004, "one two"), (3005, "x " * 100), (3006, "x " * 105), (3007, "x " * 180)]
    df = spark.createDataFrame([(i, t, "z") for i, t in rows] + [(None, "no id", "z"), (1, rows[0][1], "z")], "doc_id long, text string, label string").repartition(5)
    got = order_minhash.classes(df).collect()
    assert len(got) == len(rows) + 1
    assert {r.doc_id: r.class_id for r in got} == _plain_classes(rows)
    kept = order_minhash.kept_documents(df)
    assert kept.columns == df.columns
    ids = [r.doc_id for r in kept.collect()]
    assert sorted(i for i in ids if i is not None) == sorted(set(_plain_classes(rows).values())) and ids.count(None) == 1
    assert order_minhash.classes(df.limit(0)).count() == 0


def test_large_group_of_near_copies(spark):
    rng = random.Random(1)
    rows = _family(rng, 120, 90, 0.006, 10)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.class_id for r in order_minhash.classes(df).collect()}
    assert got == _plain_classes(rows, _by_module)


def _sharing(rng, n, shared, own, first, changed):
    """Texts of one long passage and words of their own; every third has a near copy."""
    passage, rows = ["s%d" % i for i in range(shared)], []
    for i in range(n):
        tail = ["u%d" % rng.randrange(99999) for _ in range(own)]
        rows.append((first + 2 * i, " ".join(passage + tail)))
        if i % 3 == 0:
            tail[-changed:] = ["c%d" % rng.randrange(99999) for _ in range(changed)]
            rows.append((first + 2 * i + 1, " ".join(passage + tail)))
    return rows


def test_hot_bucket_is_finished(spark, monkeypatch):
    # all texts agree in the only band: every pair has to meet in one bucket
    monkeypatch.setattr(order_minhash, "sketch", lambda s: np.zeros(1, np.uint64))
    monkeypatch.setattr(order_minhash, "BLOCK", 100)
    monkeypatch.setattr(order_minhash, "FAN", 1)
    monkeypatch.setattr(order_minhash, "MORE", 4)
    rows = _sharing(random.Random(5), 180, 60, 60, 10, 10)
    want = _plain_classes(rows, _by_module, meet=False)
    assert len(set(want.values())) == 180 and len(rows) == 240
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r.doc_id: r.class_id for r in order_minhash.classes(df).collect()} == want


def test_shared_passage_and_large_sizes(spark):
    rng = random.Random(6)
    rows = _sharing(rng, 300, 90, 30, 10, 8) + _family(rng, 400, 200, 0.006, 5000)
    for f in range(6):
        rows += _family(rng, 5, 300, 0.01, 9000 + 100 * f)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.class_id for r in order_minhash.classes(df).collect()}
    assert got == _plain_classes(rows, _by_module)


def _by_module(a, b):
    return order_minhash.aligned(np.array(a, np.uint64), np.array(b, np.uint64))


def test_alignment_as_quadratic():
    rng = random.Random(2)
    for n in (1, 7, 40, 300):
        for _ in range(40):
            a = [rng.randrange(60) for _ in range(n)]
            b = [x if rng.random() > 0.08 else rng.randrange(60) for x in a]
            for _ in range(rng.randrange(3)):
                at = rng.randrange(len(b) + 1)
                b[at:at] = [rng.randrange(60)]
            got, want = _by_module(a, b), _quadratic(a, b)
            assert got == want if want >= 0.8 else got < 0.8


def test_strips_of_the_band(monkeypatch):
    rng = random.Random(3)
    for strip in (1, 3, 256):
        monkeypatch.setattr(order_minhash, "STRIP", strip)
        for _ in range(200):
            words, width = rng.choice([2, 5, 30]), rng.randrange(45)
            a, b = ([rng.randrange(words) for _ in range(rng.randrange(40))] for _ in range(2))
            row = [0] * (len(a) + 1)
            for j, q in enumerate(b):
                new = [0]
                for i, p in enumerate(a):
                    new.append(row[i] + 1 if p == q and abs(i - j) <= width else max(row[i + 1], new[i]))
                row = new
            assert order_minhash._chain(np.array(a, np.uint64), np.array(b, np.uint64), width) == row[-1]


def test_repeated_ids_of_other_texts(spark):
    a, b = (" ".join(f"{x}{i}" for i in range(40)) for x in "ab")
    rows = [(1, a, 0), (1, b, 0), (2, a, 0), (3, b, 0), (1, a, 0), (4, "c " + a, 0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, print int")
    got = sorted(tuple(r) for r in order_minhash.classes(df).select("doc_id", "class_id").collect())
    assert len(got) == 6
    ids = {c for _, c in got}
    assert len(ids) == 2 and 1 in ids and min(ids) < 0
    kept = order_minhash.kept_documents(df)
    assert kept.columns == df.columns and sorted(map(tuple, kept.collect())) == [(1, a, 0), (1, b, 0)]


def test_bound_excludes_no_linked_pair():
    rng = random.Random(7)
    texts = [t for f in range(60) for _, t in _family(rng, 4, rng.choice([4, 20, 62, 66, 120, 129, 300]), rng.choice([0.0, 0.02, 0.08, 0.1]), 0)]
    w = [_words(t) for t in texts]
    n, at = np.array([len(x) for x in w]), np.arange(len(w))
    bits = [order_minhash.parity_bits(order_minhash.labelled(v)) for v in w]
    x, y, _ = order_minhash.possible(n, at, at, bits, False)
    may = {tuple(sorted(p)) for p in zip(x.tolist(), y.tolist(), strict=True)}
    # more partners of each until none is left: all pairs in the end, few of a common label
    for label in (at, np.minimum(at, 100)):
        most, more, seen = 1, True, set()
        while more:
            x, y, more = order_minhash.possible(n, label, at, bits, False, most)
            seen, most = {tuple(sorted(p)) for p in zip(x.tolist(), y.tolist(), strict=True)}, most * 2
        assert seen == {(i, j) for i, j in may if label[i] != label[j]}
        x, y, _ = order_minhash.possible(n, label, at, bits, False, 1)
        assert len(x) <= 2 * (label < 100).sum() + (len(at) if label is at else 0)
    linked = {(i, j) for i in at.tolist() for j in range(i + 1, len(w)) if order_minhash.aligned(w[i], w[j]) >= 0.8}
    assert linked and linked <= may and len(may) < len(w) ** 2 / 10


def test_order_counts():
    words = ["w%d" % i for i in range(400)]
    a, b = _words(" ".join(words)), _words(" ".join(words[200:] + words[:200]))
    s, t = order_minhash.shingles(a), order_minhash.shingles(b)
    assert len(set(s) & set(t)) / len(set(s) | set(t)) > 0.95
    assert order_minhash.aligned(a, b) < 0.6
    assert order_minhash.aligned(a, a) == 1.0
    assert (order_minhash.sketch(s) == order_minhash.sketch(s)).all()


@pytest.mark.parametrize("one_task", [300_000, 0])
def test_components(spark, monkeypatch, one_task):
    monkeypatch.setattr(order_minhash, "ONE_TASK_ROWS", one_task)
    monkeypatch.setattr(order_minhash, "HOT_ROWS", 4)
    rng = random.Random(3)
    edges = [(i, i + 1) for i in range(0, 60)] + [(rng.randrange(100, 160), rng.randrange(100, 160)) for _ in range(50)]
    got = {r.v: r.label for r in order_minhash.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    near = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    for v in near:
        seen, stack = {v}, [v]
        while stack:
            for w in near[stack.pop()] - seen:
                seen.add(w)
                stack.append(w)
        assert got.get(v, v) == min(seen)


def test_finishing_tells_few_links(spark, monkeypatch):
    # one bucket whose pairs nearly all pass the bound: its members are told, never its pairs
    monkeypatch.setattr(order_minhash, "sketch", lambda s: np.zeros(1, np.uint64))
    monkeypatch.setattr(order_minhash, "VERIFIED", 64)
    told = {"members": 0, "links": 0}
    members, joining = order_minhash.unfinished, order_minhash.joining

    def counted(kind, method):
        def run(*given):
            out = method(*given).persist()
            told[kind] += out.count()
            return out

        return run

    monkeypatch.setattr(order_minhash, "unfinished", counted("members", members))
    monkeypatch.setattr(order_minhash, "joining", counted("links", joining))
    rng = random.Random(15)
    # alike to 0.7 to each other, to 0.85 to the next: chains that no centre closes
    passage = ["s%d" % i for i in range(100)]
    rows = []
    for i in range(60):
        tail = ["u%d" % rng.randrange(99999) for _ in range(20)]
        for j in range(4):
            rows.append((4 * i + j, " ".join(passage + tail)))
            tail = tail[:-6] + ["c%d" % rng.randrange(99999) for _ in range(6)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = _plain_classes(rows, _by_module, meet=False)
    assert {r.doc_id: r.class_id for r in order_minhash.classes(df).collect()} == want
    assert 0 < told["members"] <= len(rows) and told["links"] <= 4 * len(rows)


def test_a_pair_is_the_business_of_its_first_bucket():
    keys = np.array([[1, 2, 3], [1, 2, 4], [5, 2, 3]])
    x, y = np.array([0, 0, 1]), np.array([1, 2, 2])
    assert order_minhash._met_here(x, y, keys, 0).tolist() == [True, True, True]
    assert order_minhash._met_here(x, y, keys, 1).tolist() == [False, True, True]
    assert order_minhash._met_here(x, y, keys, 2).tolist() == [False, False, False]


def test_many_ids_are_sifted_not_broadcast(spark, monkeypatch):
    monkeypatch.setattr(order_minhash, "BROADCAST_IDS", 0)
    monkeypatch.setattr(order_minhash, "SIEVE_BITS", 64)
    monkeypatch.setattr(order_minhash, "SIEVE_BLOCK", 16)
    rng = random.Random(16)
    # few bits for many ids: the sieve lets strangers through, which must change nothing
    rows = _sharing(rng, 20, 60, 60, 10, 10) + _family(rng, 30, 60, 0.02, 500) + [(900, rows_text := "a b c d e f"), (900, rows_text), (901, None)]
    df = spark.createDataFrame([(i, t, "z") for i, t in rows] + [(None, "no id", "z"), (600, "another text of one id", "z"), (600, "another text of one id", "z")], "doc_id long, text string, label string").repartition(3)
    got = sorted(map(tuple, order_minhash.classes(df).collect()))
    kept = sorted(map(str, order_minhash.kept_documents(df).collect()))
    member = spark.range(0, 40, 2)
    through = {r.id for r in order_minhash.sifted(spark.range(400), "id", order_minhash.sieve(member, "id")).collect()}
    rest = {r.id for r in order_minhash.sifted(spark.range(400), "id", order_minhash.sieve(member, "id"), among=False).collect()}
    assert {r.id for r in member.collect()} <= through and through | rest == set(range(400)) and not through & rest and rest
    plan = order_minhash.words_of_members(df, spark.createDataFrame([(1, 10)], "v long, doc long"), [])
    assert "__bits" in plan._jdf.queryExecution().toString()
    monkeypatch.setattr(order_minhash, "BROADCAST_IDS", 1000)
    assert got == sorted(map(tuple, order_minhash.classes(df).collect()))
    assert kept == sorted(map(str, order_minhash.kept_documents(df).collect()))
