"""The catalogue of styles, recommendations, plans, files, streams and functions."""

import json

import pytest
from pyspark.sql import functions as F

from loomgraph.measure import metrics, published
from loomgraph.measure.runner import run_matrix
from loomgraph.operators import relational
from loomgraph.plans import rounds
from loomgraph.plans.styles import ALGORITHMS, MODELS, PUBLISHED_COUNTS, Profile, StyleSpec, as_dict, default_spec, enumerate_specs, from_dict, legal, load_selection, options, recommend
from loomgraph.sources import files, generate
from loomgraph.sources.graphs import BUILDERS
from loomgraph.sources.session import durable


def test_counts_of_programs():
    for model in MODELS:
        for algo in ("pr", "tc"):
            assert len(enumerate_specs(algo, model)) == PUBLISHED_COUNTS[model][ALGORITHMS.index(algo)]
        for algo in ALGORITHMS:
            assert all(not legal(algo, s, model) for s in enumerate_specs(algo, model))


def test_legality():
    assert legal("pr", default_spec("pr").but(determinism="nondet"))
    assert legal("mis", StyleSpec(update="rw"))
    assert legal("bfs", StyleSpec(drive="topology"))
    assert not any(legal(a, default_spec(a)) for a in ALGORITHMS)
    assert options("mis", "worklist") == ("nodup",) and options("tc", "flow") == ("push",)
    spec = StyleSpec(granularity="warp")
    assert from_dict(as_dict(spec)) == spec
    chosen = load_selection(json.dumps({"algorithms": ["tc"], "models": ["arrow"], "styles": {"iterate": ["edge"]}}))
    assert len(chosen) == 6 and all(s.iterate == "edge" for _, _, s in chosen)


def test_recommendations():
    shape = {g: Profile(d, m, p, q, published.DIAMETERS[g]) for g, _, _, _, d, m, p, q in published.PROFILES}
    assert recommend("bfs", shape["road"]).granularity == "thread"
    assert recommend("bfs", shape["community"]).granularity == "warp"
    assert recommend("mis", shape["road"]).iterate == "vertex" and recommend("tc", shape["road"]).iterate == "edge"
    assert recommend("sssp", shape["road"]).drive == "data"
    assert recommend("sssp", shape["road"], local_fits=True).determinism == "nondet"
    for algo in ALGORITHMS:
        for s in shape.values():
            assert not legal(algo, recommend(algo, s))


def _plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def _star(spark):
    return spark.createDataFrame([(0, i, 1) for i in range(1, 200)] + [(i, 0, 1) for i in range(1, 200)], "src long, dst long, w long")


def test_layouts(spark, monkeypatch):
    monkeypatch.setattr(rounds, "EDGES_PER_PART", 50)
    for layout, of in (("blocked", lambda v, n: v // (200 // n)), ("cyclic", lambda v, n: v % n)):
        graph = rounds.Graph(_star(spark), StyleSpec(layout=layout))
        homes = {r.v: r.h for r in graph.vertices().select("v", graph.home("v").alias("h")).collect()}
        assert all(h == of(v, graph.homes) or layout == "blocked" for v, h in homes.items())
        assert len(set(homes.values())) > graph.homes / 2
        in_order = [homes[v] for v in sorted(homes)]
        assert layout == "cyclic" or in_order == sorted(in_order)
        graph.release()


def test_hubs_are_cut(spark, monkeypatch):
    monkeypatch.setattr(rounds, "CHUNK", 16)
    graph = rounds.Graph(_star(spark), StyleSpec(iterate="vertex"))
    rows = graph.rows_of()[0].collect()
    assert sum(len(r.nbrs) for r in rows) == 398 and max(len(r.nbrs) for r in rows) < 60
    lanes = rounds.Graph(_star(spark), StyleSpec(iterate="vertex", granularity="warp")).rows_of()[0].where("src = 0").collect()
    assert len(lanes) > 16


def test_hubs_are_spread(spark, monkeypatch):
    monkeypatch.setattr(rounds, "EDGES_PER_PART", 100)
    monkeypatch.setattr(rounds, "HUB_EDGES", 100)
    for spec in (StyleSpec(), StyleSpec(flow="pull"), StyleSpec(iterate="vertex")):
        graph = rounds.Graph(_star(spark), spec)
        plain, hubs = graph.rows_of()
        assert graph.flat(plain).count() == graph.flat(hubs).count() == 199
        sizes = [r.n for r in graph.flat(hubs).groupBy(F.spark_partition_id().alias("p")).agg(F.count("*").alias("n")).collect()]
        assert len(sizes) > 1 and max(sizes) < 150
        graph.release()


def test_rounds_leave_edges_and_state_in_place(spark, monkeypatch):
    """Of a round only messages move: one exchange for their sums in push, one more for
    values and none for edges in pull."""
    from loomgraph.operators import monotone

    monkeypatch.setattr(rounds, "EDGES_PER_PART", 100)
    for spec, most in ((StyleSpec(drive="topology", worklist=None), 1), (StyleSpec(drive="topology", worklist=None, flow="pull"), 2), (StyleSpec(layout="cyclic"), 2)):
        monkeypatch.setattr(rounds, "BROADCAST_ROWS", 0)
        graph = rounds.Graph(_star(spark), spec)
        commit = rounds.Commits(spec)
        with rounds.scheduled(spark, spec, graph.parts):
            start = graph.dealt(graph.vertices()).select(*graph.keys, (F.col("v") * 2).alias("val"), F.lit(True).alias("improved"))
            state, c = commit(start, {"n": F.count("*")})
            frontier = state.select(*graph.keys, "val")
            graph.carry(frontier, c["n"]).count()
            msgs = monotone._messages(graph, monotone.CC, state, frontier, c["n"], c["n"], spec)
            plan = _plan(monotone._applied(graph, state, monotone._combined(msgs, graph, state, c["n"], spec, 1), c["n"]))
        # what lies below a cached table isn't run again
        top = [x for x in plan.splitlines() if "Exchange" in x and x.index("Exchange") < min((y.index("InMemoryRelation") for y in plan.splitlines() if "InMemoryRelation" in y))]
        assert len(top) <= most, plan
        commit.release()
        graph.release()


def test_commits_cut_plans(spark):
    commit = rounds.Commits(StyleSpec(reliable_every=3))
    df = spark.range(10).withColumnRenamed("id", "v")
    for _ in range(7):
        df, c = commit(df.selectExpr("v + 1 as v"), {"n": F.count("*")})
        assert c["n"] == 10 and len(df._jdf.queryExecution().analyzed().toString().splitlines()) <= 4
    assert len(commit.held) <= 3
    out = commit.finish(df)
    assert sorted(r.v for r in out.collect()) == list(range(7, 17)) and not commit.held


def test_run_log(spark, sf_tiny):
    edges = BUILDERS["nation_trade"](spark, sf_tiny).persist()
    log = run_matrix(spark, [("bfs", "sql", default_spec("bfs")), ("bfs", "sql", default_spec("bfs").but(flow="pull")), ("tc", "sql", default_spec("tc"))], {"nation_trade": edges}, reps=2)
    assert log.count() == 6
    assert metrics.ratios(log, "flow", "push", "pull").count() == 1
    assert metrics.throughput(log).where("geps <= 0").count() == 0


def test_models_and_measured_speedup(spark, sf_tiny):
    """Programs of all models against measured baselines; no baseline gives null."""
    from loomgraph.measure.runner import base_log, measured_speedup

    graphs = {"nation_trade": BUILDERS["nation_trade"](spark, sf_tiny).persist()}
    programs = [(a, m, default_spec(a)) for a in ("tc", "mis") for m in ("sql", "arrow", "sql_static")]
    log = run_matrix(spark, programs, graphs, reps=1, check=lambda algo, name, df: df.count() > 0)
    assert log.count() == 6 and log.where("not verified").count() == 0
    rows = {(r.model, r.algo): r.speedup for r in measured_speedup(log, base_log(spark, graphs, ["tc", "mis"], reps=1)).collect()}
    assert set(rows) == {(m, a) for m in ("sql", "arrow", "sql_static") for a in ("tc", "mis", None)}
    assert all((v is None) == (a == "mis") for (_, a), v in rows.items())


def test_diameter(spark):
    assert metrics.diameter_bound(generate.make_path(spark, 12), 5) == 11


def test_generators_and_files(spark, tmp_path):
    grid = generate.make_grid(spark, 5)
    assert grid.count() == 80 and generate.make_path(spark, 10).count() == 18
    assert generate.make_rmat(spark, 6).selectExpr("max(src)").first()[0] < 64
    text = tmp_path / "edges.txt"
    text.write_text("# note\n0 1 5\n1 2 7\n2 2 1\n1 0 3\n")
    got = files.read_edges(spark, str(text), weighted=True)
    assert sorted(map(tuple, got.collect())) == [(0, 1, 3), (1, 0, 3), (1, 2, 7), (2, 1, 7)]
    (tmp_path / "arcs.gr").write_text("c x\np sp 3 2\na 1 2 4\na 2 3 6\n")
    assert files.read_edges(spark, str(tmp_path / "arcs.gr"), "arcs", True).count() == 4
    csr = files.to_csr(grid)
    rows = sorted(map(tuple, csr.collect()))
    assert [r[1] for r in rows] == [sum(len(x[2]) for x in rows[:i]) for i in range(len(rows))]
    assert files.from_adjacency(csr).exceptAll(grid).count() == 0
    files.write_result(grid, str(tmp_path / "out"), "json")
    assert spark.read.json(str(tmp_path / "out")).count() == 80
    assert files.size_mb(grid) > 0


def test_functions(spark):
    from loomgraph.functions.registered import register, vertex_attributes

    register(spark)
    assert spark.sql("SELECT count(*) FROM lanes(array(1L, 2L, 3L), 2)").first()[0] == 3
    assert spark.sql("SELECT letter_values(x) FROM VALUES (1.0D), (2.0D), (3.0D) AS t(x)").first()[0][0] == 2.0
    assert spark.read.format("graphgen").option("kind", "grid").option("n", 4).load().count() == 24
    assert vertex_attributes(spark, "/root/testdata/sf0.001").where("kind = 'nation'").count() == 25


def test_relational(spark):
    a = spark.createDataFrame([(1, 5, "x"), (1, 1, "y"), (2, 9, "z")], "k long, t long, name string")
    b = spark.createDataFrame([(1, 2, 20), (1, 5, 50), (2, 10, 1)], "k long, t long, val long")
    got = {r.name: r.asof_val for r in relational.as_of(a, b, ["k"], "t", ["val"]).collect()}
    assert got == {"x": 50, "y": None, "z": None}
    pairs = relational.within(a, b, ["k"], "t", 3).collect()
    assert sorted((r.name, r.r_val) for r in pairs) == [("x", 20), ("x", 50), ("y", 20), ("z", 1)]
    names = spark.createDataFrame([("b",), ("a",), (None,), ("c",), ("a",)], "s string")
    assert sorted(map(tuple, relational.dense_ids(names, "s").collect())) == [("a", 0), ("b", 1), ("c", 2)]
    assert relational.named_by_hash(names, "s").count() == 3


def test_streams(spark, sf_tiny, tmp_path):
    from loomgraph.streaming import edges as S

    events = spark.read.parquet(f"{sf_tiny}/events.parquet")
    (tmp_path / "in").mkdir()
    events.repartition(3).write.parquet(str(tmp_path / "in" / "e"))

    def finish(df, mode, name):
        q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.table(name)

    stream = lambda: S.event_stream(spark, str(tmp_path / "in" / "e"), "*.parquet")
    assert finish(S.interactions(stream()), "complete", "days").selectExpr("sum(n)").first()[0] == 1000
    pairs = events.select("user_id", "event_type").distinct().count()
    assert pairs <= finish(S.distinct_edges(stream()), "append", "once").count() <= 1000
    ends = stream().selectExpr("user_id as v")
    key = "spark.sql.streaming.stateStore.providerClass"
    was = spark.conf.get(key)
    spark.conf.set(key, S.ROCKSDB)
    last = finish(S.running_degrees(ends), "update", "deg").groupBy("v").max("degree")
    spark.conf.set(key, was)
    want = {r.user_id: r["count"] for r in events.groupBy("user_id").count().collect()}
    assert {r[0]: r[1] for r in last.collect()} == want
    assert finish(S.within_interval(stream(), stream(), "5 minutes"), "append", "pairs").count() >= 1000

    keep = S.IncrementalComponents(spark, str(tmp_path / "labels"))
    for number, rows in enumerate([[(1, 2), (3, 4)], [(4, 5), (9, 9)], [(2, 3), (7, 8)]]):
        keep(spark.createDataFrame(rows, "a long, b long"), number)
    assert {r.v: r.comp for r in keep.labels().collect()} == {1: 1, 2: 1, 3: 1, 4: 1, 5: 1, 7: 7, 8: 7}


def test_scratch_is_the_session_s(spark):
    assert durable(spark.range(3)).count() == 3
    assert spark.sparkContext._jsc.sc().getCheckpointDir().isDefined()


@pytest.mark.parametrize("name", ["web", "near_dup"])
def test_graphs_of_texts(spark, sf_tiny, name):
    edges = BUILDERS[name](spark, sf_tiny)
    assert edges.count() > 0 and edges.where("src = dst").count() == 0


def test_explain(spark):
    from loomgraph.plans.explain import explain_style

    star = _star(spark)
    push = explain_style(star, "cc", StyleSpec(drive="topology", worklist=None))
    assert "ShuffledHashJoin" in push and "partial_min" in push
    assert "collect_list" in explain_style(star, "tc")
    with pytest.raises(ValueError):
        explain_style(star, "mis")


def test_table_functions(spark):
    from loomgraph.functions.registered import register

    register(spark)
    got = spark.sql("SELECT * FROM rmat_edges(5, 400, 7)").collect()
    assert len(got) == 400 and got == spark.sql("SELECT * FROM rmat_edges(5, 400, 7)").collect()
    assert all(0 <= r.src < 32 and 0 <= r.dst < 32 for r in got)
    assert sum(r.src < 16 and r.dst < 16 for r in got) > 180
    many = spark.sql("SELECT s.id, e.src, e.dst FROM range(3) s, LATERAL rmat_edges(4, 10, CAST(s.id AS INT)) e")
    assert many.count() == 30
    rows = [("a", 1, 2), ("a", 2, 3), ("a", 5, 5), ("b", 3, 4), ("b", None, 4)]
    spark.createDataFrame(rows, "g string, src long, dst long").createOrReplaceTempView("loom_pairs")
    got = spark.sql("SELECT * FROM components_of(TABLE(loom_pairs) PARTITION BY g)").collect()
    assert sorted(map(tuple, got)) == [(1, 1), (2, 1), (3, 1), (3, 3), (4, 3), (5, 5)]


def test_stream_beside_a_table_and_late_rows(spark, sf_tiny, tmp_path):
    from loomgraph.streaming import edges as stream

    events = spark.read.parquet(f"{sf_tiny}/events.parquet")
    half = events.selectExpr("percentile_approx(unix_micros(cast(ts as timestamp)), 0.5)").first()[0]
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    # the later half first, so that the earlier half comes after the watermark
    for name, part in (("a", events.where(at >= half)), ("b", events.where(at < half))):
        part.coalesce(1).write.parquet(f"{tmp_path}/{name}")
    users = events.select("user_id").distinct().where("user_id % 2 = 0").withColumn("even", F.lit(True))
    source = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "a")).withColumn("ts", F.col("ts").cast("timestamp"))
    beside = stream.with_attributes(source, users).writeStream.format("memory").queryName("loom_beside").trigger(availableNow=True).start()
    beside.awaitTermination()
    got = spark.table("loom_beside")
    assert got.count() == events.where(at >= half).count() and got.where("even is null").count() == got.where("user_id % 2 <> 0").count()

    def run(folder, state):
        rows = stream.interactions(spark.readStream.schema(events.schema).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp")), late="0 seconds")
        query = rows.writeStream.format("noop").outputMode("append").option("checkpointLocation", state).trigger(availableNow=True).start()
        query.awaitTermination()
        return stream.late_rows(query)

    import shutil

    whole = tmp_path / "in"
    shutil.copytree(tmp_path / "a", whole)
    assert run(str(whole), str(tmp_path / "state")) == 0
    for f in (tmp_path / "b").glob("*.parquet"):
        shutil.copy(f, whole / f"late-{f.name}")
    assert run(str(whole), str(tmp_path / "state")) > 0


def test_stored_tables_are_forgotten(spark):
    from loomgraph.sources import session

    df = session.stored(spark.range(5), "forgotten")
    assert df.count() == 5 and session.forget(spark) >= 1
    with pytest.raises(Exception):  # noqa: B017
        df.count()
