"""All styles against serial references on hand-made graphs, and pinned totals."""

import random

import numpy as np
import pytest

from loomgraph.catalogue import STYLES
from loomgraph.operators import baselines as B
from loomgraph.operators import coloured, monotone, triangles, vectorised
from loomgraph.operators.mis import colouring, maximal_independent_set
from loomgraph.operators.monotone import IllegalStyle, NotConverged, bfs, bfs_tree, connected_components, sssp
from loomgraph.operators.pagerank import pagerank
from loomgraph.operators.reduce import scalar_sum
from loomgraph.operators.triangles import triangle_count
from loomgraph.plans import packed, rounds
from loomgraph.plans.styles import AXES, StyleSpec, default_spec
from loomgraph.sources.graphs import BUILDERS, GraphSchemaError, checked, ends, from_edges


def edges_of(spark, pairs, weights=None):
    rows = [(a, b, weights[i] if weights else 1 + (31 * min(a, b) + 17 * max(a, b)) % 100) for i, (a, b) in enumerate(pairs)]
    return from_edges(spark.createDataFrame(rows, "a long, b long, w long"), "a", "b", "w")


@pytest.fixture(scope="module")
def mixed(spark):
    """A path, a cycle, a star, a clique and a random part; several components."""
    rng = random.Random(4)
    pairs = [(i, i + 1) for i in range(5)] + [(10 + i, 10 + (i + 1) % 6) for i in range(6)] + [(30, 31 + i) for i in range(33)]
    pairs += [(100 + i, 100 + j) for i in range(6) for j in range(i)] + [(rng.randrange(40), rng.randrange(120)) for _ in range(25)]
    out = edges_of(spark, pairs).persist()
    out.count()
    return out


def _dict(df):
    return {r[0]: r[1] for r in df.collect()}


@pytest.mark.parametrize("name", ["edge_topology_push", "vertex_data_nodup_pull", "edge_data_dup_push", "read_write_data", "in_place_sweep", "in_place_closure", "block_lanes"])
def test_shortest_paths(spark, mixed, name):
    r = sssp(mixed, 0, STYLES[name])
    assert _dict(r.frame) == B.serial_sssp(mixed, 0)
    assert r.rounds[-1].improved == 0 or name.startswith("in_place")


@pytest.mark.parametrize("name", ["vertex_topology_pull", "edge_data_nodup_pull", "cyclic_layout"])
def test_hops_and_components(spark, mixed, name):
    assert _dict(bfs(mixed, 0, STYLES[name]).frame) == B.serial_bfs(mixed, 0)
    assert _dict(connected_components(mixed, STYLES[name]).frame) == B.serial_cc(mixed)


def test_set_and_ranks(spark, mixed):
    want = B.serial_mis(mixed)
    for name in ("edge_data_nodup_push", "vertex_data_nodup_push", "edge_topology_pull", "in_place_sweep"):
        assert _dict(maximal_independent_set(mixed, STYLES[name]).frame) == want
    ranks = B.serial_pagerank(mixed)
    vertex = StyleSpec(iterate="vertex", drive="topology", worklist=None)
    for spec in (vertex, vertex.but(flow="pull"), vertex.but(granularity="warp")):
        assert _dict(pagerank(mixed, rounds=10, numeric="fixed", style=spec).frame) == ranks
    doubles = _dict(pagerank(mixed, damping=0.4, tol=1e-8).frame)
    swept = _dict(pagerank(mixed, damping=0.4, tol=1e-8, style=vertex.but(flow="pull", determinism="nondet")).frame)
    assert abs(sum(doubles.values()) - 1) < 1e-6
    assert all(abs(doubles[v] - swept[v]) < 1e-6 for v in doubles)
    tenth = _dict(pagerank(mixed, rounds=10).frame)
    assert all(abs(tenth[v] - ranks[v] / 1e12) < 1e-8 for v in ranks)


def test_triangles_and_sums(spark, mixed):
    want = B.serial_tc(mixed)
    for spec in (default_spec("tc"), default_spec("tc").but(iterate="vertex"), default_spec("tc").but(granularity="warp")):
        for orient in ("degree", "id"):
            assert triangle_count(mixed, spec, orient).frame.first()[0] == want
    total = sum(r.w for r in mixed.collect())
    for style in (*AXES["gpu_reduction"], *AXES["cpu_reduction"]):
        assert scalar_sum(mixed, "w", style) == total
    assert scalar_sum(mixed.limit(0), "w") == 0


def test_baselines(spark, mixed):
    want = B.serial_sssp(mixed, 0)
    assert _dict(B.sssp_priority(mixed, 0, 40).frame) == want
    assert _dict(B.sssp_flagged(mixed, 0).frame) == want
    assert _dict(B.cc_pointer_jump(mixed).frame) == B.serial_cc(mixed)
    assert _dict(B.bfs_direction(mixed, 0).frame) == B.serial_bfs(mixed, 0)
    result = bfs(mixed, 0).frame
    assert B.verify(result, result, "dist").first()[0] == 0
    assert B.verify(result, result.where("v <> 1"), "dist").first()[0] == 1
    parents = _dict(bfs_tree(mixed, result))
    hops = _dict(result)
    assert set(parents) == set(hops) - {0} and all(hops[p] + 1 == hops[v] for v, p in parents.items())


def test_colouring(spark, mixed):
    colour = _dict(colouring(mixed))
    assert all(colour[r.src] != colour[r.dst] for r in mixed.collect())


def test_small_cases(spark):
    diamond = edges_of(spark, [(0, 1), (1, 3), (0, 2), (2, 4), (4, 3)], [9, 9, 1, 1, 1])
    assert _dict(sssp(diamond, 0).frame)[3] == 3 and _dict(bfs(diamond, 0).frame)[3] == 2
    loops = edges_of(spark, [(1, 1), (1, 2), (2, 1), (1, 2)], [5, 7, 3, 9])
    assert sorted(map(tuple, loops.collect())) == [(1, 2, 3), (2, 1, 3)]
    assert _dict(bfs(loops, 99).frame) == {}
    empty = loops.limit(0)
    assert bfs(empty, 0).frame.count() == 0 and connected_components(empty).frame.count() == 0
    assert maximal_independent_set(empty).frame.count() == 0 and triangle_count(empty).frame.first()[0] == 0
    assert pagerank(empty, rounds=2).frame.count() == 0
    alone = spark.createDataFrame([(7,)], "v long")
    assert _dict(connected_components(loops, vertices=alone).frame) == {1: 1, 2: 1, 7: 7}
    assert _dict(maximal_independent_set(loops, vertices=alone).frame)[7] is True
    assert {r.v: r.dist for r in bfs(loops, 1, keep_unreached=True, vertices=alone).frame.collect()} == {1: 0, 2: 1, 7: None}
    bipartite = edges_of(spark, [(i, 10 + j) for i in range(3) for j in range(3)])
    assert triangle_count(bipartite).frame.first()[0] == 0
    with pytest.raises(GraphSchemaError):
        checked(spark.createDataFrame([("a", "b", 1)], "src string, dst string, w long"))
    with pytest.raises(NotConverged):
        bfs(edges_of(spark, [(i, i + 1) for i in range(6)]), 0, most_rounds=2)
    with pytest.raises(IllegalStyle):
        maximal_independent_set(loops, StyleSpec(worklist="dup"))
    with pytest.raises(IllegalStyle):
        pagerank(loops, style=StyleSpec(iterate="edge", drive="topology", worklist=None))


def _raw(spark):
    """Null ends, loops, parallel edges and edges of one direction."""
    rows = [(1, 2, 5), (1, 2, 3), (2, 1, 4), (2, 3, 1), (None, 2, 1), (3, None, 1), (None, None, 1), (3, 3, 1), (9, 9, 1), (4, 3, 2), (3, 1, 9), (6, 5, 1), (1, 4, None)]
    return spark.createDataFrame([(*r, "x") for r in rows], "src long, dst long, w long, home string")


@pytest.mark.parametrize("parts", [1, 3])
def test_raw_edges(spark, monkeypatch, parts):
    monkeypatch.setattr(rounds, "EDGES_PER_PART", 100 if parts == 1 else 3)
    raw = _raw(spark)
    push = [STYLES[n] for n in ("edge_data_nodup_push", "edge_topology_pull", "in_place_closure", "vertex_data_nodup_pull")]
    for spec in push:
        assert _dict(sssp(raw, 1, spec).frame) == {1: 0, 2: 3, 3: 4}
        assert _dict(bfs(raw, 1, spec).frame) == {1: 0, 2: 1, 3: 2, 4: 1}
        assert _dict(connected_components(raw, spec).frame) == {1: 1, 2: 1, 3: 1, 4: 1, 5: 5, 6: 5}
    for name in ("edge_data_nodup_push", "edge_topology_pull", "vertex_data_nodup_push"):
        got = _dict(maximal_independent_set(raw, STYLES[name]).frame)
        near = {1: {2, 3, 4}, 2: {1, 3}, 3: {1, 2, 4}, 4: {1, 3}, 5: {6}, 6: {5}}
        assert set(got) == set(near) and all(got[v] != any(got[u] for u in near[v]) for v in near)
    for spec in (default_spec("tc"), default_spec("tc").but(iterate="vertex")):
        assert triangle_count(raw, spec).frame.first()[0] == 2
    alone = spark.createDataFrame([(9,), (None,)], "v long")
    assert _dict(connected_components(raw, vertices=alone).frame)[9] == 9


def test_arrow_model(spark, mixed, monkeypatch):
    """Partition-local rounds give the same, in one part and in several, raw edges included."""
    monkeypatch.setattr(vectorised, "PART_EDGES", 60)
    want = {"bfs": B.serial_bfs(mixed, 0), "sssp": B.serial_sssp(mixed, 0), "cc": B.serial_cc(mixed), "mis": B.serial_mis(mixed), "pr": B.serial_pagerank(mixed)}
    for algo, answer in want.items():
        assert _dict(vectorised.run(algo, mixed).frame) == answer, algo
    assert vectorised.run("tc", mixed).frame.first()[0] == B.serial_tc(mixed)
    raw = _raw(spark)
    assert _dict(vectorised.run("sssp", raw, 1).frame) == {1: 0, 2: 3, 3: 4}
    assert _dict(vectorised.run("cc", raw).frame) == {1: 1, 2: 1, 3: 1, 4: 1, 5: 5, 6: 5}
    assert vectorised.run("tc", raw).frame.first()[0] == 2
    # equal priorities: ids that differ by the modulus
    twins = edges_of(spark, [(5, 5 + 1000003), (5 + 1000003, 5 + 2 * 1000003), (7, 5)])
    assert _dict(vectorised.run("mis", twins).frame) == _dict(maximal_independent_set(twins).frame) == B.serial_mis(twins)


def test_closed_by_hand():
    ids = np.array([1, 2, 3])
    never = np.iinfo(np.int64).max
    val, open_, relaxed, far, cand = monotone.closed(ids, np.array([0, never, never]), np.array([True, False, False]), np.array([1, 2, 3, 3]), np.array([2, 3, 9, 9]), np.array([5, 1, 4, 2]), 100)
    assert val.tolist() == [0, 5, 6] and not open_.any() and relaxed == 2
    assert far.tolist() == [9] and cand.tolist() == [8]
    val, open_, *_ = monotone.closed(ids, np.array([0, never, never]), np.array([True, False, False]), np.array([1, 2]), np.array([2, 3]), np.array([5, 1]), 1)
    assert val.tolist() == [0, 5, never] and open_.tolist() == [False, True, False]


def test_narrow_values(spark, mixed):
    assert _dict(sssp(mixed, 0, STYLES["int32_values"]).frame) == B.serial_sssp(mixed, 0)
    far = edges_of(spark, [(0, 1), (1, 2)], [2**31 - 2, 5])
    with pytest.raises(Exception, match="(?i)overflow"):
        sssp(far, 0, STYLES["int32_values"]).frame.collect()


def test_sinks_give_to_all(spark):
    raw = spark.createDataFrame([(1, 2, 1), (3, 2, 1), (1, 3, 1), (3, 3, 1), (None, 1, 1)], "src long, dst long, w long")
    vertex = StyleSpec(iterate="vertex", drive="topology", worklist=None)
    for spec in (vertex, vertex.but(flow="pull")):
        fixed = _dict(pagerank(raw, rounds=12, numeric="fixed", style=spec).frame)
        double = _dict(pagerank(raw, rounds=12, style=spec).frame)
        want = {v: 1 / 3 for v in (1, 2, 3)}
        for _ in range(12):
            sink = want[2] / 3
            want = {1: 0.05 + 0.85 * sink, 2: 0.05 + 0.85 * (want[1] / 2 + want[3] + sink), 3: 0.05 + 0.85 * (want[1] / 2 + sink)}
        assert all(abs(double[v] - want[v]) < 1e-9 and abs(fixed[v] / 1e12 - want[v]) < 1e-9 for v in want)
        assert abs(sum(double.values()) - 1) < 1e-9


@pytest.mark.parametrize("broadcast", [200_000, 0])
def test_every_style_in_many_parts(spark, monkeypatch, broadcast):
    """With hubs, several parts, and values shipped rather than broadcast."""
    monkeypatch.setattr(rounds, "EDGES_PER_PART", 150)
    monkeypatch.setattr(rounds, "HUB_EDGES", 60)
    monkeypatch.setattr(rounds, "BROADCAST_ROWS", broadcast)
    monkeypatch.setattr(monotone, "PART_EDGES", 200)
    rng = random.Random(11)
    pairs = [(0, 1 + i) for i in range(90)] + [(500, 501 + i) for i in range(70)] + [(rng.randrange(100), rng.randrange(480, 600)) for _ in range(60)] + [(600 + i, 601 + i) for i in range(5)]
    edges = edges_of(spark, pairs).persist()
    want = {"sssp": B.serial_sssp(edges, 3), "cc": B.serial_cc(edges), "mis": B.serial_mis(edges)}
    some = ["edge_data_nodup_push", "vertex_topology_push", "edge_data_dup_push", "read_write_data", "in_place_sweep", "in_place_closure", "blocked_layout", "not_persistent"]
    names = some if broadcast else ["edge_topology_pull", "vertex_data_nodup_pull", "cyclic_layout"]
    for name in names:
        assert _dict(sssp(edges, 3, STYLES[name]).frame) == want["sssp"], name
        if name in ("edge_topology_pull", "in_place_closure", "blocked_layout"):
            assert _dict(connected_components(edges, STYLES[name]).frame) == want["cc"], name
    for name in ("edge_data_nodup_push", "warp_lanes", "blocked_layout") if broadcast else ("edge_topology_pull", "edge_data_nodup_pull"):
        assert _dict(maximal_independent_set(edges, STYLES[name]).frame) == want["mis"], name
    if broadcast:
        lossy = STYLES["in_place_sweep"].but(update="rw")
        assert _dict(sssp(edges, 3, lossy).frame) == want["sssp"]
    ranks = B.serial_pagerank(edges)
    vertex = StyleSpec(iterate="vertex", drive="topology", worklist=None)
    for spec in (vertex, vertex.but(flow="pull"), vertex.but(layout="cyclic")):
        assert _dict(pagerank(edges, rounds=10, numeric="fixed", style=spec).frame) == ranks
    edges.unpersist()


# fixed values: totals of the smallest tables: hops (n, largest, sum) and edges
PINNED = {"publication": (17798, 200, 2, 298), "rmat": (9356, 757, 3, 1254), "community": (17462, 360, 2, 670)}


@pytest.mark.parametrize("name", list(PINNED))
def test_pinned_hops(spark, sf_tiny, name):
    edges = BUILDERS[name](spark, sf_tiny)
    hops = _dict(bfs(edges, 0).frame)
    assert (edges.count(), len(hops), max(hops.values()), sum(hops.values())) == PINNED[name]


def test_round_counts(spark, sf_tiny):
    edges = BUILDERS["publication"](spark, sf_tiny).persist()
    det = [sssp(edges, 0, STYLES["edge_data_nodup_push"]).rounds for _ in range(2)]
    assert [r.__dict__ for r in det[0]] == [r.__dict__ for r in det[1]]
    everything = sssp(edges, 0, STYLES["edge_topology_push"]).rounds
    assert sum(r.relaxations for r in det[0]) <= sum(r.relaxations for r in everything)
    repeats = sssp(edges, 0, STYLES["edge_data_dup_push"]).rounds
    assert max(r.frontier_rows for r in repeats) >= max(r.frontier_rows for r in det[0])
    assert sum(r.lost for r in sssp(edges, 0, STYLES["read_write_topology"]).rounds) > 0
    closure = sssp(edges, 0, STYLES["in_place_closure"]).rounds
    assert len(closure) <= len(det[0])
    edges.unpersist()


def test_frequent_lines_link(spark, tmp_path):
    from loomgraph import catalogue

    common, rare = "this long line is held by more than fifty documents", "this long line is held by one document and one item"
    texts = [(i, f"{common}\nown words of {i}") for i in range(1, 71)] + [(80, rare), (81, "a long line of its own that no other text holds at all")]
    docs = spark.createDataFrame([(i, x, "en", "s", len(x)) for i, x in texts], "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(5, rare)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    got = {r.v: r.comp for r in catalogue.queries()["cc__near_dup__pointer_jump"](spark, str(tmp_path)).collect()}
    assert got == {i: 1 for i in range(1, 71)} | {80: 80, 1_000_005: 80}


def test_single_task_sums_of_many_rows(spark, monkeypatch):
    from loomgraph.operators import reduce

    monkeypatch.setattr(reduce, "SERIAL_ROWS", 100)
    monkeypatch.setattr(reduce, "RUN_BITS", 4)
    df = spark.range(0, 5000, 1, 3).selectExpr("id - 7 AS x", "id / 2 AS y", "CAST(NULL AS LONG) AS z")
    for style in ("global", "critical"):
        assert scalar_sum(df, "x", style) == sum(range(5000)) - 7 * 5000
        assert scalar_sum(df, "y", style) == sum(range(5000)) / 2
        assert scalar_sum(df, "z", style) == 0
    # the single task reads a run for sixteen rows, not the rows
    assert reduce._runs(df.selectExpr("CAST(x AS DECIMAL(38,0)) AS x")).count() <= 5000 // 16 + 3


def test_components_of_a_long_part_at_once():
    """A path whose vertices lie in no order: hop by hop a value needs as many steps as it is long."""
    n, rng = 5000, np.random.default_rng(3)
    way = rng.permutation(n)
    a, b = np.concatenate([way[:-1], way[1:]]), np.concatenate([way[1:], way[:-1]])
    ids, every = np.arange(n), np.ones(n, bool)
    src, dst = np.append(a, 4), np.append(b, n + 7)
    val, open_, relaxed, far, cand = monotone.closed(ids, ids, every, src, dst, np.zeros(len(src), np.int64), 1000, alike=True)
    assert not val.any() and not open_.any() and relaxed == len(a)
    assert far.tolist() == [n + 7] and cand.tolist() == [0]


def test_triangles_in_trios(spark, mixed, monkeypatch):
    """Several colours, waves, packs and steps give what joined lists do, in every style."""
    want = B.serial_tc(mixed)
    assert want > 0
    for name, value in (("PACK_EDGES", 50), ("TRIO_EDGES", 40), ("WAVE_EDGES", 300), ("STEP", 7), ("BLOCK", 11)):
        monkeypatch.setattr(coloured, name, value)
    monkeypatch.setattr(triangles, "TABLE_EDGES", 10)
    base = default_spec("tc")
    for spec in (base, base.but(iterate="vertex"), base.but(granularity="block"), base.but(layout="blocked", schedule=None), base.but(layout="cyclic", schedule=None), base.but(visibility="strict"), base.but(residency="nonpersistent"), base.but(schedule="dynamic")):
        for orient in ("degree", "id"):
            assert triangle_count(mixed, spec, orient).frame.first()[0] == want, (spec, orient)
    assert vectorised.run("tc", mixed).frame.first()[0] == want
    assert triangle_count(_raw(spark)).frame.first()[0] == 2
    far = edges_of(spark, [(-(2**62), 2**62), (2**62, 5), (5, -(2**62))])
    assert triangle_count(far).frame.first()[0] == 1


def _copies(spark, copies=24):
    """Copies of a random graph side by side, all pairs several times, and how many triangles they have."""
    rng = random.Random(7)
    pairs = {(min(p), max(p)) for p in ((rng.randrange(30), rng.randrange(30)) for _ in range(120)) if p[0] != p[1]}
    near = {frozenset(p) for p in pairs}
    each = sum(frozenset((a, c)) in near and frozenset((b, c)) in near for a, b in pairs for c in range(30)) // 3
    rows = [(a + 30 * k, b + 30 * k) for k in range(copies) for a, b in pairs]
    shuffled = rows + [(b, a) for a, b in rows] + rows[::3]
    rng.shuffle(shuffled)
    return from_edges(spark.createDataFrame(shuffled, "a long, b long"), "a", "b"), len(rows), each * copies


# F6 to F8, F21 to F23: few ranges of ids are joined to each other, so trios of them move fewer edges than trios by hash
TRIO_SHAPES = {"edge_by_degree": ({}, "degree"), "vertex_by_degree": ({"iterate": "vertex"}, "degree"), "edge_warp": ({"granularity": "warp"}, "degree"), "dynamic_schedule": ({"schedule": "dynamic"}, "degree"), "edge_block": ({"granularity": "block"}, "degree"), "edge_by_id": ({}, "id")}


@pytest.mark.parametrize("name", list(TRIO_SHAPES))
def test_trios_of_ranges(spark, monkeypatch, name):
    changes, orient = TRIO_SHAPES[name]
    edges, n, want = _copies(spark)
    for key, value in (("PACK_EDGES", 500), ("TRIO_EDGES", 200), ("WAVE_EDGES", 2000), ("STEP", 70), ("BLOCK", 50)):
        monkeypatch.setattr(coloured, key, value)
    monkeypatch.setattr(triangles, "TABLE_EDGES", 10)
    moved = []
    chosen = coloured._coloured

    def seen(*args):
        out = chosen(*args)
        moved.append((out[0], sum(x for _, x in out[1])))
        return out

    monkeypatch.setattr(coloured, "_coloured", seen)
    assert triangle_count(edges, default_spec("tc").but(**changes), orient).frame.first()[0] == want > 0
    assert moved[0][0].cuts and moved[0][1] < 4 * n  # by hash each of n edges goes to 5 trios and more


def test_trios_together_hold_only_their_own_triangles():
    rng = np.random.default_rng(5)
    a, b = rng.integers(0, 40, (2, 300))
    a, b = a[a != b], b[a != b]
    linked = np.zeros((40, 40), bool)
    linked[a, b] = linked[b, a] = True
    colours = coloured.Colours(4, None, 0, 39, (7, 19, 31))
    hue = colours.of(np.arange(40)).tolist()
    assert [hue.count(c) for c in range(4)] == [7, 12, 12, 9]
    every = {(x, y, z) for x in range(40) for y in range(x) for z in range(y) if linked[x, y] and linked[y, z] and linked[x, z]}
    for trios in ([(0, 0, 0)], [(0, 1, 2)], [(0, 0, 1), (0, 1, 2), (1, 1, 2), (2, 2, 2)], [(0, 1, 3), (1, 3, 3), (0, 0, 3)]):
        own = {c for t in trios for c in t}
        held = np.array([hue[x] in own and hue[y] in own for x, y in zip(a.tolist(), b.tolist(), strict=True)])
        want = sorted(tuple(sorted(t)) for t in every if tuple(sorted(hue[v] for v in t)) in trios)
        for iterate in ("vertex", "edge"):
            for orient in ("degree", "id"):
                found = [t for step in coloured.triangles_of(a[held], b[held], iterate, orient, colours, trios) for t in zip(*(x.tolist() for x in step), strict=True)]
                assert sorted(tuple(sorted(t)) for t in found) == want, (trios, iterate, orient)


def test_triangles_take_pairs_before_they_are_made_unique(spark, sf_tiny):
    edges = BUILDERS["community"](spark, sf_tiny)
    plan = ends(edges)._jdf.queryExecution().optimizedPlan().toString()
    assert "Aggregate" not in plan and "Aggregate" in edges._jdf.queryExecution().optimizedPlan().toString()
    assert {(r.src, r.dst) for r in ends(edges).collect()} == {(r.src, r.dst) for r in edges.where("src < dst").collect()}
    assert ends(edges.where("src <> 5")).where("src = 5").isEmpty()


@pytest.fixture
def many(monkeypatch):
    """Every graph counts as large, and has many parts, runs and chunks."""
    for name, value in (("LARGE_BYTES", -1), ("LARGE_EDGES", 0), ("PACK_EDGES", 60), ("PART_EDGES", 50), ("CHUNK_EDGES", 10)):
        monkeypatch.setattr(packed, name, value)


def _far(spark):
    """Ids at the ends of their range, one direction of some edges, loops and nulls."""
    rows = [(-(2**62), 2**62, 3), (2**62, -(2**62), 3), (2**62, 5, 2), (5, 0, 4), (0, 5, 4), (7, 7, 1), (None, 3, 1), (0, 9, 1)]
    return spark.createDataFrame(rows, "src long, dst long, w long")


_VERTEX = StyleSpec(iterate="vertex", drive="topology", worklist=None)


@pytest.mark.parametrize("spec", [_VERTEX, _VERTEX.but(granularity="warp"), _VERTEX.but(granularity="block", flow="pull"), _VERTEX.but(flow="pull", residency="nonpersistent"), _VERTEX.but(schedule="dynamic"), _VERTEX.but(layout="blocked", schedule=None)])
def test_ranks_on_packed_edges(spark, mixed, many, monkeypatch, spec):
    monkeypatch.setattr("loomgraph.operators.pagerank.Graph", None)  # edges aren't kept as rows
    assert _dict(pagerank(mixed, rounds=3, numeric="fixed", style=spec).frame) == B.serial_pagerank(mixed, 3)


def test_packed_ranks_with_sinks_equal_plain_ones(spark, monkeypatch):
    want = _dict(pagerank(_far(spark), rounds=3, numeric="fixed").frame)
    monkeypatch.setattr(packed, "LARGE_EDGES", 0)
    assert len(want) == 5
    for flow in ("push", "pull"):
        assert _dict(pagerank(_far(spark), rounds=3, numeric="fixed", style=_VERTEX.but(flow=flow)).frame) == want
        got = _dict(pagerank(_far(spark), rounds=3, style=_VERTEX.but(flow=flow)).frame)
        assert all(abs(got[v] - want[v] / 1e12) < 1e-8 for v in want)


@pytest.mark.parametrize("name", ["edge_topology_push", "vertex_data_nodup_push", "edge_data_nodup_pull", "vertex_topology_pull", "read_write_data", "read_write_topology", "in_place_closure", "blocked_closure", "not_persistent", "warp_lanes", "strict_commits", "dynamic_schedule", "cyclic_layout"])
def test_ways_on_packed_edges(spark, mixed, many, monkeypatch, name):
    monkeypatch.setattr(monotone, "CLOSED_EDGES", 30)
    monkeypatch.setattr(monotone, "Graph", None)  # edges aren't kept as rows
    assert _dict(sssp(mixed, 0, STYLES[name]).frame) == B.serial_sssp(mixed, 0)
    assert _dict(bfs(mixed, 0, STYLES[name], vertices=spark.createDataFrame([(-5,)], "v long"), keep_unreached=True).frame) == {**dict.fromkeys(B.serial_cc(mixed)), -5: None, **B.serial_bfs(mixed, 0)}
    assert _dict(connected_components(mixed, STYLES[name]).frame) == B.serial_cc(mixed)
    assert _dict(connected_components(_far(spark), STYLES[name]).frame) == dict.fromkeys((-(2**62), 2**62, 5, 0, 9), -(2**62))
    assert _dict(sssp(_far(spark), 2**62, STYLES[name]).frame) == {2**62: 0, -(2**62): 3, 5: 2, 0: 6, 9: 7}


def test_arrow_ways_on_packed_edges(spark, mixed, many, monkeypatch):
    monkeypatch.setattr(monotone, "CLOSED_EDGES", 30)
    assert _dict(vectorised.run("sssp", mixed).frame) == B.serial_sssp(mixed, 0)
    assert _dict(vectorised.run("cc", mixed).frame) == B.serial_cc(mixed)
