"""Registered queries of the graph engine and the SQL that checks them.

A graph query is named algorithm__graph__style; all styles of an algorithm on a graph
share one oracle, which is the point: a style changes the plan, never the answer.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from loomgraph.measure import metrics, standin
from loomgraph.operators import baselines, relational, vectorised
from loomgraph.operators.mis import maximal_independent_set
from loomgraph.operators.monotone import bfs, bfs_tree, connected_components, sssp
from loomgraph.operators.pagerank import pagerank
from loomgraph.operators.reduce import scalar_sum
from loomgraph.operators.triangles import clustering, triangle_count, triangles_per_vertex
from loomgraph.plans.styles import ALGORITHMS, AXES, PUBLISHED_COUNTS, StyleSpec, catalogue_rows, default_spec
from loomgraph.sources import files
from loomgraph.sources.graphs import BUILDERS, PAIRS_SQL, edges_sql
from loomgraph.sources.tables import load

Query = Callable[[SparkSession, str], DataFrame]
_T = StyleSpec(drive="topology", worklist=None)
_D = StyleSpec()

#: Styles by short name; each differs from another in one set, as the experiments do.
STYLES = {
    "edge_topology_push": _T,
    "vertex_topology_push": _T.but(iterate="vertex"),
    "edge_data_nodup_push": _D,
    "vertex_data_nodup_push": _D.but(iterate="vertex"),
    "edge_data_dup_push": _D.but(worklist="dup"),
    "edge_topology_pull": _T.but(flow="pull"),
    "edge_data_nodup_pull": _D.but(flow="pull"),
    "vertex_data_nodup_pull": _D.but(flow="pull", iterate="vertex"),
    "vertex_topology_pull": _T.but(flow="pull", iterate="vertex"),
    "read_write_topology": _T.but(update="rw"),
    "read_write_data": _D.but(update="rw"),
    "in_place_sweep": _D.but(determinism="nondet"),
    "in_place_sweep_topology": _T.but(determinism="nondet"),
    "in_place_closure": _D.but(determinism="nondet", local_rounds=1000),
    "blocked_closure": _D.but(determinism="nondet", local_rounds=1000, layout="blocked"),
    "int32_values": _D.but(bits=32),
    "not_persistent": _D.but(residency="nonpersistent"),
    "warp_lanes": _D.but(granularity="warp"),
    "block_lanes": _D.but(granularity="block"),
    "strict_commits": _D.but(visibility="strict"),
    "dynamic_schedule": _D.but(schedule="dynamic"),
    "blocked_layout": _D.but(layout="blocked", schedule=None),
    "cyclic_layout": _D.but(layout="cyclic", schedule=None),
}

#: Which algorithm runs where and how: the experiments on the given tables. Every
#: algorithm runs on each of the five graphs of the experiments; where diameters are long,
#: by closures of ranges of ids, and by plain rounds once for the comparison.
RUNS = {
    ("bfs", "publication"): list(STYLES),
    ("bfs", "community"): ["edge_topology_push", "edge_data_nodup_push", "edge_data_nodup_pull", "warp_lanes", "block_lanes"],
    ("bfs", "rmat"): ["edge_data_nodup_push", "edge_data_nodup_pull", "vertex_topology_push"],
    ("bfs", "grid"): ["blocked_closure", "edge_data_nodup_push", "edge_topology_push"],
    ("bfs", "road"): ["blocked_closure"],
    ("sssp", "publication"): ["edge_topology_push", "edge_data_nodup_push", "edge_data_dup_push", "edge_data_nodup_pull", "in_place_sweep", "read_write_data", "strict_commits", "not_persistent", "dynamic_schedule", "blocked_layout", "cyclic_layout", "warp_lanes", "int32_values"],
    ("sssp", "rmat"): ["edge_data_nodup_push", "vertex_data_nodup_push"],
    ("sssp", "community"): ["edge_data_nodup_push", "vertex_topology_pull"],
    ("sssp", "grid"): ["blocked_closure"],
    ("sssp", "road"): ["blocked_closure"],
    ("cc", "publication"): ["edge_topology_push", "edge_data_dup_push", "read_write_topology", "in_place_closure", "not_persistent", "strict_commits", "warp_lanes"],
    ("cc", "rmat"): ["edge_data_nodup_push", "edge_topology_pull", "cyclic_layout", "blocked_layout"],
    ("cc", "hierarchy"): ["edge_data_nodup_push", "vertex_data_nodup_push"],
    ("cc", "community"): ["in_place_sweep", "dynamic_schedule"],
    ("cc", "grid"): ["blocked_closure"],
    ("cc", "road"): ["blocked_closure"],
    ("cc", "session_users"): ["edge_data_nodup_push"],
    ("mis", "publication"): ["vertex_data_nodup_push", "edge_data_nodup_push", "edge_data_nodup_pull", "edge_topology_push", "in_place_sweep", "strict_commits", "dynamic_schedule", "blocked_layout", "cyclic_layout"],
    ("mis", "rmat"): ["vertex_data_nodup_push", "not_persistent", "warp_lanes"],
    ("mis", "community"): ["vertex_data_nodup_push", "edge_data_nodup_push"],
    ("mis", "grid"): ["vertex_data_nodup_push"],
    ("mis", "road"): ["edge_data_nodup_pull", "warp_lanes", "block_lanes"],
    ("mis", "similar"): ["edge_data_nodup_push"],
}

# fixed values: programs that the rules of styles allow, by algorithm (cc, mis, pr, tc, bfs, sssp)
OUR_COUNTS = {'sql': (384, 128, 54, 72, 384, 384), 'arrow': (96, 32, 18, 12, 96, 96), 'sql_static': (96, 32, 18, 12, 96, 96)}

_P = "(({0} * 7919 + 13) % 1000003)"


def _spread(name: str, step: str) -> str:
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT * FROM {edges_sql(name)}), r(v, dist) USING KEY (v) AS (
 SELECT DISTINCT src, CAST(0 AS BIGINT) FROM e WHERE src = 0
 UNION (SELECT e.dst, min(r.dist + {step}) FROM r JOIN e ON e.src = r.v LEFT JOIN recurring.r q ON q.v = e.dst WHERE q.v IS NULL OR q.dist > r.dist + {step} GROUP BY e.dst))
SELECT v, CAST(dist AS BIGINT) AS dist FROM r"""


def _sql_cc(name: str) -> str:
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT * FROM {edges_sql(name)}), r(v, comp) USING KEY (v) AS (
 SELECT DISTINCT src, src FROM e
 UNION (SELECT e.dst, min(r.comp) FROM r JOIN e ON e.src = r.v JOIN recurring.r q ON q.v = e.dst WHERE q.comp > r.comp GROUP BY e.dst))
SELECT v, CAST(comp AS BIGINT) AS comp FROM r"""


def _sql_mis(name: str) -> str:
    before = f"({_P.format('e.dst')}, e.dst) < ({_P.format('e.src')}, e.src)"
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT * FROM {edges_sql(name)}), r(v, s) USING KEY (v) AS (
 SELECT src, 1 FROM e GROUP BY src HAVING NOT bool_or({before})
 UNION (SELECT v, CASE WHEN hit THEN 2 ELSE 1 END FROM (
  SELECT e.src AS v, coalesce(bool_or(q.s = 1), false) AS hit, bool_or(q.v IS NULL AND {before}) AS waits
  FROM e LEFT JOIN recurring.r q ON q.v = e.dst LEFT JOIN recurring.r own ON own.v = e.src
  WHERE own.v IS NULL AND EXISTS (SELECT 1 FROM r) GROUP BY e.src) WHERE hit OR NOT waits))
SELECT v, s = 1 AS in_set FROM r"""


def _sql_pr(name: str, rounds: int = 10) -> str:
    parts = [f"e AS MATERIALIZED (SELECT * FROM {edges_sql(name)})", "d AS MATERIALIZED (SELECT src AS v, count(*) AS deg FROM e GROUP BY src)", "n AS (SELECT count(*) AS n FROM d)", "p0 AS (SELECT v, deg, 1000000000000 // n AS rank FROM d, n)"]
    for i in range(rounds):
        parts.append(f"p{i + 1} AS MATERIALIZED (SELECT d.v, d.deg, CAST(150000000000 // n + (85 * sum(p{i}.rank // p{i}.deg)) // 100 AS BIGINT) AS rank FROM p{i} JOIN e ON e.src = p{i}.v JOIN d ON d.v = e.dst, n GROUP BY d.v, d.deg, n)")
    return "WITH " + ",\n".join(parts) + f"\nSELECT v, rank FROM p{rounds}"


def _sql_pr_limit(name: str, rounds: int = 140) -> str:
    """Ranks after so many rounds that no further one moves them by a unit of the last digit."""
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT * FROM {edges_sql(name)}), d AS MATERIALIZED (SELECT src AS v, count(*) AS deg FROM e GROUP BY src), n AS (SELECT count(*) AS n FROM d), r(v, deg, rank, turn) AS (
 SELECT v, deg, 1.0::DOUBLE / n, 0 FROM d, n
 UNION ALL (SELECT d.v, d.deg, 0.15::DOUBLE / n + 0.85::DOUBLE * sum(r.rank / r.deg), max(r.turn) + 1 FROM r JOIN e ON e.src = r.v JOIN d ON d.v = e.dst, n WHERE r.turn < {rounds} GROUP BY d.v, d.deg, n))
SELECT v, CAST(round(rank * 1e6) AS BIGINT) AS rank FROM r WHERE turn = {rounds}"""


def _limit_ranks(df: DataFrame) -> DataFrame:
    return df.select("v", F.round(F.col("rank") * 1e6).cast("long").alias("rank"))


def _doubled(edges: DataFrame) -> DataFrame:
    """The same edges with repeats and loops."""
    loops = edges.select("src", F.col("src").alias("dst"))
    return edges.select("src", "dst").unionByName(edges.select("src", "dst")).unionByName(loops)


def _sql_tc(name: str) -> str:
    return f"""WITH o AS MATERIALIZED (SELECT src AS a, dst AS b FROM {edges_sql(name)} WHERE src < dst)
SELECT count(*) AS triangles FROM o x JOIN o y ON y.a = x.b JOIN o z ON z.a = x.a AND z.b = y.b"""


def _sql_profile(name: str) -> str:
    return f"""SELECT '{name}' AS graph, count(*) AS vertices, CAST(coalesce(sum(d), 0) AS BIGINT) AS edges, round(avg(d), 6) AS d_avg, max(d) AS d_max,
 round(100.0 * count(*) FILTER (d >= 32) / count(*), 6) AS pct_ge32, round(100.0 * count(*) FILTER (d >= 512) / count(*), 6) AS pct_ge512
FROM (SELECT src, count(*) AS d FROM {edges_sql(name)} GROUP BY src)"""


def _sql_shape(name: str) -> str:
    """Size, and a lower bound of the diameter: from vertex 0, then from the farthest found."""
    far = lambda e: f"SELECT v FROM {e} ORDER BY dist DESC, v LIMIT 1"
    step = lambda to: f"SELECT e.dst, min({to}.dist + 1) FROM {to} JOIN e ON e.src = {to}.v LEFT JOIN recurring.{to} q ON q.v = e.dst WHERE q.v IS NULL OR q.dist > {to}.dist + 1 GROUP BY e.dst"
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT * FROM {edges_sql(name)}),
 r(v, dist) USING KEY (v) AS (SELECT DISTINCT src, CAST(0 AS BIGINT) FROM e WHERE src = 0 UNION ({step('r')})), f AS MATERIALIZED ({far('r')}),
 s(v, dist) USING KEY (v) AS (SELECT v, CAST(0 AS BIGINT) FROM f UNION ({step('s')}))
SELECT '{name}' AS graph, count(*) AS edges, round(count(*) * 24 / 1e6, 6) AS size_mb, CAST(greatest((SELECT max(dist) FROM r), (SELECT max(dist) FROM s)) AS BIGINT) AS diameter_low FROM e"""


def _run(algo: str, graph: str, spec: StyleSpec) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        edges = BUILDERS[graph](spark, sf_dir)
        if algo == "bfs":
            return bfs(edges, 0, spec).frame
        if algo == "sssp":
            return sssp(edges, 0, spec).frame
        if algo == "cc":
            return connected_components(edges, spec).frame
        return maximal_independent_set(edges, spec).frame

    return query


def _on(graph: str, method: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda spark, sf_dir: method(BUILDERS[graph](spark, sf_dir))


def _log(method: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda spark, sf_dir: method(standin.runlog_standin(spark, sf_dir))


def _rounded(df: DataFrame) -> DataFrame:
    """Doubles to nine digits, so that both engines agree."""
    return df.select(*(F.round(c, 9).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes))


_KEYS = ["model", "algo", "graph", *standin.FLAGS, "granularity"]
_MED = f"m AS (SELECT {', '.join(_KEYS)}, CASE WHEN max(seconds) >= 600 THEN arg_min(seconds, rep) ELSE median(seconds) END AS seconds, max(edges) AS edges, count(*) AS runs FROM {standin.sql()} GROUP BY ALL), t AS (SELECT *, edges / seconds / 1e9 AS geps FROM m)"


def _sql_ratios(axis: str, a: str, b: str) -> str:
    others = [k for k in _KEYS if k != axis]
    return f"WITH {_MED} SELECT {', '.join('x.' + k for k in others)}, round(x.geps / y.geps, 9) AS ratio FROM t x JOIN t y ON {' AND '.join(f'x.{k} = y.{k}' for k in others)} WHERE x.{axis} = '{a}' AND y.{axis} = '{b}'"


def _graph_queries() -> tuple[dict[str, Query], dict[str, str]]:
    out: dict[str, Query] = {}
    sql: dict[str, str] = {}
    oracle = {"bfs": lambda g: _spread(g, "1"), "sssp": lambda g: _spread(g, "e.w"), "cc": _sql_cc, "mis": _sql_mis}
    for (algo, graph), names in RUNS.items():
        for name in names:
            key = f"{algo}__{graph}__{name}"
            out[key], sql[key] = _run(algo, graph, STYLES[name]), oracle[algo](graph)
    plain = StyleSpec(iterate="vertex", drive="topology", worklist=None)
    ranked = {
        "vertex_push_det": plain,
        "vertex_pull_det": plain.but(flow="pull"),
        "vertex_push_warp": plain.but(granularity="warp"),
        "vertex_push_block": plain.but(granularity="block"),
        "vertex_pull_not_persistent": plain.but(flow="pull", residency="nonpersistent"),
        "dynamic_schedule": plain.but(schedule="dynamic"),
        "blocked_layout": plain.but(layout="blocked", schedule=None),
        "cyclic_layout": plain.but(layout="cyclic", schedule=None),
    }
    both = ["vertex_push_det", "vertex_pull_det"]
    for graph, names in (("publication", list(ranked)), ("rmat", both), ("community", ["vertex_push_det"]), ("grid", both), ("road", ["vertex_push_det", "vertex_push_warp", "vertex_push_block"])):
        for name in names:
            key = f"pr__{graph}__{name}"
            out[key] = _on(graph, lambda e, s=ranked[name]: pagerank(e, rounds=10, numeric="fixed", style=s).frame)
            sql[key] = _sql_pr(graph)
    # in place: other ranks on the way, the same in the end
    out["pr__publication__vertex_pull_nondet"] = _on("publication", lambda e: _limit_ranks(pagerank(e, tol=1e-8, style=plain.but(flow="pull", determinism="nondet")).frame))
    sql["pr__publication__vertex_pull_nondet"] = _sql_pr_limit("publication")
    for axis in ("gpu_reduction", "cpu_reduction"):
        for style in AXES[axis]:
            key = f"pr__publication__residual_{axis[:3]}_{style}"
            spec = plain.but(gpu_reduction=None, cpu_reduction=None).but(**{axis: style})
            # a limit that no residual falls below: the sum is taken each round and ten rounds run
            out[key] = _on("publication", lambda e, s=spec: pagerank(e, rounds=10, tol=0.0, numeric="fixed", style=s).frame)
            sql[key] = _sql_pr("publication")
    for graph, algos in (("publication", ("bfs", "sssp", "mis", "pr")), ("rmat", ("cc", "tc")), ("community", ("tc", "bfs"))):
        for algo in algos:
            key = f"{algo}__{graph}__arrow"
            out[key] = _on(graph, lambda e, a=algo: vectorised.run(a, e).frame)
            sql[key] = _sql_pr(graph) if algo == "pr" else _sql_tc(graph) if algo == "tc" else oracle[algo](graph)
    for graph in ("grid", "publication", "rmat", "community", "road", "nation_trade", "supplies"):
        key = f"tc__{graph}__edge_by_degree"
        out[key] = _on(graph, lambda e: triangle_count(e).frame)
        sql[key] = _sql_tc(graph)
    for name, changes in (("not_persistent", {"residency": "nonpersistent"}), ("strict_commits", {"visibility": "strict"}), ("dynamic_schedule", {"schedule": "dynamic"}), ("blocked_layout", {"layout": "blocked"}), ("cyclic_layout", {"layout": "cyclic"})):
        key = f"tc__community__{name}"
        out[key] = _on("community", lambda e, c=changes: triangle_count(e, default_spec("tc").but(**c)).frame)
        sql[key] = _sql_tc("community")
    for lane in ("warp", "block"):
        out[f"tc__road__edge_{lane}"] = _on("road", lambda e, g=lane: triangle_count(e, default_spec("tc").but(granularity=g)).frame)
        sql[f"tc__road__edge_{lane}"] = _sql_tc("road")
    shapes = {"vertex_by_degree": ("vertex", None, "degree"), "edge_by_id": ("edge", None, "id"), "edge_warp": ("edge", "warp", "degree"), "edge_block": ("edge", "block", "degree")}
    for name, (iterate, lane, orient) in shapes.items():
        for graph in ("rmat", "community"):
            key = f"tc__{graph}__{name}"
            out[key] = _on(graph, lambda e, i=iterate, g=lane, o=orient: triangle_count(e, default_spec("tc").but(iterate=i, granularity=g or "thread"), o).frame)
            sql[key] = _sql_tc(graph)
    for axis in ("gpu_reduction", "cpu_reduction"):
        for style in AXES[axis]:
            key = f"tc__publication__sum_{axis[:3]}_{style}"
            out[key] = _on("publication", lambda e, a=axis, s=style: triangle_count(e, default_spec("tc").but(gpu_reduction=None, cpu_reduction=None).but(**{a: s})).frame)
            sql[key] = _sql_tc("publication")
            key = f"sum__publication__{axis[:3]}_{style}"
            out[key] = _on("publication", lambda e, s=style: e.sparkSession.createDataFrame([(scalar_sum(e, "w", s),)], "total long"))
            sql[key] = f"SELECT CAST(sum(w) AS BIGINT) AS total FROM {edges_sql('publication')}"
    for graph in (g for g in PAIRS_SQL if not g.endswith("20")):
        out[f"profile__{graph}"] = _on(graph, lambda e, g=graph: metrics.profile(e, g))
        sql[f"profile__{graph}"] = _sql_profile(graph)
    base = {
        ("sssp", "publication", "priority"): lambda e: baselines.sssp_priority(e, 0).frame,
        ("sssp", "publication", "flagged"): lambda e: baselines.sssp_flagged(e, 0).frame,
        ("cc", "rmat", "pointer_jump"): lambda e: baselines.cc_pointer_jump(e).frame,
        ("cc", "road", "pointer_jump"): lambda e: baselines.cc_pointer_jump(e).frame,
        ("cc", "user_chain", "pointer_jump"): lambda e: baselines.cc_pointer_jump(e).frame,
        ("cc", "near_dup", "pointer_jump"): lambda e: baselines.cc_pointer_jump(e).frame,
        ("cc", "dialogue", "pointer_jump"): lambda e: baselines.cc_pointer_jump(e).frame,
        ("bfs", "rmat", "direction"): lambda e: baselines.bfs_direction(e, 0).frame,
        ("bfs", "publication", "naive"): lambda e: baselines.naive("bfs", e).frame,
        ("sssp", "publication", "naive"): lambda e: baselines.naive("sssp", e).frame,
        ("cc", "publication", "naive"): lambda e: baselines.naive("cc", e).frame,
        ("cc", "web", "pointer_jump"): lambda e: relational.component_sizes(baselines.cc_pointer_jump(e).frame).groupBy("size").agg(F.count("*").alias("n")),
        ("mis", "publication", "naive"): lambda e: baselines.naive("mis", e).frame,
    }
    for (algo, graph, name), method in base.items():
        out[f"{algo}__{graph}__{name}"], sql[f"{algo}__{graph}__{name}"] = _on(graph, method), oracle[algo](graph)
    sql["cc__web__pointer_jump"] = f"WITH RECURSIVE c AS ({_sql_cc('web')}) SELECT size, count(*) AS n FROM (SELECT comp, count(*) AS size FROM c GROUP BY comp) GROUP BY size"
    out["pr__publication__redundant_edges"] = lambda spark, d: baselines.pagerank_dedup(_doubled(BUILDERS["publication"](spark, d)), "src", "dst", rounds=10, numeric="fixed").frame
    sql["pr__publication__redundant_edges"] = _sql_pr("publication")
    out["levels__hierarchy__recursive"] = _on("hierarchy", lambda e: baselines.recursive_levels(e, [0]).select("v", F.col("level").cast("long").alias("dist")))
    sql["levels__hierarchy__recursive"] = _spread("hierarchy", "1")
    out["pr__publication__naive"], sql["pr__publication__naive"] = _on("publication", lambda e: baselines.naive("pr", e).frame), _sql_pr("publication")
    out["tc__publication__naive"], sql["tc__publication__naive"] = _on("publication", lambda e: baselines.naive("tc", e).frame), _sql_tc("publication")
    return out, sql


def _violations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(rule, n): broken invariants of all kernels on one graph; all must be 0."""
    edges = BUILDERS["rmat"](spark, sf_dir)
    at = lambda df, end, col: df.select(F.col("v").alias(end), F.col(col).alias(f"{col}_{end}"))
    hops, comp, mis = bfs(edges, 0).frame, connected_components(edges).frame, maximal_independent_set(edges).frame
    ends = lambda df, col: edges.join(at(df, "src", col), "src").join(at(df, "dst", col), "dst")
    inside = ends(mis, "in_set")
    rows = [
        ends(hops, "dist").where("abs(dist_src - dist_dst) > 1").select(F.lit("hops").alias("rule")),
        ends(comp, "comp").where("comp_src <> comp_dst").select(F.lit("labels").alias("rule")),
        inside.where("in_set_src and in_set_dst").select(F.lit("independent").alias("rule")),
        inside.groupBy("src").agg(F.max("in_set_src").alias("own"), F.max("in_set_dst").alias("near")).where("not own and not near").select(F.lit("maximal").alias("rule")),
    ]
    found = rows[0]
    for r in rows[1:]:
        found = found.unionByName(r)
    rules = spark.createDataFrame([(x,) for x in ("hops", "labels", "independent", "maximal")], "rule string")
    return rules.join(found.groupBy("rule").agg(F.count("*").alias("n")), "rule", "left").select("rule", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


def _other_queries() -> tuple[dict[str, Query], dict[str, str]]:
    out: dict[str, Query] = {}
    sql: dict[str, str] = {}

    def add(name: str, query: Query, text: str | None = None) -> None:
        out[name] = query
        if text:
            sql[name] = text

    log = standin.sql()
    keys = ", ".join(_KEYS)
    add("measure_median_seconds", _log(lambda df: metrics.median_seconds(df)), f"WITH {_MED} SELECT {keys}, seconds, edges, runs FROM m")
    add("measure_throughput", _log(lambda df: _rounded(metrics.throughput(df))), f"WITH {_MED} SELECT {keys}, seconds, edges, runs, round(geps, 9) AS geps FROM t")
    for axis, (a, b) in standin.FLAGS.items():
        add(f"measure_ratio_{axis}", _log(lambda df, x=axis, p=a, q=b: _rounded(metrics.ratios(df, x, p, q))), _sql_ratios(axis, a, b))
    points = [0.5, 0.25, 0.75, 0.125, 0.875, 0.0625, 0.9375]
    add(
        "measure_letter_values",
        _log(lambda df: _rounded(metrics.letter_values(metrics.throughput(df), "geps", ["model", "algo"]))),
        f"WITH {_MED} SELECT model, algo, count(*) AS n, round(min(geps), 9) AS least, round(max(geps), 9) AS most, " + ", ".join(f"round(quantile_cont(geps, {p}), 9) AS p{round(p * 10000):05d}" for p in points) + " FROM t GROUP BY model, algo",
    )
    add(
        "measure_by_granularity",
        _log(lambda df: _rounded(metrics.by_style(df, "granularity", list(standin.LANES)))),
        f"WITH {_MED} SELECT model, algo, graph, " + ", ".join(f"round(median(geps) FILTER (granularity = '{g}'), 9) AS {g}" for g in standin.LANES) + " FROM t GROUP BY model, algo, graph",
    )
    order = ", ".join(["geps DESC", *(f"{k} ASC" for k in _KEYS[3:])])
    win = f"w AS (SELECT * FROM t QUALIFY row_number() OVER (PARTITION BY model, algo, graph ORDER BY {order}) = 1)"
    stacked = " UNION ALL ".join(f"SELECT model, '{k}' AS axis, {k} AS alternative FROM w" for k in _KEYS[3:])
    add(
        "measure_winner_share",
        _log(lambda df: _rounded(metrics.winner_share(df))),
        f"WITH {_MED}, {win} SELECT model, axis, alternative, wins, round(wins / sum(wins) OVER (PARTITION BY model, axis), 9) AS share FROM (SELECT model, axis, alternative, count(*) AS wins FROM ({stacked}) GROUP BY model, axis, alternative)",
    )
    long = " UNION ALL ".join(f"SELECT run, geps, '{k}' AS axis, {k} AS alt FROM u" for k in _KEYS[3:])
    add(
        "measure_combination_matrix",
        _log(lambda df: _rounded(metrics.combination_matrix(df))),
        f"""WITH {_MED}, u AS (SELECT *, row_number() OVER () AS run FROM t), l AS MATERIALIZED ({long}),
p AS MATERIALIZED (SELECT a.axis, a.alt, b.axis AS y_axis, b.alt AS y_alt, a.geps FROM l a JOIN l b USING (run) WHERE a.axis <> b.axis),
y AS (SELECT DISTINCT axis AS y_axis, alt AS miss FROM l),
i AS (SELECT axis, alt, y_axis, y_alt, median(geps) AS with_y FROM p GROUP BY ALL),
o AS (SELECT p.axis, p.alt, p.y_axis, y.miss AS y_alt, median(p.geps) AS without_y FROM p JOIN y ON p.y_axis = y.y_axis AND p.y_alt <> y.miss GROUP BY ALL)
SELECT axis, alt, y_axis, y_alt, round(with_y, 9) AS with_y, round(without_y, 9) AS without_y, round(with_y / without_y, 9) AS ratio FROM i LEFT JOIN o USING (axis, alt, y_axis, y_alt)""",
    )
    add(
        "measure_best_average",
        _log(lambda df: _rounded(metrics.best_average(df)).drop("mean_geps")),
        f"WITH {_MED}, a AS (SELECT model, algo, {', '.join(_KEYS[3:])}, avg(geps) AS g FROM t GROUP BY ALL) SELECT model, algo, {', '.join(_KEYS[3:])} FROM a QUALIFY row_number() OVER (PARTITION BY model, algo ORDER BY g DESC, {', '.join(_KEYS[3:])}) = 1",
    )

    def speed(df: DataFrame) -> DataFrame:
        best = metrics.winners(df).select("model", "algo", "graph", "geps")
        base = metrics.throughput(df).where("model = 'gpu' and algo <> 'MIS'").groupBy("algo", "graph").agg(F.median("geps").alias("geps"))
        return _rounded(metrics.speedup(best, base)).select("model", "algo", F.round("speedup", 6).alias("speedup"))

    add(
        "measure_speedup",
        _log(speed),
        f"""WITH {_MED}, {win}, b AS (SELECT algo, graph, median(geps) AS base FROM t WHERE model = 'gpu' AND algo <> 'MIS' GROUP BY ALL),
g AS (SELECT model, algo, exp(avg(ln(geps / base))) AS s FROM w LEFT JOIN b USING (algo, graph) GROUP BY ALL)
SELECT model, algo, round(s, 6) AS speedup FROM g UNION ALL SELECT model, NULL, round(exp(avg(ln(s))), 6) FROM g GROUP BY model""",
    )

    def correlation(spark: SparkSession, sf_dir: str) -> DataFrame:
        from loomgraph.measure.published import PROFILES

        profile = spark.createDataFrame([(g, *map(float, x)) for g, *x in PROFILES], "graph string, vertices double, edges double, size_mb double, d_avg double, d_max double, pct_ge32 double, pct_ge512 double")
        out_ = metrics.property_correlation(standin.runlog_standin(spark, sf_dir), profile, "granularity")
        return out_.select("alternative", "property", F.round("r", 6).alias("r"))

    from loomgraph.measure.published import PROFILES

    values = ", ".join(f"('{g}', {', '.join(map(str, x))})" for g, *x in PROFILES)
    props = " UNION ALL ".join(f"SELECT graph, '{p}' AS property, CAST({p} AS DOUBLE) AS x FROM f" for p in metrics.PROPERTIES)
    add(
        "measure_property_correlation",
        correlation,
        f"WITH {_MED}, f(graph, {', '.join(metrics.PROPERTIES)}) AS (VALUES {values}), s AS ({props}) SELECT granularity AS alternative, property, round(corr(geps, x), 6) AS r FROM t JOIN s USING (graph) GROUP BY ALL",
    )
    add("measure_runlog_standin", _log(lambda df: df.groupBy("model", "algo", "graph").agg(F.count("*").alias("n"), F.sum("seconds").alias("seconds"))), f"SELECT model, algo, graph, count(*) AS n, sum(seconds) AS seconds FROM {log} GROUP BY ALL")

    catalogue = lambda spark: metrics.catalogue_counts(spark.createDataFrame(catalogue_rows(), "model string, algo string, " + ", ".join(f"{a} string" for a in AXES)))
    cells = lambda counts: ", ".join(f"('{m}', '{a}', {n})" for m, own in counts.items() for a, n in zip(ALGORITHMS, own, strict=True))
    add("catalogue_counts", lambda spark, sf_dir: catalogue(spark), f"SELECT model, algo, CAST(sum(n) AS BIGINT) AS programs FROM (VALUES {cells(OUR_COUNTS)}) AS c(model, algo, n) GROUP BY CUBE (model, algo)")

    def against(spark: SparkSession, sf_dir: str) -> DataFrame:
        """Programs enumerated beside those reported."""
        reported = spark.createDataFrame([(m, a, n) for m, own in PUBLISHED_COUNTS.items() for a, n in zip(ALGORITHMS, own, strict=True)], "model string, algo string, reported long")
        return catalogue(spark).where("model is not null and algo is not null").join(reported, ["model", "algo"]).select("model", "algo", "programs", "reported", (F.col("programs") == F.col("reported")).alias("same"))

    add(
        "catalogue_against_reported",
        against,
        f"SELECT o.model, o.algo, CAST(o.n AS BIGINT) AS programs, CAST(r.n AS BIGINT) AS reported, o.n = r.n AS same FROM (VALUES {cells(OUR_COUNTS)}) AS o(model, algo, n) JOIN (VALUES {cells(PUBLISHED_COUNTS)}) AS r(model, algo, n) USING (model, algo)",
    )
    add("invariants__rmat", _violations, "SELECT unnest(['hops', 'labels', 'independent', 'maximal']) AS rule, CAST(0 AS BIGINT) AS n")

    def work(graph: str, name: str) -> Query:
        """(round, frontier_rows, relaxations, improved) of a search in one style."""
        return lambda spark, sf_dir: bfs(BUILDERS[graph](spark, sf_dir), 0, STYLES[name]).stats().select("round", "frontier_rows", "relaxations", "improved")

    def sql_work(graph: str, whole: bool) -> str:
        """The same from the distances: a round sends along the edges of the vertices found
        in the last one, or of all found so far, and ends with one that finds nothing. The
        worklist is what it leaves, or what it started from."""
        reached = "d.dist <= r.round - 1" if whole else "d.dist = r.round - 1"
        return f"""WITH RECURSIVE x AS MATERIALIZED ({_spread(graph, '1')}), g AS (SELECT src AS v, count(*) AS deg FROM {edges_sql(graph)} GROUP BY src), d AS MATERIALIZED (SELECT x.v, dist, deg FROM x JOIN g ON g.v = x.v),
r AS (SELECT CAST(unnest(range(1, (SELECT max(dist) + 2 FROM d))) AS INTEGER) AS round)
SELECT r.round, CAST(count(*) FILTER (d.dist = r.round - {1 if whole else 0}) AS BIGINT) AS frontier_rows, CAST(sum(d.deg) FILTER ({reached}) AS BIGINT) AS relaxations, CAST(count(*) FILTER (d.dist = r.round) AS BIGINT) AS improved FROM r, d GROUP BY r.round"""

    for graph in ("publication", "rmat", "community"):
        add(f"work__bfs__{graph}__edge_data_nodup_push", work(graph, "edge_data_nodup_push"), sql_work(graph, False))
        add(f"work__bfs__{graph}__edge_topology_push", work(graph, "edge_topology_push"), sql_work(graph, True))
    for graph in ("publication", "rmat", "community", "hierarchy"):
        add(f"shape__{graph}", lambda spark, d, g=graph: metrics.shape(BUILDERS[g](spark, d), g), _sql_shape(graph))

    def skew(spark: SparkSession, sf_dir: str) -> DataFrame:
        """(layout, parts, least, most): edges of the fullest and emptiest of eight parts."""
        return metrics.layout_skew(BUILDERS["rmat"](spark, sf_dir), 8)

    add(
        "layout_skew__rmat",
        skew,
        f"""WITH e AS MATERIALIZED (SELECT src FROM {edges_sql('rmat')}), b AS (SELECT min(src) AS low, (max(src) - min(src) + 8) // 8 AS width FROM e), p AS (SELECT 'blocked' AS layout, least((src - low) // width, 7) AS part FROM e, b UNION ALL SELECT 'cyclic', src % 8 FROM e)
SELECT layout, CAST(count(*) AS BIGINT) AS parts, CAST(min(n) AS BIGINT) AS least, CAST(max(n) AS BIGINT) AS most FROM (SELECT layout, part, count(*) AS n FROM p GROUP BY ALL) GROUP BY layout""",
    )

    # surrounding operators
    add(
        "triangles_per_vertex__rmat",
        _on("rmat", triangles_per_vertex),
        f"WITH o AS MATERIALIZED (SELECT src AS a, dst AS b FROM {edges_sql('rmat')} WHERE src < dst), t AS (SELECT x.a, x.b, y.b AS c FROM o x JOIN o y ON y.a = x.b JOIN o z ON z.a = x.a AND z.b = y.b) SELECT v, count(*) AS triangles FROM (SELECT unnest([a, b, c]) AS v FROM t) GROUP BY v",
    )
    add(
        "clustering__nation_trade",
        _on("nation_trade", lambda e: _rounded(clustering(e))),
        f"WITH e AS MATERIALIZED (SELECT src, dst FROM {edges_sql('nation_trade')}), d AS (SELECT src AS v, count(*) AS d FROM e GROUP BY src), t AS (SELECT x.src AS v, count(*) / 2 AS n FROM e x JOIN e y ON x.src = y.src JOIN e z ON z.src = x.dst AND z.dst = y.dst GROUP BY x.src) SELECT d.v, round(CASE WHEN d > 1 THEN 2.0 * coalesce(n, 0) / (d * (d - 1)) ELSE 0.0 END, 9) AS coefficient FROM d LEFT JOIN t USING (v)",
    )
    add(
        "bfs_tree__publication",
        _on("publication", lambda e: bfs_tree(e, bfs(e, 0).frame)),
        f"WITH RECURSIVE e AS MATERIALIZED (SELECT * FROM {edges_sql('publication')}), d AS ({_spread('publication', '1')}) SELECT e.dst AS v, min(e.src) AS parent FROM e JOIN d a ON a.v = e.src JOIN d b ON b.v = e.dst WHERE a.dist + 1 = b.dist GROUP BY e.dst",
    )
    add("ego__rmat__2", _on("rmat", lambda e: relational.ego(e, 0, 2)), f"WITH RECURSIVE d AS ({_spread('rmat', '1')}) SELECT v, dist FROM d WHERE dist <= 2")
    add("component_sizes__hierarchy", _on("hierarchy", lambda e: relational.component_sizes(baselines.cc_pointer_jump(e).frame)), f"WITH RECURSIVE c AS ({_sql_cc('hierarchy')}) SELECT comp, count(*) AS size FROM c GROUP BY comp")
    add("csr__publication", _on("publication", lambda e: files.to_csr(e).select("v", "offset", F.size("nbrs").cast("long").alias("degree"), F.aggregate("nbrs", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"))), f"SELECT src AS v, CAST(sum(count(*)) OVER (ORDER BY src) - count(*) AS BIGINT) AS \"offset\", count(*) AS degree, CAST(sum(dst) AS BIGINT) AS total FROM {edges_sql('publication')} GROUP BY src")
    add("degree_buckets__rmat", _on("rmat", lambda e: relational.degrees(e).groupBy(F.floor(F.log2("degree")).cast("int").alias("bucket")).agg(F.count("*").alias("n"))), f"SELECT CAST(floor(log2(d)) AS INTEGER) AS bucket, count(*) AS n FROM (SELECT src, count(*) AS d FROM {edges_sql('rmat')} GROUP BY src) GROUP BY 1")
    add("hubs__community", _on("community", lambda e: relational.degrees(e).orderBy(F.desc("degree"), "v").limit(10)), f"SELECT src AS v, count(*) AS degree FROM {edges_sql('community')} GROUP BY src ORDER BY degree DESC, v LIMIT 10")
    add(
        "subgraph__community",
        _on("community", lambda e: relational.subgraph(e, relational.degrees(e).where("degree < 60"))),
        f"WITH e AS MATERIALIZED (SELECT * FROM {edges_sql('community')}), k AS (SELECT src FROM e GROUP BY src HAVING count(*) < 60) SELECT src, dst, w FROM e WHERE src IN (SELECT src FROM k) AND dst IN (SELECT src FROM k)",
    )
    add(
        "as_of__events",
        lambda spark, d: relational.as_of(load(spark, d, "events").where("event_type = 'purchase'").select("event_id", "user_id", "ts"), load(spark, d, "events").where("event_type = 'view'").select("user_id", "ts", F.col("event_id").alias("seen")).groupBy("user_id", "ts").agg(F.max("seen").alias("seen")), ["user_id"], "ts", ["seen"]).select("event_id", "asof_seen"),
        "SELECT p.event_id, v.seen AS asof_seen FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS seen FROM events WHERE event_type = 'view' GROUP BY ALL) v ON p.user_id = v.user_id AND p.ts >= v.ts",
    )
    add(
        "within__events",
        lambda spark, d: relational.within(
            load(spark, d, "events").where("event_type = 'click'").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at")),
            load(spark, d, "events").where("event_type = 'purchase'").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at")),
            ["user_id"], "at", 3_600_000_000,
        ).select("event_id", "r_event_id"),
        "SELECT a.event_id, b.event_id AS r_event_id FROM events a JOIN events b ON a.user_id = b.user_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 3600000000 WHERE a.event_type = 'click' AND b.event_type = 'purchase'",
    )
    add("dense_ids__hosts", lambda spark, d: relational.dense_ids(load(spark, d, "documents"), "source"), "SELECT name, row_number() OVER (ORDER BY name) - 1 AS id FROM (SELECT DISTINCT source AS name FROM documents WHERE source IS NOT NULL)")
    add(
        "top_per_group__orders",
        lambda spark, d: relational.top_per_group(load(spark, d, "orders").select("o_custkey", "o_orderkey", "o_totalprice"), ["o_custkey"], [F.desc("o_totalprice"), F.asc("o_orderkey")], 2).select("o_custkey", "o_orderkey", "rank"),
        "SELECT o_custkey, o_orderkey, CAST(row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS INTEGER) AS rank FROM orders QUALIFY rank <= 2",
    )
    add(
        "json_attributes__events",
        lambda spark, d: load(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")),
        "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events",
    )

    def days(spark: SparkSession, sf_dir: str) -> DataFrame:
        """Closed day windows of a stream over the events, read back from its sink."""
        import uuid

        from loomgraph.sources.session import scratch_root
        from loomgraph.streaming.edges import event_stream, interactions

        root = f"{scratch_root(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"
        rows_ = interactions(event_stream(spark, sf_dir), late="0 seconds").select(F.col("start").cast("timestamp_ntz").alias("day"), "user_id", "n")
        q = rows_.writeStream.format("parquet").option("path", f"{root}/out").option("checkpointLocation", f"{root}/state").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema("day timestamp_ntz, user_id long, n long").parquet(f"{root}/out")

    add(
        "stream_days__events",
        days,
        "SELECT day, user_id, n FROM (SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS day, user_id, count(*) AS n FROM events GROUP BY ALL) WHERE day + INTERVAL 1 DAY <= (SELECT max(ts) FROM events)",
    )
    return out, sql


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hops from vertex 0 of the publication graph."""
    return bfs(BUILDERS["publication"](spark, sf_dir), 0, STYLES["edge_topology_push"]).frame


def queries() -> dict[str, Query]:
    return {**_graph_queries()[0], **_other_queries()[0]}


def oracle_sql() -> dict[str, str]:
    return {**_graph_queries()[1], **_other_queries()[1]}


__all__ = ["STYLES", "flagship", "oracle_sql", "queries"]
