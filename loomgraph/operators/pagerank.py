"""Rank of a random surfer, by push or pull, whole numbers or doubles.

``fixed`` ranks are shares of a whole number and every step is whole arithmetic, so
any order of addition gives the same bits; ``double`` ranks are for use.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from loomgraph.operators.monotone import IllegalStyle
from loomgraph.operators.reduce import scalar_sum
from loomgraph.plans import packed
from loomgraph.plans.rounds import LANES, Commits, Graph, Result, RoundStat, lanes, scheduled
from loomgraph.plans.styles import StyleSpec, default_spec, legal
from loomgraph.sources.session import sweep

#: Total of all fixed ranks; 85 times it must stay below 2**63.
SCALE = 10**12


def pagerank(edges: DataFrame, damping: float = 0.85, rounds: int | None = None, tol: float | None = None, numeric: str = "double", style: StyleSpec | None = None, scale: int = SCALE, most_rounds: int = 500) -> Result:
    """(v, rank) after so many rounds, or when the change of all ranks falls below ``tol``.

    The sum of changes uses the style's way of summing. An edge is walked from src to dst.
    A vertex without edges of its own (a sink of a table that lacks some other directions)
    gives its rank to all vertices alike, in both kinds of numbers. Loops and edges with a
    null end are left out; each of several parallel edges is a way of its own (see
    ``pagerank_dedup``)."""
    spec = style or default_spec("pr")
    if why := legal("pr", spec):
        raise IllegalStyle("; ".join(why))
    if rounds is None and tol is None:
        rounds = 10
    store, edges = packed.large(edges, False)
    graph, commit = packed.Parts(store, spec) if store else Graph(edges, spec), Commits(spec)
    try:
        if not store and graph.rows > packed.LARGE_EDGES:
            graph.release()
            graph = packed.Parts(packed.Store(edges, False), spec)
        with scheduled(edges.sparkSession, spec, graph.tasks):
            state, stats = _rounds(graph, damping, rounds, tol, numeric == "fixed", spec, scale, most_rounds, commit)
            return Result(commit.finish(state.select("v", "rank")), stats)
    finally:
        commit.release()
        graph.release()


def _rounds(graph: Graph | packed.Parts, damping, rounds, tol, fixed: bool, spec: StyleSpec, scale: int, most: int, commit: Commits) -> tuple[DataFrame, list[RoundStat]]:
    degree = graph.degrees()
    if not graph.symmetric:
        degree = graph.vertices().join(degree, "v", "left").select("v", F.coalesce("deg", F.lit(0)).cast("long").alias("deg"))
    base = graph.dealt(degree).select(*graph.keys, "deg")
    base, c = commit(base, {"n": F.count("*")})
    n, percent = c["n"], round(damping * 100)
    first = F.lit(scale // max(n, 1)).cast("long") if fixed else F.lit(1.0 / max(n, 1))
    state = base.select(*graph.keys, "deg", first.alias("rank"), (first * 0).alias("moved"))
    at_sinks = {"sink": F.sum(F.when(F.col("deg") == 0, F.col("rank")))}
    sink = 0 if graph.symmetric else state.agg(*(c.alias(k) for k, c in at_sinks.items())).first()["sink"] or 0
    stats: list[RoundStat] = []
    style = spec.gpu_reduction or spec.cpu_reduction or "clause"
    blocks = spec.blocks if spec.determinism == "nondet" else 1
    for turn in range(1, (rounds or most) + 1):
        start = state
        for block in range(blocks):
            share = F.expr("rank div deg") if fixed else F.col("rank") / F.col("deg")
            got = _received(graph, state.where("deg > 0").select(*graph.keys, share.alias("share")), n, spec)
            new = _new_rank("got", sink, n, damping, percent, fixed, scale)
            if blocks > 1:
                new = F.when(F.pmod(F.xxhash64("v"), F.lit(blocks)) == block, new).otherwise(F.col("rank"))
            after = graph.beside(state.select(*graph.keys, "deg", "rank"), got, n).select(*graph.keys, "deg", new.alias("rank"), F.abs(new - F.col("rank")).alias("moved"))
            if graph.symmetric:
                state = commit(after)
            else:
                state, c = commit(after, at_sinks)
                sink = c["sink"] or 0
        stats.append(RoundStat(turn, n, graph.rows * blocks, n))
        if isinstance(graph, packed.Parts):
            sweep(graph.spark)
        if tol is not None:
            moved = state if blocks == 1 else graph.beside(state.select(*graph.keys, "rank"), start.select("v", F.col("rank").alias("was")), n).select(F.abs(F.col("rank") - F.col("was")).alias("moved"))
            change = scalar_sum(moved, "moved", style)
            if (change / scale if fixed else change) < tol:
                break
    return state, stats


def _new_rank(got: str, sink, n: int, damping: float, percent: int, fixed: bool, scale: int) -> Column:
    if fixed:
        return F.expr(f"{scale * (100 - percent) // 100 // max(n, 1)}L + ({percent}L * (coalesce({got}, 0L) + {int(sink) // max(n, 1)}L)) div 100L")
    return F.lit((1 - damping) / max(n, 1)) + damping * (F.coalesce(got, F.lit(0.0)) + F.lit(sink / max(n, 1)))


def _received(graph: Graph | packed.Parts, given: DataFrame, n: int, spec: StyleSpec) -> DataFrame:
    """(v, got): the sum of shares that come to each vertex."""
    if isinstance(graph, packed.Parts):
        return packed.sums(graph, given.select("v", F.col("share").alias("x")), dict(given.dtypes)["share"].replace("bigint", "long"))
    sent = graph.carry(given, n).select(F.col("dst").alias("v"), "share", F.col("src").alias("via"))
    if LANES[spec.granularity] > 1:
        sent = sent.groupBy("v", lanes("via", spec).alias("lane")).agg(F.sum("share").alias("share"))
    return sent.groupBy("v").agg(F.sum("share").alias("got"))
