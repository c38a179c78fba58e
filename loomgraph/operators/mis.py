"""Maximal independent set with fixed priorities.

A vertex joins when it precedes all undecided neighbours by (priority, id); neighbours
of members leave. With fixed priorities the set is the same under every style.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from loomgraph.operators.monotone import IllegalStyle, NotConverged
from loomgraph.plans.rounds import LANES, Commits, Graph, Result, RoundStat, lanes, scheduled
from loomgraph.plans.styles import StyleSpec, default_spec, legal
from loomgraph.sources.graphs import checked

UNDECIDED, MEMBER, OUT = 0, 1, 2


def priority(v: Column) -> Column:
    """Fixed value: the order of vertices, ties by id."""
    return F.pmod(F.pmod(v, F.lit(1000003)) * 7919 + 13, F.lit(1000003))


def _key(v: str) -> Column:
    return F.struct(priority(F.col(v)).alias("p"), F.col(v).alias("id"))


def maximal_independent_set(edges: DataFrame, style: StyleSpec | None = None, vertices: DataFrame | None = None, most_rounds: int = 10_000) -> Result:
    """(v, in_set) for all vertices; those without edges are members.

    Loops and edges with a null end are left out; a vertex that has no other is there only
    by ``vertices``. An edge counts in both directions, whichever is given; parallel edges
    count as one."""
    spec = style or default_spec("mis")
    if why := legal("mis", spec):
        raise IllegalStyle("; ".join(why))
    graph, commit = Graph(edges, spec, undirected=True), Commits(spec)
    try:
        with scheduled(edges.sparkSession, spec, graph.parts):
            state, stats = _rounds(graph, spec, vertices, most_rounds, commit)
            return Result(commit.finish(state.select("v", (F.col("status") == MEMBER).alias("in_set"))), stats)
    finally:
        commit.release()
        graph.release()


def _rounds(graph: Graph, spec: StyleSpec, vertices, most_rounds, commit: Commits) -> tuple[DataFrame, list[RoundStat]]:
    start = graph.dealt(graph.vertices(vertices)).select(*graph.keys, F.lit(UNDECIDED).alias("status"), F.lit(0).cast("long").alias("n"))
    state, c = commit(start, {"all": F.count("*")})
    n = left = c["all"]
    stats: list[RoundStat] = []
    sweep = spec.blocks if spec.determinism == "nondet" else 1
    for turn in range(1, most_rounds + 1):
        if not left:
            return state, stats
        looked = 0
        for block in range(sweep):
            # the second half reads the first, so that one job makes and counts both
            after = commit(_joined(graph, state, n, left, spec, block, sweep))
            state, c = commit(_left(graph, after, n, spec), {"u": F.count_if(F.col("status") == UNDECIDED), "n": F.sum("n")})
            looked += c["n"] or 0
        stats.append(RoundStat(turn, left, looked, left - c["u"]))
        left = c["u"]
    raise NotConverged("mis")


def _joined(graph: Graph, state: DataFrame, n: int, left: int, spec: StyleSpec, block: int, sweep: int) -> DataFrame:
    """The state after undecided vertices that precede all undecided neighbours joined.

    The undecided send their keys, or the keys of all are read and the decided skipped."""
    open_ = F.col("status") == UNDECIDED
    sends = state.where(open_) if spec.drive == "data" else state
    values = sends.select(*graph.keys, F.when(open_, _key("v")).alias("rival"))
    near = graph.carry(values, left if spec.drive == "data" else n).select(F.col("dst").alias("v"), F.col("src").alias("via"), "rival")
    if LANES[spec.granularity] > 1:
        near = near.groupBy("v", lanes("via", spec).alias("lane")).agg(F.min("rival").alias("rival"), F.count("*").alias("near"))
        least = near.groupBy("v").agg(F.min("rival").alias("rival"), F.sum("near").alias("near"))
    else:
        least = near.groupBy("v").agg(F.min("rival").alias("rival"), F.count("*").alias("near"))
    mine = open_ if sweep == 1 else open_ & (F.pmod(F.xxhash64("v"), F.lit(sweep)) == block)
    wins = mine & (F.col("rival").isNull() | (_key("v") < F.col("rival")))
    return graph.beside(state.select(*graph.keys, "status"), least, n).select(*graph.keys, F.when(wins, F.lit(MEMBER)).otherwise(F.col("status")).alias("status"), F.coalesce(F.when(open_, F.col("near")), F.lit(0)).cast("long").alias("n"))


def _left(graph: Graph, state: DataFrame, n: int, spec: StyleSpec) -> DataFrame:
    """The state after neighbours of members left: members push them out, or the
    undecided pull for one."""
    members = state.where(F.col("status") == MEMBER).select(*graph.keys)
    only = state.where(F.col("status") == UNDECIDED).select("v") if spec.flow == "pull" else None
    hit = graph.carry(members, n, only=only).select(F.col("dst").alias("v")).groupBy("v").agg(F.lit(True).alias("hit"))
    return graph.beside(state, hit, n).select(*graph.keys, F.when(F.col("hit") & (F.col("status") == UNDECIDED), F.lit(OUT)).otherwise(F.col("status")).alias("status"), "n")


def colouring(edges: DataFrame, most: int = 10_000) -> DataFrame:
    """(v, colour): a set of members takes a colour and leaves, again and again."""
    from loomgraph.sources.session import durable

    left, out = durable(checked(edges)), None
    alone = left.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    for colour in range(most):
        r = maximal_independent_set(left, vertices=alone).frame
        members = r.where("in_set").select("v", F.lit(colour).alias("colour"))
        out = members if out is None else out.unionByName(members)
        alone = durable(r.where("not in_set").select("v"))
        if alone.isEmpty():
            return out
        left = durable(left.join(alone.select(F.col("v").alias("src")), "src", "left_semi").join(alone.select(F.col("v").alias("dst")), "dst", "left_semi"))
    raise NotConverged("colouring")
