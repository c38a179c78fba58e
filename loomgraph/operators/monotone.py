"""Breadth-first search, shortest paths and components as one monotone kernel.

A state (v, val) only ever falls. A round sends candidates along edges, combines them
for each receiver, and keeps what improves. All style sets are choices of the plan of
a round; the fixpoint doesn't depend on them.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from loomgraph.operators import large
from loomgraph.plans import packed
from loomgraph.plans.rounds import LANES, Commits, Graph, Result, RoundStat, lanes, scheduled, small
from loomgraph.plans.styles import StyleSpec, default_spec, legal
from loomgraph.sources.session import ship, sweep


@dataclass(frozen=True)
class Kernel:
    """What a receiver may take from a neighbour's value."""

    name: str
    every_vertex_starts: bool
    step: str  # "hop", "weight" or "same"

    def message(self, val: Column, w: Column) -> Column:
        return val + 1 if self.step == "hop" else val + w if self.step == "weight" else val


BFS = Kernel("bfs", False, "hop")
SSSP = Kernel("sssp", False, "weight")
CC = Kernel("cc", True, "same")


class IllegalStyle(ValueError):
    """A combination of styles that the algorithm doesn't have."""


class NotConverged(RuntimeError):
    """The round limit was reached before the fixpoint."""


def run(edges: DataFrame, kernel: Kernel, source: int | None = None, style: StyleSpec | None = None, most_rounds: int | None = None, vertices: DataFrame | None = None) -> Result:
    """Values of all vertices at the fixpoint: (v, val), val null if unreached.

    ``vertices`` (v) adds vertices without edges. A source that isn't there reaches
    nothing. Loops and edges with a null end are left out; a vertex that has no other is
    there only by ``vertices``. Of parallel edges the best one counts. An edge is walked
    from src to dst; components add the other direction where it lacks. An edge without
    weight can't be walked by shortest paths."""
    spec = style or default_spec(kernel.name)
    against = legal(kernel.name, spec)
    if against:
        raise IllegalStyle("; ".join(against))
    spark = ship(edges.sparkSession)
    both, weights, closes = kernel.every_vertex_starts, kernel.step == "weight", spec.determinism == "nondet" and spec.local_rounds > 0
    if weights:
        edges = edges.where("w is not null")
    store, packs = None, large.suits(spec) or closes
    if packs:
        store, edges = packed.large(edges, weights)
    if store is None:
        graph = Graph(edges, spec, undirected=both, weights=weights)
        if packs and graph.rows > packed.LARGE_EDGES:
            graph.release()
            store = packed.Store(edges, weights)
    if store is not None:
        graph = packed.Parts(store.both_ways() if both else store, spec.but(flow="push") if closes else spec, CLOSED_EDGES if closes else None)
    commit = Commits(spec)
    try:
        with scheduled(spark, spec, graph.tasks):
            if store is not None and not closes:
                state, stats, quiet = large.rounds(graph, kernel.step, both, source, spec, most_rounds, vertices, commit)
                if not quiet:
                    raise NotConverged(f"{kernel.name}: {most_rounds} rounds")
            else:
                state, stats = _rounds(graph, kernel, source, spec, most_rounds, vertices, commit)
            return Result(commit.finish(state.select("v", F.col("val").cast("long").alias("val"))), stats)
    finally:
        commit.release()
        graph.release()


def _counted() -> dict[str, Column]:
    return {"n": F.count("*"), "i": F.count_if("improved"), "m": F.sum("msgs"), "l": F.sum("lost"), "q": F.sum(F.when(F.col("improved"), F.greatest("queued", F.lit(1))))}


def _rounds(graph: Graph | packed.Parts, kernel: Kernel, source, spec: StyleSpec, most_rounds, vertices, commit: Commits) -> tuple[DataFrame, list[RoundStat]]:
    zero = F.lit(0).cast("long")
    # not a plain copy of v, by which the state would count as dealt by val
    first = F.greatest("v", F.lit(-(2**63))) if kernel.every_vertex_starts else F.when(F.col("v") == F.lit(source), F.lit(0)).cast("long")
    start = graph.dealt(graph.vertices(vertices)).select(*graph.keys, first.alias("val"), first.isNotNull().alias("improved"), zero.alias("msgs"), zero.alias("lost"), F.lit(1).cast("long").alias("queued"))
    if spec.bits == 32:
        start = start.withColumn("val", F.col("val").cast("int"))
    state, c = commit(start, _counted())
    n, size, stats = c["n"], c["i"], []
    limit = most_rounds or n + 1
    frontier = state.where("improved").select(*graph.keys, "val")
    if spec.determinism == "nondet" and spec.local_rounds:
        return _closures(graph, kernel, state, spec, commit, limit, stats)
    for turn in range(1, limit + 1):
        if not size:
            return state, stats
        state, frontier, stat = _round(graph, kernel, state, frontier, n, size, spec, commit, turn)
        stats.append(stat)
        size = stat.improved if spec.drive == "topology" else stat.frontier_rows
    if size:
        raise NotConverged(f"{kernel.name}: {limit} rounds")
    return state, stats


def _messages(graph: Graph, kernel: Kernel, state: DataFrame, frontier: DataFrame | None, n: int, size: int, spec: StyleSpec) -> DataFrame:
    """(v, cand, via): candidates of a round, v the receiver."""
    whole = state.where("val is not null").select(*graph.keys, "val")
    if spec.drive == "topology":
        sent = graph.carry(whole, n)
    elif spec.flow == "push":
        sent = graph.carry(frontier, size)
    else:
        # pull: all that a neighbour of the frontier could take, its own edges being together
        near = graph.carry(frontier.select(*graph.keys).distinct(), size).select(F.col("dst").alias("v"))
        sent = graph.carry(whole, n, only=near)
    cand = kernel.message(F.col("val"), F.col("w"))
    return sent.select(F.col("dst").alias("v"), (cand.cast("int") if spec.bits == 32 else cand).alias("cand"), F.col("src").alias("via"))


def _combined(msgs: DataFrame, graph: Graph, state: DataFrame, n: int, spec: StyleSpec, turn: int) -> DataFrame:
    """(v, best, msgs, lost, queued): what each receiver takes, and counts."""
    zero = F.lit(0).cast("long")
    if spec.update == "rmw" and spec.worklist != "dup":
        many = LANES[spec.granularity] > 1
        if many:
            msgs = msgs.groupBy("v", lanes("via", spec).alias("lane")).agg(F.min("cand").alias("cand"), F.count("*").alias("n"))
        sent = F.sum("n") if many else F.count("*")
        return msgs.groupBy("v").agg(F.min("cand").alias("best"), sent.alias("msgs")).select("v", "best", "msgs", zero.alias("lost"), F.lit(1).cast("long").alias("queued"))
    order = F.xxhash64("via", F.lit(turn))
    seen = msgs.join(small(state.select("v", F.col("val").alias("was")), n), "v")
    better = F.col("was").isNull() | (F.col("cand") < F.col("was"))
    if spec.worklist == "dup":
        # a candidate is queued if it beats all that came before it
        earlier = F.min(F.when(better, F.col("cand"))).over(Window.partitionBy("v").orderBy(order, "via").rowsBetween(Window.unboundedPreceding, -1))
        seen = seen.withColumn("queues", better & (earlier.isNull() | (F.col("cand") < earlier)))
        queued = F.count_if("queues")
    else:
        queued = F.lit(1).cast("long")
    taken = F.min("cand") if spec.update == "rmw" else F.min_by("cand", F.when(better, order))
    wins = F.count_if(better)
    lost = zero if spec.update == "rmw" else F.greatest(wins - 1, F.lit(0)).cast("long")
    return seen.groupBy("v").agg(taken.alias("best"), F.count("*").alias("msgs"), lost.alias("lost"), queued.alias("queued"))


def _applied(graph: Graph, state: DataFrame, best: DataFrame, n: int) -> DataFrame:
    better = F.col("best").isNotNull() & (F.col("val").isNull() | (F.col("best") < F.col("val")))
    flags = [c for c in ("live", "next") if c in state.columns]
    return graph.beside(state.select(*graph.keys, "val", *flags), best, n).select(
        *graph.keys,
        F.when(better, F.col("best")).otherwise(F.col("val")).alias("val"),
        F.coalesce(better, F.lit(False)).alias("improved"),
        *((F.col(c) | F.coalesce(better, F.lit(False))).alias(c) for c in flags),
        F.coalesce("msgs", F.lit(0)).cast("long").alias("msgs"),
        F.coalesce("lost", F.lit(0)).cast("long").alias("lost"),
        F.coalesce("queued", F.lit(1)).cast("long").alias("queued"),
    )


def _round(graph: Graph, kernel: Kernel, state: DataFrame, frontier, n: int, size: int, spec: StyleSpec, commit: Commits, turn: int):
    if spec.determinism == "nondet":
        return _sweep(graph, kernel, state, n, size, spec, commit, turn)
    msgs = again = _messages(graph, kernel, state, frontier, n, size, spec)
    retry = spec.update == "rw" and spec.drive == "data"
    if retry:
        msgs = again = msgs.persist(StorageLevel.MEMORY_AND_DISK)  # read twice: for the state, and for what was lost
    state, c = commit(_applied(graph, state, _combined(msgs, graph, state, n, spec, turn), n), _counted())
    improved, relaxations, lost, queued = c["i"], c["m"] or 0, c["l"] or 0, c["q"] or 0
    if spec.drive == "topology":
        return state, None, RoundStat(turn, size, relaxations, improved, lost)
    changed = state.where("improved").select(*graph.keys, "val", "queued")
    waiting, rows = changed.select(*graph.keys, "val"), improved
    if spec.worklist == "dup" and not (spec.most_repeats is not None and queued > spec.most_repeats * max(improved, 1)):
        waiting, rows = changed.select(*graph.keys, "val", F.explode(F.sequence(F.lit(1), F.greatest("queued", F.lit(1)))).alias("_")).select(*graph.keys, "val"), queued
    if retry:
        # a sender whose candidate was lost stays queued as long as it would still improve
        now = state.select(*graph.keys, "val")
        left = again.join(small(now.select("v", "val"), n), "v").where("val is null or cand < val").select(F.col("via").alias("v")).distinct()
        back = graph.beside(now, left, n, "left_semi")
        waiting, c = commit(waiting.unionByName(back) if spec.worklist == "dup" else waiting.unionByName(back).distinct(), {"n": F.count("*")})
        rows = c["n"]
        again.unpersist(blocking=False)
    return state, waiting, RoundStat(turn, rows, relaxations, improved, lost)


def _sweep(graph: Graph, kernel: Kernel, state: DataFrame, n: int, size: int, spec: StyleSpec, commit: Commits, turn: int):
    """Receivers of one block at a time; later blocks read what earlier ones wrote, and
    those that just changed (``live``) send at once. Who changed in this sweep is ``next``."""
    was = "next" if "next" in state.columns else "improved"
    state = state.withColumns({"live": F.col(was), "next": F.lit(False)})
    improved = relaxations = lost = 0
    live = size
    for block in range(spec.blocks):
        msgs = _messages(graph, kernel, state, state.where("live").select(*graph.keys, "val"), n, live, spec)
        msgs = msgs.where(F.pmod(F.xxhash64("v"), F.lit(spec.blocks)) == block)
        state, c = commit(_applied(graph, state, _combined(msgs, graph, state, n, spec, turn * spec.blocks + block), n), {**_counted(), "w": F.count_if("next")})
        improved, relaxations, lost, live = improved + c["i"], relaxations + (c["m"] or 0), lost + (c["l"] or 0), live + c["i"]
    if spec.update == "rw" and spec.drive == "data":
        sent = _messages(graph, kernel, state, state.where("live").select(*graph.keys, "val"), n, live, spec)
        left = sent.join(small(state.select("v", "val"), n), "v").where("val is null or cand < val").groupBy(F.col("via").alias("v")).agg(F.lit(True).alias("still"))
        state, c = commit(graph.beside(state, left, n).withColumn("next", F.col("next") | F.coalesce("still", F.lit(False))).drop("still"), {"w": F.count_if("next")})
    return state, None, RoundStat(turn, c["w"], relaxations, improved, lost)


# ---- in-place rounds by local closure

#: Edges of a part that one worker closes, at most on average.
PART_EDGES = 4_000_000
#: The same where edges are packed.
CLOSED_EDGES = 2_000_000
_NEVER = np.iinfo(np.int64).max


def _roots(n: int, src: np.ndarray, dst: np.ndarray) -> np.ndarray:
    """The smallest vertex of each component of 0 .. n - 1, by hooking and jumping, in some
    log n steps however long the ways are. Edges lie by src and go both ways."""
    root = np.arange(n)
    if not len(src):
        return root
    starts = np.flatnonzero(np.concatenate([[True], src[1:] != src[:-1]]))
    owner = src[starts]
    while True:
        above = root[root]
        low = np.minimum.reduceat(above[dst], starts)
        after = above.copy()
        np.minimum.at(after, root[owner], low)
        after[owner] = np.minimum(after[owner], low)
        if (after == root).all():
            return root
        root = after


def closed(ids: np.ndarray, val: np.ndarray, fresh: np.ndarray, src: np.ndarray, dst: np.ndarray, add: np.ndarray, most: int, alike: bool = False) -> tuple[np.ndarray, np.ndarray, int, np.ndarray, np.ndarray]:
    """Values of a part after relaxing its inner edges from the fresh vertices until
    nothing changes, or ``most`` times: (values, those that still have to send, edges
    relaxed, and (dst, cand) of messages over the border, each receiver once).

    ``ids`` are sorted and hold every sender; edges of other senders don't matter. Where
    values pass unchanged and edges go both ways (``alike``), a component of inner edges
    takes its least value at once: hop by hop every vertex would fall again and again."""
    order = np.argsort(src, kind="stable")
    src, dst, add = src[order], dst[order], add[order]
    begin, end = np.searchsorted(src, ids, "left"), np.searchsorted(src, ids, "right")
    to = np.minimum(np.searchsorted(ids, dst), max(len(ids) - 1, 0))
    inside = ids[to] == dst if len(ids) else np.zeros(len(dst), bool)
    val, sent = val.copy(), np.zeros(len(ids), bool)
    live, relaxed = np.flatnonzero(fresh & (val < _NEVER)), 0
    if alike and most > 1 and len(live):
        own = np.minimum(np.searchsorted(ids, src), len(ids) - 1)
        here = inside & (ids[own] == src)
        root, least = _roots(len(ids), own[here], to[here]), np.full(len(ids), _NEVER)
        np.minimum.at(least, root, val)
        sent[live] = True
        sent |= least[root] < val
        val, live, relaxed = least[root], live[:0], int(here.sum())
    for _ in range(most):
        if not len(live):
            break
        sent[live] = True
        count = end[live] - begin[live]
        edge = np.repeat(begin[live] - np.concatenate([[0], np.cumsum(count)[:-1]]), count) + np.arange(count.sum())
        cand, keep = np.repeat(val[live], count) + add[edge], inside[edge]
        relaxed += int(keep.sum())
        at, cand = to[edge[keep]], cand[keep]
        before = val[at]
        np.minimum.at(val, at, cand)
        fell = np.zeros(len(ids), bool)
        fell[at[val[at] < before]] = True
        live = np.flatnonzero(fell)
    border = sent[np.minimum(np.searchsorted(ids, src), max(len(ids) - 1, 0))] & ~inside if len(ids) else inside
    far, cand = dst[border], val[np.searchsorted(ids, src[border])] + add[border]
    first = np.lexsort((cand, far))
    far, cand = far[first], cand[first]
    once = np.concatenate([[True], far[1:] != far[:-1]]) if len(far) else np.zeros(0, bool)
    open_ = np.zeros(len(ids), bool)
    open_[live] = True
    return val, open_, relaxed, far[once], cand[once]


def _closures(graph: Graph | packed.Parts, kernel: Kernel, state: DataFrame, spec: StyleSpec, commit: Commits, limit: int, stats: list) -> tuple[DataFrame, list[RoundStat]]:
    """Each part relaxes its own edges until it is quiet; then one exchange of messages
    over the borders. A worker holds one part of the graph; parts grow in number with the
    edges. Edges are dealt by part once."""
    weight, hop, alike, local = kernel.step == "weight", kernel.step == "hop", kernel.step == "same", spec.local_rounds
    step, dealt = kernel.step, isinstance(graph, packed.Parts)
    if not dealt:
        parts = max(spec.closure_parts or 0, -(-graph.rows // PART_EDGES), 1)
        if spec.layout == "blocked":
            width = max(1, -(-(graph.high - graph.low + 1) // parts))
            part = lambda c: F.expr(f"CAST(least(({c} - {graph.low}L) div {width}L, {parts - 1}L) AS INT)")
        else:
            part = lambda c: F.pmod(F.col(c) if spec.layout == "cyclic" else F.xxhash64(c), F.lit(parts)).cast("int")
        own = graph.raw.select(part("src").alias("part"), "src", "dst", "w").repartition(parts, "part").sortWithinPartitions("part")
        own = graph.settled(own)

    def relax(left: pa.Table, right: pa.Table) -> pa.Table:
        ids, val = right.column("v").to_numpy(), right.column("val").fill_null(_NEVER).to_numpy()
        order = np.argsort(ids)
        ids, was = ids[order], val[order]
        fresh = right.column("fresh").to_numpy(zero_copy_only=False)[order]
        if dealt:
            # of one relaxation only the fresh senders' edges matter
            src, dst, add = large.part_arrays(left, ids[fresh & (was < _NEVER)] if local == 1 else None, step)
        else:
            src, dst = left.column("src").to_numpy(), left.column("dst").to_numpy()
            add = left.column("w").to_numpy() if weight else np.full(len(src), 1 if hop else 0)
        val, open_, relaxed, far, cand = closed(ids, was, fresh, src, dst, add, local, alike)
        n, m = len(ids), len(far)
        whole = np.concatenate([val, cand])
        return pa.table(
            {
                "v": pa.array(np.concatenate([ids, far]), pa.int64()),
                "val": pa.array(whole, pa.int64(), mask=whole == _NEVER),
                "own": pa.array(np.concatenate([np.ones(n, bool), np.zeros(m, bool)])),
                "changed": pa.array(np.concatenate([val != was, np.zeros(m, bool)])),
                "fresh": pa.array(np.concatenate([open_, np.zeros(m, bool)])),
                "n": pa.array(np.concatenate([[relaxed], np.zeros(max(n + m - 1, 0))])[: n + m].astype(np.int64), pa.int64()),
            }
        )

    schema = "v long, val long, own boolean, changed boolean, fresh boolean, n long"
    held = state.select("v", "val", F.col("improved").alias("fresh"))
    for turn in range(1, limit + 1):
        if dealt:
            out = commit(graph.meet(graph.at_home(held.select("v", "val", "fresh")), relax, schema))
        else:
            values = held.select(part("v").alias("part"), "v", "val", "fresh").repartition(parts, "part")
            out = commit(own.groupBy("part").cogroup(values.groupBy("part")).applyInArrow(relax, schema))
        sent = out.where("not own").groupBy("v").agg(F.min("val").alias("best"))
        better = F.col("best").isNotNull() & (F.col("val").isNull() | (F.col("best") < F.col("val")))
        inner = out.where("own").join(sent, "v", "left")
        held, c = commit(
            inner.select("v", F.when(better, F.col("best")).otherwise(F.col("val")).alias("val"), (F.coalesce(better, F.lit(False)) | F.col("fresh")).alias("fresh"), "changed", F.coalesce(better, F.lit(False)).alias("improved")),
            {"i": F.count_if("improved"), "c": F.count_if("changed"), "f": F.count_if("fresh")},
        )
        m = out.agg(F.sum("n")).first()[0] or 0
        stats.append(RoundStat(turn, c["f"], m, c["c"] + c["i"]))
        if dealt:
            sweep(graph.spark)
        if not c["f"]:
            return held, stats
    raise NotConverged(f"{kernel.name}: {limit} rounds")


def round_plan(edges: DataFrame, kernel: Kernel, source: int | None, spec: StyleSpec) -> DataFrame:
    """The state after one round from the start, not yet run: its plan is that of any round."""
    graph, commit = Graph(edges, spec, undirected=kernel.every_vertex_starts, weights=kernel.step == "weight"), Commits(spec.but(visibility="strict"))
    with scheduled(edges.sparkSession, spec, graph.parts):
        zero = F.lit(0).cast("long")
        first = F.greatest("v", F.lit(-(2**63))) if kernel.every_vertex_starts else F.when(F.col("v") == F.lit(source), F.lit(0)).cast("long")
        start = graph.dealt(graph.vertices()).select(*graph.keys, first.alias("val"), first.isNotNull().alias("improved"), zero.alias("msgs"), zero.alias("lost"), F.lit(1).cast("long").alias("queued"))
        state, c = commit(start, _counted())
        msgs = _messages(graph, kernel, state, state.where("improved").select(*graph.keys, "val"), c["n"], c["i"], spec)
        return _applied(graph, state, _combined(msgs, graph, state, c["n"], spec, 1), c["n"])


# ---- the three algorithms


def bfs(edges: DataFrame, source: int, style: StyleSpec | None = None, keep_unreached: bool = False, **more) -> Result:
    """(v, dist): hops from the source."""
    return _distances(run(edges, BFS, source, style, **more), keep_unreached)


def sssp(edges: DataFrame, source: int, style: StyleSpec | None = None, keep_unreached: bool = False, **more) -> Result:
    """(v, dist): least sum of weights from the source."""
    return _distances(run(edges, SSSP, source, style, **more), keep_unreached)


def connected_components(edges: DataFrame, style: StyleSpec | None = None, **more) -> Result:
    """(v, comp): the smallest vertex that a path leads to."""
    r = run(edges, CC, None, style, **more)
    return Result(r.frame.select("v", F.col("val").alias("comp")), r.rounds)


def _distances(r: Result, keep: bool) -> Result:
    out = r.frame.select("v", F.col("val").alias("dist"))
    return Result(out if keep else out.where("dist is not null"), r.rounds)


def bfs_tree(edges: DataFrame, dist: DataFrame) -> DataFrame:
    """(v, parent): of the neighbours one hop nearer to the source, the smallest."""
    near = dist.select(F.col("v").alias("src"), F.col("dist").alias("d"))
    at = dist.select(F.col("v").alias("dst"), "dist")
    return edges.join(near, "src").join(at, "dst").where("d + 1 = dist").groupBy(F.col("dst").alias("v")).agg(F.min("src").alias("parent"))


__all__ = ["BFS", "CC", "SSSP", "IllegalStyle", "Kernel", "NotConverged", "bfs", "bfs_tree", "closed", "connected_components", "run", "sssp"]
