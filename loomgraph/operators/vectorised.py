"""Programs whose rounds run partition by partition over Arrow batches.

The second model of execution: the graph is cut into parts, a worker holds one part's
edges and states as arrays and does a whole round on them, and only messages over the
borders, combined within the part, go through Spark. Same answers as the plans of
``monotone``, ``mis``, ``pagerank`` and ``triangles``; raw edges are treated alike.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from loomgraph.operators import coloured, monotone
from loomgraph.operators.mis import MEMBER, OUT, UNDECIDED, priority
from loomgraph.operators.monotone import NotConverged
from loomgraph.operators.reduce import scalar_sum
from loomgraph.plans.rounds import Commits, Graph, Result, RoundStat, scheduled
from loomgraph.plans.styles import StyleSpec, default_spec
from loomgraph.sources.graphs import ends
from loomgraph.sources.session import durable, ship, sweep

#: Edges of a part, at most on average.
PART_EDGES = 1_000_000


def _parts(rows: int, spec: StyleSpec) -> int:
    return max(spec.closure_parts or 0, -(-rows // PART_EDGES), 1)


def shortest(algo: str, edges: DataFrame, source: int | None, spec: StyleSpec | None = None) -> Result:
    """Hops, distances or components. A round relaxes the edges of the fresh vertices of
    every part once (deterministic), or until the part is quiet (not)."""
    spec = spec or default_spec(algo)
    local = 1 if spec.determinism == "det" else spec.local_rounds or 1000
    spec = spec.but(determinism="nondet", local_rounds=local, drive="data", worklist="nodup", iterate="edge", flow="push", closure_parts=spec.closure_parts or edges.sparkSession.sparkContext.defaultParallelism)
    if algo == "cc":
        return monotone.connected_components(edges, spec)
    return (monotone.bfs if algo == "bfs" else monotone.sssp)(edges, source, spec)


class _Cut:
    """A graph in parts by sender, and what each part sends."""

    def __init__(self, graph: Graph, spec: StyleSpec):
        self.parts = _parts(graph.rows, spec)
        self.edges = graph.settled(graph.raw.select(self.of("src").alias("part"), "src", "dst").repartition(self.parts, "part").sortWithinPartitions("part"))

    def of(self, v: str):
        return F.pmod(F.xxhash64(v), F.lit(self.parts)).cast("int")

    def sent(self, values: DataFrame, combine, kind: str) -> DataFrame:
        """(v, got): what ``combine(receivers, values) -> (receivers, values)`` makes, in each
        part, of the values (v, x) that go along its edges."""
        arrow = pa.int64() if kind == "long" else pa.float64()

        def run(left: pa.Table, right: pa.Table) -> pa.Table:
            ids, x = right.column("v").to_numpy(), right.column("x").to_numpy()
            order = np.argsort(ids)
            ids, x = ids[order], x[order]
            src, dst = left.column("src").to_numpy(), left.column("dst").to_numpy()
            at = np.minimum(np.searchsorted(ids, src), max(len(ids) - 1, 0))
            here = ids[at] == src if len(ids) else np.zeros(len(src), bool)
            to, got = combine(dst[here], x[at[here]])
            return pa.table({"v": pa.array(to, pa.int64()), "got": pa.array(got, arrow)})

        own = values.select(self.of("v").alias("part"), "v", "x").repartition(self.parts, "part")
        return self.edges.groupBy("part").cogroup(own.groupBy("part")).applyInArrow(run, f"v long, got {kind}")


def _least(to: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.lexsort((x, to))
    to, x = to[order], x[order]
    first = np.concatenate([[True], to[1:] != to[:-1]]) if len(to) else np.zeros(0, bool)
    return to[first], x[first]


def _sums(to: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.argsort(to, kind="stable")
    to, x = to[order], x[order]
    begins = np.flatnonzero(np.concatenate([[True], to[1:] != to[:-1]])) if len(to) else np.zeros(0, np.int64)
    return to[begins], np.add.reduceat(x, begins) if len(begins) else x


def independent_set(edges: DataFrame, spec: StyleSpec | None = None, most_rounds: int = 10_000) -> Result:
    """(v, in_set) by fixed priorities: the undecided send their priority; where it ties, a
    second message tells the smallest id of that priority."""
    spec = spec or default_spec("mis")
    ship(edges.sparkSession)
    graph, commit = Graph(edges, spec.but(flow="push", iterate="edge", layout=None), undirected=True), Commits(spec)
    try:
        with scheduled(edges.sparkSession, spec, graph.parts):
            cut = _Cut(graph, spec)
            v = graph.vertices().select("v", priority(F.col("v")).alias("p"))
            state, c = commit(graph.dealt(v).select("v", F.col("p"), F.lit(UNDECIDED).alias("status")), {"n": F.count("*")})
            n = left = c["n"]
            stats = []
            for turn in range(1, most_rounds + 1):
                if not left:
                    return Result(commit.finish(state.select("v", (F.col("status") == MEMBER).alias("in_set"))), stats)
                open_ = F.col("status") == UNDECIDED
                low = cut.sent(state.where(open_).select("v", F.col("p").alias("x")), _least, "long").groupBy("v").agg(F.min("got").alias("least"))
                now = commit(graph.beside(state, low, n))
                # of equal priority the smaller id goes first: only those that tie send their id
                tie = now.where(open_ & (F.col("least") == F.col("p"))).select("v", F.col("p").alias("x"))
                ids = cut.sent(state.where(open_).select("v", F.col("v").alias("x")).join(tie.select(F.col("x").alias("q")).distinct(), priority(F.col("v")) == F.col("q"), "left_semi"), _least_of_same, "long")
                first = ids.groupBy("v", priority(F.col("got")).alias("p")).agg(F.min("got").alias("first"))
                judged = now.join(first, ["v", "p"], "left")
                wins = open_ & (F.col("least").isNull() | (F.col("p") < F.col("least")) | ((F.col("p") == F.col("least")) & (F.col("v") < F.col("first"))))
                after = commit(judged.select("v", "p", F.when(wins, F.lit(MEMBER)).otherwise(F.col("status")).alias("status")).repartition(graph.parts, "v"))
                hit = cut.sent(after.where(F.col("status") == MEMBER).select("v", F.col("v").alias("x")), _least, "long").groupBy("v").agg(F.lit(True).alias("hit"))
                state, c = commit(graph.beside(after, hit, n).select("v", "p", F.when(F.col("hit") & open_, F.lit(OUT)).otherwise(F.col("status")).alias("status")), {"u": F.count_if(open_)})
                stats.append(RoundStat(turn, left, 0, left - c["u"]))
                left = c["u"]
            raise NotConverged("mis")
    finally:
        commit.release()
        graph.release()


def _least_of_same(to: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The smallest sender of each priority at each receiver."""
    p = (x % 1000003 * 7919 + 13) % 1000003
    order = np.lexsort((x, p, to))
    to, p, x = to[order], p[order], x[order]
    first = np.concatenate([[True], (to[1:] != to[:-1]) | (p[1:] != p[:-1])]) if len(to) else np.zeros(0, bool)
    return to[first], x[first]


def ranks(edges: DataFrame, rounds: int = 10, spec: StyleSpec | None = None, scale: int = 10**12) -> Result:
    """(v, rank) in whole numbers after so many rounds, shares summed within parts first."""
    spec = spec or default_spec("pr")
    ship(edges.sparkSession)
    graph, commit = Graph(edges, spec.but(flow="push", iterate="edge", layout=None)), Commits(spec)
    try:
        with scheduled(edges.sparkSession, spec, graph.parts):
            cut = _Cut(graph, spec)
            degree = graph.raw.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("deg"))
            base = graph.dealt(graph.vertices().join(degree, "v", "left").select("v", F.coalesce("deg", F.lit(0)).cast("long").alias("deg")))
            base, c = commit(base, {"n": F.count("*")})
            n, stats = c["n"], []
            state = base.withColumn("rank", F.lit(scale // max(n, 1)).cast("long"))
            for turn in range(1, rounds + 1):
                sink = 0 if graph.symmetric else state.where("deg = 0").agg(F.sum("rank")).first()[0] or 0
                got = cut.sent(state.where("deg > 0").select("v", F.expr("rank div deg").alias("x")), _sums, "long").groupBy("v").agg(F.sum("got").alias("got"))
                new = F.expr(f"{scale * 15 // 100 // max(n, 1)}L + (85L * (coalesce(got, 0L) + {int(sink) // max(n, 1)}L)) div 100L")
                state = commit(graph.beside(state.select("v", "deg"), got, n).select("v", "deg", new.alias("rank")))
                stats.append(RoundStat(turn, n, graph.rows, n))
            return Result(commit.finish(state.select("v", "rank")), stats)
    finally:
        commit.release()
        graph.release()


def triangles(edges: DataFrame, spec: StyleSpec | None = None, orient: str = "degree") -> Result:
    """(triangles): each worker counts those of a trio of colours on arrays."""
    spec = spec or default_spec("tc")
    spark = ship(edges.sparkSession)
    with scheduled(spark, spec):
        packs = durable(coloured.packed(ends(edges)))
        sweep(spark)
        total = sum(scalar_sum(found, "n", spec.cpu_reduction or "clause") for found in coloured.waves(packs, spec, orient))
    return Result(spark.createDataFrame([(total,)], "triangles long"))


def run(algo: str, edges: DataFrame, source: int = 0, spec: StyleSpec | None = None, rounds: int = 10) -> Result:
    """One program of this model."""
    if algo in ("bfs", "sssp", "cc"):
        return shortest(algo, edges, source, spec)
    if algo == "mis":
        return independent_set(edges, spec)
    if algo == "pr":
        return ranks(edges, rounds, spec)
    return triangles(edges, spec)
