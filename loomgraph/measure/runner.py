"""Runs programs, verifies them and writes run logs."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from loomgraph.measure.metrics import LONG_RUN, geps, speedup, winners
from loomgraph.operators import baselines, vectorised
from loomgraph.operators.mis import maximal_independent_set
from loomgraph.operators.monotone import bfs, connected_components, sssp
from loomgraph.operators.pagerank import pagerank
from loomgraph.operators.triangles import triangle_count
from loomgraph.plans.rounds import Result
from loomgraph.plans.styles import AXES, StyleSpec, default_spec

ROW = "model string, algo string, graph string, " + ", ".join(f"{a} string" for a in AXES) + ", rep int, seconds double, edges long, rounds int, relaxations long, verified boolean"


def execute(algo: str, edges: DataFrame, spec: StyleSpec | None, source: int = 0, rounds: int = 10, model: str = "sql") -> Result:
    """One program on one graph: plans of Spark SQL, of fixed partitions in ``sql_static``,
    or partition-local rounds over Arrow batches."""
    if model == "arrow":
        return vectorised.run(algo, edges, source, spec, rounds)
    if model == "sql_static":
        spec = (spec or default_spec(algo)).but(schedule="default")
    if algo == "bfs":
        return bfs(edges, source, spec)
    if algo == "sssp":
        return sssp(edges, source, spec)
    if algo == "cc":
        return connected_components(edges, spec)
    if algo == "mis":
        return maximal_independent_set(edges, spec)
    if algo == "pr":
        return pagerank(edges, rounds=rounds, numeric="fixed", style=spec)
    return triangle_count(edges, spec)


def run_matrix(spark: SparkSession, programs: list[tuple[str, str, StyleSpec]], graphs: dict[str, DataFrame], reps: int = 9, source: int = 0, check: Callable[[str, str, DataFrame], bool] | None = None) -> DataFrame:
    """A run log: each program on each graph, nine times, or once if it takes long. A
    result goes to the noop sink, which forces all of it and stores nothing."""
    rows = []
    for name, edges in graphs.items():
        n = edges.count()
        for algo, model, spec in programs:
            for rep in range(reps):
                began = time.monotonic()
                result = execute(algo, edges, spec, source, model=model)
                result.frame.write.format("noop").mode("overwrite").save()
                took = time.monotonic() - began
                ok = check(algo, name, result.frame) if check else None
                rows.append((model, algo, name, *(getattr(spec, a) for a in AXES), rep, took, n, len(result.rounds), sum(r.relaxations for r in result.rounds), ok))
                if took >= LONG_RUN:
                    break
    return spark.createDataFrame(rows, ROW)


#: Programs of others that a styled program is compared with, by algorithm.
BASES = {
    "bfs": lambda e, s: baselines.bfs_direction(e, s),
    "sssp": lambda e, s: baselines.sssp_priority(e, s),
    "cc": lambda e, s: baselines.cc_pointer_jump(e),
    "pr": lambda e, s: baselines.naive("pr", e),
    "tc": lambda e, s: baselines.naive("tc", e),
}


def base_log(spark: SparkSession, graphs: dict[str, DataFrame], algorithms: list[str], reps: int = 3, source: int = 0) -> DataFrame:
    """(algo, graph, geps) of the baselines, medians of measured runs; an algorithm without
    one is left out, so that its speedup is null."""
    rows = []
    for name, edges in graphs.items():
        n = edges.count()
        for algo in algorithms:
            if algo not in BASES:
                continue
            for rep in range(reps):
                began = time.monotonic()
                BASES[algo](edges, source).frame.write.format("noop").mode("overwrite").save()
                rows.append((algo, name, rep, time.monotonic() - began, n))
    log = spark.createDataFrame(rows, "algo string, graph string, rep int, seconds double, edges long")
    return log.groupBy("algo", "graph").agg(F.median("seconds").alias("seconds"), F.max("edges").alias("edges")).select("algo", "graph", geps(F.col("seconds"), F.col("edges")).alias("geps"))


def measured_speedup(log: DataFrame, base: DataFrame) -> DataFrame:
    """Geometric means of the best measured program of a log over the measured baselines."""
    return speedup(winners(log).select("model", "algo", "graph", "geps"), base)
