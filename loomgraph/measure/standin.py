"""A run log that is an exact function of line item keys, for testing measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from loomgraph.sources.tables import load

# fixed values: directed edges of the measured graphs
GRAPH_EDGES = {"community": 85702474, "grid": 4190208, "publication": 30491458, "rmat": 65660814, "road": 730100}
MODELS = ("gpu", "directives", "threads")
ALGOS = ("CC", "MIS", "PR", "TC", "BFS", "SSSP")
GRAPHS = ("grid", "publication", "rmat", "community", "road")
FLAGS = {"iterate": ("vertex", "edge"), "drive": ("topology", "data"), "flow": ("push", "pull"), "update": ("rw", "rmw"), "determinism": ("det", "nondet"), "residency": ("persistent", "nonpersistent")}
LANES = ("thread", "warp", "block")


def runlog_standin(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One run for each line item."""
    pick = lambda names, i: F.element_at(F.array(*(F.lit(n) for n in names)), (i + 1).cast("int"))
    part = F.expr("l_partkey div 5")
    graph = pick(GRAPHS, F.col("l_partkey") % 5)
    edges = F.element_at(F.create_map(*(x for g, n in GRAPH_EDGES.items() for x in (F.lit(g), F.lit(n)))), graph)
    return load(spark, sf_dir, "lineitem").select(
        pick(MODELS, F.col("l_suppkey") % 3).alias("model"),
        pick(ALGOS, F.col("l_orderkey") % 6).alias("algo"),
        graph.alias("graph"),
        *(pick(names, F.expr(f"(l_partkey div 5) div {1 << bit} % 2")).alias(axis) for bit, (axis, names) in enumerate(FLAGS.items())),
        pick(LANES, F.expr("(l_suppkey div 3) % 3")).alias("granularity"),
        F.col("l_linenumber").alias("rep"),
        (F.lit(1) + F.col("l_quantity").cast("long")).cast("double").alias("seconds"),
        edges.cast("long").alias("edges"),
    ).where(part.isNotNull())


def sql() -> str:
    """The same in SQL."""
    pick = lambda names, i: f"([{', '.join(repr(n) for n in names)}])[CAST({i} AS INTEGER) + 1]"
    graph = pick(GRAPHS, "l_partkey % 5")
    flags = ", ".join(f"{pick(names, f'((l_partkey // 5) // {1 << bit}) % 2')} AS {axis}" for bit, (axis, names) in enumerate(FLAGS.items()))
    edges = f"CAST(CASE {graph} " + " ".join(f"WHEN '{g}' THEN {n}" for g, n in GRAPH_EDGES.items()) + " END AS BIGINT)"
    return f"""(SELECT {pick(MODELS, 'l_suppkey % 3')} AS model, {pick(ALGOS, 'l_orderkey % 6')} AS algo, {graph} AS graph, {flags},
 {pick(LANES, '(l_suppkey // 3) % 3')} AS granularity, l_linenumber AS rep, CAST(1 + CAST(l_quantity AS BIGINT) AS DOUBLE) AS seconds, {edges} AS edges FROM lineitem)"""
