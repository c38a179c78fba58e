"""Triangles by wedges (vertex-based) or by common neighbours (edge-based).

Edges are oriented first, low to high by (degree, id) or by id, which halves them and,
by degree, bounds the neighbours of every vertex by the square root of the edges. Lists
and wedges that are joined as tables move far more than the edges: beyond a number of
edges the same is done by workers on arrays (``coloured``), in the same styles.
"""

from __future__ import annotations

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from loomgraph.operators import coloured
from loomgraph.operators.monotone import IllegalStyle
from loomgraph.operators.reduce import scalar_sum
from loomgraph.plans.rounds import LANES, Result, scheduled
from loomgraph.plans.styles import StyleSpec, default_spec, legal
from loomgraph.sources.graphs import checked, ends
from loomgraph.sources.session import durable, ship, sweep


#: Edges whose lists are joined as tables, at most; more are counted in trios of colours.
TABLE_EDGES = 3_000_000
#: Out-neighbours of a vertex in one list, at most on average; of more, lists have several lanes.
LIST = 4096


def oriented(edges: DataFrame, by: str = "degree") -> DataFrame:
    """(a, b): each edge once, from the end that precedes; whether the table holds one
    direction or both, and however often."""
    once = edges.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    if by == "id":
        return once
    degree = once.select(F.explode(F.array("a", "b")).alias("v")).groupBy("v").agg(F.count("*").alias("d"))
    both = once.join(degree.select(F.col("v").alias("a"), "d"), "a").join(degree.select(F.col("v").alias("b"), F.col("d").alias("e")), "b")
    first = F.struct("d", "a") <= F.struct(F.col("e").alias("d"), F.col("b").alias("a"))
    return both.select(F.when(first, F.col("a")).otherwise(F.col("b")).alias("a"), F.when(first, F.col("b")).otherwise(F.col("a")).alias("b"))


def triangle_list(edges: DataFrame, style: StyleSpec | None = None, orient: str = "degree", held: list[DataFrame] | None = None) -> DataFrame:
    """(a, b, c, n): triangles (vertex-based), or for each edge a, b the number n of its
    triangles with c null (edge-based).

    Loops and edges with a null end are left out; an edge counts once, whichever and
    however many of its directions are given. Lists have a bounded length: of hubs they
    are cut into lanes by neighbour, so that equal neighbours meet in one lane."""
    spec = style or default_spec("tc")
    if why := legal("tc", spec):
        raise IllegalStyle("; ".join(why))
    out = _dealt(oriented(checked(edges), orient), spec)
    if spec.residency == "persistent":
        out = out.persist(StorageLevel.MEMORY_AND_DISK)
        if held is not None:
            held.append(out)
    if spec.visibility == "strict":
        out = durable(out)
    if spec.iterate == "vertex":
        # two out-neighbours of a, closed by an edge: wedges leave one at a time, never as a list
        wedge = out.join(out.select("a", F.col("b").alias("c")), "a").select("a", F.least("b", "c").alias("b"), F.greatest("b", "c").alias("c"), (F.col("b") < F.col("c")).alias("once")).where("once")
        closing = out.select(F.least("a", "b").alias("b"), F.greatest("a", "b").alias("c"))
        return wedge.join(closing, ["b", "c"], "left_semi").select("a", "b", "c", F.lit(1).cast("long").alias("n"))
    most = out.groupBy("a").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
    lanes = max(LANES[spec.granularity], -(-most // LIST))
    if lanes > 1:
        lane = F.pmod(F.xxhash64("b"), F.lit(lanes)).cast("int")
        lists = out.withColumn("lane", lane).groupBy("a", "lane").agg(F.collect_list("b").alias("nbrs"))
        left = out.join(lists, "a").select("a", "b", "lane", "nbrs")
        right = lists.select(F.col("a").alias("b"), "lane", F.col("nbrs").alias("others"))
        met = left.join(right, ["b", "lane"])
        return met.groupBy("a", "b").agg(F.sum(F.size(F.array_intersect("nbrs", "others"))).cast("long").alias("n")).select("a", "b", F.lit(None).cast("long").alias("c"), "n")
    lists = out.groupBy("a").agg(F.collect_list("b").alias("nbrs"))
    met = out.join(lists, "a").join(lists.select(F.col("a").alias("b"), F.col("nbrs").alias("others")), "b")
    return met.select("a", "b", F.lit(None).cast("long").alias("c"), F.size(F.array_intersect("nbrs", "others")).cast("long").alias("n"))


def _dealt(out: DataFrame, spec: StyleSpec) -> DataFrame:
    """Edges by their first end: ranges of ids, ids in turn, or by hash."""
    n = int(out.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    if spec.layout == "blocked":
        return out.repartitionByRange(n, "a")
    if spec.layout == "cyclic":
        return out.repartitionById(n, F.pmod(F.col("a"), F.lit(n)).cast("int"))
    return out.repartition(n, "a")


def triangle_count(edges: DataFrame, style: StyleSpec | None = None, orient: str = "degree") -> Result:
    """(triangles): how many, summed in the style's way."""
    spec = style or default_spec("tc")
    if why := legal("tc", spec):
        raise IllegalStyle("; ".join(why))
    spark, held = ship(edges.sparkSession), []
    how = spec.gpu_reduction or spec.cpu_reduction or "clause"
    try:
        with scheduled(spark, spec):
            packs = durable(coloured.packed(ends(edges)))
            if (packs.agg(F.sum("n")).first()[0] or 0) <= TABLE_EDGES:
                total = scalar_sum(triangle_list(coloured.unpacked(packs).withColumn("w", F.lit(1)), spec, orient, held), "n", how)
            else:
                sweep(spark)
                total = sum(scalar_sum(found, "n", how) for found in coloured.waves(packs, spec, orient))
    finally:
        for df in held:
            df.unpersist(blocking=False)
    return Result(spark.createDataFrame([(total,)], "triangles long"))


def triangles_per_vertex(edges: DataFrame) -> DataFrame:
    """(v, triangles) for vertices in any."""
    found = triangle_list(edges, default_spec("tc").but(iterate="vertex"))
    return found.select(F.explode(F.array("a", "b", "c")).alias("v")).groupBy("v").agg(F.count("*").alias("triangles"))


def clustering(edges: DataFrame) -> DataFrame:
    """(v, coefficient): triangles over pairs of neighbours."""
    degree = oriented(checked(edges), "id").select(F.explode(F.array("a", "b")).alias("v")).groupBy("v").agg(F.count("*").alias("d"))
    return degree.join(triangles_per_vertex(edges), "v", "left").select("v", F.when(F.col("d") > 1, 2 * F.coalesce("triangles", F.lit(0)) / (F.col("d") * (F.col("d") - 1))).otherwise(F.lit(0.0)).alias("coefficient"))
