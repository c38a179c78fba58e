"""Measures over run logs: medians, throughput, ratios, shares and correlations.

A run log has a row for each run: model, algo, graph, one column for each style set
(null where it doesn't apply), rep, seconds, edges.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Seconds from which one run is enough.
LONG_RUN = 600
PROGRAM = ("model", "algo", "graph")


def styles_of(log: DataFrame) -> list[str]:
    """The style columns of a run log."""
    from loomgraph.plans.styles import AXES

    return [c for c in log.columns if c in AXES]


def median_seconds(log: DataFrame, extra: tuple[str, ...] = ()) -> DataFrame:
    """Median seconds of each program on each graph; the first run alone where any took
    ten minutes or more."""
    keys = [*PROGRAM, *styles_of(log), *extra]
    return log.groupBy(*keys).agg(
        F.when(F.max("seconds") >= LONG_RUN, F.min_by("seconds", "rep")).otherwise(F.median("seconds")).alias("seconds"),
        F.max("edges").alias("edges"),
        F.count("*").alias("runs"),
    )


def geps(seconds: Column, edges: Column) -> Column:
    """Giga-edges in a second."""
    return edges / seconds / F.lit(1e9)


def throughput(log: DataFrame) -> DataFrame:
    """Programs with their throughput."""
    return median_seconds(log).withColumn("geps", geps(F.col("seconds"), F.col("edges")))


def ratios(log: DataFrame, axis: str, first: str, second: str) -> DataFrame:
    """Throughput of one alternative over another with everything else equal."""
    rates = throughput(log)
    others = [*PROGRAM, *(c for c in styles_of(log) if c != axis)]
    a = rates.where(F.col(axis) == first).select(*others, F.col("geps").alias("a"))
    b = rates.where(F.col(axis) == second).select(*(F.col(c).alias(f"b_{c}") for c in others), F.col("geps").alias("b"))
    same = F.lit(True)
    for c in others:
        same = same & F.col(c).eqNullSafe(F.col(f"b_{c}"))
    return a.join(b, same).select(*others, (F.col("a") / F.col("b")).alias("ratio"))


def letter_values(df: DataFrame, column: str, by: list[str], depth: int = 3, exact: bool = True) -> DataFrame:
    """Median, then the quantiles that halve the tails again and again."""
    points = [0.5]
    for k in range(2, depth + 2):
        points += [0.5**k, 1 - 0.5**k]
    q = F.percentile if exact else F.percentile_approx
    values = q(column, F.array(*(F.lit(p) for p in points))) if exact else q(column, points, 10_000)
    return df.groupBy(*by).agg(F.count("*").alias("n"), values.alias("q"), F.min(column).alias("least"), F.max(column).alias("most")).select(
        *by, "n", "least", "most", *(F.col("q")[i].alias(f"p{round(p * 10000):05d}") for i, p in enumerate(points))
    )


def by_style(log: DataFrame, axis: str, values: list[str]) -> DataFrame:
    """Median throughput of each alternative side by side."""
    return throughput(log).groupBy(*PROGRAM).pivot(axis, values).agg(F.median("geps"))


PROPERTIES = ("vertices", "edges", "size_mb", "d_avg", "d_max", "pct_ge32", "pct_ge512")


def property_correlation(log: DataFrame, profile: DataFrame, axis: str) -> DataFrame:
    """Pearson correlation of throughput with each graph property, by alternative."""
    rates = throughput(log).select("graph", F.col(axis).alias("alternative"), "geps")
    stacked = profile.select("graph", *(F.col(p).cast("double").alias(p) for p in PROPERTIES)).unpivot(["graph"], list(PROPERTIES), "property", "x")
    return rates.join(F.broadcast(stacked), "graph").groupBy("alternative", "property").agg(F.corr("geps", "x").alias("r"))


def winners(log: DataFrame) -> DataFrame:
    """The fastest program of each algorithm, graph and model; ties by style names."""
    w = Window.partitionBy(*PROGRAM).orderBy(F.desc("geps"), *(F.asc_nulls_last(c) for c in styles_of(log)))
    return throughput(log).withColumn("place", F.row_number().over(w)).where("place = 1")


def winner_share(log: DataFrame) -> DataFrame:
    """Share of each alternative among the winners that have the style set."""
    axes = styles_of(log)
    return (
        winners(log)
        .unpivot(["model", *PROGRAM[1:]], axes, "axis", "alternative")
        .where("alternative is not null")
        .groupBy("model", "axis", "alternative")
        .agg(F.count("*").alias("wins"))
        .withColumn("share", F.col("wins") / F.sum("wins").over(Window.partitionBy("model", "axis")))
    )


def combination_matrix(log: DataFrame) -> DataFrame:
    """For each pair of alternatives x, y of different sets: median throughput of runs
    with both over that of runs with x and another alternative of y's set."""
    axes = styles_of(log)
    rates = throughput(log).withColumn("run", F.monotonically_increasing_id())
    from loomgraph.sources.session import durable

    long = durable(rates.unpivot(["run", "geps"], axes, "axis", "alt").where("alt is not null"))
    other = long.select("run", F.col("axis").alias("y_axis"), F.col("alt").alias("y_alt"))
    pairs = long.join(other, "run").where("axis <> y_axis")
    with_y = pairs.groupBy("axis", "alt", "y_axis", "y_alt").agg(F.median("geps").alias("with_y"))
    # runs with x and not y: the runs of x under each other alternative of y's set
    seen = pairs.select("y_axis", F.col("y_alt").alias("miss")).distinct()
    without = pairs.join(F.broadcast(seen), "y_axis").where("y_alt <> miss").groupBy("axis", "alt", "y_axis", F.col("miss").alias("y_alt")).agg(F.median("geps").alias("without_y"))
    return with_y.join(without, ["axis", "alt", "y_axis", "y_alt"], "left").withColumn("ratio", F.try_divide("with_y", "without_y"))


def best_average(log: DataFrame) -> DataFrame:
    """For each model and algorithm the program of the highest mean throughput."""
    axes = styles_of(log)
    mean = throughput(log).groupBy("model", "algo", *axes).agg(F.avg("geps").alias("mean_geps"))
    w = Window.partitionBy("model", "algo").orderBy(F.desc("mean_geps"), *(F.asc_nulls_last(c) for c in axes))
    return mean.withColumn("place", F.row_number().over(w)).where("place = 1").drop("place")


def speedup(best: DataFrame, base: DataFrame) -> DataFrame:
    """Geometric means of best over baseline: (model, algo, speedup), with a row for all
    algorithms (algo null). ``best`` and ``base`` are (model, algo, graph, geps); where a
    baseline is missing the cell is null."""
    other = base.select("algo", "graph", F.col("geps").alias("base"))
    each = best.join(other, ["algo", "graph"], "left").withColumn("x", F.try_divide("geps", "base"))
    algo = each.groupBy("model", "algo").agg(F.exp(F.avg(F.log("x"))).alias("speedup"))
    whole = algo.groupBy("model").agg(F.exp(F.avg(F.log("speedup"))).alias("speedup")).withColumn("algo", F.lit(None).cast("string"))
    return algo.unionByName(whole.select("model", "algo", "speedup"))


def profile(edges: DataFrame, name: str) -> DataFrame:
    """Vertices, edges and degree columns of a graph."""
    degree = edges.groupBy("src").agg(F.count("*").alias("d"))
    return degree.agg(
        F.count("*").alias("vertices"),
        F.coalesce(F.sum("d"), F.lit(0)).cast("long").alias("edges"),
        F.round(F.avg("d"), 6).alias("d_avg"),
        F.max("d").alias("d_max"),
        F.round(100 * F.count_if(F.col("d") >= 32) / F.count("*"), 6).alias("pct_ge32"),
        F.round(100 * F.count_if(F.col("d") >= 512) / F.count("*"), 6).alias("pct_ge512"),
    ).select(F.lit(name).alias("graph"), "vertices", "edges", "d_avg", "d_max", "pct_ge32", "pct_ge512")


#: Bytes of an edge: two ends and a weight.
EDGE_BYTES = 24


def shape(edges: DataFrame, name: str, start: int = 0, sweeps: int = 2) -> DataFrame:
    """(graph, edges, size_mb, diameter_low): the size of the edge table, and a lower bound
    of the diameter of the component of ``start``."""
    low = diameter_bound(edges, start, sweeps)
    return edges.agg(F.count("*").alias("edges")).select(F.lit(name).alias("graph"), "edges", F.round(F.col("edges") * EDGE_BYTES / 1e6, 6).alias("size_mb"), F.lit(low).cast("long").alias("diameter_low"))


def layout_skew(edges: DataFrame, parts: int) -> DataFrame:
    """(layout, parts, least, most): edges of the emptiest and fullest part that has any,
    with senders in ranges of ids or in turn."""
    ends = edges.agg(F.min("src"), F.max("src")).first()
    low, width = ends[0] or 0, max(1, -(-((ends[1] or 0) - (ends[0] or 0) + 1) // parts))
    ways = F.array(F.struct(F.lit("blocked").alias("layout"), F.least(F.expr(f"(src - {low}L) div {width}L"), F.lit(parts - 1)).alias("part")), F.struct(F.lit("cyclic").alias("layout"), F.pmod("src", F.lit(parts)).cast("long").alias("part")))
    sizes = edges.select(F.explode(ways).alias("w")).groupBy("w.layout", "w.part").agg(F.count("*").alias("n"))
    return sizes.groupBy("layout").agg(F.count("*").alias("parts"), F.min("n").alias("least"), F.max("n").alias("most"))


def diameter_bound(edges: DataFrame, start: int, sweeps: int = 2) -> int:
    """A lower bound of the diameter: from the farthest vertex again, a few times."""
    from loomgraph.operators.baselines import bfs_direction

    most, at = 0, start
    for _ in range(sweeps):
        far = bfs_direction(edges, at).frame.orderBy(F.desc("dist"), "v").first()
        if far is None:
            return most
        most, at = max(most, far["dist"]), far["v"]
    return most


def catalogue_counts(catalogue: DataFrame) -> DataFrame:
    """Programs by model and algorithm with all totals (null)."""
    return catalogue.cube("model", "algo").agg(F.count("*").alias("programs"))
