"""Operators around the graph methods that take more than one Spark call."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from loomgraph.sources.session import durable


class HashCollision(ValueError):
    """Two strings have one 64-bit name."""


def as_of(left: DataFrame, right: DataFrame, by: list[str], on: str, values: list[str]) -> DataFrame:
    """Each left row with the values of the last right row at or before it.

    One union, one window: no pair of rows is formed that isn't in the result."""
    names = [c for c in left.columns]
    a = left.withColumn("_side", F.lit(1)).select(*names, *(F.lit(None).cast(dict(right.dtypes)[v]).alias(f"_{v}") for v in values), "_side")
    b = right.select(*(F.col(c) if c in [*by, on] else F.lit(None).cast(t).alias(c) for c, t in left.dtypes), *(F.col(v).alias(f"_{v}") for v in values), F.lit(0).alias("_side"))
    w = Window.partitionBy(*by).orderBy(on, "_side").rowsBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(F.col("_side") == 0, F.struct(*(F.col(f"_{v}") for v in values))), ignorenulls=True).over(w)
    return a.unionByName(b).withColumn("_last", last).where("_side = 1").select(*names, *(F.col(f"_last._{v}").alias(f"asof_{v}") for v in values))


def within(left: DataFrame, right: DataFrame, by: list[str], at: str, reach: int) -> DataFrame:
    """Pairs of rows of equal keys whose whole-number places differ by ``reach`` at most.

    Places are cut into bins of that width; the right side visits its bin and both
    neighbours, so the join is on equal bins and only then refined."""
    a = left.withColumn("_bin", F.floor(F.col(at) / reach))
    cols = [F.col(c).alias(f"r_{c}") for c in right.columns]
    b = right.select(*cols, F.explode(F.array(*(F.floor(F.col(at) / reach) + d for d in (-1, 0, 1)))).alias("_bin"))
    same = [F.col(k) == F.col(f"r_{k}") for k in by] + [a["_bin"] == b["_bin"]]
    cond = same[0]
    for c in same[1:]:
        cond = cond & c
    return a.join(b, cond).where(F.abs(F.col(at) - F.col(f"r_{at}")) <= reach).drop("_bin")


def top_per_group(df: DataFrame, by: list[str], order: list[Column], k: int) -> DataFrame:
    """The first k rows of each group; Spark limits groups before the shuffle."""
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("rank") <= k)


def named_by_hash(df: DataFrame, column: str) -> DataFrame:
    """(name, id): 64-bit ids of distinct strings; an error if two share one."""
    out = df.select(F.col(column).alias("name")).where("name is not null").distinct().withColumn("id", F.xxhash64("name"))
    if not out.groupBy("id").count().where("count > 1").isEmpty():
        raise HashCollision(column)
    return out


def dense_ids(df: DataFrame, column: str) -> DataFrame:
    """(name, id): gapless ids in the order of the distinct values.

    A range shuffle sorts them; a count for each range shifts the numbers within it, so
    no task sees all values."""
    ranged = durable(df.select(F.col(column).alias("name")).where("name is not null").distinct().repartitionByRange("name").sortWithinPartitions("name").withColumn("seq", F.monotonically_increasing_id()))
    before, offsets = 0, []
    for r in ranged.groupBy(F.shiftright("seq", 33).alias("part")).count().orderBy("part").collect():
        offsets.append((r["part"], before))
        before += r["count"]
    shift = F.broadcast(df.sparkSession.createDataFrame(offsets, "part long, before long"))
    mask = (1 << 33) - 1
    return ranged.withColumn("part", F.shiftright("seq", 33)).join(shift, "part").select("name", (F.col("before") + F.col("seq").bitwiseAND(mask)).alias("id"))


def subgraph(edges: DataFrame, keep: DataFrame) -> DataFrame:
    """Edges with both ends in ``keep`` (v)."""
    return edges.join(keep.select(F.col("v").alias("src")), "src", "left_semi").join(keep.select(F.col("v").alias("dst")), "dst", "left_semi").select("src", "dst", "w")


def degrees(edges: DataFrame) -> DataFrame:
    """(v, degree); a hub's edges are counted before the shuffle."""
    return edges.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("degree"))


def component_sizes(components: DataFrame) -> DataFrame:
    """(comp, size)."""
    return components.groupBy("comp").agg(F.count("*").alias("size"))


def ego(edges: DataFrame, centre: int, radius: int) -> DataFrame:
    """(v, dist): what lies within some hops of a vertex."""
    reached = edges.sparkSession.createDataFrame([(centre, 0)], "v long, dist long")
    front = reached
    for hop in range(1, radius + 1):
        near = edges.join(front.select(F.col("v").alias("src")), "src", "left_semi").select(F.col("dst").alias("v")).distinct()
        front = durable(near.join(reached, "v", "left_anti").withColumn("dist", F.lit(hop).cast("long")))
        reached = reached.unionByName(front)
        if front.isEmpty():
            break
    return reached
