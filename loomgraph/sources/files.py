"""Edge files, compressed rows, bucketed tables and result sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from loomgraph.sources.graphs import from_edges
from loomgraph.sources.session import durable

#: How a line of each text format names source, target and weight.
LINES = {
    "coordinate": r"^\s*(\d+)\s+(\d+)(?:\s+(\d+))?\s*$",
    "arcs": r"^a\s+(\d+)\s+(\d+)\s+(\d+)\s*$",
}


def read_edges(spark: SparkSession, path: str, kind: str = "coordinate", weighted: bool = False) -> DataFrame:
    """Edge table of a text file (``coordinate``, ``arcs``), CSV or Parquet; lines of
    another form are comments."""
    if kind in LINES:
        lines = spark.read.text(path)
        part = [F.regexp_extract("value", LINES[kind], i) for i in (1, 2, 3)]
        df = lines.where(F.col("value").rlike(LINES[kind])).select(part[0].cast("long").alias("a"), part[1].cast("long").alias("b"), F.nullif(part[2], F.lit("")).cast("long").alias("w"))
    elif kind == "csv":
        df = spark.read.schema("a long, b long, w long").option("mode", "DROPMALFORMED").csv(path)
    else:
        df = spark.read.schema("src long, dst long, w long").parquet(path).toDF("a", "b", "w")
    return from_edges(df, "a", "b", "w" if weighted else None)


def to_csr(edges: DataFrame) -> DataFrame:
    """(v, offset, nbrs): rows in the order of v with the running count of neighbours
    before each. Ranges are summed apart and shifted; no task sees all vertices."""
    rows = edges.groupBy(F.col("src").alias("v")).agg(F.array_sort(F.collect_list("dst")).alias("nbrs"))
    ranged = durable(rows.repartitionByRange("v").sortWithinPartitions("v").withColumn("part", F.spark_partition_id()))
    before, shifts = 0, []
    for r in ranged.groupBy("part").agg(F.sum(F.size("nbrs")).alias("n")).orderBy("part").collect():
        shifts.append((r["part"], before))
        before += r["n"]
    shift = F.broadcast(edges.sparkSession.createDataFrame(shifts, "part int, shift long"))
    held = F.sum(F.size("nbrs")).over(Window.partitionBy("part").orderBy("v").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return ranged.withColumn("held", held).join(shift, "part").select("v", (F.col("shift") + F.col("held") - F.size("nbrs")).alias("offset"), "nbrs")


def from_adjacency(rows: DataFrame) -> DataFrame:
    """Edge table of (v, nbrs)."""
    return from_edges(rows.select(F.col("v").alias("a"), F.explode("nbrs").alias("b")), "a", "b")


def write_bucketed(edges: DataFrame, table: str, buckets: int, key: str = "src") -> None:
    """A table whose buckets are sorted by key: joins on it need no exchange."""
    edges.write.bucketBy(buckets, key).sortBy("src", "dst").mode("overwrite").saveAsTable(table)


def write_result(df: DataFrame, path: str, kind: str = "parquet", by: list[str] | None = None) -> None:
    """Parquet, JSON or CSV, in folders by columns if wanted."""
    writer = df.write.mode("overwrite")
    (writer.partitionBy(*by) if by else writer).format(kind).save(path)


def size_mb(df: DataFrame) -> float:
    """Estimated size by the optimiser's statistics."""
    return float(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) / 1e6
