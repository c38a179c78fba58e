"""Edges that arrive: windows, late data, degrees, and components kept up to date."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from loomgraph.operators.baselines import cc_pointer_jump
from loomgraph.sources.graphs import symmetric
from loomgraph.sources.tables import SCHEMAS


def event_stream(spark: SparkSession, folder: str, pattern: str = "events.parquet") -> DataFrame:
    """Events as a file stream; times are cast, as watermarks need a time with zone."""
    raw = spark.readStream.schema(SCHEMAS["events"]).option("pathGlobFilter", pattern).parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def interactions(stream: DataFrame, window: str = "1 day", late: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Events of each user in tumbling or sliding windows; later rows are dropped."""
    span = F.window("ts", window, slide) if slide else F.window("ts", window)
    return stream.withWatermark("ts", late).groupBy(span.alias("w"), "user_id").agg(F.count("*").alias("n")).select("w.start", "w.end", "user_id", "n")


def sessions(stream: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """Stretches of a user's events with no longer gap."""
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("w.start", "w.end", "user_id", "n")


def distinct_edges(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each (user, type) edge once within the watermark."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["user_id", "event_type"])


def within_interval(left: DataFrame, right: DataFrame, reach: str = "10 minutes", late: str = "1 hour") -> DataFrame:
    """Pairs of events of one user, the right one at most so much later."""
    a = left.withWatermark("ts", late).select(F.col("user_id").alias("user_id"), F.col("ts").alias("left_ts"), F.col("event_id").alias("left_id"))
    b = right.withWatermark("ts", late).select(F.col("user_id").alias("r_user"), F.col("ts").alias("right_ts"), F.col("event_id").alias("right_id"))
    cond = (F.col("user_id") == F.col("r_user")) & (F.col("right_ts") >= F.col("left_ts")) & (F.col("right_ts") <= F.col("left_ts") + F.expr(f"INTERVAL {reach}"))
    return a.join(b, cond).drop("r_user")


def with_attributes(stream: DataFrame, attributes: DataFrame, key: str = "user_id") -> DataFrame:
    """Each row of a stream beside what a static table holds of its key; rows without any
    stay. The table is read anew in each batch, and broadcast only if Spark's own bound of
    size allows."""
    return stream.join(attributes, key, "left")


def late_rows(query) -> int:
    """Rows that came after the watermark and were left out, over the batches that the query
    still remembers."""
    return sum(int(op["numRowsDroppedByWatermark"]) for p in query.recentProgress for op in p["stateOperators"])


#: The state store that keeps several kinds of state apart.
ROCKSDB = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


class DegreeCounter(StatefulProcessor):
    """Counts the edges of each vertex; a count is forgotten after its time to live."""

    def __init__(self, ttl_ms: int | None = None):
        self.ttl_ms = ttl_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.count = handle.getValueState("count", "n long", self.ttl_ms) if self.ttl_ms else handle.getValueState("count", "n long")

    def handleInputRows(self, key, rows, timerValues):
        n = self.count.get()[0] if self.count.exists() else 0
        for frame in rows:
            n += len(frame)
        self.count.update((n,))
        yield pd.DataFrame({"v": [key[0]], "degree": [n]})

    def close(self) -> None:
        pass


def running_degrees(edge_stream: DataFrame, ttl_ms: int | None = None) -> DataFrame:
    """(v, degree) after each batch for the vertices that it touches.

    Its state needs the store named by ``ROCKSDB`` as the session's
    ``spark.sql.streaming.stateStore.providerClass`` when the query starts."""
    from loomgraph.sources.session import ship

    ship(edge_stream.sparkSession)
    return edge_stream.groupBy("v").transformWithStateInPandas(DegreeCounter(ttl_ms), "v long, degree long", "Update", "ProcessingTime" if ttl_ms else "None")


class IncrementalComponents:
    """Components of all edges so far, as batches come in.

    New edges are contracted by the labels so far; components are found on that small
    graph only; then labels are mapped. Labels are stored after each batch under its
    number, so that a batch that is run again gives the same result."""

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder, self.latest = spark, folder.rstrip("/"), None

    def labels(self) -> DataFrame | None:
        return None if self.latest is None else self.spark.read.schema("v long, comp long").parquet(self.latest)

    def __call__(self, batch: DataFrame, number: int) -> None:
        """For foreachBatch on a stream of (a, b)."""
        edges = batch.select("a", "b").where("a <> b").distinct()
        old = self.labels()
        if old is None:
            found = cc_pointer_jump(symmetric(edges)).frame.select("v", "comp") if not edges.isEmpty() else None
        elif edges.isEmpty():
            found = old
        else:
            a, b = old.select(F.col("v").alias("a"), F.col("comp").alias("ca")), old.select(F.col("v").alias("b"), F.col("comp").alias("cb"))
            met = edges.join(a, "a", "left").join(b, "b", "left").select("a", "b", F.coalesce("ca", "a").alias("ca"), F.coalesce("cb", "b").alias("cb"))
            small = symmetric(met.select("ca", "cb"), "ca", "cb")
            new = met.select(F.explode(F.array(F.struct(F.col("a").alias("v"), F.col("ca").alias("comp")), F.struct(F.col("b").alias("v"), F.col("cb").alias("comp")))).alias("x")).select("x.v", "x.comp").distinct()
            known = old.unionByName(new.join(old, "v", "left_anti"))
            found = known
            if not small.isEmpty():
                merged = cc_pointer_jump(small).frame.select(F.col("v").alias("comp"), F.col("comp").alias("to"))
                found = known.join(merged, "comp", "left").select("v", F.coalesce("to", "comp").alias("comp"))
        if found is not None:
            path = f"{self.folder}/labels-{number}"
            found.write.mode("overwrite").parquet(path)
            self.latest = path
