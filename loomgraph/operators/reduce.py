"""A global sum in six styles.

Three send values to a total in different numbers of steps, three differ in who may
write the total. ``tree`` and ``clause`` are the ones to use; the others are kept for
comparison. The two that read all rows in one task read sums of runs of rows in it where
there are more than a limit.
"""

from __future__ import annotations

import math

import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Values that the single task of two styles reads, at most; of more rows, runs of so many
#: (a power of two) are summed where they lie.
SERIAL_ROWS, RUN_BITS = 50_000_000, 12


def scalar_sum(df: DataFrame, column: str, style: str = "clause") -> int | float:
    """Sum of a column; 0 for no rows. Whole numbers are summed as DECIMAL(38,0)."""
    whole = dict(df.dtypes)[column] not in ("double", "float")
    value = F.col(column).cast("decimal(38,0)" if whole else "double").alias("x")
    if style in ("global", "critical"):
        # counted and read: the plan below runs once
        held = df.select(column).persist(StorageLevel.MEMORY_AND_DISK)
        try:
            rows = held.select(value)
            return _total(_runs(rows) if held.count() > SERIAL_ROWS else rows, style, whole)
        finally:
            held.unpersist(blocking=False)
    return _total(df.select(value), style, whole)


def _runs(rows: DataFrame) -> DataFrame:
    """A sum for each run of rows of a partition."""
    run = F.call_function("shiftright", F.monotonically_increasing_id(), F.lit(RUN_BITS))
    return rows.groupBy(run.alias("run")).agg(F.sum("x").alias("x")).select("x")


def _total(rows: DataFrame, style: str, whole: bool) -> int | float:
    if style == "clause":
        out = rows.agg(F.sum("x")).first()[0]
    elif style == "global":
        out = rows.repartition(1).agg(F.sum("x")).first()[0]
    elif style == "block":
        out = rows.groupBy(F.spark_partition_id().alias("p")).agg(F.sum("x").alias("x")).agg(F.sum("x")).first()[0]
    elif style == "tree":
        width = max(1, math.isqrt(rows.rdd.getNumPartitions()))
        parts = rows.groupBy(F.spark_partition_id().alias("p")).agg(F.sum("x").alias("x"))
        out = parts.groupBy(F.pmod("p", F.lit(width)).alias("q")).agg(F.sum("x").alias("x")).agg(F.sum("x")).first()[0]
    elif style == "atomic":
        total = rows.sparkSession.sparkContext.accumulator(0 if whole else 0.0)

        def add(part):
            for row in part:
                total.add((int if whole else float)(row[0] or 0))

        rows.rdd.foreachPartition(add)
        out = total.value
    elif style == "critical":
        kind = pa.decimal128(38, 0) if whole else pa.float64()

        def fold(batches):
            import decimal

            held = decimal.Decimal(0) if whole else 0.0
            for batch in batches:
                for x in batch.column(0).to_pylist():
                    held += x if x is not None else 0
            yield pa.RecordBatch.from_arrays([pa.array([held], kind)], ["x"])

        out = rows.coalesce(1).mapInArrow(fold, "x decimal(38,0)" if whole else "x double").agg(F.sum("x")).first()[0]
    else:
        raise ValueError(f"unknown sum style {style}")
    return (int if whole else float)(out or 0)
