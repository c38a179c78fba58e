"""Reproducible shuffle into shards: a keyed permutation of global row numbers.

Rows get gapless numbers in the order of their keys. A number is permuted by a
Feistel network over a rectangle a x b that just covers the count n; numbers that
fall outside walk on along their cycle until they are inside. Shard and slot are
remainder and quotient of the permuted number, so that they can be computed for
any row, and the row for any slot, without a table.

Law of the sizes: ``rows``; the counts of two shards differ by one at most. Nulls
sort first and get numbers like other rows; rows that are equal in all keys take
neighbouring numbers in either order. An empty table gives no rows.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from loomgraph.sources.session import durable, ship

ROUNDS = 6
_MASK = (1 << 64) - 1
_SEQ_BITS = 33  # of monotonically_increasing_id: rows of a partition


def _mix(v: np.ndarray, key: int) -> np.ndarray:
    """A 64-bit finaliser of v and a round's key."""
    v = v + np.uint64(key)
    v = (v ^ (v >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    v = (v ^ (v >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return v ^ (v >> np.uint64(31))


def _keys(key: int) -> list[int]:
    return [(key * 0x9E3779B97F4A7C15 + (r + 1) * 0xD1B54A32D192ED03) & _MASK for r in range(ROUNDS)]


def _sides(n: int) -> tuple[int, int]:
    a = max(1, math.isqrt(max(n - 1, 0)) + 1)
    return a, max(1, -(-n // a))


def _once(x: np.ndarray, n: int, key: int, back: bool) -> np.ndarray:
    a, b = (np.uint64(s) for s in _sides(n))
    left, right = x // b, x % b
    for r, k in reversed(list(enumerate(_keys(key)))) if back else enumerate(_keys(key)):
        if r % 2:
            step = _mix(left, k) % b
            right = (right + (b - step if back else step)) % b
        else:
            step = _mix(right, k) % a
            left = (left + (a - step if back else step)) % a
    return left * b + right


def permute(rows, n: int, key: int, back: bool = False) -> np.ndarray:
    """The permutation of range(n) under a key, or its inverse, by cycle walking."""
    x = np.asarray(rows, np.uint64)
    with np.errstate(over="ignore"):
        x = _once(x, n, key, back)
        while (out := np.flatnonzero(x >= np.uint64(n))).size:
            x[out] = _once(x[out], n, key, back)
    return x.astype(np.int64)


def locate(row: int, n: int, shards: int, key: int) -> tuple[int, int]:
    """(shard, slot) of a row number."""
    at = int(permute([row], n, key)[0])
    return at % shards, at // shards


def row_at(shard: int, slot: int, n: int, shards: int, key: int) -> int:
    """The row number in a slot of a shard."""
    return int(permute([slot * shards + shard], n, key, back=True)[0])


def numbered(df: DataFrame, keys: list[str]) -> tuple[DataFrame, int]:
    """``df`` with a gapless ``row_no`` in the order of ``keys``, and the row count. A column
    of that name is replaced; names with two underscores in front are the operator's own.

    A range shuffle orders the rows; a count for each range, summed on the driver
    (as many numbers as partitions), shifts the numbers within it. A last key of the
    scan's own row ids splits even a run of equal keys.
    """
    spark = df.sparkSession
    # repartitionByRange samples its input, and sorted ranges must be the same in
    # both later reads, so they are checkpointed
    ranged = durable(
        df.withColumn("__tie", F.monotonically_increasing_id())
        .repartitionByRange(*keys, "__tie")
        .sortWithinPartitions(*keys, "__tie")
        .drop("__tie")
        .withColumn("__seq", F.monotonically_increasing_id())
    )
    counts = ranged.groupBy(F.shiftright("__seq", _SEQ_BITS).alias("__part")).count().orderBy("__part").collect()
    offsets, n = [], 0
    for row in counts:
        offsets.append((row["__part"], n))
        n += row["count"]
    shift = F.broadcast(spark.createDataFrame(offsets, "__part long, __before long"))
    out = (
        ranged.withColumn("__part", F.shiftright("__seq", _SEQ_BITS))
        .join(shift, "__part")
        .withColumn("row_no", F.col("__before") + F.col("__seq").bitwiseAND((1 << _SEQ_BITS) - 1))
        .drop("__part", "__before", "__seq")
    )
    return out, n


def deal(df: DataFrame, keys: list[str], shards: int, key: int) -> DataFrame:
    """``df`` with ``row_no``, ``shard`` and ``slot``; columns of these names are replaced."""
    ship(df.sparkSession)
    rows, n = numbered(df, keys)

    @F.arrow_udf("long")
    def shuffled(numbers: pa.Array) -> pa.Array:
        return pa.array(permute(numbers.to_numpy(), n, key), pa.int64())

    return (
        rows.withColumn("__at", shuffled("row_no"))
        .withColumn("shard", F.pmod("__at", F.lit(shards)).cast("int"))
        .withColumn("slot", F.expr(f"__at div {shards}"))
        .drop("__at")
    )


def shard_documents(docs: DataFrame, shards: int = 8, key: int = 20_240_607) -> DataFrame:
    """Size, checksum, shard and slot of every document.

    Text is reduced to its size and checksum in the scan; only numbers are shuffled.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    small = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        (F.octet_length(text) + 1).cast("long").alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
    )
    return deal(small, ["doc_id", "size", "text_crc32"], shards, key).select(
        "doc_id",
        "size",
        "text_crc32",
        F.lit("rows").alias("law"),
        "shard",
        "slot",
        F.lit(None).cast("int").alias("grown_shard"),
    )
