"""Token-id files: documents encoded by a word-level BPE file, in order of their ids,
entropy-coded by one shared frequency table in independent blocks.

Three passes, each over what the last one stored in the shared folder:
1. texts are dealt by ranges of doc_id, sorted, encoded, and stored as plain ids,
   some hundred thousand to a row;
2. one histogram over all ids (no larger than the vocabulary) gives the table, and
   the token totals of the ranges (as many numbers as partitions) give the starts;
3. every row becomes a block of the file; a reader needs the table and one block.

A null or empty text is a document of the end id alone. Documents of equal id follow
each other in the order of their texts within a range of ids; where a run of equal ids is
so long that it is cut into several ranges, range by range in the order they were read. A document is never cut, so a block is as
long as its longest document at least. An empty table gives no blocks.
"""

from __future__ import annotations

import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from loomgraph.llm import rans
from loomgraph.llm.common import SLICE_ROWS, id_and_text
from loomgraph.llm.word_bpe import chunk_encoder
from loomgraph.sources.session import scratch_root, ship

#: Tokens after which a block is closed; lanes of a block; steps between checkpoints; bits of the table.
BLOCK_TOKENS, LANES, EVERY, BITS = 1 << 19, 2048, 64, 18

_PLAIN = T.StructType(
    [
        T.StructField("part", T.IntegerType()),
        T.StructField("before", T.LongType()),
        T.StructField("n_tokens", T.LongType()),
        T.StructField("doc_ids", T.BinaryType()),
        T.StructField("lengths", T.BinaryType()),
        T.StructField("ids", T.BinaryType()),
    ]
)
_BLOCK = T.StructType(
    [T.StructField("start", T.LongType()), T.StructField("n_tokens", T.LongType()), T.StructField("n_docs", T.IntegerType()), T.StructField("block", T.BinaryType())]
)
READ = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("start", T.LongType()),
        T.StructField("n_tokens", T.LongType()),
        T.StructField("ids_crc32", T.LongType()),
    ]
)


def _arrow(schema: T.StructType) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema

    return to_arrow_schema(schema)


def _row(arrow: pa.Schema, *values) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([v], f.type) for v, f in zip(values, arrow, strict=True)], schema=arrow)


def _encode_plain(docs: DataFrame, path: str, end_id: int, block_tokens: int) -> DataFrame:
    arrow = _arrow(_PLAIN)

    def run(batches):
        encoder = chunk_encoder(path)
        kind = np.dtype("<u4")
        end, part, before = np.asarray([end_id], encoder.width).tobytes(), TaskContext.get().partitionId(), 0
        width = np.dtype(encoder.width).itemsize
        who, sizes, parts, held = [], [], [], 0

        def close():
            nonlocal who, sizes, parts, held, before
            ids = np.frombuffer(b"".join(parts), encoder.width)
            # a missing id is kept as the smallest number
            row = _row(arrow, part, before, held, np.asarray(who, "<i8").tobytes(), np.asarray(sizes, kind).tobytes(), ids.astype("<u4" if width == 4 else "<u2").tobytes())
            before += held
            who, sizes, parts, held = [], [], [], 0
            return row

        for batch in batches:
            for at in range(0, batch.num_rows, SLICE_ROWS):
                piece = batch.slice(at, SLICE_ROWS)
                names = piece.column(0).fill_null(-(1 << 63)).to_pylist()
                for name, ids in zip(names, encoder.encode(piece.column(1).to_pylist()), strict=True):
                    who.append(name)
                    parts.append(ids + end)
                    sizes.append(len(parts[-1]) // width)
                    held += sizes[-1]
                    if held >= block_tokens:
                        yield close()
        if who:
            yield close()

    ranged = docs.withColumn("_tie", F.monotonically_increasing_id()).repartitionByRange("doc_id", "_tie").sortWithinPartitions("doc_id", "text")
    return ranged.select("doc_id", "text").mapInArrow(run, _PLAIN)


def _histogram(plain: DataFrame, width: str) -> np.ndarray:
    """Counts of all ids over all rows; partial counts leave each task."""
    schema = T.StructType([T.StructField("id", T.IntegerType()), T.StructField("n", T.LongType())])
    arrow = _arrow(schema)

    def run(batches):
        counts = np.zeros(1, np.int64)
        for batch in batches:
            for raw in batch.column(0):
                found = np.bincount(np.frombuffer(raw.as_buffer(), width))
                if len(found) > len(counts):
                    counts = np.concatenate([counts, np.zeros(len(found) - len(counts), np.int64)])
                counts[: len(found)] += found
        seen = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(seen, pa.int32()), pa.array(counts[seen], pa.int64())], schema=arrow)

    rows = plain.select("ids").mapInArrow(run, schema).groupBy("id").agg(F.sum("n").alias("n")).collect()
    counts = np.zeros(max((r["id"] for r in rows), default=0) + 1, np.int64)
    for r in rows:
        counts[r["id"]] = r["n"]
    return counts


def write(docs: DataFrame, vocabulary: str, path: str, end_id: int = 2, block_tokens: int = BLOCK_TOKENS, lanes: int = LANES, every: int = EVERY, bits: int = BITS) -> str:
    """Write the files of all documents below ``path``; gives ``path`` back."""
    spark = ship(docs.sparkSession)
    width = chunk_encoder(vocabulary).width
    plain_at = f"{path}/plain"
    _encode_plain(id_and_text(docs), vocabulary, end_id, block_tokens).write.option("compression", "zstd").parquet(plain_at)
    plain = spark.read.schema(_PLAIN).parquet(plain_at)
    packed = rans.quantise(_histogram(plain, width), bits).astype("<u4").tobytes()
    totals = plain.groupBy("part").agg(F.sum("n_tokens").alias("n")).orderBy("part").collect()
    offsets, total = [], 0
    for r in totals:
        offsets.append((r["part"], total))
        total += r["n"]
    spark.createDataFrame([(bits, packed)], "bits int, frequencies binary").coalesce(1).write.parquet(f"{path}/table")
    arrow = _arrow(_BLOCK)

    def run(batches):
        t = rans.table(packed, bits)
        for batch in batches:
            for r in batch.to_pylist():
                who, sizes = np.frombuffer(r["doc_ids"], "<i8"), np.frombuffer(r["lengths"], "<u4")
                ids = np.frombuffer(r["ids"], width)
                yield _row(arrow, r["begin"] + r["before"], len(ids), len(who), rans.pack(who, sizes, ids, t, lanes, every))

    shift = F.broadcast(spark.createDataFrame(offsets, "part int, begin long"))
    plain.join(shift, "part").select("begin", "before", "doc_ids", "lengths", "ids").mapInArrow(run, _BLOCK).write.option("compression", "none").parquet(f"{path}/blocks")
    return path


def read(spark: SparkSession, path: str) -> DataFrame:
    """Decode the files: id, start, count and checksum of every document."""
    ship(spark)
    arrow = _arrow(READ)
    head = spark.read.parquet(f"{path}/table").first()
    bits, packed = head["bits"], bytes(head["frequencies"])

    def run(batches):
        t = rans.table(packed, bits)
        for batch in batches:
            for start, raw in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                block = rans.unpack(raw.as_buffer().to_pybytes(), t)
                ids = block.decode().astype("<u4")
                ends = np.cumsum(block.lengths, dtype=np.int64)
                begins = ends - block.lengths
                sums = [zlib.crc32(ids[b:e]) for b, e in zip(begins.tolist(), ends.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(block.doc_ids, pa.int64(), mask=block.doc_ids == -(1 << 63)),
                        pa.array(begins + start, pa.int64()),
                        pa.array(block.lengths.astype(np.int64), pa.int64()),
                        pa.array(sums, pa.int64()),
                    ],
                    schema=arrow,
                )

    return spark.read.schema(_BLOCK).parquet(f"{path}/blocks").select("start", "block").mapInArrow(run, READ)


def write_and_read(docs: DataFrame, vocabulary: str, end_id: int = 2) -> DataFrame:
    """Files of all documents in the shared folder, read back."""
    spark = docs.sparkSession
    return read(spark, write(docs, vocabulary, f"{scratch_root(spark).rstrip('/')}/tokens-{uuid.uuid4().hex}", end_id))
