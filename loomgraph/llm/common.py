"""Shared pieces of the corpus operators."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from loomgraph.sources.session import ship

#: Texts handed to Python code at a time, whatever the Arrow batch holds.
SLICE_ROWS = 512


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The documents table below ``sf_dir``."""
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def id_and_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the two columns that text operators read; a null text is empty.

    Everything else is pruned here, so other columns of any name do no harm.
    """
    return docs.select(
        F.col(id_col).cast("long").alias("doc_id"),
        F.coalesce(F.col(text_col), F.lit("")).alias("text"),
    )


def map_texts(
    docs: DataFrame,
    schema: T.StructType,
    work: Callable[[list, list[str]], dict[str, list]],
) -> DataFrame:
    """Apply ``work(ids, texts) -> columns`` to slices of (doc_id, text) rows.

    One narrow Arrow pass over the input partitions: no shuffle, and a task holds
    one Arrow batch and one slice of results.
    """
    ship(docs.sparkSession)
    from pyspark.sql.pandas.types import to_arrow_schema

    arrow = to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE_ROWS):
                part = batch.slice(at, SLICE_ROWS)
                ids, texts = part.column(0), part.column(1).to_pylist()
                columns = work(ids, texts)
                yield pa.RecordBatch.from_arrays(
                    [
                        columns[f.name] if isinstance(columns[f.name], pa.Array) else pa.array(columns[f.name], f.type)
                        for f in arrow
                    ],
                    schema=arrow,
                )

    return docs.mapInArrow(run, schema)
