"""Functions for SQL: table functions, aggregates and attributes of vertices."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@F.udtf(returnType="lane int, u long")
class Lanes:
    """The neighbours of a row dealt to so many lanes."""

    def eval(self, nbrs: list, width: int) -> Iterator[tuple]:
        for at, u in enumerate(nbrs or []):
            yield at % width, u


@F.pandas_udf("array<double>")
def letter_values_udaf(x: pd.Series) -> list[float]:
    """Median and the quantiles at 1/4, 3/4, 1/8, 7/8 of a group."""
    clean = x.dropna().to_numpy(float)
    if not len(clean):
        return []
    return [float(q) for q in np.quantile(clean, [0.5, 0.25, 0.75, 0.125, 0.875])]


@F.udtf(returnType="src long, dst long")
class RmatEdges:
    """So many edges of a recursive quadrant draw (57, 19, 19, 5 in 100): directed, with
    repeats and loops, the same for the same seed. For edges beyond what one task makes,
    call it once for each of many seeds by a lateral join."""

    def eval(self, scale: int, edges: int, seed: int) -> Iterator[tuple]:
        rng = np.random.default_rng(seed)
        for begin in range(0, edges, 65_536):
            n = min(65_536, edges - begin)
            src, dst = np.zeros(n, np.int64), np.zeros(n, np.int64)
            for _ in range(scale):
                x = rng.random(n)
                src = 2 * src + (x >= 0.76)
                dst = 2 * dst + ((x >= 0.95) | ((x >= 0.57) & (x < 0.76)))
            yield from zip(src.tolist(), dst.tolist(), strict=True)


@F.udtf(returnType="v long, comp long")
class ComponentsOf:
    """Components of the edges (src, dst) of each partition of a table argument, by one
    forest in a task: for many small graphs side by side (PARTITION BY). A partition of more
    than ``MOST`` edges is refused; use ``connected_components`` for large graphs. Loops name
    a vertex; rows with a null end are left out."""

    MOST = 5_000_000

    def __init__(self):
        self.up, self.rows = {}, 0

    def _root(self, v: int) -> int:
        while (above := self.up.setdefault(v, v)) != v:
            self.up[v] = self.up[above]
            v = above
        return v

    def eval(self, row) -> None:
        if row["src"] is None or row["dst"] is None:
            return
        self.rows += 1
        if self.rows > self.MOST:
            raise ValueError("too many edges for one task")
        low, high = sorted((self._root(row["src"]), self._root(row["dst"])))
        self.up[high] = low

    def terminate(self) -> Iterator[tuple]:
        for v in list(self.up):
            yield v, self._root(v)


def register(spark: SparkSession) -> None:
    """Make them callable from SQL, and the generator readable."""
    from loomgraph.sources.generate import GraphGen

    spark.udtf.register("lanes", Lanes)
    spark.udtf.register("rmat_edges", RmatEdges)
    spark.udtf.register("components_of", ComponentsOf)
    spark.udf.register("letter_values", letter_values_udaf)
    spark.dataSource.register(GraphGen)


def degree_bucket(degree: Column) -> Column:
    """floor(log2(degree)); null for none."""
    return F.when(degree > 0, F.floor(F.log2(degree))).cast("int")


def geometric_mean(x: Column) -> Column:
    return F.exp(F.avg(F.log(x)))


def vertex_attributes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(v, kind, attrs) of customers, parts, nations and labelled documents."""
    from loomgraph.sources.tables import load

    def rows(name: str, v: str, kind: str, columns: list[str]) -> DataFrame:
        pairs = [x for c in columns for x in (F.lit(c), F.col(c).cast("string"))]
        return load(spark, sf_dir, name).select(F.col(v).cast("long").alias("v"), F.lit(kind).alias("kind"), F.create_map(*pairs).alias("attrs"))

    out = rows("nation", "n_nationkey", "nation", ["n_name"])
    for more in (("customer", "c_custkey", "customer", ["c_mktsegment"]), ("part", "p_partkey", "part", ["p_brand"]), ("labels", "doc_id", "document", ["quality", "toxic"])):
        out = out.unionByName(rows(*more))
    return out
