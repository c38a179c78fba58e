"""Exact top-k inner products by an impact-ordered, score-at-a-time index.

Vectors are turned into whole numbers first. Rows are dealt into blocks by a hash of
their id; a block holds postings (component, row, value) grouped into segments by
quantised impact, the power of four above the size of the value, and within a segment
by component. Segments are processed by descending impact: each posting adds its value,
times the query's, to the partial score of its row. Components whose list in a segment
covers most rows are added as one matrix product, others posting by posting. What is still
unread of a row is bounded by the length of its unread part times that of the query, so
every row has a lower and an upper bound at any time.

A query stops only when the rows whose upper bound reaches the k-th best lower bound
are few; all other rows are proven out. The possible members are rescored exactly.
If no proof comes, all segments are read, which is exact as well.

Queries meet rows in blocks: pairs of a block of rows and a block of queries, each of
bounded size, joined by equal block numbers. The best k of each pair of blocks are
merged by a ranked window over the query.

Partial scores are doubles. They are exact while lengths of rows times lengths of queries
stay below 2**53; beyond that bounds are widened by what rounding may do, and members are
rescored with whole numbers of any size. A score that no long holds is cut to the nearest
long, and such scores are tied.

Vectors that are null or hold null or non-finite components (also after scaling), and rows
without an id, take no part. Vectors of unequal length are filled with zeros. Ties go to the
smaller id; a row never meets rows of its own id. An empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from loomgraph.sources.session import ship

#: Rows of a block, queries of a block, and queries handled at a time.
ROWS, QUERIES, BATCH = 4096, 8192, 256
#: Possible members for each wanted result below which rescoring begins.
FEW = 16
#: Share of a block's rows from which a list is added as a column of a matrix.
DENSE = 0.25
#: Length products from which doubles may round.
EXACT = 2.0**53

FOUND = "query_id long, vec_id long, score long"
READS = "query_id long, segments long, read long"


def scaled_vector(column: str, scale: int = 256) -> Column:
    """scale * x of every component; null if the vector takes no part."""
    x = F.transform(F.col(column), lambda c: F.lit(float(scale)) * c.cast("double"))
    return F.when(F.forall(x, lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) < F.lit(float("inf")))), x)


def _matrix(column: pa.ChunkedArray, dims: int | None = None) -> np.ndarray:
    """Rows of whole numbers, as doubles."""
    column = column.combine_chunks()
    lengths = np.diff(column.offsets.to_numpy())
    flat = np.floor(column.flatten().to_numpy(zero_copy_only=False))
    width = max(int(lengths.max(initial=0)), dims or 0)
    if len(lengths) and (lengths == width).all():
        return flat.reshape(len(lengths), width)
    out = np.zeros((len(lengths), width))
    out[np.arange(width) < lengths[:, None]] = flat
    return out


def _lengths(x: np.ndarray) -> np.ndarray:
    """Lengths of rows, not below the true ones."""
    most = np.abs(x).max(axis=1, initial=0.0)
    part = np.divide(x, most[:, None], out=np.zeros_like(x), where=most[:, None] > 0)
    return most * np.sqrt((part**2).sum(axis=1)) * (1 + 1e-12)


class Segments:
    """The postings of a block of rows, by descending quantised impact."""

    def __init__(self, x: np.ndarray):
        self.x, (n, dims) = x, x.shape
        impact = (np.frexp(np.abs(x))[1] + 1) // 2  # 0 for 0
        self.length = _lengths(x)
        self.parts: list[tuple] = []
        self.open: list[np.ndarray] = []
        unread = x.copy()
        for level in sorted(set(np.unique(impact[x != 0]).tolist()), reverse=True):
            here = (impact == level) & (x != 0)
            count = here.sum(axis=0)
            dense = np.flatnonzero(count >= max(1, DENSE * n))
            matrix = np.where(here[:, dense], x[:, dense], 0.0)
            lists = []
            for c in np.flatnonzero((count > 0) & (count < max(1, DENSE * n))):
                rows = np.flatnonzero(here[:, c])
                lists.append((int(c), rows, x[rows, c]))
            unread[here] = 0.0
            self.parts.append((dense, matrix, lists))
            self.open.append(_lengths(unread))
        self.last = len(self.parts) - 1

    def add(self, level: int, score: np.ndarray, q: np.ndarray) -> None:
        """A segment's postings, times the queries, onto scores (rows x queries)."""
        dense, matrix, lists = self.parts[level]
        if len(dense):
            score += matrix @ q[:, dense].T
        for c, rows, values in lists:
            score[rows] += values[:, None] * q[None, :, c]

    def search(self, q: np.ndarray, k: int, barred: np.ndarray, few: int = FEW) -> tuple[list[np.ndarray], np.ndarray]:
        """Possible members of the best k of every query, and segments that each read.

        ``barred`` tells for (query, row) pairs whether they may not be given.
        """
        n, read = len(self.x), np.zeros(len(q), np.int64)
        if n <= few * k or not self.parts:
            return [np.flatnonzero(~b) for b in barred], read
        length = _lengths(q)
        # what rounding may add to a score, none while all sums are whole doubles
        slack = np.where(length * self.length.max() < EXACT, 0.0, length * self.length.max() * 1e-12 * max(1, self.x.shape[1]))
        score = np.zeros((n, len(q)))
        out: list[np.ndarray] = [np.empty(0, np.int64)] * len(q)
        live = np.arange(len(q))
        for level, left in enumerate(self.open):
            self.add(level, score, q[live])
            read[live] += 1
            if level < self.last and left.mean() > 0.25 * self.length.mean():
                continue  # bounds this wide prove nothing yet
            gap = length[live, None] * left[None, :] + slack[live, None]
            now = score.T
            low = np.where(barred[live], -np.inf, now - gap)
            least = np.partition(low, n - k, axis=1)[:, n - k]
            possible = (now + gap >= least[:, None]) & ~barred[live]
            done = (possible.sum(axis=1) <= few * k) | (level == self.last)
            for at in np.flatnonzero(done):
                out[live[at]] = np.flatnonzero(possible[at])
            if done.any():
                live, score = live[~done], np.ascontiguousarray(score[:, ~done])
            if not len(live):
                break
        return out, read

    def rescored(self, query: np.ndarray, members: np.ndarray) -> list[int]:
        """Exact scores."""
        x = self.x[members]
        if len(members) and _lengths(query[None])[0] * self.length[members].max() >= EXACT:
            whole = [int(v) for v in query]
            return [sum(int(a) * b for a, b in zip(row, whole, strict=True)) for row in x]
        return (x @ query).astype(np.int64).tolist()


_LONG = 2**63 - 1


def _best(ids: np.ndarray, x: np.ndarray, q_ids: np.ndarray, q: np.ndarray, k: int) -> tuple[list[tuple], list[tuple]]:
    """((query, row, score) of the best k, (query, segments, segments read))."""
    segments, rows, reads = Segments(x), [], []
    for at in range(0, len(q), BATCH):
        part, names = q[at : at + BATCH], q_ids[at : at + BATCH]
        members, read = segments.search(part, k, names[:, None] == ids[None, :])
        reads += [(int(name), len(segments.parts), int(r)) for name, r in zip(names, read, strict=True)]
        for name, query, possible in zip(names, part, members, strict=True):
            scores = segments.rescored(query, possible)
            best = sorted(zip((-s for s in scores), ids[possible].tolist(), strict=True))[:k]
            rows += [(int(name), i, max(-_LONG - 1, min(_LONG, -s))) for s, i in best]
    return rows, reads


def top_k(vectors: DataFrame, is_query: Column, k: int = 5, id_col: str = "vec_id", column: str = "embedding", scale: int = 256, reads: bool = False) -> DataFrame:
    """(query_id, rank, vec_id, score) of the best k rows for each query; or, with ``reads``,
    (query_id, segments, read): how many segments all blocks have, and how many it read."""
    spark = ship(vectors.sparkSession)
    sound = (
        vectors.withColumn("__query", is_query)
        .select(F.col(id_col).cast("long").alias("vec_id"), scaled_vector(column, scale).alias("x"), F.col("__query").alias("is_query"))
        .where(F.col("x").isNotNull() & F.col("vec_id").isNotNull())
    )
    sizes = sound.agg(F.count("*").alias("n"), F.count_if("is_query").alias("q")).first()
    row_blocks, query_blocks = -(-max(sizes["n"], 1) // ROWS), -(-max(sizes["q"], 1) // QUERIES)

    def dealt(frame: DataFrame, own: str, blocks: int, other: str, copies: int, seed: int) -> DataFrame:
        number = F.pmod(F.xxhash64("vec_id", F.lit(seed)), F.lit(blocks)).cast("int")
        return frame.select("vec_id", "x", number.alias(own), F.explode(F.sequence(F.lit(0), F.lit(copies - 1))).alias(other))

    rows = dealt(sound, "rb", row_blocks, "qb", query_blocks, 1)
    queries = dealt(sound.where("is_query").dropDuplicates(["vec_id"]), "qb", query_blocks, "rb", row_blocks, 2).select("vec_id", "x", "rb", "qb")

    def pair(left: pa.Table, right: pa.Table) -> pa.Table:
        found: list[tuple] = []
        if left.num_rows and right.num_rows:
            q = _matrix(right.column("x"))
            x = _matrix(left.column("x"), q.shape[1])
            q = np.pad(q, ((0, 0), (0, x.shape[1] - q.shape[1])))
            found = _best(left.column("vec_id").to_numpy(), x, right.column("vec_id").to_numpy(), q, k)[1 if reads else 0]
        columns = list(zip(*found, strict=True)) if found else [[], [], []]
        return pa.table({f.split()[0]: pa.array(c, pa.int64()) for f, c in zip((READS if reads else FOUND).split(", "), columns, strict=True)})

    found = rows.groupBy("rb", "qb").cogroup(queries.groupBy("rb", "qb")).applyInArrow(pair, READS if reads else FOUND)
    if reads:
        return found.groupBy("query_id").agg(F.sum("segments").alias("segments"), F.sum("read").alias("read"))
    by = Window.partitionBy("query_id").orderBy(F.desc("score"), F.asc("vec_id"))
    return found.withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
