"""Rounds of graphs whose edges are too many to be kept as rows.

Edges are stored once in compressed arrays, some 3 to 6 bytes each, and dealt to parts by
the end that owns them: the sender in push styles, the receiver in pull styles. A part
numbers the other ends of its edges and keeps these numbers, sorted by owner. In a round a
worker meets the edges of a part with the values that it needs, and gives one combined
message for each receiver. Push: values lie beside the edges, messages move. Pull: each
value goes once to every part that has an edge from it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from loomgraph.plans.rounds import HASH_ROWS, LANES, scheduled
from loomgraph.plans.styles import StyleSpec
from loomgraph.sources.graphs import checked
from loomgraph.sources.session import durable, ship, sweep

#: Edges from which a graph is packed, and bytes of input files from which it is packed before it is counted.
LARGE_EDGES, LARGE_BYTES = 20_000_000, 100_000_000
#: Edges packed at once, edges of a part on average, edges that a worker unpacks at once.
PACK_EDGES, PART_EDGES, CHUNK_EDGES = 1_000_000, 6_000_000, 500_000
NEVER = np.iinfo(np.int64).max
_STORED = "n long, low long, high long, there long, back long, src binary, dst binary, w binary"
_SPLIT = "part int, owner binary, other binary, w binary"
_PART = "part int, seq int, low long, high long, owners binary, degrees binary, others binary, w binary"


def squeezed(x: np.ndarray) -> bytes:
    """Whole numbers as compressed planes of bytes."""
    kind = "<i4" if not len(x) or (x.min() >= -(1 << 31) and x.max() < 1 << 31) else "<i8"
    x = np.ascontiguousarray(x.astype(kind))
    planes = np.ascontiguousarray(x.view(np.uint8).reshape(-1, x.itemsize).T)
    return np.array([x.itemsize, len(x)], "<i8").tobytes() + pa.Codec("zstd", 1).compress(planes.tobytes(), asbytes=True)


def spread(body: bytes) -> np.ndarray:
    size, n = (int(x) for x in np.frombuffer(body[:16], "<i8"))
    planes = np.frombuffer(pa.Codec("zstd").decompress(body[16:], size * n, asbytes=True), np.uint8).reshape(size, n)
    return np.ascontiguousarray(planes.T).view(f"<i{size}").ravel()


def risen(x: np.ndarray) -> bytes:
    """Rising numbers as compressed differences."""
    return squeezed(np.concatenate([x[:1], np.diff(x)]).astype(np.int64))


def raised(body: bytes) -> np.ndarray:
    return np.cumsum(spread(body).astype(np.int64))


def bytes_read(df: DataFrame) -> int:
    """Bytes of the files that a table is made from; 0 where the plan can't tell."""
    leaves, total = df._jdf.queryExecution().optimizedPlan().collectLeaves(), 0
    for k in range(leaves.size()):
        size = int(leaves.apply(k).stats().sizeInBytes())
        total += size if size < 1 << 60 else 0
    return total


def _mixed(a: np.ndarray, b: np.ndarray) -> int:
    x = a.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) ^ b.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)
    return int(((x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) >> np.uint64(44)).sum())


def _distinct(x: np.ndarray) -> np.ndarray:
    x = np.sort(x)
    new = np.ones(len(x), bool)
    new[1:] = x[1:] != x[:-1]
    return x[new]


class Store:
    """All edges in the shared folder, packed as they come; what is known of them."""

    def __init__(self, edges: DataFrame, weights: bool):
        self.spark, self.weights = ship(edges.sparkSession), weights

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held, rows = [], 0

            def flush() -> pa.RecordBatch:
                src, dst, *w = (np.concatenate([h[k] for h in held]) for k in range(3 if weights else 2))
                order = np.argsort(src, kind="stable")
                src, dst = src[order], dst[order]
                values = [len(src), min(src[0], dst.min()), max(src[-1], dst.max()), _mixed(src, dst), _mixed(dst, src), risen(src), squeezed(dst), squeezed(w[0][order]) if w else b""]
                return pa.RecordBatch.from_arrays([pa.array([x], pa.binary() if k > 4 else pa.int64()) for k, x in enumerate(values)], ["n", "low", "high", "there", "back", "src", "dst", "w"])

            for batch in batches:
                if batch.num_rows:
                    held.append([batch.column(k).to_numpy() for k in range(batch.num_columns)])
                    rows += batch.num_rows
                if rows >= PACK_EDGES:
                    yield flush()
                    held, rows = [], 0
            if rows:
                yield flush()

        self.packs = durable(checked(edges).select("src", "dst", *(["w"] if weights else [])).mapInArrow(run, _STORED))
        sweep(self.spark)
        c = self.packs.agg(*(F.sum(x).alias(x) for x in ("n", "there", "back")), F.min("low").alias("low"), F.max("high").alias("high")).first()
        self.rows, self.symmetric, self.low, self.high = c["n"] or 0, c["there"] == c["back"], c["low"] or 0, c["high"] or 0

    def frame(self) -> DataFrame:
        """(src, dst, w), with a weight of 1 where none was read."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for src, dst, w in _unpacked(batches):
                w = np.ones(len(src), np.int64) if w is None else w
                for at in range(0, len(src), 100_000):
                    yield pa.RecordBatch.from_arrays([pa.array(x[at : at + 100_000], pa.int64()) for x in (src, dst, w)], ["src", "dst", "w"])

        return self.packs.select("src", "dst", "w").mapInArrow(run, "src long, dst long, w long")

    def both_ways(self) -> Store:
        """With the other direction of every edge, where some lack it."""
        if self.symmetric:
            return self
        edges = self.frame()
        return Store(edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")), self.weights)


def _unpacked(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray | None]]:
    for batch in batches:
        for src, dst, w in zip(*(batch.column(k) for k in range(3)), strict=True):
            body = w.as_py()
            yield raised(src.as_py()), spread(dst.as_py()), spread(body) if body else None


def large(edges: DataFrame, weights: bool) -> tuple[Store | None, DataFrame]:
    """A store if the graph is large, and the edges to go on with otherwise. Small inputs are left
    as they are: how many edges they give is told when they are counted."""
    if bytes_read(edges) <= LARGE_BYTES:
        return None, edges
    store = Store(edges, weights)
    return (store, edges) if store.rows > LARGE_EDGES else (None, store.frame())


class Parts:
    """A store's edges dealt to parts."""

    def __init__(self, store: Store, spec: StyleSpec, part_edges: int | None = None):
        self.spark, self.store, self.spec, self.held = store.spark, store, spec, []
        self.push, self.rows, self.symmetric, self.keys = spec.flow != "pull", store.rows, store.symmetric, ["v"]
        self.tasks = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        self.parts = max(1, -(-store.rows // (part_edges or PART_EDGES)), spec.closure_parts or 0)
        self.labels = self._labels()
        self._mirrors = None
        # by sender: known from the receivers' edges only if each goes both ways
        self._out = durable(self._out_degrees()) if not self.push and not self.symmetric else None
        with scheduled(self.spark, StyleSpec()):
            self.edges = self._dealt()
        store.packs = None  # the stored edges may go
        sweep(self.spark)

    def keep(self, df: DataFrame) -> DataFrame:
        out = df.persist(StorageLevel.MEMORY_AND_DISK)
        self.held.append(out)
        return out

    def release(self) -> None:
        for df in self.held:
            df.unpersist(blocking=False)
        self.held = []

    def _labels(self) -> list[int]:
        """A name for each part, so that by its hash each lies in a partition of its own."""
        found, tried = {}, 64 * self.parts
        while len(found) < self.parts:
            slot = F.pmod(F.hash(F.col("id").cast("int")), F.lit(self.parts))
            found = {r["s"]: r["id"] for r in self.spark.range(tried).groupBy(slot.alias("s")).agg(F.min("id").alias("id")).collect()}
            tried *= 4
        return [found[k] for k in range(self.parts)]

    def part(self, v: str) -> Column:
        """The name of a vertex's part: by a range of ids, ids in turn, or scattered."""
        if self.spec.layout == "blocked":
            slot = f"least(({v} - {self.store.low}L) div {self._width()}L, {self.parts - 1}L)"
        elif self.spec.layout == "cyclic":
            slot = f"pmod({v}, {self.parts}L)"
        else:
            slot = f"pmod(pmod(pmod({v}, 2147483629L) * 48271L, 2147483647L), {self.parts}L)"
        return F.expr(f"element_at(array({', '.join(map(str, self.labels))}), CAST({slot} AS INT) + 1)")

    def _width(self) -> int:
        return max(1, -(-(self.store.high - self.store.low + 1) // self.parts))

    def cutter(self) -> Callable[[np.ndarray], Iterator[tuple[int, np.ndarray]]]:
        """For workers: the places of ids by part, in their order, each with the part's name."""
        parts, labels, layout, low, width = self.parts, np.asarray(self.labels), self.spec.layout, self.store.low, self._width()

        def cut(v: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
            if layout == "blocked":
                slot = np.minimum((v - low) // width, parts - 1)
            elif layout == "cyclic":
                slot = v % parts
            else:
                slot = (v % 2147483629) * 48271 % 2147483647 % parts
            order = np.argsort(slot.astype(np.int16 if parts < 1 << 15 else np.int64), kind="stable")
            slot = slot[order]
            cuts = np.append(np.flatnonzero(np.concatenate([[True], slot[1:] != slot[:-1]])), len(slot)) if len(v) else np.zeros(1, int)
            for x, y in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                yield int(labels[slot[x]]), order[x:y]

        return cut

    def _dealt(self) -> DataFrame:
        cut, push = self.cutter(), self.push
        chunk, most = CHUNK_EDGES, PART_EDGES

        def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for src, dst, w in _unpacked(batches):
                owner, other = (src, dst) if push else (dst.astype(np.int64), src)
                for part, at in cut(owner):
                    yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), *(pa.array([b], pa.binary()) for b in (squeezed(owner[at]), squeezed(other[at]), b"" if w is None else squeezed(w[at])))], ["part", "owner", "other", "w"])

        def merged(part: int, seq: int, own: list[list[bytes]]) -> Iterator[pa.RecordBatch]:
            """A run of edges of a part: the row of its other ends' ids, then its edges."""

            def row(seq, first, last, *bodies):
                return pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([seq], pa.int32()), pa.array([first], pa.int64()), pa.array([last], pa.int64()), *(pa.array([b], pa.binary()) for b in bodies)], ["part", "seq", "low", "high", "owners", "degrees", "others", "w"])

            other = np.concatenate([spread(x[1]) for x in own])
            ids = _distinct(other)
            yield row(seq, 0, 0, b"", b"", risen(ids), b"")
            other = np.searchsorted(ids, other)
            owner = np.concatenate([spread(x[0]) for x in own])
            heads = _distinct(owner)
            key = np.searchsorted(heads, owner) * len(ids) + other
            del owner, other
            if own[0][2]:
                order = np.argsort(key)
                w = np.concatenate([spread(x[2]) for x in own])[order]
                key = key[order]
                del order
            else:
                w = None
                key.sort()
            for at in range(0, len(key), chunk):
                k = key[at : at + chunk]
                head, to = k // len(ids), k % len(ids)
                starts = np.flatnonzero(np.concatenate([[True], head[1:] != head[:-1]]))
                owners = heads[head[starts]].astype(np.int64)
                seq += 1
                yield row(seq, owners[0], owners[-1], risen(owners), squeezed(np.diff(np.append(starts, len(k)))), squeezed(to), b"" if w is None else squeezed(w[at : at + chunk]))

        def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held: dict[int, list[list[bytes]]] = {}
            rows: dict[int, int] = {}
            seqs: dict[int, int] = {}

            def flush(p: int) -> Iterator[pa.RecordBatch]:
                for out in merged(p, seqs.get(p, 0), held.pop(p)):
                    seqs[p] = seqs.get(p, 0) + 1
                    yield out
                rows.pop(p)

            for batch in batches:
                for p, *bodies in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                    held.setdefault(p, []).append(bodies)
                    rows[p] = rows.get(p, 0) + int(np.frombuffer(bodies[0][8:16], "<i8")[0])
                    # a part that a vertex of very many edges has made long comes in several runs
                    if rows[p] >= 1.5 * most:
                        yield from flush(p)
            for p in list(held):
                yield from flush(p)

        dealt = self.store.packs.select("src", "dst", "w").mapInArrow(split, _SPLIT).repartition(self.parts, "part").mapInArrow(merge, _PART)
        if self.spec.residency == "nonpersistent":
            out = durable(dealt)  # dealt anew in each round
        else:
            out = self.keep(durable(dealt.repartition(self.parts, "part").sortWithinPartitions("part", "seq")))
        return out

    def dealt(self, df: DataFrame) -> DataFrame:
        return df.repartition(self.tasks, "v")

    def beside(self, state: DataFrame, other: DataFrame, rows: int, how: str = "left") -> DataFrame:
        """Join of a state with a table that has each vertex at most once; the state stays."""
        return state.join(other.hint("shuffle_hash" if rows <= HASH_ROWS * self.tasks else "merge"), "v", how)

    def _out_degrees(self) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for src, _, _ in _unpacked(batches):
                v, n = np.unique(src, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(v), pa.array(n)], ["v", "deg"])

        return self.store.packs.select("src", "dst", "w").mapInArrow(run, "v long, deg long").groupBy("v").agg(F.sum("deg").alias("deg"))

    def degrees(self) -> DataFrame:
        """(v, deg) of all senders."""
        return self._out if self._out is not None else self._owned()

    def _owned(self) -> DataFrame:
        """(v, deg) of all owners."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for owners, degrees in zip(batch.column(0), batch.column(1), strict=True):
                    yield pa.RecordBatch.from_arrays([pa.array(raised(owners.as_py())), pa.array(spread(degrees.as_py()), pa.int64())], ["v", "deg"])

        return self.edges.where("length(owners) > 0").select("owners", "degrees").mapInArrow(run, "v long, deg long").groupBy("v").agg(F.sum("deg").alias("deg"))

    def _others(self) -> DataFrame:
        """(part, v): the other ends that each part has."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for part, ids in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                    v = raised(ids.as_py())
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(v), part, np.int32)), pa.array(v)], ["part", "v"])

        return self.edges.where("length(owners) = 0").select("part", "others").mapInArrow(run, "part int, v long")

    def vertices(self, more: DataFrame | None = None) -> DataFrame:
        """(v): all ends of edges, and more."""
        v = self._owned().select("v")
        if self.store.symmetric and more is None:
            return v
        if not self.store.symmetric:
            v = v.unionByName(self._others().select("v"))
        if more is not None:
            v = v.unionByName(more.select(F.col("v").cast("long").alias("v")).where("v is not null"))
        return v.distinct()

    def _asked(self) -> DataFrame:
        """(part, to, ids): the ids of a part that another part has as other ends."""
        if self._mirrors is None:
            cut = self.cutter()

            def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
                for batch in batches:
                    for to, body in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                        v = raised(body.as_py())
                        for part, at in cut(v):
                            yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([to], pa.int32()), pa.array([risen(v[at])], pa.binary())], ["part", "to", "ids"])

            found = self.edges.where("length(owners) = 0").select("part", "others").mapInArrow(run, "part int, to int, ids binary")
            self._mirrors = durable(found.repartition(self.parts, "part").sortWithinPartitions("part"))
            if self.spec.residency != "nonpersistent":
                self._mirrors = self.keep(self._mirrors)
        return self._mirrors

    def shipped(self, values: DataFrame, own: str | None = None) -> DataFrame:
        """(part, own, v, c0, c1 ...): values (v, ...), packed, for each part in which v is an
        other end; and those for which the column ``own`` holds, for the part of v itself."""
        cols = [c for c in values.columns if c != "v"]

        def give(left: pa.Table, right: pa.Table) -> pa.Table:
            v, *x = (right.column(c).to_numpy(zero_copy_only=False) for c in ("v", *cols))
            order = np.argsort(v)
            v, x = v[order], [(c.view(np.int64) if c.dtype == np.float64 else c.astype(np.int64))[order] for c in x]
            out = []
            for to, body in zip(left.column("to").to_pylist(), left.column("ids"), strict=True):
                at, here = found(v, raised(body.as_py()))
                at = at[here]
                if len(at):
                    out.append((to, False, risen(v[at]), *(squeezed(c[at]) for c in x)))
            if own is not None and len(at := np.flatnonzero(x[cols.index(own)])):
                out.append((right.column("part")[0].as_py(), True, risen(v[at]), *(squeezed(c[at]) for c in x)))
            kinds = (pa.int32(), pa.bool_(), *[pa.binary()] * (1 + len(cols)))
            return pa.table([pa.array([o[k] for o in out], kind) for k, kind in enumerate(kinds)], names)

        names = ["part", "own", "v", *(f"c{k}" for k in range(len(cols)))]
        schema = ", ".join(["part int", "own boolean", "v binary", *(f"{c} binary" for c in names[3:])])
        asked = self._asked() if self.spec.residency != "nonpersistent" else self._asked().repartition(self.parts, "part")
        return asked.groupBy("part").cogroup(self.at_home(values).repartition(self.parts, "part").groupBy("part")).applyInArrow(give, schema)

    def at_home(self, values: DataFrame) -> DataFrame:
        """(part, v, ...): values (v, ...) in the part of v."""
        return values.select(self.part("v").alias("part"), *values.columns)

    def meet(self, values: DataFrame, work: Callable[[list, pa.Table], pa.Table], schema: str) -> DataFrame:
        """What ``work`` makes of each part's edges and its values (part, v, ...)."""

        def run(left: pa.Table, right: pa.Table) -> pa.Table:
            return work(left.sort_by("seq"), right)

        own = self.edges if self.spec.residency != "nonpersistent" else self.edges.repartition(self.parts, "part")
        return own.groupBy("part").cogroup(values.repartition(self.parts, "part").groupBy("part")).applyInArrow(run, schema)

    def exchange(self, values: DataFrame, sends: int, work: Callable[[pa.Table, pa.Table], list[np.ndarray]], merge: Callable[[list[np.ndarray]], list[np.ndarray]], schema: str) -> DataFrame:
        """What ``merge`` makes of the messages (v, ...), of so many columns, that go to the vertices of a part, once
        ``work`` has made them in all parts. Messages travel packed: as rows they cost more than the edges."""
        cut, names = self.cutter(), [x.split()[0] for x in schema.split(", ")]
        kinds = [{"long": pa.int64(), "double": pa.float64(), "boolean": pa.bool_()}[x.split()[1]] for x in schema.split(", ")]

        def send(rows: pa.Table, right: pa.Table) -> pa.Table:
            v, *x = work(rows, right)
            out = [(part, *(squeezed(c[at]) for c in (v, *x))) for part, at in cut(v)]
            return pa.table([pa.array([o[k] for o in out], pa.binary() if k else pa.int32()) for k in range(2 + len(x))], ["part", *(f"c{k}" for k in range(1 + len(x)))])

        def receive(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held: list[list[np.ndarray]] = []
            for batch in batches:
                for row in zip(*batch.columns, strict=True):
                    held.append([spread(c.as_py()) for c in row])
            if held:
                out = merge([np.concatenate([h[k] for h in held]).astype(np.int64) for k in range(len(held[0]))])
                for at in range(0, len(out[0]), 100_000):
                    yield pa.RecordBatch.from_arrays([pa.array(c[at : at + 100_000], kind, mask=(c == NEVER)[at : at + 100_000]) for c, kind in zip(out, kinds, strict=True)], names)

        cols = [f"c{k}" for k in range(sends)]
        sent = self.meet(values, send, ", ".join(["part int", *(f"{c} binary" for c in cols)]))
        return sent.repartition(self.parts, "part").select(*cols).mapInArrow(receive, schema)


def opened(right: pa.Table, columns: int) -> Iterator[tuple[bool, list[np.ndarray]]]:
    """Values as they were shipped: whether they are the part's own, and (v, ...)."""
    for k in range(right.num_rows):
        yield right.column("own")[k].as_py(), [raised(right.column("v")[k].as_py()), *(spread(right.column(f"c{c}")[k].as_py()).astype(np.int64) for c in range(columns))]


def runs(rows: pa.Table) -> Iterator[tuple[np.ndarray, list[int]]]:
    """The other ends' ids of each run of a part, and its rows of edges."""
    heads = [k for k in range(rows.num_rows) if not len(rows.column("owners")[k].as_py())]
    for k, stop in zip(heads, [*heads[1:], rows.num_rows], strict=True):
        yield raised(rows.column("others")[k].as_py()), list(range(k + 1, stop))


def edges_of(rows: pa.Table, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray | None]:
    """(owners, degrees, places of the other ends, weights) of a row."""
    owners, degrees, others, w = (rows.column(c)[k].as_py() for c in ("owners", "degrees", "others", "w"))
    return raised(owners), spread(degrees), spread(others), spread(w).astype(np.int64) if w else None


def found(ids: np.ndarray, asked: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places among sorted ids, and whether the ids asked for are there."""
    at = np.minimum(np.searchsorted(ids, asked), max(len(ids) - 1, 0))
    return at, ids[at] == asked if len(ids) else np.zeros(len(asked), bool)


def in_lanes(to: np.ndarray, via: np.ndarray, x: np.ndarray, granularity: str | None, combine: np.ufunc) -> tuple[np.ndarray, np.ndarray]:
    """(receivers, values) after each lane of a receiver has merged its own; all as they are
    where a receiver has one lane."""
    many = LANES[granularity]
    if many == 1 or not len(to):
        return to, x
    key = to.astype(np.int64) * many + (via.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(40)).astype(np.int64) % many
    order = np.argsort(key)
    key = key[order]
    starts = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    return key[starts] // many, combine.reduceat(x[order], starts)


def _summed(v: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.argsort(v, kind="stable")
    v, x = v[order], x[order]
    starts = np.flatnonzero(np.concatenate([[True], v[1:] != v[:-1]])) if len(v) else np.zeros(0, np.int64)
    return v[starts], np.add.reduceat(x, starts) if len(v) else x


def sums(parts: Parts, values: DataFrame, kind: str) -> DataFrame:
    """(v, got): the sum of values (v, x) that come to each vertex."""
    push, lane = parts.push, parts.spec.granularity
    dtype = np.int64 if kind == "long" else np.float64

    def work(rows: pa.Table, right: pa.Table) -> list[np.ndarray]:
        out = []
        if push:
            ids, x = right.column("v").to_numpy(), right.column("x").to_numpy()
            order = np.argsort(ids)
            ids, x = ids[order], x[order]
        for others, at in runs(rows):
            if push:
                total = np.zeros(len(others), dtype)
                for k in at:
                    owners, degrees, to, _ = edges_of(rows, k)
                    place, here = found(ids, owners)
                    share = np.repeat(np.where(here, x[place], 0) if len(ids) else np.zeros(len(owners), dtype), degrees)
                    np.add.at(total, *in_lanes(to, np.repeat(owners, degrees), share, lane, np.add))
                out.append((others, total))
                continue
            held = np.zeros(len(others), dtype)
            for _, (ids, x) in opened(right, 1):
                place, here = found(others, ids)
                held[place[here]] = x.view(dtype)[here]
            for k in at:
                owners, degrees, to, _ = edges_of(rows, k)
                if LANES[lane] == 1:
                    out.append((owners, np.add.reduceat(held[to], np.cumsum(degrees) - degrees)))
                    continue
                total = np.zeros(len(owners), dtype)
                np.add.at(total, *in_lanes(np.repeat(np.arange(len(owners)), degrees), others[to], held[to], lane, np.add))
                out.append((owners, total))
        v, got = (np.concatenate([o[k] for o in out]) for k in (0, 1)) if out else (np.zeros(0, np.int64), np.zeros(0, dtype))
        return [v[got != 0], got[got != 0].view(np.int64)]

    def merge(columns: list[np.ndarray]) -> list[np.ndarray]:
        return list(_summed(columns[0], columns[1].view(dtype)))

    return parts.exchange(parts.at_home(values) if push else parts.shipped(values), 2, work, merge, f"v long, got {kind}")
