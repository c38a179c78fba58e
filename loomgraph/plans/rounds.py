"""What the rounds of all algorithms share: layout, residency, commits, schedule.

Edges are dealt once. In push styles they lie beside the state of their senders: a round
joins them without any exchange, and only the combined messages move. In pull styles they
lie by receiver, and the values of the senders come to them: as a broadcast while they
are few, else each value once to every part that has an edge from it. Vertices of very
many edges (hubs) have theirs spread evenly; the list of hubs is bounded and broadcast.
"""

from __future__ import annotations

import contextlib
from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from loomgraph.plans.styles import StyleSpec
from loomgraph.sources.graphs import checked
from loomgraph.sources.session import durable

LANES = {None: 1, "thread": 1, "warp": 32, "block": 512}
#: Neighbours in one adjacency row, at most; hubs take several rows.
CHUNK = 4096
#: Rows of a table that is broadcast in a round, at most; larger ones shuffle.
BROADCAST_ROWS = 200_000
#: Edges for which a graph gets one more partition, up to the session's number of them.
EDGES_PER_PART = 60_000
#: A vertex is a hub beyond so many edges and beyond this share of all edges, so that there
#: are at most 65,536 hubs whatever the graph.
HUB_EDGES, HUB_SHARE = 100_000, 1 / 65_536
#: Rows of a partition that a join holds as a hash table, at most; above, it sorts.
HASH_ROWS = 2_000_000


@dataclass
class RoundStat:
    """Counts of one round."""

    round: int
    frontier_rows: int
    relaxations: int
    improved: int
    lost: int = 0


@dataclass
class Result:
    """A result table and what its rounds did."""

    frame: DataFrame
    rounds: list[RoundStat] = field(default_factory=list)

    def stats(self) -> DataFrame:
        spark = self.frame.sparkSession
        rows = [(r.round, r.frontier_rows, r.relaxations, r.improved, r.lost) for r in self.rounds]
        return spark.createDataFrame(rows, "round int, frontier_rows long, relaxations long, improved long, lost long")


@contextlib.contextmanager
def scheduled(spark: SparkSession, spec: StyleSpec, parts: int | None = None):
    """Static schedule: plans are fixed before they run, so kept tables tell how they are
    dealt and stay in place. Dynamic: Spark re-plans as it runs and joins deal anew.

    A table dealt by part of a join's keys counts as dealt. Only while the rounds run; the
    session's own settings come back afterwards."""
    wanted = {"spark.sql.requireAllClusterKeysForCoPartition": "false", "spark.sql.adaptive.enabled": "true" if spec.schedule == "dynamic" else "false"}
    if parts is not None:
        wanted["spark.sql.shuffle.partitions"] = str(parts)
    was = {key: spark.conf.get(key, None) for key in wanted}
    try:
        for key, value in wanted.items():
            spark.conf.set(key, value)
        yield
    finally:
        for key, value in was.items():
            if value is None:
                spark.conf.unset(key)
            else:
                spark.conf.set(key, value)


def lanes(via: str, spec: StyleSpec) -> Column:
    """The lane of a message: which of the workers that share a vertex merges it."""
    return F.pmod(F.xxhash64(via), F.lit(LANES[spec.granularity]))


class Graph:
    """Edges dealt for the rounds of one run; ``release`` frees what they hold.

    Loops and edges with a null end are left out. Where an undirected method meets a table
    that lacks the other direction of some edges (told by sums of hashes), they are added;
    of edges that then are parallel the lightest stays. ``symmetric`` tells what was given.
    Weights are read only where a method needs them.
    """

    def __init__(self, edges: DataFrame, spec: StyleSpec, undirected: bool = False, weights: bool = False):
        self.spec, self.spark, self.held = spec, edges.sparkSession, []
        self.persistent = spec.residency != "nonpersistent"
        raw = checked(edges)
        if not weights:
            raw = raw.withColumn("w", F.lit(1).cast("long"))
        if self.persistent:
            raw = self.keep(raw)
        there, back = (F.sum(F.pmod(F.xxhash64(a, b), F.lit(1 << 20))) for a, b in (("src", "dst"), ("dst", "src")))
        c = raw.agg(F.count("*").alias("n"), there.alias("there"), back.alias("back"), F.min(F.least("src", "dst")).alias("low"), F.max(F.greatest("src", "dst")).alias("high")).first()
        self.rows, self.symmetric, self.low, self.high = c["n"], c["there"] == c["back"], c["low"] or 0, c["high"] or 0
        if undirected and not self.symmetric:
            raw = raw.unionByName(raw.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")).groupBy("src", "dst").agg(F.min("w").alias("w"))
            if self.persistent:
                raw = self.keep(raw)
            self.rows = raw.count()
        session = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        self.parts = max(1, min(session, -(-self.rows // EDGES_PER_PART)))
        self.homes = 8 * self.parts
        self.push = spec.flow != "pull"
        self.owner, self.other = ("src", "dst") if self.push else ("dst", "src")
        self.laid_out = spec.layout is not None
        # edges dealt by home carry it, as the join needs to see it
        self.by_home = self.laid_out or not self.push
        self.raw = raw
        self._rows = self._hubs = self._mirrors = None

    def keep(self, df: DataFrame) -> DataFrame:
        out = df.persist(StorageLevel.MEMORY_AND_DISK)
        self.held.append(out)
        return out

    def settled(self, df: DataFrame) -> DataFrame:
        """A table that all rounds read: in the shared folder, so that a lost executor's part
        is read again rather than dealt again, and on executors. Not in the other style."""
        return self.keep(durable(df)) if self.persistent else df

    def release(self) -> None:
        for df in self.held:
            df.unpersist(blocking=False)
        self.held = []

    def home(self, v: str) -> Column:
        """The part of the graph a vertex lies in: a range of ids, ids in turn, or by hash."""
        if self.spec.layout == "blocked":
            width = max(1, -(-(self.high - self.low + 1) // self.homes))
            return F.expr(f"least(({v} - {self.low}L) div {width}L, {self.homes - 1}L)")
        if self.spec.layout == "cyclic":
            return F.pmod(F.col(v), F.lit(self.homes)).cast("long")
        return F.pmod(F.xxhash64(v), F.lit(self.homes)).cast("long")

    @property
    def keys(self) -> list[str]:
        """Columns by which states are dealt."""
        return ["home", "v"] if self.laid_out else ["v"]

    def placed(self, df: DataFrame) -> DataFrame:
        """A table of (v, ...) with what states are dealt by."""
        return df.withColumn("home", self.home("v")) if self.laid_out else df

    def dealt(self, df: DataFrame) -> DataFrame:
        return self.placed(df).repartition(self.parts, "home" if self.laid_out else "v")

    def beside(self, state: DataFrame, other: DataFrame, rows: int, how: str = "left") -> DataFrame:
        """Join of a state with a table that has each vertex at most once; the state stays."""
        hint = "shuffle_hash" if rows <= HASH_ROWS * self.parts else "merge"
        return state.join(self.placed(other).hint(hint), self.keys, how)

    def _deal(self) -> None:
        raw, few = self.raw, None
        if self.rows > HUB_EDGES:
            most = max(HUB_EDGES, int(self.rows * HUB_SHARE))
            few = durable(raw.groupBy(self.owner).agg(F.count("*").alias("n")).where(F.col("n") > most).select(self.owner))
            if few.isEmpty():
                few = None
        plain = raw if few is None else raw.join(F.broadcast(few), self.owner, "left_anti")
        if self.by_home:
            plain = plain.withColumn("home", self.home(self.owner))
        plain = plain.repartition(self.parts, "home" if self.by_home else self.owner)
        hubs = None
        if few is not None:
            self.few = few
            # spread by the other end; in pull styles that is also where their values go
            hubs = raw.join(F.broadcast(few), self.owner, "left_semi").withColumn("home", F.pmod(F.xxhash64(self.other), F.lit(self.homes)).cast("long")).repartition(self.parts, "home")
        if self.spec.iterate == "vertex":
            plain, hubs = self._adjacency(plain), None if hubs is None else self._adjacency(hubs)
        self._rows, self._hubs = self.settled(plain), None if hubs is None else self.settled(hubs)

    def _adjacency(self, edges: DataFrame) -> DataFrame:
        """(owner, chunk, nbrs): a row for each vertex, more for a vertex of many neighbours."""
        own = [c for c in ("home", self.owner) if c in edges.columns]
        degree = edges.groupBy(*own).agg(F.count("*").alias("deg"))
        parts = F.greatest(F.lit(LANES[self.spec.granularity]), F.ceil(F.col("deg") / CHUNK).cast("int"))
        chunk = F.pmod(F.xxhash64(self.other), F.least(parts, F.col("deg"))).cast("int")
        return (
            edges.join(degree, own)
            .withColumn("chunk", chunk)
            .groupBy(*own, "chunk")
            .agg(F.collect_list(F.struct(F.col(self.other).alias("u"), F.col("w").alias("w"))).alias("nbrs"))
        )

    def rows_of(self) -> tuple[DataFrame, DataFrame | None]:
        """Edges or adjacency rows: all but those of hubs, and those of hubs."""
        if self._rows is None:
            self._deal()
        return self._rows, self._hubs

    def flat(self, rows: DataFrame) -> DataFrame:
        """(src, dst, w, ...) of rows of either kind."""
        if "nbrs" not in rows.columns:
            return rows
        rest = [c for c in rows.columns if c not in ("nbrs", "chunk")]
        return rows.select(*rest, F.explode("nbrs").alias("e")).select(*rest, F.col("e.u").alias(self.other), F.col("e.w").alias("w"))

    @property
    def tasks(self) -> int:
        """Partitions of states."""
        return self.parts

    def degrees(self) -> DataFrame:
        """(v, deg) of all senders."""
        return self.raw.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("deg"))

    def vertices(self, more: DataFrame | None = None) -> DataFrame:
        """(v): all ends of edges, and more."""
        v = self.raw.select(F.col("src").alias("v"))
        if not self.symmetric:
            v = v.unionByName(self.raw.select(F.col("dst").alias("v")))
        if more is not None:
            v = v.unionByName(more.select(F.col("v").cast("long").alias("v")).where("v is not null"))
        return v.distinct()

    def carry(self, values: DataFrame, size: int | None = None, only: DataFrame | None = None) -> DataFrame:
        """(src, dst, w, ...): for each edge what ``values`` (v, ...) holds of its sender.

        ``values`` stems from a state, at most ``size`` rows of it if that is known. In
        pull styles ``only`` (v) names the receivers that matter."""
        plain, hubs = self.rows_of()
        few = size is not None and size <= BROADCAST_ROWS
        cols = [c for c in values.columns if c not in ("v", "home")]
        hint = "shuffle_hash" if size is not None and size <= HASH_ROWS * self.parts else "merge"
        if self.push:
            own = values.withColumnRenamed("v", "src")
            out = self.flat(plain.join(own.hint(hint), ["home", "src"] if self.laid_out else ["src"])).select("src", "dst", "w", *cols)
            if hubs is not None:
                of_hubs = F.broadcast(own.drop("home").join(F.broadcast(self.few), "src", "left_semi"))
                out = out.unionByName(self.flat(hubs.join(of_hubs, "src")).select("src", "dst", "w", *cols))
            return out
        if only is not None:
            only = only.select(F.col("v").alias("dst")).distinct()
            plain = plain.join(F.broadcast(only), "dst", "left_semi") if few else plain.join(only.withColumn("home", self.home("dst")).hint("shuffle_hash"), ["home", "dst"], "left_semi")
        edges = self.flat(plain) if hubs is None else self.flat(plain).unionByName(self.flat(hubs))
        own = values.drop("home").withColumnRenamed("v", "src")
        if few:
            return edges.join(F.broadcast(own), "src").select("src", "dst", "w", *cols)
        if self._mirrors is None:
            whole = self.rows_of()
            every = self.flat(whole[0]) if whole[1] is None else self.flat(whole[0]).unionByName(self.flat(whole[1]))
            self._mirrors = self.settled(every.select("home", "src").distinct().repartition(self.parts, "src"))
        shipped = self._mirrors.join(own.hint(hint), "src")
        return edges.join(shipped.hint("shuffle_hash" if hint == "shuffle_hash" else "merge"), ["home", "src"]).select("src", "dst", "w", *cols)


class Commits:
    """Makes the result of a round visible, and drops the ones before.

    Relaxed: visible in the application only, on the executors' memory and disk, dealt as
    it was; if an executor is lost its part is computed again from the last reliable
    commit, of which there is one every few rounds, so plans stay short. Strict: every
    round goes to the shared folder. ``counts`` are taken as the table is made.
    """

    def __init__(self, spec: StyleSpec):
        self.spec, self.turn, self.held = spec, 0, []

    def __call__(self, df: DataFrame, counts: dict[str, Column] | None = None):
        self.turn += 1
        if self.spec.visibility == "strict":
            out = durable(df)
        else:
            out = df.persist(StorageLevel.MEMORY_AND_DISK)
            self.held.append(out)
            if (self.turn - 1) % self.spec.reliable_every == 0:
                out = durable(out)
                self.release()
        if counts is None:
            return out
        return out, out.agg(*(c.alias(name) for name, c in counts.items())).first()

    def finish(self, df: DataFrame) -> DataFrame:
        """A result in the shared folder; nothing of the rounds is held any longer."""
        out = durable(df)
        self.release()
        return out

    def release(self) -> None:
        for df in self.held:
            df.unpersist(blocking=False)
        self.held = []


def small(df: DataFrame, rows: int | None) -> DataFrame:
    """Broadcast if the row count is known and within the bound."""
    return F.broadcast(df) if rows is not None and rows <= BROADCAST_ROWS else df
