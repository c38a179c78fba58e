"""Graphs from the given tables.

Every builder gives an edge table (src, dst, w) that holds both directions of every
edge, no loops and no parallel edges. Pairs are made unique in one direction first, so
that the second direction costs no shuffle.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from loomgraph.sources.tables import load


class GraphSchemaError(ValueError):
    """An edge table lacks a column or has one of another type."""


def weight(a: Column, b: Column) -> Column:
    """A positive symmetric weight that every engine computes alike."""
    low, high = F.pmod(F.least(a, b), F.lit(100)), F.pmod(F.greatest(a, b), F.lit(100))
    return (F.lit(1) + (F.lit(31) * low + F.lit(17) * high) % 100).cast("long")


def checked(edges: DataFrame) -> DataFrame:
    """``edges`` as (src, dst, w) of whole numbers, or an error. Other columns go, and so
    do loops and edges with a null end, in every method."""
    kinds = dict(edges.dtypes)
    for name in ("src", "dst", "w"):
        if kinds.get(name) not in ("bigint", "int"):
            raise GraphSchemaError(f"edge column {name}: {kinds.get(name)}")
    return edges.select(*(F.col(c).cast("long").alias(c) for c in ("src", "dst", "w"))).where("src <> dst")


def symmetric(pairs: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """Edge table of unordered pairs; loops and repeats go."""
    low, high = F.least(a, b).cast("long"), F.greatest(a, b).cast("long")
    every = pairs.where(F.col(a) != F.col(b)).select(low.alias("a"), high.alias("b"))
    once = every.distinct()
    both = F.array(F.struct(F.col("a").alias("src"), F.col("b").alias("dst")), F.struct(F.col("b").alias("src"), F.col("a").alias("dst")))
    out = once.select(F.explode(both).alias("e"), weight(F.col("a"), F.col("b")).alias("w")).select("e.src", "e.dst", "w")
    out._every = every.select(F.col("a").alias("src"), F.col("b").alias("dst"))
    return out


def ends(edges: DataFrame) -> DataFrame:
    """(src, dst) for methods that ask for neither direction and drop repeats themselves: of
    a table that ``symmetric`` made the pairs that it was made of, which saves a shuffle of
    rows; of other tables, and of kept ones, their checked edges."""
    every = None if edges.is_cached else getattr(edges, "_every", None)
    return checked(edges).select("src", "dst") if every is None else every


def from_edges(df: DataFrame, src: str, dst: str, w: str | None = None) -> DataFrame:
    """Edge table of a user's edges; of parallel edges the lightest stays."""
    if w is None:
        return symmetric(df.select(F.col(src).alias("a"), F.col(dst).alias("b")))
    low, high = F.least(src, dst).cast("long"), F.greatest(src, dst).cast("long")
    once = df.where(F.col(src) != F.col(dst)).groupBy(low.alias("a"), high.alias("b")).agg(F.min(w).cast("long").alias("w"))
    both = F.array(F.struct(F.col("a").alias("src"), F.col("b").alias("dst")), F.struct(F.col("b").alias("src"), F.col("a").alias("dst")))
    return once.select(F.explode(both).alias("e"), "w").select("e.src", "e.dst", "w")


def _lattice(spark: SparkSession, sf_dir: str, side: int | None, cross: Column | None) -> DataFrame:
    events = load(spark, sf_dir, "events").select("event_id", "event_type")
    if side is None:
        n = events.count()
        side = math.isqrt(n)
    else:
        n = side * side
        events = events.where(F.col("event_id") < n)
    k = F.col("event_id")
    right = F.when((k % side < side - 1) & (k + 1 < n), k + 1)
    down = F.when((k + side < n) & (F.lit(True) if cross is None else cross), k + side)
    return symmetric(events.select(k.alias("a"), F.explode(F.array(right, down)).alias("b")).where("b is not null"))


def grid(spark: SparkSession, sf_dir: str, side: int | None = None) -> DataFrame:
    """Square lattice of event ids: low, even degrees; a large diameter."""
    return _lattice(spark, sf_dir, side, None)


def road(spark: SparkSession, sf_dir: str, side: int | None = None) -> DataFrame:
    """The lattice with cross links only at click and view events."""
    return _lattice(spark, sf_dir, side, F.col("event_type").isin("click", "view"))


def publication(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts that share an order: a union of small cliques."""
    part = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    other = part.select("l_orderkey", F.col("l_partkey").alias("b"))
    return symmetric(part.select("l_orderkey", F.col("l_partkey").alias("a")).join(other, "l_orderkey").where("a < b"))


def rmat(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Recursive quadrant draw (57, 19, 19, 5 in 100) from line item keys."""
    items = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", F.col("l_linenumber").cast("long").alias("l_linenumber"))
    scale = round(math.log2(max(8, items.count()) / 8))
    order, line, part = F.col("l_orderkey"), F.col("l_linenumber"), F.col("l_partkey")

    def draw(k: Column) -> Column:
        h = (order * (7919 + 62 * k) + line * (104729 + 977 * k) + part * (37 * k * k + 11)) % 1000003
        return (h * (13 * k + 17) % 1000003) % 100

    def bits(hit: Callable[[Column], Column]) -> Column:
        """A number with a bit for each level whose draw is a hit."""
        bit = lambda x, k: F.when(hit(x), F.call_function("shiftleft", F.lit(1).cast("long"), k)).otherwise(F.lit(0).cast("long"))
        return F.aggregate(F.transform(F.col("draws"), bit), F.lit(0).cast("long"), lambda total, x: total + x)

    levels = F.sequence(F.lit(0).cast("long"), F.lit(scale - 1).cast("long"))
    ends = F.struct(bits(lambda x: x >= 76).alias("a"), bits(lambda x: (x >= 95) | ((x >= 57) & (x < 76))).alias("b"))
    # a loop over levels and a generator keep the plan's code small: unrolled and copied into
    # each use it outgrows what can be compiled
    return symmetric(items.select(F.transform(levels, draw).alias("draws")).select(F.inline(F.array(ends))))


def community(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer, part and supplier of a line item: triangles with hubs."""
    orders = load(spark, sf_dir, "orders").select("o_orderkey", (F.col("o_custkey") * 3).alias("c"))
    items = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), (F.col("l_partkey") * 3 + 1).alias("p"), (F.col("l_suppkey") * 3 + 2).alias("s"))
    sides = F.array(F.struct(F.col("c").alias("a"), F.col("p").alias("b")), F.struct(F.col("c").alias("a"), F.col("s").alias("b")), F.struct(F.col("p").alias("a"), F.col("s").alias("b")))
    return symmetric(items.join(orders, "o_orderkey").select(F.explode(sides).alias("e")).select("e.a", "e.b"))


def hierarchy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers and suppliers below nations below regions: a forest."""
    nation = load(spark, sf_dir, "nation").select((F.col("n_nationkey") + 10).cast("long").alias("a"), F.col("n_regionkey").cast("long").alias("b"))
    customer = load(spark, sf_dir, "customer").select((F.col("c_custkey") + 1000).alias("a"), (F.col("c_nationkey") + 10).cast("long").alias("b"))
    supplier = load(spark, sf_dir, "supplier").select((F.col("s_suppkey") + 100_000_000).alias("a"), (F.col("s_nationkey") + 10).cast("long").alias("b"))
    return symmetric(nation.unionByName(customer).unionByName(supplier))


def user_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Consecutive events of a user: one long path for each."""
    by = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return symmetric(load(spark, sf_dir, "events").select(F.col("event_id").alias("a"), F.lead("event_id").over(by).alias("b")).where("b is not null"))


def supplies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts and their suppliers: bipartite."""
    return symmetric(load(spark, sf_dir, "lineitem").select((F.col("l_partkey") * 2).alias("a"), (F.col("l_suppkey") * 2 + 1).alias("b")))


def nation_trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nations of customer and supplier of a line item: tiny and dense."""
    items = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey")
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    customer = load(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").alias("a"))
    supplier = load(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_nationkey").alias("b"))
    joined = items.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    return symmetric(joined.select("a", "b"))


def session_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users with an event in the same hour, each with the next by id: the components of all
    pairs with one edge less than users of an hour."""
    seen = load(spark, sf_dir, "events").select(F.date_trunc("hour", "ts").alias("hour"), "user_id").distinct()
    following = F.lead("user_id").over(Window.partitionBy("hour").orderBy("user_id"))
    return symmetric(seen.select(F.col("user_id").alias("a"), following.alias("b")).where("b is not null"))


def dialogue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Consecutive turns of a conversation."""
    by = Window.partitionBy("conv_id").orderBy("turn")
    v = F.col("conv_id") * 1000 + F.col("turn")
    return symmetric(load(spark, sf_dir, "conversations").select(v.alias("a"), (F.col("conv_id") * 1000 + F.lead("turn").over(by)).alias("b")).where("b is not null"))


def _long_lines(spark: SparkSession, sf_dir: str, least: int) -> DataFrame:
    """(v, h): digests of the long lines of documents and benchmark items, each once."""
    docs = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("v"), "text")
    items = load(spark, sf_dir, "benchmark").select((F.col("item_id") + 1_000_000).alias("v"), "text")
    line = F.lower(F.trim("line"))
    lines = docs.unionByName(items).select("v", F.explode(F.split("text", "\n")).alias("line")).select("v", line.alias("line")).where(F.length("line") >= least)
    return lines.select("v", F.md5(F.col("line").cast("binary")).alias("h")).distinct()


def near_dup(spark: SparkSession, sf_dir: str, least: int = 40) -> DataFrame:
    """Documents and benchmark items that share a long line: all that hold a line hang on
    the smallest of them, which gives the components of all pairs, however many hold it,
    with one edge less than holders."""
    hashed = _long_lines(spark, sf_dir, least)
    stars = hashed.groupBy("h").agg(F.min("v").alias("b"), F.count("*").alias("n")).where("n > 1").select("h", "b")
    return symmetric(hashed.select("h", F.col("v").alias("a")).join(stars, "h"))


def web_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(host, slug) for every link of a page."""
    pages = load(spark, sf_dir, "pages").select(F.expr("parse_url(url, 'HOST')").alias("host"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), 1)).alias("slug"))
    return pages.where("host is not null")


def web(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hosts and the link targets of their pages, named by 64-bit hashes."""
    return symmetric(web_names(spark, sf_dir).select(F.xxhash64(F.lit("h"), "host").alias("a"), F.xxhash64(F.lit("s"), "slug").alias("b")))


def similar(spark: SparkSession, sf_dir: str, k: int = 5, block: int = 2048) -> DataFrame:
    """Each vector with its k nearest by cosine, ties to the smaller id; the weight is
    1 + floor(1000 * (1 - cosine)). Blocks of vectors meet by equal block numbers; the
    best k of each pair of blocks are merged by a ranked window."""
    import numpy as np
    import pyarrow as pa

    vectors = load(spark, sf_dir, "embeddings").where("embedding is not null").select("vec_id", F.transform("embedding", lambda c: c.cast("double")).alias("x"))
    blocks = -(-max(1, vectors.count()) // block)
    own, others = F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    left, right = vectors.select("vec_id", "x", own.alias("lb"), others.alias("rb")), vectors.select("vec_id", "x", own.alias("rb"), others.alias("lb"))

    def unit(table: pa.Table):
        x = np.array(table.column("x").to_pylist(), float)
        return table.column("vec_id").to_numpy(), x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)

    def pair(a: pa.Table, b: pa.Table) -> pa.Table:
        rows = []
        if a.num_rows and b.num_rows:
            (ia, xa), (ib, xb) = unit(a), unit(b)
            cos = np.round(xa @ xb.T, 9)
            cos[ia[:, None] == ib[None, :]] = -2
            for i, own_cos in zip(ia.tolist(), cos, strict=True):
                rows += [(i, int(ib[j]), float(own_cos[j])) for j in np.lexsort((ib, -own_cos))[:k] if own_cos[j] > -2]
        columns = list(zip(*rows, strict=True)) if rows else [[], [], []]
        return pa.table({"a": pa.array(columns[0], pa.int64()), "b": pa.array(columns[1], pa.int64()), "cos": pa.array(columns[2], pa.float64())})

    found = left.groupBy("lb", "rb").cogroup(right.groupBy("lb", "rb")).applyInArrow(pair, "a long, b long, cos double")
    best = found.withColumn("rank", F.row_number().over(Window.partitionBy("a").orderBy(F.desc("cos"), "b"))).where(F.col("rank") <= k)
    return from_edges(best.select("a", "b", (1 + F.floor(1000 * (1 - F.col("cos")))).cast("long").alias("w")), "a", "b", "w")


BUILDERS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "grid": grid,
    "publication": publication,
    "rmat": rmat,
    "community": community,
    "road": road,
    "grid20": lambda s, d: grid(s, d, 20),
    "road20": lambda s, d: road(s, d, 20),
    "hierarchy": hierarchy,
    "user_chain": user_chain,
    "supplies": supplies,
    "nation_trade": nation_trade,
    "session_users": session_users,
    "dialogue": dialogue,
    "near_dup": near_dup,
    "web": web,
    "similar": similar,
}

#: Weight of an edge a, b in SQL.
_W = "1 + (31 * least(a, b) + 17 * greatest(a, b)) % 100"


def _sql_lattice(side: int | None, cross: str) -> str:
    cut = f"WHERE event_id < {side * side}" if side else ""
    return f"""SELECT k AS a, k + 1 AS b FROM (SELECT event_id AS k, event_type, count(*) OVER () AS n, CAST(floor(sqrt(count(*) OVER ())) AS BIGINT) AS side FROM events {cut}) WHERE k % side < side - 1 AND k + 1 < n
UNION ALL SELECT k, k + side FROM (SELECT event_id AS k, event_type, count(*) OVER () AS n, CAST(floor(sqrt(count(*) OVER ())) AS BIGINT) AS side FROM events {cut}) WHERE k + side < n {cross}"""


_ROAD = "AND event_type IN ('click', 'view')"
PAIRS_SQL = {
    "similar": """SELECT a, b FROM (SELECT x.vec_id AS a, y.vec_id AS b, row_number() OVER (PARTITION BY x.vec_id ORDER BY round(list_cosine_similarity(CAST(x.embedding AS DOUBLE[]), CAST(y.embedding AS DOUBLE[])), 9) DESC, y.vec_id) AS r
 FROM embeddings x JOIN embeddings y ON x.vec_id <> y.vec_id) WHERE r <= 5""",
    "grid": _sql_lattice(None, ""),
    "road": _sql_lattice(None, _ROAD),
    "grid20": _sql_lattice(20, ""),
    "road20": _sql_lattice(20, _ROAD),
    "publication": "SELECT x.l_partkey AS a, y.l_partkey AS b FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_partkey < y.l_partkey",
    "rmat": """SELECT CAST(sum(CASE WHEN x >= 76 THEN 1 << k ELSE 0 END) AS BIGINT) AS a, CAST(sum(CASE WHEN x >= 95 OR (x >= 57 AND x < 76) THEN 1 << k ELSE 0 END) AS BIGINT) AS b FROM (
 SELECT i, k, (((o * (7919 + 62 * k) + l * (104729 + 977 * k) + p * (37 * k * k + 11)) % 1000003) * (13 * k + 17) % 1000003) % 100 AS x
 FROM (SELECT row_number() OVER () AS i, l_orderkey AS o, CAST(l_linenumber AS BIGINT) AS l, l_partkey AS p FROM lineitem),
 (SELECT CAST(unnest(range(CAST((SELECT round(log2(count(*) / 8.0)) FROM lineitem) AS BIGINT))) AS BIGINT) AS k)) GROUP BY i""",
    "community": """SELECT unnest([c, c, p]) AS a, unnest([p, s, s]) AS b FROM (SELECT 3 * o_custkey AS c, 3 * l_partkey + 1 AS p, 3 * l_suppkey + 2 AS s FROM lineitem JOIN orders ON l_orderkey = o_orderkey)""",
    "hierarchy": "SELECT CAST(n_nationkey + 10 AS BIGINT) AS a, CAST(n_regionkey AS BIGINT) AS b FROM nation UNION ALL SELECT c_custkey + 1000, c_nationkey + 10 FROM customer UNION ALL SELECT s_suppkey + 100000000, s_nationkey + 10 FROM supplier",
    "user_chain": "SELECT event_id AS a, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS b FROM events",
    "supplies": "SELECT 2 * l_partkey AS a, 2 * l_suppkey + 1 AS b FROM lineitem",
    "nation_trade": "SELECT CAST(c_nationkey AS BIGINT) AS a, CAST(s_nationkey AS BIGINT) AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey",
    "session_users": "SELECT user_id AS a, lead(user_id) OVER (PARTITION BY hour ORDER BY user_id) AS b FROM (SELECT DISTINCT date_trunc('hour', ts) AS hour, user_id FROM events)",
    "dialogue": "SELECT conv_id * 1000 + turn AS a, conv_id * 1000 + lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS b FROM conversations",
    "near_dup": """WITH l AS (SELECT DISTINCT v, line FROM (SELECT v, lower(trim(unnest(string_split(text, chr(10))))) AS line FROM (SELECT doc_id AS v, text FROM documents UNION ALL SELECT item_id + 1000000, text FROM benchmark)) WHERE length(line) >= 40)
 SELECT v AS a, min(v) OVER (PARTITION BY line) AS b FROM l""",
    "web": """SELECT 2 * dense_rank() OVER (ORDER BY host) AS a, 2 * dense_rank() OVER (ORDER BY slug) + 1 AS b FROM (
 SELECT host, unnest(regexp_extract_all(html, 'href="([^"]+)"', 1)) AS slug FROM (SELECT regexp_extract(url, '^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/@]*@)?([^/:?#]+)', 1) AS host, html FROM pages) WHERE host <> '')""",
}


def edges_sql(name: str) -> str:
    """A query for the edge table of a graph, for use as a subquery."""
    return f"(WITH once AS (SELECT DISTINCT least(a, b) AS a, greatest(a, b) AS b FROM ({PAIRS_SQL[name]}) WHERE a <> b) SELECT a AS src, b AS dst, CAST({_W} AS BIGINT) AS w FROM once UNION ALL SELECT b, a, CAST({_W} AS BIGINT) FROM once)"
