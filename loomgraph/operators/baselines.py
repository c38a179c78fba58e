"""What the styled programs are compared with.

Serial references for small graphs, shortest paths in ascending buckets and with flags
in place of a worklist, plain plans without style, pointer jumping, and a search that
changes direction.
"""

from __future__ import annotations

import heapq
from collections import deque

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from loomgraph.operators import monotone
from loomgraph.operators.mis import priority  # noqa: F401  (the fixed order of the serial set)
from loomgraph.operators.monotone import NotConverged
from loomgraph.plans.rounds import Commits, Graph, Result, RoundStat, scheduled, small
from loomgraph.plans.styles import StyleSpec
from loomgraph.sources.graphs import checked
from loomgraph.sources.session import durable

#: Edges that the serial references read, at most.
SERIAL_EDGES = 5_000_000


def _lists(edges: DataFrame) -> dict[int, list[tuple[int, int]]]:
    rows: dict[int, list[tuple[int, int]]] = {}
    for n, r in enumerate(checked(edges).toLocalIterator()):
        if n >= SERIAL_EDGES:
            raise ValueError("the serial reference is for small graphs")
        rows.setdefault(r.src, []).append((r.dst, r.w))
        rows.setdefault(r.dst, [])
    return rows


def serial_bfs(edges: DataFrame, source: int) -> dict[int, int]:
    near = _lists(edges)
    dist = {source: 0} if source in near else {}
    queue = deque(dist)
    while queue:
        v = queue.popleft()
        for u, _ in near[v]:
            if u not in dist:
                dist[u] = dist[v] + 1
                queue.append(u)
    return dist


def serial_sssp(edges: DataFrame, source: int) -> dict[int, int]:
    near = _lists(edges)
    done: dict[int, int] = {}
    heap = [(0, source)] if source in near else []
    while heap:
        d, v = heapq.heappop(heap)
        if v in done:
            continue
        done[v] = d
        for u, w in near[v]:
            if u not in done:
                heapq.heappush(heap, (d + w, u))
    return done


def serial_cc(edges: DataFrame) -> dict[int, int]:
    near, comp = _lists(edges), {}
    for v in sorted(near):
        stack = [v]
        while stack:
            x = stack.pop()
            if x not in comp:
                comp[x] = v
                stack += [u for u, _ in near[x]]
    return comp


def serial_mis(edges: DataFrame) -> dict[int, bool]:
    near, member = _lists(edges), {}
    for v in sorted(near, key=lambda v: ((v * 7919 + 13) % 1000003, v)):
        member[v] = not any(member.get(u) for u, _ in near[v])
    return member


def serial_pagerank(edges: DataFrame, rounds: int = 10, scale: int = 10**12) -> dict[int, int]:
    near = _lists(edges)
    n = max(1, len(near))
    rank = dict.fromkeys(near, scale // n)
    for _ in range(rounds):
        got = dict.fromkeys(near, 0)
        for v, own in near.items():
            for u, _ in own:
                got[u] += rank[v] // len(own)
        rank = {v: scale * 15 // 100 // n + 85 * got[v] // 100 for v in near}
    return rank


def serial_tc(edges: DataFrame) -> int:
    near = {v: {u for u, _ in own if u > v} for v, own in _lists(edges).items()}
    return sum(len(near[v] & near[u]) for v in near for u in near[v])


def verify(result: DataFrame, reference: DataFrame, column: str, tolerance: float = 0.0) -> DataFrame:
    """(mismatches): rows that differ or stand on one side only."""
    other = reference.select("v", F.col(column).alias("want"))
    both = result.select("v", F.col(column).alias("got")).join(other, "v", "full")
    same = F.col("got").eqNullSafe(F.col("want")) if tolerance == 0 else F.coalesce(F.abs(F.col("got") - F.col("want")) <= tolerance, F.lit(False))
    return both.agg(F.count_if(~same).alias("mismatches"))


def sssp_priority(edges: DataFrame, source: int, delta: int = 32, most: int = 100_000) -> Result:
    """Shortest paths in ascending buckets of distance: light edges until a bucket is
    quiet, then its heavy edges once. Fewer relaxations, more rounds."""
    edges = durable(checked(edges))
    commit = Commits(StyleSpec())
    v = edges.select(F.col("src").alias("v")).distinct()
    state = commit(v.select("v", F.when(F.col("v") == F.lit(source), F.lit(0)).cast("long").alias("dist"), (F.col("v") == F.lit(source)).alias("fresh")))
    light, heavy = edges.where(F.col("w") <= delta), edges.where(F.col("w") > delta)
    stats, bucket, turn = [], 0, 0

    def relax(state, own, part):
        sent = part.join(own.select(F.col("v").alias("src"), "dist"), "src").groupBy(F.col("dst").alias("v")).agg(F.min(F.col("dist") + F.col("w")).alias("best"), F.count("*").alias("n"))
        better = F.col("best").isNotNull() & (F.col("dist").isNull() | (F.col("best") < F.col("dist")))
        return state.join(sent, "v", "left").select("v", F.when(better, F.col("best")).otherwise(F.col("dist")).alias("dist"), F.coalesce(better, F.lit(False)).alias("hit"), F.coalesce("n", F.lit(0)).cast("long").alias("n"), "fresh")

    for _ in range(most):
        low, high = bucket * delta, (bucket + 1) * delta
        inside = (F.col("dist") >= low) & (F.col("dist") < high)
        while True:  # light edges of the bucket's fresh vertices
            turn += 1
            live = state.where(inside & F.col("fresh"))
            size = live.count()
            if not size:
                break
            after = commit(relax(state, live, light))
            c = after.agg(F.count_if("hit"), F.sum("n")).first()
            stats.append(RoundStat(turn, size, c[1] or 0, c[0]))
            # vertices whose distance fell, and those not yet handled, are fresh
            state = commit(after.select("v", "dist", (F.col("hit") | (F.col("fresh") & ~inside)).alias("fresh")))
        after = commit(relax(state, state.where(inside), heavy))
        c = after.agg(F.count_if("hit"), F.sum("n")).first()
        stats.append(RoundStat(turn, state.where(inside).count(), c[1] or 0, c[0]))
        state = commit(after.select("v", "dist", (F.col("hit") | F.col("fresh")).alias("fresh")))
        rest = state.where(F.col("fresh") & (F.col("dist") >= high)).agg(F.min("dist")).first()[0]
        if rest is None:
            return Result(commit.finish(state.where("dist is not null").select("v", "dist")), stats)
        bucket = rest // delta
    raise NotConverged("sssp_priority")


def sssp_flagged(edges: DataFrame, source: int, most: int = 1_000_000) -> Result:
    """Shortest paths by two flags in the state in place of a worklist table."""
    edges = durable(checked(edges))
    commit = Commits(StyleSpec())
    v = edges.select(F.col("src").alias("v")).distinct()
    start = F.col("v") == F.lit(source)
    state = commit(v.select("v", F.when(start, F.lit(0)).cast("long").alias("dist"), start.alias("active_now")))
    stats = []
    for turn in range(1, most + 1):
        live = state.where("active_now").select(F.col("v").alias("src"), "dist")
        best = edges.join(live, "src").groupBy(F.col("dst").alias("v")).agg(F.min(F.col("dist") + F.col("w")).alias("best"), F.count("*").alias("n"))
        better = F.col("best").isNotNull() & (F.col("dist").isNull() | (F.col("best") < F.col("dist")))
        state = commit(state.select("v", "dist").join(best, "v", "left").select("v", F.when(better, F.col("best")).otherwise(F.col("dist")).alias("dist"), F.coalesce(better, F.lit(False)).alias("active_now"), F.coalesce("n", F.lit(0)).cast("long").alias("n")))
        c = state.agg(F.count_if("active_now"), F.sum("n")).first()
        stats.append(RoundStat(turn, c[0], c[1] or 0, c[0]))
        if not c[0]:
            return Result(commit.finish(state.where("dist is not null").select("v", "dist")), stats)
    raise NotConverged("sssp_flagged")


def naive(algo: str, edges: DataFrame, source: int = 0) -> Result:
    """A plain plan: full scans, flat edges, reliable commit of every round."""
    spec = StyleSpec(drive="topology", worklist=None, residency="nonpersistent", visibility="strict", schedule=None)
    if algo == "bfs":
        return monotone.bfs(edges, source, spec)
    if algo == "sssp":
        return monotone.sssp(edges, source, spec)
    if algo == "cc":
        return monotone.connected_components(edges, spec)
    if algo == "mis":
        from loomgraph.operators.mis import maximal_independent_set

        return maximal_independent_set(edges, spec)
    if algo == "pr":
        from loomgraph.operators.pagerank import pagerank

        return pagerank(edges, rounds=10, numeric="fixed", style=spec.but(iterate="vertex", visibility="relaxed"))
    from loomgraph.operators.triangles import triangle_count

    return triangle_count(edges, spec, orient="id")


def pagerank_dedup(df: DataFrame, src: str, dst: str, **more) -> Result:
    """Ranks after loops and parallel edges are dropped."""
    from loomgraph.operators.pagerank import pagerank
    from loomgraph.sources.graphs import from_edges

    return pagerank(from_edges(df, src, dst), **more)


def cc_pointer_jump(edges: DataFrame, most: int = 100) -> Result:
    """Components by hooking to the smallest neighbouring label and halving the paths to
    the roots: rounds grow with the logarithm of the vertices, not with the diameter.

    Only sums by vertex or label are shuffled, never the edges. Joins by label are planned
    as they run, so that the rows of a giant component are split. Raw edges are treated as
    in ``connected_components``."""
    spec, spark = StyleSpec(), edges.sparkSession
    graph, commit = Graph(edges, spec, undirected=True), Commits(spec)
    try:
        with scheduled(spark, spec, graph.parts):
            state, c = commit(graph.dealt(graph.vertices()).select("v", F.greatest("v", F.lit(-(2**63))).alias("comp")), {"n": F.count("*")})
        n, stats = c["n"], []
        for turn in range(1, most + 1):
            with scheduled(spark, spec, graph.parts):
                low = graph.carry(state.select("v", "comp"), n).groupBy(F.col("dst").alias("v")).agg(F.min("comp").alias("low"))
                near = commit(graph.beside(state.select("v", "comp"), low, n))
            with scheduled(spark, spec.but(schedule="dynamic"), graph.parts):
                # the smallest label beside any member of a label hooks the root of that label
                hooks = near.where("low < comp").groupBy("comp").agg(F.min("low").alias("to"))
                hooked = commit(near.join(hooks, "comp", "left").select("v", F.col("comp").alias("was"), F.least("comp", F.coalesce("to", "comp")).alias("comp")))
                jump = hooked.select(F.col("v").alias("comp"), F.col("comp").alias("up"))
                state, c = commit(hooked.join(jump, "comp", "left").select("v", "was", F.coalesce("up", "comp").alias("comp")), {"moved": F.count_if(F.col("comp") != F.col("was"))})
            stats.append(RoundStat(turn, n, graph.rows, c["moved"]))
            if not c["moved"]:
                return Result(commit.finish(state.select("v", "comp")), stats)
        raise NotConverged("cc_pointer_jump")
    finally:
        commit.release()
        graph.release()


def bfs_direction(edges: DataFrame, source: int, ratio: float = 0.05, most: int = 1_000_000) -> Result:
    """Push while the frontier is small; pull for the unreached when it is large. Edges are
    dealt by sender; as both directions are there, the unreached find their neighbours in
    the same rows. A table that lacks some directions is walked both ways."""
    spec, spark = StyleSpec(), edges.sparkSession
    graph, commit = Graph(edges, spec, undirected=True), Commits(spec)
    try:
        with scheduled(spark, spec, graph.parts):
            first = F.when(F.col("v") == F.lit(source), F.lit(0)).cast("long")
            state, c = commit(graph.dealt(graph.vertices()).select("v", first.alias("dist")), {"n": F.count("*"), "size": F.count_if(F.col("v") == F.lit(source))})
            n, size, open_, stats = c["n"], c["size"], c["n"] - c["size"], []
            for turn in range(1, most + 1):
                if not size:
                    return Result(commit.finish(state.where("dist is not null")), stats)
                front = state.where(F.col("dist") == turn - 1).select("v")
                if size <= ratio * n:
                    hit = graph.carry(front, size).select(F.col("dst").alias("v")).groupBy("v").agg(F.count("*").alias("n"))
                else:
                    # the edges of the unreached, of which those that end in the frontier tell
                    ends = graph.carry(state.where("dist is null").select("v"), open_)
                    hit = ends.join(small(front.withColumnRenamed("v", "dst"), size), "dst", "left_semi").select(F.col("src").alias("v")).groupBy("v").agg(F.count("*").alias("n"))
                found = F.col("dist").isNull() & F.col("n").isNotNull()
                state, c = commit(graph.beside(state, hit, n).select("v", F.when(found, F.lit(turn)).otherwise(F.col("dist")).cast("long").alias("dist")), {"size": F.count_if(F.col("dist") == turn)})
                size = c["size"]
                open_ -= size
                stats.append(RoundStat(turn, size, 0, size))
        raise NotConverged("bfs_direction")
    finally:
        commit.release()
        graph.release()


def recursive_levels(edges: DataFrame, roots: list[int], deepest: int = 20) -> DataFrame:
    """(v, level) by one recursive query; for forests of small depth only, as a recursive
    query can't forget what it has seen."""
    spark = edges.sparkSession
    edges.createOrReplaceTempView("loom_recursive_edges")
    start = " UNION ALL ".join(f"SELECT CAST({int(r)} AS BIGINT) AS v, CAST(-1 AS BIGINT) AS up, 0 AS level" for r in roots)
    return spark.sql(
        f"WITH RECURSIVE r(v, up, level) MAX RECURSION LEVEL {deepest + 2} AS ({start} UNION ALL SELECT e.dst, r.v, r.level + 1 FROM r JOIN loom_recursive_edges e ON e.src = r.v WHERE e.dst <> r.up AND r.level < {deepest}) "
        "SELECT v, min(level) AS level FROM r GROUP BY v"
    )
