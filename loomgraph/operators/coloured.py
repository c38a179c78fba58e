"""Triangles of graphs that no worker holds: by trios of colours.

Every vertex has a colour. An edge goes to all trios that hold the colours of both ends,
so each triangle lies whole in one trio, that of its own colours, and is counted there on
arrays. Trios that share edges go to a worker together. Colours are by hash, where an edge
goes to as many trios as there are colours; or ranges of ids, where ids tell so much of
who is joined to whom that fewer trios hold edges on all sides. Edges travel packed
(sorted, as differences, compressed), which takes some 4 bytes an edge; trios run in
waves, and what a wave shuffled is dropped before the next.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from loomgraph.plans.rounds import LANES
from loomgraph.plans.styles import StyleSpec
from loomgraph.sources.session import durable, ship, sweep

#: Edges that a worker packs at once, and edges of a trio or of trios that go together, at most.
PACK_EDGES, TRIO_EDGES = 2_000_000, 5_000_000
#: Edges that one wave of trios moves, at most on average.
WAVE_EDGES = 300_000_000
#: Colours, at most; beyond, trios grow.
COLOURS = 128
#: Ranges of ids by which ends of edges are counted, and colours of trios that go together, at most.
BINS, TOGETHER = 65_536, 6
#: Candidates that are looked at in one step, and bits of a slot of the sieve that they meet first.
STEP, SIEVE_BITS = 1_000_000, 26
#: Edges of a trio whose candidates are laid out together.
BLOCK = 500_000
_PACKED = "n long, low long, high long, body binary"


def _pack(a: np.ndarray, b: np.ndarray) -> bytes:
    """Sorted pairs as bytes: differences, one plane for each byte of the numbers."""
    far = np.diff(a, prepend=a[:1])
    near = np.where(far == 0, np.diff(b, prepend=b[:1]), b - a)
    near[:1] = b[:1] - a[:1]
    planes = np.concatenate([x.astype("<i8").view(np.uint8).reshape(-1, 8).T.ravel() for x in (far, near)])
    head = np.array([len(a), a[0]], "<i8").tobytes()
    return head + pa.Codec("zstd", 1).compress(planes.tobytes(), asbytes=True)


def _unpack(body: bytes) -> tuple[np.ndarray, np.ndarray]:
    n, first = np.frombuffer(body[:16], "<i8")
    planes = np.frombuffer(pa.Codec("zstd").decompress(body[16:], int(n) * 16, asbytes=True), np.uint8).reshape(2, 8, int(n))
    far, near = (np.ascontiguousarray(x.T).view("<i8").ravel() for x in planes)
    a = first + np.cumsum(far)
    # within a run of equal a, numbers follow each other from the first, which is told against a
    starts = np.flatnonzero(np.concatenate([[True], far[1:] != 0]))
    step = near.copy()
    step[starts] += a[starts]
    total = np.cumsum(step)
    before = np.concatenate([[0], total[starts[1:] - 1]])
    return a, total - np.repeat(before, np.diff(np.append(starts, n)))


def _distinct(x: np.ndarray) -> np.ndarray:
    """Sorted and once each; by sorting, which for many numbers beats hashing by far."""
    x = np.sort(x)
    new = np.ones(len(x), bool)
    new[1:] = x[1:] != x[:-1]
    return x[new]


def _unique_pairs(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    low, high, first, last = (int(x) for x in (a.min(), a.max(), b.min(), b.max()))
    width = last - first + 1
    if (high - low + 1) * width < 2**63:
        key = _distinct((a - low) * width + (b - first))
        return key // width + low, key % width + first
    order = np.lexsort((b, a))
    a, b = a[order], b[order]
    new = np.ones(len(a), bool)
    new[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    return a[new], b[new]


def _labelled(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The vertices in order, and a and b as places among them."""
    low, high = min(int(a.min()), int(b.min())), max(int(a.max()), int(b.max()))
    if high - low < 4 * len(a) + 1_000_000:
        there = np.zeros(high - low + 1, bool)
        there[a - low] = there[b - low] = True
        place = np.cumsum(there) - 1
        return np.flatnonzero(there) + low, place[a - low], place[b - low]
    ids = _distinct(np.concatenate([a, b]))
    return ids, np.searchsorted(ids, a), np.searchsorted(ids, b)


def packed(edges: DataFrame) -> DataFrame:
    """(n, low, high, body): the edges (src, dst), smaller end first, in packs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0

        def flush() -> pa.RecordBatch:
            s, d = (np.concatenate([h[k] for h in held]) for k in (0, 1))
            a, b = _unique_pairs(np.minimum(s, d), np.maximum(s, d))
            return pa.RecordBatch.from_arrays([pa.array([len(a)], pa.int64()), pa.array([a[0]], pa.int64()), pa.array([b.max()], pa.int64()), pa.array([_pack(a, b)], pa.binary())], ["n", "low", "high", "body"])

        for batch in batches:
            if batch.num_rows:
                held.append((batch.column(0).to_numpy(), batch.column(1).to_numpy()))
                rows += batch.num_rows
            if rows >= PACK_EDGES:
                yield flush()
                held, rows = [], 0
        if rows:
            yield flush()

    return edges.select("src", "dst").mapInArrow(run, _PACKED)


def unpacked(packs: DataFrame) -> DataFrame:
    """(src, dst) of packs, one direction."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for body in batch.column(0):
                a, b = _unpack(body.as_py())
                for at in range(0, len(a), 100_000):
                    yield pa.RecordBatch.from_arrays([pa.array(a[at : at + 100_000]), pa.array(b[at : at + 100_000])], ["src", "dst"])

    return packs.select("body").mapInArrow(run, "src long, dst long")


@dataclass(frozen=True)
class Colours:
    """How vertices get one of n colours: ranges of ids of one width or between given cuts,
    ids in turn, or by hash."""

    n: int
    layout: str | None
    low: int
    high: int
    cuts: tuple[int, ...] = ()

    def of(self, v: np.ndarray) -> np.ndarray:
        if self.cuts:
            return np.searchsorted(np.array(self.cuts, np.int64), v, "right")
        if self.layout == "blocked":
            width = max(1, -(-(self.high - self.low + 1) // self.n))
            return np.minimum(_beyond(v, self.low) // np.uint64(width), np.uint64(self.n - 1)).astype(np.int64)
        if self.layout == "cyclic":
            return np.mod(v, self.n)
        x = v.astype(np.uint64)
        x = (x ^ (x >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
        return ((x >> np.uint64(40)) % np.uint64(self.n)).astype(np.int64)


def _beyond(v: np.ndarray, low: int) -> np.ndarray:
    """How far numbers are from the lowest; also where that is beyond signed numbers."""
    return v.astype(np.uint64) - np.int64(low).astype(np.uint64)


def _split(packs: DataFrame, colours: Colours, wanted: set[tuple[int, int]] | None = None) -> DataFrame:
    """(i, j, n, body): packs of the edges between two colours, i <= j, of the wanted pairs;
    without these, how many edges all pairs have."""
    c = colours.n
    own = np.zeros(c * c, bool)
    own[[i * c + j for i, j in wanted or ()]] = True

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for body in batch.column(0):
                a, b = _unpack(body.as_py())
                p, q = colours.of(a), colours.of(b)
                pair = np.minimum(p, q) * c + np.maximum(p, q)
                if wanted is None:
                    counts = np.bincount(pair, minlength=c * c)
                    there = np.flatnonzero(counts)
                    out = [b""] * len(there)
                    counts = counts[there]
                else:
                    live = np.flatnonzero(own[pair])
                    order = live[np.argsort(pair[live].astype(np.int16 if c < 181 else np.int64), kind="stable")]
                    if not len(order):
                        continue
                    a, b, pair = a[order], b[order], pair[order]
                    cuts = np.append(np.flatnonzero(np.concatenate([[True], pair[1:] != pair[:-1]])), len(pair))
                    there, counts = pair[cuts[:-1]], np.diff(cuts)
                    out = [_pack(a[x:y], b[x:y]) for x, y in itertools.pairwise(cuts.tolist())]
                yield pa.RecordBatch.from_arrays([pa.array((there // c).astype(np.int32)), pa.array((there % c).astype(np.int32)), pa.array(counts.astype(np.int64)), pa.array(out, pa.binary())], ["i", "j", "n", "body"])

    return packs.select("body").mapInArrow(run, "i int, j int, n long, body binary")


def _between(packs: DataFrame, colours: Colours) -> dict[tuple[int, int], int]:
    """How many edges there are between two colours."""
    return {(r["i"], r["j"]): r["n"] for r in _split(packs, colours).groupBy("i", "j").agg(F.sum("n").alias("n")).collect()}


def _sides(trio: tuple[int, int, int]) -> set[tuple[int, int]]:
    x, y, z = trio
    return {(x, y), (y, z), (x, z)}


def _together(between: dict[tuple[int, int], int]) -> list[tuple[list[tuple[int, int, int]], int]]:
    """Trios x <= y <= z that can hold a triangle, those that share edges together as long
    as their edges fit, and how many edges these are."""
    after: dict[int, list[int]] = {}
    for i, j in sorted(between):
        after.setdefault(i, []).append(j)
    out, own, sides, hues, n = [], [], set(), set(), 0
    for x, beside in after.items():
        for y, z in itertools.combinations_with_replacement(beside, 2):
            if (y, z) not in between:
                continue
            more = sum(between[p] for p in _sides((x, y, z)) - sides)
            if own and (n + more > TRIO_EDGES or len(hues | {x, y, z}) > TOGETHER):
                out.append((own, n))
                own, sides, hues, n = [], set(), set(), 0
                more = sum(between[p] for p in _sides((x, y, z)))
            own.append((x, y, z))
            sides |= _sides((x, y, z))
            hues |= {x, y, z}
            n += more
    return [*out, (own, n)] if own else out


def _cuts(packs: DataFrame, low: int, high: int, ranges: int) -> tuple[int, ...]:
    """Where ranges of ids begin that hold about as many ends of edges each, but the first."""
    width = (high - low) // BINS + 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ends = np.zeros(BINS, np.int64)
        for batch in batches:
            for body in batch.column(0):
                for v in _unpack(body.as_py()):
                    ends += np.bincount((_beyond(v, low) // np.uint64(width)).astype(np.int64), minlength=BINS)
        there = np.flatnonzero(ends)
        yield pa.RecordBatch.from_arrays([pa.array(there), pa.array(ends[there])], ["bin", "n"])

    ends = packs.select("body").mapInArrow(run, "bin long, n long").groupBy("bin").agg(F.sum("n").alias("n")).collect()
    ends.sort(key=lambda r: r["bin"])
    upto = np.cumsum([r["n"] for r in ends])
    first = np.searchsorted(upto, int(upto[-1]) * np.arange(1, ranges) // ranges, "right")
    return tuple(sorted({low + ends[k]["bin"] * width for k in first.tolist() if 0 < k < len(ends)}))


def _coloured(packs: DataFrame, layout: str | None, n: int, low: int, high: int) -> tuple[Colours, list[tuple[list[tuple[int, int, int]], int]]]:
    """Colours, and the trios that go together."""
    fits = 1.25 * TRIO_EDGES
    count = max(1, int(np.ceil(np.sqrt(6 * n / TRIO_EDGES)))) if n > TRIO_EDGES else 1
    best, most = None, n * count
    if layout is None and count > 1:
        # ranges, fine ones first, then each two as one: as long as they move less than by hash
        cuts = _cuts(packs, low, high, min(COLOURS, 8 * count))
        between = _between(packs, Colours(len(cuts) + 1, None, low, high, cuts)) if cuts else {}
        while cuts:
            groups = _together(between)
            moved = sum(x for _, x in groups)
            if moved < most and max((x for _, x in groups), default=0) <= fits:
                best, most = (Colours(len(cuts) + 1, None, low, high, cuts), groups), moved
            cuts, finer, between = cuts[1::2], between, {}
            for (i, j), x in finer.items():
                between[i // 2, j // 2] = between.get((i // 2, j // 2), 0) + x
    while best is None:
        colours = Colours(count, layout, low, high)
        groups = _together(_between(packs, colours))
        if count >= COLOURS or max((x for _, x in groups), default=0) <= fits:
            best = colours, groups
        count = min(COLOURS, 2 * count)
    return best


def _has(keys: np.ndarray, sieve: np.ndarray, asked: np.ndarray) -> np.ndarray:
    """Which of the numbers asked for are among sorted keys."""
    found = np.flatnonzero(sieve[_slot(asked)])
    rest = asked[found]
    there = keys[np.minimum(np.searchsorted(keys, rest), len(keys) - 1)] == rest
    return found[there]


def _slot(x: np.ndarray) -> np.ndarray:
    return ((x.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - SIEVE_BITS)).astype(np.int64)


def _thirds(trios: list[tuple[int, int, int]]) -> tuple[np.ndarray, np.ndarray]:
    """The trios' colours, and by places of two of them the places of those that complete a
    trio; -1 beyond."""
    own = sorted({c for t in trios for c in t})
    found: dict[tuple[int, int], set[int]] = {}
    for t in trios:
        for x, y, z in itertools.permutations([own.index(c) for c in t]):
            found.setdefault((x, y), set()).add(z)
    out = np.full((len(own), len(own), max(len(x) for x in found.values())), -1)
    for (x, y), z in found.items():
        out[x, y, : len(z)] = sorted(z)
    return np.array(own), out


def triangles_of(a: np.ndarray, b: np.ndarray, iterate: str, orient: str, colours: Colours, trios: list[tuple[int, int, int]]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """The triangles of the edges a, b whose colours are those of a trio, each once, in steps
    of bounded size. Edges go from the end that precedes, by id or by (degree, id); the
    neighbours of an end lie by colour, so that only those of the third colour are met.
    Vertex-based: pairs of out-neighbours that an edge closes. Edge-based: neighbours of one
    end that are neighbours of the other, from the shorter list."""
    ids, x, y = _labelled(a, b)
    del a, b
    n = len(ids)
    if orient == "degree":
        rank = np.empty(n, np.int64)
        rank[np.argsort(np.bincount(x, minlength=n) + np.bincount(y, minlength=n), kind="stable")] = np.arange(n)
        x, y = rank[x], rank[y]
        back = np.empty(n, np.int64)
        back[rank] = ids
        ids = back
    own, thirds = _thirds(trios)
    k = len(own)
    kinds = np.searchsorted(own, colours.of(ids)).astype(np.int8)
    x, y = np.minimum(x, y), np.maximum(x, y)
    # a key tells the first end, the colour of the second and the second
    keys = _distinct((x * k + kinds[y]) * n + y)
    del x, y
    sieve = np.zeros(1 << SIEVE_BITS, bool)
    for at in range(0, len(keys), STEP):
        sieve[_slot(keys[at : at + STEP])] = True
    heads, tails = (keys // (n * k)).astype(np.int32), (keys % n).astype(np.int32)
    bounds = np.empty(n * k + 1, np.int32)
    for at in range(0, n * k + 1, STEP):
        bounds[at : at + STEP] = np.searchsorted(keys, np.arange(at, min(at + STEP, n * k + 1)) * n)
    for low in range(0, len(keys), BLOCK):
        every = np.arange(low, min(low + BLOCK, len(keys)))
        x, y = heads[every].astype(np.int64), tails[every].astype(np.int64)
        for third in thirds[kinds[x], kinds[y]].T:
            # of a pair of out-neighbours of two colours, the one of the first asks for the other
            live = np.flatnonzero(third >= (kinds[y] if iterate == "vertex" else 0))
            at, hue, head, other = every[live], third[live], x[live], y[live]
            lists = head * k + hue
            first = np.where(hue == kinds[other], at + 1, bounds[lists])
            count = bounds[lists + 1] - first
            if iterate == "edge":
                # or a neighbour of y is asked for at x, where those are fewer
                lists = other * k + hue
                fewer = bounds[lists + 1] - bounds[lists]
                shorter = fewer <= count
                first, count, other = np.where(shorter, bounds[lists], first), np.where(shorter, fewer, count), np.where(shorter, head, other)
            some = np.flatnonzero(count)
            live, first, count, other, hue = live[some], first[some].astype(np.int64), count[some].astype(np.int64), other[some], hue[some]
            upto = np.cumsum(count)
            m, done = 0, 0
            while m < len(live):
                # whole lists up to a step; a longer list comes in pieces
                stop = max(int(np.searchsorted(upto, done + STEP, "right")), m + 1)
                alone = stop == m + 1
                for skip in range(0, int(count[m]) if alone else 1, STEP):
                    take = np.minimum(count[m:stop] - skip, STEP) if alone else count[m:stop]
                    where = np.repeat(first[m:stop] + skip - (np.cumsum(take) - take), take) + np.arange(int(take.sum()))
                    c = tails[where].astype(np.int64)
                    if iterate == "edge":
                        asked = np.repeat((other[m:stop] * k + hue[m:stop]) * n, take) + c
                    else:
                        from_ = np.repeat(other[m:stop], take)
                        near, far = np.minimum(from_, c), np.maximum(from_, c)
                        asked = (near * k + kinds[far]) * n + far
                    hit = _has(keys, sieve, asked)
                    if len(hit):
                        edge = np.repeat(live[m:stop], take)[hit]
                        yield ids[x[edge]], ids[y[edge]], ids[c[hit]]
                done, m = int(upto[stop - 1]), stop


def waves(packs: DataFrame, spec: StyleSpec, orient: str) -> Iterator[DataFrame]:
    """(lane, n): how many triangles, by lane of one of their vertices; one table for each
    wave of trios, whose edges may be dropped when it is read."""
    ship(packs.sparkSession)
    c = packs.agg(F.sum("n").alias("n"), F.min("low").alias("low"), F.max("high").alias("high")).first()
    if not c["n"]:
        return
    colours, groups = _coloured(packs, spec.layout, c["n"], c["low"], c["high"])
    groups.sort(key=lambda x: -x[1])
    several = 1 if spec.residency == "nonpersistent" else max(1, -(-sum(n for _, n in groups) // WAVE_EDGES))
    for wave in range(several):
        own = [trios for trios, _ in groups[wave::several]]
        if own:
            yield _wave(packs, own, colours, spec, orient)
            sweep(packs.sparkSession)


def _wave(packs: DataFrame, groups: list[list[tuple[int, int, int]]], colours: Colours, spec: StyleSpec, orient: str) -> DataFrame:
    goes = [(i, j, t) for t, trios in enumerate(groups) for i, j in set().union(*map(_sides, trios))]
    to = packs.sparkSession.createDataFrame(goes, "i int, j int, t int")
    lanes, iterate = LANES[spec.granularity], spec.iterate

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bodies: dict[int, list[bytes]] = {}
        for batch in batches:
            for t, body in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                bodies.setdefault(t, []).append(body)
        for t in list(bodies):
            parts = [_unpack(x) for x in bodies.pop(t)]
            sides = [np.concatenate([p[k] for p in parts]) for k in (0, 1)]
            counts = np.zeros(lanes, np.int64)
            del parts
            # the arrays belong to the generator alone, which drops them early
            for found in triangles_of(sides.pop(0), sides.pop(), iterate, orient, colours, groups[t]):
                counts += np.bincount(np.mod(found[2], lanes), minlength=lanes)
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(lanes)), pa.array(counts)], ["lane", "n"])

    dealt = _split(packs, colours, {(i, j) for i, j, _ in goes}).join(F.broadcast(to), ["i", "j"]).select("t", "body").repartitionById(len(groups), F.col("t"))
    found = dealt.mapInArrow(run, "lane long, n long")
    return durable(found) if spec.visibility == "strict" else found
