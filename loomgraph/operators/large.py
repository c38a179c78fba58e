"""Rounds of the monotone kernel on packed edges: what a worker does with a part.

Same styles and answers as the plans of ``monotone``. Push: fresh senders relax their own
edges, and one candidate for each receiver leaves the part. Pull: receivers beside a fresh
neighbour take the best of all their neighbours' values, which come to the part. Separate
load and store: the values of the receivers come to the part too, and an arbitrary one of
the improving candidates is taken; a sender of improving candidates sends again.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from loomgraph.plans import packed
from loomgraph.plans.packed import NEVER, Parts, edges_of, found, in_lanes, opened, runs
from loomgraph.plans.rounds import LANES, Commits, RoundStat
from loomgraph.plans.styles import StyleSpec
from loomgraph.sources.session import sweep

_GOT = "v long, best long, msgs long, wins long, back boolean"


def suits(spec: StyleSpec) -> bool:
    """Whether the styles are among those that packed edges have."""
    return spec.determinism == "det" and spec.worklist != "dup" and spec.bits == 64 and (spec.update, spec.flow) != ("rw", "pull")


def _sorted(table: pa.Table, *columns: str) -> list[np.ndarray]:
    out = [table.column(c).to_numpy(zero_copy_only=False) for c in columns]
    order = np.argsort(out[0])
    return [x[order] for x in out]


def _told(out: list[tuple]) -> list[np.ndarray]:
    """Messages (v, cand, ord, n, wins, back) of all steps; None stands for none or zeros."""
    columns = []
    for k in range(6):
        own = [o[k] if o[k] is not None else np.full(len(o[0]), NEVER if k in (1, 2) else 0) for o in out]
        columns.append(np.concatenate(own).astype(np.int64) if own else np.zeros(0, np.int64))
    return columns


def _merged(rw: bool):
    """For each receiver the least candidate, or the first of an arbitrary order; and counts."""

    def merge(columns: list[np.ndarray]) -> list[np.ndarray]:
        v, cand, turns, n, wins, back = columns
        order = np.lexsort((turns if rw else cand, v))
        v = v[order]
        starts = np.flatnonzero(np.concatenate([[True], v[1:] != v[:-1]])) if len(v) else np.zeros(0, np.int64)
        if not len(v):
            return [v, cand, n, wins, back.astype(bool)]
        return [v[starts], cand[order][starts], *(np.add.reduceat(x[order], starts) for x in (n, wins)), np.add.reduceat(back[order], starts) > 0]

    return merge


def _from_senders(rows: pa.Table, k: int, ids: np.ndarray, val: np.ndarray, step: str, iterate: str):
    """(senders, receivers, candidates) of the edges of a row whose sender is among ids."""
    low, high = rows.column("low")[k].as_py(), rows.column("high")[k].as_py()
    at = int(np.searchsorted(ids, low))
    if at == len(ids) or ids[at] > high:
        return None
    owners, degrees, to, w = edges_of(rows, k)
    place, here = found(ids, owners)
    if not here.any():
        return None
    head = np.repeat(np.arange(len(owners)), degrees)
    own = here[head]
    # by vertex: a sender's value is read once and laid out along its edges; by edge: once for each edge
    sent = np.repeat(val[place], degrees)[own] if iterate == "vertex" else val[place[head[own]]]
    return owners[head[own]], to[own], sent + (w[own] if step == "weight" else 1 if step == "hop" else 0)


def _push(spec: StyleSpec, step: str) -> Callable[[pa.Table, pa.Table], list[np.ndarray]]:
    iterate, lane = spec.iterate, spec.granularity

    def work(rows: pa.Table, right: pa.Table) -> list[np.ndarray]:
        ids, val = _sorted(right, "v", "val")
        out = []
        for others, at in runs(rows) if len(ids) else ():
            best = n = None
            for k in at:
                if (sent := _from_senders(rows, k, ids, val, step, iterate)) is None:
                    continue
                if best is None:
                    best, n = np.full(len(others), NEVER), np.zeros(len(others), np.int64)
                via, to, cand = sent
                np.add.at(n, to, 1)
                np.minimum.at(best, *in_lanes(to, via, cand, lane, np.minimum))
            if best is not None:
                hit = np.flatnonzero(n)
                out.append((others[hit], best[hit], None, n[hit], None, None))
        return _told(out)

    return work


def _push_rw(spec: StyleSpec, step: str, turn: int) -> Callable[[pa.Table, pa.Table], list[np.ndarray]]:
    iterate = spec.iterate

    def work(rows: pa.Table, right: pa.Table) -> list[np.ndarray]:
        ids = sends = np.zeros(0, np.int64)
        shipped = []
        for own, (v, val, _) in opened(right, 2):
            if own:
                ids, sends = v, val
            else:
                shipped.append((v, val))
        out = []
        for others, at in runs(rows) if len(ids) else ():
            was, first, taken = (np.full(len(others), NEVER) for _ in range(3))
            n, wins = (np.zeros(len(others), np.int64) for _ in range(2))
            for v, val in shipped:
                place, here = found(others, v)
                was[place[here]] = val[here]
            for k in at:
                if (sent := _from_senders(rows, k, ids, sends, step, iterate)) is None:
                    continue
                via, to, cand = sent
                np.add.at(n, to, 1)
                better = cand < was[to]
                via, to, cand = via[better], to[better], cand[better]
                if not len(to):
                    continue
                np.add.at(wins, to, 1)
                x = (via.astype(np.uint64) + np.uint64(turn)) * np.uint64(0x9E3779B97F4A7C15)
                turns = ((x ^ (x >> np.uint64(32))) * np.uint64(0xBF58476D1CE4E5B9) >> np.uint64(2)).astype(np.int64)
                order = np.lexsort((turns, to))
                to, turns, cand = to[order], turns[order], cand[order]
                lead = np.concatenate([[True], to[1:] != to[:-1]])
                to, turns, cand = to[lead], turns[lead], cand[lead]
                earlier = turns < first[to]
                first[to[earlier]], taken[to[earlier]] = turns[earlier], cand[earlier]
                again = packed._distinct(via)
                out.append((again, None, None, None, None, np.ones(len(again))))
            hit = np.flatnonzero(n)
            out.append((others[hit], taken[hit], first[hit], n[hit], wins[hit], None))
        return _told(out)

    return work


def _pull(spec: StyleSpec, step: str) -> Callable[[pa.Table, pa.Table], list[np.ndarray]]:
    lane, data = spec.granularity, spec.drive == "data"

    def work(rows: pa.Table, right: pa.Table) -> list[np.ndarray]:
        out = []
        for others, at in runs(rows) if right.num_rows else ():
            held, new = np.full(len(others), NEVER), np.zeros(len(others), bool)
            for _, (v, val, fresh) in opened(right, 2):
                place, here = found(others, v)
                held[place[here]], new[place[here]] = val[here], fresh[here] > 0
            if data and not new.any():
                continue
            for k in at:
                owners, degrees, to, w = edges_of(rows, k)
                starts = np.cumsum(degrees) - degrees
                near = np.logical_or.reduceat(new[to], starts) if data else np.ones(len(owners), bool)
                if not near.any():
                    continue
                x = held[to]
                sends = x != NEVER
                x = np.where(sends, x + (w if step == "weight" else 1 if step == "hop" else 0), NEVER)
                if LANES[lane] > 1:
                    best = np.full(len(owners), NEVER)
                    np.minimum.at(best, *in_lanes(np.repeat(np.arange(len(owners)), degrees), others[to], x, lane, np.minimum))
                else:
                    best = np.minimum.reduceat(x, starts)
                near &= best != NEVER
                out.append((owners[near], best[near], None, np.add.reduceat(sends.astype(np.int64), starts)[near], None, None))
        return _told(out)

    return work


def rounds(parts: Parts, step: str, every: bool, source: int | None, spec: StyleSpec, most_rounds: int | None, vertices: DataFrame | None, commit: Commits) -> tuple[DataFrame, list[RoundStat], bool]:
    """(v, val) after the last round, what the rounds did, and whether nothing is left to do."""
    zero = F.lit(0).cast("long")
    first = F.greatest("v", F.lit(-(2**63))) if every else F.when(F.col("v") == F.lit(source), F.lit(0)).cast("long")
    start = parts.dealt(parts.vertices(vertices)).select("v", first.alias("val"), first.isNotNull().alias("fresh"))
    state, c = commit(start, {"n": F.count("*"), "f": F.count_if("fresh")})
    n, size, stats = c["n"], c["f"], []
    for turn in range(1, (most_rounds or n + 1) + 1):
        if not size:
            return state, stats, True
        there = state.where("val is not null")
        if spec.flow == "pull":
            values, work = parts.shipped(there.select("v", "val", "fresh")), _pull(spec, step)
        elif spec.update == "rw":
            # receivers' values go to the parts of their senders, with what their own part sends
            sending = F.lit(True) if spec.drive == "topology" else F.col("fresh")
            values, work = parts.shipped(there.select("v", "val", sending.alias("sending")), "sending"), _push_rw(spec, step, turn)
        else:
            values, work = parts.at_home((there if spec.drive == "topology" else there.where("fresh")).select("v", "val")), _push(spec, step)
        got = parts.exchange(values, 6, work, _merged(spec.update == "rw"), _GOT)
        better = F.col("best").isNotNull() & (F.col("val").isNull() | (F.col("best") < F.col("val")))
        again = F.coalesce("back", F.lit(False)) if spec.drive == "data" else F.lit(False)
        after = parts.beside(state.select("v", "val"), got, n).select(
            "v",
            F.when(better, F.col("best")).otherwise(F.col("val")).alias("val"),
            (F.coalesce(better, F.lit(False)) | again).alias("fresh"),
            F.coalesce(better, F.lit(False)).alias("improved"),
            F.coalesce("msgs", zero).alias("msgs"),
            F.greatest(F.coalesce("wins", zero) - 1, zero).alias("lost"),
        )
        state, c = commit(after, {"f": F.count_if("fresh"), "i": F.count_if("improved"), "m": F.sum("msgs"), "l": F.sum("lost")})
        size = c["f"]
        stats.append(RoundStat(turn, size, c["m"] or 0, c["i"], c["l"] or 0))
        sweep(parts.spark)
    return state, stats, not size


def part_arrays(rows: pa.Table, fresh: np.ndarray | None, step: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(src, dst, what an edge adds) of a part, or of its senders ``fresh`` (sorted) alone."""
    out = []
    for others, at in runs(rows):
        for k in at:
            if fresh is None:
                owners, degrees, to, w = edges_of(rows, k)
                src = np.repeat(owners, degrees)
                out.append((src, others[to], w if step == "weight" else np.full(len(src), 1 if step == "hop" else 0)))
            elif (sent := _from_senders(rows, k, fresh, np.zeros(len(fresh), np.int64), step, "vertex")) is not None:
                out.append((sent[0], others[sent[1]], sent[2]))
    return tuple(np.concatenate([o[k] for o in out]) if out else np.zeros(0, np.int64) for k in range(3))
