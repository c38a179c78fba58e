"""Static range asymmetric numeral system over interleaved lanes, in numpy.

States are 64-bit, renewed by 32-bit words. Symbol t of a block belongs to lane
t mod W; all lanes of a block take a step together. The encoder runs from the last
step to the first, the decoder forward; the states at every ``every``-th step and
the place in the stream then are kept, so that a block can be decoded from any of
these checkpoints on.
"""

from __future__ import annotations

import functools
import struct
import zlib
from dataclasses import dataclass

import numpy as np

LOW = np.uint64(1 << 31)
WORD = np.uint64(32)
MAGIC = b"LGRA"
_HEAD = struct.Struct("<4sHHIIIIIII")  # magic, bits, spare, lanes, tokens, docs, every, table's crc, ids' crc, words


def quantise(counts: np.ndarray, bits: int) -> np.ndarray:
    """Frequencies of sum 2**bits in the ratio of the counts; a symbol seen has 1 at least."""
    counts = np.asarray(counts, np.float64)
    seen = counts > 0
    scale = 1 << bits
    if seen.sum() > scale:
        raise ValueError("more symbols than slots; raise bits")
    freq = np.zeros(len(counts), np.int64)
    if not seen.any():
        return freq
    freq[seen] = np.maximum(1, np.floor(counts[seen] * (scale / counts.sum()))).astype(np.int64)
    order = np.argsort(-counts, kind="stable")
    rest = scale - int(freq.sum())
    if rest > 0:
        freq[order[0]] += rest
    at = 0
    while rest < 0:  # what rounding up gave is taken from the largest, half at most
        take = min(-rest, int(freq[order[at]]) // 2)
        freq[order[at]] -= take
        rest += take
        at = (at + 1) % len(order)
    return freq


@dataclass(frozen=True)
class Table:
    """Frequencies and their sums; slots are inverted once."""

    packed: bytes
    bits: int

    @functools.cached_property
    def freq(self) -> np.ndarray:
        return np.frombuffer(self.packed, "<u4").astype(np.uint64)

    @functools.cached_property
    def before(self) -> np.ndarray:
        return np.concatenate([[0], np.cumsum(self.freq)[:-1]]).astype(np.uint64)

    @functools.cached_property
    def symbol(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.freq), dtype=np.uint32), self.freq.astype(np.int64))

    @functools.cached_property
    def both(self) -> np.ndarray:
        """Frequency above 32 bits of the sum before it: one look-up for both."""
        return (self.freq << WORD) | self.before

    @functools.cached_property
    def crc(self) -> int:
        return zlib.crc32(self.packed)


@functools.lru_cache(maxsize=4)
def table(packed: bytes, bits: int) -> Table:
    return Table(packed, bits)


def _push(ids: np.ndarray, t: Table, lanes: int, every: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(words of the stream, states at the checkpoints, places in the stream)."""
    n = len(ids)
    steps = -(-n // lanes)
    x = np.full(lanes, LOW, np.uint64)
    bits, top = np.uint64(t.bits), np.uint64(63 - t.bits)
    words: list[np.ndarray] = [np.empty(0, np.uint32)] * steps
    kept = np.empty((-(-steps // every), lanes), np.uint64)
    freq, before = t.freq[ids], t.before[ids]
    limit = freq << top
    for j in range(steps - 1, -1, -1):
        own = slice(j * lanes, (j + 1) * lanes)
        f = freq[own]
        y = x[: len(f)]
        full = np.flatnonzero(y >= limit[own])
        words[j] = y[full].astype(np.uint32)
        y[full] >>= WORD
        q, rest = np.divmod(y, f)
        q <<= bits
        q += rest
        np.add(q, before[own], out=y)
        if j % every == 0:
            kept[j // every] = x
    sizes = np.array([len(w) for w in words], np.int64)
    places = np.concatenate([[0], np.cumsum(sizes)])[:-1][::every] if steps else np.empty(0)
    return np.concatenate(words) if steps else np.empty(0, np.uint32), kept, places.astype(np.uint32)


def _pull(words: np.ndarray, x: np.ndarray, at: int, n: int, t: Table, lanes: int) -> np.ndarray:
    """The next n symbols from given states and place."""
    out = np.empty(n, np.uint32)
    x, bits, mask, low = x.copy(), np.uint64(t.bits), np.uint64((1 << t.bits) - 1), np.uint64((1 << 32) - 1)
    words = words.astype(np.uint64)
    for begin in range(0, n, lanes):
        y = x[: min(lanes, n - begin)]
        slot = y & mask
        s = t.symbol[slot]
        both = t.both[s]
        y = (both >> WORD) * (y >> bits) + slot - (both & low)
        short = np.flatnonzero(y < LOW)
        y[short] = (y[short] << WORD) | words[at : at + len(short)]
        at += len(short)
        x[: len(y)] = y
        out[begin : begin + len(y)] = s
    return out


def _sums(ids: np.ndarray, stride: int) -> np.ndarray:
    """A checksum of the ids of each stretch between checkpoints."""
    whole = ids.astype("<u4")
    return np.array([zlib.crc32(whole[at : at + stride]) for at in range(0, len(whole), stride)], np.uint32)


def pack(doc_ids: np.ndarray, lengths: np.ndarray, ids: np.ndarray, t: Table, lanes: int, every: int) -> bytes:
    """One block as it is in a file: head, documents, checkpoints, stream."""
    words, kept, places = _push(ids, t, lanes, every)
    head = _HEAD.pack(MAGIC, t.bits, 0, lanes, len(ids), len(doc_ids), every, t.crc, zlib.crc32(ids.astype("<u4")), len(words))
    body = b"".join(
        [
            np.asarray(doc_ids, "<i8").tobytes(),
            np.asarray(lengths, "<u4").tobytes(),
            places.astype("<u4").tobytes(),
            _sums(ids, lanes * every).astype("<u4").tobytes(),
            kept.astype("<u8").tobytes(),
            words.astype("<u4").tobytes(),
        ]
    )
    return head + struct.pack("<I", zlib.crc32(body)) + body


@dataclass
class Block:
    doc_ids: np.ndarray
    lengths: np.ndarray
    n: int
    lanes: int
    every: int
    places: np.ndarray
    sums: np.ndarray
    kept: np.ndarray
    words: np.ndarray
    t: Table

    def decode(self, checkpoint: int = 0, checkpoints: int | None = None) -> np.ndarray:
        """Symbols from a checkpoint on, over so many checkpoints or to the end. Each stretch
        between checkpoints has a checksum of its own, wherever reading starts."""
        if not self.n:
            return np.empty(0, np.uint32)
        stride = self.every * self.lanes
        begin = checkpoint * stride
        end = self.n if checkpoints is None else min(self.n, begin + checkpoints * stride)
        out = _pull(self.words, self.kept[checkpoint], int(self.places[checkpoint]), end - begin, self.t, self.lanes)
        found = _sums(out, stride)
        if (found != self.sums[checkpoint : checkpoint + len(found)]).any():
            raise ValueError("the ids of a block don't have its checksum")
        return out


def unpack(raw: bytes, t: Table) -> Block:
    """Read a block; raises if a byte has changed or another table is given."""
    size = _HEAD.size
    magic, bits, _, lanes, n, docs, every, of_table, of_ids, n_words = _HEAD.unpack_from(raw)
    body = memoryview(raw)[size + 4 :]
    if magic != MAGIC or struct.unpack_from("<I", raw, size)[0] != zlib.crc32(body):
        raise ValueError("not a block, or a damaged one")
    if bits != t.bits or of_table != t.crc:
        raise ValueError("the block was written with another table")
    checkpoints, at, parts = -(-(-(-n // lanes)) // every), 0, []
    for kind, count in (("<i8", docs), ("<u4", docs), ("<u4", checkpoints), ("<u4", checkpoints), ("<u8", checkpoints * lanes), ("<u4", n_words)):
        parts.append(np.frombuffer(body, kind, count, at))
        at += parts[-1].nbytes
    return Block(parts[0], parts[1], n, lanes, every, parts[2], parts[3], parts[4].reshape(checkpoints, lanes).astype(np.uint64), parts[5], t)
