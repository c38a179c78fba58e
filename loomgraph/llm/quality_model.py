"""Quality rules: exact text measures, then a calibrated n-gram model.

The model is a logistic regression over hashed features of the whole text: character
n-grams (of code points), words and word pairs, each kind as the mean weight of its
occurrences. It is fitted on the driver to a bounded, reproducible sample of labelled
documents (at most ``PER_CLASS`` of each class, the first by a hash of doc_id; one text of
each; of each kind the ``PER_KIND`` features that come most often), and calibrated by a
sigmoid fitted to the part of the sample that training doesn't see. Features of the
sample are made on the executors; the driver gets hashed counts only, 150 MB at most.

Documents are scored in Arrow batches against fixed thresholds: ``BANDS`` sort the
probability of being good into bands, and a document is kept if it passes the base rule
and its probability is at least ``KEEP``.

A null or empty text has no words and fails the base rule. Labels that are null or
contradict each other for a document are left out; of several texts of a labelled doc_id
the first by a hash is read. Without labels of both classes
there is no verdict, and the base rule decides alone. Repeated rows give repeated
results.
"""

from __future__ import annotations

import bisect
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from loomgraph.llm.common import id_and_text, map_texts
from loomgraph.sources.session import ship

#: Labelled documents of a class that training reads, at most.
PER_CLASS = 1500
#: Features of a kind that a labelled document gives to training, at most.
PER_KIND = 2048
#: Hashed features of a kind; code points of a character n-gram; least calibrated probability.
WIDTH_BITS, GRAM, KEEP = 17, 3, 0.5
#: Thresholds between the bands of probability: 0 bad, 1 doubtful, 2 fair, 3 good.
BANDS = (0.1, 0.5, 0.9)
STEPS, RATE, RIDGE = 80, 2.0, 1e-3

# fixed values: the base rule
LEAST_WORDS, WINDOW, MOST_REPEATED = 20, 8, 30
SYMBOLS = "#*$%&|<>"
BLANKS = " \t\n\r\x0b\x0c"

_WIDTH = 1 << WIDTH_BITS
_SHIFT = np.uint32(32 - WIDTH_BITS)
_ODD = [np.uint32(x) for x in (0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D, 0x27D4EB2F)]
_WINDOW_ODD = np.uint64(0x9E3779B97F4A7C15)


class Text:
    """A text's words, as numbers in order of first appearance, and its bytes."""

    def __init__(self, text: str):
        self.text, self.raw = text, text.encode("utf-8", "surrogatepass")
        self.words = self.raw.split()
        seen: dict[bytes, int] = {}
        self.ids = np.array([seen.setdefault(w, len(seen)) for w in self.words], np.uint64)
        self.distinct = list(seen)

    def measures(self) -> tuple[int, int, int, int, int]:
        """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words."""
        text = self.text
        return (
            len(self.words),
            len(text) - sum(map(text.count, BLANKS)),
            sum(map(text.count, SYMBOLS)),
            self._repeated_lines(),
            self._repeated_words(),
        )

    def _repeated_lines(self) -> int:
        lines = self.raw.split(b"\n")
        if len(lines) < 2:
            return 0
        lines = [x for x in lines if x.strip()]
        return len(lines) - len(set(lines))

    def _repeated_words(self) -> int:
        """Words within windows that occur twice or more, overlapping ones included."""
        n = len(self.ids) - WINDOW + 1
        if n < 2 or len(self.distinct) == len(self.ids):
            return 0
        ids, sums = self.ids, np.zeros(n, np.uint64)
        with np.errstate(over="ignore"):
            for j in range(WINDOW):
                sums = sums * _WINDOW_ODD + (ids[j : j + n] + np.uint64(1)) * np.uint64(0xD6E8FEB86659FD93)
            sums ^= sums >> np.uint64(32)
        order = np.argsort(sums, kind="stable")
        same = sums[order][1:] == sums[order][:-1]
        if not same.any():
            return 0
        twice = np.zeros(n, bool)
        twice[order[1:][same]] = True
        twice[order[:-1][same]] = True
        edges = np.zeros(len(ids) + 1, np.int64)
        at = np.flatnonzero(twice)
        edges[at] += 1
        edges[at + WINDOW] -= 1
        return int((np.cumsum(edges)[:-1] > 0).sum())

    def features(self) -> list[np.ndarray]:
        """Hashed feature numbers of each kind, one for each occurrence."""
        points = np.frombuffer(self.text.encode("utf-32-le", "surrogatepass"), "<u4")
        out = []
        with np.errstate(over="ignore"):
            n = max(0, len(points) - GRAM + 1)
            h = np.zeros(n, np.uint32)
            for j in range(GRAM):
                h = (h + points[j : j + n]) * _ODD[j]
            h ^= h >> np.uint32(15)
            out.append((h * _ODD[0]) >> _SHIFT)
            words = np.array(list(map(zlib.crc32, self.distinct)), np.uint32)[self.ids.astype(np.int64)] if self.words else np.empty(0, np.uint32)
            out.append((words * _ODD[1]) >> _SHIFT)
            # a word after itself counts as one feature, whichever word it is
            pairs = np.where(words[:-1] == words[1:], np.uint32(1), words[:-1] * _ODD[2] + words[1:])
            out.append((pairs * _ODD[3]) >> _SHIFT)
        return out


def base_failed(n_words: int, n_repeat_words: int) -> bool:
    return n_words < LEAST_WORDS or 100 * n_repeat_words > MOST_REPEATED * n_words


@dataclass(frozen=True)
class Model:
    """Weights (kind, feature), and the sigmoid's slope and shift after calibration."""

    weights: bytes
    slope: float
    shift: float

    def table(self) -> np.ndarray:
        return np.frombuffer(self.weights, np.float32).reshape(3, _WIDTH)

    def probability(self, text: Text, table: np.ndarray | None = None) -> float:
        table = self.table() if table is None else table
        raw = sum(float(table[k][f].mean()) for k, f in enumerate(text.features()) if len(f))
        return float(1 / (1 + np.exp(-np.clip(self.slope * raw + self.shift, -50, 50))))


_COUNTS = T.StructType(
    [T.StructField("good", T.IntegerType()), T.StructField("turn", T.LongType()), T.StructField("at", T.BinaryType()), T.StructField("share", T.BinaryType())]
)


def labelled_sample(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS) -> DataFrame:
    """(good, turn, text) of the sample; ``turn`` orders it by a hash of doc_id."""
    clean = (
        labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull())
        .groupBy(F.col("doc_id").cast("long").alias("doc_id"))
        .agg(F.min("quality").alias("low"), F.max("quality").alias("high"))
        .where("low = high")
        .select("doc_id", (F.col("low") > 0).cast("int").alias("good"), F.xxhash64("doc_id").alias("turn"))
    )
    chosen = None
    for value in (0, 1):
        part = clean.where(F.col("good") == value).orderBy("turn", "doc_id").limit(per_class)
        chosen = part if chosen is None else chosen.unionByName(part)
    # at most 2 * per_class rows of three numbers; then at most as many texts, however often
    # documents repeat an id: one of least hash is found by an aggregate of hashes first
    texts = id_and_text(docs).join(F.broadcast(chosen), "doc_id").withColumn("mark", F.xxhash64("text"))
    one = texts.groupBy("doc_id").agg(F.min("mark").alias("mark"))
    return texts.join(F.broadcast(one), ["doc_id", "mark"]).dropDuplicates(["doc_id"]).select("good", "turn", "text")


def train(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS) -> Model | None:
    """Fit and calibrate on the bounded sample; None if a class is missing."""
    arrow = _arrow(_COUNTS)

    def run(batches):
        for batch in batches:
            for r in batch.to_pylist():
                at, share = [], []
                for kind, found in enumerate(Text(r["text"]).features()):
                    where, n = np.unique(found, return_counts=True)
                    if len(where) > PER_KIND:
                        most = np.sort(np.lexsort((where, -n))[:PER_KIND])
                        where, n = where[most], n[most]
                    at.append((where + kind * _WIDTH).astype("<u4"))
                    share.append((n / max(1, len(found))).astype("<f4"))
                row = (r["good"], r["turn"], np.concatenate(at).tobytes(), np.concatenate(share).tobytes())
                yield pa.RecordBatch.from_arrays([pa.array([v], f.type) for v, f in zip(row, arrow, strict=True)], schema=arrow)

    rows = labelled_sample(docs, labels, per_class).mapInArrow(run, _COUNTS).collect()
    rows.sort(key=lambda r: (r["turn"], r["good"], bytes(r["at"]), bytes(r["share"])))
    if len({r["good"] for r in rows}) < 2:
        return None
    held = np.array([i % 4 == 3 for i in range(len(rows))])
    good = np.array([r["good"] for r in rows], np.float64)
    if len(set(good[held])) < 2 or len(set(good[~held])) < 2:
        held = np.zeros(len(rows), bool)
    fitted = [r for r, h in zip(rows, held, strict=True) if not h]
    weights = _descend([np.frombuffer(r["at"], "<u4") for r in fitted], [np.frombuffer(r["share"], "<f4") for r in fitted], good[~held])
    judged = held if held.any() else ~held
    raw = np.array([float(weights[np.frombuffer(r["at"], "<u4")] @ np.frombuffer(r["share"], "<f4")) for r, j in zip(rows, judged, strict=True) if j])
    slope, shift = _sigmoid(raw, good[judged])
    return Model(weights.astype(np.float32).tobytes(), slope, shift)


def _arrow(schema: T.StructType) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema

    return to_arrow_schema(schema)


def _descend(at: list[np.ndarray], share: list[np.ndarray], good: np.ndarray) -> np.ndarray:
    """Full-batch logistic regression with step sizes by feature; classes weigh alike."""
    sizes = np.array([len(a) for a in at])
    begins = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    at, share = np.concatenate(at).astype(np.int64), np.concatenate(share).astype(np.float64)
    row = np.repeat(np.arange(len(sizes)), sizes)
    mass = np.where(good > 0, 0.5 / max(1, (good > 0).sum()), 0.5 / max(1, (good <= 0).sum()))
    w, bias, past, past_bias = np.zeros(3 * _WIDTH), 0.0, np.full(3 * _WIDTH, 1e-12), 1e-12
    scale = 100.0  # shares are small; so are their gradients
    for _ in range(STEPS):
        z = np.add.reduceat(w[at] * share, begins) + bias
        off = (1 / (1 + np.exp(-np.clip(z, -50, 50))) - good) * mass
        slope = np.bincount(at, weights=share * off[row], minlength=3 * _WIDTH) + RIDGE * w / scale
        past += slope * slope
        past_bias += off.sum() ** 2
        w -= RATE * slope / np.sqrt(past)
        bias -= 0.1 * off.sum() / np.sqrt(past_bias)
    return w


def _sigmoid(raw: np.ndarray, good: np.ndarray) -> tuple[float, float]:
    """Slope and shift of least logistic loss, with targets drawn in by the class sizes."""
    up, down = (good > 0).sum(), (good <= 0).sum()
    target = np.where(good > 0, (up + 1) / (up + 2), 1 / (down + 2))
    mass = np.where(good > 0, 0.5 / max(1, up), 0.5 / max(1, down))
    spread = max(float(raw.std()), 1e-9)
    x = (raw - raw.mean()) / spread
    a, b = 1.0, 0.0
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(a * x + b, -50, 50)))
        off, v = (p - target) * mass, p * (1 - p) * mass
        g = np.array([off @ x, off.sum()])
        h = np.array([[v @ (x * x) + 1e-6, v @ x], [v @ x, v.sum() + 1e-6]])
        step = np.linalg.solve(h, g)
        step *= min(1.0, 2.0 / max(1e-12, float(np.abs(step).max())))
        a, b = a - step[0], b - step[1]
        if np.abs(step).max() < 1e-9:
            break
    a = max(a, 1e-6)  # a higher raw value never means less
    return float(a / spread), float(b - a * raw.mean() / spread)


RULES = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("n_words", T.LongType()),
        T.StructField("word_chars", T.LongType()),
        T.StructField("n_symbols", T.LongType()),
        T.StructField("n_dup_lines", T.LongType()),
        T.StructField("n_repeat_words", T.LongType()),
        T.StructField("base_failed", T.BooleanType()),
        T.StructField("kept", T.BooleanType()),
        T.StructField("probability", T.DoubleType()),
        T.StructField("band", T.IntegerType()),
    ]
)


def judge_documents(docs: DataFrame, model: Model | None, keep: float = KEEP) -> DataFrame:
    """Measures, verdict and calibrated probability of every document, in one pass.

    ``probability`` and ``band`` are null where there is no model or the text has no words."""

    def work(ids, texts):
        table = model.table() if model else None
        rows = []
        for t in texts:
            text = Text(t)
            n, chars, symbols, lines, repeated = text.measures()
            failed = base_failed(n, repeated)
            p = model.probability(text, table) if model and n else None
            rows.append((n, chars, symbols, lines, repeated, failed, not failed and (p is None or p >= keep), None if p is None else round(p, 6), None if p is None else bisect.bisect_right(BANDS, p)))
        columns = list(zip(*rows, strict=True)) if rows else [[]] * 9
        return {"doc_id": ids} | {f.name: list(c) for f, c in zip(RULES.fields[1:], columns, strict=True)}

    return map_texts(id_and_text(docs), RULES, work)


def kept_documents(docs: DataFrame, model: Model | None, keep: float = KEEP) -> DataFrame:
    """Rows of ``docs`` that are kept; columns stay as they are. One narrow pass."""
    ship(docs.sparkSession)
    @F.arrow_udf("boolean")
    def good(texts: pa.Array) -> pa.Array:
        table = model.table() if model else None

        def verdict(t):
            text = Text(t or "")
            n = len(text.words)
            return not base_failed(n, text._repeated_words()) and (model is None or model.probability(text, table) >= keep)

        return pa.array([verdict(t) for t in texts.to_pylist()], pa.bool_())

    return docs.where(good(F.coalesce(F.col("text"), F.lit(""))))
