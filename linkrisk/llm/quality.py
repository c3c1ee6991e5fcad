"""Quality classifier: naive Bayes log-count ratios as scales of n-gram indicators, and a linear hinge-loss model over them.

Indicators are hashed: words, pairs of words, and n-grams of word shapes (case, punctuation, length, whether the word before
comes again), which carry over to words never seen. The model is fitted by dual coordinate descent, and its margins become
probabilities by a sigmoid fitted to margins of held-back parts. Fitting takes a bounded sample of labelled rows,
`SAMPLE_PER_CLASS` of each class, chosen by a hash of doc_id; scoring is one pass without a shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkrisk.llm.common import map_bounded, text_of
from linkrisk.llm.ngram_join import Shingler
from linkrisk.llm.tokenizer import texts

#: Most labelled rows of each class in a fit.
SAMPLE_PER_CLASS = 6000
BITS, EPOCHS, COST, SMOOTHING, PARTS = 18, 12, 1.0, 1.0, 3
#: A text scores 1 from here on.
ACCEPT = 0.3
_U = np.uint64
_UPPER, _OTHER = np.zeros(256, np.int64), np.zeros(256, np.int64)
_UPPER[65:91] = 1
_OTHER[[b for b in range(33, 127) if not chr(b).isalnum()]] = 1


class Indicators:
    """Sorted numbers of the n-grams that a text has."""

    def __init__(self) -> None:
        self.shingler = Shingler(1)

    def __call__(self, text: str) -> np.ndarray:
        words = self.shingler.words(text)
        if not len(words):
            return np.zeros(0, np.int32)
        data = np.frombuffer(text.encode(), np.uint8)
        space = (data == 32) | ((data >= 9) & (data <= 13))
        edge = np.flatnonzero(np.diff(space, prepend=True, append=True))
        start, end = edge[::2], edge[1::2]

        def within(table: np.ndarray) -> np.ndarray:
            sums = np.concatenate([[0], np.cumsum(table[data])])
            return sums[end] - sums[start]

        length, upper, other = end - start, within(_UPPER), within(_OTHER)
        letters = length - other
        case = np.where(upper == 0, 0, np.where((upper > 1) & (2 * upper >= letters), 2, 1))
        tail = np.where(_OTHER[data[end - 1]] > 0, data[end - 1], 0)
        again = np.zeros(len(words), np.int64)
        again[1:] = words[1:] == words[:-1]
        size = np.digitize(length, [2, 4, 8, 16])
        shape = (((case * 4 + np.minimum(other, 3)) * 256 + tail) * 2 + again).astype(np.uint64)
        rough = (case * 16 + np.minimum(other, 3) * 4 + again * 2).astype(np.uint64)
        grams = [words, shape * _U(8) + size.astype(np.uint64) + _U(1 << 40)]
        pair = words[:-1] * _U(0x9E3779B97F4A7C15) + words[1:]
        grams.append(pair)
        for n, base in ((2, shape), (3, shape), (4, rough), (6, rough)):
            if len(words) >= n:
                h = np.full(len(words) - n + 1, n, np.uint64)
                for i in range(n):
                    h = h * _U(0xD6E8FEB86659FD93) + base[i : len(words) - n + 1 + i]
                    h ^= h >> _U(32)
                grams.append(h)
        h = np.concatenate(grams) * _U(0xBF58476D1CE4E5B9)
        h = (h ^ (h >> _U(31))) * _U(0x94D049BB133111EB)
        return np.unique((h >> _U(64 - BITS)).astype(np.int32))


def log_count_ratios(rows: list[np.ndarray], y: np.ndarray) -> np.ndarray:
    """log of the smoothed share of each indicator among the positive texts' over that among the negative ones'."""
    counts = [np.full(1 << BITS, SMOOTHING) for _ in range(2)]
    for x, label in zip(rows, y, strict=True):
        counts[int(label > 0)][x] += 1
    p, q = counts[1] / counts[1].sum(), counts[0] / counts[0].sum()
    return np.log(p / q)


def dual_descent(rows: list[np.ndarray], scale: np.ndarray, y: np.ndarray, weight: np.ndarray, seed: int = 1) -> tuple[np.ndarray, float]:
    """(w, bias) of the hinge-loss model on unit rows of scaled indicators; each dual variable lies in 0..COST*weight."""
    short = scale.astype(np.float32)  # the rows' values are the largest thing in a fit
    x = [(v := short[r]) / max(np.sqrt(v @ v), 1e-12) for r in rows]
    w, bias = np.zeros(len(scale)), 0.0
    alpha, order = np.zeros(len(rows)), np.random.Generator(np.random.PCG64(seed))
    norm = np.array([v @ v + 1.0 for v in x])
    for _ in range(EPOCHS):
        moved = 0.0
        for i in order.permutation(len(rows)).tolist():
            r, v = rows[i], x[i]
            gradient = y[i] * (w[r] @ v + bias) - 1
            new = min(max(alpha[i] - gradient / norm[i], 0.0), COST * weight[i])
            step = (new - alpha[i]) * y[i]
            if step:
                w[r] += step * v
                bias += step
                moved = max(moved, abs(new - alpha[i]))
                alpha[i] = new
        if moved < 1e-3:
            break
    return w, bias


def sigmoid_of(margins: np.ndarray, y: np.ndarray, weight: np.ndarray) -> tuple[float, float]:
    """(a, b) of 1 / (1 + exp(-(a*m + b))), by Newton steps on the weighted log loss with smoothed targets."""
    pos, neg = weight[y > 0].sum(), weight[y < 0].sum()
    target = np.where(y > 0, (pos + 1) / (pos + 2), 1 / (neg + 2))
    a, b = 1.0, 0.0
    x = np.stack([margins, np.ones_like(margins)], axis=1)
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(a * margins + b, -35, 35)))
        g = x.T @ (weight * (p - target)) + 1e-6 * np.array([a, b])
        h = (x * (weight * np.maximum(p * (1 - p), 1e-6))[:, None]).T @ x + 1e-6 * np.eye(2)
        step = np.clip(np.linalg.solve(h, g), -2, 2)
        a, b = a - step[0], b - step[1]
        if abs(step).max() < 1e-7:
            break
    return max(a, 1e-3), b


@dataclass
class Model:
    """weights: scale times w of each indicator; scale: for the rows' norms."""

    weights: np.ndarray
    scale: np.ndarray
    bias: float
    a: float
    b: float

    def margin(self, row: np.ndarray) -> float:
        v = self.scale[row]
        return float(self.weights[row].sum() / max(np.sqrt(v @ v), 1e-12)) + self.bias

    def score(self, row: np.ndarray) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.a * self.margin(row) + self.b, -35, 35))))


def fit(rows: list[np.ndarray], labels: np.ndarray, shares: tuple[float, float]) -> Model | None:
    """A model from indicators and 0/1 labels; shares are the classes' shares among all labelled rows. None without both
    classes."""
    y = np.where(labels > 0, 1.0, -1.0)
    if len(set(y.tolist())) < 2:
        return None
    n = len(y)
    balance = np.where(y > 0, n / (2 * (y > 0).sum()), n / (2 * (y < 0).sum()))
    natural = np.where(y > 0, shares[1] * n / (y > 0).sum(), shares[0] * n / (y < 0).sum())

    def train(some: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
        part = [rows[i] for i in some]
        scale = log_count_ratios(part, y[some])
        w, bias = dual_descent(part, scale, y[some], balance[some])
        return scale * w, scale, bias

    fold = np.arange(n) % PARTS
    margins = np.zeros(n)
    for k in range(PARTS):
        inside = np.flatnonzero(fold != k)
        if len(set(y[inside].tolist())) == 2:
            m = Model(*train(inside), 1, 0)
            for i in np.flatnonzero(fold == k):
                margins[i] = m.margin(rows[i])
    a, b = sigmoid_of(margins, y, natural)
    return Model(*train(np.arange(n)), a, b)


def held_out(doc_id: str = "doc_id"):
    return F.crc32(F.col(doc_id).cast("long").cast("string").cast("binary")) % 5 == 0


def fit_quality(docs: DataFrame, labels: DataFrame, per_class: int = SAMPLE_PER_CLASS) -> Model | None:
    """Fits on at most `per_class` rows of each label, never on held-out ones. Rows whose label is not 0 or 1 and labels
    without a document teach nothing."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality")).where("quality in (0, 1)").where(~held_out()).distinct()
    counts = {r["quality"]: r["n"] for r in known.groupBy("quality").agg(F.count("*").alias("n")).collect()}
    picked = None
    for c in (0, 1):
        some = known.where(F.col("quality") == c).orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_class)
        picked = some if picked is None else picked.unionByName(some)
    sample = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text")).join(F.broadcast(picked), "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of = Indicators()
        for b in batches:
            rows = [of(t).tobytes() for t in texts(b.column(2))]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(rows, pa.binary())], ["doc_id", "quality", "indicators"])

    got = sorted(map_bounded(sample.select("doc_id", "quality", "text"), run, "doc_id long, quality int, indicators binary").collect(), key=lambda r: (r["doc_id"], r["quality"], bytes(r["indicators"])))
    total = max(1, sum(counts.values()))
    return fit([np.frombuffer(r["indicators"], np.int32) for r in got], np.array([r["quality"] for r in got]), (counts.get(0, 0) / total, counts.get(1, 0) / total))


def score_quality(docs: DataFrame, model: Model | None) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every whole text; null counts as empty and empty texts get the score of a text
    without indicators. Without a model every score is 0.5. Only the text is an input of a score."""
    small = None if model is None else Model(model.weights.astype(np.float32), model.scale.astype(np.float32), model.bias, model.a, model.b)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of = Indicators()
        for b in batches:
            s = [0.5 if small is None else small.score(of(t)) for t in texts(b.column(2))]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(s, pa.float64()), pa.array([int(x >= ACCEPT) for x in s], pa.int32())], ["doc_id", "held_out", "score", "predicted"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(held_out(), F.lit(False)).alias("held_out"), text_of().alias("text"))
    return rows.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def accepted(docs: DataFrame, model: Model | None, accept: float = ACCEPT) -> DataFrame:
    """The documents, all columns, whose text scores at least `accept`."""
    if model is None:
        return docs
    small = Model(model.weights.astype(np.float32), model.scale.astype(np.float32), model.bias, model.a, model.b)
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of = Indicators()
        for b in batches:
            yield b.filter(pa.array([small.score(of(t or "")) >= accept for t in texts(b.column(at))], pa.bool_()))

    return map_bounded(docs, run, docs.schema)
