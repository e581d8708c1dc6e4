"""Operator 10: character n-gram linear classifier with naive Bayes log-count ratio features."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .learning import brief, gram_keys, held_out, labelled_sample, sampled_documents, sigmoid
from .textscan import LOWER, blocks, trimmed

BITS = 18
SIZES = range(3, 7)
PER_CLASS = 4000
#: Log likelihood ratio from which on the classes' counts of a gram count as different; such grams are the features.
LEAST_GAIN = 4.0
SMOOTH = 1.0
ROUNDS = 300
#: Text that the fit scans at once on the driver; only chosen grams of it are kept.
FIT_BLOCK_BYTES = 1 << 18
#: Pairs of text and feature whose products the fit holds at once.
FIT_PAIRS = 1 << 20


def gram_counts(texts: list[str], y: np.ndarray, bits: int, sizes: range) -> tuple[np.ndarray, np.ndarray]:
    """How many texts of class 1, and of class 0, hold each gram."""
    out = np.zeros((2, 1 << bits), dtype=np.int64)
    for row, col in _grams(texts, bits, sizes):
        for k in (0, 1):
            out[k] += np.bincount(col[y[row] == k], minlength=1 << bits)
    return out[1], out[0]


def log_ratios(pos: np.ndarray, neg: np.ndarray, n1: float, n0: float, smooth: float = SMOOTH) -> np.ndarray:
    """Log of the ratio of the smoothed shares of texts that hold each gram."""
    return np.log((pos + smooth) / (n1 + 2 * smooth)) - np.log((neg + smooth) / (n0 + 2 * smooth))


def gains(pos: np.ndarray, neg: np.ndarray, n1: float, n0: float, smooth: float = SMOOTH) -> np.ndarray:
    """Log likelihood ratio of two shares against one share, for each gram."""
    p, q, m = (pos + smooth) / (n1 + 2 * smooth), (neg + smooth) / (n0 + 2 * smooth), (pos + neg + 2 * smooth) / (n1 + n0 + 4 * smooth)
    return n1 * (p * np.log(p / m) + (1 - p) * np.log((1 - p) / (1 - m))) + n0 * (q * np.log(q / m) + (1 - q) * np.log((1 - q) / (1 - m)))


def _grams(texts: list[str], bits: int, sizes: range):
    """Row and gram of each pair, a small block at a time."""
    done, mask = 0, np.uint32((1 << bits) - 1)
    for block in blocks(pa.array(texts, type=pa.large_string()), max_bytes=FIT_BLOCK_BYTES):
        keys = gram_keys(block, LOWER[block.data], sizes, bits)
        yield (keys >> np.uint32(bits)).astype(np.int64) + done, keys & mask
        done += block.n


def fit(texts: list[str], labels: np.ndarray, bits: int = BITS, sizes: range = SIZES, least: float = LEAST_GAIN, l2: float = 1e-3, rounds: int = ROUNDS) -> tuple[np.ndarray, float]:
    """Weight of each hashed gram (presence) and the bias.

    Every gram whose likelihood ratio reaches ``least`` is a feature, however many there are, scaled by the log
    ratio of its smoothed document counts in the two classes; logistic regression weighs the scaled features.
    """
    weights = np.zeros(1 << bits, dtype=np.float32)
    if not len(labels) or labels.min() == labels.max():
        return weights, (30.0 if len(labels) and labels.min() == 1 else -30.0) if len(labels) else 0.0
    y = labels.astype(float)
    n1, n0 = y.sum(), len(y) - y.sum()
    pos, neg = gram_counts(texts, labels, bits, sizes)
    ratio = log_ratios(pos, neg, n1, n0)
    chosen = np.flatnonzero(gains(pos, neg, n1, n0) >= least)
    place = np.full(1 << bits, -1, dtype=np.int32)
    place[chosen] = np.arange(len(chosen))
    kept = ((row[at].astype(np.int32), place[col[at]]) for row, col in _grams(texts, bits, sizes) for at in [place[col] >= 0])
    w, b = scaled_logistic(list(_joined(kept)), ratio[chosen], y, np.where(y == 1, 0.5 / n1, 0.5 / n0), l2, rounds)
    weights[chosen] = w
    return weights, b


def _joined(pairs):
    """The same pairs in parts of ``FIT_PAIRS`` or little more."""
    held, n = [], 0
    for pair in pairs:
        held.append(pair)
        n += len(pair[0])
        if n >= FIT_PAIRS:
            yield tuple(np.concatenate(x) for x in zip(*held))
            held, n = [], 0
    if held:
        yield tuple(np.concatenate(x) for x in zip(*held))


def scaled_logistic(parts: list[tuple[np.ndarray, np.ndarray]], scale: np.ndarray, y: np.ndarray, weight: np.ndarray, l2: float, rounds: int) -> tuple[np.ndarray, float]:
    """Weights of presence features (row, col) whose values are ``scale[col]``, times the scale, and the bias.

    Accelerated gradient steps on the weighted loss with penalty l2 on the unscaled weights.
    The features' values are never laid out: products run over the pairs with the scaled weights,
    a part at a time, so that beside the pairs only one part's products are held.
    """
    n, m = len(y), len(scale)

    def total(size, products):
        out = np.zeros(size)
        for at, value in products:
            out += np.bincount(at, value, size)
        return out

    def ahead(v):
        scaled = scale * v
        return total(n, ((row, scaled[col]) for row, col in parts))

    def back(u):
        return scale * total(m, ((col, u[row]) for row, col in parts))

    v, top = np.ones(m) / max(m, 1) ** 0.5, 1.0
    for _ in range(8):
        v = back(weight * ahead(v))
        top = np.linalg.norm(v) or 1.0
        v /= top
    step = 1 / (0.25 * (top * 1.1 + 1) + l2)
    w, b = np.zeros(m), 0.0
    pw, pb, t = w.copy(), b, 1.0
    for _ in range(rounds):
        err = weight * (sigmoid(ahead(pw) + pb) - y)
        nw, nb = pw - step * (back(err) + l2 * pw), pb - step * err.sum()
        nt = (1 + (1 + 4 * t * t) ** 0.5) / 2
        pw, pb = nw + (t - 1) / nt * (nw - w), nb + (t - 1) / nt * (nb - b)
        w, b, t = nw, nb, nt
    return w * scale, float(b)


def score_block(block, weights: np.ndarray, bias: float, bits: int, sizes: range) -> np.ndarray:
    keys = gram_keys(block, LOWER[block.data], sizes, bits)
    w = weights[keys & np.uint32((1 << bits) - 1)]
    at = w != 0
    return sigmoid(np.bincount((keys[at] >> np.uint32(bits)).astype(np.int64), w[at], block.n) + bias)


def score_toxicity(docs: DataFrame, labelled: DataFrame, label: str = "toxic", modulus: int = 5, remainder: int = 0, per_class: int = PER_CLASS, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, held_out, score and predicted (score >= 0.5) of every row.

    Learns from at most ``per_class`` labelled rows of each class that are not held
    out, of texts up to ``FIT_TEXT_BYTES`` long, classes weighted alike.  Null and empty texts have no grams of their own
    and get the bias' score; without labels of both classes the score is constant.  Repeated rows
    are scored one by one; an empty table gives no row.  Texts are scored whole, at some hundred bytes of memory a
    byte; columns other than those named are not looked at.
    """
    sample = sampled_documents(brief(docs, text), labelled_sample(labelled, label, modulus, remainder, per_class), per_class, doc_id, text)
    rows = sorted((r[0], r[1] or "", r[2]) for r in sample.collect())  # bounded by per_class and FIT_TEXT_BYTES
    model = docs.sparkSession.sparkContext.broadcast(fit([r[1] for r in rows], np.array([r[2] for r in rows])))
    table = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"))
    bits, sizes = BITS, SIZES

    def run(batches):
        weights, bias = model.value
        for batch in batches:
            for block in blocks(batch.column(1)):
                got = score_block(block, weights, bias, bits, sizes)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(block.lo, block.n), pa.array(got)], names=["doc_id", "score"])

    out = table.mapInArrow(trimmed(run), f"doc_id {dict(table.dtypes)['doc_id']}, score double")
    return out.select("doc_id", held_out(F.col("doc_id"), modulus, remainder).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
