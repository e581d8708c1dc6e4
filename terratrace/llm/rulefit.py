"""Operator 2: quality by a sparse ensemble of rules over document statistics.

Boosted shallow trees are grown on a bounded labelled sample; every path from a
root is a conjunctive rule; lasso logistic regression keeps a few rules, and these
are compiled into one Spark column expression over the statistics.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .hostrules import SYMBOLS, repeated_in_row
from .learning import held_out, labelled_sample, logistic_fit, sampled_documents, sigmoid
from .textscan import LEAD, SPACE_WORDS, RangeHash, class_table, kept_columns, scan, window_hash, word_bounds

PER_CLASS = 6000
TREES, DEPTH, BINS, RATE = 40, 3, 32, 0.3
LASSO = 1e-3

_UPPER = class_table(lambda b: 0x41 <= b <= 0x5A)
_LOWERCASE = class_table(lambda b: 0x61 <= b <= 0x7A)
_DIGIT = class_table(lambda b: 0x30 <= b <= 0x39)
_STOP = class_table(lambda b: b in b".!?")
_PUNCT = class_table(lambda b: 0x21 <= b <= 0x2F or 0x3A <= b <= 0x40 or 0x5B <= b <= 0x60 or 0x7B <= b <= 0x7E)
STATS = ["log_words", "word_len", "upper", "digit", "symbol", "bang", "bar", "punct", "wide", "stops", "line_words", "dup_lines", "distinct_words", "top_word", "repeat_triples", "short_words", "long_words", "ends_symbol", "lower"]


def statistics(block) -> list[pa.Array]:
    """The statistics of each row; shares of code points or of words, 0 for texts without any."""
    data, n = block.data, block.n
    begin, end = word_bounds(data, SPACE_WORDS)
    row = block.row_of(begin)
    words = np.bincount(row, minlength=n)
    per_word = np.maximum(words, 1)

    def total(table: np.ndarray) -> np.ndarray:
        sums = np.concatenate([[0], np.cumsum(table[data], dtype=np.int64)])
        return sums[block.ends] - sums[block.starts]

    chars = np.maximum(total(LEAD & SPACE_WORDS), 1)
    hashes = RangeHash(data)
    h = hashes(begin, end)
    order = np.lexsort((h, row))
    r, s = row[order], h[order]
    fresh = np.ones(len(r), dtype=bool)
    fresh[1:] = (r[1:] != r[:-1]) | (s[1:] != s[:-1])
    heads = np.flatnonzero(fresh)
    top = np.zeros(n)
    if len(heads):
        np.maximum.at(top, r[heads], np.diff(np.append(heads, len(r))))
    triples = window_hash(h, 3)
    at = np.flatnonzero(row[2:] == row[: len(triples)]) if len(triples) else np.zeros(0, np.int64)
    again = at[repeated_in_row(row[at], triples[at])]
    cut = np.union1d(np.flatnonzero(data == 0x0A), block.ends)
    start = np.concatenate([[0], cut[:-1] + 1])
    w = np.searchsorted(begin, np.stack([start, cut]))
    full = w[1] > w[0]
    line_row, line_hash = block.row_of(start[full]), hashes(start[full], cut[full])
    lines = np.bincount(line_row, minlength=n)
    dup = np.bincount(line_row[repeated_in_row(line_row, line_hash)], minlength=n)
    size = end - begin
    last = data[end - 1] if len(end) else data[:0]
    made = {
        "log_words": np.log1p(words),
        "word_len": chars / per_word,
        "upper": total(_UPPER) / chars,
        "digit": total(_DIGIT) / chars,
        "symbol": total(SYMBOLS) / chars,
        "bang": total(class_table(lambda b: b == 0x21)) / chars,
        "bar": total(class_table(lambda b: b == 0x7C)) / per_word,
        "punct": total(_PUNCT) / chars,
        "wide": total(class_table(lambda b: b >= 0xC0)) / chars,
        "stops": total(_STOP) / per_word,
        "line_words": words / np.maximum(lines, 1),
        "dup_lines": dup / np.maximum(lines, 1),
        "distinct_words": np.bincount(r[heads], minlength=n) / per_word,
        "top_word": top / per_word,
        "repeat_triples": np.bincount(row[again], minlength=n) / per_word,
        "short_words": np.bincount(row[size <= 2], minlength=n) / per_word,
        "long_words": np.bincount(row[size > 12], minlength=n) / per_word,
        "ends_symbol": np.bincount(row[SYMBOLS[last] | (last == 0x21)], minlength=n) / per_word,
        "lower": total(_LOWERCASE) / chars,
    }
    return [pa.array(np.asarray(made[k], dtype=np.float64)) for k in STATS]


@dataclass(frozen=True)
class Rule:
    """A conjunction of (statistic, is_above, threshold) and its weight."""

    terms: tuple[tuple[int, bool, float], ...]
    weight: float = 0.0

    def holds(self, x: np.ndarray) -> np.ndarray:
        out = np.ones(len(x), dtype=bool)
        for k, above, cut in self.terms:
            out &= (x[:, k] > cut) if above else (x[:, k] <= cut)
        return out

    def column(self) -> Column:
        out = F.lit(True)
        for k, above, cut in self.terms:
            out = out & ((F.col(STATS[k]) > cut) if above else (F.col(STATS[k]) <= cut))
        return out


def tree_rules(x: np.ndarray, y: np.ndarray, weight: np.ndarray, trees: int = TREES, depth: int = DEPTH) -> list[Rule]:
    """All paths of boosted trees (logistic loss, quantile cuts, Newton leaves)."""
    cuts = [np.unique(np.quantile(x[:, k], np.linspace(0, 1, BINS + 1)[1:-1])) for k in range(x.shape[1])]
    codes = np.stack([np.searchsorted(c, x[:, k], side="left") for k, c in enumerate(cuts)], axis=1)
    rules: dict[tuple, None] = {}
    z = np.zeros(len(y))
    rng = np.random.default_rng(7)

    def grow(at: np.ndarray, terms: tuple, left: int, grad: np.ndarray, hess: np.ndarray) -> None:
        if terms:
            rules[terms] = None
        g, h = grad[at].sum(), hess[at].sum()
        best = (1e-6, None)
        if left and len(at) >= 20:
            for k in range(x.shape[1]):
                if not len(cuts[k]):
                    continue
                gs = np.cumsum(np.bincount(codes[at, k], grad[at], len(cuts[k]) + 1))[:-1]
                hs = np.cumsum(np.bincount(codes[at, k], hess[at], len(cuts[k]) + 1))[:-1]
                gain = gs**2 / (hs + 1e-3) + (g - gs) ** 2 / (h - hs + 1e-3) - g**2 / (h + 1e-3)
                j = int(gain.argmax())
                if gain[j] > best[0]:
                    best = (gain[j], (k, j))
        if best[1] is None:
            z[at] -= RATE * g / (h + 1e-3)
            return
        k, j = best[1]
        low = codes[at, k] <= j
        if low.all() or not low.any():
            z[at] -= RATE * g / (h + 1e-3)
            return
        cut = float(cuts[k][j])
        grow(at[low], terms + ((k, False, cut),), left - 1, grad, hess)
        grow(at[~low], terms + ((k, True, cut),), left - 1, grad, hess)

    for _ in range(trees):
        p = sigmoid(z)
        own = np.flatnonzero(rng.random(len(y)) < 0.6)
        grow(own, (), depth, weight * len(y) * (p - y), weight * len(y) * p * (1 - p) + 1e-9)
    return [Rule(t) for t in rules]


def fit(x: np.ndarray, y: np.ndarray, lasso: float = LASSO) -> tuple[list[Rule], float]:
    """Rules with non-zero lasso weights, and the bias."""
    if not len(y) or y.min() == y.max():
        return [], 0.0 if not len(y) else (30.0 if y.min() == 1 else -30.0)
    weight = np.where(y == 1, 0.5 / (y == 1).sum(), 0.5 / (y == 0).sum())
    rules = tree_rules(x, y.astype(float), weight)
    if not rules:
        return [], 0.0
    held = np.stack([r.holds(x) for r in rules], axis=1)
    _, unique = np.unique(held, axis=1, return_index=True)
    rules, held = [rules[i] for i in sorted(unique)], held[:, sorted(unique)]
    row, col = np.nonzero(held)
    w, b = logistic_fit(row, col, np.ones(len(row)), y.astype(float), weight, len(rules), l2=0.0, l1=lasso, rounds=500)
    return [Rule(r.terms, float(v)) for r, v in zip(rules, w) if v], b


def score_column(rules: list[Rule], bias: float) -> Column:
    """The ensemble as one column expression over the statistics."""
    total = F.lit(float(bias))
    for r in rules:
        total = total + F.when(r.column(), F.lit(r.weight)).otherwise(F.lit(0.0))
    return 1 / (1 + F.exp(-total))


def document_statistics(docs: DataFrame, keep: list[str], text: str = "text") -> DataFrame:
    return scan(docs, keep, statistics, ", ".join(f"{k} double" for k in STATS), text)


def learn(docs: DataFrame, labelled: DataFrame, label: str = "quality", modulus: int = 4, remainder: int = 2, per_class: int = PER_CLASS, doc_id: str = "doc_id", text: str = "text") -> tuple[list[Rule], float]:
    """Fits the rules on at most ``per_class`` labelled rows of each class that are not held out."""
    sample = sampled_documents(docs, labelled_sample(labelled, label, modulus, remainder, per_class), per_class, doc_id, text)
    rows = sorted(tuple(r) for r in document_statistics(sample, ["doc_id", "label"]).collect())  # bounded by per_class
    x = np.array([r[2:] for r in rows], dtype=float).reshape(len(rows), len(STATS))
    return fit(x, np.array([r[1] for r in rows], dtype=int))


def score_quality(docs: DataFrame, labelled: DataFrame, threshold: float = 0.7, modulus: int = 4, remainder: int = 2, doc_id: str = "doc_id", text: str = "text", keep: list[str] | None = None, **learning) -> DataFrame:
    """Every row's doc_id (and kept columns), held_out, score and predicted (score >= threshold).

    Null and empty texts have all statistics 0 and are scored by the same rules;
    without labels of both classes the score is constant.  Repeated rows are scored one by one;
    an empty table gives no row.  Texts of any length are measured whole, at some hundred bytes of memory a
    byte.  A kept column whose name is one of the result's or a statistic's comes back as ``in_<name>``.
    """
    rules, bias = learn(docs, labelled, modulus=modulus, remainder=remainder, doc_id=doc_id, text=text, **learning)
    own, keep = kept_columns(keep or [], ["doc_id", "held_out", "score", "predicted", *STATS])
    table = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"), *own)
    scored = document_statistics(table, ["doc_id", *keep]).withColumn("score", score_column(rules, bias))
    return scored.select("doc_id", *keep, held_out(F.col("doc_id"), modulus, remainder).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
