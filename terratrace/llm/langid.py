"""Operator 6: language by string kernels, Nyström landmarks and ridge regression.

The kernel of two texts is the number of byte n-grams (1 to 3) that both hold,
divided by the geometric mean of their own numbers (blended spectrum, presence).  Landmark
texts span the feature space; one-versus-rest ridge regression on it gives one column of
coefficients per language.  Only grams that some landmark holds matter to a kernel with it, so
a batch of texts is scored by two matrix products: its presence matrix over these grams
with the landmarks' gives all kernels, and these with the coefficients the margins; the
two right factors are multiplied once.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .learning import GRAM_BITS, brief, exact_grams, held_out, labelled_sample, sampled_documents
from .textscan import LOWER, blocks, class_table, trimmed

SIZES = range(1, 4)
PER_CLASS = 800
LANDMARKS = 60
RIDGE = 1e-2
SHARPNESS = 6.0
#: Rows of one presence matrix.
BATCH_ROWS = 128
ASCII_LETTER = class_table(lambda b: 0x41 <= b <= 0x5A or 0x61 <= b <= 0x7A)
_GRAM = np.uint64((1 << GRAM_BITS) - 1)


def grams_of(texts: list[str]) -> list[np.ndarray]:
    """The sorted distinct grams of each text."""
    out = []
    for block in blocks(pa.array(texts, type=pa.large_string())):
        keys = exact_grams(block, LOWER[block.data], SIZES)
        cut = np.searchsorted(keys, np.arange(block.n + 1, dtype=np.uint64) << np.uint64(GRAM_BITS))
        out += [(keys[a:b] & _GRAM).astype(np.uint32) for a, b in zip(cut[:-1], cut[1:])]
    return out


def presence(grams: list[np.ndarray], known: np.ndarray) -> np.ndarray:
    """0/1 matrix of texts by known grams (sorted)."""
    out = np.zeros((len(grams), len(known)), dtype=np.float32)
    if len(known):
        for k, g in enumerate(grams):
            at = np.searchsorted(known, g)
            at[at == len(known)] = 0
            out[k, at[known[at] == g]] = 1
    return out


def fit(texts: list[str], langs: list[str], landmarks: int = LANDMARKS, ridge: float = RIDGE) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[str]]:
    """(known grams, gram x language coefficients, bias per language, languages); landmarks are taken per language."""
    names = sorted(set(langs))
    if not names:
        return np.zeros(0, dtype=np.uint32), np.zeros((0, 0), dtype=np.float32), np.zeros(0), names
    y = np.array([names.index(x) for x in langs])
    chosen = np.concatenate([np.flatnonzero(y == k)[:landmarks] for k in range(len(names))])
    held = grams_of([texts[i] for i in chosen])
    known = np.unique(np.concatenate(held))
    marks = presence(held, known)
    marks /= np.sqrt(np.maximum(marks.sum(axis=1, keepdims=True), 1))
    kernel = np.empty((len(texts), len(chosen)))
    for lo in range(0, len(texts), BATCH_ROWS):
        own = grams_of(texts[lo : lo + BATCH_ROWS])
        kernel[lo : lo + BATCH_ROWS] = (presence(own, known) @ marks.T) / np.sqrt(np.maximum([len(g) for g in own], 1))[:, None]
    values, vectors = np.linalg.eigh((marks @ marks.T).astype(float))
    solid = values > 1e-6 * values.max()
    project = vectors[:, solid] / np.sqrt(values[solid])
    phi = kernel @ project
    share = np.array([1 / max((y == k).sum(), 1) for k in range(len(names))])[y] / len(names)
    mean = share @ phi
    target = np.where(y[:, None] == np.arange(len(names)), 1.0, -1.0)
    base = share @ target
    gram = (phi - mean).T @ ((phi - mean) * share[:, None])
    coef = np.linalg.solve(gram + ridge * np.trace(gram) / len(gram) * np.eye(len(gram)), ((phi - mean) * share[:, None]).T @ (target - base))
    return known, (marks.T @ (project @ coef)).astype(np.float32), base - mean @ coef, names


def margins(block, known: np.ndarray, weights: np.ndarray, bias: np.ndarray) -> np.ndarray:
    """One-versus-rest margins of a block's rows, by products of presence matrices."""
    keys = exact_grams(block, LOWER[block.data], SIZES)
    row = (keys >> np.uint64(GRAM_BITS)).astype(np.int64)
    counts = np.bincount(row, minlength=block.n)
    gram = (keys & _GRAM).astype(np.uint32)
    at = np.searchsorted(known, gram)
    at[at == len(known)] = 0
    ok = known[at] == gram
    row, at = row[ok], at[ok]
    out = np.empty((block.n, weights.shape[1]))
    for lo in range(0, block.n, BATCH_ROWS):
        hi = min(lo + BATCH_ROWS, block.n)
        a, b = np.searchsorted(row, [lo, hi])
        own = np.zeros((hi - lo, len(known)), dtype=np.float32)
        own[row[a:b] - lo, at[a:b]] = 1
        out[lo:hi] = own @ weights
    return out / np.sqrt(np.maximum(counts, 1))[:, None] + bias


def has_letter(block) -> np.ndarray:
    """Whether each row holds a letter of any script."""
    seen = np.concatenate([[0], np.cumsum(ASCII_LETTER[block.data], dtype=np.int64)])
    out = seen[block.ends] > seen[block.starts]
    wide = np.concatenate([[0], np.cumsum(block.data >= 0x80, dtype=np.int64)])
    for k in np.flatnonzero(~out & (wide[block.ends] > wide[block.starts])):
        out[k] = any(c.isalpha() for c in block.data[block.starts[k] : block.ends[k]].tobytes().decode())
    return out


def identify(docs: DataFrame, modulus: int = 3, remainder: int = 1, per_class: int = PER_CLASS, doc_id: str = "doc_id", text: str = "text", lang: str = "lang") -> DataFrame:
    """doc_id, held_out, lang_pred and score of every row.

    Learns from at most ``per_class`` rows of each non-null lang that are not held
    out, of texts up to ``FIT_TEXT_BYTES`` long.  Null text and text without a letter give ``und`` with score 0, as do all
    rows when there is nothing to learn from.  Repeated rows are judged one by one (and learned
    from once); of equal margins the language first in order wins; an empty table gives no row.  Texts are
    scored whole, at some hundred bytes of memory a byte; columns other than the three named are not looked at.
    """
    short = brief(docs.where(F.col(text).isNotNull()), text)
    sample = sampled_documents(short, labelled_sample(short, lang, modulus, remainder, per_class, doc_id), per_class, doc_id, text)
    rows = sorted({(r[0], r[1], r[2]) for r in sample.collect() if r[1]})  # bounded by per_class and FIT_TEXT_BYTES for each language
    model = docs.sparkSession.sparkContext.broadcast(fit([r[1] for r in rows], [r[2] for r in rows]))
    table = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"))

    def run(batches):
        known, weights, bias, names = model.value
        for batch in batches:
            for block in blocks(batch.column(1)):
                if names:
                    z = margins(block, known, weights, bias)
                    best = z.argmax(axis=1)
                    e = np.exp(SHARPNESS * (z - z.max(axis=1, keepdims=True)))
                    score = 1 / e.sum(axis=1)
                    ok = has_letter(block)
                    said = [names[k] if o else "und" for k, o in zip(best, ok)]
                    score = np.where(ok, score, 0.0)
                else:
                    said, score = ["und"] * block.n, np.zeros(block.n)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(block.lo, block.n), pa.array(said, type=pa.string()), pa.array(score)], names=["doc_id", "lang_pred", "score"])

    out = table.mapInArrow(trimmed(run), f"doc_id {dict(table.dtypes)['doc_id']}, lang_pred string, score double")
    return out.select("doc_id", held_out(F.col("doc_id"), modulus, remainder).alias("held_out"), "lang_pred", "score")
