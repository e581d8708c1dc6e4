"""What the three classifiers share: bounded labelled samples, gram keys, small solvers."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .textscan import mix64


def held_out(doc_id: Column, modulus: int, remainder: int) -> Column:
    """crc32 of the id as text has this remainder; a null id is never held out."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % modulus == remainder, F.lit(False))


def labelled_sample(labelled: DataFrame, label: str, modulus: int, remainder: int, per_class: int, doc_id: str = "doc_id") -> DataFrame:
    """Ids and labels to learn from: not held out, at most ``per_class`` ids of each label.

    The sample is the ids of smallest hash, so it does not depend on the order of
    rows.  An id with several labels has the smallest.  Counts by leading bits of the hash tell
    where each label's sample ends, and only the ids up to there are ranked: ``per_class`` and
    one slice of 2**-16 of a label, however many rows it has.  What is broadcast is one row a
    label, less than the model fitted on ``per_class`` rows of each.
    """
    known = labelled.where(F.col(label).isNotNull() & F.col(doc_id).isNotNull()).where(~held_out(F.col(doc_id), modulus, remainder))
    ids = known.groupBy(F.col(doc_id).alias("doc_id")).agg(F.min(label).alias("label")).withColumn("slice", F.shiftright(F.xxhash64("doc_id"), 48))
    slices = ids.groupBy("label", "slice").agg(F.count(F.lit(1)).alias("k"))
    before = F.sum("k").over(Window.partitionBy("label").orderBy("slice")) - F.col("k")
    last = slices.withColumn("before", before).where(F.col("before") < per_class).groupBy("label").agg(F.max("slice").alias("last"))
    order = Window.partitionBy("label").orderBy(F.xxhash64("doc_id"), "doc_id")
    near = ids.join(F.broadcast(last), "label").where(F.col("slice") <= F.col("last"))
    return near.withColumn("place", F.row_number().over(order)).where(F.col("place") <= per_class).select("doc_id", "label")


#: Longest text (bytes) that a model is fitted on where texts travel to the driver; longer ones are scored like all others.
FIT_TEXT_BYTES = 1 << 16


def sampled_documents(docs: DataFrame, sample: DataFrame, per_class: int, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, text and label of the sampled ids; the sample (bounded by its parameter) is broadcast."""
    return docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")).join(F.broadcast(sample), "doc_id")


def brief(docs: DataFrame, text: str) -> DataFrame:
    """Rows whose text is at most ``FIT_TEXT_BYTES`` long; with the sample's bound this bounds what reaches the driver."""
    return docs.where(F.coalesce(F.octet_length(text), F.lit(0)) <= FIT_TEXT_BYTES)


def gram_keys(block, data: np.ndarray, sizes: range, bits: int) -> np.ndarray:
    """Distinct (row, gram) pairs of a block, sorted: row << bits | hashed byte n-gram.

    Grams never cross rows; a row is seen with the one space that ends it and, for
    its start, the space before it.
    """
    padded = np.concatenate([np.array([0x20], dtype=np.uint8), data])
    bounds = np.append(block.starts, len(data))
    row = np.repeat(np.arange(block.n, dtype=np.uint32), np.diff(bounds))
    keys = []
    code = np.zeros(len(padded), dtype=np.uint64)
    for n in range(1, sizes.stop):
        code = code[: len(padded) - n + 1] * np.uint64(257) + padded[n - 1 :].astype(np.uint64) + np.uint64(1)
        if n not in sizes:
            continue
        h = (mix64(code + np.uint64(n << 60)) >> np.uint64(64 - bits)).astype(np.uint32)
        # The gram at padded position i starts at byte i - 1; it must end within the row of its last byte.
        last = np.arange(len(h)) + n - 2
        ok = last >= 0
        first_row = row[np.clip(np.arange(len(h)) - 1, 0, None)]
        at_edge = np.zeros(len(h), dtype=bool)
        at_edge[block.starts[block.starts < len(h)]] = True  # begins with the space before a row
        own = row[np.clip(last, 0, len(row) - 1)]
        ok &= (first_row == own) | (at_edge & (np.arange(len(h)) + n - 2 < bounds[np.clip(own + 1, 0, block.n)]))
        at = np.flatnonzero(ok)
        keys.append((own[at] << np.uint32(bits)) | h[at])
    if not keys:
        return np.zeros(0, dtype=np.uint32)
    all_keys = np.sort(np.concatenate(keys))
    return all_keys[np.concatenate([[True], all_keys[1:] != all_keys[:-1]])] if len(all_keys) else all_keys


GRAM_BITS = 26


def exact_grams(block, data: np.ndarray, sizes: range) -> np.ndarray:
    """Distinct (row, gram) pairs of a block, sorted: row << 26 | length << 24 | the gram's bytes, for grams of up to 3 bytes.

    A row is seen with one space before and one after it.
    """
    if not block.n:
        return np.zeros(0, dtype=np.uint64)
    bounds = np.append(block.starts, len(data))
    # One space before each row; the space that ends it is there.
    padded = np.full(len(data) + block.n, 0x20, dtype=np.uint8)
    row = np.repeat(np.arange(block.n), np.diff(bounds))
    padded[np.arange(len(data)) + row + 1] = data
    row = np.repeat(np.arange(block.n, dtype=np.uint64), np.diff(bounds) + 1)
    keys, code = [], np.zeros(len(padded), dtype=np.uint64)
    for n in range(1, sizes.stop):
        m = len(padded) - n + 1
        if m <= 0:
            break
        code = (code[:m] << np.uint64(8)) | padded[n - 1 :]
        if n in sizes:
            at = np.flatnonzero(row[:m] == row[n - 1 :])
            keys.append((row[at] << np.uint64(GRAM_BITS)) | np.uint64(n << 24) | code[at])
    out = np.concatenate(keys)
    out.sort()
    return out[np.concatenate([[True], out[1:] != out[:-1]])]


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def logistic_fit(row: np.ndarray, col: np.ndarray, value: np.ndarray, y: np.ndarray, weight: np.ndarray, n_cols: int, l2: float, l1: float = 0.0, rounds: int = 300) -> tuple[np.ndarray, float]:
    """Weighted logistic regression on sparse triples by accelerated proximal gradient; the bias is free."""
    n = len(y)
    weight = weight / weight.sum()
    # Lipschitz bound by power iteration on the weighted Gram matrix.
    v = np.ones(n_cols) / max(n_cols, 1) ** 0.5
    top = 1.0
    for _ in range(15):
        u = np.bincount(row, value * v[col], n)
        v = np.bincount(col, value * (weight * u)[row], n_cols)
        top = np.linalg.norm(v) or 1.0
        v /= top
    step = 1 / (0.25 * (top * 1.1 + 1) + l2)
    w, b = np.zeros(n_cols), float(np.log((weight @ y + 1e-6) / (1 - weight @ y + 1e-6)))
    pw, pb, t = w.copy(), b, 1.0
    for _ in range(rounds):
        err = weight * (sigmoid(np.bincount(row, value * pw[col], n) + pb) - y)
        nw = pw - step * (np.bincount(col, value * err[row], n_cols) + l2 * pw)
        nw = np.sign(nw) * np.maximum(np.abs(nw) - step * l1, 0)
        nb = pb - step * err.sum()
        nt = (1 + (1 + 4 * t * t) ** 0.5) / 2
        pw, pb = nw + (t - 1) / nt * (nw - w), nb + (t - 1) / nt * (nb - b)
        w, b, t = nw, nb, nt
    return w, b
