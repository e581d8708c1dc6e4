"""Operator 8: quality rules per document, pooled into verdicts per host."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .staging import stage
from .textscan import LEAD, SPACE_WORDS, RangeHash, class_table, scan, window_hash, word_bounds

SYMBOLS = class_table(lambda b: b in b"#*$%&|<>")


def repeated_in_row(row: np.ndarray, value: np.ndarray) -> np.ndarray:
    """For each (row, value): whether the pair occurs again in the input."""
    again = np.zeros(len(value), dtype=bool)
    if len(value) > 1:
        order = np.lexsort((value, row))
        r, v = row[order], value[order]
        same = (r[1:] == r[:-1]) & (v[1:] == v[:-1])
        mark = np.zeros(len(value), dtype=bool)
        mark[1:] |= same
        mark[:-1] |= same
        again[order] = mark
    return again


def measures(block) -> list[pa.Array]:
    """Word, symbol, line and repetition counts of each row of the block."""
    data, n = block.data, block.n
    begin, end = word_bounds(data, SPACE_WORDS)
    row = block.row_of(begin)
    n_words = np.bincount(row, minlength=n)

    points = np.concatenate([[0], np.cumsum(LEAD[data] & SPACE_WORDS[data], dtype=np.int64)])
    marks = np.concatenate([[0], np.cumsum(SYMBOLS[data], dtype=np.int64)])
    lo, hi = block.starts, block.ends
    word_chars, n_symbols = points[hi] - points[lo], marks[hi] - marks[lo]

    hashes = RangeHash(data)
    # Lines: cut at \n and at the row's end; those without a word do not count.
    cut = np.union1d(np.flatnonzero(data == 0x0A), hi)
    line_from = np.concatenate([[0], cut[:-1] + 1])
    words_before = np.searchsorted(begin, np.stack([line_from, cut]))
    full = words_before[1] > words_before[0]
    line_from, line_to = line_from[full], cut[full]
    line_row, line_hash = block.row_of(line_from), hashes(line_from, line_to)
    dup = np.zeros(n, dtype=np.int64)
    if len(line_row):
        order = np.lexsort((line_hash, line_row))
        r, h = line_row[order], line_hash[order]
        later = (r[1:] == r[:-1]) & (h[1:] == h[:-1])
        dup = np.bincount(r[1:][later], minlength=n)

    # Words under any 3-word window that the row holds twice or more.
    triples = window_hash(hashes(begin, end), 3)
    whole = row[2:] == row[: len(triples)] if len(triples) else np.zeros(0, bool)
    at = np.flatnonzero(whole)
    hot = at[repeated_in_row(row[at], triples[at])]
    covered = np.zeros(len(begin) + 3, dtype=bool)
    for j in range(3):
        covered[hot + j] = True
    n_repeat = np.bincount(row[covered[: len(begin)]], minlength=n)
    return [pa.array(c.astype(np.int64)) for c in (n_words, word_chars, n_symbols, dup, n_repeat)]


def document_measures(docs: DataFrame, keep: list[str], text: str = "text") -> DataFrame:
    """The base counts and base_failed of every row, beside the kept columns."""
    out = scan(docs, keep, measures, "n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint", text)
    return out.withColumn("base_failed", (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")))


def rule_failures() -> dict:
    """Rules whose failures are pooled by host (name: condition)."""
    n, chars = F.col("n_words"), F.greatest(F.col("word_chars"), F.lit(1))
    return {
        "base": F.col("base_failed"),
        "symbols": 10 * F.col("n_symbols") > chars,
        "lines": (F.col("n_dup_lines") >= 10) & (20 * F.col("n_dup_lines") > n),
    }


def host_verdicts(measured: DataFrame, host: str = "source", reject_rate: float = 0.6, sigmas: float = 2.0) -> DataFrame:
    """One row per host (null is a host): failures of each rule, shrunk rates, and the verdict.

    For each rule a beta prior is fitted to the hosts' rates by moments; a host's
    rate becomes the posterior mean.  A host is rejected when for some rule the
    posterior mean less ``sigmas`` posterior deviations exceeds ``reject_rate``, so
    a host with few documents is never rejected on them alone.
    """
    rules = rule_failures()
    hosts = measured.groupBy(F.col(host).alias("host")).agg(
        F.count(F.lit(1)).alias("n_docs"), *[F.sum(c.cast("bigint")).alias(f"fail_{k}") for k, c in rules.items()]
    )
    prior = hosts.agg(
        *[
            x
            for k in rules
            for x in (
                (F.sum(f"fail_{k}") / F.sum("n_docs")).alias(f"mean_{k}"),
                F.coalesce(F.var_pop(F.col(f"fail_{k}") / F.col("n_docs")), F.lit(0.0)).alias(f"var_{k}"),
            )
        ]
    )
    out = hosts.crossJoin(F.broadcast(prior))  # one row of prior moments
    bad = F.lit(False)
    for k in rules:
        mean = F.least(F.greatest(F.coalesce(F.col(f"mean_{k}"), F.lit(0.0)), F.lit(1e-3)), F.lit(1 - 1e-3))
        weight = F.least(F.greatest(mean * (1 - mean) / F.greatest(F.col(f"var_{k}"), F.lit(1e-4)) - 1, F.lit(2.0)), F.lit(1000.0))
        a = mean * weight + F.col(f"fail_{k}")
        total = weight + F.col("n_docs")
        rate = a / total
        out = out.withColumn(f"rate_{k}", rate)
        bad = bad | (rate - sigmas * F.sqrt(rate * (1 - rate) / (total + 1)) > reject_rate)
    return out.withColumn("host_rejected", bad).drop(*[f"{m}_{k}" for m in ("mean", "var") for k in rules])


def filter_by_host(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", host: str = "source", **verdict) -> DataFrame:
    """Every row with its counts, base_failed, its host's verdict and kept.

    Null text has no words and fails the base; rows with a null host share one
    verdict; repeated rows count as often as they occur; an empty table gives no row.  Texts of any
    length are measured whole, at some eighty bytes of memory a byte; columns other than the three
    named are not looked at.  The table of hosts is
    joined without a hint: Spark broadcasts it only below its own size threshold
    and splits a hot host otherwise.
    """
    table = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"), F.col(host).alias("host"))
    measured = stage(document_measures(table, ["doc_id", "host"]), "op8")
    hosts = stage(host_verdicts(measured, "host", **verdict), "op8")  # a plain table, so that the join can split a hot host
    joined = measured.alias("m").join(hosts.alias("h"), F.col("m.host").eqNullSafe(F.col("h.host")), "left")
    return joined.select("m.*", F.col("h.host_rejected"), *[F.col(f"h.rate_{k}") for k in rule_failures()]).withColumn(
        "kept", ~F.col("base_failed") & ~F.coalesce("host_rejected", F.lit(False))
    )
