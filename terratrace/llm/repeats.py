"""Operator 5: exact repeats of fixed length by prefix-free parsing.

A rolling hash runs over each text; the position of its least value in every
window of ``REACH`` positions is a trigger, so triggers depend on nearby bytes only
and every string of the repeat length has one.  Triggers cut the text into phrases: all windows of
the repeat length whose first ``REACH`` positions share a trigger form one phrase,
and a text is the list (parse) of its phrases.  The bytes that all windows of a trigger
share are the phrase's core; equal windows lie in phrases of one core, at one offset
from the trigger.

1. Cores are counted over the corpus.  Phrases whose core occurs once have no repeated
   window and end there; the others are collapsed to the dictionary, the distinct
   phrases with their counts.  All windows of a phrase that occurs twice are repeated.
2. Suffix array of the parse: the dictionary's phrases are put, by one distributed sort, into
   the order of what follows their trigger, and each is compared with its neighbours.
3. Suffix array of the dictionary: those that may still share a window are sorted by what
   precedes their trigger, read backwards, and compared with their neighbours again.
4. Combined order: the window that begins o units before the trigger is the same in two
   phrases when they agree on o units backwards and on length - o units forwards.
   Neighbours in either order settle nearly all windows.  What is left, and the first window of each
   run of equal neighbours, is counted over the corpus by hash.

Both orders are range-partitioned on whole strings, so a core with any number of phrases is
dealt over many tasks.  At the edges of a partition a neighbour is unknown and counts as equal
for pruning only, never as a match.

Units are bytes, or whole words: then lengths and reach count words, and words are
equal whatever white space parts them.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .staging import small_batches, stage, unstage
from .textscan import MULT, SPACE_WORDS, RangeHash, blocks, codes, kept_columns, mix64, runs_per_row, trimmed, word_bounds

LENGTH = 400
REACH, GRAM = 192, 16
#: Words that the rolling hash covers where units are words.
WORD_GRAM = 4


def triggers(data: np.ndarray, reach: int, gram: int = GRAM) -> np.ndarray:
    """For each position p: where the rolling hash is least (leftmost) in p .. p + reach - 1."""
    h, k, m = codes(data), 1, int(MULT)
    while k < gram:
        h = h[:-k] * np.uint64(m) + h[k:]
        m, k = m * m % (1 << 64), 2 * k
    key = (mix64(h) & np.uint64(0xFFFFFFFF00000000)) | np.arange(len(h), dtype=np.uint64)
    rows = -(-len(key) // reach)
    grid = np.full(rows * reach, np.iinfo(np.uint64).max, dtype=np.uint64)
    grid[: len(key)] = key
    grid = grid.reshape(rows, reach)
    ahead = np.minimum.accumulate(grid, axis=1).ravel()
    behind = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    best = np.minimum(behind[: len(behind) - reach + 1], ahead[reach - 1 :])
    return (best & np.uint64(0xFFFFFFFF)).astype(np.int64)


def word_places(block) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Where the words of a block begin and end, and the offsets of each row's words among them."""
    begin, end = word_bounds(block.data, SPACE_WORDS)
    return begin, end, runs_per_row(block.row_of(begin), block.n)


class Units:
    """The units of a block, bytes or whole words: data, and each row's first unit and number of units."""

    def __init__(self, block, words: bool = False):
        self.gram = WORD_GRAM if words else GRAM
        if not words:
            self.data, self.starts, self.sizes = block.data, block.starts, block.sizes
            return
        begin, end, offsets = word_places(block)
        self.data = RangeHash(block.data)(begin, end)
        self.starts, self.sizes = offsets[:-1], np.diff(offsets)


def phrases(units: Units, length: int, reach: int):
    """Rows, first window, number of windows and offset of the trigger of each phrase, its core and whole hash."""
    ok = np.flatnonzero(units.sizes >= length)
    if not len(ok):
        return None
    count, start = units.sizes[ok] - length + 1, units.starts[ok]
    at = np.repeat(start - np.concatenate([[0], np.cumsum(count)[:-1]]), count) + np.arange(count.sum())
    row = np.repeat(ok, count)
    t = triggers(units.data, reach, units.gram)[at]
    fresh = np.ones(len(at), dtype=bool)
    fresh[1:] = (t[1:] != t[:-1]) | (row[1:] != row[:-1])
    i = np.flatnonzero(fresh)
    size = np.diff(np.append(i, len(at)))
    lo, t = at[i], t[i]
    core = RangeHash(units.data)(t, t + length - reach + 1)
    whole = RangeHash(units.data, 1)(lo, lo + size + length - 1) + (t - lo).astype(np.uint64)
    return row[i], lo - units.starts[row[i]], size, t - lo, core.view(np.int64), whole.view(np.int64)


def _phrase_table(docs: DataFrame, length: int, reach: int, words: bool) -> DataFrame:
    def run(batches):
        for batch in batches:
            for block in blocks(batch.column(2)):
                got = phrases(Units(block, words), length, reach)
                if got is None:
                    continue
                row, lo, size, back, core, whole = got
                take = pa.array(row + block.lo)
                small = [pa.array(x.astype(np.int32)) for x in (lo, size, back)]
                yield pa.RecordBatch.from_arrays([batch.column(0).take(take), batch.column(1).take(take), *small, pa.array(core), pa.array(whole)], names=["did", "th", "lo", "size", "back", "core", "whole"])

    return docs.select("did", "th", "text").mapInArrow(trimmed(run), "did bigint, th bigint, lo int, size int, back int, core bigint, whole bigint")


PHRASE = "core bigint, whole bigint, once boolean, size int, back int, left binary, right binary"
#: A phrase and what its neighbours settled: the least offset that may be shared, and the offsets shared with the one before and after.
ORDERED = PHRASE + ", least int, p0 int, p1 int, n0 int, n1 int"


def _phrase_strings(docs: DataFrame, wanted: DataFrame, length: int, words: bool) -> DataFrame:
    """The wanted phrases with the units before their trigger, backwards, and those from it on (8 bytes for a word)."""

    def run(batches):
        for batch in batches:
            for block in blocks(batch.column(0)):
                units = Units(block, words)
                data = units.data.astype(">u8") if words else units.data
                out = []
                for r, items in enumerate(batch.column(1).slice(block.lo, block.n).to_pylist()):
                    for x in items:
                        begin = int(units.starts[r]) + x["lo"]
                        t = begin + x["back"]
                        out.append((x["core"], x["whole"], x["once"], x["size"], x["back"], data[begin:t][::-1].tobytes(), data[t : begin + x["size"] + length - 1].tobytes()))
                yield pa.RecordBatch.from_arrays([pa.array(c, type=k) for c, k in zip(zip(*out), KINDS)], names=NAMES)

    per = wanted.groupBy("did", "th").agg(F.collect_list(F.struct("core", "whole", "once", "lo", "size", "back")).alias("items"))
    # One text per key: rows that repeat a document hold the same phrases.
    return docs.select("did", "th", "text").join(per, ["did", "th"]).select("text", "items").mapInArrow(trimmed(run), PHRASE).distinct()


KINDS = [pa.int64(), pa.int64(), pa.bool_(), pa.int32(), pa.int32(), pa.binary(), pa.binary()]
NAMES = [c.split()[0] for c in PHRASE.split(", ")]


def common_prefix(a: bytes, b: bytes) -> int:
    """Number of leading bytes that agree."""
    n = min(len(a), len(b))
    return n - ((int.from_bytes(a[:n], "big") ^ int.from_bytes(b[:n], "big")).bit_length() + 7) // 8


def _with_neighbours(batches, columns: list[str]):
    """Each batch of a sorted partition with the rows before and after it (None at the partition's edges)."""
    held = before = None
    for batch in batches:
        if not batch.num_rows:
            continue
        if held is not None:
            yield held, before, [held_next.as_py() for held_next in (batch.column(c)[0] for c in columns)]
            before = [held.column(c)[held.num_rows - 1].as_py() for c in columns]
        held = batch
    if held is not None:
        yield held, before, None


def shared_offsets(batches, length: int, width: int):
    """For each batch: its columns core, left, right, back, size as lists, and per row the offsets shared with the row before.

    Offsets lo..hi shared by row i and the one before stand at i; entry n is that of the
    last row and the one after the batch.  Beside them: how far each pair agrees
    backwards and forwards (None at an edge).
    """
    columns = ["core", "left", "right"]
    for batch, before, after in _with_neighbours(batches, columns):
        rows = list(zip(*(batch.column(c).to_pylist() for c in columns)))
        line = [before and tuple(before), *rows, after and tuple(after)]
        pairs: list = []
        for x, y in zip(line, line[1:]):
            if x is None or y is None:
                pairs.append(None)
            elif x[0] != y[0]:
                pairs.append((0, 0))
            else:
                pairs.append((common_prefix(x[1], y[1]) // width, common_prefix(x[2], y[2]) // width))
        yield batch, rows, pairs


def _by_continuation(length: int, width: int):
    """Kernel over phrases sorted by (core, right, left): drops those that share no window with any other."""

    def run(batches):
        for batch, rows, pairs in shared_offsets(batches, length, width):
            sizes, backs = batch.column("size").to_pylist(), batch.column("back").to_pylist()
            take, made = [], []
            for i, (size, back) in enumerate(zip(sizes, backs)):
                near = pairs[i], pairs[i + 1]
                ahead = max(len(rows[i][2]) // width if p is None else p[1] for p in near)
                least = max(back - size + 1, length - ahead)
                if least <= back:
                    spans = [(0, -1) if p is None else (length - p[1], p[0]) for p in near]
                    take.append(i)
                    made.append((least, *spans[0], *spans[1]))
            kept = batch.take(pa.array(take, type=pa.int64()))
            extra = list(zip(*made)) if made else [[]] * 5
            yield pa.RecordBatch.from_arrays([*kept.columns, *(pa.array(c, type=pa.int32()) for c in extra)], names=[*NAMES, "least", "p0", "p1", "n0", "n1"])

    return run


FOUND = "core bigint, whole bigint, once boolean, i0 int, i1 int, h bigint"


def _runs(flags: np.ndarray) -> list[tuple[int, int]]:
    step = np.diff(flags.astype(np.int8), prepend=0, append=0)
    return list(zip(np.flatnonzero(step == 1).tolist(), (np.flatnonzero(step == -1) - 1).tolist()))


def _by_head(length: int, width: int):
    """Kernel over phrases sorted by (core, left, right): settled runs (h null), and windows to be counted by hash.

    A window that equals the one of the phrase before in the order of continuations is not
    counted again, as that phrase (or an earlier one) stands for it.
    """

    def run(batches):
        kind = np.dtype(">u8") if width == 8 else np.dtype(np.uint8)
        for batch, rows, pairs in shared_offsets(batches, length, width):
            core, whole, once = (batch.column(c).to_pylist() for c in ("core", "whole", "once"))
            info = list(zip(*(batch.column(c).to_pylist() for c in ("size", "back", "least", "p0", "p1", "n0", "n1"))))
            out, asked, texts, done = [], [], [], 0
            for i, (size, back, least, p0, p1, n0, n1) in enumerate(info):
                near = pairs[i], pairs[i + 1]
                most = min(back, max(len(rows[i][1]) // width if p is None else p[0] for p in near))
                if least > most:
                    continue
                # Offset o is window back - o; flags run over offsets 0..back.
                known, stands = np.zeros(back + 1, dtype=bool), np.ones(back + 1, dtype=bool)
                for lo, hi in [(p0, p1), (n0, n1)] + [(length - p[1], p[0]) for p in near if p is not None]:
                    if lo <= hi:
                        known[max(lo, 0) : hi + 1] = True
                if p0 <= p1:
                    stands[max(p0, 0) : p1 + 1] = False
                possible = np.zeros(back + 1, dtype=bool)
                possible[least : most + 1] = True
                known &= possible
                if once[i]:
                    out += [(core[i], whole[i], True, back - hi, back - lo) for lo, hi in _runs(known)]
                ask = np.flatnonzero(possible & stands)
                if len(ask):
                    own = np.concatenate([np.frombuffer(rows[i][1], dtype=kind)[::-1], np.frombuffer(rows[i][2], dtype=kind)])
                    asked.append((i, back - ask, done + back - ask, known[ask]))
                    texts.append(own.astype(np.uint64) if width == 8 else own)
                    done += len(own)
            if asked:
                begin = np.concatenate([a[2] for a in asked])
                h = RangeHash(np.concatenate(texts), 1)(begin, begin + length).view(np.int64)
                owner = np.repeat([a[0] for a in asked], [len(a[1]) for a in asked])
                at = pa.array(np.concatenate([a[1] for a in asked]).astype(np.int32))
                # A settled window only stands for its class; it asks nothing itself.
                open_ = np.array(once)[owner] & ~np.concatenate([a[3] for a in asked])
                yield pa.RecordBatch.from_arrays([batch.column("core").take(pa.array(owner)), batch.column("whole").take(pa.array(owner)), pa.array(open_), at, at, pa.array(h)], names=FOUND_NAMES)
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, type=k) for c, k in zip(zip(*out), FOUND_KINDS)] + [pa.nulls(len(out), pa.int64())], names=FOUND_NAMES)

    return run


FOUND_NAMES = [c.split()[0] for c in FOUND.split(", ")]
FOUND_KINDS = [pa.int64(), pa.int64(), pa.bool_(), pa.int32(), pa.int32()]


def repeated_spans(docs: DataFrame, length: int = LENGTH, reach: int = REACH, words: bool = False) -> DataFrame:
    """did, th and spans (begin and end in bytes or words, not yet merged) of docs(did, th, text)."""
    with small_batches(docs.sparkSession):
        return _repeated_spans(docs, length, reach, words)


def _repeated_spans(docs: DataFrame, length: int, reach: int, words: bool) -> DataFrame:
    width = 8 if words else 1
    # Staged, so that the joins below read plain shuffles, which Spark can split at a hot core.
    table = stage(_phrase_table(docs, length, reach, words), "op5")
    twice = stage(table.groupBy("core").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("core"), "op5")
    # Sorted and merged at every size: a broadcast of few cores would only serve small corpora.
    found = stage(table.join(twice.hint("merge"), "core", "left_semi"), "op5")
    unstage(table)
    dictionary = stage(found.groupBy("core", "whole").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("did", "th", "lo", "size", "back")).alias("at")), "op5")
    per_core = stage(dictionary.groupBy("core").agg(F.count(F.lit(1)).alias("k")).where("k > 1").select("core"), "op5")
    wanted = dictionary.join(per_core.hint("merge"), "core", "left_semi").select("core", "whole", (F.col("n") == 1).alias("once"), "at.*")
    strings = stage(_phrase_strings(docs, wanted, length, words), "op5")
    ordered = strings.repartitionByRange("core", "right", "left").sortWithinPartitions("core", "right", "left")
    alive = stage(ordered.mapInArrow(trimmed(_by_continuation(length, width)), ORDERED), "op5")
    ordered = alive.repartitionByRange("core", "left", "right").sortWithinPartitions("core", "left", "right")
    settled = stage(ordered.mapInArrow(trimmed(_by_head(length, width)), FOUND), "op5")
    windows = settled.where("h is not null")
    shared = stage(windows.groupBy("core", "h").agg(F.count(F.lit(1)).alias("n"), F.max("once").alias("open")).where("n > 1 and open").select("core", "h"), "op5")
    late = windows.where("once").join(shared, ["core", "h"], "left_semi")
    runs = dictionary.where("n > 1").select("core", "whole", F.lit(0).alias("i0"), (F.col("at.size") - 1).alias("i1"))
    for part in (settled.where("h is null"), late):
        runs = runs.unionByName(part.select("core", "whole", "i0", "i1"))
    per_phrase = stage(runs.groupBy("core", "whole").agg(F.collect_list(F.struct("i0", "i1")).alias("runs")), "op5")  # at most one run a window
    # Phrases without a run stay in this join, so its rows are those of ``found``; they add no span.
    span = F.transform(F.coalesce("runs", F.array().cast("array<struct<i0:int,i1:int>>")), lambda r: F.struct((F.col("lo") + r["i0"]).alias("begin"), (F.col("lo") + r["i1"] + length).alias("end")))
    spans = found.join(per_phrase.hint("merge"), ["core", "whole"], "left").select("did", "th", span.alias("spans"))
    out = stage(spans.groupBy("did", "th").agg(F.flatten(F.collect_list("spans")).alias("spans")).where("size(spans) > 0"), "op5")
    unstage(twice, found, dictionary, per_core, strings, alive, settled, shared, per_phrase)
    return out


MADE = ["doc_id", "n_bytes", "n_removed", "spans", "kept", "kept_text"]


def merged(spans) -> list[tuple[int, int]]:
    """Spans in order, those that touch or overlap as one (null: none)."""
    out: list = []
    for a, b in sorted((x["begin"], x["end"]) for x in spans or ()):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], b))
        else:
            out.append((a, b))
    return out


def remove_repeats(docs: DataFrame, keep: list[str] | None = None, length: int = LENGTH, reach: int = REACH, doc_id: str = "doc_id", text: str = "text", words: bool = False, passage_words: int | None = None) -> DataFrame:
    """doc_id, kept columns, n_bytes, n_removed, spans (merged removed byte runs), kept (remaining bytes) and kept_text.

    Every byte covered by a ``length``-byte string that starts at another place too
    is removed.  Null counts as empty; texts shorter than ``length`` stay whole; a
    repeated row is another place, so all its long enough strings go; an empty table gives no row.  Ids are
    integers; rows that share an id (null
    ids too) are told apart by a 64-bit hash of their texts.  Equality of strings is that of two
    independent hashes modulo 2**61 - 1.  kept_text is kept as a string; characters cut in two by a
    span go.  A text is parsed as one array, at some sixty bytes of memory a byte.  A kept column whose name is one of the result's comes
    back as ``in_<name>``.

    With ``words`` the repeat length and reach count whole words, parted by any white space:
    runs of ``length`` words that start at another place too go, from their first
    word's first byte to their last word's last.

    With ``passage_words`` one more column, passages, holds the merged byte runs covered by
    that many whole words that start at another place too, however few bytes they
    have.  They are only reported: nothing is removed for them.
    """
    if not 0 < reach <= length - (WORD_GRAM if words else GRAM) + 1:
        raise ValueError("every trigger's hashed units must lie within the repeat length")
    if passage_words is not None and passage_words < 2 * WORD_GRAM:
        raise ValueError(f"passages have at least {2 * WORD_GRAM} words")
    made = MADE if passage_words is None else [*MADE, "passages"]
    own, keep = kept_columns(keep or [], made)
    table = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"), *own)
    keyed = table.withColumns({"did": F.coalesce(F.col("doc_id").cast("bigint"), F.lit(-1)), "th": F.xxhash64(F.coalesce("text", F.lit("")))})
    spans = repeated_spans(keyed, length, reach, words)
    kinds = dict(keyed.dtypes)
    n_keep = 1 + len(keep)

    def run(batches):
        for batch in batches:
            for block in blocks(batch.column(n_keep)):
                removed, runs, rest = [], [], []
                raw = block.raw.tobytes()
                at = 0
                by_words = [words, True][: batch.num_columns - n_keep - 1]
                found = [batch.column(n_keep + 1 + k).slice(block.lo, block.n).to_pylist() for k in range(len(by_words))]
                places = word_places(block) if any(w and any(f) for w, f in zip(by_words, found)) else None

                def byte_runs(k, r):
                    joined = merged(found[k][r])
                    if not by_words[k] or not joined:
                        return joined
                    begin, end, first = places
                    return [(int(begin[first[r] + a] - block.starts[r]), int(end[first[r] + b - 1] - block.starts[r])) for a, b in joined]

                for r, n in enumerate(block.sizes.tolist()):
                    own, parts, joined = raw[at : at + n], [], byte_runs(0, r)
                    at += n
                    last = 0
                    for a, b in joined:
                        parts.append(own[last:a])
                        last = b
                    parts.append(own[last:])
                    rest.append(b"".join(parts))
                    removed.append(sum(b - a for a, b in joined))
                    runs.append([{"begin": a, "end": b} for a, b in joined])
                passages = [[[{"begin": a, "end": b} for a, b in byte_runs(1, r)] for r in range(block.n)]] if len(found) > 1 else []
                kind = pa.list_(pa.struct([("begin", pa.int64()), ("end", pa.int64())]))
                yield pa.RecordBatch.from_arrays(
                    [batch.column(i).slice(block.lo, block.n) for i in range(n_keep)]
                    + [pa.array(block.sizes.astype(np.int64)), pa.array(removed, type=pa.int64()), pa.array(runs, type=kind), pa.array(rest, type=pa.binary()), pa.array([x.decode("utf-8", "ignore") for x in rest], type=pa.string())]
                    + [pa.array(x, type=kind) for x in passages],
                    names=["doc_id", *keep, *made[1:]],
                )

    joined = keyed.join(spans.hint("merge"), ["did", "th"], "left")
    if passage_words is not None:
        found = repeated_spans(keyed, passage_words, passage_words // 2, True).withColumnRenamed("spans", "passages")
        joined = joined.join(found.hint("merge"), ["did", "th"], "left")
    joined = joined.select("doc_id", *keep, "text", *made[3:4], *made[6:])
    head = ", ".join(f"`{c}` {kinds[c]}" for c in ["doc_id", *keep])
    span = "array<struct<begin:bigint,end:bigint>>"
    return joined.mapInArrow(trimmed(run), head + f", n_bytes bigint, n_removed bigint, spans {span}, kept binary, kept_text string" + f", passages {span}" * (len(made) > len(MADE)))
