"""Operator 7: removal of benchmark passages by windows of normalised words."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .staging import stage, unstage
from .textscan import ALNUM_WORDS, LOWER, RangeHash, blocks, kept_columns, runs_per_row, trimmed, window_hash, word_bounds

WINDOW = 10
#: Largest benchmark text (bytes) whose windows are broadcast; beyond it, windows are joined.
#: The index takes some five bytes a byte of text, so at most about 80 MB travel.
BROADCAST_BYTES = 16 << 20
FILTER_BITS = 20


class WindowIndex:
    """Windows of all items by length: sorted hashes, the item and the place of each in the items' joined words.

    It is sent as plain arrays (``state``), so that workers need no copy of this package.
    """

    def __init__(self, items: list[tuple[str | None, str | None]], window: int = WINDOW):
        self.ids: list[str | None] = [item for item, _ in items]
        made: dict[int, list] = {}
        words, done = [], 0
        for block in blocks(pa.array([t for _, t in items], type=pa.large_string())):
            data = LOWER[block.data]
            begin, end = word_bounds(data, ALNUM_WORDS)
            row = block.row_of(begin)
            size = np.minimum(np.bincount(row, minlength=block.n), window)[row] if len(row) else row
            raw = data.tobytes()
            words += [raw[a:b] for a, b in zip(begin.tolist(), end.tolist())]
            hashes = RangeHash(data)(begin, end)
            for n in np.unique(size).tolist():
                h = window_hash(hashes, n)
                at = np.flatnonzero((row[n - 1 :] == row[: len(h)]) & (size[: len(h)] == n))
                made.setdefault(n, []).append((h[at], row[at] + block.lo, at + done))
            done += len(begin)
        lengths = np.array([len(w) + 1 for w in words], dtype=np.int64)
        starts = np.concatenate([[0], np.cumsum(lengths)])
        self.said = b" ".join(words) + b" "
        self.tables = {}
        for n, parts in sorted(made.items()):
            h, item, at = (np.concatenate(x) for x in zip(*parts))
            order = np.argsort(h, kind="stable")
            bits = np.zeros(1 << FILTER_BITS, dtype=bool)
            bits[h >> np.uint64(64 - FILTER_BITS)] = True
            self.tables[n] = (h[order], item[order].astype(np.int32), starts[at[order]], starts[at[order] + n] - 1, np.packbits(bits))

    @property
    def state(self) -> tuple:
        return self.ids, self.said, self.tables

    @classmethod
    def of(cls, state: tuple) -> WindowIndex:
        self = cls.__new__(cls)
        self.ids, self.said, tables = state
        self.tables = {n: (*t[:4], np.unpackbits(t[4]).astype(bool)) for n, t in tables.items()}
        return self

    def hits(self, block) -> tuple[np.ndarray, np.ndarray, list[tuple[int, int, int, tuple]], tuple]:
        """Rows of all words, word coverage, verified hits (row, first word, size, items), and word bounds."""
        data = LOWER[block.data]
        begin, end = word_bounds(data, ALNUM_WORDS)
        row = block.row_of(begin)
        words = RangeHash(data)(begin, end)
        delta = np.zeros(len(begin) + 1, dtype=np.int32)
        found = []
        for size, (h, item, lo, hi, bits) in self.tables.items():
            w = window_hash(words, size)
            if not len(w):
                continue
            maybe = np.flatnonzero(bits[w >> np.uint64(64 - FILTER_BITS)])
            maybe = maybe[row[maybe] == row[maybe + size - 1]]
            at = np.searchsorted(h, w[maybe])
            at[at == len(h)] = 0
            ok = h[at] == w[maybe]
            known: dict[tuple[int, bytes], tuple] = {}
            for i, k in zip(maybe[ok].tolist(), at[ok].tolist()):
                said = b" ".join(data[begin[j] : end[j]].tobytes() for j in range(i, i + size))
                items = known.get((k, said))
                if items is None:
                    stop = int(np.searchsorted(h, h[k], side="right"))
                    items = known[k, said] = tuple(sorted({int(item[x]) for x in range(k, stop) if self.said[lo[x] : hi[x]] == said}))
                if items:
                    delta[i] += 1
                    delta[i + size] -= 1
                    found.append((int(row[i]), i, size, items))
        return row, np.cumsum(delta[:-1]) > 0, found, (begin, end)


def scan_block(index: WindowIndex, block) -> dict:
    """Per row: counts, the items that occur, and the byte spans covered by hits (in the row)."""
    row, covered, found, (begin, end) = index.hits(block)
    n = block.n
    n_words = np.bincount(row, minlength=n)
    n_hit = np.bincount(row[covered], minlength=n)
    items: list[set] = [set() for _ in range(n)]
    for r, _, _, which in found:
        items[r].update(which)
    names = [sorted({index.ids[k] for k in x} - {None}) for x in items]
    spans: list[list[tuple[int, int]]] = [[] for _ in range(n)]
    offs = runs_per_row(row, n)
    for r in np.flatnonzero(n_hit):
        lo, hi = offs[r], offs[r + 1]
        c = np.diff(covered[lo:hi].astype(np.int8), prepend=0, append=0)
        for a, b in zip(np.flatnonzero(c == 1), np.flatnonzero(c == -1)):
            spans[r].append((int(begin[lo + a] - block.starts[r]), int(end[lo + b - 1] - block.starts[r])))
    return {"n_words": n_words, "n_hit": n_hit, "items": names, "spans": spans, "n_items": [len(x) for x in names]}


OUT = "n_words bigint, n_hit bigint, n_items bigint, items array<string>, spans array<struct<begin:bigint,end:bigint>>"
SPANS = pa.list_(pa.struct([("begin", pa.int64()), ("end", pa.int64())]))


def _columns(found: dict) -> list[pa.Array]:
    return [
        pa.array(found["n_words"].astype(np.int64)),
        pa.array(found["n_hit"].astype(np.int64)),
        pa.array(found["n_items"], type=pa.int64()),
        pa.array(found["items"], type=pa.list_(pa.string())),
        pa.array([[{"begin": a, "end": b} for a, b in s] for s in found["spans"]], type=SPANS),
    ]


def cleaned(block, spans: list[list[tuple[int, int]]], column: pa.Array) -> pa.Array:
    """The block's texts with their spans cut out (each cut leaves one space); texts without spans as they are."""
    texts = column.slice(block.lo, block.n)
    if not any(spans):
        return texts
    out, raw = texts.to_pylist(), block.raw
    ends = np.cumsum(block.sizes)
    for k, own in enumerate(spans):
        if own:
            text, last, parts = raw[ends[k] - block.sizes[k] : ends[k]].tobytes(), 0, []
            for a, b in own:
                parts.append(text[last:a])
                last = b
            out[k] = b" ".join([*parts, text[last:]]).decode("utf-8", "replace")
    return pa.array(out, type=texts.type)


MADE = ["doc_id", "n_words", "n_hit", "n_items", "items", "spans"]


def find_contamination(docs: DataFrame, benchmark: DataFrame, doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text", window: int = WINDOW, max_broadcast: int = BROADCAST_BYTES, keep: list[str] | None = None, keep_text: bool = False, clean: bool = False) -> DataFrame:
    """Per document: word and hit counts, the items whose windows occur, and the hit byte spans.

    Null and empty texts have no words; an item without words never matches.  Items
    with a null id count in n_hit and spans like others; items names distinct ids only, and
    n_items is their number, so such an item adds to neither and items that share an id count once.  The
    windows are broadcast as a hash set when the benchmark has at most
    ``max_broadcast`` bytes; a larger one is joined by window hash instead, with the same result.
    Repeated document rows are judged one by one; empty tables give no row or no hit.  A text of any
    length is scanned whole, at some fifty bytes of memory a byte.  With ``keep_text`` the text comes
    along, with ``clean`` its hit spans are cut out (each leaves one space).  A kept column whose name is one of the result's comes
    back as ``in_<name>``.
    """
    spark = docs.sparkSession
    own, keep = kept_columns(keep or [], [*MADE, "rid", "k", "hits"])
    table = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"), *own)
    items = benchmark.select(F.col(item_id).cast("string").alias("item_id"), F.col(item_text).alias("item_text"))
    total = items.agg(F.coalesce(F.sum(F.octet_length("item_text")), F.lit(0)).alias("b"), F.count(F.lit(1)).alias("n")).first()
    if total["b"] + 64 * total["n"] > max_broadcast:
        return _joined(table, items, window, keep, keep_text, clean)
    state = spark.sparkContext.broadcast(WindowIndex([(r[0], r[1]) for r in items.collect()], window).state)
    kept = ["doc_id", *["text"] * keep_text, *keep]

    def run(batches):
        index = WindowIndex.of(state.value)
        for batch in batches:
            for block in blocks(batch.column("text")):
                found = scan_block(index, block)
                own = [cleaned(block, found["spans"], batch.column(c)) if clean and c == "text" else batch.column(c).slice(block.lo, block.n) for c in kept]
                yield pa.RecordBatch.from_arrays(own + _columns(found), names=names)

    kinds = dict(table.dtypes)
    schema = ", ".join([f"`{c}` {kinds[c]}" for c in kept] + [OUT])
    names = T._parse_datatype_string(schema).fieldNames()
    return table.mapInArrow(trimmed(run), schema)


def _windows_of(sizes: list[int] | None, window: int):
    """A Spark map over (key, text): a row for each window, with its hash; of the items (no sizes given) with its words."""

    def run(batches):
        for batch in batches:
            for block in blocks(batch.column(1)):
                data = LOWER[block.data]
                begin, end = word_bounds(data, ALNUM_WORDS)
                row = block.row_of(begin)
                words = RangeHash(data)(begin, end)
                count = np.bincount(row, minlength=block.n)
                first = runs_per_row(row, block.n)
                for size in sizes or range(1, window + 1):
                    h = window_hash(words, size)
                    at = np.flatnonzero(row[size - 1 :] == row[: len(h)]) if len(h) else np.zeros(0, np.int64)
                    if sizes is None:
                        at = at[np.minimum(count[row[at]], window) == size]
                    if not len(at):
                        continue
                    made = {"k": batch.column(0).slice(block.lo, block.n).take(pa.array(row[at])), "h": pa.array(h[at].view(np.int64)), "size": pa.array(np.full(len(at), size, np.int32))}
                    if sizes is None:
                        made["said"] = pa.array([b" ".join(data[begin[j] : end[j]].tobytes() for j in range(i, i + size)) for i in at], type=pa.binary())
                    else:
                        made["at"] = pa.array((at - first[row[at]]).astype(np.int64))
                    yield pa.RecordBatch.from_arrays(list(made.values()), names=list(made))

    return run


def _joined(table: DataFrame, items: DataFrame, window: int, keep: list[str], keep_text: bool, clean: bool) -> DataFrame:
    """The same result by an equi-join on window hashes; words travel for the windows that meet only, and decide."""
    rows = stage(table.withColumn("rid", F.monotonically_increasing_id()), "op7rows")
    own = items.select("item_id", "item_text").mapInArrow(trimmed(_windows_of(None, window)), "k string, h bigint, size int, said binary")
    per_window = stage(own.groupBy("h", "size", "said").agg(F.collect_set("k").alias("ids")), "op7")
    sizes = [r[0] for r in per_window.select("size").distinct().collect()]  # at most ``window`` sizes
    seen = rows.select("rid", "text").mapInArrow(trimmed(_windows_of(sizes or [window], window)), "k bigint, h bigint, size int, at bigint")
    hits = stage(seen.join(per_window, ["h", "size"]).groupBy("k").agg(F.collect_list(F.struct("at", "size", "said", "ids")).alias("hits")), "op7")
    merged = rows.join(hits, rows["rid"] == hits["k"], "left")
    columns = ["doc_id", *["text"] * keep_text, *keep]

    def run(batches):
        for batch in batches:
            for block in blocks(batch.column("text")):
                data = LOWER[block.data]
                begin, end = word_bounds(data, ALNUM_WORDS)
                row = block.row_of(begin)
                offs = runs_per_row(row, block.n)
                covered = np.zeros(len(begin), dtype=bool)
                ids: list[set] = [set() for _ in range(block.n)]
                spans: list[list] = [[] for _ in range(block.n)]
                for r, hit in enumerate(batch.column("hits").slice(block.lo, block.n).to_pylist()):
                    for x in hit or ():
                        a = int(offs[r]) + x["at"]
                        if b" ".join(data[begin[j] : end[j]].tobytes() for j in range(a, a + x["size"])) == x["said"]:
                            covered[a : a + x["size"]] = True
                            ids[r].update(x["ids"])
                    if hit:
                        c = np.diff(covered[offs[r] : offs[r + 1]].astype(np.int8), prepend=0, append=0)
                        spans[r] = [(int(begin[offs[r] + a] - block.starts[r]), int(end[offs[r] + b - 1] - block.starts[r])) for a, b in zip(np.flatnonzero(c == 1), np.flatnonzero(c == -1))]
                made = {"n_words": np.diff(offs), "n_hit": np.bincount(row[covered], minlength=block.n), "items": [sorted(x) for x in ids], "n_items": [len(x) for x in ids], "spans": spans}
                kept = [cleaned(block, spans, batch.column(c)) if clean and c == "text" else batch.column(c).slice(block.lo, block.n) for c in columns]
                yield pa.RecordBatch.from_arrays(kept + _columns(made), names=names)

    kinds = dict(table.dtypes)
    full = ", ".join([f"`{c}` {kinds[c]}" for c in columns] + [OUT])
    names = T._parse_datatype_string(full).fieldNames()
    unstage(per_window)
    return merged.select("doc_id", "text", *keep, "hits").mapInArrow(trimmed(run), full)


def decontaminate(docs: DataFrame, benchmark: DataFrame, max_share: float = 0.5, **names) -> DataFrame:
    """Documents with hit spans cut out; a document goes when more than ``max_share`` of its words are hit.

    Returns doc_id, text (cleaned), kept columns and the counts; cut spans leave one space.
    """
    found = find_contamination(docs, benchmark, keep_text=True, clean=True, **names)
    return found.where(F.col("n_hit") <= max_share * F.col("n_words"))
