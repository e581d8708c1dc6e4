"""Operator 1: encoding and decoding with merge-type SentencePiece vocabularies.

A text is cut where no vocabulary piece can span the cut (before each run of
spaces), and each distinct segment is merged once by the agenda: of all adjacent
symbol pairs that form a piece, the one of best score is merged, the leftmost
among equals, until none is left.  Short segments run the agenda in lock step as
matrix rows; long ones use a heap.  Texts are taken apart and put together again by
Arrow kernels, so Python sees each distinct segment of a block once.
"""

from __future__ import annotations

import hashlib
import heapq
import re
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textscan import ProcessCache, blocks, kept_columns, trimmed

SPACE = "▁"
NONE = np.int32(1 << 30)
MATRIX_CHARS = 40
#: Segments that the memo holds at most besides those of one block; longer ones than MEMO_CHARS are not held.
MEMO_SEGMENTS, MEMO_CHARS = 400_000, 64
BLOCK_BYTES = 1 << 20


class MergeVocabulary:
    """Pieces, merge ranks and byte ids of a model, read through the sentencepiece library."""

    def __init__(self, model: bytes):
        import sentencepiece

        self.library = sp = sentencepiece.SentencePieceProcessor(model_proto=model)
        n = sp.get_piece_size()
        self.eos = sp.eos_id()
        self.byte_id = {int(sp.id_to_piece(i)[3:5], 16): i for i in range(n) if sp.is_byte(i)}
        self.byte_of = {i: b for b, i in self.byte_id.items()}
        self.unk = sp.unk_id()
        self.pieces = {sp.id_to_piece(i): i for i in range(n) if not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i))}
        self.silent = {i for i in range(n) if sp.is_control(i)}
        self.text_of = {i: p for p, i in self.pieces.items()}
        # Symbols: pieces and single characters of pieces; others are added as they are met.
        self.symbols = dict.fromkeys(self.pieces)
        self.symbols.update(dict.fromkeys(c for p in self.pieces for c in p))
        self.symbols = {s: k for k, s in enumerate(self.symbols)}
        #: Ids of each symbol, and what they decode to.
        self.ids_of = [self._ids(s) for s in self.symbols]
        self._tables: tuple = ()
        self.of_char = np.full(0x110000, -1, dtype=np.int32)
        for s, k in self.symbols.items():
            if len(s) == 1:
                self.of_char[ord(s)] = k
        scores = sorted({-sp.get_score(i) for i in self.pieces.values()})
        rank_of = {s: r for r, s in enumerate(scores)}
        self.pairs: dict[tuple[int, int], tuple[int, int]] = {}
        for p, i in self.pieces.items():
            for cut in range(1, len(p)):
                a, b = self.symbols.get(p[:cut]), self.symbols.get(p[cut:])
                if a is not None and b is not None:
                    self.pairs[a, b] = (rank_of[-sp.get_score(i)], self.symbols[p])
        #: Segments may be cut before a space only if no piece has a space after another character.
        self.cuts = not any(SPACE in p.lstrip(SPACE) for p in self.pieces)
        self._hash_pairs()

    def _ids(self, symbol: str) -> list[int]:
        if symbol in self.pieces:
            return [self.pieces[symbol]]
        return [self.byte_id[b] for b in symbol.encode()] if self.byte_id else [self.unk]

    def tables(self) -> tuple[pa.Array, pa.Array, np.ndarray, np.ndarray]:
        """Of all symbols met so far: ids as decimal text, decoded text, number of ids, and the ids end to end."""
        if added := self.ids_of[len(self._tables[0]) if self._tables else 0 :]:
            new = (
                pa.array([" ".join(map(str, ids)) for ids in added], type=pa.string()),
                pa.array([self.decode_raw(ids) for ids in added], type=pa.string()),
                np.array([len(ids) for ids in added]),
                np.array(list(chain.from_iterable(added))),
            )
            if self._tables:
                new = tuple((pa.concat_arrays if isinstance(x, pa.Array) else np.concatenate)([x, y]) for x, y in zip(self._tables, new))
            self._tables = new
        return self._tables

    def _hash_pairs(self) -> None:
        bits = max(10, (4 * len(self.pairs)).bit_length())
        self.shift = np.uint64(64 - bits)
        self.keys = np.full(1 << bits, -1, dtype=np.int64)
        self.ranks = np.full(1 << bits, NONE, dtype=np.int32)
        self.merged = np.full(1 << bits, -1, dtype=np.int32)
        a = np.array(list(self.pairs), dtype=np.int64).reshape(-1, 2)
        keys = (a[:, 0] << 32) | a[:, 1]
        slots = self._slot(keys)
        self.probes = 1
        for key, slot, (rank, made) in zip(keys.tolist(), slots.tolist(), self.pairs.values()):
            tries = 1
            while self.keys[slot] != -1:
                slot, tries = (slot + 1) & (len(self.keys) - 1), tries + 1
            self.keys[slot], self.ranks[slot], self.merged[slot] = key, rank, made
            self.probes = max(self.probes, tries)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def lookup(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rank and merged symbol of each pair; rank NONE where the pair is no piece."""
        keys = (left.astype(np.int64) << 32) | right
        slot = self._slot(keys)
        rank, made = np.full(keys.shape, NONE, dtype=np.int32), np.full(keys.shape, -1, dtype=np.int32)
        todo = np.flatnonzero(self.keys[slot] != -1)
        for _ in range(self.probes):
            if not len(todo):
                break
            at = slot[todo]
            hit = self.keys[at] == keys[todo]
            rank[todo[hit]], made[todo[hit]] = self.ranks[at[hit]], self.merged[at[hit]]
            todo = todo[~hit]
            slot[todo] = (slot[todo] + 1) & (len(self.keys) - 1)
            todo = todo[self.keys[slot[todo]] != -1]
        return rank, made

    def symbols_of(self, points: np.ndarray) -> np.ndarray:
        """Symbol numbers of code points; characters new to the vocabulary get numbers that never merge."""
        got = self.of_char[points]
        for p in np.unique(points[got < 0]):
            self.of_char[p] = len(self.ids_of)
            self.ids_of.append(self._ids(chr(p)))
        return self.of_char[points] if (got < 0).any() else got

    def merge_rows(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The agenda on many segments of equal length at once (rows: symbols); the symbols left in each row, and their number."""
        n, width = rows.shape
        done, left = np.zeros_like(rows), np.full(n, width)
        alive, syms = np.arange(n), rows
        if width > 1:
            rank, made = self.lookup(syms[:, :-1].ravel(), syms[:, 1:].ravel())
            rank, made = rank.reshape(n, width - 1), made.reshape(n, width - 1)
        while len(alive):
            # Every live row has merged one pair a round, so all are as wide as the matrix.
            w = syms.shape[1]
            if w == 1:
                done[alive, :1], left[alive] = syms, 1
                break
            at = rank.argmin(axis=1)
            over = rank[np.arange(len(alive)), at] == NONE
            if over.any():
                done[alive[over], :w], left[alive[over]] = syms[over], w
                live = ~over
                alive, syms, rank, made, at = alive[live], syms[live], rank[live], made[live], at[live]
                if not len(alive):
                    break
            k = np.arange(len(alive))
            syms, new = _without(syms, at + 1), made[k, at]
            syms[k, at] = new
            if w > 2:
                rank, made = _without(rank, at), _without(made, at)
                k, side = np.concatenate([k, k]), np.concatenate([at - 1, at])
                ok = (side >= 0) & (side < w - 2)
                k, side = k[ok], side[ok]
                rank[k, side], made[k, side] = self.lookup(syms[k, side], syms[k, side + 1])
        return done, left

    def merge_long(self, symbols: list[int]) -> list[int]:
        """The agenda as a heap over a linked list, for one long segment."""
        n = len(symbols)
        sym, left, right = list(symbols), list(range(-1, n - 1)), [*range(1, n), -1]
        agenda: list[tuple[int, int, int, int, int]] = []

        def offer(i: int, j: int) -> None:
            if i >= 0 and j >= 0 and (got := self.pairs.get((sym[i], sym[j]))):
                heapq.heappush(agenda, (got[0], i, sym[i], sym[j], got[1]))

        for i in range(n - 1):
            offer(i, i + 1)
        while agenda:
            _, i, a, b, made = heapq.heappop(agenda)
            j = right[i] if sym[i] == a else -1
            if j < 0 or sym[j] != b:
                continue
            sym[i], sym[j] = made, -1
            right[i] = right[j]
            if right[j] >= 0:
                left[right[j]] = i
            offer(left[i], i)
            offer(i, right[i])
        return [s for s in sym if s >= 0]

    def encode_segments(self, segments: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The symbols that the agenda leaves of all segments, end to end (spaces already as the space symbol), and their number in each."""
        count = np.zeros(len(segments), dtype=np.int64)
        by_size: dict[int, list[int]] = {}
        for k, s in enumerate(segments):
            by_size.setdefault(len(s), []).append(k)
        parts: list[tuple[np.ndarray, np.ndarray]] = []
        for size, which in by_size.items():
            if not size:
                continue
            for lo in range(0, len(which), 20_000):
                part = np.array(which[lo : lo + 20_000])
                points = np.frombuffer("".join([segments[k] for k in part]).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
                rows = self.symbols_of(points).reshape(len(part), size)
                if size > MATRIX_CHARS:
                    merged = [self.merge_long(r.tolist()) for r in rows]
                    count[part] = [len(m) for m in merged]
                    parts.append((part, np.array(list(chain.from_iterable(merged)), dtype=np.int32)))
                else:
                    done, count[part] = self.merge_rows(rows)
                    parts.append((part, done[np.arange(size) < count[part][:, None]]))
        out = np.empty(count.sum(), dtype=np.int32)
        begin = np.cumsum(count) - count
        for part, symbols in parts:
            out[ranges(begin[part], count[part])] = symbols
        return out, count

    def ids_of_symbols(self, symbols: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of segments given as encode_segments gives them, end to end, and their number in each."""
        _, _, n_ids, flat = self.tables()
        n = n_ids[symbols]
        total = np.concatenate([[0], np.cumsum(n)])
        end = np.cumsum(count)
        return flat[ranges((np.cumsum(n_ids) - n_ids)[symbols], n)], total[end] - total[end - count]

    def decode_raw(self, ids: list[int]) -> str:
        """Text of ids with all spaces kept: runs of byte ids become characters, faulty bytes U+FFFD."""
        parts, run = [], bytearray()
        for i in ids:
            if i in self.byte_of:
                run.append(self.byte_of[i])
                continue
            if run:
                parts.append(_characters(bytes(run)))
                run.clear()
            if i not in self.silent:
                parts.append(self.text_of.get(i, " ⁇ "))
        if run:
            parts.append(_characters(bytes(run)))
        return "".join(parts).replace(SPACE, " ")

    def decode(self, ids: list[int]) -> str:
        """As the library's decode: the space put before the text is taken off again."""
        text = self.decode_raw(ids)
        return text[1:] if text.startswith(" ") else text


def _characters(raw: bytes) -> str:
    try:
        return raw.decode()
    except UnicodeDecodeError:
        out, i = [], 0
        while i < len(raw):
            for size in (1, 2, 3, 4):
                try:
                    out.append(raw[i : i + size].decode())
                    i += size
                    break
                except UnicodeDecodeError:
                    continue
            else:
                out.append("�")
                i += 1
        return "".join(out)


def _without(rows: np.ndarray, at: np.ndarray) -> np.ndarray:
    """The rows, each without its entry ``at``."""
    keep = np.ones(rows.shape, dtype=bool)
    keep[np.arange(len(rows)), at] = False
    return rows[keep].reshape(len(rows), rows.shape[1] - 1)


def ranges(begin: np.ndarray, count: np.ndarray) -> np.ndarray:
    """begin .. begin + count - 1 of each pair, end to end."""
    return np.repeat(begin - (np.cumsum(count) - count), count) + np.arange(count.sum())


def _joined(values: pa.Array, count: np.ndarray, between: str) -> pa.Array:
    """One string of each run of ``count`` values."""
    offsets = pa.array(np.concatenate([[0], np.cumsum(count)]).astype(np.int32))
    return pc.binary_join(pa.ListArray.from_arrays(offsets, values), between)


class Encoder:
    """Encodes and decodes texts through a bounded memo of segments.

    The memo has a young and an old half.  When the young one is full it becomes the old one, and what
    is met again moves back, so frequent segments stay.
    """

    def __init__(self, vocabulary: MergeVocabulary, memo_segments: int = MEMO_SEGMENTS, check: bool = True):
        self.v, self.limit, self.check = vocabulary, memo_segments, check
        self.memo: dict[str, tuple[str, str]] = {}
        self.old: dict[str, tuple[str, str]] = {}

    def segments(self, text: str) -> list[str]:
        """Words without their one leading space; a word after several spaces keeps the others in front."""
        if not self.v.cuts:
            return [text.replace(" ", SPACE)]
        words = text.split(" ")
        if "" not in words:
            return words
        return [w[1:].replace(" ", SPACE) for w in re.findall(r" +[^ ]+| +$", " " + text)]

    def _merge(self, words: list[str]) -> list[tuple[str, str]]:
        """Decimal ids and decoded text of each segment, merged by the agenda and compared with the library."""
        v = self.v
        symbols, count = v.encode_segments([SPACE + w for w in words])
        if self.check:
            # The library puts one space before a text itself; it gives an empty text no ids.
            asked = [w for w in words if w]
            said = v.library.encode([w.replace(SPACE, " ") for w in asked], num_threads=1)
            full = np.array([bool(w) for w in words])
            ids, n = v.ids_of_symbols(symbols[np.repeat(full, count)], count[full])
            theirs = np.fromiter(map(len, said), dtype=np.int64, count=len(said))
            if not (np.array_equal(n, theirs) and np.array_equal(ids, np.fromiter(chain.from_iterable(said), dtype=np.int64, count=theirs.sum()))):
                bad = next(w for w, end, k, t in zip(asked, np.cumsum(n), n, said) if ids[end - k : end].tolist() != t)
                raise ValueError(f"the agenda and the library differ on {bad[:200]!r}")
        names, decoded, _, _ = v.tables()
        at = pa.array(symbols)
        return list(zip(_joined(names.take(at), count, " ").to_pylist(), _joined(decoded.take(at), count, "").to_pylist()))

    def encode(self, texts: list[str]) -> list[tuple[str, str]]:
        """For each text its ids without end id, as decimal text, and the decoded text."""
        cut = [self.segments(t.replace(SPACE, " ")) if t else [] for t in texts]
        coded = pa.array(list(chain.from_iterable(cut)), type=pa.string()).dictionary_encode()
        words = coded.dictionary.to_pylist()
        memo, old = self.memo, self.old
        got = [memo.get(w) or old.get(w) for w in words]
        fresh = [k for k, g in enumerate(got) if g is None]
        # Only what the check has passed enters the memo, which outlives a failed task.
        for k, g in zip(fresh, self._merge([words[k] for k in fresh]) if fresh else ()):
            got[k] = g
        memo.update((w, g) for w, g in zip(words, got) if len(w) <= MEMO_CHARS)
        if len(memo) > self.limit // 2:
            self.memo, self.old = {}, memo
        count = np.array([len(c) for c in cut], dtype=np.int64)
        ids, decoded = (_joined(pa.array([g[k] for g in got], type=pa.string()).take(coded.indices), count, between) for k, between in ((0, " "), (1, "")))
        return list(zip(ids.to_pylist(), [d[1:] for d in decoded.to_pylist()]))


_CODERS = ProcessCache()


def coder_of(model: bytes, check: bool) -> Encoder:
    """An encoder of this process, kept for its next tasks; only that of the last model is held."""
    key = (hashlib.sha256(model).digest(), check)
    if key not in _CODERS:
        _CODERS.clear()
        _CODERS[key] = Encoder(MergeVocabulary(model), check=check)
    return _CODERS[key]


def encode_documents(docs: DataFrame, model_path: str, keep: list[str], text: str = "text", check_every: int = 64) -> DataFrame:
    """Kept columns, n_tokens, ids_text (decimal ids joined by one space, end id last) and decoded.

    Null counts as empty; an empty text is the end id alone and decodes to "".
    Repeated rows are encoded one by one; an empty table gives no row.  A text of any
    length is encoded whole.  A kept column whose name is one of the result's comes back as ``in_<name>``.
    The model file is read on the driver and sent as bytes.  Every segment that the
    agenda merges is encoded by the library too, in the same Arrow batch, before it enters
    the memo; so that their joining is checked as well, one text in ``check_every`` of each
    partition is encoded and decoded whole by the library.  A difference is an error; 0 turns both checks off.
    """
    own, keep = kept_columns(keep, ["n_tokens", "ids_text", "decoded"])
    docs = docs.select(*own, docs[text].alias("text"))
    with open(model_path, "rb") as f:
        model = docs.sparkSession.sparkContext.broadcast(f.read())  # one vocabulary file
    kinds = dict(docs.dtypes)
    names = [*keep, "n_tokens", "ids_text", "decoded"]

    def run(batches):
        coder, seen = coder_of(model.value, check_every > 0), 0
        v = coder.v
        end = str(v.eos)
        for batch in batches:
            for block in blocks(batch.column(len(keep)), BLOCK_BYTES):
                texts = [block.raw[a : a + n].tobytes().decode() for a, n in zip(np.cumsum(block.sizes) - block.sizes, block.sizes)]
                got = coder.encode(texts)
                if check_every:
                    which = [k for k in range(len(texts)) if (seen + k) % check_every == 0]
                    for k, ids in zip(which, v.library.encode([texts[k] for k in which], num_threads=1)):
                        if got[k] != (" ".join(map(str, ids)), v.library.decode(ids)):
                            raise ValueError(f"the agenda and the library differ on {texts[k][:200]!r}")
                    seen += len(texts)
                ids = [i + " " + end if i else end for i, _ in got]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(i).slice(block.lo, block.n) for i in range(len(keep))]
                    + [pa.array([i.count(" ") + 1 for i in ids], type=pa.int64()), pa.array(ids, type=pa.string()), pa.array([d for _, d in got], type=pa.string())],
                    names=names,
                )

    schema = ", ".join([f"`{c}` {kinds[c]}" for c in keep] + ["n_tokens bigint, ids_text string, decoded string"])
    return docs.mapInArrow(trimmed(run), schema)


def decode_documents(encoded: DataFrame, model_path: str, keep: list[str], ids: str = "ids_text") -> DataFrame:
    """Kept columns and decoded, from a column of decimal ids joined by spaces (null: empty)."""
    with open(model_path, "rb") as f:
        model = encoded.sparkSession.sparkContext.broadcast(f.read())
    kinds = dict(encoded.dtypes)

    def run(batches):
        v = MergeVocabulary(model.value)
        for batch in batches:
            texts = [v.decode([int(i) for i in (x or "").split()]) for x in batch.column(len(keep)).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(i) for i in range(len(keep))] + [pa.array(texts, type=pa.string())], names=[*keep, "decoded"])

    return encoded.select(*keep, ids).mapInArrow(trimmed(run), ", ".join([f"`{c}` {kinds[c]}" for c in keep] + ["decoded string"]))


def ids_array(column):
    """A Spark array of ids from ids_text."""
    return F.split(column, " ").cast("array<int>")
