"""Byte-level scanning of Arrow string columns with NumPy.

A block is a run of rows whose UTF-8 bytes are laid end to end, each row
followed by one space.  The space belongs to no word class used here, so words,
lines and windows found in the block never cross rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

BLOCK_BYTES = 1 << 19
BLOCK_ROWS = 1024

MULT = np.uint64(0x9E3779B97F4A7C15)


def mix64(h: np.ndarray) -> np.ndarray:
    """Finalising bit mixer on uint64 (wraps)."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h = h ^ (h >> np.uint64(27))
    h = h * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


BYTE_CODE = mix64(np.arange(1, 257, dtype=np.uint64) * MULT)


def codes(data: np.ndarray) -> np.ndarray:
    """64-bit codes of bytes; units that are 64-bit hashes already stay as they are."""
    return data if data.dtype == np.uint64 else BYTE_CODE[data]


def class_table(in_class) -> np.ndarray:
    """256 booleans from a predicate on byte values."""
    return np.array([bool(in_class(b)) for b in range(256)])


#: Words that end at white space only: any byte but 0x20 and 0x09-0x0D.
SPACE_WORDS = class_table(lambda b: b != 0x20 and not 0x09 <= b <= 0x0D)
#: Words of ASCII letters, digits and everything beyond ASCII (after lower-casing).
ALNUM_WORDS = class_table(lambda b: 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A or 0x41 <= b <= 0x5A or b >= 0x80)
#: A-Z to a-z, all else unchanged; safe on UTF-8 bytes.
LOWER = np.array([b + 32 if 0x41 <= b <= 0x5A else b for b in range(256)], dtype=np.uint8)
#: 1 for bytes that begin a code point.
LEAD = class_table(lambda b: b & 0xC0 != 0x80)


def as_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes and the row offsets (from 0) of a string or binary array; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if pa.types.is_null(column.type):
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    if column.null_count:
        empty = "" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b""
        column = column.fill_null(empty)
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    n = len(column)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    bufs = column.buffers()
    offsets = np.frombuffer(bufs[1], dtype=np.int64 if wide else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    data = np.frombuffer(bufs[2], dtype=np.uint8)[offsets[0] : offsets[-1]] if bufs[2] is not None else np.zeros(0, np.uint8)
    return data, offsets - offsets[0]


class Block:
    """Rows lo..hi of a batch: data (each row plus one space), start of each row, row bytes."""

    def __init__(self, raw: np.ndarray, offsets: np.ndarray, lo: int, hi: int):
        self.lo, self.hi = lo, hi
        self.n = hi - lo
        part = raw[offsets[lo] : offsets[hi]]
        self.sizes = np.diff(offsets[lo : hi + 1])
        ends = np.cumsum(self.sizes + 1)
        self.starts = ends - self.sizes - 1
        self.raw = part
        self.data = np.empty(len(part) + self.n, dtype=np.uint8)
        keep = np.ones(len(self.data), dtype=bool)
        keep[ends - 1] = False
        self.data[keep] = part
        self.data[ends - 1] = 0x20
        self.ends = ends - 1

    def row_of(self, positions: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.starts, positions, side="right") - 1


def blocks(column: pa.Array, max_bytes: int = BLOCK_BYTES, max_rows: int = BLOCK_ROWS) -> Iterator[Block]:
    """Cuts a batch into blocks of bounded size; a longer row is a block of its own."""
    raw, offsets = as_buffers(column)
    n, lo = len(offsets) - 1, 0
    while lo < n:
        hi = int(np.searchsorted(offsets, offsets[lo] + max_bytes, side="right")) - 1
        hi = min(max(hi, lo + 1), lo + max_rows, n)
        yield Block(raw, offsets, lo, hi)
        lo = hi


def word_bounds(data: np.ndarray, table: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of maximal runs of class bytes; data ends with a byte outside the class."""
    inside = table[data].view(np.int8)
    step = np.diff(inside, prepend=np.int8(0))
    return np.flatnonzero(step == 1), np.flatnonzero(step == -1)


class ProcessCache(dict):
    """A dictionary that is never sent to another process: it arrives there empty."""

    def __reduce__(self):
        return (type(self), ())


_POWERS = ProcessCache()

#: The prime modulus 2**61 - 1 of the range hashes, and two bases with their inverses.
PRIME = (1 << 61) - 1
BASES = (0x0E3779B97F4A7C15, 0x12B2AE3D27D4EB4F)
_P, _LOW29, _LOW32 = np.uint64(PRIME), np.uint64((1 << 29) - 1), np.uint64((1 << 32) - 1)
_U3, _U29, _U32, _U61 = (np.uint64(k) for k in (3, 29, 32, 61))


def fold(x: np.ndarray) -> np.ndarray:
    """x modulo 2**61 - 1, below the modulus."""
    x = (x & _P) + (x >> _U61)
    return np.where(x >= _P, x - _P, x)


def mulmod(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """a * b modulo 2**61 - 1, both below it; the product is put together from 32-bit halves."""
    ah, al, bh, bl = a >> _U32, a & _LOW32, b >> _U32, b & _LOW32
    mid = ah * bl + al * bh
    low = al * bl
    return fold(((ah * bh) << _U3) + (mid >> _U29) + ((mid & _LOW29) << _U32) + (low >> _U61) + (low & _P))


def powers(n: int, lane: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The lane's base to the powers 0..n-1 modulo 2**61 - 1 (upper and lower 32 bits), and its inverse's powers."""
    if len(_POWERS.get(lane, ((),))[0]) < n:
        size, tables = max(n, BLOCK_BYTES + BLOCK_ROWS + 1), []
        for base in (BASES[lane], pow(BASES[lane], -1, PRIME)):
            table = np.ones(size, dtype=np.uint64)
            done = 1
            while done < size:
                more = min(done, size - done)
                table[done : done + more] = mulmod(table[:more], np.uint64(pow(base, done, PRIME)))
                done += more
            tables.append(table)
        _POWERS[lane] = ((tables[0] >> _U32).astype(np.uint32), tables[0].astype(np.uint32), tables[1])
    return _POWERS[lane]


def prefix_sums(x: np.ndarray) -> np.ndarray:
    out = np.zeros(len(x) + 1, dtype=np.uint64)
    np.cumsum(x, out=out[1:])
    return out


class RangeHash:
    """64-bit hashes of any ranges of bytes (or 64-bit units) of a block, from one prefix sum.

    The polynomial is taken modulo the prime 2**61 - 1, so texts built from powers of
    two (Thue-Morse words and their complements) do not fall together as they do modulo
    2**64; the two lanes are independent.  Sums run over the halves of each term, which
    cannot overflow.
    """

    def __init__(self, data: np.ndarray, lane: int = 0):
        n = len(data)
        up_high, up_low, self.down = powers(n + 1, lane)
        if data.dtype == np.uint64:
            term = mulmod(fold(data), (up_high[:n].astype(np.uint64) << _U32) | up_low[:n])
            self.high, self.low = prefix_sums(term >> _U32), prefix_sums(term & _LOW32)
        else:
            code = data.astype(np.uint64) + np.uint64(1)
            self.high, self.low = prefix_sums(code * up_high[:n]), prefix_sums(code * up_low[:n])

    def __call__(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        high, low = fold(self.high[ends] - self.high[starts]), self.low[ends] - self.low[starts]
        # high * 2**32 + low, where high = a * 2**29 + b and 2**61 counts as 1.
        value = fold((high >> _U29) + ((high & _LOW29) << _U32) + (low >> _U61) + (low & _P))
        return mix64(mulmod(value, self.down[starts]) + (ends - starts).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def window_hash(words: np.ndarray, size: int) -> np.ndarray:
    """Hash of each run of ``size`` consecutive word hashes (len - size + 1 of them)."""
    n = len(words) - size + 1
    if n <= 0:
        return np.zeros(0, dtype=np.uint64)
    h = np.zeros(n, dtype=np.uint64)
    for j in range(size):
        h *= np.uint64(0xC2B2AE3D27D4EB4F)
        h += words[j : j + n]
    return mix64(h)


def runs_per_row(row_of_word: np.ndarray, n_rows: int) -> np.ndarray:
    """Offsets of each row's words in the word list (n_rows + 1)."""
    return np.searchsorted(row_of_word, np.arange(n_rows + 1))


def trimmed(run):
    """A kernel that gives freed memory back to the system when its task ends, as workers outlive tasks."""

    def wrapped(batches):
        import ctypes

        yield from run(batches)
        pa.default_memory_pool().release_unused()
        try:
            ctypes.CDLL(None).malloc_trim(0)
        except AttributeError:
            pass  # another C library

    return wrapped


def kept_columns(keep: list[str], made: list[str]) -> tuple[list, list[str]]:
    """Columns to carry along and their names in the result: ``in_<name>`` where the result has such a column itself."""
    from pyspark.sql import functions as F

    taken = {c.lower() for c in [*made, "text", "did", "th"]}
    names: list[str] = []
    for c in keep:
        name = c
        while name.lower() in taken:
            name = f"in_{name}"
        taken.add(name.lower())
        names.append(name)
    return [F.col(c).alias(n) for c, n in zip(keep, names)], names


def scan(table, columns: list[str], kernel, schema: str, text: str = "text"):
    """mapInArrow over the columns and the text; kernel(block) gives a list of new columns.

    kernel gets a Block and returns pyarrow arrays, one value a row, for the
    schema's columns after the kept ones.
    """

    def run(batches):
        for batch in batches:
            kept = [batch.column(i) for i in range(len(columns))]
            for block in blocks(batch.column(len(columns))):
                made = kernel(block)
                yield pa.RecordBatch.from_arrays([c.slice(block.lo, block.n) for c in kept] + made, names=names)

    kinds = dict(table.dtypes)
    full = ", ".join([f"`{c}` {kinds[c]}" for c in columns] + [schema])
    names = [f.split()[0].strip("`") for f in full.split(", ")]
    return table.select(*columns, text).mapInArrow(trimmed(run), full)
