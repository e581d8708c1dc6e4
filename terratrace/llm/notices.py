"""Operator 4: licence notices, exact phrases by words and short notices with bounded edits.

A notice may have k edits; cut into k + 1 pieces, at least one piece stands in the
text unchanged (pigeonhole).  Pieces are found exactly, each find gives a small
neighbourhood, and the regex library's bounded-error matching decides there.  Notices are
searched in the text with every run of white space, and of comment marks that begin a
line, read as one space, so a notice broken over indented or commented lines is found.
"""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .textscan import ALNUM_WORDS, LEAD, LOWER, SPACE_WORDS, blocks, class_table, kept_columns, runs_per_row, trimmed, word_bounds

#: Base phrases and their labels.
BASE = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}
#: Short notices searched with errors (label, text in lower case, allowed edits).
NOTICES = [
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy", 6),
    ("mit", "released under the mit license", 3),
    ("apache", "licensed under the apache license version 2.0", 4),
    ("gpl", "gnu general public license", 3),
    ("bsd", "redistribution and use in source and binary forms", 5),
    ("cc-by-nc", "licensed under cc by-nc 4.0", 2),
    ("cc-by-sa", "licensed under cc by-sa 4.0", 2),
    ("mpl", "mozilla public license version 2.0", 3),
    ("proprietary", "all rights reserved", 2),
]
#: Marks that a commented line begins with.
_MARKS = class_table(lambda b: b in b"#*/;%>|-")


class NoticeFinder:
    """Seeds of all notices in one automaton, and their fuzzy patterns."""

    def __init__(self, notices=NOTICES):
        import ahocorasick
        import regex

        self.notices = notices
        self.patterns = [regex.compile(f"(?b)(?:{regex.escape(text)}){{e<={k}}}") for _, text, k in notices]
        self.seeds = ahocorasick.Automaton()
        at: dict[str, list[tuple[int, int]]] = {}
        for n, (_, text, k) in enumerate(notices):
            cuts = [len(text) * i // (k + 1) for i in range(k + 2)]
            for a, b in zip(cuts, cuts[1:]):
                at.setdefault(text[a:b], []).append((n, a))
        for seed, where in at.items():
            self.seeds.add_word(seed, (len(seed), where))
        self.seeds.make_automaton()

    def _places(self, n: int, text: str, areas: set[tuple[int, int]]) -> list[tuple[int, int, int]]:
        """Matches of one notice (edits, begin, end), best first, none overlapping a better one."""
        heap: list[tuple[int, int, int, int, int]] = []

        def look(a: int, b: int) -> None:
            m = self.patterns[n].search(text, a, b) if a < b else None
            if m and m.end() > m.start():
                heapq.heappush(heap, (sum(m.fuzzy_counts), m.start(), m.end(), a, b))

        for a, b in areas:
            look(a, b)
        chosen: list[tuple[int, int, int]] = []
        while heap:
            edits, begin, end, a, b = heapq.heappop(heap)
            met = [c for c in chosen if c[1] < end and begin < c[2]]
            if not met:
                chosen.append((edits, begin, end))
            elif met[0][1:] != (begin, end):
                # What the better match leaves of the neighbourhood may hold another one.
                look(a, met[0][1])
                look(met[0][2], b)
        return chosen

    def search(self, text: str) -> list[tuple[str, int, int, int]]:
        """Verified matches (label, begin, end in characters, edits) of a text in lower case.

        Every stretch within a notice's edits overlaps a match of that notice with no more edits than any
        match beside it.  Where matches of several notices overlap, those with the fewest edits stay.
        """
        spots: dict[int, set[tuple[int, int]]] = {}
        for end, (size, where) in self.seeds.iter(text):
            for n, offset in where:
                _, said, k = self.notices[n]
                begin = end - size + 1 - offset
                spots.setdefault(n, set()).add((max(0, begin - k), min(len(text), begin + len(said) + k)))
        found = sorted((b, e, edits, self.notices[n][0]) for n, areas in spots.items() for edits, b, e in self._places(n, text, areas))
        out, longest = set(), max((e - b for b, e, _, _ in found), default=0)
        for i, (b, e, edits, label) in enumerate(found):
            beaten, j = False, i
            while j > 0 and found[j - 1][0] > b - longest:
                j -= 1
            while j < len(found) and found[j][0] < e:
                beaten |= found[j][1] > b and found[j][2] < edits
                j += 1
            if not beaten:
                out.add((label, b, e, edits))
        return sorted(out)


def plain_spacing(data: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Which bytes of a block (each row ended by one space) stay when runs of spacing become one byte each.

    Spacing is white space, and comment marks with nothing but spacing before them on their line.
    """
    space = ~SPACE_WORDS[data]
    at = np.arange(len(data))
    core = ~space & ~_MARKS[data]
    fresh = np.zeros(len(data), dtype=bool)
    fresh[0:1] = True
    fresh[1:] = data[:-1] == 0x0A
    fresh[ends[:-1] + 1] = True
    line = np.maximum.accumulate(np.where(fresh, at, 0))
    said = np.maximum.accumulate(np.where(core, at, -1))
    spacing = space | (_MARKS[data] & (said < line))
    stay = ~spacing
    stay[1:] |= spacing[1:] & ~spacing[:-1]
    stay[0:1] = True
    stay[ends[:-1] + 1] = True  # a row begins anew
    return stay


def exact_places(data: np.ndarray, begin: np.ndarray, end: np.ndarray, row: np.ndarray, phrase: str) -> np.ndarray:
    """Indices of words at which the phrase's words stand consecutively in one row."""
    words = [w.encode() for w in phrase.split()]
    last = np.frombuffer(words[-1], dtype=np.uint8)
    # Find the last word by its bytes among words of its length, then look left.
    at = np.flatnonzero(end - begin == len(last))
    for j, b in enumerate(last):
        at = at[data[begin[at] + j] == b]
    at = at[at >= len(words) - 1] - (len(words) - 1)
    at = at[row[at] == row[at + len(words) - 1]]
    for i, w in enumerate(words[:-1]):
        k = at + i
        ok = end[k] - begin[k] == len(w)
        at = at[ok]
        for j, b in enumerate(w):
            at = at[data[begin[at + i] + j] == b]
    return at


OUT = "n_words bigint, n_base bigint, first_word bigint, last_word bigint, base_labels array<string>, labels array<string>, score double, spans array<struct<label:string,begin:int,end:int,edits:int>>"
MADE = ["n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "spans"]
SPANS = pa.list_(pa.struct([("label", pa.string()), ("begin", pa.int32()), ("end", pa.int32()), ("edits", pa.int32())]))


def scan_licences(docs: DataFrame, keep: list[str], text: str = "text", base: dict[str, str] = BASE, notices=NOTICES) -> DataFrame:
    """Kept columns, word and base counts, labels, a score and the spans of verified notices.

    Null and empty texts have no words, no labels and score 0; repeated rows are
    judged one by one; an empty table gives no row.  Spans are in
    characters of the text; the score is 1 with a base phrase, else the
    best share of a notice's characters that stands without edits.  Notices of equally few edits
    over one place all count.  A text of any length is scanned whole, at some forty bytes of memory a byte.  A kept
    column whose name is one of the result's comes back as ``in_<name>``.
    """
    own, keep = kept_columns(keep, MADE)
    docs = docs.select(*own, docs[text].alias("text"))
    kinds = dict(docs.dtypes)
    names = [*keep, *MADE]

    def run(batches):
        finder = NoticeFinder(notices)
        for batch in batches:
            for block in blocks(batch.column(len(keep))):
                data, n = LOWER[block.data], block.n
                begin, end = word_bounds(data, ALNUM_WORDS)
                row = block.row_of(begin)
                first = runs_per_row(row, n)
                places = {p: exact_places(data, begin, end, row, p) for p in base}
                base_labels: list[set] = [set() for _ in range(n)]
                lo, hi, count = np.full(n, -1), np.full(n, -1), np.zeros(n, dtype=np.int64)
                for phrase, at in places.items():
                    r = row[at]
                    count += np.bincount(r, minlength=n)
                    for k, w in zip(r.tolist(), (at - first[r]).tolist()):
                        base_labels[k].add(base[phrase])
                        lo[k], hi[k] = w if lo[k] < 0 else min(lo[k], w), max(hi[k], w)
                stay = np.flatnonzero(plain_spacing(data, block.ends))
                bounds = np.searchsorted(stay, np.append(block.starts, len(data)))
                said = np.where(SPACE_WORDS[data[stay]], data[stay], np.uint8(0x20))
                mark_run = _MARKS[data[stay]] & np.append(np.diff(stay) > 1, False)
                said = np.where(mark_run, np.uint8(0x20), said).astype(np.uint8).tobytes()
                labels, scores, spans = [], [], []
                for k in range(n):
                    plain = said[bounds[k] : bounds[k + 1]].decode()
                    found = finder.search(plain)
                    labels.append(sorted(base_labels[k] | {f[0] for f in found}))
                    best = max((1 - f[3] / max(f[2] - f[1], 1) for f in found), default=0.0)
                    scores.append(1.0 if count[k] else float(min(max(best, 0.0), 1.0)))
                    placed = []
                    for a, b, c, e in found:
                        # From characters of the plain text to its bytes, to bytes and characters of the text.
                        x, y = (int(stay[bounds[k] + len(plain[:p].encode())]) for p in (b, c - 1))
                        x, y = (int(LEAD[data[block.starts[k] : p]].sum()) for p in (x, y))
                        placed.append({"label": a, "begin": x, "end": y + 1, "edits": e})
                    spans.append(placed)
                none = count == 0
                yield pa.RecordBatch.from_arrays(
                    [batch.column(i).slice(block.lo, n) for i in range(len(keep))]
                    + [pa.array(np.diff(first).astype(np.int64)), pa.array(count), pa.array(lo.astype(np.int64), mask=none), pa.array(hi.astype(np.int64), mask=none)]
                    + [pa.array([sorted(x) for x in base_labels], type=pa.list_(pa.string())), pa.array(labels, type=pa.list_(pa.string())), pa.array(scores, type=pa.float64()), pa.array(spans, type=SPANS)],
                    names=names,
                )

    return docs.mapInArrow(trimmed(run), ", ".join([f"`{c}` {kinds[c]}" for c in keep] + [OUT]))
