"""Byte-pair encoding of whole texts in arrays: pre-tokens, a memo of whole pre-tokens, and the gathered ids.

The pattern's matches (contractions, runs of letters, numbers and other signs
with at most one blank before them, and white space) are found from character
classes by array operations; only pre-tokens not met before in a task are looked
at one by one, by the given ``encode``.
"""

from __future__ import annotations

import sys
from collections.abc import Callable

import numpy as np
import pyarrow as pa

from dyadic.llm import wordarrays

LETTER, NUMBER, SPACE, OTHER = 1, 2, 3, 0
_classes: list[np.ndarray] = []


def char_classes() -> np.ndarray:
    """The class of every code point, from the Unicode general categories and the White_Space property."""
    if not _classes:
        import regex

        every = "".join(chr(c) if not 0xD800 <= c < 0xE000 else "\0" for c in range(sys.maxunicode + 1))
        table = np.zeros(sys.maxunicode + 1, np.uint8)
        for pattern, kind in ((r"\p{L}+", LETTER), (r"\p{N}+", NUMBER), (r"\p{White_Space}+", SPACE)):
            for m in regex.finditer(pattern, every):
                table[m.start() : m.end()] = kind
        _classes.append(table)
    return _classes[0]


def token_starts(points: np.ndarray, cuts: np.ndarray) -> np.ndarray:
    """Where pre-tokens begin in code points of texts laid end to end; ``cuts`` are the places where texts begin."""
    n = len(points)
    if not n:
        return np.zeros(0, np.int64)
    kind = char_classes()[points]
    first = np.zeros(n + 1, bool)
    first[cuts[cuts < n]] = True
    first[0] = first[n] = True
    change = first[:n].copy()
    change[1:] |= kind[1:] != kind[:-1]
    last = np.append(change[1:], True)  # a run ends here
    ends_text = first[1:]
    space = kind == SPACE
    blank = points == 0x20
    start = change.copy()
    # The last white space before a sign of the same text stands alone, or goes with that sign if it is a blank.
    before_sign = space & last & ~ends_text
    start |= before_sign
    joins = np.zeros(n, bool)
    joins[1:] = (before_sign & blank)[:-1]
    start &= ~joins
    # Contractions: an apostrophe that is a token of its own and has the right letters behind it.
    quote = (points == 0x27) & change & last & ~ends_text & ~joins
    at = np.flatnonzero(quote)
    if len(at):
        far = np.append(points, [0, 0, 0])
        near, next_ = far[at + 1], far[at + 2]
        two = np.isin(near, [ord(c) for c in "stmd"])
        inner = ~np.append(first, [True, True])[at + 2]
        three = inner & (((near == ord("r")) & (next_ == ord("e"))) | ((near == ord("v")) & (next_ == ord("e"))) | ((near == ord("l")) & (next_ == ord("l"))))
        size = np.where(two, 2, np.where(three, 3, 0))
        at, size = at[size > 0], size[size > 0]
        start[at + 1] = False
        after = at + size
        start[after[after < n]] = True
    return np.flatnonzero(start)


class Encoder:
    """Ids of texts; ``encode`` gives the id lists of pre-tokens that the memo has not met.

    The memo is a row of sorted hashes with each pre-token's code points and ids beside
    them. A hit counts only if the code points are equal, too; blocks in which two
    pre-tokens share a hash are encoded from their strings. It is emptied when it has
    over ``memo`` entries or ``points`` code points, so it is bounded.
    """

    def __init__(self, encode: Callable[[list[str]], tuple[np.ndarray, np.ndarray]], memo: int = 1_000_000, points: int = 16_000_000):
        self.encode, self.limit, self.points = encode, memo, points
        self.clear()

    def clear(self) -> None:
        self.hashes = np.zeros(0, np.uint64)
        self.rows = np.zeros((0, 2), np.int64)  # where a pre-token's code points and its ids begin
        self.length = np.zeros(0, np.int32)
        self.spelled, self.ids_pool = np.zeros(1 << 16, np.uint32), np.zeros(1 << 16, np.uint32)
        self.n_spelled = self.n_ids = 0

    @staticmethod
    def _append(pool: np.ndarray, used: int, values: np.ndarray) -> np.ndarray:
        if used + len(values) > len(pool):
            pool = np.concatenate([pool[:used], np.zeros(max(len(pool), len(values)), pool.dtype)])
        pool[used : used + len(values)] = values
        return pool

    def _add(self, at: np.ndarray, hashes: np.ndarray, words: list[str]) -> None:
        ids, sizes = self.encode(words)
        points = np.frombuffer("".join(words).encode("utf-32-le"), np.uint32)
        spans = np.fromiter(map(len, words), np.int64, len(words))
        self.spelled, self.ids_pool = self._append(self.spelled, self.n_spelled, points), self._append(self.ids_pool, self.n_ids, ids)
        rows = np.stack([self.n_spelled + np.cumsum(spans) - spans, self.n_ids + np.cumsum(sizes) - sizes], axis=1)
        self.n_spelled, self.n_ids = self.n_spelled + len(points), self.n_ids + len(ids)
        self.hashes = np.insert(self.hashes, at, hashes)
        self.rows = np.insert(self.rows, at, rows, axis=0)
        self.length = np.insert(self.length, at, sizes)

    def ids(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts in a row, and the number of ids before each text."""
        lengths = np.fromiter(map(len, texts), np.int64, len(texts))
        cuts = np.cumsum(lengths) - lengths
        joined = "".join(texts)
        points = np.frombuffer(joined.encode("utf-32-le"), np.uint32)
        starts = token_starts(points, cuts)
        ends = np.append(starts[1:], len(points))
        if not len(starts):
            return np.zeros(0, np.uint32), np.zeros(len(texts) + 1, np.int64)
        hashes = wordarrays.span_hashes(wordarrays.mixed(points.astype(np.uint64) + np.uint64(1)), starts, ends)
        distinct, where, back = np.unique(hashes, return_index=True, return_inverse=True)
        at, new = self._find(distinct)
        if new.any():
            if len(self.hashes) + int(new.sum()) > self.limit or self.n_spelled + len(points) > self.points:
                self.clear()
                at, new = self._find(distinct)
            first = where[new]
            self._add(at[new], distinct[new], [joined[a:b] for a, b in zip(starts[first].tolist(), ends[first].tolist(), strict=True)])
            at += np.cumsum(new) - new
        entry = at[back]
        spans = ends - starts
        source = np.repeat(self.rows[entry, 0] - starts, spans)
        source += np.arange(len(points))
        before = np.searchsorted(starts, np.append(cuts, len(points)))
        if self.n_spelled <= int(source.max()) or not np.array_equal(self.spelled[source], points):
            return self._by_strings([joined[a:b] for a, b in zip(starts.tolist(), ends.tolist(), strict=True)], before)
        size = self.length[entry].astype(np.int64)
        total = np.concatenate([[0], np.cumsum(size)])
        source = np.repeat(self.rows[entry, 1] - total[:-1], size) + np.arange(total[-1])
        return self.ids_pool[source], total[before]

    def _find(self, distinct: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = np.searchsorted(self.hashes, distinct)
        new = np.ones(len(distinct), bool)
        inside = at < len(self.hashes)
        new[inside] = self.hashes[at[inside]] != distinct[inside]
        return at, new

    def _by_strings(self, words: list[str], before: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The same without hashes."""
        listed = list(dict.fromkeys(words))
        ids, sizes = self.encode(listed)
        parts = dict(zip(listed, np.split(ids, np.cumsum(sizes)[:-1]), strict=True))
        whole = [parts[w] for w in words]
        total = np.concatenate([[0], np.cumsum([len(x) for x in whole])])
        return np.concatenate(whole).astype(np.uint32), total[before]


_one: dict[str, object] = {}


def of_this_run(run: str, make: Callable[[], object]):
    """What ``make`` gives, once for all of a worker's tasks of a run: a memo serves the next task as well.

    A worker holds that of its last run only.
    """
    if run not in _one:
        _one.clear()
        _one[run] = make()
    return _one[run]


def text_list(column: pa.Array) -> list[str]:
    return column.fill_null("").to_pylist()
