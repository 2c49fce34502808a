"""K-term synopses of streams: final coefficients compete for K places, open ones (the crest) are always kept.

One dimension: a buffer of 2^b values closes, its gaps are final (shift), and its total
goes up (split). ``Synopsis`` carries totals like a binary counter, so a node is settled
once, when it closes; ``CrestSynopsis`` adds each total to all open nodes of a domain of
given size, as the cost model counts it. Several dimensions, one of which grows: the
standard form keeps the open nodes of the growing dimension for every index of the
others, the hybrid form one path in the last cube's tree and one in the tree over the
cubes. Domains have no bound: a new level opens when the root closes.
"""

from __future__ import annotations

import heapq
import pickle

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from dyadic.operators.kernels import cubic_levels, forward, linear_address


class Synopsis:
    """Of one series of integers, arriving in order."""

    def __init__(self, k: int, b: int = 0):
        self.k, self.b = k, b
        self.heap: list[tuple] = []  # (rank, ...) of the kept terms, the least first
        self.pending: dict[int, int] = {}  # level -> total of a closed left child
        self.buffer: list[int] = []
        self.closed = 0  # buffers closed so far

    def _offer(self, lev: int, pos: int, value: int) -> None:
        """Ranked by the squared orthonormal size, exactly; ties by address."""
        if not value:
            return
        rank = (value * value << max(0, 256 - lev), -lev, -pos)
        item = (rank, lev, pos, value)
        if len(self.heap) < self.k:
            heapq.heappush(self.heap, item)
        elif self.heap and item > self.heap[0]:
            heapq.heapreplace(self.heap, item)

    def extend(self, values: list[int]) -> None:
        for v in values:
            self.buffer.append(int(v))
            if len(self.buffer) == 1 << self.b:
                self._close()

    def _close(self) -> None:
        a = forward(np.array(self.buffer, np.int64))
        lev, pos = linear_address(np.arange(len(a)), self.b)
        for j, p, v in zip(lev[1:].tolist(), pos[1:].tolist(), a[1:].tolist(), strict=True):
            self._offer(j, p + (self.closed << (self.b - j)), v)
        self._carry(int(a[0]))
        self.closed += 1
        self.buffer = []

    def _carry(self, total: int) -> None:
        level, place = self.b, self.closed
        while level in self.pending:
            left = self.pending.pop(level)
            level, place = level + 1, place >> 1
            self._offer(level, place, left - total)
            total += left
        self.pending[level] = total

    def settled(self) -> Synopsis:
        """The same without a buffer: what lies in it counts one by one."""
        s = Synopsis(self.k)
        s.heap, s.pending, s.closed = list(self.heap), dict(self.pending), self.closed << self.b
        s.extend(self.buffer)
        return s

    def terms(self) -> list[tuple[int, int, int]]:
        """The best closed gaps (level, position, value)."""
        s = self.settled() if self.buffer else self
        return sorted((lev, pos, v) for _, lev, pos, v in s.heap)

    def crest(self) -> list[tuple[int, int, int]]:
        """Open gaps and the root total, with the values they have so far."""
        s = self.settled() if self.buffer else self
        ticks = s.closed << s.b
        if not ticks:
            return []
        n = max(0, (ticks - 1).bit_length())
        out, right = [], 0
        for level in range(s.b, n):
            inside = ticks >> (level + 1) << (level + 1)
            if inside == ticks:
                continue  # no open node of level + 1
            if level in s.pending:
                gap = s.pending[level] - right
                right += s.pending[level]
            else:
                gap = right
            if gap:
                out.append((level + 1, ticks >> (level + 1), gap))
        total = sum(s.pending.values())
        return sorted([*out, (-n, 0, total)] if total else out)


class CrestSynopsis(Synopsis):
    """The same over a domain of 2^n values: each buffer's total is added to every open node; ``operations`` counts coefficients made or changed."""

    def __init__(self, k: int, b: int, n: int):
        super().__init__(k, b)
        self.n, self.operations, self.total = n, 0, 0
        self.gaps = [0] * (n + 1)

    def _carry(self, total: int) -> None:
        for level in range(self.b + 1, self.n + 1):
            right = self.closed >> (level - self.b - 1) & 1
            self.gaps[level] += -total if right else total
            if (self.closed + 1) << self.b & (1 << level) - 1 == 0:
                self._offer(level, self.closed >> (level - self.b), self.gaps[level])
                self.gaps[level] = 0
        self.total += total
        self.operations += (1 << self.b) - 1 + self.n - self.b + 1

    def finish(self) -> None:
        """Ends the stream: an incomplete buffer is closed with zeros."""
        if self.buffer:
            self.extend([0] * ((1 << self.b) - len(self.buffer)))


class BestTerms:
    """The K greatest by squared orthonormal size, ties by address: arrays that are cut back whenever they have grown by half."""

    def __init__(self, k: int, width: int):
        self.k = k
        self.parts = [(np.zeros(0), np.zeros((0, width), np.int64), np.zeros(0, np.int64))]
        self.held = 0

    def offer(self, key: np.ndarray, value: np.ndarray, bits: np.ndarray) -> None:
        some = np.flatnonzero(value)
        if len(some):
            v = value[some]
            self.parts.append((v.astype(np.float64) ** 2 / 2.0 ** bits[some], key[some], v))
            self.held += len(some)
            if self.held > self.k + max(self.k // 2, 4096):
                self.cut()

    def cut(self) -> tuple[np.ndarray, np.ndarray]:
        size, key, value = (np.concatenate(x) for x in zip(*self.parts, strict=True))
        best = np.lexsort([*key.T[::-1], -size])[: self.k]
        self.parts = [(size[best], key[best], value[best])]
        self.held = len(best)
        return key[best], value[best]

    def rows(self) -> list[tuple]:
        key, value = self.cut()
        return [(*k, v) for k, v in zip(key.tolist(), value.tolist(), strict=True)]


def _grid(shape: tuple[int, ...]) -> list[np.ndarray]:
    return [g.ravel() for g in np.indices(shape)]


class StandardSynopsis:
    """Standard form of a cube of 2^n cells a side but for the last, growing dimension; it arrives in slabs of 2^m ticks.

    Beside K terms and the slab, 2^(n (d-1)) totals are kept for each open level of the
    growing dimension; ``budget`` is the most of them that may be.
    """

    def __init__(self, k: int, n: int, d: int, m: int, budget: int = 1 << 22):
        if (1 << n * (d - 1)) > budget:
            raise ValueError(f"the standard form needs {1 << n * (d - 1)} open coefficients a level, over the budget of {budget}")
        self.n, self.d, self.m = n, d, m
        self.best = BestTerms(k, 2 * d)
        self.pending: dict[int, np.ndarray] = {}
        self.closed = self.operations = 0
        side = [linear_address(g, n) for g in _grid((1 << n,) * (d - 1))]
        self.key, self.bits = [x for pair in side for x in pair], sum(np.abs(lev) for lev, _ in side)

    def _offer(self, lev: int, pos: int, values: np.ndarray) -> None:
        flat = values.ravel()
        key = np.stack([*self.key, np.full(len(flat), lev), np.full(len(flat), pos)], axis=1)
        self.best.offer(key, flat, self.bits + abs(lev))

    def extend(self, slab: np.ndarray) -> None:
        """The next 2^m ticks, as an array with the growing dimension last."""
        a = forward(slab)
        lev, pos = linear_address(np.arange(1 << self.m), self.m)
        for k in range(1, 1 << self.m):
            self._offer(int(lev[k]), int(pos[k]) + (self.closed << (self.m - int(lev[k]))), a[..., k])
        total, level, place = a[..., 0], self.m, self.closed
        while level in self.pending:
            left = self.pending.pop(level)
            level, place = level + 1, place >> 1
            self._offer(level, place, left - total)
            total = total + left
        self.pending[level] = total
        self.closed += 1

    def state(self) -> int:
        """Coefficients kept beside the K terms and the slab."""
        return sum(x.size for x in self.pending.values())

    def rows(self) -> list[tuple]:
        """('term' or 'open', lev0, pos0, .., value)."""
        out = [("term", *r) for r in self.best.rows()]
        ticks = self.closed << self.m
        if not ticks:
            return out
        n, right = max(self.m, (ticks - 1).bit_length()), 0
        opened = []
        for level in range(self.m, n):
            if ticks >> (level + 1) << (level + 1) != ticks:
                if level in self.pending:
                    opened.append((level + 1, ticks >> (level + 1), self.pending[level] - right))
                    right = right + self.pending[level]
                else:
                    opened.append((level + 1, ticks >> (level + 1), right))
        opened.append((-n, 0, sum(self.pending.values())))
        for lev, pos, values in opened:
            flat = np.broadcast_to(values, (1 << self.n,) * (self.d - 1)).ravel()
            for i in np.flatnonzero(flat).tolist():
                out.append(("open", *(int(x[i]) for x in self.key), lev, pos, int(flat[i])))
        return out


class HybridSynopsis:
    """Cubes of 2^n cells a side along the last dimension, cubic inside, and a 1-d tree over their totals.

    Chunks of 2^m cells a side arrive cube by cube, in z-order inside a cube. Beside K
    terms and the chunk, one path of (2^d - 1)(n - m) values and the open cubes' totals are
    kept. Keys are (tree, cube, level, positions, orientation), tree 0 the cubes', 1 the time's.
    """

    def __init__(self, k: int, n: int, d: int, m: int):
        self.n, self.d, self.m = n, d, m
        self.best = BestTerms(k, d + 4)
        self.time = _CubeTotals(self)
        self.cube, self.path = -1, {}
        self.total = self.operations = 0
        up = np.arange(1, 1 << d)
        self.masks = up[:, None] >> np.arange(d)[None, :] & 1

    def _offer(self, tree: int, cube: int, lev, positions: list[np.ndarray], orient, values: np.ndarray) -> None:
        if not values.any():
            return
        key = np.empty((len(values), self.d + 4), np.int64)
        for i, x in enumerate((tree, cube, lev, *positions, orient)):
            key[:, i] = x
        bits = self.d * lev if tree == 0 else self.d * self.n + lev
        self.best.offer(key, values, np.full(len(values), bits))

    def extend(self, cube: int, at: tuple[int, ...], chunk: np.ndarray) -> None:
        """A chunk at position ``at`` (in chunks) of a cube; cubes and chunks that do not come are zero."""
        if cube != self.cube:
            self._end_cube()
            self.time.to(cube)
            self.cube = cube
        for lev, mask, a in cubic_levels(chunk):
            if mask:
                where = _grid(a.shape)
                self._offer(0, cube, lev, [g + (k << (self.m - lev)) for g, k in zip(where, at, strict=True)], mask, a.ravel())
            else:
                value = int(a.ravel()[0])
        for lev in range(self.m + 1, self.n + 1):
            node = tuple(k >> (lev - self.m) for k in at)
            if lev in self.path and self.path[lev][0] != node:
                self._end_node(lev)
            if lev not in self.path:
                self.path[lev] = (node, np.zeros((1 << self.d) - 1, np.int64))
            odd = self.masks @ np.array([k >> (lev - self.m - 1) & 1 for k in at]) & 1
            self.path[lev][1][:] += np.where(odd == 1, -value, value)
        self.total += value

    def _end_node(self, lev: int) -> None:
        node, sums = self.path.pop(lev)
        self._offer(0, self.cube, lev, [np.int64(x) for x in node], np.arange(1, 1 << self.d), sums)

    def _end_cube(self) -> None:
        if self.cube >= 0:
            for lev in list(self.path):
                self._end_node(lev)
            self.time.extend([self.total])
        self.total = 0

    def finish(self) -> None:
        """Ends the last cube."""
        self._end_cube()
        self.cube = -1

    def state(self) -> int:
        return ((1 << self.d) - 1) * (self.n - self.m) + len(self.time.pending)

    def rows(self) -> list[tuple]:
        """('term' or 'open', tree, cube, lev, pos0, .., orient, value) after ``finish``."""
        zeros = (0,) * (self.d - 1)
        name = ("cube", "time")
        out = [("term", name[r[0]], *r[1:]) for r in self.best.rows()]
        return out + [("open", "time", -1, lev, pos, *zeros, 0, v) for lev, pos, v in self.time.crest()]


class _CubeTotals(Synopsis):
    """The tree over the cubes' totals; its closed gaps compete with the cubes' for the same K places."""

    def __init__(self, owner: HybridSynopsis):
        super().__init__(0)
        self.owner = owner

    def _offer(self, lev: int, pos: int, value: int) -> None:
        self.owner._offer(1, -1, lev, [np.int64(pos)] + [np.int64(0)] * (self.owner.d - 1), 0, np.array([value]))

    def to(self, cube: int) -> None:
        self.extend([0] * (cube - self.closed))



def synopsis(ticks: DataFrame, k: int, buffer_bits: int = 0) -> DataFrame:
    """(series, kind, lev, pos, val) of whole series (series, tick, v) up to their last tick; absent ticks are 0.

    One task a series, in the order of the ticks: the stream's own state, run over stored rows.
    """

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        s, at = Synopsis(k, buffer_bits), 0
        pdf = pdf.groupby("tick", as_index=False)["v"].sum().sort_values("tick")
        for tick, v in zip(pdf["tick"].tolist(), pdf["v"].tolist(), strict=True):
            s.extend([0] * (tick - at))
            s.extend([v])
            at = tick + 1
        rows = [(key[0], "term", *t) for t in s.terms()] + [(key[0], "open", *t) for t in s.crest()]
        return pd.DataFrame(rows, columns=["series", "kind", "lev", "pos", "val"])

    return ticks.groupBy("series").applyInPandas(run, "series string, kind string, lev int, pos bigint, val bigint")


_STREAM_ROWS = "series string, kind string, ticks bigint, lev int, pos bigint, val bigint"


def synopsis_stream(ticks: DataFrame, k: int, buffer_bits: int = 0) -> DataFrame:
    """(series, kind, ticks, lev, pos, val) of a stream (series, tick, v): an update of each series that a micro-batch brings rows of.

    State per series: the synopsis, the open tick and its value so far. Values of the open tick are added
    up; an older tick's row comes out as kind 'late' (position the tick) for the exact store, which takes
    corrections. Rows of the greatest ``ticks`` of a series are its state; ticks counts the open one.
    """
    from pyspark.sql.streaming.state import GroupStateTimeout

    def step(key, frames, state):
        s, at, value = pickle.loads(state.get[0]) if state.exists else (Synopsis(k, buffer_bits), -1, 0)
        late = []
        for tick, v in sorted(row for pdf in frames for row in zip(pdf["tick"].tolist(), pdf["v"].tolist(), strict=True)):
            if tick < at:
                late.append(("late", 0, tick, v))
            elif tick == at:
                value += v
            else:
                s.extend([value, *[0] * (tick - at - 1)] if at >= 0 else [0] * tick)
                at, value = tick, v
        state.update((pickle.dumps((s, at, value)),))
        now = s.settled()
        if at >= 0:
            now.extend([value])
        rows = [*late, *(("term", *t) for t in now.terms()), *(("open", *t) for t in now.crest())]
        yield pd.DataFrame([(key[0], kind, at + 1, lev, pos, v) for kind, lev, pos, v in rows], columns=["series", "kind", "ticks", "lev", "pos", "val"])

    return ticks.groupBy("series").applyInPandasWithState(step, _STREAM_ROWS, "state binary", "append", GroupStateTimeout.NoTimeout)


def arrivals_of(pdf: pd.DataFrame, d: int, n: int, m: int):
    """(cube, position, dense chunk) of the occupied chunks, cube by cube and in z-order inside."""
    x = pdf[[f"x{i}" for i in range(d)]].to_numpy(np.int64)
    cube, local = x[:, -1] >> n, x.copy()
    local[:, -1] &= (1 << n) - 1
    k, y = local >> m, local & (1 << m) - 1
    z = np.zeros(len(x), np.int64)
    for j in range(n - m):
        for i in range(d):
            z |= (k[:, i] >> j & 1) << (d * j + d - 1 - i)
    order = np.lexsort([z, cube])
    cuts = np.flatnonzero(np.diff(cube[order]) | np.diff(z[order])) + 1
    for some in np.split(order, cuts) if len(order) else []:
        chunk = np.zeros((1 << m,) * d, np.int64)
        np.add.at(chunk, tuple(y[some].T), pdf["v"].to_numpy()[some])
        yield int(cube[some[0]]), tuple(k[some[0]].tolist()), chunk


def hybrid_of(pdf: pd.DataFrame, k: int, n: int, d: int, m: int) -> HybridSynopsis:
    s = HybridSynopsis(k, n, d, m)
    for arrival in arrivals_of(pdf, d, n, m):
        s.extend(*arrival)
    s.finish()
    return s


def standard_of(pdf: pd.DataFrame, k: int, n: int, d: int, m: int) -> StandardSynopsis:
    """Slabs up to the end of the last cube of 2^n ticks."""
    s = StandardSynopsis(k, n, d, m)
    x, v = pdf[[f"x{i}" for i in range(d)]].to_numpy(np.int64), pdf["v"].to_numpy()
    last = (int(x[:, -1].max()) >> n) + 1 << n - m if len(x) else 0
    slab = x[:, -1] >> m
    order = np.argsort(slab, kind="stable")
    cut = np.searchsorted(slab[order], np.arange(last + 1))
    x[:, -1] &= (1 << m) - 1
    for t in range(last):
        a = np.zeros((1 << n,) * (d - 1) + (1 << m,), np.int64)
        some = order[cut[t] : cut[t + 1]]
        np.add.at(a, tuple(x[some].T), v[some])
        s.extend(a)
    return s


def synopsis_cube(cells: DataFrame, k: int, n: int, d: int, m: int, form: str) -> DataFrame:
    """Synopses of cubes (series, x0, .., v) whose last dimension grows, each series in one task in arrival order."""
    address = [f"lev{i} int, pos{i} bigint" for i in range(d)] if form == "standard" else ["tree string, cube bigint, lev int", *(f"pos{i} bigint" for i in range(d)), "orient int"]
    names = [c.split()[0] for part in address for c in part.split(", ")]

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        s = standard_of(pdf, k, n, d, m) if form == "standard" else hybrid_of(pdf, k, n, d, m)
        return pd.DataFrame([(key[0], *r) for r in s.rows()], columns=["series", "kind", *names, "val"])

    return cells.groupBy("series").applyInPandas(run, f"series string, kind string, {', '.join(address)}, val bigint")


def operations_per_arrival(form: str, d: int, n: int, t: int, m: int) -> int:
    """Coefficients that one chunk of 2^m a side makes or changes: its own gaps, the open paths above it, the root."""
    if form == "hybrid":
        return (1 << d * m) - 1 + ((1 << d) - 1) * (n - m) + (t - n) + 1
    return ((1 << m) - 1 + n - m + 1) ** (d - 1) * ((1 << m) - 1 + t - m + 1)
