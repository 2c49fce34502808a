"""Bulk transformation of cubes chunk by chunk under a memory limit.

A task transforms its chunks of 2^m cells a side in numpy, many small ones in one
step; a chunk's cells meet by one shuffle. What the chunk step makes final is never shuffled again; only
coefficients with a local total go on, by split or by cascade. Absent chunks cost
nothing, so sparse cubes are read by their occupied chunks.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dyadic.functions.address import shr, z_order
from dyadic.operators import kernels, shiftsplit
from dyadic.operators.forms import summed
from dyadic.plans.spec import CubeSpec
from dyadic.sources.shared import written

#: Cells of a chunk that one task may hold.
MOST_CELLS = 1 << 24
#: Cells of the chunks that a task transforms in one step.
CELLS_AT_ONCE = 1 << 20


def organise(cells: DataFrame, ms: list[int]) -> DataFrame:
    """(k0.., y0.., v): chunk and place inside it."""
    ks = [shr(F.col(f"x{i}"), m).alias(f"k{i}") for i, m in enumerate(ms)]
    ys = [F.pmod(f"x{i}", F.lit(1 << m)).cast("bigint").alias(f"y{i}") for i, m in enumerate(ms)]
    return cells.select(*ks, *ys, "v")


def _guard(ms: list[int]) -> None:
    if 1 << sum(ms) > MOST_CELLS:
        raise ValueError(f"a chunk of {1 << sum(ms)} cells is over the limit of {MOST_CELLS}")


def _dense_chunks(batches, ms: list[int]):
    """(positions of chunks, their dense cells): whole chunks out of rows sorted by chunk, as many at a time as ``CELLS_AT_ONCE`` allow."""
    d, most = len(ms), max(1, CELLS_AT_ONCE >> sum(ms))
    held: list[tuple[np.ndarray, np.ndarray]] = []

    def ready():
        at, v = np.concatenate([a for a, _ in held]), np.concatenate([v for _, v in held])
        begins = np.append(0, np.flatnonzero((at[1:, :d] != at[:-1, :d]).any(axis=1)) + 1)
        for first in range(0, len(begins), most):
            own = begins[first : first + most]
            rows = slice(own[0], begins[first + most] if first + most < len(begins) else len(at))
            number = np.repeat(np.arange(len(own)), np.diff(np.append(own, rows.stop)))
            a = np.zeros((len(own), *(1 << m for m in ms)), v.dtype if v.dtype.kind == "f" else np.int64)
            np.add.at(a, (number, *at[rows, d:].T), v[rows])
            yield at[own, :d], a

    for batch in batches:
        if not batch.num_rows:
            continue
        at, v = np.stack([batch.column(i).to_numpy() for i in range(2 * d)], axis=1), batch.column(2 * d).to_numpy()
        begins = np.flatnonzero((at[1:, :d] != at[:-1, :d]).any(axis=1)) + 1
        if held and (at[0, :d] != held[-1][0][-1, :d]).any():
            begins = np.append(0, begins)
        if held and not len(begins):
            held.append((at, v))
            continue
        last = begins[-1] if len(begins) else 0
        if last:
            held.append((at[:last], v[:last]))
        if held:
            yield from ready()
        held = [(at[last:], v[last:])]
    if held:
        yield from ready()


def _by_chunk(cells: DataFrame, ms: list[int]) -> DataFrame:
    """Cells met by chunk: one shuffle, chunks in order inside a partition."""
    ks = [f"k{i}" for i in range(len(ms))]
    return organise(cells, ms).repartition(*ks).sortWithinPartitions(*ks)


def chunk_standard(cells: DataFrame, ms: list[int]) -> DataFrame:
    """Standard transforms of all occupied chunks: (k0.., lev0, pos0, .., val), addresses local, zeros dropped."""
    _guard(ms)
    d = len(ms)

    def run(batches):
        for ks, cells_of in _dense_chunks(batches, ms):
            a = kernels.forward(cells_of, 1)
            at = np.nonzero(a)
            columns = {f"k{i}": ks[at[0], i] for i in range(d)}
            for i, m in enumerate(ms):
                lev, pos = kernels.linear_address(at[i + 1], m)
                columns[f"lev{i}"], columns[f"pos{i}"] = lev.astype(np.int32), pos.astype(np.int64)
            columns["val"] = a[at]
            yield pa.RecordBatch.from_pydict(columns)

    kind = cells.schema["v"].dataType.simpleString()
    schema = ", ".join([*(f"k{i} bigint" for i in range(d)), *(f"lev{i} int, pos{i} bigint" for i in range(d)), f"val {'double' if kind in ('double', 'float') else 'bigint'}"])
    return _by_chunk(cells, ms).mapInArrow(run, schema)


def chunk_cubic(cells: DataFrame, d: int, m: int) -> DataFrame:
    """Cubic transforms of all occupied chunks: (k0.., lev, pos0.., orient, val); orient 0 is the chunk's total."""
    ms = [m] * d
    _guard(ms)

    def run(batches):
        for ks, cells_of in _dense_chunks(batches, ms):
            for lev, mask, a in kernels.cubic_levels(cells_of, 1):
                at = np.nonzero(a)
                n = len(at[0])
                if n:
                    columns = {f"k{i}": ks[at[0], i] for i in range(d)} | {"lev": np.full(n, lev if mask else -lev, np.int32)}
                    columns |= {f"pos{i}": at[i + 1].astype(np.int64) for i in range(d)} | {"orient": np.full(n, mask, np.int32), "val": a[at].astype(np.int64)}
                    yield pa.RecordBatch.from_pydict(columns)

    schema = ", ".join([*(f"k{i} bigint" for i in range(d)), "lev int", *(f"pos{i} bigint" for i in range(d)), "orient int", "val bigint"])
    return _by_chunk(cells, ms).mapInArrow(run, schema)


def transform(cells: DataFrame, spec: CubeSpec, m: int | list[int], split: str = "contributions") -> DataFrame:
    """Coefficients of the cube in its form; ``split`` is 'contributions' or 'cascade'.

    Where a chunk is not the whole cube, the chunk step runs at once: its rows are written into the
    shared folder, what is final and what goes on apart, so cells are read and transformed once.
    """
    ms = [min(x, n) for x, n in zip(m if isinstance(m, list) else [m] * spec.d, spec.bits, strict=True)]
    if spec.form == "standard":
        rows = shiftsplit.placed(chunk_standard(cells, ms), spec, ms)
        if ms == spec.bits:
            return rows
        rows = written(rows.withColumn("open", shiftsplit.is_open(spec, ms)), "chunks", "open")
        return shiftsplit.apply_standard(rows, spec, ms, cascade=split == "cascade")
    side = min(ms)
    chunks = chunk_cubic(cells, spec.d, side)
    if spec.form == "cubic" and side == spec.bits[0]:
        return shiftsplit.cubic_shifted(chunks, spec.d, side, all_rows=True)
    chunks = written(chunks.withColumn("top", F.col("orient") == 0), "chunks", "top")
    return shiftsplit.apply_cubic(chunks, spec, side) if spec.form == "cubic" else shiftsplit.apply_hybrid(chunks, spec, side)


def ordered_cubic(cells: DataFrame, spec: CubeSpec, m: int, order: str = "zorder", partitions: int | None = None) -> DataFrame:
    """Cubic transform with chunks in an order: nodes that close inside a partition are summed there.

    Each partition holds a range of chunk numbers and, in z-order, keeps the open path
    of nodes, at most (2^d - 1)(n - m) values. In row-major order nodes close late and
    would stay open by far more: there the sums of each batch of chunks go out as they
    are, several for a node. A small sum by node joins what lies on partition borders.
    """
    d, n = spec.d, spec.bits[0]
    m = min(m, n)
    chunks = written(chunk_cubic(cells, d, m).withColumn("top", F.col("orient") == 0), "chunks", "top")
    totals = chunks.where("top").select(*[f"k{i}" for i in range(d)], "val")
    number = z_order([F.col(f"k{i}") for i in range(d)], n - m) if order == "zorder" else _row_major(d, n - m)
    parts = partitions or int(cells.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = totals.withColumn("z", number).repartitionByRange(parts, "z").sortWithinPartitions("z")
    masks = np.arange(1, 1 << d)[:, None] >> np.arange(d)[None, :] & 1

    def roll(batches):
        path: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        root = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            k, v = np.stack([batch.column(i).to_numpy() for i in range(d)], axis=1), batch.column(d).to_numpy()
            root += int(v.sum())
            for up in range(1, n - m + 1):
                node = k >> up
                turn = np.arange(len(v)) if order == "zorder" else np.lexsort(node.T)
                here, odd = node[turn], (k[turn] >> (up - 1) & 1) @ masks.T & 1
                begins = np.append(0, np.flatnonzero((here[1:] != here[:-1]).any(axis=1)) + 1)
                sums = np.add.reduceat(np.where(odd == 1, -v[turn, None], v[turn, None]), begins, axis=0)
                here = here[begins]
                if order == "zorder":  # the last node stays open
                    if up in path:
                        if (path[up][0] == here[0]).all():
                            sums[0] += path[up][1]
                        else:
                            yield _nodes(path[up][0][None], path[up][1][None], m + up)
                    path[up] = (here[-1], sums[-1])
                    here, sums = here[:-1], sums[:-1]
                yield _nodes(here, sums, m + up)
        for up, (node, sums) in path.items():
            yield _nodes(node[None], sums[None], m + up)
        if root:
            yield _nodes(np.zeros((1, d), np.int64), np.array([[root]]), -n, 0)

    schema = ", ".join(["lev int", *(f"pos{i} bigint" for i in range(d)), "orient int", "val bigint"])
    rolled = ranged.select(*[f"k{i}" for i in range(d)], "val").mapInArrow(roll, schema)
    return shiftsplit.cubic_shifted(chunks.where("NOT top"), d, m).unionByName(summed(rolled, spec.coefficient_key(), F.col("val")))


def _nodes(node: np.ndarray, sums: np.ndarray, lev: int, first: int = 1) -> pa.RecordBatch:
    """Rows of nodes (a row each) and their sums by orientation (a column each, from ``first``)."""
    n, width = sums.shape
    columns = {"lev": np.full(n * width, lev, np.int32)} | {f"pos{i}": np.repeat(node[:, i], width) for i in range(node.shape[1])}
    return pa.RecordBatch.from_pydict(columns | {"orient": np.tile(np.arange(first, first + width, dtype=np.int32), n), "val": sums.ravel().astype(np.int64)})


def _row_major(d: int, bits: int) -> Column:
    out = F.lit(0).cast("bigint")
    for i in range(d):
        out = out * (1 << bits) + F.col(f"k{i}")
    return out


def finalised(coefs: DataFrame, m: int, seen: int) -> DataFrame:
    """State of 1-d coefficients after chunks 0 .. seen-1 of level m: 'final', 'open' or 'untouched'."""
    cells = seen << m
    low, high = F.expr("shiftleft(pos0, abs(lev0))"), F.expr("shiftleft(pos0 + 1, abs(lev0))")
    state = F.when(high <= cells, "final").when(low < cells, "open").otherwise("untouched")
    return coefs.withColumn("state", state)


def embed(chunk: DataFrame, spec: CubeSpec, m: int) -> DataFrame:
    """Transform of a cube that is zero but for one chunk: M + log(N/M) values, whatever the cube's size."""
    return transform(chunk, spec, m)
