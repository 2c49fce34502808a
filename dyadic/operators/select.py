"""Partial and full reconstruction out of the wavelet domain.

Inverse shift re-addresses the gaps under the wanted chunks; inverse split sums
the signed root path into the chunks' totals; one numpy kernel per chunk gives the
cells. All sums are scaled to integers, so integer cubes come back exactly.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dyadic.functions.address import dyadic_cover, shl, shr, sign
from dyadic.operators import kernels
from dyadic.operators.forms import masked, product
from dyadic.operators.query import exact, power
from dyadic.plans.spec import CubeSpec


def _reaches(lev: Column, pos: Column, n: int, m: int, low: int, high: int) -> Column:
    """Whether a standard index touches chunks low .. high - 1 of level m: comparisons of plain columns, so that a scan can skip by them."""
    out = lev == -n
    for j in range(1, n + 1):
        a, b = (low << (m - j), (high << (m - j)) - 1) if j <= m else (low >> (j - m), (high - 1) >> (j - m))
        out = out | ((lev == j) & pos.between(a, b))
    return out


def touching(coefs: DataFrame, spec: CubeSpec, ms: list[int], boxes: list[tuple[int, int]]) -> DataFrame:
    """The coefficients that the chunks (levels ms) in the box need."""
    if spec.form == "cubic":
        n, m = spec.bits[0], ms[0]
        out = F.col("lev") == -n
        for j in range(1, n + 1):
            here = F.col("lev") == j
            for i, (low, high) in enumerate(boxes):
                a, b = (low << (m - j), (high << (m - j)) - 1) if j <= m else (low >> (j - m), (high - 1) >> (j - m))
                here = here & F.col(f"pos{i}").between(a, b)
            out = out | here
        return coefs.where(out)
    for i, (m, n) in enumerate(zip(ms, spec.bits, strict=True)):
        coefs = coefs.where(_reaches(F.col(f"lev{i}"), F.col(f"pos{i}"), n, m, *boxes[i]))
    return coefs


def _down(lev: Column, pos: Column, m: int, n: int, ks: tuple[int, int]) -> Column:
    """Array of (m, k, lev, pos, w): what a coefficient gives to chunks k of level m in [ks), scaled by 2^(n-m)."""
    zero = F.lit(0).cast("bigint")
    low, high = ks
    row = lambda k, lev, pos, w: F.struct(F.lit(m).alias("m"), k.alias("k"), lev.alias("lev"), pos.alias("pos"), w.alias("w"))
    inside = F.array(row(shr(pos, F.lit(m) - lev), lev.cast("int"), pos - shl(shr(pos, F.lit(m) - lev), F.lit(m) - lev), F.lit(1 << (n - m)).cast("bigint")))
    first, last = F.greatest(shl(pos, lev - m), F.lit(low).cast("bigint")), F.least(shl(pos + 1, lev - m), F.lit(high).cast("bigint")) - 1
    each = lambda a, b, w: F.when(a <= b, F.transform(F.sequence(a, b), lambda k: row(k, F.lit(-m), zero, w(k))))
    over = each(first, last, lambda k: sign(k, lev - m) * shl(1, F.lit(n) - lev))
    root = each(F.lit(low).cast("bigint"), F.lit(high - 1).cast("bigint"), lambda k: F.lit(1).cast("bigint"))
    near = F.when(shr(pos, F.lit(m) - lev).between(low, high - 1), inside)
    return F.when(lev < 0, root).when(lev <= m, near).otherwise(over) if n else root


def _cells_kernel(d: int, bits: list[int]):
    """Cells of one piece: levels and positions of its chunk in the key."""

    def run(key, table):
        ms = [key[i].as_py() for i in range(d)]
        scale = 1 << sum(n - m for m, n in zip(ms, bits, strict=True))
        s = table.column("s").to_numpy()
        s = np.array([int(x) // scale for x in s], np.int64) if s.dtype == object else s // scale
        a = np.zeros([1 << m for m in ms], np.int64)
        index = tuple(kernels.linear_place(table.column(f"lev{i}").to_numpy().astype(np.int64), table.column(f"pos{i}").to_numpy(), m) for i, m in enumerate(ms))
        a[index] = s
        x = kernels.inverse(a)
        at = np.nonzero(x)
        out = {f"x{i}": at[i].astype(np.int64) + (key[d + i].as_py() << m) for i, m in enumerate(ms)}
        return pa.table({**out, "v": x[at]})

    return run


def standard_pieces(coefs: DataFrame, spec: CubeSpec, downs: list[Column], scale_bits: int) -> DataFrame:
    """(m0.., k0.., lev0, pos0, .., s): coefficients of the chunks that ``downs`` lists by dimension, times 2^(n-m) of every dimension."""
    df = coefs
    for i, down in enumerate(downs):
        df = df.withColumn(f"e{i}", F.explode(down))
    key = [F.col(f"e{i}.{c}").alias(f"{c}{i}") for i in range(spec.d) for c in ("m", "k", "lev", "pos")]
    value = exact(F.col("val"), scale_bits) * product([exact(F.col(f"e{i}.w"), scale_bits) for i in range(spec.d)])
    return df.groupBy(*key).agg(F.sum(value).alias("s"))


def standard_chunks(coefs: DataFrame, spec: CubeSpec, ms: list[int], boxes: list[tuple[int, int]]) -> DataFrame:
    """The same for all chunks of levels ms whose positions lie in the box."""
    downs = [_down(F.col(f"lev{i}"), F.col(f"pos{i}"), m, n, boxes[i]) for i, (m, n) in enumerate(zip(ms, spec.bits, strict=True))]
    return standard_pieces(touching(coefs, spec, ms, boxes), spec, downs, sum(spec.bits) - sum(ms))


def _cells(chunks: DataFrame, spec: CubeSpec) -> DataFrame:
    schema = ", ".join([*(f"x{i} bigint" for i in range(spec.d)), "v bigint"])
    return chunks.groupBy(*[f"m{i}" for i in range(spec.d)], *[f"k{i}" for i in range(spec.d)]).applyInArrow(_cells_kernel(spec.d, spec.bits), schema)


def standard_box(coefs: DataFrame, spec: CubeSpec, ms: list[int], boxes: list[tuple[int, int]]) -> DataFrame:
    """Non-zero cells of the chunks (levels ms) whose positions lie in the box."""
    return _cells(standard_chunks(coefs, spec, ms, boxes), spec)


def cubic_box(coefs: DataFrame, spec: CubeSpec, m: int, boxes: list[tuple[int, int]]) -> DataFrame:
    """The same in the cubic form; chunks are cubes of level m."""
    d, n = spec.d, spec.bits[0]
    bits = d * (n - m)
    rows = touching(coefs, spec, [m] * d, boxes)
    ks = [F.col(f"e{i}") for i in range(d)]
    # gaps of the chunks themselves
    near = rows.where((F.col("orient") > 0) & (F.col("lev") <= m))
    inside = [shr(F.col(f"pos{i}"), F.lit(m) - F.col("lev")) for i in range(d)]
    for k, (low, high) in zip(inside, boxes, strict=True):
        near = near.where(k.between(low, high - 1))
    local = [F.col(f"pos{i}") - shl(k, F.lit(m) - F.col("lev")) for i, k in enumerate(inside)]
    near = near.select(*[k.alias(f"k{i}") for i, k in enumerate(inside)], F.col("lev").cast("int").alias("lev"), *[p.alias(f"pos{i}") for i, p in enumerate(local)], F.col("orient").cast("int").alias("orient"), (exact(F.col("val"), bits) * power(F.lit(bits), bits)).alias("s"))
    # what is above them goes to their totals
    far = rows.where((F.col("orient") == 0) | (F.col("lev") > m))
    for i, (low, high) in enumerate(boxes):
        up = F.abs("lev") - m
        first = F.when(F.col("lev") < 0, F.lit(low).cast("bigint")).otherwise(F.greatest(shl(F.col(f"pos{i}"), up), F.lit(low).cast("bigint")))
        last = F.when(F.col("lev") < 0, F.lit(high).cast("bigint")).otherwise(F.least(shl(F.col(f"pos{i}") + 1, up), F.lit(high).cast("bigint"))) - 1
        far = far.withColumn(f"e{i}", F.explode(F.when(first <= last, F.sequence(first, last))))
    signs = [sign(k, F.col("lev") - m) for k in ks]
    weight = F.when(F.col("orient") == 0, exact(F.lit(1).cast("bigint"), bits)).otherwise(exact(masked(d, signs), bits) * power(d * (F.lit(n) - F.col("lev")), bits))
    zero = F.lit(0).cast("bigint")
    far = far.select(*[k.alias(f"k{i}") for i, k in enumerate(ks)], (exact(F.col("val"), bits) * weight).alias("s")).groupBy(*[f"k{i}" for i in range(d)]).agg(F.sum("s").alias("s"))
    far = far.select(*[f"k{i}" for i in range(d)], F.lit(-m).alias("lev"), *[zero.alias(f"pos{i}") for i in range(d)], F.lit(0).alias("orient"), "s")
    scale = 1 << d * (n - m)

    def run(key, table):
        lev, orient = table.column("lev").to_numpy(), table.column("orient").to_numpy()
        pos = [table.column(f"pos{i}").to_numpy() for i in range(d)]
        s = table.column("s").to_numpy()
        s = np.array([int(x) // scale for x in s], np.int64) if s.dtype == object else s // scale
        parts = {(m, 0): np.zeros((1,) * d, np.int64)}
        for level in range(1, m + 1):
            for mask in range(1, 1 << d):
                some = (lev == level) & (orient == mask)
                if some.any():
                    a = np.zeros((1 << (m - level),) * d, np.int64)
                    a[tuple(p[some] for p in pos)] = s[some]
                    parts[level, mask] = a
        top = orient == 0
        parts[m, 0][...] = s[top].sum()
        x = kernels.cubic_inverse(parts, d, m)
        at = np.nonzero(x)
        return pa.table({**{f"x{i}": at[i].astype(np.int64) + (key[i].as_py() << m) for i in range(d)}, "v": x[at]})

    schema = ", ".join([*(f"x{i} bigint" for i in range(d)), "v bigint"])
    return near.unionByName(far).groupBy(*[f"k{i}" for i in range(d)]).applyInArrow(run, schema)


def hybrid_cubes(coefs: DataFrame, spec: CubeSpec, cubes: tuple[int, int]) -> DataFrame:
    """Cells of whole cubes: their totals from the time tree, then cubic inverses."""
    d, n, t = spec.d, spec.bits[0], spec.bits[-1]
    low, high = cubes
    time = coefs.where("tree = 'time'").select(F.col("lev").alias("lev0"), "pos0", "val")
    totals = standard_chunks(time, CubeSpec.of(t - n), [0], [cubes])
    tops = totals.select(F.col("k0").alias("cube"), F.lit(-n).alias("lev"), *[F.lit(0).cast("bigint").alias(f"pos{i}") for i in range(d)], F.lit(0).alias("orient"), F.expr(f"CAST(s div {1 << (t - n)} AS BIGINT)").alias("val"))
    inner = coefs.where((F.col("tree") == "cube") & F.col("cube").between(low, high - 1)).select("cube", "lev", *[f"pos{i}" for i in range(d)], "orient", "val")

    def run(key, table):
        lev, orient, s = table.column("lev").to_numpy(), table.column("orient").to_numpy(), table.column("val").to_numpy()
        pos = [table.column(f"pos{i}").to_numpy() for i in range(d)]
        parts = {(n, 0): np.full((1,) * d, int(s[orient == 0].sum()), np.int64)}
        for level in range(1, n + 1):
            for mask in range(1, 1 << d):
                some = (lev == level) & (orient == mask)
                if some.any():
                    a = np.zeros((1 << (n - level),) * d, np.int64)
                    a[tuple(p[some] for p in pos)] = s[some]
                    parts[level, mask] = a
        x = kernels.cubic_inverse(parts, d, n)
        at = np.nonzero(x)
        out = {f"x{i}": at[i].astype(np.int64) for i in range(d)}
        out[f"x{d - 1}"] = out[f"x{d - 1}"] + (key[0].as_py() << n)
        return pa.table({**out, "v": x[at]})

    schema = ", ".join([*(f"x{i} bigint" for i in range(d)), "v bigint"])
    return inner.unionByName(tops).groupBy("cube").applyInArrow(run, schema)


def inverse(coefs: DataFrame, spec: CubeSpec, m: int | None = None) -> DataFrame:
    """All non-zero cells."""
    if spec.form == "hybrid":
        return hybrid_cubes(coefs, spec, (0, 1 << (spec.bits[-1] - spec.bits[0])))
    ms = [n if m is None else min(m, n) for n in spec.bits]
    boxes = [(0, 1 << (n - x)) for n, x in zip(spec.bits, ms, strict=True)]
    return standard_box(coefs, spec, ms, boxes) if spec.form == "standard" else cubic_box(coefs, spec, ms[0], boxes)


def dyadic(coefs: DataFrame, spec: CubeSpec, nodes: list[tuple[int, int]]) -> DataFrame:
    """Cells of one dyadic range: a (level, position) per dimension; equal levels in the cubic form."""
    ms, boxes = [m for m, _ in nodes], [(k, k + 1) for _, k in nodes]
    if spec.form == "standard":
        return standard_box(coefs, spec, ms, boxes)
    if spec.form == "cubic":
        return cubic_box(coefs, spec, ms[0], boxes)
    m, k = nodes[-1]  # hybrid: whole cubes along the last dimension, then a filter
    n = spec.bits[0]
    first, last = (k << m) >> n, (((k + 1) << m) - 1 >> n) + 1
    cells = hybrid_cubes(coefs, spec, (first, last))
    for i, (m, k) in enumerate(nodes):
        cells = cells.where((F.col(f"x{i}") >= k << m) & (F.col(f"x{i}") < (k + 1) << m))
    return cells


def box(coefs: DataFrame, spec: CubeSpec, ranges: list[tuple[int, int]]) -> DataFrame:
    """Cells of any box [low, high) per dimension, in one plan whatever its sides.

    Standard form: each dimension's range is cut into dyadic nodes, the pieces are their combinations.
    Cubic and hybrid form: cubes of about the least side (hybrid: whole cubes), then a filter of cells.
    """
    if any(low >= high for low, high in ranges):
        return coefs.sparkSession.createDataFrame([], ", ".join([*(f"x{i} bigint" for i in range(spec.d)), "v bigint"]))
    if spec.form == "standard":
        downs, least = [], 0
        for i, (n, (low, high)) in enumerate(zip(spec.bits, ranges, strict=True)):
            nodes = dyadic_cover(low, high)
            least += min(m for m, _ in nodes)
            none = F.array().cast("array<struct<m:int,k:bigint,lev:int,pos:bigint,w:bigint>>")
            downs.append(F.concat(*[F.coalesce(_down(F.col(f"lev{i}"), F.col(f"pos{i}"), m, n, (k, k + 1)), none) for m, k in nodes]))
        near = touching(coefs, spec, [0] * spec.d, ranges)
        return _cells(standard_pieces(near, spec, downs, sum(spec.bits) - least), spec)
    if spec.form == "cubic":
        m = max(0, min(high - low for low, high in ranges).bit_length() - 1)
        cells = cubic_box(coefs, spec, m, [(low >> m, (high - 1 >> m) + 1) for low, high in ranges])
    else:
        n, (low, high) = spec.bits[0], ranges[-1]
        cells = hybrid_cubes(coefs, spec, (low >> n, (high - 1 >> n) + 1))
    for i, (low, high) in enumerate(ranges):
        cells = cells.where(F.col(f"x{i}").between(low, high - 1))
    return cells


def subtransform(coefs: DataFrame, spec: CubeSpec, nodes: list[tuple[int, int]]) -> DataFrame:
    """Standard transform of a dyadic range out of the big one, without its cells: local addresses, root totals -m."""
    ms, boxes = [m for m, _ in nodes], [(k, k + 1) for _, k in nodes]
    scale = 1 << sum(n - m for m, n in zip(ms, spec.bits, strict=True))
    chunks = standard_chunks(coefs, spec, ms, boxes)
    key = [c for i in range(spec.d) for c in (f"lev{i}", f"pos{i}")]
    return chunks.select(*key, F.expr(f"CAST(s div {scale} AS BIGINT)").alias("val")).where("val <> 0")
