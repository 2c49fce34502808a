"""Point and range-sum queries on coefficients.

A query explodes to the few addresses it needs with integer weights; those rows
(queries times logarithms) are broadcast behind a check of their number, the store
is scanned once with the join on addresses, and a partial sum per query follows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dyadic.functions.address import path, range_path, shl, shr, sign
from dyadic.operators.forms import energy, masked, product
from dyadic.plans.spec import CubeSpec

#: Address rows of queries that are broadcast; beyond it the join is shuffled.
BROADCAST_ROWS = 2_000_000
#: Scales of up to so many bits are left to 64-bit integers, which overflow with an error; wider ones are decimals.
SMALL_SCALE = 16


def exact(x: Column, bits: int) -> Column:
    """An integer factor of values that are scaled by 2^bits: as a wide decimal where 64 bits may not hold the products."""
    return x.cast("decimal(38,0)") if bits > SMALL_SCALE else x


def _needed(queries: DataFrame, arrays: list[Column], bits: int, queries_bound: int | None) -> DataFrame:
    df = queries
    for i, a in enumerate(arrays):
        df = df.withColumn(f"e{i}", F.explode(a))
    columns = [c for i in range(len(arrays)) for c in (F.col(f"e{i}.lev").alias(f"lev{i}"), F.col(f"e{i}.pos").alias(f"pos{i}"))]
    out = df.select("q", *columns, product([exact(F.col(f"e{i}.w"), bits) for i in range(len(arrays))]).alias("w"))
    few = queries_bound is not None and queries_bound <= BROADCAST_ROWS
    return F.broadcast(out) if few else out


def power(n: Column, bits: int) -> Column:
    """2^n, exactly, for n up to ``bits``."""
    if bits <= SMALL_SCALE:
        return shl(1, n)
    half = F.floor(n / 2).cast("int")
    return shl(1, half).cast("decimal(20,0)").cast("decimal(38,0)") * shl(1, n - half).cast("decimal(20,0)").cast("decimal(38,0)")


def _answer(hit: DataFrame, queries: DataFrame, bits: int) -> DataFrame:
    sums = hit.groupBy("q").agg(F.sum(exact(F.col("val"), bits) * F.col("w")).cast("double").alias("s"))
    return queries.select("q").join(sums, "q", "left").select("q", (F.coalesce("s", F.lit(0.0)) / F.lit(float(1 << bits))).alias("value"))


def _bound(queries: DataFrame, per_query: int) -> int:
    return queries.limit(BROADCAST_ROWS + 1).count() * per_query


def needed_standard(queries: DataFrame, spec: CubeSpec) -> DataFrame:
    """Addresses and weights of point queries (q, x0..) in the standard form."""
    arrays = [path(F.col(f"x{i}"), n) for i, n in enumerate(spec.bits)]
    size = 1
    for n in spec.bits:
        size *= n + 1
    return _needed(queries, arrays, sum(spec.bits), _bound(queries, size))


def needed_cubic(queries: DataFrame, spec: CubeSpec) -> DataFrame:
    d, n = spec.d, spec.bits[0]
    root = queries.select("q", F.lit(-n).alias("lev"), *[F.lit(0).cast("bigint").alias(f"pos{i}") for i in range(d)], F.lit(0).alias("orient"), exact(F.lit(1).cast("bigint"), d * n).alias("w"))
    df = queries.withColumn("lev", F.explode(F.sequence(F.lit(1), F.lit(n)))).withColumn("orient", F.explode(F.sequence(F.lit(1), F.lit((1 << d) - 1))))
    signs = [sign(F.col(f"x{i}"), F.col("lev")) for i in range(d)]
    w = exact(masked(d, signs), d * n) * power(d * (F.lit(n) - F.col("lev")), d * n)
    return df.select("q", "lev", *[shr(F.col(f"x{i}"), F.col("lev")).alias(f"pos{i}") for i in range(d)], "orient", w.alias("w")).unionByName(root)


def point(coefs: DataFrame, spec: CubeSpec, queries: DataFrame) -> DataFrame:
    """(q, value) of cells (q, x0, ..)."""
    key = spec.coefficient_key()
    if spec.form == "standard":
        return _answer(coefs.join(needed_standard(queries, spec), key), queries, sum(spec.bits))
    if spec.form == "cubic":
        need = needed_cubic(queries, spec)
        few = _bound(queries, ((1 << spec.d) - 1) * spec.bits[0] + 1) <= BROADCAST_ROWS
        return _answer(coefs.join(F.broadcast(need) if few else need, key), queries, spec.d * spec.bits[0])
    d, n, t = spec.d, spec.bits[0], spec.bits[-1]
    last = f"x{d - 1}"
    inner = needed_cubic(queries.withColumn("cube", shr(F.col(last), n)).withColumn(last, F.pmod(last, F.lit(1 << n))), spec.with_(form="cubic")).where("orient > 0")
    cubes = queries.select("q", shr(F.col(last), n).alias("cube"))
    bits = d * n + t - n
    few = _bound(queries, ((1 << d) - 1) * n + t - n + 1) <= BROADCAST_ROWS
    side = F.broadcast if few else lambda x: x
    inner = inner.join(cubes, "q").withColumn("w", exact(F.col("w"), bits) * exact(F.lit(1 << (t - n)).cast("bigint"), bits))
    cube_part = coefs.where("tree = 'cube'").join(side(inner), ["cube", *CubeSpec.of(*[n] * d, form="cubic").coefficient_key()]).select("q", "val", "w")
    up = cubes.withColumn("e", F.explode(path(F.col("cube"), t - n))).select("q", F.col("e.lev").alias("lev"), F.col("e.pos").alias("pos0"), exact(F.col("e.w"), bits).alias("w"))
    time_part = coefs.where("tree = 'time'").join(side(up), ["lev", "pos0"]).select("q", "val", "w")
    return _answer(cube_part.union(time_part), queries, bits)


def needed_ranges(ranges: DataFrame, spec: CubeSpec) -> DataFrame:
    arrays = [range_path(F.col(f"l{i}"), F.col(f"r{i}"), n) for i, n in enumerate(spec.bits)]
    size = 1
    for n in spec.bits:
        size *= 2 * n + 1
    return _needed(ranges, arrays, sum(spec.bits), _bound(ranges, size))


def range_sum(coefs: DataFrame, spec: CubeSpec, ranges: DataFrame) -> DataFrame:
    """(q, value): sums over boxes (q, l0, r0, ..), highs exclusive; on a synopsis, estimates."""
    return _answer(coefs.join(needed_ranges(ranges, spec), spec.coefficient_key()), ranges, sum(spec.bits))


def range_sum_progressive(coefs: DataFrame, spec: CubeSpec, ranges: DataFrame, order: str = "level") -> DataFrame:
    """(q, step, value): estimates after each coefficient, coarse levels first or most energy first."""
    hit = coefs.join(needed_ranges(ranges, spec), spec.coefficient_key())
    key = spec.coefficient_key()
    by = [F.desc(F.col("lev0") < 0), F.desc("lev0"), "pos0"] if order == "level" else [F.desc(energy(spec)), *key]
    w = Window.partitionBy("q").orderBy(*by)
    part = F.col("val").cast("double") * F.col("w").cast("double") / F.lit(float(1 << sum(spec.bits)))
    return hit.select("q", F.row_number().over(w).alias("step"), F.sum(part).over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow)).alias("value"))
