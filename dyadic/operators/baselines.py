"""The methods that shift and split are compared with; all give the same results."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadic.functions.address import leaf_path, shl, shr, sign
from dyadic.operators import bulk, forms, query, select
from dyadic.operators.forms import product, summed
from dyadic.operators.update import merge
from dyadic.plans.spec import CubeSpec
from dyadic.sources.shared import checkpointed


#: Ranges of a scan, and buckets of a histogram: the side of a join that has no key and is broadcast.
RANGES = 100_000


def multipass(cells: DataFrame, spec: CubeSpec, m: int, cut: bool = False) -> DataFrame:
    """Pass-based standard transform: a dimension after the other, m levels a pass; every pass reads and rewrites the data.

    ``cut`` checkpoints each pass, as a real out-of-core run would write it.
    """
    df = cells.select(*[c for i in range(spec.d) for c in (F.lit(0).alias(f"lev{i}"), F.col(f"x{i}").alias(f"pos{i}"))], F.col("v").alias("val"))
    key = spec.coefficient_key()
    for i, n in enumerate(spec.bits):
        done = 0
        while done < n:
            top = min(done + m, n)
            here = F.col(f"lev{i}") == -done if done else F.col(f"lev{i}") == 0
            ends = F.struct(F.lit(-top).alias("lev"), shr(F.col(f"pos{i}"), top - done).alias("pos"), F.lit(1).cast("bigint").alias("sg"))
            gaps = F.transform(F.sequence(F.lit(done + 1), F.lit(top)), _gap_of(i, done))
            path = F.concat(gaps, F.array(ends))
            one = F.array(F.struct(F.col(f"lev{i}").alias("lev"), F.col(f"pos{i}").alias("pos"), F.lit(1).cast("bigint").alias("sg")))
            e = df.withColumn("e", F.explode(F.when(here, path).otherwise(one)))
            df = summed(e.withColumn(f"lev{i}", F.col("e.lev")).withColumn(f"pos{i}", F.col("e.pos")).withColumn("val", F.col("val") * F.col("e.sg")), key, F.col("val"))
            df = checkpointed(df) if cut else df
            done = top
    return df


def _gap_of(i: int, done: int):
    x = F.col(f"pos{i}")
    return lambda j: F.struct(j.alias("lev"), shr(x, j - done).alias("pos"), sign(x, j - done).alias("sg"))


def recursive_cubic(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Cubic transform cell by cell in z-order: the ordered method with chunks of one cell."""
    return bulk.ordered_cubic(cells, spec, 0, "zorder")


def whole_array(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """The cube as a single chunk in one task's memory."""
    return bulk.transform(cells, spec, list(spec.bits))


def update_each(store: DataFrame, deltas: DataFrame, spec: CubeSpec) -> DataFrame:
    """Value-at-a-time updates: every delta touches its whole root path."""
    df = deltas
    for i, n in enumerate(spec.bits):
        df = df.withColumn(f"e{i}", F.explode(leaf_path(F.col(f"x{i}"), n)))
    columns = [c for i in range(spec.d) for c in (F.col(f"e{i}.lev").alias(f"lev{i}"), F.col(f"e{i}.pos").alias(f"pos{i}"))]
    each = df.select(*columns, (F.col("v") * product([F.col(f"e{i}.sg") for i in range(spec.d)])).alias("val"))
    return merge(store, each, spec)


def append_rebuild(old: DataFrame, new: DataFrame, spec: CubeSpec, m: int) -> DataFrame:
    """Appending by throwing the transform away: old and new cells are transformed again."""
    return bulk.transform(_added(old, new, spec.d), spec, m)


def append_reconstruct(store: DataFrame, spec: CubeSpec, new: DataFrame, grown: CubeSpec, m: int) -> DataFrame:
    """Appending by going back to cells first."""
    return bulk.transform(_added(select.inverse(store, spec, m), new, spec.d), grown, m)


def _added(old: DataFrame, new: DataFrame, d: int) -> DataFrame:
    return old.unionByName(new).groupBy(*[f"x{i}" for i in range(d)]).agg(F.sum("v").alias("v")).where("v <> 0")


def _within(cells: DataFrame, ranges: list[tuple[int, int]]) -> DataFrame:
    for i, (a, b) in enumerate(ranges):
        cells = cells.where((F.col(f"x{i}") >= a) & (F.col(f"x{i}") < b))
    return cells


def select_full(coefs: DataFrame, spec: CubeSpec, ranges: list[tuple[int, int]], m: int) -> DataFrame:
    """Full reconstruction, then a filter."""
    return _within(select.inverse(coefs, spec, m), ranges)


def select_pointwise(coefs: DataFrame, spec: CubeSpec, ranges: list[tuple[int, int]]) -> DataFrame:
    """One point query for each cell of the region."""
    df = coefs.sparkSession.range(1).select(F.lit(0).alias("q"))
    for i, (a, b) in enumerate(ranges):
        df = df.withColumn(f"x{i}", F.explode(F.sequence(F.lit(a).cast("bigint"), F.lit(b - 1).cast("bigint"))))
    number = F.lit(0).cast("bigint")
    for i, n in enumerate(spec.bits):
        number = number * (1 << n) + F.col(f"x{i}")
    points = df.withColumn("q", number)
    out = query.point(coefs, spec, points).join(points, "q")
    return out.select(*[f"x{i}" for i in range(spec.d)], F.col("value").cast("bigint").alias("v")).where("v <> 0")


def select_contribution(coefs: DataFrame, spec: CubeSpec, ranges: list[tuple[int, int]]) -> DataFrame:
    """Cubic form: coefficients that overlap the range, each spread over the cells it gives something to."""
    d, n = spec.d, spec.bits[0]
    rows = coefs
    for i, (a, b) in enumerate(ranges):
        low, high = shl(F.col(f"pos{i}"), F.abs("lev")), shl(F.col(f"pos{i}") + 1, F.abs("lev"))
        first, last = F.greatest(low, F.lit(a).cast("bigint")), F.least(high, F.lit(b).cast("bigint")) - 1
        rows = rows.withColumn(f"x{i}", F.explode(F.when(first <= last, F.sequence(first, last))))
    signs = [sign(F.col(f"x{i}"), F.abs("lev")) for i in range(d)]
    w = F.when(F.col("orient") == 0, F.lit(1).cast("bigint")).otherwise(forms.masked(d, signs) * shl(1, d * (F.lit(n) - F.abs("lev"))))
    sums = rows.select(*[f"x{i}" for i in range(d)], (F.col("val") * w).alias("s")).groupBy(*[f"x{i}" for i in range(d)]).agg(F.sum("s").alias("s"))
    return sums.select(*[f"x{i}" for i in range(d)], F.expr(f"s div {1 << d * n}").alias("v")).where("v <> 0")


def scan_range_sum(cells: DataFrame, d: int, ranges: DataFrame) -> DataFrame:
    """(q, value) straight from the cells."""
    on = F.lit(True)
    for i in range(d):
        on = on & (F.col(f"x{i}") >= F.col(f"l{i}")) & (F.col(f"x{i}") < F.col(f"r{i}"))
    if ranges.limit(RANGES + 1).count() > RANGES:
        raise ValueError(f"a scan answers at most {RANGES} ranges; more are for the transform")
    sums = cells.join(F.broadcast(ranges), on).groupBy("q").agg(F.sum("v").alias("s"))
    return ranges.select("q").join(sums, "q", "left").select("q", F.coalesce("s", F.lit(0).cast("bigint")).cast("double").alias("value"))


def sample_range_sum(cells: DataFrame, d: int, ranges: DataFrame, share: float) -> DataFrame:
    """Estimates from a uniform sample of cells, chosen by a hash of their address: the same cells at every run."""
    mark = F.substring(F.md5(F.concat_ws(",", *[F.col(f"x{i}").cast("string") for i in range(d)]).cast("binary")), 1, 4)
    return scan_range_sum(cells.where(mark < f"{round(share * 65536):04x}"), d, ranges).withColumn("value", F.col("value") / share)


def histogram_range_sum(cells: DataFrame, n: int, buckets: int, ranges: DataFrame) -> DataFrame:
    """1-d estimates from an equi-width histogram, uniform inside buckets."""
    if buckets > RANGES:
        raise ValueError(f"at most {RANGES} buckets")
    width = (1 << n) // buckets
    bars = cells.groupBy(F.floor(F.col("x0") / width).alias("h")).agg(F.sum("v").alias("s"))
    joined = ranges.join(F.broadcast(bars), (F.col("h") * width < F.col("r0")) & ((F.col("h") + 1) * width > F.col("l0")))
    part = (F.least("r0", (F.col("h") + 1) * width) - F.greatest("l0", F.col("h") * width)) / width
    sums = joined.groupBy("q").agg(F.sum(F.col("s") * part).alias("value"))
    return ranges.select("q").join(sums, "q", "left").select("q", F.coalesce("value", F.lit(0.0)).alias("value"))
