"""The two operations on transformed chunks, and their inverses.

A chunk of level m and position k per dimension is transformed on its own. Its
gaps keep their values and get new addresses (shift: a projection); its totals are
spread with a sign over the nodes above and the root (split: an explode, then a
sum). Chunk coefficients are rows (k0.., lev0, pos0.., val) with local addresses,
a local total being level -m.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dyadic.functions.address import shl, shr, sign, split_path
from dyadic.operators.forms import masked, product, summed
from dyadic.plans.spec import CubeSpec


def shift(lev: Column, pos: Column, k: Column, m: int) -> Column:
    """Position of a chunk's gap in the big transform."""
    return pos + shl(k, F.lit(m) - lev)


def unshift(lev: Column, pos: Column, k: Column, m: int) -> Column:
    """Position of a big transform's gap inside chunk k."""
    return pos - shl(k, F.lit(m) - lev)


def placed(chunks: DataFrame, spec: CubeSpec, ms: list[int]) -> DataFrame:
    """Standard form: gaps shifted, local totals addressed as totals of level m at the chunk's position."""
    columns = []
    for i, m in enumerate(ms):
        lev, pos, k = F.col(f"lev{i}"), F.col(f"pos{i}"), F.col(f"k{i}")
        columns += [lev.cast("int").alias(f"lev{i}"), F.when(lev > 0, shift(lev, pos, k, m)).otherwise(k).alias(f"pos{i}")]
    return chunks.select(*columns, "val")


def is_open(spec: CubeSpec, ms: list[int]) -> Column:
    """Whether a placed coefficient has an index that is a local total: it is not final yet."""
    out = F.lit(False)
    for i, (m, n) in enumerate(zip(ms, spec.bits, strict=True)):
        if m < n:
            out = out | (F.col(f"lev{i}") == -m)
    return out


def _one(i: int) -> Column:
    return F.array(F.struct(F.col(f"lev{i}").alias("lev"), F.col(f"pos{i}").alias("pos"), F.lit(1).cast("bigint").alias("sg")))


def spread(open_rows: DataFrame, spec: CubeSpec, ms: list[int], dims: list[int] | None = None) -> DataFrame:
    """Contributions of open coefficients: each local total of the given dimensions goes to its split path."""
    df = open_rows
    chosen = range(spec.d) if dims is None else dims
    for i in chosen:
        m, n = ms[i], spec.bits[i]
        path = F.when(F.col(f"lev{i}") == -m, split_path(F.col(f"pos{i}"), m, n)).otherwise(_one(i)) if m < n else _one(i)
        df = df.withColumn(f"e{i}", F.explode(path))
    columns = []
    for i in range(spec.d):
        side = f"e{i}." if i in chosen else ""
        columns += [F.col(f"{side}lev" if side else f"lev{i}").alias(f"lev{i}"), F.col(f"{side}pos" if side else f"pos{i}").alias(f"pos{i}")]
    return df.select(*columns, (F.col("val") * product([F.col(f"e{i}.sg") for i in chosen])).alias("val"))


def apply_standard(rows: DataFrame, spec: CubeSpec, ms: list[int], cascade: bool = False) -> DataFrame:
    """Big transform out of placed rows with a column ``open``; only open rows are shuffled.

    ``cascade`` sums after each dimension, one shuffle each, so the rows never multiply
    by more than one dimension's path at a time.
    """
    key = spec.coefficient_key()
    final, rest = rows.where("NOT open AND val <> 0").drop("open"), rows.where("open").drop("open")
    steps = [[i] for i in range(spec.d) if ms[i] < spec.bits[i]] if cascade else [None]
    for dims in steps:
        rest = summed(spread(rest, spec, ms, dims), key, F.col("val"))
    return final.unionByName(rest)


def cubic_shifted(chunks: DataFrame, d: int, m: int, all_rows: bool = False) -> DataFrame:
    """Cubic form: gaps of chunks (k0.., lev, pos0.., orient, val) at their big addresses; all rows of a chunk that is the whole cube."""
    gaps = chunks if all_rows else chunks.where("orient > 0")
    return gaps.select(F.col("lev").cast("int").alias("lev"), *[F.when(F.col("orient") > 0, shift(F.col("lev"), F.col(f"pos{i}"), F.col(f"k{i}"), m)).otherwise(0).cast("bigint").alias(f"pos{i}") for i in range(d)], F.col("orient").cast("int").alias("orient"), "val")


def cubic_split(totals: DataFrame, d: int, m: int, n: int) -> DataFrame:
    """Contributions of chunk totals (k0.., val): every level above in every orientation, and the root."""
    root = totals.select(F.lit(-n).alias("lev"), *[F.lit(0).cast("bigint").alias(f"pos{i}") for i in range(d)], F.lit(0).alias("orient"), "val")
    if m == n:
        return root
    df = totals.withColumn("lev", F.explode(F.sequence(F.lit(m + 1), F.lit(n)))).withColumn("orient", F.explode(F.sequence(F.lit(1), F.lit((1 << d) - 1))))
    up = F.col("lev") - m
    signed = F.col("val") * masked(d, [sign(F.col(f"k{i}"), up) for i in range(d)])
    return df.select("lev", *[shr(F.col(f"k{i}"), up).alias(f"pos{i}") for i in range(d)], "orient", signed.alias("val")).unionByName(root)


def apply_cubic(chunks: DataFrame, spec: CubeSpec, m: int) -> DataFrame:
    """Big cubic transform out of chunk coefficients with a column ``top`` for totals: gaps are final, totals are split and summed."""
    d, n = spec.d, spec.bits[0]
    totals = chunks.where("top").select(*[f"k{i}" for i in range(d)], "val")
    return cubic_shifted(chunks.where("NOT top"), d, m).unionByName(summed(cubic_split(totals, d, m, n), spec.coefficient_key(), F.col("val")))


def apply_hybrid(chunks: DataFrame, spec: CubeSpec, m: int) -> DataFrame:
    """Hybrid transform out of cubic chunks: split inside the cube, then over the cubes' 1-d tree."""
    d, n, t = spec.d, spec.bits[0], spec.bits[-1]
    last = f"k{d - 1}"
    inside = chunks.withColumn("cube", shr(F.col(last), n - m)).withColumn(last, F.pmod(last, F.lit(1 << (n - m))))
    positions = [f"pos{i}" for i in range(d)]
    gaps = inside.where("NOT top").select(F.lit("cube").alias("tree"), "cube", F.col("lev").cast("int").alias("lev"), *[shift(F.col("lev"), F.col(p), F.col(f"k{i}"), m).alias(p) for i, p in enumerate(positions)], F.col("orient").cast("int").alias("orient"), "val")
    totals = inside.where("top")
    key = spec.coefficient_key()
    parts = []
    if m < n:
        df = totals.withColumn("lev", F.explode(F.sequence(F.lit(m + 1), F.lit(n)))).withColumn("orient", F.explode(F.sequence(F.lit(1), F.lit((1 << d) - 1))))
        up = F.col("lev") - m
        signed = F.col("val") * masked(d, [sign(F.col(f"k{i}"), up) for i in range(d)])
        parts.append(df.select(F.lit("cube").alias("tree"), "cube", "lev", *[shr(F.col(f"k{i}"), up).alias(p) for i, p in enumerate(positions)], "orient", signed.alias("val")))
    e = totals.withColumn("e", F.explode(split_path(F.col("cube"), 0, t - n)))
    zero = F.lit(0).cast("bigint")
    parts.append(e.select(F.lit("time").alias("tree"), F.lit(-1).cast("bigint").alias("cube"), F.col("e.lev").alias("lev"), F.col("e.pos").alias("pos0"), *[zero.alias(p) for p in positions[1:]], F.lit(0).alias("orient"), (F.col("val") * F.col("e.sg")).alias("val")))
    rest = parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])
    return gaps.unionByName(summed(rest, key, F.col("val")))


def unsplit(coefs: DataFrame, m: int, n: int, k: int) -> DataFrame:
    """(lev, pos, val): the total of 1-d chunk (m, k) from its root path; exact, a multiple of 2^(n-m) is divided."""
    from dyadic.functions.address import path

    nodes = coefs.sparkSession.range(1).select(F.inline(path(F.lit(k).cast("bigint"), n, m)))
    hit = coefs.join(F.broadcast(nodes), (F.col("lev0") == F.col("lev")) & (F.col("pos0") == F.col("pos")))
    return hit.agg(F.coalesce(F.sum(F.col("val") * F.col("w")), F.lit(0).cast("bigint")).alias("s")).select(F.lit(-m).alias("lev"), F.lit(k).cast("bigint").alias("pos"), F.expr(f"s div {1 << (n - m)}").alias("val"))
