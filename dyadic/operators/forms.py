"""Transforms of whole cubes by definition, their normalised views, and marginals.

Every cell is exploded to the nodes it adds to and the signed values are summed:
the sums are partial before the shuffle, nothing is dense, so this is also the
kernel for sparse cubes. Zero coefficients are dropped everywhere.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dyadic.functions.address import leaf_path, level, shr, sign
from dyadic.plans.spec import CubeSpec


def product(columns: list[Column]) -> Column:
    return reduce(lambda a, b: a * b, columns)


def summed(df: DataFrame, key: list[str], value: Column) -> DataFrame:
    return df.groupBy(*key).agg(F.sum(value).alias("val")).where("val <> 0")


def step(totals: DataFrame) -> DataFrame:
    """One pairwise step: totals (lev, pos, v) of level j to totals and gaps of j + 1."""
    lev, pos = level(F.col("lev")) + 1, shr(F.col("pos"), 1)
    signed = F.col("v") * (1 - 2 * F.pmod("pos", F.lit(2)))
    both = totals.groupBy(lev.alias("up"), pos.alias("pos")).agg(F.sum("v").alias("s"), F.sum(signed).alias("g"))
    rows = F.array(F.struct((-F.col("up")).alias("lev"), F.col("pos"), F.col("s").alias("val")), F.struct(F.col("up").alias("lev"), F.col("pos"), F.col("g").alias("val")))
    return both.select(F.inline(rows)).where("val <> 0")


def levelwise(cells: DataFrame, n: int) -> DataFrame:
    """1-d transform level by level: each level halves the rows that go on."""
    totals = cells.select(F.lit(0).alias("lev"), F.col("x0").alias("pos"), "v")
    out = None
    for _ in range(n):
        both = step(totals)
        gaps = both.where("lev > 0")
        out = gaps if out is None else out.union(gaps)
        totals = both.where("lev < 0").withColumnRenamed("val", "v")
    root = totals.select("lev", "pos", F.col("v").alias("val"))
    return (root if out is None else out.union(root)).select(F.col("lev").alias("lev0"), F.col("pos").alias("pos0"), "val")


def standard(cells: DataFrame, spec: CubeSpec, totals: list[list[int]] | None = None) -> DataFrame:
    """(lev0, pos0, ..., val): every dimension decomposed on its own; ``totals`` adds totals of further levels by dimension."""
    df = cells
    for i, n in enumerate(spec.bits):
        df = df.withColumn(f"e{i}", F.explode(leaf_path(F.col(f"x{i}"), n, totals[i] if totals else None)))
    columns = [c for i in range(spec.d) for c in (F.col(f"e{i}.lev").alias(f"lev{i}"), F.col(f"e{i}.pos").alias(f"pos{i}"))]
    signed = df.select(*columns, (F.col("v") * product([F.col(f"e{i}.sg") for i in range(spec.d)])).alias("v"))
    return summed(signed, [c for i in range(spec.d) for c in (f"lev{i}", f"pos{i}")], F.col("v"))


def masked(d: int, signs: list[Column]) -> Column:
    """Product of the signs of the dimensions in the mask ``orient``."""
    return product([F.when(shr(F.col("orient"), i).bitwiseAND(F.lit(1).cast("bigint")) == 1, s).otherwise(F.lit(1).cast("bigint")) for i, s in enumerate(signs)])


def cubic(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """(lev, pos0, ..., orient, val): all dimensions halved together; orient 1 to 2^d - 1, and the root total with 0."""
    d, n = spec.d, spec.bits[0]
    key = ["lev", *(f"pos{i}" for i in range(d)), "orient"]
    root = cells.groupBy().agg(F.sum("v").alias("val")).where("val <> 0").select(F.lit(-n).alias("lev"), *[F.lit(0).cast("bigint").alias(f"pos{i}") for i in range(d)], F.lit(0).alias("orient"), "val")
    if n == 0:
        return root
    df = cells.withColumn("lev", F.explode(F.sequence(F.lit(1), F.lit(n)))).withColumn("orient", F.explode(F.sequence(F.lit(1), F.lit((1 << d) - 1))))
    signed = df.select("lev", *[shr(F.col(f"x{i}"), F.col("lev")).alias(f"pos{i}") for i in range(d)], "orient", (F.col("v") * masked(d, [sign(F.col(f"x{i}"), F.col("lev")) for i in range(d)])).alias("v"))
    return summed(signed, key, F.col("v")).unionByName(root)


def hybrid(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Cubic trees of side 2^n along the last dimension, and a 1-d tree over the cubes' totals.

    (tree, cube, lev, pos0, ..., orient, val); tree 'cube' has the cube's number,
    tree 'time' cube -1, its position in pos0 and orient 0.
    """
    d, n, t = spec.d, spec.bits[0], spec.bits[-1]
    last = f"x{d - 1}"
    inner = cells.withColumn("cube", shr(F.col(last), n)).withColumn(last, F.pmod(last, F.lit(1 << n)))
    positions = [f"pos{i}" for i in range(d)]
    df = inner.withColumn("lev", F.explode(F.sequence(F.lit(1), F.lit(n)))).withColumn("orient", F.explode(F.sequence(F.lit(1), F.lit((1 << d) - 1))))
    signed = df.select("cube", "lev", *[shr(F.col(f"x{i}"), F.col("lev")).alias(f"pos{i}") for i in range(d)], "orient", (F.col("v") * masked(d, [sign(F.col(f"x{i}"), F.col("lev")) for i in range(d)])).alias("v"))
    trees = summed(signed, ["cube", "lev", *positions, "orient"], F.col("v"))
    time = standard(inner.groupBy(F.col("cube").alias("x0")).agg(F.sum("v").alias("v")), CubeSpec.of(t - n))
    zero = F.lit(0).cast("bigint")
    rows = time.select(F.lit("time").alias("tree"), F.lit(-1).cast("bigint").alias("cube"), F.col("lev0").alias("lev"), F.col("pos0"), *[zero.alias(p) for p in positions[1:]], F.lit(0).alias("orient"), "val")
    return trees.select(F.lit("cube").alias("tree"), "cube", "lev", *positions, "orient", "val").unionByName(rows)


def transform(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    return {"standard": standard, "cubic": cubic, "hybrid": hybrid}[spec.form](cells, spec)


def weight_bits(spec: CubeSpec) -> Column:
    """Sum of the levels of a coefficient's dimensions: its cells are 2^this."""
    if spec.form == "standard":
        return reduce(lambda a, b: a + b, [level(F.col(f"lev{i}")) for i in range(spec.d)])
    if spec.form == "cubic":
        return spec.d * level(F.col("lev"))
    return F.when(F.col("tree") == "cube", spec.d * level(F.col("lev"))).otherwise(spec.d * spec.bits[0] + level(F.col("lev")))


def normalise(coefs: DataFrame, spec: CubeSpec, kind: str) -> DataFrame:
    """'average': plain averages and half differences; 'orthonormal': unit vectors."""
    j = weight_bits(spec).cast("double")
    scale = F.pow(F.lit(2.0), j)
    return coefs.withColumn("val", F.col("val") / (scale if kind == "average" else F.sqrt(scale)))


def energy(spec: CubeSpec) -> Column:
    """Square of the orthonormal value."""
    return F.col("val").cast("double") * F.col("val") / F.pow(F.lit(2.0), weight_bits(spec).cast("double"))


def marginal(coefs: DataFrame, spec: CubeSpec, drop: list[int]) -> DataFrame:
    """Standard transform of the cube summed over some dimensions: a filter on their root totals."""
    for i in drop:
        coefs = coefs.where(F.col(f"lev{i}") == -spec.bits[i])
    keep = [i for i in range(spec.d) if i not in drop]
    return coefs.select(*[F.col(f"{c}{i}").alias(f"{c}{k}") for k, i in enumerate(keep) for c in ("lev", "pos")], "val")


def haar_array(values: Column, n: int) -> Column:
    """Exact transform of an array of 2^n doubles in linear layout, by array functions: a fold over the levels."""
    def halves(x: Column, sg: int) -> Column:
        return F.zip_with(F.filter(x, lambda _, i: i % 2 == 0), F.filter(x, lambda _, i: i % 2 == 1), lambda a, b: a + sg * b)

    if n == 0:
        return values
    begin = F.struct(values.alias("now"), F.array().cast("array<double>").alias("out"))
    step = lambda a, _: F.struct(halves(a["now"], 1).alias("now"), F.concat(halves(a["now"], -1), a["out"]).alias("out"))
    return F.aggregate(F.sequence(F.lit(1), F.lit(n)), begin, step, lambda a: F.concat(a["now"], a["out"]))
