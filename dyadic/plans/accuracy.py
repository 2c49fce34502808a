"""Best K terms of a transform, and what they leave out."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadic.operators.forms import energy
from dyadic.plans.spec import CubeSpec


def topk(coefs: DataFrame, spec: CubeSpec, k: int) -> DataFrame:
    """The K coefficients of greatest orthonormal size; ties by address."""
    return coefs.withColumn("_e", energy(spec)).orderBy(F.desc("_e"), *spec.coefficient_key()).limit(k).drop("_e")


def energy_retained(coefs: DataFrame, synopsis: DataFrame, spec: CubeSpec) -> DataFrame:
    """(kept, total, share): squared orthonormal sizes."""
    kept = synopsis.agg(F.sum(energy(spec)).alias("kept"))
    total = coefs.agg(F.sum(energy(spec)).alias("total"))
    return kept.crossJoin(total).select("kept", "total", (F.col("kept") / F.col("total")).alias("share"))


def sse(coefs: DataFrame, synopsis: DataFrame, spec: CubeSpec) -> DataFrame:
    """Squared error of the synopsis over all cells: by Parseval the energy of what it dropped."""
    dropped = coefs.join(synopsis.select(*spec.coefficient_key()), spec.coefficient_key(), "left_anti")
    return dropped.agg(F.coalesce(F.sum(energy(spec)), F.lit(0.0)).alias("sse"))


def max_abs_diff(a: DataFrame, b: DataFrame, key: list[str], value: str = "val") -> DataFrame:
    """Greatest difference of two results; absent rows are 0."""
    zero = F.lit(0).cast("double")
    both = a.select(*key, F.col(value).cast("double").alias("p")).join(b.select(*key, F.col(value).cast("double").alias("q")), key, "full_outer")
    return both.agg(F.coalesce(F.max(F.abs(F.coalesce("p", zero) - F.coalesce("q", zero))), zero).alias("diff"))
