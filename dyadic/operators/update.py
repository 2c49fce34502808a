"""Batched updates and appends with domain growth."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadic.operators import bulk
from dyadic.operators.forms import summed
from dyadic.plans.spec import CubeSpec
from dyadic.sources.shared import written


#: Delta rows up to which the store is not shuffled to add them.
DELTA_ROWS = 1_000_000


def merge(store: DataFrame, deltas: DataFrame, spec: CubeSpec) -> DataFrame:
    """Store and delta coefficients added; sums that are 0 leave.

    The deltas are written when the plan is made and counted. Few of them (as an update's or an append's,
    next to the store) meet the store where it lies: it is read, not shuffled. Many are summed with it.
    """
    key = spec.coefficient_key()
    deltas = written(summed(deltas, key, F.col("val")), "deltas")
    if deltas.count() > DELTA_ROWS:
        return summed(store.unionByName(deltas), key, F.col("val"))
    delta = F.broadcast(deltas.withColumnRenamed("val", "delta"))
    near = store.join(delta, key, "left")
    changed = near.select(*key, F.when(F.col("delta").isNull(), F.col("val")).otherwise(F.col("val") + F.col("delta")).alias("val")).where("val <> 0")
    there = store.select(*key).join(F.broadcast(deltas.select(*key)), key, "left_semi")  # no more rows than deltas
    return changed.unionByName(deltas.join(F.broadcast(there), key, "left_anti").select(*key, "val"))


def merge_outer(store: DataFrame, deltas: DataFrame, spec: CubeSpec) -> DataFrame:
    """The same by a full outer join: rows that no delta touches keep their partitioning."""
    key = spec.coefficient_key()
    both = store.join(deltas.withColumnRenamed("val", "delta"), key, "full_outer")
    return both.select(*key, (F.coalesce("val", F.lit(0).cast("bigint")) + F.coalesce("delta", F.lit(0).cast("bigint"))).alias("val")).where("val <> 0")


def batch(store: DataFrame, deltas: DataFrame, spec: CubeSpec, m: int) -> DataFrame:
    """Store after cell deltas: one transform per touched chunk instead of a root path per cell."""
    return merge(store, bulk.transform(deltas, spec, m), spec)


def expand(store: DataFrame, spec: CubeSpec, i: int) -> tuple[DataFrame, CubeSpec]:
    """Domain of dimension i doubled: its old root total becomes the new top gap and the new root total; nothing else moves."""
    n = spec.bits[i]
    root = F.col(f"lev{i}") == -n
    old = store.where(root)
    gap = old.withColumn(f"lev{i}", F.lit(n + 1))
    total = old.withColumn(f"lev{i}", F.lit(-(n + 1)))
    return store.where(~root).unionByName(gap).unionByName(total), spec.grown(i, n + 1)


def expand_cubic(store: DataFrame, spec: CubeSpec) -> tuple[DataFrame, CubeSpec]:
    """All sides of a cubic transform doubled: the old total is the new top node's value in every orientation."""
    d, n = spec.d, spec.bits[0]
    root = F.col("orient") == 0
    gaps = store.where(root).drop("lev", "orient").withColumn("lev", F.lit(n + 1)).withColumn("orient", F.explode(F.sequence(F.lit(1), F.lit((1 << d) - 1)))).select(*store.columns)
    total = store.where(root).withColumn("lev", F.lit(-(n + 1)))
    for k in range(d):
        spec = spec.grown(k, n + 1)
    return store.where(~root).unionByName(gaps).unionByName(total), spec


def expand_hybrid(store: DataFrame, spec: CubeSpec) -> tuple[DataFrame, CubeSpec]:
    """Time of a hybrid transform doubled: only the tree over the cubes grows."""
    n, t = spec.bits[0], spec.bits[-1]
    root = (F.col("tree") == "time") & (F.col("lev") == -(t - n))
    old = store.where(root)
    grown = old.withColumn("lev", F.lit(t - n + 1)).unionByName(old.withColumn("lev", F.lit(-(t - n + 1))))
    return store.where(~root).unionByName(grown), spec.grown(spec.d - 1, t + 1)


def append(store: DataFrame, spec: CubeSpec, cells: DataFrame, m: int) -> tuple[DataFrame, CubeSpec]:
    """Store with new cells: each dimension doubles until they fit (their extent is found when the plan is made), then one batched update."""
    highs = cells.agg(*[F.max(f"x{i}").alias(f"h{i}") for i in range(spec.d)]).first()
    for i in range(spec.d):
        while highs[f"h{i}"] is not None and highs[f"h{i}"] >= 1 << spec.bits[i]:
            if spec.form == "standard":
                store, spec = expand(store, spec, i)
            elif spec.form == "cubic":
                store, spec = expand_cubic(store, spec)
            elif i == spec.d - 1:
                store, spec = expand_hybrid(store, spec)
            else:
                raise ValueError("only the last dimension of the hybrid form grows")
    return batch(store, cells, spec, m), spec
