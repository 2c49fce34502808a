"""Address algebra, kernels, errata guards, invariants and counters."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from dyadic.functions import address
from dyadic.operators import bulk, cells, forms, kernels, select, shiftsplit, update
from dyadic.plans import accuracy, cost
from dyadic.plans.spec import CubeSpec
from dyadic.streaming.synopsis import Synopsis


def vector(spark, values):
    return spark.createDataFrame([(i, int(v)) for i, v in enumerate(values) if v], "x0 bigint, v bigint")


def coefs(df):
    return {(r["lev0"], r["pos0"]): r["val"] for r in df.collect()}


def test_worked_example():
    a = kernels.forward(np.array([3, 5, 7, 5]))
    assert a.tolist() == [20, -4, -2, 2]
    lev, _ = kernels.linear_address(np.arange(4), 2)
    assert (a / 2.0 ** np.abs(lev)).tolist() == [5, -1, -1, 1]
    assert kernels.inverse(a).tolist() == [3, 5, 7, 5]


@pytest.mark.parametrize("shape", [(8,), (4, 8), (4, 4, 4)])
def test_kernels_invert(shape):
    a = np.random.default_rng(1).integers(-50, 50, shape)
    assert (kernels.inverse(kernels.forward(a)) == a).all()
    if len(set(shape)) == 1:
        m = shape[0].bit_length() - 1
        parts = {(lev, mask): x for lev, mask, x in kernels.cubic_levels(a)}
        assert (kernels.cubic_inverse(parts, len(shape), m) == a).all()


@pytest.mark.parametrize("m", [0, 1, 3, 5])
def test_shift_and_split_of_all_chunks_is_the_transform(spark, m):
    values = np.random.default_rng(m).integers(-9, 9, 32)
    spec = CubeSpec.of(5)
    whole = coefs(forms.standard(vector(spark, values), spec))
    for split in ("contributions", "cascade"):
        assert coefs(bulk.transform(vector(spark, values), spec, m, split)) == whole
    lev, pos = kernels.linear_address(np.arange(32), 5)
    dense = kernels.forward(values)
    assert whole == {(int(a), int(b)): int(v) for a, b, v in zip(lev, pos, dense, strict=True) if v}


def test_printed_sign_rule_would_fail():
    """The sign of a split depends on one bit of the chunk, not on the parity of its remainder."""
    n, m, wrong = 5, 2, 0
    for k in range(1 << (n - m)):
        for j in range(m + 1, n + 1):
            right = 1 - 2 * ((k >> (j - m - 1)) & 1)
            printed = 1 - 2 * ((k % (1 << (j - m))) & 1)
            wrong += right != printed
    assert wrong == 8


def test_edge_cases(spark):
    none = spark.createDataFrame([], "x0 bigint, v bigint")
    assert bulk.transform(none, CubeSpec.of(4), 2).count() == 0
    assert coefs(bulk.transform(vector(spark, [7]), CubeSpec.of(0), 0)) == {(0, 0): 7}
    built = cells.build(spark.createDataFrame([(1, 2), (1, -2), (2, None), (None, 5), (3, 4)], "a bigint, b bigint"), [F.col("a")], F.col("b"))
    assert built.collect() == [(3, 4)]
    back = select.inverse(bulk.transform(vector(spark, [0, -3, 0, 0, 5]), CubeSpec.of(3), 1), CubeSpec.of(3), 1)
    assert sorted(map(tuple, back.collect())) == [(1, -3), (4, 5)]


def test_linearity_and_growth(spark):
    a, b = np.random.default_rng(3).integers(0, 9, (2, 16))
    spec = CubeSpec.of(4)
    both = update.merge(forms.standard(vector(spark, a), spec), forms.standard(vector(spark, b), spec), spec)
    assert coefs(both) == coefs(forms.standard(vector(spark, a + b), spec))
    wide = np.concatenate([a, b])
    store, grown = update.append(forms.standard(vector(spark, a), spec), spec, vector(spark, [0] * 16 + b.tolist()), 2)
    assert grown.bits == [5] and coefs(store) == coefs(forms.standard(vector(spark, wide), grown))


def test_parseval_and_best_terms(spark):
    values = np.random.default_rng(5).integers(-20, 20, 32)
    spec = CubeSpec.of(5)
    store = forms.standard(vector(spark, values), spec)
    energy = store.agg(F.sum(forms.energy(spec))).first()[0]
    assert energy == pytest.approx(float((values**2).sum()))
    errors = [accuracy.sse(store, accuracy.topk(store, spec, k), spec).first()[0] for k in (0, 4, 16, 32)]
    assert errors == sorted(errors, reverse=True) and errors[-1] == 0


def test_covers():
    for low, high in [(0, 1), (3, 11), (0, 16), (5, 6), (1, 15)]:
        cells_ = [c for j, k in address.dyadic_cover(low, high) for c in range(k << j, (k + 1) << j)]
        assert cells_ == list(range(low, high))
    cubes = address.cubic_cover([(2, 7), (0, 3)])
    seen = [(x, y) for m, (a, b) in cubes for x in range(a << m, (a + 1) << m) for y in range(b << m, (b + 1) << m)]
    assert sorted(seen) == [(x, y) for x in range(2, 7) for y in range(3)]


def test_exact_counts():
    assert sum(cost.shift_split_counts("standard", 2, 4, 2)) == 36
    assert sum(cost.shift_split_counts("cubic", 2, 4, 2)) == 22
    assert cost.tiles_per_dim(10, 4, 3)[1] == 2 and sum(cost.tiles_per_dim(10, 4, 3)) == 2 + 1 + 2
    dense = {m: (1 << 4 * (4 - m)) * sum(cost.tile_counts("standard", 4, 4, m, 2)) for m in (1, 2, 3, 4)}
    assert dense == {1: 65536, 2: 4096, 3: 1296, 4: 625}
    assert cost.per_item_1d(16, 0) == 17 and round(cost.per_item_1d(16, 4), 3) == 1.75
    assert round(cost.per_item("hybrid", 3, 3, 12, 2), 2) == 1.25 and cost.per_item("standard", 3, 3, 12, 0) == 208


@pytest.mark.parametrize("b", [0, 1, 3, 5])
def test_synopsis_is_the_same_for_every_buffer(spark, b):
    r = random.Random(9)
    values = [r.randint(-50, 50) for _ in range(256)]
    one = Synopsis(12, 0)
    one.extend(values)
    many = Synopsis(12, b)
    many.extend(values)
    assert one.terms() == many.terms() and one.crest() == many.crest()
    every = Synopsis(1000, b)
    every.extend(values)
    spec = CubeSpec.of(8)
    assert {(lev, pos): v for lev, pos, v in [*every.terms(), *every.crest()] if v} == coefs(forms.standard(vector(spark, values), spec))


def test_plans(spark):
    df = bulk.transform(vector(spark, range(64)), CubeSpec.of(6), 3)
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") <= 3 and "Cartesian" not in plan
    assert shiftsplit.is_open(CubeSpec.of(3), [3]) is not None


def test_entry_without_training_data_operators():
    import __spark_entry__ as entry

    assert "dwt1d_events_hour" in entry.queries() and set(entry.oracle_sql()) <= set(entry.queries())
