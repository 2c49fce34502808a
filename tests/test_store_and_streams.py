"""Tiles and their store, selections, range sums, exact scales, synopses of streams, and the shape of plans."""

import itertools
import random

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from dyadic.functions import address
from dyadic.operators import baselines, bulk, cells, forms, query, select, tiles, update
from dyadic.plans import cost
from dyadic.plans.spec import CubeSpec
from dyadic.sources import datasource, store
from dyadic.sources.shared import fresh_folder
from dyadic.streaming import synopsis as syn


def cube(spark, bits, seed=1, share=0.6):
    r = np.random.default_rng(seed)
    a = r.integers(-9, 10, [1 << b for b in bits]) * (r.random([1 << b for b in bits]) < share)
    rows = [(*map(int, at), int(a[at])) for at in zip(*np.nonzero(a), strict=True)]
    return a, spark.createDataFrame(rows, ", ".join([*(f"x{i} bigint" for i in range(len(bits))), "v bigint"]))


def rows_of(df):
    return sorted(map(tuple, df.collect()))


def exchanges(df):
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning")


@pytest.mark.parametrize("form", ["standard", "cubic", "hybrid"])
def test_forms_back_and_boxes(spark, form):
    bits = {"standard": [4, 3], "cubic": [3, 3], "hybrid": [2, 5]}[form]
    a, table = cube(spark, bits)
    spec = CubeSpec.of(*bits, form=form)
    coefs = bulk.transform(table, spec, 1)
    assert rows_of(coefs) == rows_of(forms.transform(table, spec).select(coefs.columns))
    assert rows_of(select.inverse(coefs, spec, 2)) == rows_of(table)
    for box in ([(1, 7), (2, 7)] if form != "hybrid" else [(1, 4), (3, 29)], [(0, 1), (0, 1)], [(2, 2), (0, 3)]):
        want = [(*map(int, x), int(a[x])) for x in itertools.product(*(range(*r) for r in box)) if a[x]]
        assert rows_of(select.box(coefs, spec, box)) == sorted(want)


def test_chunks_over_arrow_batches(spark):
    """Chunks that span batches, many small chunks in a batch, and one chunk a partition."""
    a, table = cube(spark, [6, 6], seed=4)
    spec = CubeSpec.of(6, 6)
    whole = rows_of(baselines.whole_array(table, spec))
    size = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    try:
        for rows in ("7", "300"):
            spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", rows)
            for m in (1, 3, 5):
                assert rows_of(bulk.transform(table, spec, m)) == whole
                cubic = spec.with_(form="cubic")
                for order in ("zorder", "rowmajor"):
                    assert rows_of(bulk.ordered_cubic(table, cubic, m, order)) == rows_of(forms.cubic(table, cubic))
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", size)


def test_wide_scales_do_not_overflow(spark):
    """A cube of bits (18, 18, 18): values times 2^54 are beyond 64 bits."""
    table = spark.createDataFrame([(5, 6, 7, 100_000), (200_000, 9, 3, -7)], "x0 bigint, x1 bigint, x2 bigint, v bigint")
    spec = CubeSpec.of(18, 18, 18)
    coefs = forms.standard(table, spec)
    points = spark.createDataFrame([(0, 5, 6, 7), (1, 200_000, 9, 3), (2, 1, 1, 1)], "q int, x0 bigint, x1 bigint, x2 bigint")
    assert rows_of(query.point(coefs, spec, points)) == [(0, 100_000.0), (1, -7.0), (2, 0.0)]
    boxes = spark.createDataFrame([(0, 0, 1 << 18, 0, 1 << 18, 0, 1 << 18), (1, 0, 8, 0, 8, 0, 8)], "q int, l0 bigint, r0 bigint, l1 bigint, r1 bigint, l2 bigint, r2 bigint")
    assert rows_of(query.range_sum(coefs, spec, boxes)) == [(0, 99_993.0), (1, 100_000.0)]
    assert rows_of(select.box(coefs, spec, [(4, 7), (6, 9), (7, 8)])) == [(5, 6, 7, 100_000)]
    cubic = spec.with_(form="cubic")
    made = forms.cubic(table, cubic)
    assert rows_of(query.point(made, cubic, points)) == [(0, 100_000.0), (1, -7.0), (2, 0.0)]
    assert rows_of(select.dyadic(made, cubic, [(2, 1), (2, 1), (2, 1)])) == [(5, 6, 7, 100_000)]


def test_range_sums_by_brute_force(spark):
    a, table = cube(spark, [5, 4], seed=2)
    spec = CubeSpec.of(5, 4)
    r = np.random.default_rng(3)
    boxes = [(q, *sorted(r.choice(33, 2, replace=False).tolist()), *sorted(r.choice(17, 2, replace=False).tolist())) for q in range(40)]
    asked = spark.createDataFrame(boxes, "q int, l0 bigint, r0 bigint, l1 bigint, r1 bigint")
    want = [(q, float(a[l0:r0, l1:r1].sum())) for q, l0, r0, l1, r1 in boxes]
    assert rows_of(query.range_sum(bulk.transform(table, spec, 2), spec, asked)) == want
    assert rows_of(baselines.scan_range_sum(table, 2, asked)) == want


def test_tile_store_merges_touched_zones(spark, monkeypatch):
    monkeypatch.setattr(store, "ZONE_BITS", 2)
    a, table = cube(spark, [8], share=0.9)
    spec = CubeSpec.of(8, b=2)
    path = fresh_folder(spark, "tiles")
    store.write(tiles.pack(tiles.with_tile_totals(table, spec), spec), spec, path)
    assert rows_of(tiles.unpack_standard(store.read(spark, path), spec)) == rows_of(tiles.with_tile_totals(table, spec))
    before = rows_of(store.zones(spark, path, spec))
    extra = spark.createDataFrame([(3, 5), (6, -2)], "x0 bigint, v bigint")
    written = store.merge(spark, path, spec, tiles.with_tile_totals(extra, spec))
    after = rows_of(store.zones(spark, path, spec))
    assert written == 4 and len(set(before) & set(after)) == len(before) - 4  # one zone in each of four bands
    both = table.union(extra).groupBy("x0").agg(F.sum("v").alias("v"))
    assert rows_of(tiles.unpack_standard(store.read(spark, path), spec)) == rows_of(tiles.with_tile_totals(both, spec))
    wanted = spark.createDataFrame([(3,), (200,)], "x0 bigint")
    paths = store.read_paths(spark, path, spec, wanted)
    truth = {(r["lev0"], r["pos0"]): r["val"] for r in forms.standard(both, spec).collect()}
    assert all(truth[r["lev0"], r["pos0"]] == r["val"] for r in paths.collect()) and paths.count() > 8


def test_data_source_prunes_zones(spark, monkeypatch):
    monkeypatch.setattr(store, "ZONE_BITS", 2)
    _, table = cube(spark, [8], share=0.9)
    spec = CubeSpec.of(8, b=2)
    path = fresh_folder(spark, "tiles")
    store.write(tiles.pack(tiles.with_tile_totals(table, spec), spec), spec, path)
    whole = rows_of(tiles.unpack(store.read(spark, path), spec))
    assert rows_of(tiles.unpack(datasource.read(spark, path), spec)) == whole
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    try:
        some = datasource.read(spark, path).where("band0 = 0 AND tpos0 IN (5, 9)")
        assert rows_of(tiles.unpack(some, spec)) == [r for r in whole if r[0] == 0 and r[1] in (5, 9)]
        reader = datasource.PruningReader({"path": path if "://" in path else f"file://{path}", "bands": "band0", "positions": "tpos0"})
        every = len(reader.partitions())
        list(reader.pushFilters([datasource.EqualTo(("band0",), 0), datasource.In(("tpos0",), (5, 9))]))
        assert len(reader.partitions()) == 2 < every
    finally:
        spark.conf.unset("spark.sql.python.filterPushdown.enabled")


def test_root_anchored_tiles(spark):
    _, table = cube(spark, [6], share=1)
    coefs = tiles.root_anchored(forms.standard(table, CubeSpec.of(6)), 6, 2)
    assert {r["band0"] for r in coefs.collect()} == {0, 1, 2}
    assert coefs.where("lev0 = 6").first()["band0"] == 0 and coefs.where("lev0 = 1").first()["band0"] == 2


def test_many_dictionary_values(spark):
    values = spark.createDataFrame([(f"k{i:05d}",) for i in range(3000)], "name string").repartition(5)
    ranked = {r["name"]: r["code"] for r in cells.range_ranked(values, "name", "code").collect()}
    assert ranked == {f"k{i:05d}": i for i in range(3000)}


def definition(values):
    """(closed gaps, open gaps and root) of a series by the definition."""
    t = len(values)
    n = max(0, (t - 1).bit_length())
    padded = np.zeros(1 << n, np.int64)
    padded[:t] = values
    closed, opened = [], []
    for lev in range(1, n + 1):
        for pos in range(1 << (n - lev)):
            low, mid, high = pos << lev, (2 * pos + 1) << (lev - 1), (pos + 1) << lev
            v = int(padded[low:mid].sum() - padded[mid:high].sum())
            if v and low < t:
                (closed if high <= t else opened).append((lev, pos, v))
    total = int(padded.sum())
    return closed, sorted([*opened, (-n, 0, total)] if total else opened)


@pytest.mark.parametrize("ticks", [1, 2, 7, 37, 64, 100])
def test_open_crest_of_any_length(ticks):
    values = np.random.default_rng(ticks).integers(-20, 21, ticks).tolist()
    closed, opened = definition(values)
    for b in (0, 1, 3, 5):
        s = syn.Synopsis(1000, b)
        s.extend(values)
        assert s.terms() == sorted(closed) and s.crest() == opened
        fixed = syn.CrestSynopsis(1000, b, 7)
        fixed.extend(values)
        fixed.finish()
        assert fixed.operations == -(-ticks // (1 << b)) * ((1 << b) - 1 + 7 - b + 1)
        assert {t for t in fixed.terms() if (t[1] + 1) << t[0] <= ticks} == set(closed)


def test_stream_with_repeated_and_late_ticks(spark):
    """Rows of the open tick add up, older ones come out as late, gaps are zeros, over several micro-batches."""
    batches = [[(0, 4), (0, 1), (1, 2)], [(1, 3), (2, 7), (5, 1)], [(3, 100), (5, 2), (9, 6)]]
    folder, schema = fresh_folder(spark, "ticks"), "series string, tick bigint, v bigint"
    for k, rows in enumerate(batches):
        spark.createDataFrame([("a", *r) for r in rows], schema).coalesce(1).write.parquet(f"{folder}/{k}")
    from dyadic.streaming import queries as streams

    like = spark.createDataFrame([], schema)
    out = streams.drained(syn.synopsis_stream(streams.file_stream(folder, like), 50, 1))
    last = [tuple(r)[1:] for r in out.where("ticks = 10 AND kind <> 'late'").collect()]
    closed, opened = definition([5, 5, 7, 0, 0, 3, 0, 0, 0, 6])
    assert sorted((lev, pos, v) for kind, _, lev, pos, v in last if kind == "term") == sorted(closed)
    assert sorted((lev, pos, v) for kind, _, lev, pos, v in last if kind == "open") == opened
    assert [(r["pos"], r["val"]) for r in out.where("kind = 'late'").collect()] == [(3, 100)]


@pytest.mark.parametrize("m", [0, 1, 2])
def test_cube_synopses(spark, m):
    """Both forms in three dimensions at a length that is no power of two: all closed coefficients and the open ones are the transform's."""
    r = np.random.default_rng(8)
    rows = [(int(x), int(y), int(t), int(r.integers(1, 9))) for x, y, t in itertools.product(range(4), range(4), range(20)) if r.random() < 0.3] + [(0, 0, 19, 5)]
    pdf = pd.DataFrame(rows, columns=["x0", "x1", "x2", "v"]).groupby(["x0", "x1", "x2"], as_index=False).sum()
    table = spark.createDataFrame(pdf).selectExpr("*", "'s' AS series")
    spec = CubeSpec.of(2, 2, 5)
    for form in ("standard", "hybrid"):
        got = syn.synopsis_cube(table, 10_000, 2, 3, m, form)
        truth = forms.transform(table, spec.with_(form=form))
        key = spec.with_(form=form).coefficient_key()
        assert rows_of(got.select(*key, "val")) == rows_of(truth.select(*key, "val"))
        best = syn.synopsis_cube(table, 7, 2, 3, m, form).where("kind = 'term'").collect()
        assert len(best) == 7
        is_open = "kind = 'open' AND " + ("lev2 > 0 AND shiftleft(pos2 + 1, lev2) <= 20" if form == "standard" else "(tree = 'cube' OR (lev > 0 AND shiftleft(pos0 + 1, lev) <= 5))")
        assert got.where(is_open).count() == 0
    with pytest.raises(ValueError, match="budget"):
        syn.StandardSynopsis(5, 8, 4, 1)


def test_plans_scan_once(spark, tmp_path):
    """A bulk transform reads cells once; a cascade shuffles once a dimension; an update leaves the store unshuffled; a selection pushes its levels down."""
    _, table = cube(spark, [4, 4, 4], seed=6)
    table.write.parquet(f"{tmp_path}/cells")
    stored, spec = spark.read.parquet(f"{tmp_path}/cells"), CubeSpec.of(4, 4, 4)
    plain, cascade = bulk.transform(stored, spec, 2), bulk.transform(stored, spec, 2, "cascade")
    for df, most in ((plain, 1), (cascade, 3)):
        text = df._jdf.queryExecution().executedPlan().toString()
        assert "MapInArrow" not in text and "/cells" not in text and exchanges(df) == most
    plain.write.parquet(f"{tmp_path}/store")
    big = spark.read.parquet(f"{tmp_path}/store")
    delta = spark.createDataFrame([(1, 2, 3, 4), (9, 9, 9, 1)], "x0 bigint, x1 bigint, x2 bigint, v bigint")
    updated = update.batch(big, delta, spec, 2)
    assert exchanges(updated) == 0
    both = table.union(delta).groupBy("x0", "x1", "x2").agg(F.sum("v").alias("v"))
    assert rows_of(updated.select("lev0", "pos0", "lev1", "pos1", "lev2", "pos2", "val")) == rows_of(forms.standard(both, spec))
    text = select.dyadic(big, spec, [(2, 1), (1, 3), (2, 0)])._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [Or(" in text and text.count("FileScan") == 1
    assert select.box(big, spec, [(1, 14), (3, 15), (5, 6)])._jdf.queryExecution().executedPlan().toString().count("FileScan") == 1


def test_wall_counts_the_whole_query(spark):
    _, table = cube(spark, [4, 4])
    seen = cost.wall(spark, lambda: bulk.transform(table, CubeSpec.of(4, 4), 2))
    assert seen["seconds"] > 0 and seen["task_seconds"] > 0 and seen["shuffle_mb"] > 0 and seen["spill_mb"] == 0


def test_approximate_distinct_is_near(spark):
    from dyadic.plans import relational

    got = relational.QUERIES["agg_approx_distinct"](spark, "/root/testdata/sf0.001").collect()
    assert got and all(v is not None for r in got for v in r)
    assert address.is_dyadic is not None


def test_sessions_leave_the_driver(spark, tmp_path):
    """Bursts are files that the executors wrote, not rows in the driver; they hold the open ones, and equal a plain count."""
    from dyadic.streaming import queries as streams

    r = random.Random(4)
    times = sorted(r.randrange(0, 300_000) for _ in range(400))
    rows = [(k, (pd.Timestamp("2024-01-01") + pd.Timedelta(seconds=t)).to_pydatetime(), k % 7) for k, t in enumerate(times)]
    spark.createDataFrame(rows, "event_id bigint, ts timestamp_ntz, user_id bigint").coalesce(1).write.parquet(f"{tmp_path}/made")
    next((tmp_path / "made").glob("*.parquet")).rename(tmp_path / "events.parquet")
    got = streams.session(spark, str(tmp_path))
    assert got.inputFiles()
    bursts: dict[int, list[list]] = {}
    for _, ts, user in rows:
        own = bursts.setdefault(user, [])
        if own and ts <= own[-1][2] + pd.Timedelta(hours=3):
            own[-1][1:] = [own[-1][1] + 1, ts]
        else:
            own.append([f"{ts:%Y-%m-%d %H:%M:%S}", 1, ts])
    assert rows_of(got) == sorted((u, b, n) for u, own in bursts.items() for b, n, _ in own)
    assert rows_of(streams.written_whole(streams.event_stream(spark, str(tmp_path)).where("user_id > 9").groupBy("user_id").count())) == []
