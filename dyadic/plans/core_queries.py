"""Queries of the transforms, the two operations, the applications and the baselines, with the SQL of their definitions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dyadic.functions import address
from dyadic.operators import baselines, bulk, cells, forms, query, select, shiftsplit, tiles, update
from dyadic.plans import oracles
from dyadic.plans.fixtures import CELLS_SQL, EVENT_TYPES, SPECS, load, table
from dyadic.plans.spec import CubeSpec
from dyadic.sources.shared import written

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def add(key: str, fn: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[key] = fn
    if sql:
        SQL[key] = sql


CUBIC2, CUBIC3, CUBIC4 = (SPECS[n].with_(form="cubic") for n in ("c_2d_sq", "c_3d_sq", "c_4d"))
HYBRID = SPECS["c_3d_month"].with_(form="hybrid")
T = {n: oracles.transform(CELLS_SQL[n], s) for n, s in SPECS.items()}
T |= {"cubic2": oracles.transform(CELLS_SQL["c_2d_sq"], CUBIC2), "cubic3": oracles.transform(CELLS_SQL["c_3d_sq"], CUBIC3), "cubic4": oracles.transform(CELLS_SQL["c_4d"], CUBIC4), "hybrid": oracles.transform(CELLS_SQL["c_3d_month"], HYBRID)}
HOUR = SPECS["v_hour"]


def nonzero(name: str) -> str:
    return f"SELECT * FROM ({CELLS_SQL[name]}) q WHERE v <> 0"


def hour(spark: SparkSession, sf_dir: str, m: int = 5) -> DataFrame:
    """Transform of the hourly counts: the store most small queries use."""
    return bulk.transform(load(spark, sf_dir, "v_hour"), HOUR, m)


# --- cells, levels, layouts -------------------------------------------------------------------------------------
add("cells_events_hour", lambda s, d: load(s, d, "v_hour"), nonzero("v_hour"))
add("cells_lineitem_4d", lambda s, d: load(s, d, "c_4d"), nonzero("c_4d"))
add(
    "cells_extent",
    lambda s, d: cells.extent(load(s, d, "c_3d_month"), 3),
    "SELECT i AS dim, high, CASE WHEN high = 0 THEN 0 ELSE length(bin(high)) END AS bits FROM (" + " UNION ALL ".join(f"SELECT {i} AS i, CAST(max(x{i}) AS BIGINT) AS high FROM ({CELLS_SQL['c_3d_month']}) q" for i in range(3)) + ") z",
)
add(
    "haar_one_level",
    lambda s, d: forms.step(load(s, d, "v_hour").select(F.lit(0).alias("lev"), F.col("x0").alias("pos"), "v")),
    f"SELECT * FROM (SELECT -1 AS lev, x0 >> 1 AS pos, CAST(sum(v) AS BIGINT) AS val FROM ({CELLS_SQL['v_hour']}) q GROUP BY ALL UNION ALL SELECT 1, x0 >> 1, CAST(sum(CASE WHEN x0 % 2 = 0 THEN v ELSE -v END) AS BIGINT) FROM ({CELLS_SQL['v_hour']}) q GROUP BY ALL) z WHERE val <> 0",
)
add("dwt1d_events_hour", hour, T["v_hour"])
add("dwt1d_by_definition", lambda s, d: forms.standard(load(s, d, "v_day"), SPECS["v_day"]), T["v_day"])
add("dwt1d_levelwise", lambda s, d: forms.levelwise(load(s, d, "v_minute"), 16), T["v_minute"])
add("idwt1d_roundtrip", lambda s, d: select.inverse(hour(s, d), HOUR, 5), nonzero("v_hour"))
add(
    "linear_layout",
    lambda s, d: hour(s, d).select(address.ordinal(F.col("lev0"), F.col("pos0"), 10).alias("ordinal"), address.from_ordinal(address.ordinal(F.col("lev0"), F.col("pos0"), 10), 10)[0].alias("lev0"), address.from_ordinal(address.ordinal(F.col("lev0"), F.col("pos0"), 10), 10)[1].alias("pos0"), "val"),
    f"SELECT CASE WHEN lev0 < 0 THEN 0 ELSE (1 << CAST(10 - lev0 AS INTEGER)) + pos0 END AS ordinal, lev0, pos0, val FROM ({T['v_hour']}) t",
)
for kind, power in (("average", "pow(2, abs(lev0))"), ("orthonormal", "sqrt(pow(2, abs(lev0)))")):
    add(f"normalise_{kind}", lambda s, d, kind=kind: forms.normalise(hour(s, d), HOUR, kind).withColumn("val", F.round("val", 6)), f"SELECT lev0, pos0, round(val / {power}, 6) AS val FROM ({T['v_hour']}) t")
add(
    "support_intervals",
    lambda s, d: hour(s, d).select("lev0", "pos0", address.support(F.col("lev0"), F.col("pos0"))[0].alias("low"), address.support(F.col("lev0"), F.col("pos0"))[1].alias("high")),
    f"SELECT lev0, pos0, pos0 << CAST(abs(lev0) AS INTEGER) AS low, (pos0 + 1) << CAST(abs(lev0) AS INTEGER) AS high FROM ({T['v_hour']}) t",
)


def covers_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs (a covers b) among gaps of level 4 and up: the finer side is exploded to its ancestors, an equi-join follows."""
    gaps = hour(spark, sf_dir).where("lev0 >= 4")
    fine = gaps.select(F.col("lev0").alias("lev_b"), F.col("pos0").alias("pos_b"))
    up = fine.withColumn("lev_a", F.explode(F.sequence(F.col("lev_b"), F.lit(10)))).withColumn("pos_a", address.shr(F.col("pos_b"), F.col("lev_a") - F.col("lev_b")))
    return up.join(gaps.select(F.col("lev0").alias("lev_a"), F.col("pos0").alias("pos_a")), ["lev_a", "pos_a"])


COVERS_SQL = f"WITH g AS (SELECT lev0, pos0 FROM ({T['v_hour']}) t WHERE lev0 >= 4) SELECT a.lev0 AS lev_a, a.pos0 AS pos_a, b.lev0 AS lev_b, b.pos0 AS pos_b FROM g a, g b WHERE a.lev0 >= b.lev0 AND b.pos0 >> CAST(a.lev0 - b.lev0 AS INTEGER) = a.pos0"
add("covers_pairs", covers_pairs, COVERS_SQL)
add(
    "root_paths",
    lambda s, d: load(s, d, "v_hour").select("x0", F.inline(address.path(F.col("x0"), 10))),
    f"SELECT x0, lev, CASE WHEN lev < 0 THEN 0 ELSE x0 >> lev END AS pos, CASE WHEN lev < 0 THEN 1 ELSE (1 - 2 * ((x0 >> (lev - 1)) & 1)) * (1 << CAST(10 - lev AS INTEGER)) END AS w FROM ({CELLS_SQL['v_hour']}) q CROSS JOIN (SELECT unnest(range(1, 11)) AS lev UNION ALL SELECT -10) l",
)
add(
    "tree_navigation",
    lambda s, d: hour(s, d).where("lev0 > 1").select("lev0", "pos0", address.parent(F.col("lev0"), F.col("pos0"))[0].alias("up"), address.parent(F.col("lev0"), F.col("pos0"))[1].alias("up_pos"), F.explode(address.children(F.col("lev0"), F.col("pos0"))).alias("c")).select("lev0", "pos0", "up", "up_pos", F.col("c.lev").alias("down"), F.col("c.pos").alias("down_pos")),
    f"SELECT lev0, pos0, lev0 + 1 AS up, pos0 >> 1 AS up_pos, lev0 - 1 AS down, 2 * pos0 + c AS down_pos FROM ({T['v_hour']}) t CROSS JOIN (SELECT unnest([0, 1]) AS c) u WHERE lev0 > 1",
)
RANGES_SQL = "SELECT r AS q, (r * 37) % 700 AS l0, (r * 37) % 700 + 1 + (r * 53) % 300 AS r0 FROM range(100) t(r)"


def ranges_1d(spark: SparkSession) -> DataFrame:
    q = F.col("id")
    return spark.range(100).select(q.alias("q"), (q * 37 % 700).alias("l0"), (q * 37 % 700 + 1 + q * 53 % 300).alias("r0"))


# a user's week: the hours from its first event to its last, a range for each
WEEKS_SQL = "SELECT user_id * 8 + h // 168 AS q, min(h) AS l0, max(h) + 1 AS r0 FROM (SELECT user_id, date_diff('hour', TIMESTAMP '2024-01-01', ts) AS h FROM events WHERE user_id IS NOT NULL AND ts IS NOT NULL) e GROUP BY ALL"


def weeks(spark: SparkSession, sf_dir: str) -> DataFrame:
    hours = table(spark, sf_dir, "events").select("user_id", cells.by_hour("ts", "2024-01-01").alias("h")).where("user_id IS NOT NULL AND h IS NOT NULL")
    return hours.groupBy(F.expr("user_id * 8 + h div 168").alias("q")).agg(F.min("h").alias("l0"), (F.max("h") + 1).alias("r0"))


def dyadic_cover_ranges(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dyadic.functions import udfs

    udfs.register(spark)
    weeks(spark, sf_dir).createOrReplaceTempView("cover_ranges")
    return spark.sql("SELECT q, c.lev, c.pos FROM cover_ranges, LATERAL dyadic_cover(l0, r0) c")


# a node is in the cover if it is inside the range and its parent is not
add(
    "dyadic_cover_ranges",
    dyadic_cover_ranges,
    f"SELECT q, lev, pos FROM ({WEEKS_SQL}) r CROSS JOIN (SELECT unnest(range(0, 11)) AS lev) l, LATERAL (SELECT unnest(range(l0 >> CAST(lev AS INTEGER), (r0 >> CAST(lev AS INTEGER)) + 1)) AS pos) p WHERE pos << CAST(lev AS INTEGER) >= l0 AND (pos + 1) << CAST(lev AS INTEGER) <= r0 AND NOT ((pos >> 1) << CAST(lev + 1 AS INTEGER) >= l0 AND ((pos >> 1) + 1) << CAST(lev + 1 AS INTEGER) <= r0)",
)


def cubic_cover_box(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A user's week as a box, from its first to its last day and event type: its cells, each in exactly one cube of the cover."""
    from dyadic.functions import udfs

    udfs.register(spark)
    events = cells.by_dict(table(spark, sf_dir, "events"), "event_type", "code").select("user_id", "code", cells.by_hour("ts", "2024-01-01").alias("h")).where("user_id IS NOT NULL AND h IS NOT NULL")
    boxes = events.groupBy(F.expr("user_id * 8 + h div 168").alias("q")).agg(F.expr("array(min(h) div 24, min(code))").alias("low"), F.expr("array(max(h) div 24 + 1, max(code) + 1)").alias("high"))
    boxes.createOrReplaceTempView("cover_boxes")
    side = lambda i: F.sequence(address.shl(F.col("pos")[i], F.col("lev")), address.shl(F.col("pos")[i] + 1, F.col("lev")) - 1)
    grid = spark.sql("SELECT q, c.lev, c.pos FROM cover_boxes, LATERAL cubic_cover(low, high) c").withColumn("x0", F.explode(side(0))).withColumn("x1", F.explode(side(1)))
    return grid.groupBy("q", "x0", "x1").agg(F.count("*").alias("cubes"))


add("cubic_cover", cubic_cover_box, f"SELECT q, x0, x1, CAST(1 AS BIGINT) AS cubes FROM (SELECT q, unnest(range(l0, r0)) AS x0, l1, r1 FROM (SELECT user_id * 8 + h // 168 AS q, min(h) // 24 AS l0, max(h) // 24 + 1 AS r0, min(code) AS l1, max(code) + 1 AS r1 FROM (SELECT user_id, date_diff('hour', TIMESTAMP '2024-01-01', ts) AS h, t.code AS code FROM events JOIN {EVENT_TYPES} USING (event_type) WHERE user_id IS NOT NULL AND ts IS NOT NULL) e GROUP BY ALL) b) s, LATERAL (SELECT unnest(range(l1, r1)) AS x1) u")

# --- forms ----------------------------------------------------------------------------------------------------
add("standard_2d", lambda s, d: forms.standard(load(s, d, "c_2d"), SPECS["c_2d"]), T["c_2d"])
add("standard_3d", lambda s, d: bulk.transform(load(s, d, "c_3d_month"), SPECS["c_3d_month"], [3, 3, 6]), T["c_3d_month"])
add("standard_4d", lambda s, d: bulk.transform(load(s, d, "c_4d"), SPECS["c_4d"], [4, 4, 2, 2]), T["c_4d"])
add("cubic_2d", lambda s, d: forms.cubic(load(s, d, "c_2d_sq"), CUBIC2), T["cubic2"])
add("cubic_3d", lambda s, d: forms.cubic(load(s, d, "c_3d_sq"), CUBIC3), T["cubic3"])
add("cubic_4d", lambda s, d: bulk.transform(load(s, d, "c_4d"), CUBIC4, 4), T["cubic4"])
add("hybrid_3d", lambda s, d: forms.hybrid(load(s, d, "c_3d_month"), HYBRID), T["hybrid"])
add("istandard_roundtrip", lambda s, d: select.inverse(bulk.transform(load(s, d, "c_3d_month"), SPECS["c_3d_month"], 3), SPECS["c_3d_month"], 3), nonzero("c_3d_month"))
add("icubic_roundtrip", lambda s, d: select.inverse(bulk.transform(load(s, d, "c_4d"), CUBIC4, 2), CUBIC4, 2), nonzero("c_4d"))
add("ihybrid_roundtrip", lambda s, d: select.inverse(bulk.transform(load(s, d, "c_3d_month"), HYBRID, 2), HYBRID), nonzero("c_3d_month"))
add("marginal_2d", lambda s, d: forms.marginal(bulk.transform(load(s, d, "c_3d_month"), SPECS["c_3d_month"], 3), SPECS["c_3d_month"], [2]), oracles.standard(f"SELECT x0, x1, sum(v) AS v FROM ({CELLS_SQL['c_3d_month']}) q GROUP BY ALL", CubeSpec.of(3, 3)))

# --- shift and split --------------------------------------------------------------------------------------------
M5 = 5


def shifted_1d(spark: SparkSession, sf_dir: str) -> DataFrame:
    chunks = bulk.chunk_standard(load(spark, sf_dir, "v_hour"), [M5]).where("lev0 > 0")
    return shiftsplit.placed(chunks, HOUR, [M5])


def split_1d(spark: SparkSession, sf_dir: str) -> DataFrame:
    chunks = bulk.chunk_standard(load(spark, sf_dir, "v_hour"), [M5]).where("lev0 < 0")
    return forms.summed(shiftsplit.spread(shiftsplit.placed(chunks, HOUR, [M5]), HOUR, [M5]), ["lev0", "pos0"], F.col("val"))


add("shift_1d", shifted_1d, f"SELECT * FROM ({T['v_hour']}) t WHERE lev0 BETWEEN 1 AND {M5}")
add("split_1d", split_1d, f"SELECT * FROM ({T['v_hour']}) t WHERE lev0 > {M5} OR lev0 < 0")
add("shiftsplit_standard_2d", lambda s, d: bulk.transform(load(s, d, "c_2d"), SPECS["c_2d"], [4, 2]), T["c_2d"])
add("shiftsplit_standard_3d", lambda s, d: bulk.transform(load(s, d, "c_3d_month"), SPECS["c_3d_month"], [2, 2, 6]), T["c_3d_month"])
add("shiftsplit_cubic_2d", lambda s, d: bulk.transform(load(s, d, "c_2d_sq"), CUBIC2, 2), T["cubic2"])
add("shiftsplit_cubic_3d", lambda s, d: bulk.transform(load(s, d, "c_3d_sq"), CUBIC3, 1), T["cubic3"])
add("shiftsplit_hybrid", lambda s, d: bulk.transform(load(s, d, "c_3d_month"), HYBRID, 2), T["hybrid"])
add(
    "unshift_1d",
    lambda s, d: hour(s, d).where((F.col("lev0") > 0) & (F.col("lev0") <= 6) & (address.shr(F.col("pos0"), F.lit(6) - F.col("lev0")) == 3)).select("lev0", shiftsplit.unshift(F.col("lev0"), F.col("pos0"), F.lit(3), 6).alias("pos0"), "val"),
    f"SELECT * FROM ({oracles.standard(f'SELECT x0 - 192 AS x0, v FROM ({CELLS_SQL["v_hour"]}) q WHERE x0 >= 192 AND x0 < 256', CubeSpec.of(6))}) t WHERE lev0 > 0",
)
add("unsplit_1d", lambda s, d: shiftsplit.unsplit(hour(s, d), 6, 10, 3), f"SELECT -6 AS lev, 3 AS pos, CAST(coalesce(sum(v), 0) AS BIGINT) AS val FROM ({CELLS_SQL['v_hour']}) q WHERE x0 >= 192 AND x0 < 256")
YEAR = CubeSpec.of(14)
add("embed_sparse", lambda s, d: bulk.embed(load(s, d, "v_hour").where("x0 < 32").withColumn("x0", F.col("x0") + 4096), YEAR, 5), oracles.standard(f"SELECT x0 + 4096 AS x0, v FROM ({CELLS_SQL['v_hour']}) q WHERE x0 < 32", YEAR))
ERRORS_SQL = f"SELECT date_diff('hour', TIMESTAMP '2024-01-01', ts) AS x0, count(*) AS v FROM events WHERE event_type = (SELECT max(event_type) FROM events) AND date_diff('hour', TIMESTAMP '2024-01-01', ts) BETWEEN 128 AND 159 GROUP BY ALL"
ANY_SQL = "SELECT date_diff('hour', TIMESTAMP '2024-01-01', ts) AS x0, count(*) AS v FROM events WHERE user_id % 5 = 1 GROUP BY ALL"


def deltas(spark: SparkSession, sf_dir: str, region: bool) -> DataFrame:
    events = table(spark, sf_dir, "events")
    x = cells.by_hour("ts", "2024-01-01")
    if region:
        last = events.agg(F.max("event_type").alias("last"))
        events = events.join(F.broadcast(last), F.col("event_type") == F.col("last")).where(x.between(128, 159))
    else:
        events = events.where("user_id % 5 = 1")
    return cells.build(events, [x], F.lit(1).cast("bigint"))


def updated_sql(delta: str) -> str:
    return oracles.standard(f"SELECT x0, sum(v) AS v FROM ({CELLS_SQL['v_hour']} UNION ALL {delta}) q GROUP BY ALL", HOUR)


add("update_batch", lambda s, d: update.batch(hour(s, d), deltas(s, d, True), HOUR, 5), updated_sql(ERRORS_SQL))
add("update_arbitrary", lambda s, d: update.batch(hour(s, d), deltas(s, d, False), HOUR, 4), updated_sql(ANY_SQL))
add("update_outer_merge", lambda s, d: update.merge_outer(hour(s, d), bulk.transform(deltas(s, d, False), HOUR, 4), HOUR), updated_sql(ANY_SQL))
add("baseline_update_each", lambda s, d: baselines.update_each(hour(s, d), deltas(s, d, False), HOUR), updated_sql(ANY_SQL))

# --- tiles ----------------------------------------------------------------------------------------------------
TOTALS = {n: [tiles.tile_levels(s.b, x) for x in s.bits] for n, s in SPECS.items()}


def tiled_sql(name: str) -> str:
    spec = SPECS[name]
    parts, slot = [], "0"
    for i, n in enumerate(spec.bits):
        band, tpos, s = oracles.band_sql(f"lev{i}", f"pos{i}", spec.b, n)
        parts += [f"{band} AS band{i}", f"{tpos} AS tpos{i}"]
        slot = f"(({slot}) * {1 << spec.b} + {s})"
    return f"SELECT {', '.join(parts)}, {slot} AS slot, val FROM ({oracles.standard(CELLS_SQL[name], spec, TOTALS[name])}) t"


def tiled(name: str) -> Callable:
    spec = SPECS[name]
    return lambda s, d: tiles.unpack(tiles.pack(tiles.with_tile_totals(load(s, d, name), spec), spec), spec)


add("tiles_1d", tiled("v_hour"), tiled_sql("v_hour"))
add("tiles_standard", tiled("c_2d_sq"), tiled_sql("c_2d_sq"))
_lev = "lev"
_h = "(((lev - 1) // 2 + 1) * 2 - lev)"
add(
    "tiles_cubic",
    lambda s, d: tiles.unpack(tiles.pack(forms.cubic(load(s, d, "c_2d_sq"), CUBIC2), CUBIC2), CUBIC2),
    f"SELECT CASE WHEN lev < 0 THEN 1 ELSE (lev - 1) // 2 END AS band, CASE WHEN lev < 0 THEN 0 ELSE pos0 >> CAST({_h} AS INTEGER) END AS tpos0, CASE WHEN lev < 0 THEN 0 ELSE pos1 >> CAST({_h} AS INTEGER) END AS tpos1, CASE WHEN lev < 0 THEN 0 ELSE (((1 << CAST(2 * {_h} AS INTEGER)) - 1) // 3 + (pos0 % (1 << CAST({_h} AS INTEGER))) * (1 << CAST({_h} AS INTEGER)) + pos1 % (1 << CAST({_h} AS INTEGER))) * 3 + orient END AS slot, val FROM ({T['cubic2']}) t",
)
add("tile_totals", lambda s, d: tiles.with_tile_totals(load(s, d, "v_hour"), HOUR).where("lev0 < 0"), " UNION ALL ".join(f"SELECT * FROM (SELECT {-t} AS lev0, x0 >> {t} AS pos0, CAST(sum(v) AS BIGINT) AS val FROM ({CELLS_SQL['v_hour']}) q GROUP BY ALL) z WHERE val <> 0" for t in tiles.tile_levels(3, 10)))
add("tiles_roundtrip", lambda s, d: tiles.unpack_standard(tiles.pack(tiles.with_tile_totals(load(s, d, "c_2d"), SPECS["c_2d"]), SPECS["c_2d"]), SPECS["c_2d"]), oracles.standard(CELLS_SQL["c_2d"], SPECS["c_2d"], TOTALS["c_2d"]))


def tiles_touched(spark: SparkSession, sf_dir: str) -> DataFrame:
    chunks = load(spark, sf_dir, "v_hour").select(address.shr(F.col("x0"), 4).alias("k0")).distinct()
    return tiles.touched_1d(chunks, 10, 4, 3)


_band, _tpos, _ = oracles.band_sql("lev", "pos", 3, 10)
add(
    "tiles_touched",
    tiles_touched,
    f"WITH k AS (SELECT DISTINCT x0 >> 4 AS k0 FROM ({CELLS_SQL['v_hour']}) q), a AS (SELECT k0, 'shift' AS kind, lev, unnest(range(k0 << CAST(4 - lev AS INTEGER), (k0 + 1) << CAST(4 - lev AS INTEGER))) AS pos FROM k, (SELECT unnest(range(1, 5)) AS lev) l UNION ALL SELECT k0, 'split', lev, CASE WHEN lev < 0 THEN 0 ELSE k0 >> CAST(lev - 4 AS INTEGER) END FROM k, (SELECT unnest(range(5, 11)) AS lev UNION ALL SELECT -10) l) SELECT k0, kind, count(*) AS tiles FROM (SELECT DISTINCT k0, kind, {_band} AS band, {_tpos} AS tpos FROM a) z GROUP BY ALL",
)
add("blocks_linear", lambda s, d: tiles.linear_blocks(bulk.transform(load(s, d, "c_2d_sq"), SPECS["c_2d_sq"], 2), SPECS["c_2d_sq"]), f"SELECT *, ((CASE WHEN lev0 < 0 THEN 0 ELSE (1 << CAST(4 - lev0 AS INTEGER)) + pos0 END) * 16 + CASE WHEN lev1 < 0 THEN 0 ELSE (1 << CAST(4 - lev1 AS INTEGER)) + pos1 END) >> 4 AS block FROM ({T['c_2d_sq']}) t")

# --- bulk -----------------------------------------------------------------------------------------------------
add("bulk_standard", lambda s, d: bulk.transform(load(s, d, "c_4d"), SPECS["c_4d"], 2), T["c_4d"])
add("bulk_cascade", lambda s, d: bulk.transform(load(s, d, "c_4d"), SPECS["c_4d"], 2, "cascade"), T["c_4d"])
add("bulk_sparse", lambda s, d: bulk.transform(load(s, d, "c_star"), SPECS["c_star"], [2, 3, 3], "cascade"), T["c_star"])
add("bulk_cubic", lambda s, d: bulk.transform(load(s, d, "c_4d"), CUBIC4, 2), T["cubic4"])
add("bulk_cubic_zorder", lambda s, d: bulk.ordered_cubic(load(s, d, "c_4d"), CUBIC4, 2, "zorder"), T["cubic4"])
add("bulk_cubic_rowmajor", lambda s, d: bulk.ordered_cubic(load(s, d, "c_4d"), CUBIC4, 2, "rowmajor"), T["cubic4"])
add("finalised_after_chunk", lambda s, d: bulk.finalised(hour(s, d), 5, 9), f"SELECT *, CASE WHEN (pos0 + 1) << CAST(abs(lev0) AS INTEGER) <= 288 THEN 'final' WHEN pos0 << CAST(abs(lev0) AS INTEGER) < 288 THEN 'open' ELSE 'untouched' END AS state FROM ({T['v_hour']}) t")
add("baseline_multipass", lambda s, d: baselines.multipass(load(s, d, "c_4d"), SPECS["c_4d"], 2), T["c_4d"])
add("baseline_recursive_cubic", lambda s, d: baselines.recursive_cubic(load(s, d, "c_3d_sq"), CUBIC3), T["cubic3"])
add("baseline_whole_array", lambda s, d: baselines.whole_array(load(s, d, "v_day"), SPECS["v_day"]), T["v_day"])

# --- appends --------------------------------------------------------------------------------------------------
MONTH_CELLS = CELLS_SQL["c_3d_month"]
GROWN = CubeSpec.of(3, 3, 12, b=2)
OLD = 32 * 64  # the baselines append what comes after 64 months


def months(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "c_3d_month")


def append_months(spark: SparkSession, sf_dir: str, form: str = "standard") -> DataFrame:
    """Months 0-31 transformed, 32-63 and the rest appended; time doubles with each append."""
    every, spec = months(spark, sf_dir), CubeSpec.of(3, 3, 10, b=2, form=form)
    store = bulk.transform(every.where(F.col("x2") < 1024), spec, 3)
    for first, last in ((1024, OLD), (OLD, 4096)):
        store, spec = update.append(written(store, "store"), spec, every.where((F.col("x2") >= first) & (F.col("x2") < last)), 3)
    return store


add("append_months", append_months, oracles.standard(MONTH_CELLS, GROWN))
add("append_hybrid", lambda s, d: append_months(s, d, "hybrid"), oracles.hybrid(MONTH_CELLS, GROWN.with_(form="hybrid")))
add("expand_1d", lambda s, d: update.expand(hour(s, d), HOUR, 0)[0], oracles.standard(CELLS_SQL["v_hour"], CubeSpec.of(11)))
add("expand_3d", lambda s, d: update.expand(bulk.transform(load(s, d, "c_3d_month"), SPECS["c_3d_month"], 3), SPECS["c_3d_month"], 2)[0], oracles.standard(CELLS_SQL["c_3d_month"], CubeSpec.of(3, 3, 13)))
add("expand_cubic", lambda s, d: update.expand_cubic(forms.cubic(load(s, d, "c_3d_sq"), CUBIC3), CUBIC3)[0], oracles.cubic(CELLS_SQL["c_3d_sq"], CubeSpec.of(4, 4, 4, form="cubic")))
TWO_CELLS = f"SELECT x0 + 8 * (x1 // 8) AS x0, x1, v FROM ({CELLS_SQL['c_2d_sq']}) q"


def append_two_dims(spark: SparkSession, sf_dir: str) -> DataFrame:
    every = load(spark, sf_dir, "c_2d_sq").withColumn("x0", F.col("x0") + 8 * F.floor(F.col("x1") / 8).cast("bigint"))
    every = every.groupBy("x0", "x1").agg(F.sum("v").alias("v"))
    old, new = every.where("x0 < 8 AND x1 < 8"), every.where("NOT (x0 < 8 AND x1 < 8)")
    spec = CubeSpec.of(3, 3)
    return update.append(bulk.transform(old, spec, 2), spec, new, 2)[0]


add("append_two_dims", append_two_dims, oracles.standard(f"SELECT x0, x1, sum(v) AS v FROM ({TWO_CELLS}) z GROUP BY ALL", CubeSpec.of(5, 4)))
add("baseline_append_rebuild", lambda s, d: baselines.append_rebuild(months(s, d).where(F.col("x2") < OLD), months(s, d).where(F.col("x2") >= OLD), GROWN, 3), oracles.standard(MONTH_CELLS, GROWN))
SMALL = CubeSpec.of(3, 3, 11, b=2)
add("baseline_append_reconstruct", lambda s, d: baselines.append_reconstruct(bulk.transform(months(s, d).where(F.col("x2") < OLD), SMALL, 3), SMALL, months(s, d).where(F.col("x2") >= OLD), GROWN, 3), oracles.standard(MONTH_CELLS, GROWN))

# --- queries --------------------------------------------------------------------------------------------------
POINTS_2D = "SELECT r AS q, (r * 7) % 1024 AS x0, r % 5 AS x1 FROM range(100) t(r)"


def points(spark: SparkSession, *dims: str) -> DataFrame:
    return spark.range(100).select(F.col("id").alias("q"), *[F.expr(e).alias(f"x{i}") for i, e in enumerate(dims)])


def value_sql(points_sql: str, cells_sql: str, on: str) -> str:
    return f"SELECT p.q AS q, CAST(coalesce(c.v, 0) AS DOUBLE) AS value FROM ({points_sql}) p LEFT JOIN ({cells_sql}) c USING ({on})"


add("point_1d", lambda s, d: query.point(hour(s, d), HOUR, points(s, "id * 7 % 1024")), value_sql("SELECT r AS q, (r * 7) % 1024 AS x0 FROM range(100) t(r)", CELLS_SQL["v_hour"], "x0"))
add("point_standard", lambda s, d: query.point(bulk.transform(load(s, d, "c_2d"), SPECS["c_2d"], 3), SPECS["c_2d"], points(s, "id * 7 % 1024", "id % 5")), value_sql(POINTS_2D, CELLS_SQL["c_2d"], "x0, x1"))
add("point_cubic", lambda s, d: query.point(bulk.transform(load(s, d, "c_4d"), CUBIC4, 2), CUBIC4, points(s, "id % 16", "id * 3 % 16", "id * 5 % 16", "id * 7 % 13")), value_sql("SELECT r AS q, r % 16 AS x0, r * 3 % 16 AS x1, r * 5 % 16 AS x2, r * 7 % 13 AS x3 FROM range(100) t(r)", CELLS_SQL["c_4d"], "x0, x1, x2, x3"))
add("point_hybrid", lambda s, d: query.point(forms.hybrid(load(s, d, "c_3d_month"), HYBRID), HYBRID, points(s, "id % 8", "id * 3 % 8", "id * 29 % 2600")), value_sql("SELECT r AS q, r % 8 AS x0, r * 3 % 8 AS x1, r * 29 % 2600 AS x2 FROM range(100) t(r)", CELLS_SQL["c_3d_month"], "x0, x1, x2"))
add("point_one_tile", lambda s, d: tiles.leaf_tile_point(tiles.with_tile_totals(load(s, d, "c_2d"), SPECS["c_2d"]), SPECS["c_2d"], points(s, "id * 7 % 1024", "id % 5")), value_sql(POINTS_2D, CELLS_SQL["c_2d"], "x0, x1"))
RANGE_SQL = f"SELECT r.q AS q, CAST(coalesce(sum(c.v), 0) AS DOUBLE) AS value FROM ({RANGES_SQL}) r LEFT JOIN ({CELLS_SQL['v_hour']}) c ON x0 >= l0 AND x0 < r0 GROUP BY r.q"
add("range_sum_1d", lambda s, d: query.range_sum(hour(s, d), HOUR, ranges_1d(s)), RANGE_SQL)
HISTOGRAM_SQL = f"WITH h AS (SELECT x0 // 16 AS h, sum(v) AS s FROM ({CELLS_SQL['v_hour']}) q GROUP BY ALL) SELECT r.q AS q, coalesce(round(sum(s * (least(r0, (h + 1) * 16) - greatest(l0, h * 16)) / 16.0), 6), 0) AS value FROM ({RANGES_SQL}) r LEFT JOIN h ON h * 16 < r0 AND (h + 1) * 16 > l0 GROUP BY r.q"
add("histogram_range_sum", lambda s, d: baselines.histogram_range_sum(load(s, d, "v_hour"), 10, 64, ranges_1d(s)).withColumn("value", F.round("value", 6)), HISTOGRAM_SQL)
add("sample_range_sum", lambda s, d: baselines.sample_range_sum(load(s, d, "v_hour"), 1, ranges_1d(s), 0.25), f"SELECT r.q AS q, CAST(coalesce(sum(c.v), 0) AS DOUBLE) / 0.25 AS value FROM ({RANGES_SQL}) r LEFT JOIN (SELECT * FROM ({CELLS_SQL['v_hour']}) z WHERE substr(md5(CAST(x0 AS VARCHAR)), 1, 4) < '4000') c ON x0 >= l0 AND x0 < r0 GROUP BY r.q")
add("scan_range_sum", lambda s, d: baselines.scan_range_sum(load(s, d, "v_hour"), 1, ranges_1d(s)), RANGE_SQL)
BOXES_SQL = "SELECT r AS q, r % 5 AS l0, r % 5 + 1 + r % 3 AS r0, r % 4 AS l1, r % 4 + 2 AS r1, r * 17 % 1500 AS l2, r * 17 % 1500 + 10 + r * 9 AS r2 FROM range(100) t(r)"
BOX_VALUE_SQL = f"SELECT r.q AS q, CAST(coalesce(sum(c.v), 0) AS DOUBLE) AS value FROM ({BOXES_SQL}) r LEFT JOIN ({CELLS_SQL['c_3d_month']}) c ON x0 >= l0 AND x0 < r0 AND x1 >= l1 AND x1 < r1 AND x2 >= l2 AND x2 < r2 GROUP BY r.q"


def boxes(spark: SparkSession) -> DataFrame:
    return spark.range(100).selectExpr("id AS q", "id % 5 AS l0", "id % 5 + 1 + id % 3 AS r0", "id % 4 AS l1", "id % 4 + 2 AS r1", "id * 17 % 1500 AS l2", "id * 17 % 1500 + 10 + id * 9 AS r2")


add("range_sum_3d", lambda s, d: query.range_sum(bulk.transform(load(s, d, "c_3d_month"), SPECS["c_3d_month"], 3), SPECS["c_3d_month"], boxes(s)), BOX_VALUE_SQL)
NEED_SQL = f"""
SELECT r.q AS q, t.lev0 AS lev0, t.pos0 AS pos0, t.val AS val, CASE WHEN t.lev0 < 0 THEN r0 - l0 ELSE (greatest(least(r0, (2 * t.pos0 + 1) << CAST(t.lev0 - 1 AS INTEGER)) - greatest(l0, t.pos0 << CAST(t.lev0 AS INTEGER)), 0) - greatest(least(r0, (t.pos0 + 1) << CAST(t.lev0 AS INTEGER)) - greatest(l0, (2 * t.pos0 + 1) << CAST(t.lev0 - 1 AS INTEGER)), 0)) END / pow(2, abs(t.lev0)) AS w
FROM ({RANGES_SQL}) r CROSS JOIN ({T['v_hour']}) t"""
add(
    "range_sum_progressive",
    lambda s, d: query.range_sum_progressive(hour(s, d), HOUR, ranges_1d(s)).withColumn("value", F.round("value", 6)),
    f"SELECT q, row_number() OVER w AS step, round(sum(val * w0) OVER (w ROWS UNBOUNDED PRECEDING), 6) AS value FROM (SELECT q, lev0, pos0, val, w AS w0 FROM ({NEED_SQL}) n WHERE w <> 0) z WINDOW w AS (PARTITION BY q ORDER BY lev0 < 0 DESC, lev0 DESC, pos0)",
)

# --- selection ------------------------------------------------------------------------------------------------
NODES4 = [(2, 1), (3, 0), (3, 1), (2, 2)]
BOX4 = [(k << m, (k + 1) << m) for m, k in NODES4]
CUBE4 = [(2, 1), (2, 2), (2, 0), (2, 1)]
add("select_dyadic_standard", lambda s, d: select.dyadic(bulk.transform(load(s, d, "c_4d"), SPECS["c_4d"], 2), SPECS["c_4d"], NODES4), oracles.select_cells(CELLS_SQL["c_4d"], BOX4))
CUBE_SQL = oracles.select_cells(CELLS_SQL["c_4d"], [(k << m, (k + 1) << m) for m, k in CUBE4])
add("select_dyadic_cubic", lambda s, d: select.dyadic(bulk.transform(load(s, d, "c_4d"), CUBIC4, 2), CUBIC4, CUBE4), CUBE_SQL)
add("select_dyadic_hybrid", lambda s, d: select.dyadic(forms.hybrid(load(s, d, "c_3d_month"), HYBRID), HYBRID, [(2, 1), (3, 0), (6, 3)]), oracles.select_cells(CELLS_SQL["c_3d_month"], [(4, 8), (0, 8), (192, 256)]))
RANGE2 = [(100, 163), (1, 4)]
RANGE2_SQL = oracles.select_cells(CELLS_SQL["c_2d"], RANGE2)


def store_2d(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bulk.transform(load(spark, sf_dir, "c_2d"), SPECS["c_2d"], 3)


add("select_range", lambda s, d: select.box(store_2d(s, d), SPECS["c_2d"], RANGE2), RANGE2_SQL)
add("select_one_tile", lambda s, d: _one_tile(s, d), oracles.select_cells(CELLS_SQL["v_hour"], [(128, 136)]))
add("subtransform", lambda s, d: select.subtransform(store_2d(s, d), SPECS["c_2d"], [(5, 4), (2, 0)]), oracles.standard(f"SELECT x0 - 128 AS x0, x1, v FROM ({CELLS_SQL['c_2d']}) q WHERE x0 >= 128 AND x0 < 160 AND x1 < 4", CubeSpec.of(5, 2)))
add("baseline_select_full", lambda s, d: baselines.select_full(bulk.transform(load(s, d, "c_4d"), SPECS["c_4d"], 2), SPECS["c_4d"], BOX4, 2), oracles.select_cells(CELLS_SQL["c_4d"], BOX4))
add("select_range_cubic", lambda s, d: select.box(bulk.transform(load(s, d, "c_4d"), CUBIC4, 2), CUBIC4, [(3, 9), (1, 16), (5, 7), (0, 3)]), oracles.select_cells(CELLS_SQL["c_4d"], [(3, 9), (1, 16), (5, 7), (0, 3)]))
add("select_range_hybrid", lambda s, d: select.box(forms.hybrid(load(s, d, "c_3d_month"), HYBRID), HYBRID, [(1, 7), (0, 3), (500, 1203)]), oracles.select_cells(CELLS_SQL["c_3d_month"], [(1, 7), (0, 3), (500, 1203)]))
add("baseline_select_pointwise", lambda s, d: baselines.select_pointwise(store_2d(s, d), SPECS["c_2d"], RANGE2), RANGE2_SQL)
add("baseline_select_contribution", lambda s, d: baselines.select_contribution(bulk.transform(load(s, d, "c_4d"), CUBIC4, 2), CUBIC4, [(k << m, (k + 1) << m) for m, k in CUBE4]), CUBE_SQL)


def _one_tile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The cells of leaf tile 16 out of its own eight values."""
    tiled_rows = tiles.with_tile_totals(load(spark, sf_dir, "v_hour"), HOUR)
    inside = tiled_rows.where(((F.col("lev0") == -3) & (F.col("pos0") == 16)) | ((F.col("lev0") > 0) & (F.col("lev0") <= 3) & (address.shr(F.col("pos0"), F.lit(3) - F.col("lev0")) == 16)))
    local = inside.select("lev0", F.when(F.col("lev0") > 0, shiftsplit.unshift(F.col("lev0"), F.col("pos0"), F.lit(16), 3)).otherwise(0).cast("bigint").alias("pos0"), "val")
    return select.inverse(local, CubeSpec.of(3)).withColumn("x0", F.col("x0") + 128)
