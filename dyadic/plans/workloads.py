"""The experiment workloads on the given tables: counters over occupied chunks, and counts taken while the methods run; SQL counts by enumeration."""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf
from pyspark.sql.types import DoubleType

from dyadic.functions.address import shl, shr
from dyadic.operators import baselines, bulk, forms, query, select, tiles
from dyadic.operators.cells import build, by_hour, by_mod, extent
from dyadic.plans import accuracy, cost, oracles
from dyadic.plans.core_queries import CUBIC4, HOUR, NEED_SQL, RANGES_SQL, WEEKS_SQL, YEAR, T, hour, ranges_1d, weeks
from dyadic.plans.fixtures import CELLS_SQL, SPECS, load, table
from dyadic.plans.spec import CubeSpec
from dyadic.sources.shared import written
from dyadic.streaming.synopsis import CrestSynopsis, HybridSynopsis, StandardSynopsis, arrivals_of, hybrid_of, operations_per_arrival, standard_of

QUERIES: dict = {}
SQL: dict[str, str] = {}


def add(key: str, fn, sql: str | None = None) -> None:
    QUERIES[key] = fn
    if sql:
        SQL[key] = sql


C4 = SPECS["c_4d"]
_ROW = [("method", "string"), ("form", "string"), ("n", "int"), ("m", "int"), ("b", "int"), ("d", "int"), ("unit", "string"), ("reads", "bigint"), ("writes", "bigint"), ("total", "bigint")]


def w1(spark: SparkSession, sf_dir: str, ms: tuple[int, ...] = (1, 2, 3, 4), b: int = 2) -> DataFrame:
    """Transform cost against memory, 4-d: chunked standard and cubic, z-ordered cubic, pass-based; coefficients and blocks."""
    cells = load(spark, sf_dir, "c_4d").select("x0", "x1", "x2", "x3")
    return cost.bulk_rows(cells, C4, list(ms), b, "coefficient").unionByName(cost.bulk_rows(cells, C4, list(ms), b, "block"))


def w2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same against tile size, chunks of 8 a side."""
    cells = load(spark, sf_dir, "c_4d").select("x0", "x1", "x2", "x3")
    out = None
    for b in (1, 2, 3):
        rows = cost.bulk_rows(cells, C4, [3], b, "block")
        out = rows if out is None else out.unionByName(rows)
    return out


def _chunks_sql(m: int) -> str:
    return f"SELECT DISTINCT x0 >> {m} AS k0, x1 >> {m} AS k1, x2 >> {m} AS k2, x3 >> {m} AS k3 FROM ({CELLS_SQL['c_4d']}) q"


def _tile_list(n: int, m: int, b: int) -> list[tuple[int, int]]:
    """(band, tiles) of a chunk's sub-tree and path, by enumeration of its nodes."""
    seen: dict[int, set] = {}
    for lev in range(1, n + 1):
        band = (lev - 1) // b
        for pos in range(1 << max(0, m - lev)):
            seen.setdefault(band, set()).add(pos >> max(0, min((band + 1) * b, m) - lev) if lev <= m else 0)
    return [(band, len(s)) for band, s in sorted(seen.items())]


def _enumerated(form: str, d: int, n: int, m: int, b: int) -> int:
    """Tiles a chunk touches, counted node by node."""
    per = _tile_list(n, m, b)
    if form == "standard":
        return sum(t for _, t in per) ** d
    return sum(t**d for _, t in per)


def bulk_sql(ms: tuple[int, ...], bs: tuple[int, ...], units: tuple[str, ...]) -> str:
    n, d = 4, 4
    parts = []
    for b in bs:
        for unit in units:
            for m in ms:
                for form in ("standard", "cubic"):
                    if unit == "coefficient":
                        own = (2**m - 1 + n - m + 1) ** d if form == "standard" else (2 ** (d * m) - 1) + (2**d - 1) * (n - m) + 1
                    else:
                        own = _enumerated(form, d, n, m, b)
                    parts.append(f"SELECT 'chunked' AS method, '{form}' AS form, {m} AS m, {b} AS b, '{unit}' AS unit, count(*) * {own} AS t FROM ({_chunks_sql(m)}) k")
                nodes = " UNION ALL ".join([f"SELECT {lev} AS lev, k0 >> {lev - m} AS a, k1 >> {lev - m} AS b1, k2 >> {lev - m} AS c, k3 >> {lev - m} AS e FROM ({_chunks_sql(m)}) k" for lev in range(m + 1, n + 1)] or ["SELECT 0 AS lev, 0 AS a, 0 AS b1, 0 AS c, 0 AS e WHERE false"])
                if unit == "coefficient":
                    parts.append(f"SELECT 'zorder', 'cubic', {m}, {b}, '{unit}', (SELECT count(*) * {2 ** (d * m) - 1} FROM ({_chunks_sql(m)}) k) + (SELECT count(*) * {2**d - 1} + 1 FROM (SELECT DISTINCT * FROM ({nodes}) u) v)")
                    parts.append(f"SELECT 'multipass', 'standard', {m}, {b}, '{unit}', count(*) * {2 ** (d * m) * -(-n // m)} FROM ({_chunks_sql(m)}) k")
                else:
                    cells = []
                    for lev in range(1, n + 1):
                        band = (lev - 1) // b
                        shift = (band + 1) * b - lev
                        step = max(0, m - lev)
                        kids = " ".join(f"CROSS JOIN (SELECT unnest(range({1 << step})) AS j{i}) u{i}" for i in range(d)) if lev <= m else ""
                        pos = [f"(((k{i} << {step}) + j{i}) >> {shift})" if lev <= m else f"((k{i} >> {lev - m}) >> {shift})" for i in range(d)]
                        cells.append(f"SELECT {band} AS band, {pos[0]} AS a, {pos[1]} AS b1, {pos[2]} AS c, {pos[3]} AS e FROM ({_chunks_sql(m)}) k {kids}")
                    parts.append(f"SELECT 'zorder', 'cubic', {m}, {b}, '{unit}', count(*) FROM (SELECT DISTINCT * FROM ({' UNION ALL '.join(cells)}) u) v")
                    parts.append(f"SELECT 'multipass', 'standard', {m}, {b}, '{unit}', count(*) * {-(-n // m)} FROM ({_chunks_sql(b)}) k")
    return f"SELECT method, form, {n} AS n, m, b, {d} AS d, unit, t AS reads, t AS writes, 2 * t AS total FROM ({' UNION ALL '.join(parts)}) z"


add("w1_memory_sweep", w1, bulk_sql((1, 2, 3, 4), (2,), ("coefficient", "block")))
add("w2_tile_sweep", w2, bulk_sql((3,), (1, 2, 3), ("block",)))
add("cost_bulk_coefficients", lambda s, d: cost.bulk_rows(load(s, d, "c_4d").select("x0", "x1", "x2", "x3"), C4, [2, 3], 2, "coefficient"), bulk_sql((2, 3), (2,), ("coefficient",)))
add("cost_bulk_blocks", lambda s, d: cost.bulk_rows(load(s, d, "c_4d").select("x0", "x1", "x2", "x3"), C4, [2, 3], 2, "block"), bulk_sql((2, 3), (2,), ("block",)))


def w3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Monthly appends of 8 x 8 x 32 cubes, month by month as the table has them: new cells, blocks that the month's chunk
    touches, expansions and what they move, in a positional layout and a leaf-anchored one. ``append_months`` runs the appends."""
    months = load(spark, sf_dir, "c_3d_month").groupBy(shr(F.col("x2"), 5).alias("month")).agg(F.count("*").alias("cells"))
    trees = cost.frame(spark, [(b, bits, _tree_tiles(b, 3) ** 2, _tree_tiles(b, bits - 1)) for b in (0, 1, 2, 3) for bits in range(5, 40)], [("b", "int"), ("bits", "int"), ("space", "bigint"), ("smaller", "bigint")])
    bits = F.length(F.bin("month")).cast("int")
    base = months.withColumn("bits", F.when(F.col("month") == 0, 5).otherwise(5 + bits).cast("int")).withColumn("b", F.explode(F.array(*map(F.lit, (0, 1, 2, 3)))))
    node = base.withColumn("lev", F.explode(F.sequence(F.lit(1), F.col("bits"))))
    first, last = shr(shl(F.col("month"), 5), F.col("lev")), shr(shl(F.col("month") + 1, 5) - 1, F.col("lev"))
    node = node.withColumn("pos", F.explode(F.sequence(first, last)))
    band = F.floor((F.col("lev") - 1) / F.greatest("b", F.lit(1))).cast("int")
    tile = F.when(F.col("b") == 0, F.struct(F.col("lev").alias("band"), "pos")).otherwise(F.struct(band.alias("band"), shr(F.col("pos"), (band + 1) * F.col("b") - F.col("lev")).alias("pos")))
    touched = node.groupBy("b", "month", "bits", "cells").agg(F.countDistinct(tile).alias("n"))
    order = Window.partitionBy("b").orderBy("month")
    rows = touched.join(F.broadcast(trees), ["b", "bits"]).withColumn("expanded", F.coalesce(F.col("bits") > F.lag("bits").over(order), F.lit(False)))
    rows = rows.withColumn("blocks", (F.col("n") + F.when(F.col("b") == 0, 1).otherwise(0)) * F.col("space"))
    moved = lambda c: F.when(F.col("expanded"), c).otherwise(0).cast("bigint")
    return rows.select("b", "month", "cells", "bits", "expanded", "blocks", moved(F.col("space") * F.col("smaller")).alias("positional_move"), moved(F.col("space")).alias("leaf_move"), F.sum("blocks").over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow)).alias("cumulative"))


def _tree_tiles(b: int, bits: int) -> int:
    """Tiles of a full tree of 2^bits cells (its root total in the top tile)."""
    if b == 0:
        return 1 << bits
    return sum(1 << max(0, bits - (band + 1) * b) for band in range(max(1, -(-bits // b))))


add(
    "w3_append_io",
    w3,
    f"""
WITH b AS (SELECT unnest([0, 1, 2, 3]) AS b), k AS (SELECT x2 >> 5 AS month, count(*) AS cells FROM ({CELLS_SQL['c_3d_month']}) q GROUP BY ALL),
g AS (SELECT b, month, cells, 5 + CAST(ceil(log2(month + 1)) AS INTEGER) AS bits FROM b, k),
e AS (SELECT *, coalesce(bits > lag(bits) OVER (PARTITION BY b ORDER BY month), false) AS expanded FROM g),
lev AS (SELECT g.*, unnest(range(1, bits + 1)) AS lev FROM g),
pos AS (SELECT *, unnest(range((month << 5) >> CAST(lev AS INTEGER), ((((month + 1) << 5) - 1) >> CAST(lev AS INTEGER)) + 1)) AS pos FROM lev),
t AS (SELECT b, month, CASE WHEN b = 0 THEN count(DISTINCT (lev, pos)) + 1 ELSE count(DISTINCT ((lev - 1) // greatest(b, 1), pos >> CAST(((lev - 1) // greatest(b, 1) + 1) * b - lev AS INTEGER))) FILTER (b > 0) END AS n
      FROM (SELECT b, month, lev, pos FROM pos WHERE b > 0 UNION ALL SELECT b, month, lev, pos FROM pos WHERE b = 0) u GROUP BY b, month),
full_tree AS (SELECT b, bits, CAST(sum(1 << CAST(greatest(0, bits - (band + 1) * b) AS INTEGER)) AS BIGINT) AS n FROM (SELECT b, bits, unnest(range(greatest(1, CAST(ceil(bits / greatest(b, 1)) AS INTEGER)))) AS band FROM b, (SELECT unnest(range(1, 13)) AS bits) z WHERE b > 0) y GROUP BY b, bits UNION ALL SELECT 0, bits, 1 << CAST(bits AS INTEGER) FROM (SELECT unnest(range(1, 13)) AS bits) z),
s AS (SELECT b, n * n AS space FROM full_tree WHERE bits = 3)
SELECT g.b AS b, g.month AS month, g.cells AS cells, g.bits AS bits, expanded, s.space * t.n AS blocks, CASE WHEN expanded THEN s.space * f.n ELSE 0 END AS positional_move, CASE WHEN expanded THEN s.space ELSE 0 END AS leaf_move,
       CAST(sum(s.space * t.n) OVER (PARTITION BY g.b ORDER BY g.month) AS BIGINT) AS cumulative
FROM e g JOIN t ON g.b = t.b AND g.month = t.month JOIN s ON g.b = s.b LEFT JOIN full_tree f ON f.b = g.b AND f.bits = g.bits - 1
""",
)
add("cost_append_blocks", lambda s, d: w3(s, d).groupBy("b").agg(F.sum("blocks").alias("blocks"), F.sum("positional_move").alias("positional_move"), F.sum("leaf_move").alias("leaf_move")), f"SELECT b, CAST(sum(blocks) AS BIGINT) AS blocks, CAST(sum(positional_move) AS BIGINT) AS positional_move, CAST(sum(leaf_move) AS BIGINT) AS leaf_move FROM ({SQL['w3_append_io']}) z GROUP BY b")


def w4(spark: SparkSession, sf_dir: str, n: int = 16) -> DataFrame:
    """Stream maintenance on the minutes of the events: a synopsis of 40 KB run with each buffer, its coefficient operations
    counted, and what they save against the extra buffer; terms of 8 and of 16 bytes."""
    settings = cost.frame(spark, [(b,) for b in range(11)], [("b", "int")])
    ticks = load(spark, sf_dir, "v_minute").crossJoin(F.broadcast(settings))

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        b = int(key[0])
        items = int(pdf["x0"].max()) + 1
        dense = np.zeros(items, np.int64)
        dense[pdf["x0"].to_numpy()] = pdf["v"].to_numpy()
        s = CrestSynopsis(40960 // 8, b, n)
        s.extend(dense.tolist())
        s.finish()
        return pd.DataFrame([(b, items, s.operations)], columns=["b", "items", "operations"])

    ran = written(ticks.groupBy("b").applyInPandas(run, "b int, items bigint, operations bigint"), "tradeoff")
    alone = ran.where("b = 0").select((F.col("operations") / F.col("items")).alias("alone"))
    rows = ran.crossJoin(F.broadcast(alone)).withColumn("term_bytes", F.explode(F.array(F.lit(8), F.lit(16))))
    each, k, buffer = F.col("operations") / F.col("items"), F.floor(F.lit(40960) / F.col("term_bytes")), shl(1, F.col("b"))
    return rows.select("term_bytes", buffer.cast("int").alias("buffer"), "items", "operations", F.round(each, 6).alias("per_item"), F.round(100 * (1 - each / F.col("alone")), 6).alias("saving"), F.round(100 * buffer / k, 6).alias("buffer_share"), (k + buffer + n - F.col("b")).cast("bigint").alias("memory"))


_ITEMS = f"(SELECT max(x0) + 1 FROM ({CELLS_SQL['v_minute']}) q)"
_OPS = f"CAST(ceil({_ITEMS} / CAST(1 << b AS DOUBLE)) AS BIGINT) * ((1 << b) - 1 + 16 - b + 1)"
add("w4_stream_tradeoff", w4, f"SELECT t AS term_bytes, CAST(1 << b AS INTEGER) AS buffer, {_ITEMS} AS items, {_OPS} AS operations, round({_OPS} / CAST({_ITEMS} AS DOUBLE), 6) AS per_item, round(100 * (1 - {_OPS} / CAST({_ITEMS} AS DOUBLE) / 17), 6) AS saving, round(100.0 * (1 << b) / (40960 // t), 6) AS buffer_share, 40960 // t + (1 << b) + 16 - b AS memory FROM (SELECT unnest([8, 16]) AS t) x, (SELECT CAST(unnest(range(11)) AS INTEGER) AS b) y")


def w4_3d(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 3-d stream of the months in both forms and with buffers of 1, 2, 4 and 8 a side: arrivals and operations, operations
    a value, and the coefficients kept beside K terms and the buffer when the stream ends."""
    settings = cost.frame(spark, [(form, m) for form in ("hybrid", "standard") for m in range(4)], [("form", "string"), ("m", "int")])
    cells = load(spark, sf_dir, "c_3d_month").crossJoin(F.broadcast(settings))

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        form, m = key[0], int(key[1])
        s = (hybrid_of if form == "hybrid" else standard_of)(pdf, 1024, 3, 3, m)
        arrivals = len((pdf[["x0", "x1", "x2"]] // (1 << m)).drop_duplicates())
        operations = arrivals * operations_per_arrival(form, 3, 3, 12, m)
        return pd.DataFrame([(form, 1 << m, arrivals, operations, round(operations / (arrivals << 3 * m), 6), s.state())], columns=["form", "side", "arrivals", "operations", "per_item", "state"])

    return cells.groupBy("form", "m").applyInPandas(run, "form string, side int, arrivals bigint, operations bigint, per_item double, state bigint")


def _w4_3d_sql() -> str:
    parts, cubes = [], f"(SELECT (max(x2) >> 3) + 1 FROM ({CELLS_SQL['c_3d_month']}) q)"
    for m in range(4):
        arrivals = f"(SELECT count(*) FROM (SELECT DISTINCT x0 >> {m}, x1 >> {m}, x2 >> {m} FROM ({CELLS_SQL['c_3d_month']}) q) c)"
        for form, each, state in (("hybrid", (1 << 3 * m) - 1 + 7 * (3 - m) + 10, f"{7 * (3 - m)} + CAST(bit_count({cubes}) AS BIGINT)"), ("standard", ((1 << m) - 1 + 4 - m) ** 2 * ((1 << m) - 1 + 13 - m), f"64 * CAST(bit_count({cubes} << {3 - m}) AS BIGINT)")):
            parts.append(f"SELECT '{form}' AS form, CAST({1 << m} AS INTEGER) AS side, {arrivals} AS arrivals, {arrivals} * {each} AS operations, round({each} / {float(1 << 3 * m)}, 6) AS per_item, CAST({state} AS BIGINT) AS state")
    return " UNION ALL ".join(parts)


add("w4_stream_3d", w4_3d, _w4_3d_sql())
add("cost_stream_per_item", lambda s, d: w4(s, d).where("term_bytes = 8").select("buffer", "per_item"), f"SELECT buffer, per_item FROM ({SQL['w4_stream_tradeoff']}) z WHERE term_bytes = 8")
add("cost_stream_memory", lambda s, d: w4_3d(s, d).select("form", "side", "state"), f"SELECT form, side, state FROM ({SQL['w4_stream_3d']}) z")
add("cost_footprint", lambda s, d: w4(s, d).select("term_bytes", "buffer", (F.col("memory") * F.col("term_bytes")).alias("bytes")), f"SELECT term_bytes, buffer, memory * term_bytes AS bytes FROM ({SQL['w4_stream_tradeoff']}) z")
_CUBES = [("v_hour", 1, 10), ("c_2d_sq", 2, 4), ("c_3d_sq", 3, 3), ("c_4d", 4, 4)]
_GRID = [(name, d, n, m, b) for name, d, n in _CUBES for m in (1, 2) for b in (1, 2)]


def w9(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counters over the occupied chunks of four cubes against the closed forms for dense ones."""
    out = None
    for name, d, n in _CUBES:
        cells = load(spark, sf_dir, name)
        for m in (1, 2):
            rows = []
            for b in (1, 2):
                for form in ("standard", "cubic"):
                    counts = {"coefficient": sum(cost.shift_split_counts(form, d, n, m)), "block": sum(cost.tile_counts(form, d, n, m, b))}
                    rows += [(name, d, n, m, b, form, unit, per, round(cost.predict(f"bulk_{form}_{unit}s", n, m, b, d), 4)) for unit, per in counts.items()]
            grid = cost.frame(spark, rows, [("cube", "string"), ("d", "int"), ("n", "int"), ("m", "int"), ("b", "int"), ("form", "string"), ("unit", "string"), ("per_chunk", "bigint"), ("predicted", "double")])
            some = cost.occupied(cells, SPECS[name], m).agg(F.count("*").alias("chunks")).join(F.broadcast(grid))
            out = some if out is None else out.unionByName(some)
    counted = out.withColumn("counted", F.col("chunks") * F.col("per_chunk"))
    return counted.select("cube", "d", "n", "m", "b", "form", "unit", "chunks", "counted", "predicted", F.round(F.col("counted") / F.col("predicted"), 4).alias("ratio"))


def _w9_sql() -> str:
    """The counted side by enumeration of nodes, the predicted one by DuckDB's own arithmetic."""
    parts = []
    for name, d, n, m, b in _GRID:
        nm, dd = n - m, 2**d
        chunks = f"(SELECT count(*) FROM (SELECT DISTINCT {', '.join(f'x{i} >> {m}' for i in range(d))} FROM ({CELLS_SQL[name]}) q) c)"
        for form in ("standard", "cubic"):
            coefficients = (2**m + nm) ** d if form == "standard" else 2 ** (d * m) - 1 + (dd - 1) * nm + 1
            log = f"({nm} / {b}.0)"
            predicted = {
                ("standard", "coefficient"): f"pow(pow(2, {n}) + pow(2, {nm}) * {nm}, {d})",
                ("cubic", "coefficient"): f"pow(2, {n * d}) + {dd - 1} * pow(2, {nm * d}) * {nm}",
                ("standard", "block"): f"pow(pow(2, {n - b}) + pow(2, {nm}) * {log}, {d})",
                ("cubic", "block"): f"pow(2, {(n - b) * d}) + {dd - 1} * pow(2, {nm * d}) * {log}",
            }
            for unit, own in (("coefficient", coefficients), ("block", _enumerated(form, d, n, m, b))):
                parts.append(f"SELECT '{name}' AS cube, {d} AS d, {n} AS n, {m} AS m, {b} AS b, '{form}' AS form, '{unit}' AS unit, {chunks} AS chunks, {own} AS own, {predicted[form, unit]} AS p")
    return f"SELECT cube, d, n, m, b, form, unit, chunks, CAST(chunks * own AS BIGINT) AS counted, round(p, 4) AS predicted, round(chunks * own / round(p, 4), 4) AS ratio FROM ({' UNION ALL '.join(parts)}) z"


add("w9_tables", w9, _w9_sql())
_CHUNKS3 = lambda sql, m: f"WITH q AS (SELECT * FROM ({sql}) c WHERE x0 IS NOT NULL AND x1 IS NOT NULL AND x2 IS NOT NULL), k AS (SELECT 1 AS d, count(DISTINCT x0 >> {m}) AS chunks FROM q UNION ALL SELECT 2, count(DISTINCT (x0 >> {m}, x1 >> {m})) FROM q UNION ALL SELECT 3, count(DISTINCT (x0 >> {m}, x1 >> {m}, x2 >> {m})) FROM q)"


def shift_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Coefficients that the occupied chunks of 4 a side of the 4-d cube's first 1, 2 and 3 dimensions shift and split."""
    chunks = cost.occupied(load(spark, sf_dir, "c_4d"), CubeSpec.of(4, 4, 4), 2)
    return cost.touched(chunks, [(form, d, *cost.shift_split_counts(form, d, 4, 2)) for form in ("standard", "cubic") for d in (1, 2, 3)])


add("cost_shift_split", shift_split, f"{_CHUNKS3(CELLS_SQL['c_4d'].replace('GROUP BY', 'WHERE l_quantity IS NOT NULL GROUP BY'), 2)} " + " UNION ALL ".join(f"SELECT '{form}' AS form, d, chunks, chunks * {sh} AS shift, chunks * {sp} AS split FROM k WHERE d = {dd}" for form in ("standard", "cubic") for dd in (1, 2, 3) for sh, sp in [((3**dd, 6**dd - 3**dd) if form == "standard" else (4**dd - 1, (2**dd - 1) * 2 + 1))]))
# tiles of chunk 0 of level 4 in a domain of 2^10, tiles of height 3, node by node
_NODES = "nodes AS (SELECT lev, pos, (lev - 1) // 3 AS band, pos >> CAST(((lev - 1) // 3 + 1) * 3 - lev AS INTEGER) AS tpos FROM (SELECT lev, unnest(range(CASE WHEN lev <= 4 THEN 1 << CAST(4 - lev AS INTEGER) ELSE 1 END)) AS pos FROM (SELECT unnest(range(1, 11)) AS lev) l) p), per AS (SELECT band, count(DISTINCT tpos) FILTER (lev <= 4) AS own, count(DISTINCT tpos) AS every FROM nodes GROUP BY band), one AS (SELECT sum(own) AS own, sum(every) AS every FROM per)"
_CUBE10 = "SELECT date_diff('hour', TIMESTAMP '2024-01-01', ts) AS x0, user_id % 1024 AS x1, event_id % 1024 AS x2 FROM events"


def shift_split_tiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tiles that the occupied chunks of 16 a side touch, in 1, 2 and 3 dimensions of 1024: the events by hour, user and number."""
    events = build(table(spark, sf_dir, "events"), [by_hour("ts", "2024-01-01"), by_mod("user_id", 1024), by_mod("event_id", 1024)], F.lit(1).cast("bigint"))
    return cost.touched(cost.occupied(events, CubeSpec.of(10, 10, 10), 4), [(form, d, *cost.tile_counts(form, d, 10, 4, 3)) for form in ("standard", "cubic") for d in (1, 2, 3)])


add("cost_shift_split_tiles", shift_split_tiles, f"{_CHUNKS3(_CUBE10, 4)}, {_NODES} " + " UNION ALL ".join(f"SELECT 'standard' AS form, d, chunks, CAST(chunks * pow(own, {dd}) AS BIGINT) AS shift, CAST(chunks * (pow(every, {dd}) - pow(own, {dd})) AS BIGINT) AS split FROM one, k WHERE d = {dd} UNION ALL SELECT 'cubic', any_value(d), any_value(chunks), CAST(any_value(chunks) * sum(CASE WHEN own > 0 THEN pow(own, {dd}) ELSE 0 END) AS BIGINT), any_value(chunks) * count(*) FILTER (own = 0) FROM per, k WHERE d = {dd}" for dd in (1, 2, 3)))
_PREDICTED = {
    "bulk_standard_coefficients": "pow(N + NM * (n - 4), 2)", "bulk_standard_blocks": "pow(N / 4 + NM * L, 2)", "bulk_cubic_coefficients": "pow(N, 2) + 3 * pow(NM, 2) * (n - 4)", "bulk_cubic_blocks": "pow(N / 4, 2) + 3 * pow(NM, 2) * L",
    "bulk_zorder_coefficients": "pow(N, 2)", "bulk_zorder_blocks": "pow(N / 4, 2)", "multipass_coefficients": "pow(N, 2) * n / 4.0", "expansion": "pow(N, 2)", "append_chunk": "pow(16 + n - 4, 2)",
    "select_standard": "pow(16 + n - 4, 2)", "select_cubic": "256 + 3 * (n - 4)", "shift_tiles": "pow(4, 2)", "split_tiles_standard": "pow(4 + L, 2) - pow(4, 2)", "split_tiles_cubic": "3 * L",
}


@pandas_udf(DoubleType())
def _predicted(method: pd.Series, n: pd.Series) -> pd.Series:
    return pd.Series([cost.predict(m, int(k), 4, 2, 2) for m, k in zip(method, n, strict=True)], dtype=float)


def predictions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Closed forms for a dense square as wide as the events by hour and type need, chunks of 16 and tiles of 4 a side."""
    sides = extent(load(spark, sf_dir, "c_2d"), 2).agg(F.max("bits").alias("n"))
    methods = cost.frame(spark, [(m,) for m in cost.METHODS], [("method", "string")])
    return sides.crossJoin(methods).select("method", _predicted("method", "n").alias("value"))


_SIDES = f"SELECT CAST(ceil(log2(coalesce(greatest(max(x0), max(x1)), 0) + 1)) AS INTEGER) AS bits FROM ({CELLS_SQL['c_2d']}) q"
add("cost_predictions", predictions, f"WITH s AS (SELECT bits AS n, pow(2, bits) AS big, pow(2, bits - 4) AS NM, (bits - 4) / 2.0 AS L FROM ({_SIDES}) z) " + " UNION ALL ".join(f"SELECT '{m}' AS method, CAST({re.sub(r'\bN\b', 'big', e)} AS DOUBLE) AS value FROM s" for m, e in _PREDICTED.items()))


def w10(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Memory of standard and hybrid synopses of the months' stream as time grows: the most that either has kept by 2^t ticks, with 100 terms and buffers of 4 a side."""
    cells = load(spark, sf_dir, "c_3d_month").withColumn("series", F.lit("lineitem"))

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        hybrid, standard = HybridSynopsis(100, 3, 3, 2), StandardSynopsis(100, 3, 3, 2)
        chunks: dict[int, list] = {}
        for cube, at, chunk in arrivals_of(pdf, 3, 3, 2):
            chunks.setdefault(cube, []).append((at, chunk))
        kept, most = [], [0, 0]
        for cube in range((int(pdf["x2"].max()) >> 3) + 1):
            slab = np.zeros((8, 8, 8), np.int64)
            for at, chunk in chunks.get(cube, []):
                hybrid.extend(cube, at, chunk)
                slab[tuple(slice(4 * k, 4 * k + 4) for k in at)] = chunk
            for half in (slab[..., :4], slab[..., 4:]):
                most[0] = max(most[0], standard.state())
                standard.extend(half)
            most[1] = max(most[1], hybrid.state())
            hybrid.finish()
            hybrid.time.to(cube + 1)
            if cube + 1 >= 8 and (cube + 1) & cube == 0:
                kept.append(((cube + 1).bit_length() + 2, 164 + most[0], 164 + most[1]))
        return pd.DataFrame(kept, columns=["t", "standard", "hybrid"])

    return cells.groupBy("series").applyInPandas(run, "t int, standard bigint, hybrid bigint")


add("w10_stream_memory", w10, f"SELECT CAST(t AS INTEGER) AS t, 100 + 64 + 64 * (t - 2) AS standard, 100 + 64 + 7 + t - 3 AS hybrid FROM range(6, 13) u(t) WHERE (1 << CAST(t AS INTEGER)) <= 8 * ((SELECT max(x2) >> 3 FROM ({CELLS_SQL['c_3d_month']}) q) + 1)")


def w5(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Embedding the first 2^m hours in a year of hours: coefficients made, their bound, and the year's cells."""
    cells, out = load(spark, sf_dir, "v_hour"), None
    for m in range(8):
        chunk = cells.where(F.col("x0") < 1 << m).withColumn("x0", F.col("x0") + 4096)
        row = bulk.embed(chunk, YEAR, m).agg(F.count("*").alias("embedded")).select(F.lit(m).alias("m"), "embedded", F.lit((1 << m) + 14 - m).cast("bigint").alias("bound"), F.lit(1 << 14).cast("bigint").alias("whole"))
        out = row if out is None else out.unionByName(row)
    return out


add("w5_embed", w5, " UNION ALL ".join(f"SELECT {m} AS m, count(*) AS embedded, CAST({(1 << m) + 14 - m} AS BIGINT) AS bound, CAST(16384 AS BIGINT) AS whole FROM ({oracles.standard(f'SELECT x0 + 4096 AS x0, v FROM ({CELLS_SQL["v_hour"]}) q WHERE x0 < {1 << m}', YEAR)}) t" for m in range(8)))


def w6(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Late rows of one event type: coefficient touches of value-at-a-time and of chunked updates."""
    cells = load(spark, sf_dir, "c_2d").where("x1 = 0").select("x0")
    out = None
    for m in (2, 4, 6):
        rows = cells.agg(F.lit(m).alias("m"), (F.count("*") * 11).alias("each"), (F.countDistinct(F.expr(f"shiftright(x0, {m})")) * ((1 << m) - 1 + 10 - m + 1)).cast("bigint").alias("chunked"))
        out = rows if out is None else out.unionByName(rows)
    return out


add("w6_update", w6, " UNION ALL ".join(f"SELECT {m} AS m, count(*) * 11 AS each, count(DISTINCT x0 >> {m}) * {2**m + 10 - m} AS chunked FROM ({CELLS_SQL['c_2d']}) q WHERE x1 = 0" for m in (2, 4, 6)))


def w7(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Selection cost by side of the range in the 4-d cube: stored coefficients that the partial reconstruction reads in both
    forms, all that the full one reads, addresses that point queries look up, and the cells that come out."""
    cells = load(spark, sf_dir, "c_4d")
    standard, cubic = written(bulk.transform(cells, C4, 2), "store"), written(bulk.transform(cells, CUBIC4, 2), "store")
    out = None
    for m in range(5):
        boxes = [(8 >> m, (8 >> m) + 1)] * 4
        count = lambda df, name: df.agg(F.count("*").alias(name))
        row = count(select.touching(standard, C4, [m] * 4, boxes), "standard").join(count(select.touching(cubic, CUBIC4, [m] * 4, boxes), "cubic")).join(count(standard, "full")).join(count(select.dyadic(standard, C4, [(m, 8 >> m)] * 4), "cells"))
        row = row.select(F.lit(1 << m).alias("side"), "standard", "cubic", "full", F.lit((1 << 4 * m) * 5**4).cast("bigint").alias("pointwise"), "cells")
        out = row if out is None else out.unionByName(row)
    return out


def _w7_sql() -> str:
    parts = []
    for m in range(5):
        k = 8 >> m
        near = " AND ".join(f"(lev{i} < 0 OR (lev{i} <= {m} AND pos{i} >> CAST({m} - lev{i} AS INTEGER) = {k}) OR (lev{i} > {m} AND pos{i} = {k} >> CAST(lev{i} - {m} AS INTEGER)))" for i in range(4))
        cube = f"lev < 0 OR (lev <= {m} AND {' AND '.join(f'pos{i} >> CAST({m} - lev AS INTEGER) = {k}' for i in range(4))}) OR (lev > {m} AND {' AND '.join(f'pos{i} = {k} >> CAST(lev - {m} AS INTEGER)' for i in range(4))})"
        parts.append(f"SELECT CAST({1 << m} AS INTEGER) AS side, (SELECT count(*) FROM s WHERE {near}) AS standard, (SELECT count(*) FROM c WHERE {cube}) AS cubic, (SELECT count(*) FROM s) AS full, CAST({(1 << 4 * m) * 625} AS BIGINT) AS pointwise, (SELECT count(*) FROM ({oracles.select_cells(CELLS_SQL['c_4d'], [(k << m, (k + 1) << m)] * 4)}) x) AS cells")
    return f"WITH s AS MATERIALIZED (SELECT * FROM ({T['c_4d']}) t), c AS MATERIALIZED (SELECT * FROM ({T['cubic4']}) t) " + " UNION ALL ".join(parts)


add("w7_select_crossover", w7, _w7_sql())
add("cost_select", lambda s, d: w7(s, d).select("side", "standard", "cubic"), f"SELECT side, standard, cubic FROM ({SQL['w7_select_crossover']}) z")


def w8(spark: SparkSession, sf_dir: str, ranges: DataFrame | None = None) -> DataFrame:
    """Blocks of range sums on the hourly vector: tiled and in linear layout."""
    need = query.needed_ranges(ranges_1d(spark) if ranges is None else ranges, HOUR)
    tiled = tiles.assign(need, HOUR)
    both = tiles.linear_blocks(tiled, HOUR)
    return both.groupBy("q").agg(F.count("*").alias("coefs"), F.countDistinct("band0", "tpos0").alias("tiles"), F.countDistinct("block").alias("blocks"))


_BOUND = f"SELECT DISTINCT q, lev0, pos0 FROM (SELECT q, l0, r0, lev AS lev0, unnest([l0 >> CAST(lev AS INTEGER), (r0 - 1) >> CAST(lev AS INTEGER)]) AS pos0 FROM ({RANGES_SQL}) r, (SELECT unnest(range(1, 11)) AS lev) l) z WHERE greatest(least(r0, (2 * pos0 + 1) << CAST(lev0 - 1 AS INTEGER)) - greatest(l0, pos0 << CAST(lev0 AS INTEGER)), 0) <> greatest(least(r0, (pos0 + 1) << CAST(lev0 AS INTEGER)) - greatest(l0, (2 * pos0 + 1) << CAST(lev0 - 1 AS INTEGER)), 0) UNION ALL SELECT q, -10, 0 FROM ({RANGES_SQL}) r"
add("w8_query_blocks", w8, f"SELECT q, count(*) AS coefs, count(DISTINCT (CASE WHEN lev0 < 0 THEN 3 ELSE (lev0 - 1) // 3 END, CASE WHEN lev0 < 0 THEN 0 ELSE pos0 >> CAST(((lev0 - 1) // 3 + 1) * 3 - lev0 AS INTEGER) END)) AS tiles, count(DISTINCT CASE WHEN lev0 < 0 THEN 0 ELSE ((1 << CAST(10 - lev0 AS INTEGER)) + pos0) >> 3 END) AS blocks FROM ({_BOUND}) n GROUP BY q")
_WEEK_BLOCKS = SQL["w8_query_blocks"].replace(RANGES_SQL, WEEKS_SQL)
add("cost_range_sum", lambda s, d: w8(s, d, weeks(s, d)).select("q", "coefs"), f"SELECT q, coefs FROM ({_WEEK_BLOCKS}) z")
add("cost_utilisation", lambda s, d: w8(s, d, weeks(s, d)).select("q", F.round(F.col("coefs") / (F.col("tiles") * 8), 6).alias("share")), f"SELECT q, round(coefs / (tiles * 8.0), 6) AS share FROM ({_WEEK_BLOCKS}) z")


def point_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Coefficients of a point query, for each occupied cell of the events by hour and type."""
    points = load(spark, sf_dir, "c_2d").selectExpr("x0 * 8 + x1 AS q", "x0", "x1")
    return query.needed_standard(points, SPECS["c_2d"]).groupBy("q").agg(F.count("*").alias("coefs"))


# level 0 stands for the root's total
add("cost_point", point_cost, f"SELECT x0 * 8 + x1 AS q, count(DISTINCT (i, CASE WHEN i = 0 THEN 0 ELSE x0 >> CAST(i AS INTEGER) END, j, CASE WHEN j = 0 THEN 0 ELSE x1 >> CAST(j AS INTEGER) END)) AS coefs FROM ({CELLS_SQL['c_2d']}) c, range(11) a(i), range(4) b(j) WHERE x0 IS NOT NULL GROUP BY x0, x1")


def accuracy_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Squared error of the best K terms by Parseval."""
    store = hour(spark, sf_dir)
    out = None
    for k in (8, 64, 256):
        row = accuracy.sse(store, accuracy.topk(store, HOUR, k), HOUR).select(F.lit(k).alias("k"), F.round("sse", 4).alias("sse"))
        out = row if out is None else out.unionByName(row)
    return out


add("accuracy_topk", accuracy_rows, " UNION ALL ".join(f"SELECT {k} AS k, round(coalesce(sum(e), 0), 4) AS sse FROM (SELECT CAST(val AS DOUBLE) * val / pow(2, abs(lev0)) AS e FROM ({T['v_hour']}) t ORDER BY e DESC, lev0, pos0 OFFSET {k}) z" for k in (8, 64, 256)))
APPROX_SQL = f"WITH top AS (SELECT * FROM ({T['v_hour']}) t ORDER BY CAST(val AS DOUBLE) * val / pow(2, abs(lev0)) DESC, lev0, pos0 LIMIT 64) SELECT q, round(sum(val * w), 6) AS value FROM ({NEED_SQL.replace(f'({T["v_hour"]}) t', 'top t')}) n GROUP BY q"
add("range_sum_approx", lambda s, d: query.range_sum(accuracy.topk(hour(s, d), HOUR, 64), HOUR, ranges_1d(s)).withColumn("value", F.round("value", 6)), APPROX_SQL)


def exactness(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Greatest difference of each exact method's coefficients to the definition's, and of reconstructed cells to the cells."""
    cells, spec = load(spark, sf_dir, "c_2d"), SPECS["c_2d"]
    truth, key = written(forms.standard(cells, spec), "truth"), spec.coefficient_key()
    made = {"contributions": bulk.transform(cells, spec, 3), "cascade": bulk.transform(cells, spec, 2, "cascade"), "multipass": baselines.multipass(cells, spec, 3), "whole_array": baselines.whole_array(cells, spec)}
    out = accuracy.max_abs_diff(cells, select.inverse(truth, spec, 3), ["x0", "x1"], "v").select(F.lit("inverse").alias("method"), "diff")
    for name, coefs in made.items():
        out = out.unionByName(accuracy.max_abs_diff(truth, coefs, key).select(F.lit(name).alias("method"), "diff"))
    return out


add("accuracy_exactness", exactness, " UNION ALL ".join(f"SELECT '{m}' AS method, CAST(0 AS DOUBLE) AS diff" for m in ("inverse", "contributions", "cascade", "multipass", "whole_array")))


def w11(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both forms on the 4-d cube: additions of a transform, stored coefficients, the energy that the K best terms keep, and the bound of a range sum's coefficients."""
    d, n, out = 4, 4, None
    counts = {"standard": (d * ((1 << n) - 1) * (1 << n * (d - 1)) * 2, (2 * n + 1) ** d), "cubic": (sum(d * (1 << d * (n - j)) for j in range(n)), (2**d - 1) * n * (2 ** (d - 1)) + 1)}
    for form, spec in (("standard", C4), ("cubic", CUBIC4)):
        store = written(bulk.transform(load(spark, sf_dir, "c_4d"), spec, 2), "store")
        whole = store.agg(F.count("*").alias("coefficients"), F.sum(forms.energy(spec)).alias("total"))
        for k in (64, 512, 4096):
            kept = accuracy.topk(store, spec, k).agg(F.sum(forms.energy(spec)).alias("kept"))
            row = whole.join(kept).select(F.lit(form).alias("form"), F.lit(k).alias("k"), F.lit(counts[form][0]).cast("bigint").alias("operations"), "coefficients", F.round(F.col("kept") / F.col("total"), 6).alias("share"), F.lit(counts[form][1]).cast("bigint").alias("range_sum_bound"))
            out = row if out is None else out.unionByName(row)
    return out


def _w11_sql() -> str:
    parts = []
    for form, name, bits, operations, bound in (("standard", "s", "abs(lev0) + abs(lev1) + abs(lev2) + abs(lev3)", 4 * 15 * 4096 * 2, 9**4), ("cubic", "c", "4 * abs(lev)", sum(4 << 4 * (4 - j) for j in range(4)), 15 * 4 * 8 + 1)):
        e = f"(SELECT CAST(val AS DOUBLE) * val / pow(2, {bits}) AS e FROM {name})"
        parts += [f"SELECT '{form}' AS form, {k} AS k, CAST({operations} AS BIGINT) AS operations, (SELECT count(*) FROM {name}) AS coefficients, round((SELECT sum(e) FROM (SELECT e FROM {e} a ORDER BY e DESC LIMIT {k}) b) / (SELECT sum(e) FROM {e} a), 6) AS share, CAST({bound} AS BIGINT) AS range_sum_bound" for k in (64, 512, 4096)]
    return f"WITH s AS MATERIALIZED (SELECT * FROM ({T['c_4d']}) t), c AS MATERIALIZED (SELECT * FROM ({T['cubic4']}) t) " + " UNION ALL ".join(parts)


add("w11_forms", w11, _w11_sql())
