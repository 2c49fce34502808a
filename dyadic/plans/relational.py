"""The relational surface around the methods: scans, joins, aggregations, windows, sets and functions on coefficients and cells."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dyadic.functions import address
from dyadic.operators import bulk, cells, forms, tiles
from dyadic.plans import oracles as _oracles
from dyadic.plans.core_queries import COVERS_SQL, HOUR, M5, T, dyadic_cover_ranges, hour
from dyadic.plans.core_queries import SQL as CORE_SQL
from dyadic.plans.fixtures import CELLS_SQL, SPECS, load, table
from dyadic.sources.shared import fresh_folder

QUERIES: dict = {}
SQL: dict[str, str] = {}


def add(key: str, fn, sql: str | None = None) -> None:
    QUERIES[key] = fn
    if sql:
        SQL[key] = sql


V = T["v_hour"]
H = f"WITH h AS ({V}) "

# --- sources and sinks --------------------------------------------------------------------------------------------


def scan_parquet(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name in ("events", "lineitem", "orders", "customer", "part", "supplier"):
        one = table(spark, sf_dir, name).agg(F.lit(name).alias("name"), F.count("*").alias("n"))
        out = one if out is None else out.unionByName(one)
    return out


add("scan_parquet", scan_parquet, " UNION ALL ".join(f"SELECT '{n}' AS name, count(*) AS n FROM {n}" for n in ("events", "lineitem", "orders", "customer", "part", "supplier")))


def roundtrip(kind: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        made = load(spark, sf_dir, "c_2d")
        path = fresh_folder(spark, kind)
        getattr(made.write.option("header", True) if kind == "csv" else made.write, kind)(path)
        schema = "x0 bigint, x1 bigint, v bigint"
        reader = spark.read.schema(schema)
        return getattr(reader.option("header", True) if kind == "csv" else reader, kind)(path)

    return run


for _kind in ("csv", "json", "orc", "parquet"):
    add(f"scan_{_kind}_roundtrip", roundtrip(_kind), f"SELECT * FROM ({CELLS_SQL['c_2d']}) q")


def sink_tiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dyadic.sources import store

    spec = SPECS["c_2d"]
    path = fresh_folder(spark, "tiles")
    store.write(tiles.pack(tiles.with_tile_totals(load(spark, sf_dir, "c_2d"), spec), spec), spec, path)
    return tiles.unpack_standard(store.read(spark, path), spec)


def scan_tiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Root paths of some cells through the tile store: only their tiles are asked for."""
    from dyadic.sources import store

    path = fresh_folder(spark, "tiles")
    store.write(tiles.pack(tiles.with_tile_totals(load(spark, sf_dir, "v_hour"), HOUR), HOUR), HOUR, path)
    wanted = spark.range(20).select((F.col("id") * 31 % 720).alias("x0"))
    return store.read_paths(spark, path, HOUR, wanted)


_TOT2 = [tiles.tile_levels(2, n) for n in (10, 3)]
add("sink_tiles_roundtrip", sink_tiles, _oracles.standard(CELLS_SQL["c_2d"], SPECS["c_2d"], _TOT2))
add("scan_tiles", scan_tiles, f"{H} SELECT DISTINCT q.x0, h.lev0, h.pos0, h.val FROM (SELECT r * 31 % 720 AS x0 FROM range(20) t(r)) q JOIN h ON h.pos0 = CASE WHEN h.lev0 < 0 THEN 0 ELSE q.x0 >> CAST(abs(h.lev0) AS INTEGER) END")

# --- filters ----------------------------------------------------------------------------------------------------
add(
    "project_filter_cells",
    lambda s, d: table(s, d, "lineitem").where((F.col("l_extendedprice") > 50000) & (F.col("l_shipdate") < F.lit("1997-01-01").cast("timestamp_ntz"))).select("l_orderkey", "l_linenumber", cells.by_day("l_shipdate", "1995-01-01").alias("day"), cells.cents("l_extendedprice").alias("cents")),
    "SELECT l_orderkey, l_linenumber, date_diff('day', TIMESTAMP '1995-01-01', l_shipdate) AS day, CAST(round(l_extendedprice * 100) AS BIGINT) AS cents FROM lineitem WHERE l_extendedprice > 50000 AND l_shipdate < TIMESTAMP '1997-01-01'",
)
add("filter_dyadic_range", lambda s, d: hour(s, d).where((F.col("lev0") > 0) & (F.col("lev0") <= 7) & (address.shr(F.col("pos0"), F.lit(7) - F.col("lev0")) == 2)), f"{H} SELECT * FROM h WHERE lev0 BETWEEN 1 AND 7 AND pos0 >> CAST(7 - lev0 AS INTEGER) = 2")


def half(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Transform of the hours of one user group: the deltas of the join queries."""
    return bulk.transform(cells.build(table(spark, sf_dir, "events").where("user_id % 3 = 0"), [cells.by_hour("ts", "2024-01-01")], F.lit(1).cast("bigint")), HOUR, M5)


HALF = _oracles.standard("SELECT date_diff('hour', TIMESTAMP '2024-01-01', ts) AS x0, count(*) AS v FROM events WHERE user_id % 3 = 0 GROUP BY ALL", HOUR)
HD = f"WITH h AS ({V}), d AS ({HALF}) "


def delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    return half(spark, sf_dir).withColumnRenamed("val", "delta")


add("filter_null_safe", lambda s, d: hour(s, d).join(delta(s, d), ["lev0", "pos0"], "left").where(~F.col("val").eqNullSafe(F.col("delta"))).select("lev0", "pos0", (F.col("val") - F.coalesce("delta", F.lit(0).cast("bigint"))).alias("rest")), f"{HD} SELECT lev0, pos0, h.val - coalesce(d.val, 0) AS rest FROM h LEFT JOIN d USING (lev0, pos0) WHERE h.val IS DISTINCT FROM d.val")

# --- joins ------------------------------------------------------------------------------------------------------


def join_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    need = spark.range(100).select(F.col("id").alias("q"), F.inline(address.path(F.col("id") * 7 % 720, 10))).withColumnsRenamed({"lev": "lev0", "pos": "pos0"})
    return hour(spark, sf_dir).join(F.broadcast(need), ["lev0", "pos0"]).select("q", "lev0", "pos0", "val", "w")


add("join_broadcast_paths", join_paths, f"{H} SELECT r AS q, lev0, pos0, val, CASE WHEN lev0 < 0 THEN 1 ELSE (1 - 2 * (((r * 7 % 720) >> CAST(abs(lev0) - 1 AS INTEGER)) & 1)) * (1 << CAST(10 - abs(lev0) AS INTEGER)) END AS w FROM range(100) t(r) JOIN h ON pos0 = CASE WHEN lev0 < 0 THEN 0 ELSE (r * 7 % 720) >> CAST(abs(lev0) AS INTEGER) END")
_tile_band, _tile_pos, _ = _oracles.band_sql("lev0", "pos0", 3, 10)
TILES_SQL = f"{HD}, ht AS (SELECT *, {_tile_band} AS band0, {_tile_pos} AS tpos0 FROM h), dt AS (SELECT *, {_tile_band} AS band0, {_tile_pos} AS tpos0 FROM d) SELECT a.band0, a.tpos0, CAST(a.s AS BIGINT) AS s, CAST(b.s AS BIGINT) AS t FROM (SELECT band0, tpos0, sum(val) AS s FROM ht GROUP BY ALL) a JOIN (SELECT band0, tpos0, sum(val) AS s FROM dt GROUP BY ALL) b USING (band0, tpos0)"


def join_tiles(hint: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        sums = lambda df, name: tiles.assign(df, HOUR).groupBy("band0", "tpos0").agg(F.sum("val").alias(name))
        return sums(hour(spark, sf_dir), "s").join(sums(half(spark, sf_dir), "t").hint(hint), ["band0", "tpos0"])

    return run


add("join_sortmerge_tiles", join_tiles("merge"), TILES_SQL)
add("join_shuffle_hash", join_tiles("shuffle_hash"), TILES_SQL)


def theta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All cover pairs by the condition itself, a nested loop over the few upper nodes: the contrast to covers_pairs."""
    gaps = hour(spark, sf_dir).where("lev0 >= 4").select("lev0", "pos0")
    a, b = gaps.toDF("lev_a", "pos_a"), gaps.toDF("lev_b", "pos_b")
    low, high = F.expr("shiftleft(pos_a, lev_a)"), F.expr("shiftleft(pos_a + 1, lev_a)")
    return a.join(F.broadcast(b), (low <= F.expr("shiftleft(pos_b, lev_b)")) & (high >= F.expr("shiftleft(pos_b + 1, lev_b)")))


add("join_theta_covers", theta, COVERS_SQL)
add(
    "join_interval_support",
    lambda s, d: table(s, d, "events").select("event_id", cells.by_hour("ts", "2024-01-01").alias("x")).withColumn("lev0", F.explode(F.sequence(F.lit(6), F.lit(10)))).withColumn("pos0", address.shr(F.col("x"), F.col("lev0"))).join(hour(s, d), ["lev0", "pos0"]).select("event_id", "lev0", "pos0"),
    f"{H} SELECT event_id, lev0, pos0 FROM events JOIN h ON lev0 BETWEEN 6 AND 10 AND date_diff('hour', TIMESTAMP '2024-01-01', ts) >= pos0 << CAST(abs(lev0) AS INTEGER) AND date_diff('hour', TIMESTAMP '2024-01-01', ts) < (pos0 + 1) << CAST(abs(lev0) AS INTEGER)",
)


def asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each day, the last day before or on it with more than 1000 pieces: by a running last value, without a join."""
    days = load(spark, sf_dir, "v_day")
    w = Window.partitionBy(F.floor(F.col("x0") / 512)).orderBy("x0").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    big = F.when(F.col("v") > 1000, F.col("x0"))
    return days.select("x0", F.coalesce(F.last(big, ignorenulls=True).over(w), F.lit(-1).cast("bigint")).alias("version"))


add("join_asof_version", asof, f"WITH q AS ({CELLS_SQL['v_day']}) SELECT a.x0, coalesce(max(b.x0), -1) AS version FROM q a LEFT JOIN q b ON b.x0 <= a.x0 AND b.x0 // 512 = a.x0 // 512 AND b.v > 1000 GROUP BY a.x0")
for _how, _word in (("semi", "EXISTS"), ("anti", "NOT EXISTS")):
    add(f"join_{_how}_{'touched' if _how == 'semi' else 'untouched'}", lambda s, d, how=_how: hour(s, d).join(half(s, d).where("lev0 < 0 OR pos0 % 2 = 0").select("lev0", "pos0"), ["lev0", "pos0"], f"left_{how}"), f"{HD} SELECT * FROM h WHERE {_word} (SELECT 1 FROM d WHERE d.lev0 = h.lev0 AND d.pos0 = h.pos0 AND (d.lev0 < 0 OR d.pos0 % 2 = 0))")
add("join_full_outer_merge", lambda s, d: hour(s, d).join(delta(s, d), ["lev0", "pos0"], "full_outer").select("lev0", "pos0", (F.coalesce("val", F.lit(0).cast("bigint")) + F.coalesce("delta", F.lit(0).cast("bigint"))).alias("val")), f"{HD} SELECT lev0, pos0, coalesce(h.val, 0) + coalesce(d.val, 0) AS val FROM h FULL JOIN d USING (lev0, pos0)")


def cross_indices(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Index pairs of the gaps over each occupied cell of the events by hour and type."""
    levels = spark.range(1, 11).select(F.col("id").alias("lev0")).crossJoin(spark.range(1, 4).select(F.col("id").alias("lev1")))
    return load(spark, sf_dir, "c_2d").select("x0", "x1").crossJoin(levels).select("x0", "x1", "lev0", "lev1", address.shr(F.col("x0"), F.col("lev0")).alias("pos0"), address.shr(F.col("x1"), F.col("lev1")).alias("pos1"))


add("join_cross_indices", cross_indices, f"SELECT x0, x1, a AS lev0, b AS lev1, x0 >> CAST(a AS INTEGER) AS pos0, x1 >> CAST(b AS INTEGER) AS pos1 FROM ({CELLS_SQL['c_2d']}) c, range(1, 11) t(a), range(1, 4) u(b) WHERE x0 IS NOT NULL")
add("join_lateral_cover", dyadic_cover_ranges, CORE_SQL["dyadic_cover_ranges"])
add("join_self_siblings", lambda s, d: _siblings(hour(s, d)), f"{H} SELECT a.lev0, a.pos0, a.val AS left_val, b.val AS right_val FROM h a JOIN h b ON a.lev0 = b.lev0 AND b.pos0 = a.pos0 + 1 AND a.pos0 % 2 = 0 WHERE a.lev0 > 0")


def _siblings(store: DataFrame) -> DataFrame:
    gaps = store.where("lev0 > 0")
    left = gaps.where("pos0 % 2 = 0").withColumnRenamed("val", "left_val")
    right = gaps.where("pos0 % 2 = 1").select("lev0", (F.col("pos0") - 1).alias("pos0"), F.col("val").alias("right_val"))
    return left.join(right, ["lev0", "pos0"])


STAR = SPECS["c_star"]
add("cube_orders_nation_priority", lambda s, d: bulk.transform(load(s, d, "c_star"), STAR, [2, 3, 4]), T["c_star"])
_code = lambda t, c, n: f"(SELECT {c}, row_number() OVER (ORDER BY {c}) - 1 AS {n} FROM (SELECT DISTINCT {c} FROM {t}))"


def named_cube(name: str, frame, cells_sql: str, *bits: int) -> None:
    from dyadic.plans.spec import CubeSpec

    spec = CubeSpec.of(*bits)
    add(name, lambda s, d: forms.standard(frame(s, d), spec), _oracles.standard(cells_sql, spec))


ONE = 1
named_cube("cube_part_brand_size", lambda s, d: cells.build(cells.by_dict(table(s, d, "part"), "p_brand", "b"), [F.col("b"), F.col("p_size")], F.lit(ONE).cast("bigint")), f"SELECT b AS x0, CAST(p_size AS BIGINT) AS x1, count(*) AS v FROM part JOIN {_code('part', 'p_brand', 'b')} k USING (p_brand) GROUP BY ALL", 5, 6)
named_cube("cube_documents", lambda s, d: cells.build(cells.by_dict(cells.by_dict(table(s, d, "documents"), "lang", "l"), "source", "c"), [F.floor(F.col("n_chars") / 4096), F.col("l"), F.col("c")], F.lit(ONE).cast("bigint")), f"SELECT n_chars // 4096 AS x0, l AS x1, c AS x2, count(*) AS v FROM documents JOIN {_code('documents', 'lang', 'l')} a USING (lang) JOIN {_code('documents', 'source', 'c')} b USING (source) GROUP BY ALL", 5, 2, 5)
named_cube("cube_conversations", lambda s, d: cells.build(table(s, d, "conversations"), [F.col("conv_id") % 256, F.col("turn")], F.lit(ONE).cast("bigint")), "SELECT conv_id % 256 AS x0, turn AS x1, count(*) AS v FROM conversations GROUP BY ALL", 8, 3)
named_cube("cube_labels", lambda s, d: cells.build(table(s, d, "labels"), [F.col("quality"), F.col("toxic"), F.col("doc_id") % 64], F.lit(ONE).cast("bigint")), "SELECT CAST(quality AS BIGINT) AS x0, CAST(toxic AS BIGINT) AS x1, doc_id % 64 AS x2, count(*) AS v FROM labels GROUP BY ALL", 1, 1, 6)
named_cube("cube_pages", lambda s, d: cells.build(table(s, d, "pages"), [F.floor(F.length("html") / 2048), F.col("page_id") % 8], F.lit(ONE).cast("bigint")), "SELECT length(html) // 2048 AS x0, page_id % 8 AS x1, count(*) AS v FROM pages GROUP BY ALL", 7, 3)
named_cube("cube_benchmark", lambda s, d: cells.build(table(s, d, "benchmark"), [F.floor(F.length("text") / 32)], F.lit(ONE).cast("bigint")), "SELECT length(text) // 32 AS x0, count(*) AS v FROM benchmark GROUP BY ALL", 5)


def dwt_embedding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dyadic.functions import udfs

    out = table(spark, sf_dir, "embeddings").select("vec_id", udfs.haar_array(F.transform("embedding", lambda x: x.cast("double"))).alias("w"))
    return out.select("vec_id", F.posexplode("w").alias("k", "val")).withColumn("val", F.round("val", 4) + 0.0)


EMBED_SQL = "WITH e AS (SELECT vec_id, unnest(range(64)) AS x, unnest(embedding) AS v FROM embeddings), l AS (SELECT unnest(range(0, 64)) AS k) SELECT vec_id, k, round(sum(CASE WHEN k = 0 THEN CAST(v AS DOUBLE) WHEN x >> (6 - CAST(floor(log2(k)) AS INTEGER)) <> k - (1 << CAST(floor(log2(k)) AS INTEGER)) THEN 0 WHEN (x >> (5 - CAST(floor(log2(k)) AS INTEGER))) & 1 = 0 THEN v ELSE -CAST(v AS DOUBLE) END), 4) + 0.0 AS val FROM e, l GROUP BY ALL"
add("dwt_embedding", dwt_embedding, EMBED_SQL.replace("log2(k)", "log2(greatest(k, 1))"))
add("fn_array_transform", lambda s, d: table(s, d, "embeddings").select("vec_id", F.posexplode(forms.haar_array(F.transform("embedding", lambda x: x.cast("double")), 6)).alias("k", "val")).withColumn("val", F.round("val", 4) + 0.0), SQL["dwt_embedding"])

# --- aggregations -------------------------------------------------------------------------------------------------
add("agg_hash", lambda s, d: hour(s, d).groupBy("lev0").agg(F.sum("val").alias("s"), F.count("*").alias("n"), F.max(F.abs("val")).alias("top")), f"{H} SELECT lev0, CAST(sum(val) AS BIGINT) AS s, count(*) AS n, max(abs(val)) AS top FROM h GROUP BY lev0")
add("agg_sort_arrays", lambda s, d: tiles.pack(hour(s, d), HOUR).select("band0", "tpos0", F.size("coef").alias("n"), F.element_at("coef", -1)["val"].alias("last")), f"{H}, t AS (SELECT *, {_oracles.band_sql('lev0', 'pos0', 3, 10)[0]} AS band0, {_oracles.band_sql('lev0', 'pos0', 3, 10)[1]} AS tpos0, {_oracles.band_sql('lev0', 'pos0', 3, 10)[2]} AS slot FROM h) SELECT band0, tpos0, count(*) AS n, arg_max(val, slot) AS last FROM t GROUP BY band0, tpos0")
add("agg_distinct", lambda s, d: table(s, d, "events").groupBy("event_type").agg(F.countDistinct(cells.by_hour("ts", "2024-01-01")).alias("hours"), F.countDistinct("user_id").alias("users")), "SELECT event_type, count(DISTINCT date_diff('hour', TIMESTAMP '2024-01-01', ts)) AS hours, count(DISTINCT user_id) AS users FROM events GROUP BY event_type")
add("agg_filtered", lambda s, d: hour(s, d).groupBy("lev0").agg(F.count_if(F.col("val") > 0).alias("up"), F.count_if(F.col("val") < 0).alias("down")), f"{H} SELECT lev0, count(*) FILTER (val > 0) AS up, count(*) FILTER (val < 0) AS down FROM h GROUP BY lev0")


def grouped(kind: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        load(spark, sf_dir, "c_2d_sq").createOrReplaceTempView("grouping_cells")
        text = {"sets": "GROUP BY x0, x1 GROUPING SETS ((x0), (x1), ())", "cube": "GROUP BY CUBE (x0, x1)", "rollup": "GROUP BY ROLLUP (x0, x1)"}[kind]
        return spark.sql(f"SELECT coalesce(x0, -1) AS x0, coalesce(x1, -1) AS x1, grouping_id(x0, x1) AS g, sum(v) AS s FROM grouping_cells {text}")

    return run


for _key, _kind, _text in (("agg_grouping_sets", "sets", "GROUPING SETS ((x0), (x1), ())"), ("agg_cube_marginals", "cube", "CUBE (x0, x1)"), ("agg_rollup_marginals", "rollup", "ROLLUP (x0, x1)")):
    add(_key, grouped(_kind), f"SELECT coalesce(x0, -1) AS x0, coalesce(x1, -1) AS x1, grouping_id(x0, x1) AS g, CAST(sum(v) AS BIGINT) AS s FROM ({CELLS_SQL['c_2d_sq']}) q GROUP BY {_text}")
add("agg_pivot_levels", lambda s, d: forms.standard(load(s, d, "c_2d"), SPECS["c_2d"]).where("lev0 > 0").groupBy("lev0").pivot("lev1", [1, 2, 3]).agg(F.sum(F.abs("val"))).select("lev0", *[F.coalesce(F.col(str(i)), F.lit(0).cast("bigint")).alias(f"l{i}") for i in (1, 2, 3)]), f"SELECT lev0, CAST(coalesce(sum(abs(val)) FILTER (lev1 = 1), 0) AS BIGINT) AS l1, CAST(coalesce(sum(abs(val)) FILTER (lev1 = 2), 0) AS BIGINT) AS l2, CAST(coalesce(sum(abs(val)) FILTER (lev1 = 3), 0) AS BIGINT) AS l3 FROM ({T['c_2d']}) t WHERE lev0 > 0 GROUP BY lev0")
add("agg_stats", lambda s, d: hour(s, d).where("lev0 > 0 AND lev0 < 8").groupBy("lev0").agg(F.round(F.stddev("val"), 6).alias("sd"), F.round(F.corr("pos0", "val"), 6).alias("r"), F.round(F.avg("val"), 6).alias("mean"), F.expr("percentile(val, 0.5)").alias("mid")), f"{H} SELECT lev0, round(stddev(val), 6) AS sd, round(corr(pos0, val), 6) AS r, round(avg(val), 6) AS mean, quantile_cont(val, 0.5) AS mid FROM h WHERE lev0 > 0 AND lev0 < 8 GROUP BY lev0")
add("agg_approx_distinct", lambda s, d: table(s, d, "events").groupBy(address.shr(cells.by_hour("ts", "2024-01-01"), 5).alias("node")).agg(F.approx_count_distinct("user_id", 0.02).alias("users")))

# --- windows, sorts, sets -----------------------------------------------------------------------------------------
_size = "CAST(val AS DOUBLE) * val / pow(2, abs(lev0))"
add("win_rank_coefs", lambda s, d: _ranks(hour(s, d)), f"{H} SELECT *, rank() OVER (PARTITION BY lev0 ORDER BY abs(val) DESC) AS r, dense_rank() OVER (PARTITION BY lev0 ORDER BY abs(val) DESC) AS dr, row_number() OVER (PARTITION BY lev0 ORDER BY abs(val) DESC, pos0) AS rn FROM h")


def _ranks(df: DataFrame) -> DataFrame:
    w = Window.partitionBy("lev0")
    loud = F.desc(F.abs("val"))
    return df.withColumn("r", F.rank().over(w.orderBy(loud))).withColumn("dr", F.dense_rank().over(w.orderBy(loud))).withColumn("rn", F.row_number().over(w.orderBy(loud, "pos0")))


def _per_level(df: DataFrame, kind: str) -> DataFrame:
    w = Window.partitionBy("lev0").orderBy("pos0")
    run = w.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return {
        "energy": lambda: df.select("lev0", "pos0", F.sum(F.col("val") * F.col("val")).over(run).alias("s")),
        "lag": lambda: df.select("lev0", "pos0", (F.col("val") - F.lag("val", 1, 0).over(w)).alias("before"), F.lead("val", 1, 0).over(w).alias("after")),
        "ntile": lambda: df.select("lev0", "pos0", F.ntile(4).over(w).alias("part"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd")),
        "ends": lambda: df.select("lev0", "pos0", F.first("val").over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("head"), F.last("val").over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("tail")),
    }[kind]()


_p = "PARTITION BY lev0 ORDER BY pos0"
add("win_cume_energy", lambda s, d: _per_level(hour(s, d), "energy"), f"{H} SELECT lev0, pos0, CAST(sum(val * val) OVER ({_p} ROWS UNBOUNDED PRECEDING) AS BIGINT) AS s FROM h")
add("win_lag_siblings", lambda s, d: _per_level(hour(s, d), "lag"), f"{H} SELECT lev0, pos0, val - lag(val, 1, 0) OVER ({_p}) AS before, lead(val, 1, 0) OVER ({_p}) AS after FROM h")
add("win_ntile", lambda s, d: _per_level(hour(s, d), "ntile"), f"{H} SELECT lev0, pos0, ntile(4) OVER ({_p}) AS part, round(percent_rank() OVER ({_p}), 6) AS pr, round(cume_dist() OVER ({_p}), 6) AS cd FROM h")
add("win_first_last", lambda s, d: _per_level(hour(s, d), "ends"), f"{H} SELECT lev0, pos0, first(val) OVER ({_p} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS head, last(val) OVER ({_p} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS tail FROM h")


def moving(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("x1").orderBy("x0").rangeBetween(-23, 0)
    return load(spark, sf_dir, "c_2d").select("x0", "x1", F.sum("v").over(w).alias("day"))


add("win_range_frame", moving, f"SELECT x0, x1, CAST(sum(v) OVER (PARTITION BY x1 ORDER BY x0 RANGE BETWEEN 23 PRECEDING AND CURRENT ROW) AS BIGINT) AS day FROM ({CELLS_SQL['c_2d']}) q")
add("sort_linear", lambda s, d: hour(s, d).select(address.ordinal(F.col("lev0"), F.col("pos0"), 10).alias("o"), "val").orderBy("o"), f"{H} SELECT CASE WHEN lev0 < 0 THEN 0 ELSE (1 << CAST(10 - lev0 AS INTEGER)) + pos0 END AS o, val FROM h ORDER BY o")


def topk(spark: SparkSession, sf_dir: str, k: int = 20) -> DataFrame:
    from dyadic.plans import accuracy

    return accuracy.topk(hour(spark, sf_dir), HOUR, k)


TOPK_SQL = f"{H} SELECT lev0, pos0, val FROM h ORDER BY {_size} DESC, lev0, pos0 LIMIT 20"
add("topk_coefficients", topk, TOPK_SQL)
add("topk_per_level", lambda s, d: _ranks(hour(s, d)).where("rn <= 3").select("lev0", "pos0", "val"), f"{H} SELECT lev0, pos0, val FROM h QUALIFY row_number() OVER (PARTITION BY lev0 ORDER BY abs(val) DESC, pos0) <= 3")
add("limit_offset", lambda s, d: hour(s, d).orderBy("lev0", "pos0").offset(40).limit(25), f"{H} SELECT * FROM h ORDER BY lev0, pos0 LIMIT 25 OFFSET 40")


def level_sets(kind: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        a, b = hour(spark, sf_dir).select("lev0", "val"), half(spark, sf_dir).select("lev0", "val")
        return {"union": lambda: a.union(b).distinct(), "intersect": lambda: a.intersect(b), "except": lambda: a.subtract(b), "except_all": lambda: a.exceptAll(b), "intersect_all": lambda: a.intersectAll(b), "union_all": lambda: a.unionByName(b)}[kind]()

    return run


for _key, _text in (("union", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT"), ("except_all", "EXCEPT ALL"), ("intersect_all", "INTERSECT ALL"), ("union_all", "UNION ALL")):
    add(f"set_{_key}", level_sets(_key), f"{HD} SELECT lev0, val FROM h {_text} SELECT lev0, val FROM d")

# --- functions ----------------------------------------------------------------------------------------------------
add("fn_math", lambda s, d: hour(s, d).select("lev0", "pos0", F.pmod("val", F.lit(7)).alias("m"), F.signum(F.col("val").cast("double")).alias("sg"), F.round(F.sqrt(F.abs("val").cast("double")), 6).alias("root"), F.shiftright("pos0", 1).alias("up"), F.round(F.pow(F.lit(2.0), -F.col("lev0")), 6).alias("scale")), f"{H} SELECT lev0, pos0, ((val % 7) + 7) % 7 AS m, CAST(sign(val) AS DOUBLE) AS sg, round(sqrt(abs(val)), 6) AS root, pos0 >> 1 AS up, round(pow(2, -lev0), 6) AS scale FROM h")
add("fn_date", lambda s, d: table(s, d, "orders").select("o_orderkey", F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("m"), cells.by_month("o_orderdate", 1995).alias("month"), F.datediff("o_orderdate", F.lit("1995-01-01")).alias("day"), F.quarter("o_orderdate").alias("q")), "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m, (year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS month, CAST(date_diff('day', TIMESTAMP '1995-01-01', o_orderdate) AS INTEGER) AS day, CAST(quarter(o_orderdate) AS INTEGER) AS q FROM orders")
add("fn_string", lambda s, d: table(s, d, "part").select("p_partkey", F.regexp_extract("p_brand", r"(\d+)", 1).alias("code"), F.upper(F.substring("p_type", 1, 3)).alias("t"), F.concat_ws("-", "p_brand", F.col("p_size").cast("string")).alias("tag"), F.size(F.split("p_name", " ")).alias("n")), r"SELECT p_partkey, regexp_extract(p_brand, '(\d+)', 1) AS code, upper(substr(p_type, 1, 3)) AS t, p_brand || '-' || p_size AS tag, CAST(len(string_split(p_name, ' ')) AS INTEGER) AS n FROM part")
add("fn_json", lambda s, d: table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"), F.from_json("props", "k string")["k"].alias("k2")), "SELECT event_id, json_extract_string(props, '$.k') AS k, json_extract_string(props, '$.k') AS k2 FROM events")
add("fn_array", lambda s, d: load(s, d, "v_hour").select("x0", F.transform(F.sequence(F.lit(1), F.lit(10)), lambda j: address.shr(F.col("x0"), j)).alias("p")).select("x0", F.aggregate("p", F.lit(0).cast("bigint"), lambda a, x: a + x).alias("s"), F.element_at("p", 3).alias("third"), F.size(F.array_distinct("p")).alias("n"), F.array_max(F.slice("p", 2, 3)).alias("top")), f"SELECT x0, CAST(list_sum(p) AS BIGINT) AS s, p[3] AS third, CAST(len(list_distinct(p)) AS INTEGER) AS n, list_max(p[2:4]) AS top FROM (SELECT x0, [x0 >> j FOR j IN range(1, 11)] AS p FROM ({CELLS_SQL['v_hour']}) q)")
add("fn_map", lambda s, d: tiles.pack(hour(s, d), HOUR).select("band0", "tpos0", F.map_from_entries("coef").alias("m")).select("band0", "tpos0", F.size(F.map_keys("m")).alias("n"), F.coalesce(F.try_element_at("m", F.lit(1).cast("bigint")), F.lit(0).cast("bigint")).alias("top")), f"{H}, t AS (SELECT *, {_oracles.band_sql('lev0', 'pos0', 3, 10)[0]} AS band0, {_oracles.band_sql('lev0', 'pos0', 3, 10)[1]} AS tpos0, {_oracles.band_sql('lev0', 'pos0', 3, 10)[2]} AS slot FROM h) SELECT band0, tpos0, CAST(count(*) AS INTEGER) AS n, coalesce(max(val) FILTER (slot = 1), 0) AS top FROM t GROUP BY band0, tpos0")
add("fn_decimal", lambda s, d: forms.standard(load(s, d, "v_day").withColumn("v", F.col("v").cast("decimal(38,0)")), SPECS["v_day"]).withColumn("val", F.col("val").cast("bigint")), T["v_day"])
add("fn_interval", lambda s, d: hour(s, d).where("lev0 > 0").select("lev0", "pos0", F.expr("timestampadd(HOUR, cast(shiftleft(pos0, lev0) as int), TIMESTAMP_NTZ '2024-01-01 00:00:00')").cast("string").alias("begins")), f"{H} SELECT lev0, pos0, strftime(TIMESTAMP '2024-01-01' + to_hours(CAST(pos0 << CAST(abs(lev0) AS INTEGER) AS BIGINT)), '%Y-%m-%d %H:%M:%S') AS begins FROM h WHERE lev0 > 0")


def udtf_path(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dyadic.functions import udfs

    udfs.register(spark)
    return spark.sql("SELECT q.id AS x0, p.lev, p.pos, p.w FROM range(50) q, LATERAL root_path(q.id * 11, 10) p")


add("udtf_path", udtf_path, "SELECT r AS x0, lev, CASE WHEN lev < 0 THEN 0 ELSE (r * 11) >> lev END AS pos, CASE WHEN lev < 0 THEN 1 ELSE (1 - 2 * (((r * 11) >> (lev - 1)) & 1)) * (1 << CAST(10 - lev AS INTEGER)) END AS w FROM range(50) t(r), (SELECT unnest(range(1, 11)) AS lev UNION ALL SELECT -10) l")
add("udtf_cover", dyadic_cover_ranges, CORE_SQL["dyadic_cover_ranges"])


def udf_haar(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Transform and inverse of every vector: the vectors come back."""
    from dyadic.functions import udfs

    udfs.register(spark)
    table(spark, sf_dir, "embeddings").createOrReplaceTempView("haar_vectors")
    return spark.sql("SELECT vec_id, posexplode(ihaar_array(haar_array(transform(embedding, x -> cast(x as double))))) AS (k, val) FROM haar_vectors").withColumn("val", F.round("val", 4) + 0.0)


add("udf_haar", udf_haar, "SELECT vec_id, unnest(range(64)) AS k, round(unnest(CAST(embedding AS DOUBLE[])), 4) + 0.0 AS val FROM embeddings")
_LOCAL = _oracles.standard("SELECT 0 AS x0, 0 AS x1, 0 AS v", SPECS["c_2d_sq"].grown(0, 2).grown(1, 2)).replace("(SELECT 0 AS x0, 0 AS x1, 0 AS v) c", f"(SELECT x0 >> 2 AS k0, x1 >> 2 AS k1, x0 % 4 AS x0, x1 % 4 AS x1, v FROM ({CELLS_SQL['c_2d_sq']}) q) c").replace("SELECT l0.lev", "SELECT c.k0 AS k0, c.k1 AS k1, l0.lev", 1)
add("udaf_haar_cube", lambda s, d: bulk.chunk_standard(load(s, d, "c_2d_sq"), [2, 2]), _LOCAL)


def sql_surface(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A point query in SQL text alone."""
    from dyadic.functions import udfs

    udfs.register(spark)
    hour(spark, sf_dir).createOrReplaceTempView("hour_store")
    return spark.sql("SELECT q.id AS q, coalesce(sum(s.val * p.w), 0) / 1024D AS value FROM range(30) q, LATERAL root_path(q.id * 13, 10) p LEFT JOIN hour_store s ON s.lev0 = p.lev AND s.pos0 = p.pos GROUP BY q.id")


add("sql_surface", sql_surface, f"SELECT r AS q, CAST(coalesce(v, 0) AS DOUBLE) AS value FROM range(30) t(r) LEFT JOIN ({CELLS_SQL['v_hour']}) q ON x0 = r * 13")
