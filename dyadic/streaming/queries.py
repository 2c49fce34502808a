"""Queries of stream synopses and windowed node sums; streams run over the events table until it is used up."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dyadic.operators import bulk, update
from dyadic.plans.core_queries import T
from dyadic.plans.fixtures import CELLS_SQL, SPECS, load, table
from dyadic.plans.spec import CubeSpec
from dyadic.sources.shared import fresh_folder
from dyadic.streaming.synopsis import synopsis, synopsis_cube, synopsis_stream

QUERIES: dict = {}
SQL: dict[str, str] = {}
K = 32


def hours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "v_hour").select(F.lit("events").alias("series"), F.col("x0").alias("tick"), "v")


def synopsis_of(buffer_bits: int):
    return lambda spark, sf_dir: synopsis(hours(spark, sf_dir), K, buffer_bits).where("val <> 0")


# closed nodes end at or before the last tick, open ones go over it
_E = "CAST(val AS DOUBLE) * val / pow(2, abs(lev0))"
_TICKS = f"(SELECT max(x0) + 1 FROM ({CELLS_SQL['v_hour']}) q)"
_END = "((pos0 + 1) << CAST(lev0 AS INTEGER))"
_SYNOPSIS = f"SELECT 'events' AS series, 'term' AS kind, lev0 AS lev, pos0 AS pos, val FROM (SELECT * FROM ({T['v_hour']}) t WHERE lev0 > 0 AND {_END} <= {_TICKS} ORDER BY {_E} DESC, lev0, pos0 LIMIT {K}) z UNION ALL SELECT 'events', 'open', lev0, pos0, val FROM ({T['v_hour']}) t WHERE lev0 < 0 OR {_END} > {_TICKS}"
for _name, _bits in (("synopsis_item", 0), ("synopsis_buffered", 5)):
    QUERIES[_name], SQL[_name] = synopsis_of(_bits), _SYNOPSIS


def synopsis_bulk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same out of a bulk transform, distributed: closed gaps compete for K places by a top-k of each task's top-k."""
    from dyadic.operators.forms import energy

    spec = SPECS["v_hour"]
    ticks = load(spark, sf_dir, "v_hour").agg((F.max("x0") + 1).alias("ticks")).first()["ticks"] or 0
    store = bulk.transform(load(spark, sf_dir, "v_hour"), spec, 5)
    closed = (F.col("lev0") > 0) & (F.expr("shiftleft(pos0 + 1, abs(lev0))") <= ticks)
    best = store.where(closed).withColumn("e", energy(spec)).orderBy(F.desc("e"), "lev0", "pos0").limit(K)
    rows = best.select(F.lit("term").alias("kind"), "lev0", "pos0", "val").unionByName(store.where(~closed).select(F.lit("open").alias("kind"), "lev0", "pos0", "val"))
    return rows.select(F.lit("events").alias("series"), "kind", F.col("lev0").alias("lev"), F.col("pos0").alias("pos"), "val")


QUERIES["synopsis_bulk"], SQL["synopsis_bulk"] = synopsis_bulk, _SYNOPSIS


def in_turn(parts: list[DataFrame], name: str) -> str:
    """Writes tables one after the other as files of one folder, which a file stream reads in that order."""
    folder = fresh_folder(parts[0].sparkSession, name)
    for k, part in enumerate(parts):
        part.coalesce(1).write.parquet(f"{folder}/{k}")
    return folder


def file_stream(folder: str, like: DataFrame) -> DataFrame:
    """A file at a time, oldest first."""
    return like.sparkSession.readStream.schema(like.schema).option("recursiveFileLookup", True).option("maxFilesPerTrigger", 1).parquet(folder)


def drained(df: DataFrame) -> DataFrame:
    """Runs a stream in append mode over all that is there, into a table of the shared folder."""
    spark = df.sparkSession
    out = fresh_folder(spark, "stream-out")
    df.writeStream.format("parquet").outputMode("append").option("path", out).option("checkpointLocation", fresh_folder(spark, "stream")).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(out)


def live_synopsis(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Raw events in four files in turn through the stateful operator: its state after the last."""
    rows = table(spark, sf_dir, "events").select(F.lit("events").alias("series"), _hour().alias("tick"), F.lit(1).cast("bigint").alias("v"))
    parts = [rows.where(F.col("tick").between(180 * k, 180 * k + 179)) for k in range(4)]
    seen = drained(synopsis_stream(file_stream(in_turn(parts, "ticks"), rows), K, 3))
    last = seen.groupBy("series").agg(F.max("ticks").alias("ticks"))
    return seen.join(F.broadcast(last), ["series", "ticks"]).where("kind <> 'late' AND val <> 0").select("series", "kind", "lev", "pos", "val")


def _hour():
    from dyadic.operators.cells import by_hour

    return by_hour("ts", "2024-01-01")


QUERIES["synopsis_stream"], SQL["synopsis_stream"] = live_synopsis, _SYNOPSIS

# Cubes of 8 ticks: the stream ends with the last month's last cube.
_CUBES = f"(SELECT (max(x2) >> 3) + 1 FROM ({CELLS_SQL['c_3d_month']}) q)"


def cube_synopsis(form: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        cells = load(spark, sf_dir, "c_3d_month").withColumn("series", F.lit("lineitem"))
        return synopsis_cube(cells, K, 3, 3, 2, form).drop("series")

    return run


_E3 = "CAST(val AS DOUBLE) * val / pow(2, abs(lev0) + abs(lev1) + abs(lev2))"
_KEY3 = "lev0, pos0, lev1, pos1, lev2, pos2"
_END3 = f"((pos2 + 1) << CAST(abs(lev2) AS INTEGER)) <= 8 * {_CUBES}"
QUERIES["synopsis_standard_3d"] = cube_synopsis("standard")
SQL["synopsis_standard_3d"] = f"WITH t AS (SELECT * FROM ({T['c_3d_month']}) t) SELECT 'term' AS kind, {_KEY3}, val FROM (SELECT * FROM t WHERE lev2 > 0 AND {_END3} ORDER BY {_E3} DESC, {_KEY3} LIMIT {K}) z UNION ALL SELECT 'open', {_KEY3}, val FROM t WHERE NOT (lev2 > 0 AND {_END3})"
_EH = "CAST(val AS DOUBLE) * val / pow(2, CASE WHEN tree = 'cube' THEN 3 * lev ELSE 9 + abs(lev) END)"
_KEYH = "tree, cube, lev, pos0, pos1, pos2, orient"
_ENDH = f"(tree = 'cube' OR (lev > 0 AND ((pos0 + 1) << CAST(abs(lev) AS INTEGER)) <= {_CUBES}))"
QUERIES["synopsis_hybrid_3d"] = cube_synopsis("hybrid")
SQL["synopsis_hybrid_3d"] = f"WITH t AS (SELECT * FROM ({T['hybrid']}) t) SELECT 'term' AS kind, {_KEYH}, val FROM (SELECT * FROM t WHERE {_ENDH} ORDER BY {_EH} DESC, {_KEYH} LIMIT {K}) z UNION ALL SELECT 'open', {_KEYH}, val FROM t WHERE NOT {_ENDH}"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream with event time and a watermark."""
    schema = table(spark, sf_dir, "events").schema
    rows = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 hour")


def until_used_up(df: DataFrame) -> DataFrame:
    """Runs a streaming aggregation over all that is there; its complete result is a small table."""
    spark, name = df.sparkSession, f"stream_{uuid.uuid4().hex}"
    run = df.writeStream.format("memory").queryName(name).outputMode("complete").option("checkpointLocation", fresh_folder(spark, "stream")).trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.table(name)


def written_whole(df: DataFrame) -> DataFrame:
    """The same with a result of any size: the executors write it, a folder for each micro-batch, and the last holds it all."""
    spark, out = df.sparkSession, fresh_folder(df.sparkSession, "stream-whole")
    spark.createDataFrame([], df.schema).write.parquet(f"{out}/none")
    last = ["none"]

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/{number}")
        last[0] = str(number)

    df.writeStream.foreachBatch(write).outputMode("complete").option("checkpointLocation", fresh_folder(spark, "stream")).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{out}/{last[0]}")


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Totals of level-3 nodes of the hourly vector: a node is a tumbling window of eight hours."""
    return until_used_up(event_stream(spark, sf_dir).groupBy(F.window("ts", "8 hours", startTime="0 hours")).count()).select(F.col("window.start").cast("string").alias("begins"), F.col("count").alias("n"))


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return until_used_up(event_stream(spark, sf_dir).groupBy(F.window("ts", "4 hours", "2 hours")).agg(F.count("*").alias("n"))).select(F.col("window.start").cast("string").alias("begins"), "n")


def dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows read twice, counted once."""
    once = event_stream(spark, sf_dir)
    return until_used_up(once.union(once).dropDuplicatesWithinWatermark(["event_id"]).groupBy("event_type").count()).withColumnRenamed("count", "n")


_START = "strftime(time_bucket(INTERVAL '{h} hours', ts, TIMESTAMP '2024-01-01'){back}, '%Y-%m-%d %H:%M:%S') AS begins"
QUERIES["stream_tumbling_nodes"] = tumbling
SQL["stream_tumbling_nodes"] = f"SELECT {_START.format(h=8, back='')}, count(*) AS n FROM events GROUP BY ALL"
QUERIES["stream_sliding"] = sliding
SQL["stream_sliding"] = f"SELECT begins, count(*) AS n FROM (SELECT {_START.format(h=2, back='')} FROM events UNION ALL SELECT {_START.format(h=2, back=' - INTERVAL 2 hours')} FROM events) z GROUP BY ALL"
QUERIES["stream_dedup"] = dedup
SQL["stream_dedup"] = "SELECT event_type, count(*) AS n FROM events GROUP BY event_type"


def session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bursts of a user: events with gaps of less than three hours. They grow with the events, so none pass through the driver."""
    grouped = event_stream(spark, sf_dir).groupBy("user_id", F.session_window("ts", "3 hours")).agg(F.count("*").alias("n"))
    return written_whole(grouped).select("user_id", F.date_format("session_window.start", "yyyy-MM-dd HH:mm:ss").alias("begins"), "n")


QUERIES["stream_session"] = session
SQL["stream_session"] = "SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS begins, count(*) AS n FROM (SELECT user_id, ts, sum(CASE WHEN before IS NULL OR ts > before + INTERVAL 3 hours THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS burst FROM (SELECT user_id, ts, event_id, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events) z) y GROUP BY user_id, burst"


def static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stream beside a static table: events by their customer's market segment."""
    customers = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return until_used_up(event_stream(spark, sf_dir).join(customers, "user_id").groupBy("c_mktsegment").agg(F.count("*").alias("n")))


QUERIES["stream_static_join"] = static_join
SQL["stream_static_join"] = "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment"


def late_routed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Transform of the hours when the first day comes last: rows behind the watermark go to a side table and correct the store as a batched update.

    Each micro-batch writes under its number, so one that is run again replaces its own rows.
    """
    rows = table(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    first = F.col("ts") < F.lit("2024-01-02").cast("timestamp")
    stream = file_stream(in_turn([rows.where(~first), rows.where(first)], "late"), rows)
    out = fresh_folder(spark, "routed")
    seen: dict[int, object] = {-1: None}  # newest time up to each micro-batch

    def route(batch: DataFrame, number: int) -> None:
        newest = seen[max(k for k in seen if k < number)]
        late = F.lit(False) if newest is None else F.col("ts") < F.lit(newest) - F.expr("INTERVAL 1 HOUR")
        batch.withColumn("side", F.when(late, "late").otherwise("on_time")).write.mode("overwrite").parquet(f"{out}/batch={number}")
        here = batch.agg(F.max("ts").alias("ts")).first()["ts"]
        seen[number] = max((x for x in (newest, here) if x is not None), default=None)

    stream.writeStream.foreachBatch(route).option("checkpointLocation", fresh_folder(spark, "stream")).trigger(availableNow=True).start().awaitTermination()
    routed = spark.read.parquet(out).withColumn("x0", _hour())
    cells = lambda side: routed.where(F.col("side") == side).groupBy("x0").agg(F.count("*").alias("v"))
    store = bulk.transform(cells("on_time"), SPECS["v_hour"], 5)
    corrected = update.batch(store, cells("late"), SPECS["v_hour"], 5)
    n_late = routed.where("side = 'late'").agg(F.count("*").alias("n_late"))
    return corrected.join(F.broadcast(n_late))


QUERIES["stream_late_routed"] = late_routed
SQL["stream_late_routed"] = f"SELECT t.*, n_late FROM ({T['v_hour']}) t, (SELECT count(*) AS n_late FROM events WHERE ts < TIMESTAMP '2024-01-02') l"


def append_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Months arriving in three files, each micro-batch an append to the store: a version for each, named by its number."""
    cells = load(spark, sf_dir, "c_3d_month")
    parts = [cells.where(F.col("x2").between(32 * a, 32 * b - 1)) for a, b in ((0, 32), (32, 64), (64, 128))]
    out = fresh_folder(spark, "live-store")
    versions: dict[int, CubeSpec] = {}

    def append(batch: DataFrame, number: int) -> None:
        before = max((k for k in versions if k < number), default=None)
        if before is None:
            spec = CubeSpec.of(3, 3, 10, b=2)
            store = bulk.transform(batch, spec, 3)
        else:
            store, spec = update.append(spark.read.parquet(f"{out}/{before}"), versions[before], batch, 3)
        store.write.mode("overwrite").parquet(f"{out}/{number}")
        versions[number] = spec

    file_stream(in_turn(parts, "months"), cells).writeStream.foreachBatch(append).option("checkpointLocation", fresh_folder(spark, "stream")).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{out}/{max(versions)}")


QUERIES["stream_append_store"], SQL["stream_append_store"] = append_store, T["c_3d_month"]
