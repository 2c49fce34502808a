"""Tile stores in Parquet: a version of each zone of tiles, and a manifest that names the versions to read.

A zone is a band of tiles (per dimension) and a range of tile positions. Folders are by
version, band and zone, so a reader lists the published zones only and skips by band
and zone; a merge writes new versions of the zones that deltas touch and leaves the others
as they are. The manifest is a table written anew, and published by a small text file.
"""

from __future__ import annotations

import json
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dyadic.functions.address import leaf_path, shr, tile_of
from dyadic.operators import tiles
from dyadic.plans.spec import CubeSpec
from dyadic.sources.shared import broadcast_if, written

#: Tiles of a zone per dimension, as bits, in stores that are written anew; the manifest keeps it.
ZONE_BITS = 6
#: Rows of manifests and of wanted addresses that are broadcast; beyond it joins are shuffled.
BROADCAST_ROWS = 1_000_000


def _bands(spec: CubeSpec) -> list[str]:
    return [c for c in tiles.tile_key(spec) if c.startswith("band")]


def _positions(spec: CubeSpec) -> list[str]:
    return [c for c in tiles.tile_key(spec) if not c.startswith("band")]


def zone_of(spec: CubeSpec, bits: int) -> Column:
    return F.concat_ws("_", *[shr(F.col(c), bits) for c in _positions(spec)])


def _schema(spec: CubeSpec) -> str:
    return ", ".join([*(f"{c} bigint" for c in _positions(spec)), "coef array<struct<slot:bigint,val:bigint>>", "version string", *(f"{c} int" for c in _bands(spec)), "zone string"])


def _publish(spark: SparkSession, path: str, zones: DataFrame, spec: CubeSpec, bits: int) -> None:
    name = uuid.uuid4().hex
    zones.coalesce(1).write.parquet(f"{path}/zones-{name}")
    text = json.dumps({"zones": name, "bits": spec.bits, "form": spec.form, "b": spec.b, "zone_bits": bits})
    spark.range(1).select(F.lit(text).alias("value")).coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def _write_version(packed: DataFrame, spec: CubeSpec, path: str, bits: int) -> DataFrame:
    """(band.., zone, version) of what was written."""
    spark, version, parts = packed.sparkSession, uuid.uuid4().hex, [*_bands(spec), "zone"]
    rows = packed.withColumn("zone", zone_of(spec, bits)).repartition(*parts).sortWithinPartitions(*parts, *_positions(spec))
    rows.write.partitionBy(*parts).parquet(f"{path}/data/version={version}")
    return spark.read.schema(_schema(spec)).parquet(f"{path}/data").where(F.col("version") == version).select(*parts, "version").distinct()


def write(packed: DataFrame, spec: CubeSpec, path: str) -> None:
    """Writes all tiles as a new version, then publishes it: readers see the old one until the manifest is there."""
    _publish(packed.sparkSession, path, _write_version(packed, spec, path, ZONE_BITS), spec, ZONE_BITS)


def manifest(spark: SparkSession, path: str) -> dict:
    return json.loads(spark.read.text(f"{path}/manifest").first()["value"])


def zones(spark: SparkSession, path: str, spec: CubeSpec) -> DataFrame:
    """(band.., zone, version): the published version of each zone."""
    schema = ", ".join([*(f"{c} int" for c in _bands(spec)), "zone string, version string"])
    return spark.read.schema(schema).parquet(f"{path}/zones-{manifest(spark, path)['zones']}")


def spec_of(about: dict) -> CubeSpec:
    return CubeSpec.of(*about["bits"], form=about["form"], b=about["b"])


def read(spark: SparkSession, path: str, wanted: DataFrame | None = None) -> DataFrame:
    """The published tiles, or those of the wanted zones (band.., zone): folders are skipped by the manifest's rows."""
    spec = spec_of(manifest(spark, path))
    live, parts = zones(spark, path, spec), [*_bands(spec), "zone"]
    if wanted is not None:
        live = live.join(wanted.distinct(), parts, "left_semi")
    stored = spark.read.schema(_schema(spec)).parquet(f"{path}/data")
    return stored.join(broadcast_if(live, BROADCAST_ROWS), [*parts, "version"], "left_semi").select(*tiles.tile_key(spec), "coef")


def read_paths(spark: SparkSession, path: str, spec: CubeSpec, wanted: DataFrame) -> DataFrame:
    """(x0, lev0, pos0, val): 1-d root paths of wanted cells (x0) from their tiles alone."""
    n, b = spec.bits[0], spec.b
    nodes = wanted.distinct().withColumn("e", F.explode(leaf_path(F.col("x0"), n))).select("x0", F.col("e.lev").alias("lev0"), F.col("e.pos").alias("pos0"))
    band, tpos, _ = tile_of(F.col("lev0"), F.col("pos0"), b, n)
    needed = nodes.select("x0", "lev0", "pos0", band.alias("band0"), tpos.alias("tpos0"))
    keys = needed.select("band0", "tpos0").distinct()
    stored = read(spark, path, keys.select("band0", zone_of(spec, manifest(spark, path)["zone_bits"]).alias("zone")))
    found = tiles.unpack_standard(stored.join(broadcast_if(keys, BROADCAST_ROWS), ["band0", "tpos0"], "left_semi"), spec)
    return found.join(broadcast_if(needed.select("x0", "lev0", "pos0"), BROADCAST_ROWS), ["lev0", "pos0"]).select("x0", "lev0", "pos0", "val")


def merge(spark: SparkSession, path: str, spec: CubeSpec, deltas: DataFrame) -> int:
    """Adds delta coefficients: zones they touch get a new version, the others keep theirs. Returns the number of zones written."""
    key, parts, bits = tiles.tile_key(spec), [*_bands(spec), "zone"], manifest(spark, path)["zone_bits"]
    new = written(tiles.pack(deltas, spec), "deltas")
    touched = written(new.select(*_bands(spec), zone_of(spec, bits).alias("zone")).distinct(), "zones")
    rows = read(spark, path, touched).select(*key, F.inline("coef")).unionByName(new.select(*key, F.inline("coef")))
    added = rows.groupBy(*key, "slot").agg(F.sum("val").alias("val")).where("val <> 0")
    packed = added.groupBy(*key).agg(F.sort_array(F.collect_list(F.struct("slot", "val"))).alias("coef"))
    written_now = _write_version(packed, spec, path, bits)
    old = zones(spark, path, spec).join(broadcast_if(touched, BROADCAST_ROWS), parts, "left_anti")
    _publish(spark, path, old.unionByName(written_now), spec, bits)
    return touched.count()
