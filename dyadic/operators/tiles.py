"""Tiles: sub-trees of height b stored together, with the total of their top node in the spare slot."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadic.functions.address import band_of, ordinal, shl, shr, sign, split_path, tile_of
from dyadic.operators.forms import product, standard
from dyadic.plans.spec import CubeSpec
from dyadic.sources.shared import broadcast_if

#: Address rows of queries that are broadcast; beyond it the join is shuffled.
QUERY_ROWS = 2_000_000


def tile_levels(b: int, n: int) -> list[int]:
    """Levels whose totals are kept as tile totals; the top one is the root's, at level n (absent cells are 0)."""
    return [*range(b, n, b), n]


def with_tile_totals(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Standard coefficients together with all tile totals."""
    return standard(cells, spec, [tile_levels(spec.b, n) for n in spec.bits])


def assign(coefs: DataFrame, spec: CubeSpec) -> DataFrame:
    """Adds the tile (band.., tpos..) and the slot of each coefficient."""
    b, n = spec.b, spec.bits
    if spec.form == "standard":
        slot = F.lit(0).cast("bigint")
        for i in range(spec.d):
            band, tpos, s = tile_of(F.col(f"lev{i}"), F.col(f"pos{i}"), b, n[i])
            coefs = coefs.withColumn(f"band{i}", band).withColumn(f"tpos{i}", tpos)
            slot = slot * (1 << b) + s
        return coefs.withColumn("slot", slot)
    d = spec.d
    top = max(1, -(-n[0] // b)) * b
    lev = F.col("lev")
    band = F.when(lev < 0, F.lit(top // b - 1)).otherwise(F.floor((lev - 1) / b)).cast("int")
    height = F.when(lev < 0, F.lit(0)).otherwise((band + 1) * b - lev)
    # nodes above this height in the tile, then the node's place by its positions, then its orientation
    before = (shl(1, d * height) - 1) / ((1 << d) - 1)
    place = F.lit(0).cast("bigint")
    for i in range(d):
        coefs = coefs.withColumn(f"tpos{i}", F.when(lev < 0, F.lit(0).cast("bigint")).otherwise(shr(F.col(f"pos{i}"), height)))
        place = place * shl(1, height) + F.pmod(F.col(f"pos{i}"), shl(1, height))
    slot = F.when(lev < 0, F.lit(0).cast("bigint")).otherwise((before.cast("bigint") + place) * ((1 << d) - 1) + F.col("orient"))
    return coefs.withColumn("band", band).withColumn("slot", slot)


def tile_key(spec: CubeSpec) -> list[str]:
    bands = [f"band{i}" for i in range(spec.d)] if spec.form == "standard" else ["band"]
    return [*bands, *(f"tpos{i}" for i in range(spec.d))]


def pack(coefs: DataFrame, spec: CubeSpec) -> DataFrame:
    """One row per tile: key, and the filled slots with their values in order of slot."""
    rows = assign(coefs, spec).groupBy(*tile_key(spec)).agg(F.sort_array(F.collect_list(F.struct("slot", "val"))).alias("coef"))
    return rows


def unpack(tiles: DataFrame, spec: CubeSpec) -> DataFrame:
    """(tile key, slot, val)."""
    return tiles.select(*tile_key(spec), F.inline("coef"))


def unpack_standard(tiles: DataFrame, spec: CubeSpec) -> DataFrame:
    """Coefficients with their addresses back from standard tiles (root totals included, other tile totals too)."""
    rows = unpack(tiles, spec)
    b = spec.b
    columns = []
    for i, n in enumerate(spec.bits):
        s = F.pmod(shr(F.col("slot"), b * (spec.d - 1 - i)), F.lit(1 << b))
        top = max(1, -(-n // b))
        height = F.floor(F.log2(F.greatest(s, F.lit(1)).cast("double"))).cast("int")
        lev = F.when(s == 0, F.when(F.col(f"band{i}") == top - 1, F.lit(-n)).otherwise(-(F.col(f"band{i}") + 1) * b)).otherwise((F.col(f"band{i}") + 1) * b - height)
        pos = F.when(s == 0, F.col(f"tpos{i}")).otherwise(shl(F.col(f"tpos{i}"), height) + s - shl(1, height))
        columns += [lev.cast("int").alias(f"lev{i}"), pos.cast("bigint").alias(f"pos{i}")]
    return rows.select(*columns, "val")


def root_anchored(coefs: DataFrame, n: int, b: int) -> DataFrame:
    """1-d tiles counted from the root, for comparison."""
    band = band_of(F.col("lev0"), b, n, "root")
    low = F.greatest(F.lit(n) - (band + 1) * b + 1, F.lit(1))
    height = F.when(F.col("lev0") < 0, F.lit(0)).otherwise(F.lit(n) - band * b - F.col("lev0"))
    tpos = F.when(F.col("lev0") < 0, F.lit(0).cast("bigint")).otherwise(shr(F.col("pos0"), height))
    return coefs.withColumn("band0", band.cast("int")).withColumn("tpos0", tpos).where(F.col("lev0").isNotNull() & (low >= 1))


def linear_blocks(coefs: DataFrame, spec: CubeSpec) -> DataFrame:
    """Layout without tiles: consecutive coefficients of the linear order, 2^(b d) to a block."""
    place = F.lit(0).cast("bigint")
    for i, n in enumerate(spec.bits):
        place = place * (1 << n) + ordinal(F.col(f"lev{i}"), F.col(f"pos{i}"), n)
    return coefs.withColumn("block", shr(place, spec.b * spec.d))


def leaf_tile_point(tiled: DataFrame, spec: CubeSpec, queries: DataFrame) -> DataFrame:
    """(q, value) of cells from their leaf tile alone: the tile totals end the paths at level b."""
    b = spec.b
    df = queries

    def node_of(i: int, top: int):
        x = F.col(f"x{i}")
        return lambda j: F.struct(j.alias("lev"), shr(x, j).alias("pos"), (sign(x, j) * shl(1, F.lit(top) - j)).alias("w"))

    for i, n in enumerate(spec.bits):
        top = min(b, n)

        ends = F.struct(F.lit(-top).alias("lev"), shr(F.col(f"x{i}"), top).alias("pos"), F.lit(1).cast("bigint").alias("w"))
        gaps = F.transform(F.sequence(F.lit(1), F.lit(top)), node_of(i, top))
        df = df.withColumn(f"e{i}", F.explode(F.concat(gaps, F.array(ends))))
    columns = [c for i in range(spec.d) for c in (F.col(f"e{i}.lev").alias(f"lev{i}"), F.col(f"e{i}.pos").alias(f"pos{i}"))]
    need = df.select("q", *columns, product([F.col(f"e{i}.w") for i in range(spec.d)]).alias("w"))
    hit = tiled.join(broadcast_if(need, QUERY_ROWS), spec.coefficient_key())
    sums = hit.groupBy("q").agg(F.sum(F.col("val") * F.col("w")).alias("s"))
    bits = sum(min(b, n) for n in spec.bits)
    return queries.select("q").join(sums, "q", "left").select("q", (F.coalesce("s", F.lit(0).cast("bigint")) / F.lit(float(1 << bits))).alias("value"))


def touched_1d(chunks: DataFrame, n: int, m: int, b: int) -> DataFrame:
    """(k0, kind, tiles): tiles that a chunk's shift and its split touch, counted over exact addresses."""
    inner = chunks.withColumn("lev", F.explode(F.sequence(F.lit(1), F.lit(m)))).withColumn("pos", F.explode(F.sequence(shl(F.col("k0"), F.lit(m) - F.col("lev")), shl(F.col("k0") + 1, F.lit(m) - F.col("lev")) - 1)))
    outer = chunks.withColumn("e", F.explode(split_path(F.col("k0"), m, n))).select("k0", F.col("e.lev").alias("lev"), F.col("e.pos").alias("pos"))
    rows = inner.select("k0", F.lit("shift").alias("kind"), "lev", "pos").unionByName(outer.select("k0", F.lit("split").alias("kind"), "lev", "pos"))
    band, tpos, _ = tile_of(F.col("lev"), F.col("pos"), b, n)
    return rows.groupBy("k0", "kind").agg(F.countDistinct(band, tpos).alias("tiles"))


