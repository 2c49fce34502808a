"""Cost counters from address algebra, and the closed forms they are compared with.

A counter is computed from the occupied chunks and the addresses their shift and
split touch, or counted while a method runs (the workloads). Per dimension a chunk touches
``own`` addresses by shift (its gaps) and ``up`` by split (its path and the root).
"""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dyadic.functions.address import shr
from dyadic.plans.spec import CubeSpec


def shift_split_counts(form: str, d: int, n: int, m: int) -> tuple[int, int]:
    """Coefficients that one chunk shifts and splits."""
    if form == "standard":
        shift = ((1 << m) - 1) ** d
        return shift, ((1 << m) + n - m) ** d - shift
    return (1 << d * m) - 1, ((1 << d) - 1) * (n - m) + 1


def tiles_per_dim(n: int, m: int, b: int) -> tuple[int, int]:
    """Tiles of a chunk's sub-tree, and further tiles of its path: exact for leaf-anchored bands."""
    bands = range(0, max(1, -(-n // b)))
    inner, outer = 0, 0
    for band in bands:
        low, top = band * b + 1, (band + 1) * b
        if low > n:
            break
        if m >= low:  # the chunk has nodes in this band
            inner += 1 << max(0, m - top)
        else:
            outer += 1
    return inner, outer


def tile_counts(form: str, d: int, n: int, m: int, b: int) -> tuple[int, int]:
    """Tiles that one chunk's shift touches, and further ones of its split."""
    inner, outer = tiles_per_dim(n, m, b)
    if form == "standard":
        inner = max(inner, 1 if outer == 0 else inner)
        return inner**d, (inner + outer) ** d - inner**d
    bands = range(0, max(1, -(-n // b)))
    inside = sum(1 << d * max(0, m - (band + 1) * b) for band in bands if m >= band * b + 1)
    return inside, outer


def occupied(cells: DataFrame, spec: CubeSpec, m: int) -> DataFrame:
    return cells.select(*[shr(F.col(f"x{i}"), m).alias(f"k{i}") for i in range(spec.d)]).distinct()


def touched(chunks: DataFrame, per_chunk: list[tuple[str, int, int, int]]) -> DataFrame:
    """(form, d, chunks, shift, split): what all occupied chunks (k0, ...) of a cube's first d dimensions shift and split;
    ``per_chunk`` has (form, d, shift, split) of one."""
    most = max(d for _, d, _, _ in per_chunk)
    counts = chunks.agg(F.array(*[F.countDistinct(*[f"k{i}" for i in range(d + 1)]) for d in range(most)]).alias("counts"))
    rows = frame(chunks.sparkSession, per_chunk, [("form", "string"), ("d", "int"), ("shift", "bigint"), ("split", "bigint")])
    each = counts.crossJoin(rows).withColumn("chunks", F.element_at("counts", F.col("d")))
    return each.select("form", "d", "chunks", (F.col("chunks") * F.col("shift")).alias("shift"), (F.col("chunks") * F.col("split")).alias("split"))


def bulk_rows(cells: DataFrame, spec: CubeSpec, ms: list[int], b: int, unit: str) -> DataFrame:
    """(method, form, n, m, b, d, unit, reads, writes, total): touches of the bulk methods over the occupied chunks.

    One convention for all: an occupied chunk counts with all its coefficients (or all its tiles), and a touch is
    a read and a write. A chunked method touches what a chunk shifts and splits; the z-ordered one
    touches each coefficient or tile once; the pass-based baseline touches all its data, the cells
    of the occupied chunks or the blocks of 2^b cells a side, once for each ceil(n / m) levels' pass.
    """
    d, n = spec.d, spec.bits[0]
    parts = None
    blocks = occupied(cells, spec, b).agg(F.count("*").alias("blocks"))
    for m in ms:
        chunks = occupied(cells, spec, m)
        count = chunks.agg(F.count("*").alias("chunks"))
        rows = []
        for form in ("standard", "cubic"):
            per = sum(shift_split_counts(form, d, n, m)) if unit == "coefficient" else sum(tile_counts(form, d, n, m, b))
            rows.append(count.select(F.lit("chunked").alias("method"), F.lit(form).alias("form"), F.lit(m).alias("m"), (F.col("chunks") * per).cast("bigint").alias("touches")))
        rows.append(zorder_touches(chunks, d, n, m, b, unit).select(F.lit("zorder"), F.lit("cubic"), F.lit(m), F.col("touches")))
        passes = -(-n // m) if m else n
        data = count.select((F.col("chunks") * (passes << d * m)).cast("bigint").alias("touches")) if unit == "coefficient" else blocks.select((F.col("blocks") * passes).cast("bigint").alias("touches"))
        rows.append(data.select(F.lit("multipass"), F.lit("standard"), F.lit(m), F.col("touches")))
        for row in rows:
            parts = row if parts is None else parts.union(row)
    return parts.select("method", "form", F.lit(n).alias("n"), "m", F.lit(b).alias("b"), F.lit(d).alias("d"), F.lit(unit).alias("unit"), F.col("touches").alias("reads"), F.col("touches").alias("writes"), (2 * F.col("touches")).cast("bigint").alias("total"))


def zorder_touches(chunks: DataFrame, d: int, n: int, m: int, b: int, unit: str) -> DataFrame:
    """Distinct coefficients (or tiles) over all chunks: each is written once."""
    per = (1 << d * m) - 1
    if unit == "coefficient":
        ups = chunks.withColumn("lev", F.explode(F.sequence(F.lit(m + 1), F.lit(n)))) if m < n else chunks.withColumn("lev", F.lit(n)).where(F.lit(False))
        nodes = ups.select("lev", *[shr(F.col(f"k{i}"), F.col("lev") - m).alias(f"k{i}") for i in range(d)]).distinct().agg((F.count("*") * ((1 << d) - 1) + 1).alias("up"))
        return chunks.agg((F.count("*") * per).alias("own")).crossJoin(nodes).select((F.col("own") + F.col("up")).cast("bigint").alias("touches"))
    own, shared = 0, None
    for band in range(max(1, -(-n // b))):
        if m >= band * b + 1 and min((band + 1) * b, max(n, 1)) <= m:  # the chunk's own tiles
            own += 1 << d * max(0, m - (band + 1) * b)
            continue
        tiles = chunks.select(F.lit(band).alias("band"), *[shr(F.col(f"k{i}"), max(0, min((band + 1) * b, 62) - m)).alias(f"t{i}") for i in range(d)]).distinct()
        shared = tiles if shared is None else shared.union(tiles)
    distinct = shared.agg(F.count("*").alias("s")) if shared is not None else chunks.agg(F.lit(0).cast("bigint").alias("s"))
    return chunks.agg((F.count("*") * own).alias("own")).crossJoin(distinct).select((F.col("own") + F.col("s")).cast("bigint").alias("touches"))


def predict(method: str, n: int, m: int, b: int, d: int, k: int = 0, t: int = 0, nz: int = 0) -> float:
    """Closed forms of the results; N, M, B are the sides 2^n, 2^m, 2^b, t the bits of the growing dimension."""
    N, M, B, D = 2.0**n, 2.0**m, 2.0**b, 2.0**d
    log_b = lambda x: math.log2(x) / b if b else 0.0
    return {
        "bulk_standard_coefficients": lambda: (N + N / M * (n - m)) ** d,
        "bulk_standard_blocks": lambda: (N / B + N / M * log_b(N / M)) ** d,
        "bulk_standard_sparse": lambda: (nz + nz / M * (n - m)) ** d,
        "bulk_cubic_coefficients": lambda: N**d + (D - 1) * (N / M) ** d * (n - m),
        "bulk_cubic_blocks": lambda: (N / B) ** d + (D - 1) * (N / M) ** d * log_b(N / M),
        "bulk_zorder_coefficients": lambda: N**d,
        "bulk_zorder_blocks": lambda: (N / B) ** d,
        "multipass_coefficients": lambda: N**d * (n / m if m else n),
        "expansion": lambda: N**d,
        "append_chunk": lambda: (M + n - m) ** d,
        "stream_memory_1d": lambda: k + B + (n - b),
        "stream_item_1d": lambda: 1 + (n - b) / B,
        "stream_memory_standard": lambda: k + M**d + N ** (d - 1) * (t - m),
        "stream_memory_hybrid": lambda: k + M**d + (D - 1) * (n - m) + (t - n),
        "select_standard": lambda: (M + n - m) ** d,
        "select_cubic": lambda: M**d + (D - 1) * (n - m),
        "shift_tiles": lambda: (M / B) ** d,
        "split_tiles_standard": lambda: (M / B + log_b(N / M)) ** d - (M / B) ** d,
        "split_tiles_cubic": lambda: (D - 1) * log_b(N / M),
    }[method]()


METHODS = ("bulk_standard_coefficients", "bulk_standard_blocks", "bulk_cubic_coefficients", "bulk_cubic_blocks", "bulk_zorder_coefficients", "bulk_zorder_blocks", "multipass_coefficients", "expansion", "append_chunk", "select_standard", "select_cubic", "shift_tiles", "split_tiles_standard", "split_tiles_cubic")


def per_item_1d(n: int, b: int) -> float:
    """Coefficient operations per stream item with a buffer of 2^b."""
    B = 1 << b
    return ((B - 1) + (n - b) + 1) / B


def per_item(form: str, d: int, n: int, t: int, m: int) -> float:
    """The same in d dimensions: N^(d-1) x T cubes with cubic buffers of 2^m a side."""
    cells = 1 << d * m
    if form == "hybrid":
        return (((1 << d * m) - 1) + ((1 << d) - 1) * (n - m) + (t - n) + 1) / cells
    own = (1 << m) - 1
    total = ((own + n - m + 1) ** (d - 1)) * (own + t - m + 1)
    return total / cells


def stream_memory(form: str, d: int, n: int, t: int, m: int, k: int) -> int:
    if form == "standard":
        return k + (1 << d * m) + (1 << n * (d - 1)) * (t - m)
    return k + (1 << d * m) + ((1 << d) - 1) * (n - m) + (t - n)


def footprint(k: int, crest: int, buffer: int, bytes_per_term: int) -> int:
    return bytes_per_term * (k + crest + buffer)


def frame(spark: SparkSession, rows: list[tuple], schema: list[tuple[str, str]]) -> DataFrame:
    """A small table of constants, as a local relation."""
    text = lambda v: "NULL" if v is None else str(v).lower() if isinstance(v, bool) else f"'{v}'" if isinstance(v, str) else repr(v)
    values = ", ".join(f"({', '.join(map(text, r))})" for r in rows)
    columns = ", ".join(f"CAST({name} AS {kind}) AS {name}" for name, kind in schema)
    return spark.sql(f"SELECT {columns} FROM VALUES {values} AS t({', '.join(name for name, _ in schema)})")


def utilisation(needed: DataFrame, tiles: list[Column], b: int, d: int) -> DataFrame:
    """Used over fetched coefficients of queries (q, addresses): distinct tiles times their size."""
    used = needed.groupBy("q").agg(F.count("*").alias("used"), F.countDistinct(*tiles).alias("tiles"))
    return used.select("q", "used", "tiles", (F.col("used") / (F.col("tiles") * (1 << b * d))).alias("share"))


def wall(spark: SparkSession, make: Callable[[], DataFrame]) -> dict[str, float]:
    """Makes a query and runs it into nothing: seconds by the clock, task seconds, and MB read, shuffled and spilled, from the status store."""
    sc = spark.sparkContext
    before = _totals(sc)
    began = time.time()
    make().write.format("noop").mode("overwrite").save()
    took = time.time() - began
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    after = _totals(sc)
    return {"seconds": round(took, 3)} | {k: round(after[k] - before[k], 3) for k in after}


def _totals(sc) -> dict[str, float]:
    sums = {"task_seconds": 0.0, "input_mb": 0.0, "shuffle_mb": 0.0, "spill_mb": 0.0}
    stages = sc._jsc.sc().statusStore().stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), sc._jvm.java.util.ArrayList())
    for i in range(stages.size()):
        x = stages.apply(i)
        sums["task_seconds"] += x.executorRunTime() / 1e3
        sums["input_mb"] += x.inputBytes() / 1e6
        sums["shuffle_mb"] += x.shuffleWriteBytes() / 1e6
        sums["spill_mb"] += x.diskBytesSpilled() / 1e6
    return sums
