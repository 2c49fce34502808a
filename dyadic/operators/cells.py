"""Tables to cells: coded dimensions and exact measures, one row for each non-empty cell."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dyadic.functions.address import col
from dyadic.sources.shared import written

#: A dictionary of codes is broadcast up to so many values.
DICTIONARY_ROWS = 100_000


def by_hour(ts: str, origin: str) -> Column:
    return (F.datediff(F.col(ts), F.lit(origin).cast("date")) * 24 + F.hour(ts)).cast("bigint")


def by_minute(ts: str, origin: str) -> Column:
    return by_hour(ts, origin) * 60 + F.minute(ts)


def by_day(ts: str, origin: str) -> Column:
    return F.datediff(F.col(ts), F.lit(origin).cast("date")).cast("bigint")


def by_month(ts: str, first_year: int) -> Column:
    return ((F.year(ts) - first_year) * 12 + F.month(ts) - 1).cast("bigint")


def by_mod(key: str, n: int) -> Column:
    return F.pmod(F.col(key).cast("bigint"), F.lit(n).cast("bigint"))


def by_bucket(value: Column | str, width: int) -> Column:
    return F.floor(col(value) / width).cast("bigint")


def cents(value: str) -> Column:
    return F.round(F.col(value) * 100).cast("bigint")


def by_dict(df: DataFrame, column: str, name: str) -> DataFrame:
    """Adds the rank of a categorical value in alphabetical order.

    The distinct values are a table (counted when the plan is made); few are ranked in one window
    and broadcast, many by ranges and joined by a shuffle.
    """
    values = df.select(column).where(F.col(column).isNotNull()).distinct()
    if values.limit(DICTIONARY_ROWS + 1).count() <= DICTIONARY_ROWS:
        ranked = values.withColumn(name, (F.row_number().over(Window.orderBy(column)) - 1).cast("bigint"))
        return df.join(F.broadcast(ranked), column)
    return df.join(range_ranked(values, column, name), column)


def range_ranked(values: DataFrame, column: str, name: str) -> DataFrame:
    """Ranks of many distinct values: ranked inside range partitions, after the numbers of values before each."""
    part = free(values.columns, "part")
    ranged = written(values.repartitionByRange(column).withColumn(part, F.spark_partition_id()), "ranks")
    sizes = sorted((r[0], r[1]) for r in ranged.groupBy(part).count().collect())  # a row a partition
    before, total = [], 0
    for k, n in sizes:
        before.append(F.struct(F.lit(k).alias(part), F.lit(total).cast("bigint").alias(name)))
        total += n
    if not before:
        return values.withColumn(name, F.lit(0).cast("bigint"))
    offsets = values.sparkSession.range(1).select(F.inline(F.array(*before)))
    inside = F.row_number().over(Window.partitionBy(part).orderBy(column)) - 1
    return ranged.withColumn("inside", inside).join(F.broadcast(offsets), part).select(column, (F.col(name) + F.col("inside")).alias(name))


def free(columns: list[str], name: str) -> str:
    """A name that no column has."""
    while name in columns:
        name = f"_{name}"
    return name


def build(df: DataFrame, dims: list[Column], measure: Column) -> DataFrame:
    """(x0, ..., v): the measure summed by cell; null indices and null measures take no part, empty sums of 0 stay out."""
    named = df.select(*[c.cast("bigint").alias(f"x{i}") for i, c in enumerate(dims)], measure.alias("v"))
    for i in range(len(dims)):
        named = named.where(F.col(f"x{i}").isNotNull())
    return named.where("v IS NOT NULL").groupBy(*[f"x{i}" for i in range(len(dims))]).agg(F.sum("v").alias("v")).where("v <> 0")


def extent(cells: DataFrame, d: int) -> DataFrame:
    """(dim, high, bits): the greatest index of each dimension and the bits of its dyadic side."""
    highest = cells.agg(*[F.max(f"x{i}").alias(f"h{i}") for i in range(d)])
    rows = F.array(*[F.struct(F.lit(i).alias("dim"), F.coalesce(f"h{i}", F.lit(0).cast("bigint")).alias("high")) for i in range(d)])
    out = highest.select(F.inline(rows))
    return out.withColumn("bits", F.when(F.col("high") == 0, 0).otherwise(F.length(F.bin("high"))).cast("int"))


def fit_bits(cells: DataFrame, d: int) -> list[int]:
    return [r["bits"] for r in extent(cells, d).orderBy("dim").collect()]
