"""A Python data source over a tile store: ``spark.read.format("dyadic_tiles")``.

One partition for each file of the published zones. With ``pushdown`` the reader takes
equality, IN and range filters on bands, zone and tile positions and does not open the
folders that they rule out. Spark calls that only where
``spark.sql.python.filterPushdown.enabled`` is on, and refuses a reader with it where it is
off: :func:`read` looks at the setting and chooses. The files are reached through pyarrow's file systems.
"""

from __future__ import annotations

import operator
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.dataset as ds
from pyarrow.fs import FileSystem
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, In, InputPartition, LessThan, LessThanOrEqual

from dyadic.operators import tiles
from dyadic.sources import store

_COMPARE = {EqualTo: operator.eq, GreaterThan: operator.gt, GreaterThanOrEqual: operator.ge, LessThan: operator.lt, LessThanOrEqual: operator.le}


class TilePartition(InputPartition):
    """A file, and the band values of its folder."""

    def __init__(self, path: str, bands: tuple[int, ...]):
        super().__init__(path)
        self.path, self.bands = path, bands


class PlainReader(DataSourceReader):
    def __init__(self, options: dict):
        self.folder = options["path"]
        self.bands = options["bands"].split(",")
        self.positions = options["positions"].split(",")
        self.filters: list[Filter] = []

    def partitions(self) -> list[TilePartition]:
        system, root = FileSystem.from_uri(self.folder)
        about = store_manifest(system, root)
        self.zone_bits = about["zone_bits"]
        live = ds.dataset(f"{root}/zones-{about['zones']}", filesystem=system, format="parquet").to_table().to_pylist()
        out = []
        for zone in live:
            if all(self._may(f, zone) for f in self.filters):
                folder = "/".join([f"{root}/data/version={zone['version']}", *(f"{b}={zone[b]}" for b in self.bands), f"zone={zone['zone']}"])
                files = ds.dataset(folder, filesystem=system, format="parquet").files
                out += [TilePartition(f, tuple(zone[b] for b in self.bands)) for f in files]
        return out or [TilePartition("", ())]

    def _may(self, f: Filter, zone: dict) -> bool:
        """Whether a zone may hold rows that a filter keeps."""
        name = f.attribute[0]
        if name in self.bands:
            return zone[name] in f.value if isinstance(f, In) else _COMPARE[type(f)](zone[name], f.value)
        first = int(zone["zone"].split("_")[self.positions.index(name)]) << self.zone_bits
        last = first + (1 << self.zone_bits) - 1
        values = f.value if isinstance(f, In) else [f.value]
        if isinstance(f, (EqualTo, In)):
            return any(first <= v <= last for v in values)
        return _COMPARE[type(f)](first if isinstance(f, (LessThan, LessThanOrEqual)) else last, f.value)

    def read(self, partition: TilePartition) -> Iterator[pa.RecordBatch]:
        if not partition.path:
            return
        system, _ = FileSystem.from_uri(self.folder)
        for batch in ds.dataset(partition.path, filesystem=system, format="parquet").to_batches(columns=[*self.positions, "coef"]):
            columns = [pa.array([b] * batch.num_rows, pa.int32()) for b in partition.bands]
            yield pa.RecordBatch.from_arrays([*columns, *batch.columns], [*self.bands, *self.positions, "coef"])


class PruningReader(PlainReader):
    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:  # noqa: N802
        """Keeps the filters that rule zones out, and gives them all back: Spark applies them to the rows."""
        for f in filters:
            if isinstance(f, (In, *_COMPARE)) and len(f.attribute) == 1 and f.attribute[0] in (*self.bands, *self.positions):
                self.filters.append(f)
            yield f


class TileSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "dyadic_tiles"

    def schema(self) -> str:
        return ", ".join([*(f"{b} int" for b in self.options["bands"].split(",")), *(f"{p} bigint" for p in self.options["positions"].split(",")), "coef array<struct<slot:bigint,val:bigint>>"])

    def reader(self, schema) -> DataSourceReader:
        return (PruningReader if self.options.get("pushdown") == "true" else PlainReader)(dict(self.options))


def store_manifest(system: FileSystem, root: str) -> dict:
    import json

    from pyarrow.fs import FileSelector

    files = [f.path for f in system.get_file_info(FileSelector(f"{root}/manifest")) if f.base_name.startswith("part-")]
    with system.open_input_stream(files[0]) as stream:
        return json.loads(stream.read())


def read(spark: SparkSession, path: str) -> DataFrame:
    """A tile store through the data source, with pruning where the session allows it."""
    spec = store.spec_of(store.manifest(spark, path))
    spark.dataSource.register(TileSource)
    names = tiles.tile_key(spec)
    bands = [n for n in names if n.startswith("band")]
    pushdown = spark.conf.get("spark.sql.python.filterPushdown.enabled", "false")
    where = path if "://" in path else f"file://{path}"
    return spark.read.format("dyadic_tiles").options(path=where, bands=",".join(bands), positions=",".join(n for n in names if n not in bands), pushdown=pushdown).load()


