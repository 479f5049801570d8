"""A Python data source over packed tile files with push-down on tile_id.

The files are listed and their bounds read on the driver; executors read only
row groups that a pushed filter leaves. It opens local or mounted paths with
pyarrow, for folders every executor sees; elsewhere use ``tiling.read_tiles``.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThanOrEqual, In, InputPartition, LessThanOrEqual

from tilegraph.tiling.encode import PACKED


class TileSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "curve_tiles"

    def schema(self) -> str:
        return PACKED

    def reader(self, schema) -> DataSourceReader:
        return TileReader(self.options["path"])


class _Group(InputPartition):
    def __init__(self, path: str, group: int):
        self.path, self.group = path, group


class TileReader(DataSourceReader):
    def __init__(self, path: str):
        self.path, self.low, self.high, self.only = path, None, None, None

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            if getattr(f, "attribute", None) == ("tile_id",):
                if isinstance(f, EqualTo):
                    self.only = {f.value}
                elif isinstance(f, In):
                    self.only = set(f.value)
                elif isinstance(f, GreaterThanOrEqual):
                    self.low = f.value
                elif isinstance(f, LessThanOrEqual):
                    self.high = f.value
            yield f  # Spark tests each row again; here they prune row groups

    def _meets(self, low: int, high: int) -> bool:
        if self.low is not None and high < self.low or self.high is not None and low > self.high:
            return False
        return self.only is None or any(low <= x <= high for x in self.only)

    def partitions(self) -> list[InputPartition]:
        import glob

        import pyarrow.parquet as pq

        out = []
        for path in sorted(glob.glob(f"{self.path}/*.parquet")):
            meta = pq.ParquetFile(path).metadata
            at = meta.schema.names.index("tile_id")
            for g in range(meta.num_row_groups):
                s = meta.row_group(g).column(at).statistics
                if s is None or not s.has_min_max or self._meets(s.min, s.max):
                    out.append(_Group(path, g))
        return out or [_Group("", -1)]

    def read(self, partition: _Group):
        import pyarrow.parquet as pq

        if partition.group < 0:
            return
        names = [field.split()[0] for field in PACKED.split(", ")]
        for b in pq.ParquetFile(partition.path).read_row_group(partition.group, columns=names).to_batches(max_chunksize=64):
            yield from (tuple(r[n] for n in names) for r in b.to_pylist())


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(TileSource)
