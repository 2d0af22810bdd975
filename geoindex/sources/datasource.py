"""A stored kd index as a relation: ``spark.read.format('geoindex').option('path', ...)``.

Comparison filters on coordinates are turned into a rectangle; only blocks whose
cell meets it are read, a partition a block group. The filters stay with Spark as
residual predicates.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual
from pyspark.sql.types import StructType


class BlockGroup(InputPartition):
    def __init__(self, bucket: int, blocks: list[int]):
        super().__init__((bucket, blocks))
        self.bucket, self.blocks = bucket, blocks


class IndexSource(DataSource):
    """Options: path (a folder written by ``Index.save``)."""

    @classmethod
    def name(cls) -> str:
        return "geoindex"

    def schema(self) -> str:
        import pyarrow.dataset as ds

        from ..operators.files import file_system

        store, path = file_system(f"{self.options['path']}/points")
        kinds = {"int64": "long", "int32": "int", "double": "double", "string": "string", "float": "float"}
        return ", ".join(f"{f.name} {kinds[str(f.type)]}" for f in ds.dataset(path, filesystem=store, format="parquet").schema)

    def reader(self, schema: StructType) -> DataSourceReader:
        return IndexReader(self.options["path"], schema)


class IndexReader(DataSourceReader):
    def __init__(self, path: str, schema: StructType):
        self.path, self.schema, self.low, self.high = path, schema, {}, {}

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            name = f.attribute[0] if isinstance(f, (EqualTo, GreaterThan, GreaterThanOrEqual, LessThan, LessThanOrEqual)) else None
            if name and name[:1] == "x" and name[1:].isdigit():
                if isinstance(f, (EqualTo, GreaterThan, GreaterThanOrEqual)):
                    self.low[int(name[1:])] = max(float(f.value), self.low.get(int(name[1:]), float("-inf")))
                if isinstance(f, (EqualTo, LessThan, LessThanOrEqual)):
                    self.high[int(name[1:])] = min(float(f.value), self.high.get(int(name[1:]), float("inf")))
            yield f

    def partitions(self) -> Sequence[InputPartition]:
        import pyarrow.dataset as ds

        from ..operators.files import file_system

        store, path = file_system(f"{self.path}/nodes")
        nodes = ds.dataset(path, filesystem=store, format="parquet").to_table(columns=["block_id", "lo", "hi", "cnt"]).to_pylist()
        groups: dict[int, list[int]] = {}
        for n in nodes:
            if n["block_id"] is None or not n["cnt"]:
                continue
            apart = any(n["hi"][k] < v for k, v in self.low.items()) or any(n["lo"][k] > v for k, v in self.high.items())
            if not apart:
                groups.setdefault(n["block_id"] // 16, []).append(n["block_id"])
        return [BlockGroup(b, blocks) for b, blocks in sorted(groups.items())]

    def read(self, partition: InputPartition) -> Iterator:
        import pyarrow.compute as pc
        import pyarrow.dataset as ds

        from ..operators.files import file_system

        store, path = file_system(f"{self.path}/points")
        data = ds.dataset(path, filesystem=store, format="parquet")
        wanted = pc.field("block_id").isin(partition.blocks)
        yield from data.to_table(columns=self.schema.names, filter=wanted).to_batches()


def register(spark: SparkSession) -> None:
    """Make the format known and let Spark hand filters to it (a runtime setting)."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(IndexSource)

