"""``spark.read.format("samplepool")``: rows of one sample that was claimed from a pool."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

from ..pool import BUCKET


class SamplePoolSource(DataSource):
    """Options: path of the batch's data folder, sid, per_bucket (64, or as the batch's meta file says). For pools on file systems that the executors mount; Spark's own reader
    (``SamplePool.claim``) serves all others."""

    @classmethod
    def name(cls) -> str:
        return "samplepool"

    def schema(self) -> StructType:
        raise ValueError("give the sample's schema with .schema(...)")

    def reader(self, schema: StructType) -> DataSourceReader:
        return _Reader(schema, self.options)


class _Reader(DataSourceReader):
    def __init__(self, schema: StructType, options: dict[str, str]):
        self.names, self.options = schema.names, dict(options)

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(int(self.options["sid"]))]

    def read(self, partition: InputPartition) -> Iterator:
        import pyarrow.dataset as ds

        sid, per_bucket = partition.value, int(self.options.get("per_bucket", 64))
        bucket = f"{self.options['path'].removeprefix('file://')}/{BUCKET}={sid // per_bucket}"
        yield from ds.dataset(bucket, format="parquet").to_table(columns=list(self.names), filter=ds.field("sid") == sid).to_batches()


def register(spark: SparkSession) -> None:
    spark.dataSource.register(SamplePoolSource)
