"""Sources and sinks: files of other formats, a data source that reads one claimed sample."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "json", "csv", "orc")


def write_table(df: DataFrame, path: str, form: str = "parquet", partition_by: list[str] | None = None) -> None:
    """Writes with a header where the format has none of its own."""
    writer = df.write.mode("error").option("header", "true")
    (writer.partitionBy(*partition_by) if partition_by else writer).format(form).save(path)


def read_table(spark: SparkSession, path: str, form: str, schema: str) -> DataFrame:
    """Reads with the given schema: types are stated, never guessed."""
    return spark.read.schema(schema).option("header", "true").format(form).load(path)
