"""Reading and writing tables: batch files of several formats, file streams, basket text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schemas import struct_of

FORMATS = ("parquet", "orc", "json", "csv", "text")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def save(df: DataFrame, path: str, fmt: str = "parquet", by: list[str] | None = None) -> None:
    if fmt not in FORMATS:
        raise ValueError(f"no such format: {fmt}")
    w = df.write.mode("overwrite").format(fmt)
    if fmt == "csv":
        w = w.option("header", True).option("escape", '"')
    (w.partitionBy(*by) if by else w).save(path)


def load(spark: SparkSession, path: str, fmt: str, schema) -> DataFrame:
    """Never infers: the schema is given."""
    r = spark.read.format(fmt).schema(schema)
    return (r.option("header", True).option("escape", '"') if fmt == "csv" else r).load(path)


def stream_table(spark: SparkSession, path: str, name: str, max_files: int = 1) -> DataFrame:
    """A folder of Parquet files of a known table as a stream, so many files a micro-batch."""
    return spark.readStream.schema(struct_of(name)).option("maxFilesPerTrigger", max_files).parquet(path)


def rate_stream(spark: SparkSession, rows_per_second: int = 100) -> DataFrame:
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()


def read_basket_text(spark: SparkSession, path: str, sep: str = r"\s+") -> DataFrame:
    """Classic basket files, a transaction a line: (tid, items) with items distinct and sorted."""
    lines = spark.read.text(path).where(F.trim("value") != "")
    items = F.array_sort(F.array_distinct(F.array_remove(F.split(F.trim("value"), sep), "")))
    return lines.select(F.concat_ws(":", F.input_file_name(), F.monotonically_increasing_id()).alias("tid"), items.alias("items"))
