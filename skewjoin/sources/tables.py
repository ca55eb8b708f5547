"""Reading and writing tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """A given table; only ``columns`` reach the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read(spark: SparkSession, path: str, fmt: str, schema: StructType | str | None = None, **options) -> DataFrame:
    """csv, json, orc, text or parquet, with a schema or an inferred one."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def keyed(df: DataFrame, key: str, *payload: str, alias: str = "key") -> DataFrame:
    """The key/value view of a table."""
    return df.select(df[key].alias(alias), *payload)


def write(df: DataFrame, path: str, mode: str = "errorifexists", partition_by: tuple[str, ...] = (), fmt: str = "parquet") -> None:
    writer = df.write.mode(mode).format(fmt)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def write_parts(matched: DataFrame, missed: DataFrame, path: str, mode: str = "errorifexists") -> None:
    """The two parts of an outer join side by side, as they come out of different stages."""
    write(matched, f"{path}/matched", mode)
    write(missed, f"{path}/missed", mode)
