"""Reading and writing tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

#: The key that slices of an update stream are cut by.
KEYS = {"customer": "c_custkey", "orders": "o_orderkey", "lineitem": "l_orderkey", "part": "p_partkey", "supplier": "s_suppkey", "events": "event_id"}
FORMATS = ("parquet", "orc", "json", "csv", "text")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, path: str, fmt: str, schema: StructType | str | None = None, **options) -> DataFrame:
    """A table in one of FORMATS; text, csv and json need a schema, none is inferred."""
    if fmt not in FORMATS:
        raise ValueError(f"no format {fmt}")
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt} needs a schema")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema is not None else reader).format(fmt).load(path)


def write(df: DataFrame, path: str, fmt: str, partition_by: tuple[str, ...] = (), mode: str = "error", **options) -> None:
    writer = df.write.mode(mode).options(**options).format(fmt)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def write_bucketed(df: DataFrame, name: str, buckets: int, keys: tuple[str, ...], mode: str = "overwrite") -> None:
    """A table whose joins and groupings by `keys` need no exchange."""
    df.write.mode(mode).bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)
