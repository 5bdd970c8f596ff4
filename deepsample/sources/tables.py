"""Reading the given tables; columns are pruned and filters pushed at the scan."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None, format: str = "parquet", schema=None) -> DataFrame:
    """A table of sf_dir. Text formats need a schema: none is inferred."""
    if format == "parquet":
        df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    else:
        if schema is None and format in ("csv", "json"):
            raise ValueError(f"{format} needs a schema")
        reader = spark.read.format(format)
        reader = reader.schema(schema) if schema is not None else reader
        df = (reader.option("header", True) if format == "csv" else reader).load(f"{sf_dir}/{name}.{format}")
    return df.select(*columns) if columns else df
