"""Tables in, answers out."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "orc", "csv", "json", "text")


def load(spark: SparkSession, where: str, name: str, *, format: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """A table of a folder; csv and json want a schema, so that nothing is read twice to guess it."""
    if format not in FORMATS:
        raise ValueError(f"unknown format: {format}")
    reader = spark.read.format(format).options(**options)
    reader = reader.schema(schema) if schema else reader
    return reader.load(f"{where}/{name}.{format}")


def table(spark: SparkSession, name: str) -> DataFrame:
    return spark.read.table(name)


def literal(spark: SparkSession, rows: Sequence[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(list(rows), schema)


def save(df: DataFrame, path: str, *, format: str = "parquet", partition_by: Sequence[str] = (), mode: str = "errorifexists") -> None:
    df.write.format(format).mode(mode).partitionBy(*partition_by).save(path)


def save_bucketed(df: DataFrame, name: str, keys: Sequence[str], buckets: int, mode: str = "errorifexists") -> None:
    """A table bucketed and sorted by its join keys: messages and joins on them need no exchange."""
    df.write.mode(mode).bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)


def drain(df: DataFrame) -> None:
    """Compute everything, keep nothing."""
    df.write.format("noop").mode("overwrite").save()


def write_script(statements: Sequence[str], path: str) -> None:
    with open(path, "w") as out:
        out.write(";\n\n".join(statements) + ";\n")
