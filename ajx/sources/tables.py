"""Scans and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def load(spark: SparkSession, sf_dir: str, name: str, cols: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def read_rel(spark: SparkSession, fmt: str, path: str, schema: str, **options) -> DataFrame:
    """parquet, orc, json, csv or text; the schema is given, never inferred."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def write_rel(df: DataFrame, fmt: str, path: str, partition_by: list[str] | None = None, mode: str = "errorifexists", **options) -> None:
    df.write.mode(mode).format(fmt).options(**options).partitionBy(*(partition_by or [])).save(path)


def from_rows(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def range_rel(spark: SparkSession, n: int, **attrs: str) -> DataFrame:
    """n tuples; attributes are SQL expressions over `id`."""
    return spark.range(n).selectExpr(*(f"CAST({x} AS BIGINT) AS {a}" for a, x in attrs.items()))


def write_bucketed(df: DataFrame, name: str, v: str, n: int) -> None:
    """A table bucketed and sorted on v: later joins and degree counts on v need no shuffle."""
    df.write.mode("overwrite").bucketBy(n, v).sortBy(v).saveAsTable(name)


def register(rels: dict[str, DataFrame]) -> None:
    for name, df in rels.items():
        df.createOrReplaceTempView(name)
