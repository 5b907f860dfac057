"""Scans of the given tables, and sinks of indexes and reports."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def scan(spark: SparkSession, sf_dir: str, name: str, cols: list[str] | None = None, where: str | None = None) -> DataFrame:
    """A table with pruned columns and a pushed-down filter."""
    df = spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")
    df = df.where(where) if where else df
    return df.select(*cols) if cols else df


def save_index(tables: dict[str, DataFrame], path: str, buckets: int = 16) -> None:
    """Index tables as Parquet, those with a group split by its bucket."""
    for name, df in tables.items():
        out = df
        if "group_id" in df.columns:
            out = df.selectExpr("*", f"pmod(group_id, {buckets}) as group_bucket")
            out.write.mode("overwrite").partitionBy("group_bucket").parquet(f"{path}/{name}")
        else:
            out.write.mode("overwrite").parquet(f"{path}/{name}")


def load_index(spark: SparkSession, path: str, name: str, buckets: list[int] | None = None) -> DataFrame:
    """An index table; ``buckets`` prunes to those partitions."""
    df = spark.read.parquet(f"{path}/{name}")
    return df.where(df["group_bucket"].isin(buckets)) if buckets is not None else df


def sink_report(df: DataFrame, path: str, fmt: str = "csv") -> None:
    df.write.mode("overwrite").format(fmt).options(header=True).save(path)
