"""Stored tables: column-pruned parquet scans, logs in other formats, and checked referential facts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def load(spark: SparkSession, folder: str, table: str) -> DataFrame:
    """A table's rows; Catalyst prunes the columns and pushes the filters of what is built on it."""
    return spark.read.parquet(f"{folder.rstrip('/')}/{table}.parquet")


def load_log(spark: SparkSession, path: str, schema: StructType | str, format: str = "parquet") -> DataFrame:
    """An update log in parquet, ORC, CSV or JSON, never with an inferred schema."""
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if format == "csv" else reader.format(format).load(path)


def literal(spark: SparkSession, rows: list[tuple[int, ...]], columns: list[str]) -> DataFrame:
    """A few rows of integers as a relation that is part of the plan itself."""
    if not rows:
        return spark.range(0).select(*(F.col("id").alias(c) for c in columns))
    values = ", ".join("(" + ", ".join(f"{int(v)}L" for v in row) + ")" for row in rows)
    return spark.sql(f"SELECT * FROM VALUES {values} AS t({', '.join(columns)})")


def check_fk(child: DataFrame, column: str, parent: DataFrame, key: str) -> bool:
    """No child without its parent; null references count as none."""
    return child.where(f"{column} is not null").join(parent.select(key), child[column] == parent[key], "left_anti").isEmpty()
