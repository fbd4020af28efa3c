"""Uncertain views kept with their lineage: plain expectations could not be queried further."""

from __future__ import annotations

from pyspark.sql import SparkSession
from ..operators.model import Base, UncertainFrame


def save_view(uf: UncertainFrame, path: str) -> None:
    """The rows and, beside them, the lineage that names their variable columns."""
    uf.df.write.mode("overwrite").parquet(f"{path}/rows")
    lineage = [(i, b.alias, b.relation) for i, b in enumerate(uf.lineage)]
    uf.df.sparkSession.createDataFrame(lineage, "at int, alias string, relation string").coalesce(1).write.mode("overwrite").parquet(f"{path}/lineage")


def load_view(spark: SparkSession, path: str) -> UncertainFrame:
    lineage = spark.read.parquet(f"{path}/lineage").orderBy("at").collect()  # one row per base table of a query
    return UncertainFrame(spark.read.parquet(f"{path}/rows"), tuple(Base(r["alias"], r["relation"]) for r in lineage))


def read_any(spark: SparkSession, path: str, schema: str, kind: str = "parquet"):
    """A table in parquet, orc, csv (with header) or json, with a stated schema."""
    return spark.read.schema(schema).format(kind).option("header", True).load(path)


def write_bucketed(df, table: str, keys: list[str], buckets: int, order: list[str]) -> None:
    """A table bucketed and sorted by its join keys: joins on them need no shuffle of it."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*order).saveAsTable(table)
