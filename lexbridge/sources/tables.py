"""Reading the given tables and other formats, with explicit columns so that scans stay narrow."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    found = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return found.select(*columns) if columns else found


def dictionary_file(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """A dictionary (f, e) from CSV, JSON lines or tab-separated text."""
    schema = "f string, e string"
    if kind == "json":
        return spark.read.schema(schema).json(path)
    return spark.read.schema(schema).csv(path, sep="\t" if kind == "text" else ",", header=kind == "csv")


def bitext_files(spark: SparkSession, path: str, kind: str = "json") -> DataFrame:
    """Aligned sentences (pair_id, sent_id, f, e) with token arrays, from JSON lines or Parquet."""
    schema = "pair_id string, sent_id string, f array<string>, e array<string>"
    return spark.read.schema(schema).json(path) if kind == "json" else spark.read.schema(schema).parquet(path)
