"""Readers and writers: Parquet tables, delimited edge lists, embeddings."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

EDGES = "src long, dst long, w double"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def edges_csv(spark: SparkSession, path: str, schema: str = EDGES, sep: str = ",", header: bool = False) -> DataFrame:
    return spark.read.schema(schema).csv(path, sep=sep, header=header)


def edges_json(spark: SparkSession, path: str, schema: str = EDGES) -> DataFrame:
    return spark.read.schema(schema).json(path)


def save_embedding(emb: DataFrame, path: str) -> None:
    """Parquet by attribute, rows near each other in node order."""
    emb.repartitionByRange("attr", "node_id").sortWithinPartitions("attr", "node_id").write.mode("overwrite").partitionBy("attr").parquet(path)


def load_embedding(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)
