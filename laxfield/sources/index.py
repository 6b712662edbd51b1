"""Readers of values and the stored term index."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

from laxfield.operators.model import wide_to_values

VALUES = "source string, etype string, entity_id string, attr string, value string"


def scratch(spark: SparkSession, what: str) -> str:
    """A new place in the folder that driver and executors share, as ``spark.checkpoint.dir`` names it; in a local session without it, in a temporary one."""
    sc = spark.sparkContext
    named, current = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None), sc._jsc.sc().getCheckpointDir()
    folder = named or (current.get() if current.isDefined() else None)
    if folder is None and not sc.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    return f"{(folder or tempfile.mkdtemp(prefix='laxfield-')).rstrip('/')}/laxfield-{what}-{uuid.uuid4().hex}"


def read_values(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Long values from parquet, csv or json; schemas are given, never inferred."""
    reader = spark.read if fmt == "parquet" else spark.read.schema(VALUES)
    return reader.csv(path, header=True, schema=VALUES) if fmt == "csv" else reader.format(fmt).load(path)


def read_wide(df: DataFrame, id_col: str, source: str, etype: str) -> DataFrame:
    return wide_to_values(df, id_col, [c for c in df.columns if c != id_col], source, etype)


def write_index(terms: DataFrame, path: str, mode: str = "overwrite") -> None:
    """Partitioned by source and attribute and sorted by term, so a predicate reads few row groups."""
    terms.repartition("source", "attr", "term").sortWithinPartitions("source", "attr", "term").write.mode(mode).partitionBy("source", "attr").parquet(path)


def write_buckets(terms: DataFrame, table: str, buckets: int = 64) -> None:
    """A copy bucketed by entity, for joins of pairs with their terms without a shuffle."""
    terms.write.mode("overwrite").bucketBy(buckets, "entity_id").sortBy("entity_id").saveAsTable(table)


def read_index(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)
