"""Scans of the given tables and round trips through other formats."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession


def work_path(spark: SparkSession, what: str) -> str:
    """A new path in the folder that the cluster shares.

    Where none is named, one machine is enough for a local master; executors
    elsewhere couldn't read what is written, so that is refused.
    """
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir has to name a folder that driver and executors share")
        base = spark.conf.get("spark.sql.warehouse.dir")
    return f"{base.rstrip('/')}/{what}-{uuid.uuid4().hex}"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def reload_as(df: DataFrame, path: str, fmt: str) -> DataFrame:
    """Write ``df`` as csv, json, orc or parquet and read it with its own schema."""
    options = {"header": "true", "timestampNTZFormat": "yyyy-MM-dd'T'HH:mm:ss.SSSSSS"} if fmt in ("csv", "json") else {}
    df.write.format(fmt).options(**options).mode("overwrite").save(path)
    return df.sparkSession.read.format(fmt).options(**options).schema(df.schema).load(path)
