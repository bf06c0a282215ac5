"""Reading and writing the engine's tables."""

from __future__ import annotations

import json
import uuid
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_delta_files(spark: SparkSession, path: str, schema: StructType, fmt: str) -> DataFrame:
    """Inserts from csv, json, orc or parquet files under a fixed schema."""
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if fmt == "csv" else reader.format(fmt).load(path)


def write_sigma(df: DataFrame, path: str, version: int) -> str:
    """A version of the dependencies in a folder of its own; the manifest, a one-row table of its own name, names the latest."""
    target = f"{path}/version={version}-{uuid.uuid4().hex[:8]}"
    df.write.parquet(target)
    df.sparkSession.createDataFrame([(version, target)], "version long, path string").write.parquet(f"{path}/manifest/{version:09d}-{uuid.uuid4().hex[:8]}")
    return target


def read_sigma(spark: SparkSession, path: str) -> DataFrame:
    """The latest version."""
    latest = spark.read.option("recursiveFileLookup", True).parquet(f"{path}/manifest").orderBy(F.desc("version"), F.desc("path")).first()
    return spark.read.parquet(latest["path"])


def write_report(rows: Iterable[dict], path: str) -> None:
    with open(path, "w") as out:
        for row in rows:
            out.write(json.dumps(row) + "\n")
