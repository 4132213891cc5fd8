"""Tables in and out: given Parquet tables, user files, stored cubes and findings."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def load(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_user(spark: SparkSession, path: str, kind: str, **options) -> DataFrame:
    """csv, json, orc or parquet files, or a catalog table."""
    if kind == "table":
        return spark.table(path)
    if kind not in ("csv", "json", "orc", "parquet"):
        raise ValueError(f"unknown source {kind}")
    defaults = {"header": True, "inferSchema": True} if kind == "csv" else {}
    return spark.read.options(**(defaults | options)).format(kind).load(path)


def shared_dir(spark: SparkSession) -> str:
    """The folder that spark.checkpoint.dir names; a temporary one only where it is unset."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="cubefind-")
        spark.sparkContext.setCheckpointDir(found)
    return found if ":" in found else "file://" + os.path.abspath(found)


def stored(df: DataFrame, what: str = "table") -> DataFrame:
    path = f"{shared_dir(df.sparkSession).rstrip('/')}/{what}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def save_cube(cube: DataFrame, path: str, codes: list[str]) -> None:
    """Partitioned by gid, so that a lookup reads one cuboid; sorted inside, so that row groups prune too."""
    cube.repartition("gid", codes[0]).sortWithinPartitions("gid", *codes).write.mode("overwrite").partitionBy("gid").parquet(path)


def load_cube(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def save_peer_cube(peers: DataFrame, path: str) -> None:
    peers.write.mode("overwrite").partitionBy("axis", "gid").parquet(path)


def save_findings(findings: DataFrame, path: str, kind: str = "parquet") -> None:
    findings.coalesce(1).write.mode("overwrite").format(kind).save(path)


def noop(df: DataFrame) -> None:
    """Runs a plan to the end without a sink."""
    df.write.format("noop").mode("overwrite").save()
