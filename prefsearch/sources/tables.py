"""Reading stored tables and keeping intermediate ones in the folder that a cluster shares."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; where the session names none, a local folder if all runs in one process."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if where:
        return where.rstrip("/")
    if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    return f"{tempfile.gettempdir()}/checkpoints/prefsearch"


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Write and read again: cuts the lineage of iterations and survives lost executors."""
    path = f"{shared_dir(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def read_profile(spark: SparkSession, path: str) -> DataFrame:
    """A stored profile: Parquet, or JSON lines with the same fields."""
    from prefsearch.operators.preferences import PROFILE

    return spark.read.schema(PROFILE).json(path) if path.endswith((".json", ".jsonl")) else spark.read.schema(PROFILE).parquet(path)


def write_answers(answers: DataFrame, path: str) -> None:
    """Answer trees by size."""
    answers.write.partitionBy("size").parquet(path)
