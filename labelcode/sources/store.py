"""Scratch tables in the shared folder, and the store of fitted models."""

from __future__ import annotations

import json
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


_MADE: list[str] = []


def scratch_dir(spark: SparkSession) -> str:
    """A fresh folder under ``spark.checkpoint.dir``, the folder that driver and executors share.

    Where none is set, a single machine (as in tests) gets a temporary one; a cluster is refused.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        base = held.get() if held.isDefined() else None
    if not base:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = "file://" + tempfile.mkdtemp(prefix="labelcode-")
        spark.sparkContext.setCheckpointDir(base)
    _MADE.append(f"{base.rstrip('/')}/labelcode-{uuid.uuid4().hex}")
    return _MADE[-1]


def clear_scratch(spark: SparkSession) -> int:
    """Deletes the scratch tables made so far; results that still read them must be written before. Returns their number."""
    paths = [*_MADE]
    for path in paths:
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
    _MADE.clear()
    return len(paths)


def written(df: DataFrame) -> DataFrame:
    """``df`` as a Parquet table: cuts lineage in iterations and survives lost executors."""
    path = scratch_dir(df.sparkSession)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def save_model(spark: SparkSession, path: str, relations: dict[str, DataFrame], params: dict) -> None:
    """Relations as Parquet and a manifest as one JSON row, all through Spark, so any store will do."""
    for name, df in relations.items():
        df.write.mode("overwrite").parquet(f"{path}/{name}")
    manifest = json.dumps({"params": params, "relations": sorted(relations)})
    spark.createDataFrame([(manifest,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def load_model(spark: SparkSession, path: str) -> tuple[dict[str, DataFrame], dict]:
    manifest = json.loads(spark.read.text(f"{path}/manifest").first().value)
    return {n: spark.read.parquet(f"{path}/{n}") for n in manifest["relations"]}, manifest["params"]
