"""Cuts of the lineage: a Parquet table in the shared folder, so that plans stay small and lost executors cost a read."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir. Where it is unset, as in tests, a local session gets a folder of its own that goes with the process; a cluster must name one."""
    where = spark.conf.get("spark.checkpoint.dir", None) or getattr(spark, "_index_dir", None)
    if not where:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        where = spark._index_dir = tempfile.mkdtemp(prefix="index_")
        atexit.register(shutil.rmtree, where, ignore_errors=True)
    return where


def cut(df: DataFrame) -> DataFrame:
    path = f"{shared_dir(df.sparkSession)}/index-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def measured_cut(df: DataFrame, **measures: Column) -> tuple[DataFrame, dict]:
    """The cut, and aggregates over its rows that are taken while it is written: sizes cost no job of their own. Sums over no rows are 0."""
    seen = Observation()
    out = cut(df.observe(seen, *[F.coalesce(c, F.lit(0)).alias(k) for k, c in measures.items()]))
    return out, seen.get
