"""Folders that the driver and all executors see."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """A fresh folder under the session's checkpoint folder; a temporary one is set only where there is none and all runs
    on one machine (tests). On a cluster a session without spark.checkpoint.dir is an error: no folder would be shared."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        where = spark.conf.get("spark.checkpoint.dir", None)
        if not where and not re.match(r"local($|\[)", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(where or tempfile.mkdtemp(prefix="checkpoints-"))
    return f"{sc.getCheckpointDir()}/{uuid.uuid4().hex}"


def staged(df: DataFrame) -> DataFrame:
    spark, path = df.sparkSession, shared_dir(df.sparkSession)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, folder: str, name: str, fmt: str = "parquet") -> DataFrame:
    """A given table; csv, json, orc and xml copies are read by the same name."""
    return spark.read.format(fmt).load(f"{folder}/{name}.{fmt}")


def bucketed(df: DataFrame, name: str, keys: list[str], buckets: int, order: list[str] | None = None) -> DataFrame:
    """The rows as a catalog table in sorted buckets of the keys: joins of such tables with as many buckets need no exchange."""
    spread = df.repartition(buckets, *keys)  # one file for each bucket
    spread.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*(order or keys)).option("path", shared_dir(df.sparkSession)).format("parquet").saveAsTable(name)
    return df.sparkSession.table(name)


def newest(spark: SparkSession, root: str, name: str) -> int:
    """The largest number n for which the folder name=n under root has been written to its end; -1 without any."""
    top = spark._jvm.org.apache.hadoop.fs.Path(root)
    files = top.getFileSystem(spark._jsc.hadoopConfiguration())
    done = files.globStatus(spark._jvm.org.apache.hadoop.fs.Path(top, f"{name}=*/_SUCCESS")) or []
    return max((int(x.getPath().getParent().getName().split("=")[1]) for x in done), default=-1)
