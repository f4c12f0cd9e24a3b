"""Intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir; where it is unset, a temporary folder of a local session."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="patterns-")
        spark.conf.set("spark.checkpoint.dir", found)
    return found.rstrip("/")


def store(df: DataFrame, freed: bool = False) -> DataFrame:
    """``df`` written as Parquet and read again: lineage ends, nothing stays in executors' memory.

    The files go when the driver ends; with ``freed`` the shuffle files of the write go when it is done.
    """
    spark = df.sparkSession
    path, schema = f"{shared_folder(spark)}/step-{uuid.uuid4().hex}", df.schema
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, "false")
    if freed and before != "true":
        spark.conf.set(name, "true")
    try:
        df.write.parquet(path)
    finally:
        if freed and before != "true":
            spark.conf.set(name, before)
    place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(place)
    return spark.read.schema(schema).parquet(path)


def forget(*frames: DataFrame) -> None:
    """Delete the files of stored tables that no later plan reads."""
    for df in frames:
        for f in {x.rsplit("/", 1)[0] for x in df.inputFiles()}:
            place = df.sparkSession.sparkContext._jvm.org.apache.hadoop.fs.Path(f)
            place.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(place, True)
