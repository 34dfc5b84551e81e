"""Reliable intermediate results."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame


def checkpoint_dir(spark) -> str:
    """The session's shared folder; one of our own only in local mode (tests), where one machine is all there is."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="subsetsum_checkpoints"))
    return context.getCheckpointDir()


def checkpointed(df: DataFrame) -> DataFrame:
    """Cut the lineage in the shared folder."""
    checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def written(df: DataFrame) -> DataFrame:
    """As Parquet in the shared folder, smaller than a checkpoint and of known size, until :func:`dropped`."""
    spark = df.sparkSession
    target = f"{checkpoint_dir(spark)}/written_{uuid.uuid4().hex}"
    df.write.parquet(target)
    return spark.read.schema(df.schema).parquet(target)


def dropped(df: DataFrame) -> None:
    """Delete the files of a written table that no later plan reads."""
    spark = df.sparkSession
    for target in {x.rsplit("/", 1)[0] for x in df.inputFiles()}:
        path = spark._jvm.org.apache.hadoop.fs.Path(target)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
