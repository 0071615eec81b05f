"""The folder that driver and executors share: reliable checkpoints, and frames that are written and read again."""

from __future__ import annotations

import functools
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


@functools.cache
def local_folder() -> str:
    return "file://" + tempfile.mkdtemp(prefix="tensormill-")


def checkpoint_dir(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``. Where it is unset, a folder of this machine, if the executors run here too."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base is None:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = local_folder()
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(base)
    return base


def keeper(spark: SparkSession):
    """Writes a frame to shared storage and reads it back: the lineage ends, a lost executor costs nothing."""
    base = checkpoint_dir(spark)

    def keep(frame: DataFrame) -> DataFrame:
        path = f"{base.rstrip('/')}/{uuid.uuid4().hex}"
        frame.write.parquet(path)
        return spark.read.schema(frame.schema).parquet(path)

    return keep
