"""Tables between steps, in the folder that all executors share."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame


def stash(df: DataFrame) -> DataFrame:
    """Write to the shared folder of spark.checkpoint.dir and read back; a temporary folder only on one machine without the setting."""
    spark = df.sparkSession
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    path = f"{(named or f'file://{tempfile.gettempdir()}/burstsig-{os.getpid()}').rstrip('/')}/step-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)
