"""The folder that driver and executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The checkpoint folder that the session was given, as a URI. Only a session on one machine (tests) gets
    a folder of its own, which goes when the process ends; on a cluster, executors would write to folders
    that no other can read, so a session without one is refused."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        given = sc.getConf().get("spark.checkpoint.dir")
        if not given:
            if not sc.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
            own = tempfile.mkdtemp(prefix="signfold-shared-")
            atexit.register(shutil.rmtree, own, ignore_errors=True)
            given = "file://" + own
        sc.setCheckpointDir(given)
    return sc.getCheckpointDir()


def fresh_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
