"""Folders that the driver and all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows of a dictionary that is sent to every task.
MOST_SENT = 1_000_000


def shared(spark: SparkSession) -> str:
    """The session's checkpoint folder: the one in use, else the one that `spark.checkpoint.dir` names. Without either, a
    session on one machine gets its own; on a cluster it fails, since a folder of one machine is lost to the others."""
    context = spark.sparkContext
    if not context.getCheckpointDir():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="lazylink-checkpoint-"))
    return context.getCheckpointDir()


def folder(spark: SparkSession) -> str:
    """A path of its own in the shared folder."""
    return f"{shared(spark)}/work-{uuid.uuid4().hex}"


def sent(known: DataFrame) -> DataFrame:
    """The table, written once, and marked to be sent to every task while it is small."""
    shared(known.sparkSession)
    known = known.checkpoint()
    return F.broadcast(known) if known.count() <= MOST_SENT else known
