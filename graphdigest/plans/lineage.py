"""Durable lineage cuts and broadcasts behind a size check."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows that may be sent to every executor; beyond this a join shuffles both sides instead.
BROADCAST_ROWS = 50_000
#: The same for rows of a few numbers (48 bytes at most, so about 20 MB).
BROADCAST_NARROW_ROWS = 400_000


def shared_folder(spark: SparkSession) -> str:
    """The checkpoint folder that the session names; only where none is named, as in local tests, a temporary one, which
    goes with the process. A cluster without one is refused, as its machines share no temporary folder."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named:
            if not context.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that the cluster shares")
            named = tempfile.mkdtemp(prefix="digest-checkpoints-")
            atexit.register(shutil.rmtree, named, ignore_errors=True)
        context.setCheckpointDir(named)
    return context._jsc.sc().getCheckpointDir().get()


def shared_path(spark: SparkSession, kind: str) -> str:
    """A new folder's name below the checkpoint folder, for tables and stream states that all machines read."""
    return f"{shared_folder(spark)}/{kind}-{uuid.uuid4().hex}"


def durable(df: DataFrame) -> DataFrame:
    """Cut the lineage with a checkpoint in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def sized(df: DataFrame, rows: int | None = None, most: int = BROADCAST_ROWS) -> DataFrame:
    """Hint a broadcast only if ``df`` has few rows (counted here unless the caller knows)."""
    n = df.limit(most + 1).count() if rows is None else rows
    return F.broadcast(df) if n <= most else df
