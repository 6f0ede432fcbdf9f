"""What the session gives: the folder that driver and executors share, durable cuts of lineage, the size of an input."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir, where checkpoints go and tables are written for later stages.

    Where none is set, a local session takes a temporary folder of its machine; on a cluster that would lose data, so
    it is an error there.
    """
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = sc.getConf().get("spark.checkpoint.dir")
        if named is None and not re.match(r"local(\[|$)", sc.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoints-"))
    return str(sc.getCheckpointDir())


def durable(df: DataFrame) -> DataFrame:
    """df written to the shared folder and read from there, as a checkpoint; survives lost executors."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def written(df: DataFrame, name: str = "table") -> DataFrame:
    """df as a Parquet table in the shared folder: smaller than a checkpoint, and later stages read single columns of it."""
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def size_in_bytes(df: DataFrame, text: str = "text") -> int:
    """Catalyst's estimate of an input's bytes; where it has none, the bytes of its text column, which takes a scan."""
    try:
        size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
        if size < 1 << 60:
            return size
    except AttributeError:  # a session without a JVM of its own
        pass
    return int(df.agg(F.sum(F.octet_length(F.col(text).cast("string")))).first()[0] or 0)


#: bytes of an input that one task reads
SPLIT_BYTES = 128 << 20


def dealt(df: DataFrame, by: str = "block_id") -> DataFrame:
    """df over as many partitions as there are cores, values of by together, where its input has fewer splits.

    A few compressed files would be a few tasks, however many bytes their rows become. Larger inputs have splits enough
    and are left as they are.
    """
    n = df.sparkSession.sparkContext.defaultParallelism
    if max(len(df.inputFiles()), size_in_bytes(df) // SPLIT_BYTES) >= n:
        return df
    return df.repartitionById(n, F.pmod(F.coalesce(F.col(by), F.lit(0)), F.lit(n)).cast("int"))
