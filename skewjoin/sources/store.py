"""Tables of our own in the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewjoin.plans.spec import RID


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; where it is unset and everything runs in this process, a folder of our own."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder
    now = spark.sparkContext._jsc.sc().getCheckpointDir()
    if now.isDefined():
        return now.get()
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    folder = tempfile.mkdtemp(prefix="skewjoin-")
    spark.sparkContext.setCheckpointDir(folder)
    return folder


def frozen(df: DataFrame, name: str = "frozen") -> DataFrame:
    """``df`` written out and read again, so that later reads see the same rows whatever is computed anew."""
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def with_rid(r: DataFrame, rid: tuple[str, ...] = ()) -> DataFrame:
    """R with a row id: the caller's key, or generated ids that are frozen because they are not the same twice."""
    if rid:
        return r.withColumn(RID, F.struct(*rid) if len(rid) > 1 else F.col(rid[0]))
    return frozen(r.withColumn(RID, F.monotonically_increasing_id()), "rid")
