"""Tables that live between two jobs, in the folder all executors share.

The folder is the session's ``spark.checkpoint.dir``.  Only where that is unset (tests, notebooks) a
temporary folder of this machine takes its place.  A written table cuts the lineage, survives lost
executors, and gives the optimizer a real file size to choose join strategies by.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession, label: str = "work") -> str:
    """A fresh path below the shared folder; nothing is created yet."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not root:
        root = "file://" + tempfile.mkdtemp(prefix="offlang-")
    return f"{root.rstrip('/')}/offlang-{label}-{uuid.uuid4().hex}"


def spill(df: DataFrame, folder: str) -> DataFrame:
    """Write ``df`` below ``folder`` and read it back with the same schema."""
    path = f"{folder}/{uuid.uuid4().hex}"
    df.write.parquet(path)
    back = df.sparkSession.read.schema(df.schema).parquet(path)
    back.spilled_to = path
    return back


def forget(df: DataFrame) -> None:
    """Delete the files behind a spilled table that nothing reads any more."""
    path = getattr(df, "spilled_to", None)
    if path:
        jvm = df.sparkSession._jvm
        where = jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(where, True)
