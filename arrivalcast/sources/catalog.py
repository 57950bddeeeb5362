"""Tables the controller keeps between steps, in the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; where that is unset, a temporary folder in a session on one machine and an error on a cluster."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        folder = f"file://{tempfile.gettempdir()}/arrivalcast-shared"
    return folder.rstrip("/")


#: Folders that ``keep`` has written in this process, oldest first, and those that stay for later queries.
_made: list[str] = []
_pinned: set[str] = set()


def keep(df: DataFrame, name: str) -> DataFrame:
    """``df`` written once and read again: cuts lineage and survives lost executors."""
    path = f"{shared_folder(df.sparkSession)}/catalog-{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _made.append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def kept_only(make, name: str) -> DataFrame:
    """``keep`` of the lazy result of ``make()``; the tables made on the way go, but for those that stay themselves."""
    since = len(_made)
    out = keep(make(), name)
    _pinned.add(_made[-1])
    for path in _made[since:]:
        if path not in _pinned:
            target = out.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(out.sparkSession._jsc.hadoopConfiguration()).delete(target, True)
    del _made[since:]
    return out
