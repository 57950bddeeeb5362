"""Tables in the folder that all executors share, used to cut lineage.

A table written here survives a lost executor; a cached or locally checkpointed
block does not. The folder is the session's ``spark.checkpoint.dir``. Where that is
unset a temporary folder stands in for a session on one machine; on a cluster, whose
executors don't share one, it is an error.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The shared folder of this session."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        folder = f"file://{tempfile.gettempdir()}/arrivalcast-shared"
    return folder.rstrip("/")


#: Folders of the tables that ``saved`` has written in this process, oldest first.
_made: list[str] = []


def saved(df: DataFrame, label: str) -> DataFrame:
    """``df`` written once to the shared folder and read again.

    The reader knows nothing of how the rows were dealt, so a later join shuffles
    both of its sides, which is what lets adaptive execution split hot keys.
    """
    path = f"{shared_dir(df.sparkSession)}/llm-{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _made.append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def discard(df: DataFrame) -> None:
    """Remove the files behind a table made by ``saved``; ``df`` is unusable after."""
    for path in {f.rpartition("/")[0] for f in df.inputFiles()}:
        _remove(df.sparkSession, path)


def _remove(spark: SparkSession, path: str) -> None:
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def settled(make, label: str) -> DataFrame:
    """``saved`` of the lazy result of ``make()``, and then without the tables that were made on the way to it."""
    since = len(_made)
    df = make()
    out = saved(df, label)
    for path in _made[since:-1]:
        _remove(df.sparkSession, path)
    del _made[since:-1]
    return out


def unfolded(df: DataFrame, count: str, largest: int, most: int = 10_000) -> DataFrame:
    """Each row ``count`` (1 to ``largest``) times, with ``i`` from 0; a row of more than ``most`` is dealt to many tasks in runs of that size."""
    number = lambda a, b: F.explode(F.sequence(a, b))
    zero = F.lit(0).cast("long")
    few = df.where(F.col(count) <= most).withColumn("i", number(zero, F.col(count) - 1))
    if largest <= most:
        return few
    runs = df.where(F.col(count) > most).withColumn("run", F.explode(F.sequence(zero, F.col(count) - 1, F.lit(most).cast("long"))))
    many = runs.repartition("run").withColumn("i", number(F.col("run"), F.least(F.col(count), F.col("run") + most) - 1)).drop("run")
    return few.unionByName(many)


def release(spark: SparkSession) -> None:
    """Let Spark drop shuffle files whose plans are gone, before the next stage writes its own."""
    import gc

    gc.collect()
    spark._jvm.System.gc()
