"""Reading tables and query logs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

LOG_SCHEMA = "query_id long, minute long, func string, shape int, sql_text string, corrupt string"


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; columns and filters are pushed into the scan."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def even(rows: DataFrame, many: int) -> bool:
    """Whether a scan of Parquet files gives ``many`` tasks about the same work.

    A row group is read by one task, however many splits its file has, so few row groups leave tasks without rows.
    Footers are read only where there are fewer files than tasks.
    """
    files = rows.inputFiles()
    if len(files) >= many:
        return True
    spark, parquet = rows.sparkSession, rows.sparkSession._jvm.org.apache.parquet.hadoop
    groups = []
    for name in files:
        path = spark._jvm.org.apache.hadoop.fs.Path(spark._jvm.java.net.URI(name))
        reader = parquet.ParquetFileReader.open(parquet.util.HadoopInputFile.fromPath(path, spark._jsc.hadoopConfiguration()))
        try:
            groups += [g.getRowCount() for g in reader.getRowGroups()]
        finally:
            reader.close()
    return max(groups, default=0) * many <= 2 * sum(groups) and rows._jdf.queryExecution().toRdd().getNumPartitions() >= many


def json_log(spark: SparkSession, path: str) -> DataFrame:
    """A query log of JSON lines; a line that doesn't parse comes in ``corrupt``."""
    return spark.read.schema(LOG_SCHEMA).option("columnNameOfCorruptRecord", "corrupt").option("mode", "PERMISSIVE").json(path)


def csv_log(spark: SparkSession, path: str) -> DataFrame:
    """A query log in CSV with a header; quotes are doubled inside fields, which may span lines."""
    return spark.read.schema(LOG_SCHEMA).option("columnNameOfCorruptRecord", "corrupt").option("mode", "PERMISSIVE").option("header", True).option("multiLine", True).option("escape", '"').csv(path)


def write_history(history: DataFrame, path: str) -> None:
    """Arrival history as Parquet, a folder for each day, so that readers prune days."""
    history.repartition("day").sortWithinPartitions("template_id", "minute").write.mode("overwrite").partitionBy("day").parquet(path)
